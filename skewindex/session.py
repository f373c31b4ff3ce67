"""Session of scripts and tests, and the scratch folder that all machines share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}
_artefacts: dict[tuple, DataFrame] = {}


def local_session(cores: str = "8", partitions: int = 8, memory: str = "8g") -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where that is unset, a folder of our own in local mode;
    executors on other machines could not read that, so a cluster must name one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.conf.get("spark.master", "").startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = _own.setdefault("dir", f"file://{tempfile.mkdtemp(prefix='skewindex-')}")
    return base.rstrip("/")


def save(df: DataFrame, path: str | None = None, by: tuple = ()) -> DataFrame:
    """Writes df as Parquet (to a fresh shared folder unless a path is given) and reads it back."""
    spark = df.sparkSession
    path = path or f"{shared_dir(spark)}/skewindex-{uuid.uuid4().hex}"
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def artefact(spark: SparkSession, key: tuple, build) -> DataFrame:
    """build() written once per application and key; later callers read the same table."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _artefacts:
        _artefacts[key] = save(build())
    return _artefacts[key]
