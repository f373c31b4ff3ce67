"""Collections: tables as documents in several units, and incidences of data that is not text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.session import partitions


def load(spark: SparkSession, sf_dir: str, name: str, spread: bool = False) -> DataFrame:
    """A Parquet table. spread: a small single-file table dealt to all cores."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.repartition(partitions(spark)) if spread and len(df.inputFiles()) < 4 else df


def read_collection(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """A collection in another format: text (a file per document), json, csv or orc."""
    if kind == "text":
        return spark.read.option("wholetext", True).text(path).select(F.monotonically_increasing_id().alias("doc_id"), F.col("value").alias("text"))
    schema = "doc_id bigint, text string"
    reader = spark.read.schema(schema)
    return reader.option("header", True).option("multiLine", True).option("escape", '"').csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_collection(docs: DataFrame, path: str, kind: str) -> None:
    out = docs.write.mode("overwrite")
    out.option("header", True).option("escape", '"').csv(path) if kind == "csv" else out.format(kind).save(path)


def as_documents(spark: SparkSession, sf_dir: str, unit: str) -> DataFrame:
    """(doc_id, text) in one of the units document, page, turn, conversation or benchmark."""
    if unit == "document":
        return load(spark, sf_dir, "documents").select("doc_id", "text")
    if unit == "page":
        from skewindex.functions.text import html_to_text

        return html_to_text(load(spark, sf_dir, "pages")).select(F.col("page_id").alias("doc_id"), "text")
    if unit == "benchmark":
        return load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    turns = load(spark, sf_dir, "conversations")
    if unit == "turn":
        return turns.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")
    whole = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"]), " ")
    return turns.groupBy(F.col("conv_id").alias("doc_id")).agg(whole.alias("text"))


def incidence_from_columns(df: DataFrame, doc: str, term: str) -> DataFrame:
    return df.select(F.col(doc).cast("long").alias("doc_id"), F.col(term).cast("string").alias("term")).distinct()


def incidence_from_json(df: DataFrame, doc: str, column: str) -> DataFrame:
    """Keys of JSON objects as terms."""
    return df.select(F.col(doc).alias("doc_id"), F.explode(F.json_object_keys(column)).alias("term")).distinct()


def incidence_from_labels(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Label values as terms, e.g. toxic=1."""
    wide = docs.select("doc_id").join(labels, "doc_id").unpivot("doc_id", ["quality", "toxic"], "name", "value")
    return wide.select("doc_id", F.concat_ws("=", "name", F.col("value").cast("string")).alias("term")).distinct()
