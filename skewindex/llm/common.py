"""Shared parts of the training-data operators: scratch tables, word hashing, components."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"  # maximal runs without ASCII white space
_own: dict[str, str] = {}


def release() -> None:
    """Gives memory that earlier work of this process has freed back to the machine: Python workers
    are used again by later stages."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # another C library
        ctypes.CDLL(None).malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Where that is unset, one of our own in local mode (tests);
    executors on other machines could not read that, so a cluster must name one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.conf.get("spark.master", "").startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = _own.setdefault("dir", f"file://{tempfile.mkdtemp(prefix='skewindex-')}")
    return base.rstrip("/")


def save(df: DataFrame) -> DataFrame:
    """Cuts the lineage: writes df to the shared folder and reads it back with its schema."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/skewindex-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def block_bytes(total: int) -> int:
    """Text per block: 8 MB up to a corpus of 64 GB, and beyond it as the square root of the corpus
    (32 MB at 1 TB, 316 MB at 100 TB). See shard_count."""
    return max(8_000_000, int((total * 1000) ** 0.5))


def shard_count(total: int, least: int) -> int:
    """Shards of a round trip, each for at least `least` bytes of text. Blocks and shards both take text as the
    square root of a corpus beyond 64 GB, so that the number of (block, shard) pieces, which is the
    product of their numbers, grows in proportion to the corpus there. Below, both are of fixed size."""
    return total * 8_000_000 // (least * block_bytes(total)) + 1


def block_of(doc_id: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(doc_id), F.lit(blocks)).cast("int")


def with_representatives(ids: DataFrame) -> DataFrame:
    """Adds `rep`, the smallest doc_id of the rows with the same fp. Only repeated digests are joined,
    from a table of their own, so that a digest of very many rows can be split."""
    many = ids.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies_")).where("copies_ > 1")
    joined = ids.join(save(many.select("fp", "rep")), "fp", "left")
    return joined.withColumn("rep", F.coalesce("rep", "doc_id")).select(*ids.columns, "rep")


class WordHashes(dict):
    """64-bit hash of a word, remembered for a bounded number of words."""

    LIMIT = 250_000

    def __missing__(self, word: bytes) -> int:
        if len(self) > self.LIMIT:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


_MUL = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xBF58476D1CE4E5B9)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _MIX
    x = (x ^ (x >> np.uint64(27))) * _MUL
    return x ^ (x >> np.uint64(31))


def gram_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of k words, from the words' hashes."""
    n = len(h) - k + 1
    acc = np.zeros(max(n, 0), np.uint64)
    for i in range(k):
        acc = acc * _MUL + h[i : i + max(n, 0)]
        acc ^= acc >> np.uint64(29)
    return mixed(acc)


def squeeze(a: np.ndarray) -> bytes:
    """An integer array as zstd-compressed byte planes."""
    planes = np.ascontiguousarray(a).view(np.uint8).reshape(len(a), a.dtype.itemsize).T
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unsqueeze(data: bytes, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    return np.ascontiguousarray(planes.reshape(size, -1).T).view(dtype).ravel()


def components(links: DataFrame) -> DataFrame:
    """Connected components of links (a, b): a row (node, component) per node of a link,
    component being the smallest node id reached. Alternates the two star operations, each
    round written to the shared folder; edges stay distributed throughout."""
    cur = save(
        links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    )
    state = _state(cur)
    while state[0]:
        both = cur.union(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        cur = save(small.union(low).distinct())
        before, state = state, _state(cur)
        if before == state:
            break
    own = cur.select(F.col("v").alias("node"), F.col("v").alias("component"))
    return cur.select(F.col("u").alias("node"), F.col("v").alias("component")).union(own).distinct()


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]
