"""Streaming: insertion into a dynamic index, windows over events, late and repeated input."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.functions.text import incidence_from_text
from skewindex.operators.index import APPENDED, Index, insert_documents, joined

COMMIT = "batch_id long, path string, n_docs long, n_terms long"


class Inserter:
    """foreachBatch target that appends micro-batches; a batch id seen before changes nothing.

    With a folder (shared by all machines) a batch's rows go to a folder of its own, and its commit is written last: an
    Inserter made anew on the same first index and folder goes on after the last commit, and a batch that
    ended without one is written again."""

    def __init__(self, index: Index, folder: str | None = None):
        self.index, self.folder, self.done = index, folder, set()
        spark = index.lexicon.sparkSession
        for row in sorted(self._commits(spark), key=lambda r: r.batch_id):
            delta = {name: spark.read.schema(getattr(index, name).schema).parquet(f"{row.path}/{name}") for name in APPENDED}
            self.index = joined(self.index, delta, row.n_docs, row.n_terms)
            self.done.add(row.batch_id)

    def _commits(self, spark: SparkSession) -> list:
        """One row per batch."""
        if not self.folder:
            return []
        try:
            return spark.read.schema(COMMIT).parquet(f"{self.folder}/commits").collect()
        except AnalysisException:  # the folder does not exist yet
            return []

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id in self.done:
            return
        before, path = self.index, f"{self.folder}/batch-{batch_id}" if self.folder else None
        docs = batch.dropDuplicates(["doc_id"]).join(before.doc_map, "doc_id", "left_anti")
        self.index = insert_documents(before, incidence_from_text(docs), docs, batch_id + 1, path)
        if path:
            row = [(batch_id, path, self.index.n_docs - before.n_docs, self.index.n_terms - before.n_terms)]
            before.lexicon.sparkSession.createDataFrame(row, COMMIT).coalesce(1).write.mode("append").parquet(f"{self.folder}/commits")
        self.done.add(batch_id)


def file_stream(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def insert_stream(stream: DataFrame, inserter: Inserter, checkpoint: str) -> None:
    """Runs the stream to its present end."""
    query = stream.writeStream.foreachBatch(inserter).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def windowed_counts(events: DataFrame, size: str, slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Frequency of event types in tumbling or sliding windows; later events than the delay are
    dropped in streams."""
    span = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", delay).groupBy(span.alias("w"), F.col("event_type").alias("term")).agg(F.count("*").alias("n"))


def session_documents(events: DataFrame, gap: str = "30 minutes", delay: str = "1 day") -> DataFrame:
    """Sessions of a user as documents: (user_id, start, n_events)."""
    spans = F.session_window("ts", gap)
    return events.withWatermark("ts", delay).groupBy(spans.alias("w"), "user_id").agg(F.count("*").alias("n_events"))


def dedupe_stream(stream: DataFrame, key: str = "event_id", delay: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def tag_frequent(batch_terms: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Stream-static join: class of each arriving term, null for new ones."""
    return batch_terms.join(lexicon.select("term", "is_frequent"), "term", "left")


def running_frequency(batches: DataFrame, counts: DataFrame) -> DataFrame:
    """Counts per term after a batch: mergeable sums instead of a state row per term."""
    return counts.unionByName(batches.groupBy("term").agg(F.count("*").alias("df"))).groupBy("term").agg(F.sum("df").alias("df"))


def without_tombstones(found: DataFrame, tombstones: DataFrame) -> DataFrame:
    return found.join(tombstones.select("doc_id"), "doc_id", "left_anti")


def run_to_memory(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drives a finite stream to its end and returns what the sink holds: all of it in the driver's memory, so for
    aggregates of few rows only."""
    query = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)


ROCKSDB = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
}


def run_to_files(stream: DataFrame, folder: str) -> DataFrame:
    """Drives a finite stream of any size to its end and returns what it put out. Rows go from the executors to Parquet
    in `folder`, which all machines share, and none to the driver; state is on the executors' disks, not in their heaps."""
    conf = stream.sparkSession.conf
    before = {k: conf.get(k, None) for k in ROCKSDB}
    for k, v in ROCKSDB.items():
        conf.set(k, v)
    try:
        out = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state")
        out.trigger(availableNow=True).start().awaitTermination()
    finally:
        for k, v in before.items():
            conf.unset(k) if v is None else conf.set(k, v)
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{folder}/out")
