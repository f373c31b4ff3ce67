"""The dictionary as a table-valued source with pushed-down term filters."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition


class LexiconSource(DataSource):
    """spark.read.format("lexicon").option("path", folder): term, df and the flag of each term."""

    @classmethod
    def name(cls) -> str:
        return "lexicon"

    def schema(self) -> str:
        return "term string, df bigint, is_frequent boolean"

    def reader(self, schema):
        return LexiconReader(self.options["path"])


class LexiconReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.terms = path.removeprefix("file://"), None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("term",):
                self.terms = {f.value}
            elif isinstance(f, In) and f.attribute == ("term",):
                self.terms = set(f.value)
            yield f  # also applied by Spark: files are only skipped here

    def partitions(self):
        import glob

        return [InputPartition(f) for f in sorted(glob.glob(f"{self.path}/*.parquet"))]

    def read(self, partition):
        import pyarrow.parquet as pq

        keep = [("term", "in", self.terms)] if self.terms else None
        yield from pq.read_table(partition.value, columns=["term", "df", "is_frequent"], filters=keep).to_batches()
