"""Streams whose output does not fit the driver, and tables that are folders of files."""

import pytest

from skewindex.plans.registry import ORACLES, QUERIES
from skewindex.streaming import insertion
from tests.helpers import from_spark, from_sql


def test_deduped_rows_stay_off_the_driver(spark, smoke_dir):
    before = {t.name for t in spark.catalog.listTables()}
    assert from_spark(QUERIES["stream_dedupe"](spark, smoke_dir)) == from_sql(ORACLES["stream_dedupe"], smoke_dir)
    assert {t.name for t in spark.catalog.listTables()} == before  # a memory sink would hold every event
    assert all(spark.conf.get(k, None) is None for k in insertion.ROCKSDB)


@pytest.mark.parametrize("name", ["stream_dedupe", "stream_tumbling"])
def test_events_as_a_folder(spark, smoke_dir, tmp_path, name):
    spark.read.parquet(f"{smoke_dir}/events.parquet").repartition(3).write.parquet(f"{tmp_path}/events.parquet")
    assert from_spark(QUERIES[name](spark, str(tmp_path))) == from_sql(ORACLES[name], smoke_dir)
