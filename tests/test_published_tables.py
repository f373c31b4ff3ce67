"""The published tables are priced on the documents: other documents give other figures."""

import duckdb
import pytest

from skewindex.plans.registry import ORACLES, QUERIES
from tests.helpers import from_spark, from_sql


@pytest.mark.parametrize("name", ["paper_static_table", "paper_dynamic_table"])
def test_figures_follow_the_documents(spark, smoke_dir, tmp_path, name):
    spark.read.parquet(f"{smoke_dir}/documents.parquet").where("doc_id % 2 = 0").write.parquet(f"{tmp_path}/documents.parquet")
    half = from_spark(QUERIES[name](spark, str(tmp_path)))
    whole = from_spark(QUERIES[name](spark, smoke_dir))
    assert whole == from_sql(ORACLES[name], smoke_dir) and half != whole


@pytest.mark.parametrize("name, other", [("paper_static_table", "paper_dynamic_table"), ("paper_dynamic_table", "paper_static_table")])
def test_documents_are_read_after_another_query_of_the_application(spark, smoke_dir, tmp_path, name, other):
    for rest, query in ((0, other), (1, name)):  # as many documents, under the same path
        duckdb.sql(f"COPY (SELECT * FROM '{smoke_dir}/documents.parquet' WHERE doc_id % 2 = {rest}) TO '{tmp_path}/documents.parquet'")
        found = from_spark(QUERIES[query](spark, str(tmp_path)))
    assert found == from_sql(ORACLES[name], str(tmp_path))
