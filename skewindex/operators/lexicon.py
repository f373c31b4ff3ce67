"""The dictionary: all terms, rare or frequent by one flag or by the sign of the head pointer."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skewindex.operators.statistics import dense


def build_lexicon(ranked: DataFrame, r: int) -> DataFrame:
    """(term, term_id, tf, df, rnk, is_frequent, slot, head). Terms of rank up to r are frequent
    and have a slot (from 0); head is -(slot + 1) for them, else the id of the postings."""
    numbered = dense(ranked, F.asc("term"), out="term_id")
    frequent = F.col("rnk") <= r
    slot = F.when(frequent, F.col("rnk") - 1)
    return numbered.select("term", "term_id", "tf", "df", "rnk", frequent.alias("is_frequent"), slot.alias("slot"), F.when(frequent, -slot - 1).otherwise(F.col("term_id")).alias("head"))


def lookup(lexicon: DataFrame, terms: list[str]) -> list:
    """Rows of the terms (a pushed-down IN; as many rows as the query has terms)."""
    return lexicon.where(F.col("term").isin(*terms)).collect() if terms else []


def write_tree(lexicon: DataFrame, path: str) -> None:
    """Range layout: files hold term intervals, so statistics prune as a tree's inner nodes do."""
    lexicon.repartitionByRange("term").sortWithinPartitions("term").write.mode("overwrite").option("parquet.bloom.filter.enabled#term", "true").parquet(path)


def write_hash(lexicon: DataFrame, name: str, buckets: int = 16) -> None:
    """Hash layout: a bucketed table, one bucket read per term."""
    lexicon.write.mode("overwrite").bucketBy(buckets, "term").sortBy("term").format("parquet").saveAsTable(name)


def chain_of(ordered: DataFrame, size: int) -> DataFrame:
    """Positions of postings to record numbers: (term_id, doc_ord, rec_no)."""
    at = F.row_number().over(Window.partitionBy("term_id").orderBy("doc_ord"))
    return ordered.withColumn("rec_no", F.floor((at - 1) / size).cast("int"))
