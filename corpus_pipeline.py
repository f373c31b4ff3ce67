"""A training corpus from `documents`: five stages, each on all that the one before kept.

run(spark, sf_dir) applies them in order; every stage's result is written as Parquet to the
shared folder and reread. SQL cannot express the classifier, hence no ORACLE_SQL: the tests hold
the stages against brute-force versions.
"""

from __future__ import annotations

from skewindex import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.llm import entropy_mix, jaccard_join, suffix_dedup, token_codec, toxicity
from skewindex.llm.common import save, table
from skewindex.llm.queries import TOXIC_FROM, VOCABULARY, toxicity_model


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain does not call toxic."""
    models, names = toxicity_model(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    scored = toxicity.probabilities(docs, models, names)
    return scored.where(F.col("p_toxic") < TOXIC_FROM).select(*docs.columns)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by Jaccard similarity >= 0.8 on 5-word shingles, the one of smallest id.

    Where ids are missing or repeated, rows are numbered and each row is a document of its own: of a
    group the row of smallest (doc_id, digest of the text) stays, rows without doc_id coming last."""
    rows, ids = docs.agg(F.count("*"), F.countDistinct("doc_id")).first()
    if rows == ids:
        kept = save(groups(docs).where("doc_id = component_id").select("doc_id"))
        return docs.join(kept, "doc_id", "left_semi").select(*docs.columns)
    numbered = save(docs.select(F.monotonically_increasing_id().alias("row"), F.struct("*").alias("doc")))
    found = groups(numbered.select(F.col("row").alias("doc_id"), "doc.text"))
    order = F.struct(F.col("doc.doc_id").isNull(), "doc.doc_id", F.md5("doc.text"), "row")
    first = (
        numbered.select("row", order.alias("order"))
        .join(found.select(F.col("doc_id").alias("row"), "component_id"), "row")
        .groupBy("component_id")
        .agg(F.min("order").alias("order"))
    )
    return numbered.join(save(first.select("order.row")), "row", "left_semi").select("doc.*")


def groups(docs: DataFrame) -> DataFrame:
    return jaccard_join.jaccard_groups(docs, k=5, num=8, den=10)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages of 50 words or more that occur earlier."""
    return suffix_dedup.without_repeats(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the balanced mix takes it."""
    return entropy_mix.repeated_rows(docs)


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id and token ids of every row."""
    path = _tokenizer_assets.path(VOCABULARY)
    ids = token_codec.encode_documents(docs, path, _tokenizer_assets.PATTERN)
    return ids.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard_join", one_of_each_group),
    ("suffix_array_dedup", cut_repeats),
    ("source_mixing", mix_sources),
    ("byte_level_bpe", to_tokens),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = save(stage(spark, docs, sf_dir))
    return docs
