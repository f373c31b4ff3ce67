"""Removal of exact and near duplicates before indexing."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.functions.text import words
from skewindex.session import save


def dedupe_exact(docs: DataFrame) -> DataFrame:
    """The smallest doc_id of each text. Only digests are shuffled."""
    return docs.groupBy(F.sha2("text", 256).alias("_h")).agg(F.min("doc_id").alias("doc_id")).select("doc_id")


def near_pairs(docs: DataFrame, k: int = 5, bands: int = 16, rows: int = 4, threshold: float = 0.8) -> DataFrame:
    """(a, b) of documents whose k-word shingles reach the Jaccard threshold, among those that
    share a band of minimum hashes; two that both pair with the smallest of their band's bucket
    are not compared with each other. Documents of equal shingles are paired with their first,
    which alone is compared with others. A text of fewer than k words is one shingle; one without
    words has no pair."""
    tokens = docs.select("doc_id", words(F.col("text")).alias("w")).where(F.size("w") > 0)
    sets = tokens.select("doc_id", F.array_distinct(F.expr(f"transform(sequence(1, greatest(1, size(w) - {k} + 1)), i -> xxhash64(array_join(slice(w, i, {k}), ' ')))")).alias("s"))
    every = sets.withColumn("_k", F.xxhash64(F.sort_array("s")))  # read twice: less disk than a table of all sets
    first = save(every.groupBy("_k").agg(F.min("doc_id").alias("a"), F.min_by("s", "doc_id").alias("s")))
    equal = every.select("_k", F.col("doc_id").alias("b")).join(first.select("_k", "a"), "_k").where("a <> b").select("a", "b").distinct()
    sets = first.select(F.col("a").alias("doc_id"), "s")
    # A second parameter of the function, even one with a default, would be the element's index.
    seeded = lambda i: lambda x: F.xxhash64(x, F.lit(i))
    mins = F.array(*(F.array_min(F.transform("s", seeded(i))) for i in range(bands * rows)))
    bands_ = F.array(*(F.xxhash64(*(F.col("m")[b * rows + j] for j in range(rows))) for b in range(bands)))
    keyed = save(sets.withColumn("m", mins).select("doc_id", F.posexplode(bands_).alias("band", "key")))
    first = keyed.groupBy("band", "key").agg(F.min("doc_id").alias("a"), F.count("*").alias("n")).where("n > 1")

    def verified(met: DataFrame) -> DataFrame:
        both = met.join(sets.select(F.col("doc_id").alias("a"), F.col("s").alias("x")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("s").alias("y")), "b")
        common = F.size(F.array_intersect("x", "y"))
        return save(both.where(common >= F.lit(threshold) * (F.size("x") + F.size("y") - common)).select("a", "b"))

    # Every member meets the smallest of its band bucket: linear in the bucket.
    met = save(keyed.join(first, ["band", "key"]).where("doc_id <> a").select("band", "key", "a", F.col("doc_id").alias("b")))
    stars = verified(met.select("a", "b").distinct())
    # Those that it does not match meet all others of the bucket.
    tagged = met.join(stars.withColumn("near", F.lit(True)), ["a", "b"], "left").select("band", "key", "b", F.coalesce("near", F.lit(False)).alias("near"))
    tagged = save(tagged)
    loose = tagged.where("not near").select("band", "key", F.col("b").alias("e"))
    others = tagged.select("band", "key", F.col("b").alias("f"), "near")
    rest = loose.join(others, ["band", "key"]).where("near and e <> f or e < f")
    rest = rest.select(F.least("e", "f").alias("a"), F.greatest("e", "f").alias("b")).distinct().join(stars, ["a", "b"], "left_anti")
    return stars.union(verified(rest)).union(equal)


def dedupe_near(docs: DataFrame, **kw) -> DataFrame:
    """doc_id of the documents that no near or exact duplicate of smaller id makes superfluous."""
    return dedupe_exact(docs).join(near_pairs(docs, **kw).select(F.col("b").alias("doc_id")).distinct(), "doc_id", "left_anti")
