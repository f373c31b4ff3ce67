"""Mixing sources to target weights by entropy balancing, in DataFrame functions only.

1. Sizes: words of each text. Targets: the sources' shares of the wanted total by weight, no
   target above `ceiling` times its source's words, the excess shared again by weight.
2. Rates: of all document rates r whose words meet the targets, those that leave the corpus's
   distribution of words least (smallest relative entropy over the words) have the form
   exp(lambda of the source). The dual is convex; Newton's iterations run on the
   sources' word sums, which one distributed aggregation provides.
3. Copies: rates become whole copies. Documents of one source and size are interchangeable, so
   copies are first settled per (source, size), largest size first, each step carrying the
   words that rounding left over to the next smaller size: a source ends within half its
   smallest document of the target as long as the ceiling leaves room. Within a (source, size)
   the copies go round by rank; ranks come from counts per bucket of ids (by digest, their number
   follows the rows) and a small window in each bucket, so that a size which a third of all
   documents share is not one task, whatever the number of documents.

Everything is deterministic in the rows. Defined results: a null text has size 0; documents of
size 0 take no words; a null source is a source of its own, the last; an empty table gives an
empty result. Rows of equal or null doc_id are documents of their own. Other columns stay out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewindex.llm.common import WORD, save

BUCKETS, BUCKET_ROWS = 64, 100_000  # least number of buckets, and rows of one on average beyond it


def words_in(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple = (3, 1, 2), share: float = 1.5, ceiling: float = 2.0) -> DataFrame:
    """k, source, source_size, target from rows (k, source, size). Sources are few: a row each."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    sources = (
        sizes.groupBy("source", "k")
        .agg(F.sum("size").alias("source_size"))
        .withColumn("w", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int")))
        .withColumn("w", F.when(F.col("source_size") > 0, F.col("w")).otherwise(0))
        .withColumn("total", F.sum("source_size").over(Window.partitionBy()) * F.lit(share))
    )
    # Sources reach their ceiling in the order of ceiling/weight; the level is that of the first
    # source which, with all after it still below theirs, takes no more than its ceiling.
    order = Window.orderBy(F.col("source_size") / F.col("w"), F.col("source").asc_nulls_last())
    after = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    live = (
        sources.where("w > 0")
        .withColumn("cap", F.col("source_size") * F.lit(ceiling))
        .withColumn("level", (F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("w").over(after))
        .withColumn("level", F.min(F.when(F.col("level") * F.col("w") <= F.col("cap"), F.struct(F.col("cap") / F.col("w"), "level"))).over(Window.partitionBy())["level"])
        .select("k", F.least("cap", F.coalesce(F.col("level") * F.col("w"), F.col("cap"))).alias("target"))
    )
    return sources.join(live, "k", "left").select("k", "source", "source_size", F.coalesce("target", F.lit(0.0)).alias("target"))


def newton_rates(cells: DataFrame, rounds: int = 40) -> DataFrame:
    """cells: source, words, target; adds `rate`. Newton on the dual, whose gradient is
    words * exp(lambda) - target and whose curvature is words * exp(lambda); a step is at most
    1 in size, so that no start diverges."""
    step = lambda lam, _: lam - F.greatest(
        F.lit(-1.0),
        F.least(F.lit(1.0), (F.col("words") * F.exp(lam) - F.col("target")) / (F.col("words") * F.exp(lam))),
    )
    solved = F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), F.lit(0.0), step)
    return cells.withColumn("rate", F.when((F.col("words") > 0) & (F.col("target") > 0), F.exp(solved)).otherwise(0.0))


def settle_copies(levels: Column, rate: Column, ceiling: int) -> Column:
    """levels: array of (size, n), largest size first. Gives (size, n, copies) for each, with
    the words that rounding leaves over carried from size to size."""
    state = F.struct(
        F.lit(0.0).alias("carry"), F.array().cast("array<struct<size:bigint,n:bigint,copies:bigint>>").alias("done")
    )

    def settle(acc, x):
        want = acc["carry"] + rate * x["size"] * x["n"]
        near = F.floor(want / x["size"] + F.lit(0.5 + 1e-9))
        copies = F.least(F.greatest(near, F.lit(0)), x["n"] * F.lit(ceiling)).cast("long")
        row = F.struct(x["size"].alias("size"), x["n"].alias("n"), copies.alias("copies"))
        return F.struct((want - copies * x["size"]).alias("carry"), F.concat(acc["done"], F.array(row)).alias("done"))

    return F.aggregate(levels, state, settle, lambda acc: acc["done"])


def mix(docs: DataFrame, weights: tuple = (3, 1, 2), share: float = 1.5, ceiling: int = 2) -> DataFrame:
    """doc_id, size, source_size, target, taken (words the mix takes) and copies, a row per row."""
    # k stands for the source in joins: a null source equals itself.
    digest = F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.col("text"), F.lit(""))), 1, 8), 16, 10).cast("long")
    sized = save(
        docs.select("doc_id", "source", words_in(F.col("text")).alias("size"), digest.alias("bucket"))
        .withColumn("k", F.when(F.col("source").isNull(), "").otherwise(F.concat(F.lit("="), "source")))
    )
    sized = sized.withColumn("bucket", F.col("bucket") % max(BUCKETS, sized.count() // BUCKET_ROWS))
    cells = sized.groupBy("k", "source", "size", "bucket").agg(F.count("*").alias("n"))
    levels = save(
        cells.groupBy("k", "source", "size").agg(F.sum("n").alias("n"), F.sort_array(F.collect_list(F.struct("bucket", "n"))).alias("buckets"))
    )
    targets = source_targets(levels.select("source", "k", (F.col("size") * F.col("n")).alias("size")), weights, share, float(ceiling))
    rates = newton_rates(targets.withColumn("words", F.col("source_size").cast("double")))
    settled = (
        levels.where("size > 0")
        .groupBy("k")
        .agg(F.sort_array(F.collect_list(F.struct("size", "n")), asc=False).alias("levels"))
        .join(rates, "k")
        .select("k", "source_size", "target", F.explode(settle_copies(F.col("levels"), F.col("rate"), ceiling)).alias("x"))
        .select("k", F.col("x.size").alias("size"), F.col("x.n").alias("of"), "x.copies")
    )
    # Rank of the first document of each bucket among those of its source and size.
    firsts = levels.select("k", "size", F.explode("buckets").alias("b"), "buckets").select(
        "k",
        "size",
        F.col("b.bucket").alias("bucket"),
        F.aggregate(
            F.filter("buckets", lambda x: x["bucket"] < F.col("b.bucket")), F.lit(0).cast("long"), lambda a, x: a + x["n"]
        ).alias("before"),
    )
    per_bucket = firsts.join(settled, ["k", "size"], "left").join(rates.select("k", "source_size", "target"), "k")
    ranked = sized.withColumn("i", F.row_number().over(Window.partitionBy("k", "size", "bucket").orderBy("doc_id")) - 1)
    copies = F.expr("coalesce(copies div of + if(before + i < copies % of, 1, 0), 0)").cast("long")
    return (
        ranked.join(per_bucket, ["k", "size", "bucket"])
        .withColumn("copies", copies)
        .select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")
    )


def repeated_rows(docs: DataFrame, weights: tuple = (3, 1, 2), share: float = 1.5, ceiling: int = 2) -> DataFrame:
    """The mix itself: each document as many times as it has copies. doc_id must be unique."""
    copies = mix(docs, weights, share, ceiling).where("copies > 0").select(F.col("doc_id").alias("_id"), F.col("copies").alias("_copies"))
    return (
        docs.join(copies, docs["doc_id"].eqNullSafe(F.col("_id")))
        .withColumn("_n", F.explode(F.expr("sequence(1L, _copies)")))
        .select(*docs.columns)
    )


ORACLE = r"""
WITH RECURSIVE sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents),
src AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         CASE WHEN sum(size) > 0 THEN [3, 1, 2][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] ELSE 0 END AS w
  FROM sized GROUP BY source),
live AS (
  SELECT source, source_size, w, source_size * 2.0::DOUBLE AS cap,
         ((SELECT sum(source_size) FROM src) * 1.5::DOUBLE
           - coalesce(sum(source_size * 2.0::DOUBLE) OVER (ORDER BY source_size::DOUBLE / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / sum(w) OVER (ORDER BY source_size::DOUBLE / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM src WHERE w > 0),
lev AS (SELECT arg_min(level, cap / w) AS level FROM live WHERE level * w <= cap),
tgt AS (
  SELECT src.source, src.source_size, coalesce(least(live.cap, coalesce(lev.level * live.w, live.cap)), 0)::DOUBLE AS target
  FROM src LEFT JOIN live ON src.source IS NOT DISTINCT FROM live.source, lev),
lvl AS (
  SELECT source, size, count(*)::BIGINT AS n, row_number() OVER (PARTITION BY source ORDER BY size DESC) AS j
  FROM sized WHERE size > 0 GROUP BY source, size),
step AS (
  SELECT source, 0::BIGINT AS j, 0::BIGINT AS size, 0::BIGINT AS n, 0::BIGINT AS copies, 0::DOUBLE AS carry FROM src
  UNION ALL
  SELECT source, j, size, n, c, want - c * size FROM (
    SELECT l.source, l.j, l.size, l.n, s.carry + t.target / t.source_size * l.size * l.n AS want,
           least(greatest(floor((s.carry + t.target / t.source_size * l.size * l.n) / l.size + 0.5 + 1e-9), 0), 2 * l.n)::BIGINT AS c
    FROM step s JOIN lvl l ON l.source IS NOT DISTINCT FROM s.source AND l.j = s.j + 1
    JOIN tgt t ON t.source IS NOT DISTINCT FROM s.source)),
ranked AS (
  SELECT *, row_number() OVER (PARTITION BY source, size ORDER BY ('0x' || substr(md5(doc_id::VARCHAR), 1, 8))::BIGINT % 64, doc_id) - 1 AS i FROM sized)
SELECT r.doc_id, r.size, t.source_size, t.target,
       (coalesce(s.copies // s.n + CASE WHEN r.i < s.copies % s.n THEN 1 ELSE 0 END, 0) * r.size)::BIGINT AS taken,
       coalesce(s.copies // s.n + CASE WHEN r.i < s.copies % s.n THEN 1 ELSE 0 END, 0)::BIGINT AS copies
FROM ranked r JOIN tgt t ON t.source IS NOT DISTINCT FROM r.source
LEFT JOIN step s ON s.source IS NOT DISTINCT FROM r.source AND s.size = r.size AND s.j > 0
"""
