"""Term statistics: frequencies, ranks, the frequency spectrum, curves, vocabularies, samples."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skewindex.session import partitions, save


def term_frequency(occ: DataFrame) -> DataFrame:
    return occ.groupBy("term").agg(F.count("*").alias("tf"))


def document_frequency(inc: DataFrame) -> DataFrame:
    return inc.groupBy("term").agg(F.count("*").alias("df"))


def term_counts(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(term, tf, df); repeats inside a document are summed before the second shuffle."""
    from skewindex.functions.text import words

    tokens = docs.select(F.col(doc).alias("doc_id"), F.explode(words(F.col(text))).alias("term"))
    return tokens.groupBy("doc_id", "term").agg(F.count("*").alias("n")).groupBy("term").agg(F.sum("n").alias("tf"), F.count("*").alias("df"))


def dense(df: DataFrame, *order, out: str = "ordinal") -> DataFrame:
    """Adds the position (from 0) in the given order, without a window over all rows: a range
    partitioned, sorted copy, and offsets from the row counts of its partitions."""
    n = partitions(df.sparkSession)
    own = F.monotonically_increasing_id()
    placed = save(df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_at", own))
    part, row = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    counts = {r[0]: r[1] for r in placed.groupBy(part.alias("k")).count().collect()}  # a row per partition
    offsets, total = [], 0
    for k in range(max(counts, default=-1) + 1):
        offsets.append(total)
        total += counts.get(k, 0)
    start = F.element_at(F.array(*map(F.lit, offsets or [0])), (part + 1).cast("int")).cast("long")
    return placed.withColumn(out, start + row).drop("_at")


def rank_terms(freq: DataFrame, by: str = "df") -> DataFrame:
    """Adds rnk (from 1) by falling frequency, ties by term."""
    return dense(freq, F.desc(by), F.asc("term"), out="_r").withColumn("rnk", F.col("_r") + 1).drop("_r")


def spectrum(freq: DataFrame) -> DataFrame:
    """(df, n_terms, r_lo, r_hi): terms per frequency and the ranks that they take. At most
    about the root of twice the incidences in rows, so one window serves."""
    classes = freq.groupBy("df").agg(F.count("*").alias("n_terms"))
    upto = F.sum("n_terms").over(Window.orderBy(F.desc("df")))
    return classes.withColumn("r_hi", upto).select("df", "n_terms", (F.col("r_hi") - F.col("n_terms") + 1).alias("r_lo"), "r_hi")


def rank_frequency_curve(ranked: DataFrame, by: str = "df") -> DataFrame:
    """Log-spaced bins of the rank/frequency curve: (bin, n, mean_ln_rank, mean_ln_freq)."""
    points = ranked.select(F.floor(F.log2("rnk") + 1e-9).alias("bin"), F.ln("rnk").alias("x"), F.ln(by).alias("y"))
    return points.groupBy("bin").agg(F.count("*").alias("n"), F.avg("x").alias("mean_ln_rank"), F.avg("y").alias("mean_ln_freq"))


def zipf_fit(ranked: DataFrame, by: str = "df") -> DataFrame:
    """Straight line through (ln rank, ln frequency): slope, intercept, r2 and K."""
    x, y = F.ln("rnk"), F.ln(by)
    return ranked.agg(
        F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2")
    ).withColumn("k", F.exp("intercept"))


def zipf_residual(ranked: DataFrame, k: float, by: str = "df") -> DataFrame:
    """Observed frequency over K / rank."""
    return ranked.select("term", "rnk", (F.col(by) * F.col("rnk") / F.lit(k)).alias("ratio"))


def skew_share(spec: DataFrame, shares: tuple = (0.01, 0.1, 0.2)) -> DataFrame:
    """Share of incidences that the top x of the terms hold."""
    v = spec.agg(F.sum("n_terms").alias("v"), F.sum(F.col("df") * F.col("n_terms")).alias("total"))
    cut = spec.sparkSession.createDataFrame([(float(x),) for x in shares], "x double").crossJoin(v).withColumn("r", F.floor(F.col("x") * F.col("v")))
    inside = F.greatest(F.lit(0), F.least("r_hi", "r") - F.col("r_lo") + 1) * F.col("df")
    return spec.crossJoin(F.broadcast(cut)).groupBy("x").agg(F.sum(inside).alias("held"), F.first("total").alias("total")).select("x", (F.col("held") / F.col("total")).alias("share"))


def doc_vocabulary(inc: DataFrame) -> DataFrame:
    return inc.groupBy("doc_id").agg(F.count("*").alias("v_i"))


def sample_mod(docs: DataFrame, m: int, doc: str = "doc_id") -> DataFrame:
    """Every m-th document: the deterministic sample."""
    return docs.where(F.col(doc) % m == 0)


def sample_documents(docs: DataFrame, fraction: float, seed: int = 1) -> DataFrame:
    return docs.sample(fraction=fraction, seed=seed)


def frequent_candidates(inc: DataFrame, k: int) -> DataFrame:
    """Likely top-k terms by a bounded sketch, for vocabularies too large to count first."""
    inc.createOrReplaceTempView("_inc_sketch")
    return inc.sparkSession.sql(f"SELECT x.item AS term, x.count AS df FROM (SELECT explode(approx_top_k(term, {int(k)}, {max(10_000, 10 * int(k))})) AS x FROM _inc_sketch)")


def count_min(inc: DataFrame, depth: int = 4, width: int = 4096) -> DataFrame:
    """A count-min sketch of document frequencies: (line, spot, n). Each line is a digest of its own; the table has depth * width
    rows whatever the vocabulary, and sketches of parts add up."""
    return spots(inc.select("term"), depth, width).groupBy("line", "spot").agg(F.count("*").alias("n"))


def spots(terms: DataFrame, depth: int, width: int) -> DataFrame:
    """(term, line, spot): where a term counts in each line, by 28 bits of its digest."""
    at = [F.struct(F.lit(i).alias("line"), (F.conv(F.substring(F.md5("term"), 1 + 7 * i, 7), 16, 10).cast("long") % width).alias("spot")) for i in range(depth)]
    return terms.select("term", F.explode(F.array(*at)).alias("x")).select("term", "x.line", "x.spot")


def count_min_estimate(sketch: DataFrame, terms: DataFrame, depth: int = 4, width: int = 4096) -> DataFrame:
    """(term, estimate): never below the frequency."""
    held = spots(terms.select("term"), depth, width).join(F.broadcast(sketch), ["line", "spot"], "left")
    return held.groupBy("term").agg(F.min(F.coalesce("n", F.lit(0))).alias("estimate"))


def compare_curves(full: DataFrame, sample: DataFrame) -> DataFrame:
    """Two binned curves side by side: (bin, full, sample, gap) of mean log frequencies."""
    a, b = (x.select("bin", F.col("mean_ln_freq").alias(n)) for x, n in ((full, "full"), (sample, "sample")))
    return a.join(b, "bin", "full_outer").withColumn("gap", F.col("full") - F.col("sample"))


def noise_by_rank(counts: DataFrame, n: int = 128) -> DataFrame:
    """The n words of most occurrences."""
    return counts.orderBy(F.desc("tf"), "term").limit(n).select("term", "tf", "df")


def noise_by_doc_share(counts: DataFrame, n_docs: int, share: float = 0.5) -> DataFrame:
    return counts.where(F.col("df") > share * n_docs).select("term", "tf", "df")


def noise_rank_audit(counts: DataFrame, noise: DataFrame) -> DataFrame:
    """Where a noise list stands among the words by occurrences."""
    top = counts.orderBy(F.desc("tf"), "term").limit(200)
    ranked = top.withColumn("r", F.row_number().over(Window.orderBy(F.desc("tf"), "term")))  # 200 rows
    held = ranked.join(noise.select("term", F.lit(1).alias("hit")), "term", "left")
    listed = noise.agg(F.count("*").alias("listed"))
    return held.agg(
        F.count("hit").alias("in_top_200"), F.count(F.when(F.col("r") <= 50, F.col("hit"))).alias("in_top_50"), F.max(F.when(F.col("hit") == 1, F.col("r"))).alias("deepest")
    ).crossJoin(listed)


def topk_stability(sample: DataFrame, full: DataFrame, k: int) -> DataFrame:
    """Top k of a sample found among the top k and 2k of the whole, and the depth that covers all."""
    top = sample.orderBy(F.desc("df"), "term").limit(k).select("term")
    held = top.join(full.select("term", "rnk"), "term", "left")
    return held.agg(
        F.count("*").alias("k"),
        F.avg((F.coalesce("rnk", F.lit(1 << 60)) <= k).cast("int")).alias("in_k"),
        F.avg((F.coalesce("rnk", F.lit(1 << 60)) <= 2 * k).cast("int")).alias("in_2k"),
        F.max("rnk").alias("depth"),
    )


def stability_guard(sample_vocabulary: int, k: int) -> bool:
    """Whether k is small enough against the sample's vocabulary to be trusted."""
    return k <= 0.1 * sample_vocabulary


def drift(before: DataFrame, after: DataFrame, k: int) -> DataFrame:
    """Overlap of the top k of two epochs."""
    a, b = (x.orderBy(F.desc("df"), "term").limit(k).select("term") for x in (before, after))
    return a.join(b, "term", "left_semi").agg((F.count("*") / F.lit(k)).alias("overlap"))
