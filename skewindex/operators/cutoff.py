"""Choice of the cut-off rank, on the spectrum; each criterion gives one number of terms."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skewindex.operators.cost import measures, num
from skewindex.params import Params

# Conditions on a frequency class; true for a prefix of the ranks.
STATIC = "{bits} * {pointer} * df > n_docs"
SPACE = "{bits} * {pointer} * ({record} + 1) * ceil(df * 1e0 / {record}) > n_docs"
INSERT = "2e0 * df * {t_rand} * {bits} * {page} > {t_seq} * n_docs"


def condition(kind: str, p: Params, n_docs) -> str:
    return {"static": STATIC, "space": SPACE, "insert": INSERT}[kind].format(**p.literals() | {k: num(getattr(p, k)) for k in ("t_rand", "t_seq")}).replace("n_docs", str(n_docs))


def cutoff_by_frequency(spec: DataFrame, n_docs: int, p: Params, kind: str) -> DataFrame:
    """static: least bytes and time of the static hybrid at once; space: least bytes of the
    dynamic one; insert: least insertion time. (r), a row."""
    return spec.where(condition(kind, p, n_docs)).agg(F.coalesce(F.sum("n_terms"), F.lit(0)).cast("long").alias("r"))


def search_bound(p: Params, n_docs, share: float = 1.0) -> str:
    """Ranks below this keep the matrix scan cheaper than `share` chains of the class."""
    return f"((({num(share)} * {num(p.t_rand)} * ceil(df * 1e0 / {p.record})) - {num(p.t_rand)} + {num(p.t_seq)}) * {p.bits * p.page} / ({num(p.t_seq)} * {n_docs}))"


def cutoff_search(spec: DataFrame, n_docs: int, p: Params, share: float = 1.0) -> DataFrame:
    """Largest rank up to which scanning the matrix is faster than the chain of the last frequent
    term (share = 1), or than the chains of the frequent terms that a query shares a scan for."""
    last = F.least("r_hi", F.expr(f"ceil({search_bound(p, n_docs, share)}) - 1").cast("long"))
    return spec.where(last >= F.col("r_lo")).agg(F.coalesce(F.max(last), F.lit(0)).cast("long").alias("r"))


def shared_terms(p: Params) -> float:
    """Mean number of frequent terms among queries of c terms that have one."""
    return p.c * p.q / (1 - (1 - p.q) ** p.c)


def cutoff_multi(spec: DataFrame, n_docs: int, p: Params) -> DataFrame:
    return cutoff_search(spec, n_docs, p, shared_terms(p))


def cutoff_from_sample(sample_spec: DataFrame, sampled: int, n_docs: int, p: Params) -> DataFrame:
    """Static cut-off with frequencies of a sample scaled to the collection."""
    scaled = sample_spec.withColumn("df", F.col("df") * F.lit(n_docs) / F.lit(sampled))
    return cutoff_by_frequency(scaled, n_docs, p, "static")


def best_record_size(spec: DataFrame, p: Params, largest: int = 16) -> DataFrame:
    """(s, bytes) of chained postings for every record size; the best has the fewest bytes."""
    sizes = spec.sparkSession.range(1, largest + 1).select(F.col("id").alias("s"))
    return spec.crossJoin(F.broadcast(sizes)).groupBy("s").agg(
        F.sum(F.expr(f"(s + 1) * {p.pointer} * ceil(df * 1e0 / s) * n_terms")).cast("long").alias("bytes")
    )


def marginal_saving(spec: DataFrame, n_docs: int, p: Params) -> DataFrame:
    """Per class: bytes that marking one of its terms saves, and all terms down to it."""
    gain = F.expr(f"{p.pointer} * df - {n_docs} * 1e0 / {p.bits}").cast("double")
    rows = spec.withColumn("gain", gain)
    total = F.sum(F.col("gain") * F.col("n_terms")).over(Window.orderBy(F.desc("df")))
    return rows.select("df", "n_terms", F.round("gain", 6).alias("gain"), F.round(total, 6).alias("total_gain"))


def dominance(spec: DataFrame, n_docs: int, p: Params, r: int, env: str) -> DataFrame:
    """Number of frequent terms that the hybrid answers more slowly than the plain index."""
    if env == "static":
        hybrid, plain = f"{n_docs} * 1e0 / {p.bits * p.page}", f"ceil(df * {p.pointer} * 1e0 / {p.page})"
    else:
        hybrid = f"{num(p.t_rand)} - {num(p.t_seq)} + {num(p.t_seq)} * {n_docs} * {r} * 1e0 / {p.bits * p.page}"
        plain = f"{num(p.t_rand)} * ceil(df * 1e0 / {p.record})"
    inside = F.greatest(F.lit(0), F.least("r_hi", F.lit(r)) - F.col("r_lo") + 1)
    return spec.agg(F.coalesce(F.sum(F.when(F.expr(f"{hybrid} > {plain}"), inside)), F.lit(0)).cast("long").alias("violations"))


def sweep(spec: DataFrame, n_docs: int, p: Params, ranks: DataFrame, names: tuple) -> DataFrame:
    return measures(spec, ranks, n_docs, p, names)


def choose(swept: DataFrame, weights: dict[str, float]) -> DataFrame:
    """Row of the smallest weighted sum of measures, each over its mean in the sweep."""
    means = swept.agg(*(F.avg(n).alias(f"m_{n}") for n in weights))
    score = sum(F.lit(w) * F.col(n) / F.col(f"m_{n}") for n, w in weights.items())
    return swept.crossJoin(F.broadcast(means)).withColumn("score", F.round(score, 9)).orderBy("score", "r").limit(1).select("r", "score", *weights)
