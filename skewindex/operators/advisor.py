"""From a sample to a design: noise words, record size, cut-offs, and a choice between them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.functions.text import drop_noise
from skewindex.operators import cutoff, statistics
from skewindex.params import Params

POLICIES = ("static", "safe", "multi", "space", "insert")


def policy_cutoff(spec: DataFrame, n_docs: int, p: Params, policy: str) -> DataFrame:
    """(r): static optimum; safe (no single-term search slower than the plain index); shared scans of
    multi-term queries; least space; least insertion time."""
    if policy == "safe":
        return cutoff.cutoff_search(spec, n_docs, p)
    if policy == "multi":
        return cutoff.cutoff_multi(spec, n_docs, p)
    return cutoff.cutoff_by_frequency(spec, n_docs, p, policy)


def advise(sample: DataFrame, n_docs: int, p: Params, noise: int = 128) -> DataFrame:
    """All steps on a sample of documents (doc_id, text) of a collection of n_docs: a row per policy
    with the share of documents from which a term is frequent, its rank in the sample, and the best
    record size. Shares carry over from sample to collection, ranks do so only roughly."""
    counts = statistics.term_counts(sample)
    counts = drop_noise(counts, statistics.noise_by_rank(counts, noise))
    sampled = sample.count()
    spec = statistics.spectrum(counts).persist()
    size = cutoff.best_record_size(spec, p).orderBy("bytes", "s").first().s
    p = p.with_(record=size)
    rows = []
    for policy in POLICIES:
        r = policy_cutoff(spec, sampled, p, policy).first().r
        least = spec.where(F.col("r_lo") <= r).agg(F.min("df")).first()[0] if r else None
        rows.append((policy, r, None if least is None else least / sampled, size, n_docs))
    spec.unpersist()
    return sample.sparkSession.createDataFrame(rows, "policy string, r long, share double, record int, n_docs long")


def measured_query_mix(log: DataFrame, ranked: DataFrame, r: int) -> DataFrame:
    """(q, terms): share of a query log's term uses that are frequent; unknown terms are rare."""
    known = log.join(ranked.select("term", "rnk"), "term", "left")
    return known.agg(F.avg(F.coalesce((F.col("rnk") <= r).cast("int"), F.lit(0))).alias("q"), F.count("*").alias("terms"))


def weighted_list_pages(log: DataFrame, ranked: DataFrame, p: Params) -> DataFrame:
    """(pages): mean list pages of a query term under the log's own distribution."""
    known = log.join(ranked.select("term", "df"), "term")
    return known.agg(F.avg(F.expr(f"ceil(df * {p.pointer} * 1e0 / {p.page})")).alias("pages"))
