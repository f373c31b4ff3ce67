"""The cost model: bytes and milliseconds of the plain and the hybrid index, static and dynamic.

Everything is computed from the frequency spectrum (a few thousand rows) and a cut-off rank.
Time is kept as a ledger: every step is a number of random and of sequential accesses, priced by
the device. Expressions are plain SQL arithmetic over columns, so that they run in any engine.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skewindex.params import Params

# Sums over the spectrum inside the cut-off r ("in" is the number of a class's terms within r).
CLASS_SUMS = {
    "v": "sum(n_terms)",
    "inc": "sum(df * n_terms)",
    "inc_f": "sum(df * inside)",
    "lists": "sum(ceil(df * {pointer} * 1e0 / {page}) * n_terms)",
    "lists_f": "sum(ceil(df * {pointer} * 1e0 / {page}) * inside)",
    "chain": "sum(ceil(df * 1e0 / {record}) * n_terms)",
    "chain_f": "sum(ceil(df * 1e0 / {record}) * inside)",
}
INSIDE = "greatest(0, least(r_hi, r) - r_lo + 1)"


def num(x: float) -> str:
    """A literal that every engine reads as a double."""
    return f"{float(x)!r}e0"


def _over(a: str, b: str) -> str:
    return f"(case when {b} > 0 then {a} * 1e0 / {b} else 0e0 end)"


def space_measures(p: Params) -> dict[str, str]:
    """Bytes; columns v, inc, inc_f, chain, chain_f, n_docs, r."""
    matrix = f"n_docs * r * 1e0 / {p.bits}"
    dictionary = f"{p.word + 1 + p.pointer} * v * 1e0"
    chained = (p.record + 1) * p.pointer
    return {
        "dictionary_static": f"{dictionary} / {num(p.fill_static)}",
        "postings_static": f"{p.pointer} * inc * 1e0",
        "postings_frequent_static": f"{p.pointer} * inc_f * 1e0",
        "bitmap": matrix,
        "plain_static": f"{dictionary} / {num(p.fill_static)} + {p.pointer} * inc",
        "hybrid_static": f"{dictionary} / {num(p.fill_static)} + {p.pointer} * (inc - inc_f) + {matrix}",
        "saved_static": f"{p.pointer} * inc_f - {matrix}",
        "dictionary_dynamic": f"{dictionary} / {num(p.fill_dynamic)}",
        "postings_dynamic": f"{chained} * chain * 1e0",
        "plain_dynamic": f"{dictionary} / {num(p.fill_dynamic)} + {chained} * chain",
        "hybrid_dynamic": f"{dictionary} / {num(p.fill_dynamic)} + {chained} * (chain - chain_f) + {matrix}",
    }


def ledger(p: Params) -> dict[str, tuple[str, str]]:
    """Step -> (random, sequential accesses) as expressions."""
    pages = lambda x: f"ceil({x})" if p.ceil_slices else f"({x})"
    page_bits = p.bits * p.page
    near = 1 - p.adjacent
    return {
        "probe": (f"{p.levels}", "0"),
        "list_frequent": ("1", f"{_over('lists_f', 'r')} - 1"),
        "list_rare": ("1", f"{_over('(lists - lists_f)', '(v - r)')} - 1"),
        "slice": ("1", f"{pages(f'n_docs * 1e0 / {page_bits}')} - 1"),
        "chain_frequent": (f"{_over('chain_f', 'r')} * {num(near)}", "0"),
        "chain_rare": (f"{_over('(chain - chain_f)', '(v - r)')} * {num(near)}", "0"),
        "matrix": ("1", f"{pages(f'n_docs * r * 1e0 / {page_bits}')} - 1"),
        "append": ("1", f"ceil(r * 1e0 / {page_bits}) - 1"),
        "update_tail": ("2", "0"),
    }


def time_measures(p: Params) -> dict[str, str]:
    """Milliseconds; columns as for space_measures."""
    cost = {k: f"(({a}) * {num(p.t_rand)} + ({b}) * {num(p.t_seq)})" for k, (a, b) in ledger(p).items()}
    mix = lambda freq, rare: f"({num(p.q)} * {freq} + {num(1 - p.q)} * {rare})"
    one = {k: f"({cost['probe']} + {cost[k]})" for k in ("list_frequent", "list_rare", "slice", "chain_frequent", "chain_rare", "matrix")}
    vf, vr, vd = "(inc_f * 1e0 / n_docs)", "((inc - inc_f) * 1e0 / n_docs)", "(inc * 1e0 / n_docs)"
    walk = lambda step: f"({cost[step]} + {num(p.t_rand)})"
    t1 = {
        "t1_plain_static": mix(one["list_frequent"], one["list_rare"]),
        "t1_hybrid_static": mix(one["slice"], one["list_rare"]),
        "t1_plain_dynamic": mix(one["chain_frequent"], one["chain_rare"]),
        "t1_hybrid_dynamic": mix(one["matrix"], one["chain_rare"]),
    }
    return {
        "t1_freq_plain_static": one["list_frequent"],
        "t1_freq_hybrid_static": one["slice"],
        "t1_rare_static": one["list_rare"],
        "t1_freq_plain_dynamic": one["chain_frequent"],
        "t1_freq_hybrid_dynamic": one["matrix"],
        "t1_rare_dynamic": one["chain_rare"],
        **t1,
        "tc_plain_static": f"{p.c} * {t1['t1_plain_static']}",
        "tc_hybrid_static": f"{p.c} * {t1['t1_hybrid_static']}",
        "tc_plain_dynamic": f"{p.c} * {t1['t1_plain_dynamic']}",
        # One pass over the matrix serves all frequent terms of a query.
        "tc_hybrid_dynamic": f"{p.c} * {cost['probe']} + {num(1 - (1 - p.q) ** p.c)} * {cost['matrix']} + {num((1 - p.q) * p.c)} * {cost['chain_rare']}",
        "insert_plain_walk": f"{vd} * {cost['probe']} + {vf} * {walk('chain_frequent')} + {vr} * {walk('chain_rare')} + {num(p.t_new)}",
        "insert_plain_tail": f"{vd} * ({cost['probe']} + {cost['update_tail']}) + {num(p.t_new)}",
        "insert_hybrid_walk": f"{vd} * {cost['probe']} + {cost['append']} + {vr} * {walk('chain_rare')} + {num(p.t_new)}",
        "insert_saved_tail": f"{vf} * {cost['update_tail']} - {cost['append']}",
        "insert_hybrid_tail": f"{vd} * {cost['probe']} + {cost['append']} + {vr} * {cost['update_tail']} + {num(p.t_new)}",
    }


def class_sums(spec: DataFrame, ranks: DataFrame, n_docs: int, p: Params) -> DataFrame:
    """Per cut-off r of `ranks`: the sums of the spectrum that all measures need."""
    joined = spec.crossJoin(F.broadcast(ranks.select("r"))).withColumn("inside", F.expr(INSIDE))
    sums = [F.expr(e.format(**p.literals())).cast("long").alias(k) for k, e in CLASS_SUMS.items()]
    return joined.groupBy("r").agg(*sums).withColumn("n_docs", F.lit(n_docs))


def measures(spec: DataFrame, ranks: DataFrame, n_docs: int, p: Params, names: tuple = ()) -> DataFrame:
    """A row per cut-off with the measures named (all if none is named)."""
    every = space_measures(p) | time_measures(p)
    chosen = names or tuple(every)
    return priced(class_sums(spec, ranks, n_docs, p), p, chosen)


def priced(sums: DataFrame, p: Params, names: tuple) -> DataFrame:
    every = space_measures(p) | time_measures(p)
    return sums.select("r", *(F.round(F.expr(every[n]).cast("double"), 6).alias(n) for n in names))


def sums_sql(p: Params, ranks_sql: str) -> str:
    """The same sums as SQL over relations spec and n(n_docs), for checks in another engine."""
    cols = ", ".join(f"CAST({e.format(**p.literals())} AS BIGINT) AS {k}" for k, e in CLASS_SUMS.items())
    return f"SELECT r, {cols}, any_value(n_docs) AS n_docs FROM (SELECT spec.*, g.r, {INSIDE} AS inside, n.n_docs FROM spec, ({ranks_sql}) g, n) GROUP BY r"


def measures_sql(p: Params, names: tuple, sums: str) -> str:
    every = space_measures(p) | time_measures(p)
    return f"SELECT r, {', '.join(f'round(CAST({every[n]} AS DOUBLE), 6) AS {n}' for n in names)} FROM ({sums})"


def per_term(freq: DataFrame, n_docs: int, p: Params) -> DataFrame:
    """Single-term times, space gained and insertion gained by marking each term frequent."""
    page_bits = p.bits * p.page
    lists = f"ceil(df * {p.pointer} * 1e0 / {p.page})"
    return freq.select(
        "term",
        "df",
        F.expr(f"round({p.levels} * {num(p.t_rand)} + {num(p.t_rand)} + ({lists} - 1) * {num(p.t_seq)}, 6)").cast("double").alias("t1_static"),
        F.expr(f"round(({p.levels} + ceil(df * 1e0 / {p.record})) * {num(p.t_rand)}, 6)").cast("double").alias("t1_dynamic"),
        F.expr(f"round({p.pointer} * df - {n_docs} * 1e0 / {p.bits}, 6)").cast("double").alias("space_gain"),
        F.expr(f"round(2e0 * df * {num(p.t_rand)} / {n_docs} - {num(p.t_seq)} * 1e0 / {page_bits}, 6)").cast("double").alias("insert_gain"),
    )


def list_pages(lexicon: DataFrame, p: Params, align: bool) -> DataFrame:
    """(term, term_id, df, pages) that reading a term's list touches. Aligned: a list longer than a page starts at a page's
    beginning; otherwise lists follow each other in the dictionary's order. Running offsets are summed
    in two levels, so that no task orders the whole dictionary."""
    size = (F.col("df") * p.pointer).alias("bytes")
    rows = lexicon.select("term", "term_id", "df", size, F.floor(F.col("term_id") / 65536).alias("block"))
    if align:
        return rows.select("term", "term_id", "df", F.ceil(F.col("bytes") / p.page).alias("pages"))
    whole = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)  # a row per 65,536 terms
    blocks = rows.groupBy("block").agg(F.sum("bytes").alias("total"))
    blocks = blocks.select("block", F.coalesce(F.sum("total").over(whole), F.lit(0)).alias("base"))
    before = Window.partitionBy("block").orderBy("term_id").rowsBetween(Window.unboundedPreceding, -1)
    at = rows.withColumn("in_block", F.coalesce(F.sum("bytes").over(before), F.lit(0))).join(F.broadcast(blocks), "block")
    start = F.col("base") + F.col("in_block")
    return at.select("term", "term_id", "df", (F.floor((start + F.col("bytes") - 1) / p.page) - F.floor(start / p.page) + 1).alias("pages"))


def term_length(freq: DataFrame) -> DataFrame:
    """Mean bytes of a term over the dictionary and over the text's words, in place of an assumed length."""
    size = F.octet_length("term").cast("long")
    return freq.agg(F.avg(size).alias("in_dictionary"), (F.sum(size * F.col("tf")) / F.sum("tf")).alias("in_text"))


def saving(plain: str, hybrid: str) -> dict[str, str]:
    """Both readings of a saving: over the hybrid, and as a share of the plain index."""
    return {"over_hybrid": f"{plain} / {hybrid} - 1", "share": f"1 - {hybrid} / {plain}"}
