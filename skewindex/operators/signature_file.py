"""Superimposed signatures, a baseline: each term sets k bits of F in its document's signature."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewindex.functions import bits

WIDTH, PER_TERM = 1024, 4


def term_bits(term: Column, width: int, k: int) -> Column:
    """Bit positions from the hex digits of md5, so that any engine can follow."""
    digest = F.md5(term)
    return F.array(*(F.conv(F.substring(digest, 1 + 7 * i, 7), 16, 10).cast("long") % width for i in range(k)))


def build_signatures(inc: DataFrame, doc_ids: DataFrame, width: int = WIDTH, k: int = PER_TERM) -> DataFrame:
    """(doc_id, sig): width/64 words per document, zero for documents without terms."""
    spots = inc.select("doc_id", F.explode(term_bits(F.col("term"), width, k)).alias("spot"))
    parts = spots.groupBy("doc_id", F.floor(F.col("spot") / 64).cast("int").alias("j")).agg(F.bit_or(bits.bit_of(F.col("spot"))).alias("word"))
    per_doc = parts.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("j", "word"))).alias("m"))
    sig = F.expr(f"transform(sequence(0, {width // 64 - 1}), j -> coalesce(m[j], 0L))")
    return doc_ids.select("doc_id").join(per_doc, "doc_id", "left").select("doc_id", sig.alias("sig"))


def candidates(signatures: DataFrame, terms: list[str], width: int = WIDTH, k: int = PER_TERM) -> DataFrame:
    """Documents whose signature covers the query's: all matches, and false drops."""
    row = signatures.sparkSession.range(1).select(F.flatten(F.array(*(term_bits(F.lit(t), width, k) for t in terms))).alias("x")).first()
    masks: dict[int, int] = {}
    for spot in row.x:
        masks[spot // 64] = masks.get(spot // 64, 0) | 1 << spot % 64
    signed = {j: m - (1 << 64) if m >> 63 else m for j, m in masks.items()}
    return signatures.where(reduce(lambda a, b: a & b, (F.col("sig")[j].bitwiseAND(F.lit(m)) == F.lit(m) for j, m in signed.items()))).select("doc_id")


def verified(found: DataFrame, docs: DataFrame, terms: list[str]) -> DataFrame:
    from skewindex.operators.search import scan_search

    return scan_search(docs.join(found, "doc_id", "left_semi"), terms)


def expected_false_rate(terms_per_doc: float, width: int, k: int) -> float:
    """Chance that a document without a term covers its bits."""
    return (1 - (1 - 1 / width) ** (k * terms_per_doc)) ** k
