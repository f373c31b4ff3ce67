"""Exact n-gram Jaccard self-join by size: small sets enumerate subsets, large sets scan lists.

Outline, for sets of distinct k-word shingles and a threshold t = num/den:

1. Documents of equal text collapse to the one of smallest id.
2. The texts are dealt into blocks by id. Every block sends its distinct shingle hashes to
   hash shards and gets back how many documents of the corpus hold each (a round trip of
   compressed pieces, no row per shingle). A global order, rarest shingle first, follows.
3. In that order a set can only reach t with a partner that shares one of its first
   ``n - ceil(t n) + 1`` shingles, and a shingle that only one document holds cannot be
   shared: most sets of a clean corpus emit nothing and leave here.
4. Small sets, up to a boundary size, emit all their subsets of the smallest overlap that a
   partner of each admissible size needs; equal subsets mean a pair. Larger sets (and those
   small sets within reach of a larger one) emit the repeated shingles of their prefix into
   inverted lists. The boundary minimises rows emitted plus list entries scanned, measured
   from the counts of step 2.
5. In each list every member is first compared with the list's member of fewest rare
   shingles (a star, linear in the list). Members that are linked with it need no comparison
   among each other; only the other pairs are enumerated, under size and position bounds.
6. Every candidate is verified on the whole sets; links become components.

Defined results: a null or empty text, or one of white space only, has an empty set, no link and
its own component. A text of fewer than k words is one shingle. Rows without doc_id cannot be
named and are left out; a doc_id that occurs several times counts once, with the text of
smallest md5. Other columns are ignored.
"""

from __future__ import annotations

from itertools import combinations
from math import ceil, comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.llm.common import (
    WordHashes,
    block_bytes,
    block_of,
    components,
    gram_hashes,
    mixed,
    partitions,
    release,
    save,
    shard_count,
    squeeze,
    unsqueeze,
    with_representatives,
)

BITS = 48  # of a shingle's hash that identify it while counting; sets are compared by all 64
SMALLEST_ENUMERATED, LARGEST_ENUMERATED = 0, 32  # limits of the boundary's search
MAX_SUBSETS = 600  # of one set of the largest size that may be enumerated


def overlap_needed(n: int, m: int, num: int, den: int) -> int:
    """Least intersection of sets of n and m elements with den * |and| >= num * |or|."""
    return -(-num * (n + m) // (num + den))


def shingles(text: str | None, k: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct shingle hashes of a text, A-Z folded."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    h = hashes.of(words)
    if len(words) < k:
        return mixed(gram_hashes(h, len(words)) + np.uint64(len(words)))
    return np.unique(gram_hashes(h, k))


def _block_sets(pdf: pd.DataFrame, k: int) -> list[tuple[int, np.ndarray]]:
    """(doc_id, set) of a block's representatives, in order of doc_id."""
    chosen = set(zip(pdf.doc_id[pdf.chosen], pdf.fp[pdf.chosen], strict=True))
    hashes, out = WordHashes(), {}
    for doc_id, fp, text in zip(pdf.doc_id[~pdf.chosen], pdf.fp[~pdf.chosen], pdf.text[~pdf.chosen], strict=True):
        if (doc_id, fp) in chosen and doc_id not in out:
            out[doc_id] = shingles(text, k, hashes)
    return sorted(out.items())


def _counted(sets: list[tuple[int, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct short hashes of a block and the number of its sets that hold each."""
    short = [np.unique(s >> np.uint64(64 - BITS)) for _, s in sets]
    return np.unique(np.concatenate(short), return_counts=True) if short else (np.zeros(0, np.uint64), np.zeros(0, int))


def _edges(keys: np.ndarray, shards: int) -> np.ndarray:
    """Where the pieces for each shard begin and end; shards are ranges of the hash."""
    width = np.uint64((1 << BITS) // shards + 1)
    return np.searchsorted(keys, np.arange(shards + 1, dtype=np.uint64) * width)


def _send(k: int, shards: int):
    def send(pdf: pd.DataFrame) -> pd.DataFrame:
        release()
        keys, counts = _counted(_block_sets(pdf, k))
        at = _edges(keys, shards)
        rows = [
            (s, int(pdf.block.iloc[0]), squeeze(np.diff(keys[a:b], prepend=np.uint64(0))), squeeze(counts[a:b].astype(np.uint32)))
            for s, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True))
            if b > a
        ]
        return pd.DataFrame(rows, columns=["shard", "block", "keys", "counts"])

    return send


def _answer(pdf: pd.DataFrame) -> pd.DataFrame:
    """Sums the counts of a shard over the blocks; answers each block on a logarithmic scale
    where 0 means a single document."""
    keys = [np.cumsum(unsqueeze(x, np.uint64)) for x in pdf["keys"]]
    counts = np.concatenate([unsqueeze(x, np.uint32) for x in pdf["counts"]])
    _, back = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(back, counts)[back]
    scale = np.minimum(255, np.ceil(8 * np.log2(total))).astype(np.uint8)
    ends = np.cumsum([len(x) for x in keys])
    rows = [(b, s, squeeze(x)) for b, s, x in zip(pdf.block, pdf.shard, np.split(scale, ends[:-1]), strict=True)]
    return pd.DataFrame(rows, columns=["block", "shard", "scale"])


def _order(k: int, num: int, den: int):
    def order(pdf: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        release()
        sets = _block_sets(pdf, k) if len(pdf) else []
        keys, _ = _counted(sets)
        parts = [unsqueeze(x, np.uint8) for x in answers.sort_values("shard")["scale"]]
        scale = np.concatenate(parts) if parts else np.zeros(0, np.uint8)
        if len(scale) != len(keys):
            raise RuntimeError("a block's texts changed between two reads of the input")
        rows = []
        for doc_id, s in sets:
            n = len(s)
            rare = scale[np.searchsorted(keys, s >> np.uint64(64 - BITS))]
            prefix = n - -(-num * n // den) + 1
            by = np.lexsort((s, rare))
            live = n and (n <= LARGEST_ENUMERATED or rare[by[min(prefix, n) - 1]] > 0)
            est = float(np.exp2(rare[by[:prefix]][rare[by[:prefix]] > 0] / 8.0).sum()) if n else 0.0
            rows.append((doc_id, n, s[by].view(np.int64) if live else None, int((rare == 0).sum()), est))
        return pd.DataFrame(rows, columns=["doc_id", "n", "tokens", "alone", "scan"])

    return order


def _subset_rows(n: int, num: int, den: int, limit: int) -> list[tuple[int, int, int]]:
    """(smaller size, larger size, subset size) of all pairs of sizes up to limit with an n."""
    out = []
    for m in range(max(1, ceil(num * n / den)), min(limit, n * den // num) + 1):
        lo, hi = min(n, m), max(n, m)
        if (c := overlap_needed(lo, hi, num, den)) <= lo:
            out.append((lo, hi, c))
    return out


def enumeration_rows(n: int, num: int, den: int, limit: int) -> int:
    return sum(comb(n, c) for _, _, c in _subset_rows(n, num, den, limit))


def choose_boundary(stats: list[tuple[int, int, float]], num: int, den: int) -> int:
    """The largest size to enumerate. stats: (size, sets, list entries that their prefixes
    would scan). The cost of a boundary is the subsets of the sets up to it plus the entries
    scanned by the rest."""
    best, best_cost = SMALLEST_ENUMERATED, sum(s for _, _, s in stats)
    for x in range(1, LARGEST_ENUMERATED + 1):
        if enumeration_rows(x, num, den, x) > MAX_SUBSETS:
            break
        cost = sum(
            sets * enumeration_rows(n, num, den, x) if n <= x else scan for n, sets, scan in stats
        )
        if cost <= best_cost:
            best, best_cost = x, cost
    return best


def _emit(num: int, den: int, x: int):
    def keyed(values: np.ndarray, lo: int, hi: int) -> int:
        h = gram_hashes(np.sort(values), len(values)) + np.uint64(lo * 4096 + hi)
        return int(mixed(h).view(np.int64)[0])

    def emit(batches):
        for pdf in batches:
            rows = []
            for doc_id, n, alone, tokens in zip(pdf.doc_id, pdf.n, pdf.alone, pdf.tokens, strict=True):
                t = np.asarray(tokens, np.int64).view(np.uint64)
                prefix = n - -(-num * n // den) + 1
                if alone >= prefix:  # more shingles of its own than any partner allows
                    continue
                if n <= x:
                    for lo, hi, c in _subset_rows(n, num, den, x):
                        rows += [(keyed(t[list(i)], lo, hi), False, doc_id, n, 0, alone) for i in combinations(range(alone, n), c)]
                if n * den >= num * (x + 1):  # within reach of a large set, or large itself
                    rows += [(int(t[i].view(np.int64)), True, doc_id, n, i, alone) for i in range(min(alone, n), min(prefix, n))]
            yield pd.DataFrame(rows, columns=["key", "listed", "doc_id", "n", "pos", "alone"])

    return emit


def similar_pairs(sets: DataFrame, num: int, den: int, x: int) -> DataFrame:
    """Verified links (a, b) that connect every two similar sets, directly or over a star's centre."""
    entries = sets.where("tokens is not null").mapInPandas(
        _emit(num, den, x), "key long, listed boolean, doc_id long, n int, pos int, alone int"
    )
    entries = save(entries)
    key = ["key", "listed"]
    lists = entries.groupBy(*key).agg(
        F.min(F.struct("alone", "doc_id", "n", "pos")).alias("hub"), F.count("*").alias("size")
    ).where("size > 1")
    joined = entries.join(lists, key).where("doc_id <> hub.doc_id")
    fits = (
        f"({{a}}.n * {num} <= {{b}}.n * {den}) and ({{b}}.n * {num} <= {{a}}.n * {den}) and (not {{l}} or "
        f"least({{a}}.n - {{a}}.pos, {{b}}.n - {{b}}.pos) * {num + den} >= {num} * ({{a}}.n + {{b}}.n)) and (not {{l}} or greatest({{a}}.n, {{b}}.n) > {x})"
    )
    me = joined.select(*key, "size", F.struct("doc_id", "n", "pos").alias("e"), "hub")
    star = me.where(fits.format(a="e", b="hub", l="listed")).select(
        F.least("e.doc_id", "hub.doc_id").alias("a"), F.greatest("e.doc_id", "hub.doc_id").alias("b")
    )
    linked = save(verified(star.distinct(), sets, num, den))
    # Which entries hang on their list's hub; two of them need no comparison.
    hub_link = linked.select("a", "b")
    tagged = (
        me.where("size > 2")
        .withColumn("a", F.least("e.doc_id", "hub.doc_id"))
        .withColumn("b", F.greatest("e.doc_id", "hub.doc_id"))
        .join(hub_link.withColumn("on_hub", F.lit(True)), ["a", "b"], "left")
        .select(*key, "e", F.coalesce("on_hub", F.lit(False)).alias("on_hub"))
    )
    loose = tagged.where("not on_hub")
    other = tagged.select(*key, F.col("e").alias("f"), F.col("on_hub").alias("f_on"))
    rest = (
        loose.join(other, key)
        .where("f_on or e.doc_id < f.doc_id")
        .where(fits.format(a="e", b="f", l="listed"))
        .select(F.least("e.doc_id", "f.doc_id").alias("a"), F.greatest("e.doc_id", "f.doc_id").alias("b"))
        .distinct()
        .join(linked, ["a", "b"], "left_anti")
    )
    return linked.union(verified(rest, sets, num, den))


def verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs whose whole sets reach the threshold."""
    side = sets.where("tokens is not null")
    full = pairs.join(side.select(F.col("doc_id").alias("a"), F.col("tokens").alias("ta")), "a").join(
        side.select(F.col("doc_id").alias("b"), F.col("tokens").alias("tb")), "b"
    )
    both = F.size(F.array_intersect("ta", "tb"))
    return (
        full.select("a", "b", both.alias("both"), (F.size("ta") + F.size("tb") - both).alias("either"))
        .where(f"both * {den} >= either * {num}")
        .select("a", "b")
    )


def jaccard_groups(docs: DataFrame, k: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """Per doc_id: n_shingles, component_id (smallest id reachable by links of Jaccard
    similarity >= num/den on k-word shingles) and copy_of (the smallest id of equal text)."""
    spark = docs.sparkSession
    parts = partitions(spark)
    base = docs.where("doc_id is not null").select(F.col("doc_id").cast("long"), "text", F.coalesce(F.md5("text"), F.lit("")).alias("fp"))
    narrow = save(base.select("doc_id", "fp", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("bytes")))
    total = narrow.agg(F.sum("bytes")).first()[0] or 0
    ids = narrow.groupBy("doc_id").agg(F.min("fp").alias("fp"))
    copies = save(with_representatives(ids))
    size = block_bytes(total)
    blocks, shards = total // size + 1, shard_count(total, 6_000_000)
    chosen = copies.where("doc_id = rep").select("doc_id", F.lit(None).cast("string").alias("text"), "fp", F.lit(True).alias("chosen"))
    dealt = (
        base.select("doc_id", "text", "fp", F.lit(False).alias("chosen"))
        .union(chosen)
        .withColumn("block", block_of(F.col("doc_id"), blocks))
        .repartition(parts, "block")
    )
    asked = dealt.groupBy("block").applyInPandas(_send(k, shards), "shard int, block int, keys binary, counts binary")
    answers = asked.groupBy("shard").applyInPandas(_answer, "block int, shard int, scale binary")
    sets = save(
        dealt.groupBy("block")
        .cogroup(answers.repartition(parts, "block").groupBy("block"))
        .applyInPandas(_order(k, num, den), "doc_id long, n int, tokens array<long>, alone int, scan double")
    )
    stats = (
        sets.where(f"n between 1 and {LARGEST_ENUMERATED}").groupBy("n").agg(F.count("*").alias("c"), F.sum("scan").alias("s")).collect()
    )
    x = choose_boundary([(r.n, r.c, r.s) for r in stats], num, den)
    groups = components(similar_pairs(sets, num, den, x))
    reps = sets.select(F.col("doc_id").alias("rep"), F.col("n").cast("long").alias("n_shingles")).join(
        groups.select(F.col("node").alias("rep"), "component"), "rep", "left"
    )
    return copies.join(reps, "rep").select(
        "doc_id",
        "n_shingles",
        # copies of an empty text are linked with nothing
        F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.coalesce("component", "rep")).alias("component_id"),
        F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("rep")).alias("copy_of"),
    )
