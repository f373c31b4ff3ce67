"""Repeated passages by a sparse suffix array.

A passage is a run of `width` words or more that occurs twice, in one text or in two.

1. Of every text only the suffixes are retained that begin at a minimiser: in each window of
   `width` words the position whose k-word gram has the smallest hash. Equal windows select
   equal positions, so no repeated passage is without a retained suffix (about one word in
   twenty is retained).
2. Suffixes whose gram occurs once in the corpus cannot belong to a repeat and go.
3. Each suffix left is extended to the left and to the right: it stands for the windows of
   `width` words that selected it. The windows are sorted by a 96-bit digest of their words, and
   equal neighbours are a repeat; a longer passage is a run of consecutive windows. (Among 10^12
   distinct windows no two digests are expected to be equal.)
4. Windows with an equal one earlier in the order (doc_id, position) are merged to maximal
   spans. Grams that a great many texts share take a pre-aggregated path instead of the sort.

Texts equal as a whole are found by digest first: all but the one of smallest id are one span.

Defined results: null and empty texts and texts of fewer than `width` words have no spans. Words
are maximal runs without ASCII white space, compared as they are. Rows without doc_id are left
out of the search (`without_repeats` keeps them unchanged). Of a doc_id's rows only the one of
smallest text digest is searched; equal rows are treated alike. Other columns are not read.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.llm.common import WordHashes, mixed, partitions, release, save, with_representatives

GRAM = 8
HOT = 200_000  # occurrences from which a gram's windows are pre-aggregated
BATCH = 100_000  # windows that are handed on at a time
SPANS = "array<struct<start:int,stop:int,first_doc_id:bigint>>"
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_C = np.uint64(0xD6E8FEB86659FD93)


def run_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of k words, by doubling."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, at, size, level = None, 0, 1, h
    while True:
        if k & size:
            part = level[at : at + n]
            out = part if out is None else mixed(out * _C + part)
            at += size
        size *= 2
        if size > k:
            return mixed(out + np.uint64(k))
        half = size // 2
        level = mixed(level[:-half] * _C + level[half:])


def more_bits(h: np.ndarray, k: int) -> np.ndarray:
    """32 further bits of every run's digest, from other mixtures of its words."""
    return (run_hashes(mixed(h ^ _C), k) >> np.uint64(32)).astype(np.uint32).view(np.int32)


def minimisers(h: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """The grams' hashes, and for every window of `width` words the (first) position it selects: the
    least of two overlapping runs of the greatest power of two, so that memory is linear in the text."""
    g = run_hashes(h, gram)
    span = width - gram + 1
    n = len(g) - span + 1
    if n <= 0:
        return g, np.zeros(0, np.int64)
    at, size = np.arange(len(g)), 1
    while size < span:
        step = min(size, span - size)
        left, right = at[:-step], at[step:]
        at = np.where(g[right] < g[left], right, left)
        size += step
    return g, at


def _words(text: str) -> list[bytes]:
    return text.encode().split()


def _seeds(width: int, gram: int):
    def seeds(batches):
        release()
        hashes = WordHashes()
        for pdf in batches:
            rows = []
            for doc_id, fp, text in zip(pdf.doc_id, pdf.fp, pdf.text, strict=True):
                words = _words(text)
                if len(words) >= width:
                    g, at = minimisers(hashes.of(words), width, gram)
                    at = np.unique(at)
                    rows.append((doc_id, fp, len(words), g[at].view(np.int64), at.astype(np.int32)))
            yield pd.DataFrame(rows, columns=["doc_id", "fp", "n", "grams", "at"])

    return seeds


def _windows(width: int, gram: int):
    """The windows of the retained suffixes `at` of each text."""

    def frame(out: list[tuple]) -> pd.DataFrame:
        sizes = [len(x[1]) for x in out]
        columns = dict(zip(("window", "more", "pos", "hot"), map(np.concatenate, zip(*(x[1:] for x in out), strict=True)), strict=True))
        return pd.DataFrame(columns | {"doc_id": np.repeat([x[0] for x in out], sizes)})[["window", "more", "doc_id", "pos", "hot"]]

    def windows(batches):
        release()
        hashes = WordHashes()
        for pdf in batches:
            out, held = [], 0
            for doc_id, text, at, hot in zip(pdf.doc_id, pdf.text, pdf["at"], pdf.hot, strict=True):
                h = hashes.of(_words(text))
                _, chosen = minimisers(h, width, gram)
                at, hot = np.asarray(at), np.asarray(hot, bool)
                kept = np.flatnonzero(np.isin(chosen, at))
                digest, more = run_hashes(h, width)[kept].view(np.int64), more_bits(h, width)[kept]
                out.append((doc_id, digest, more, kept.astype(np.int32), np.isin(chosen[kept], at[hot])))
                held += len(kept)
                if held >= BATCH:
                    yield frame(out)
                    out, held = [], 0
            if out:
                yield frame(out)

    return windows


def _neighbours(batches):
    """Of windows sorted by (window, more, doc_id, pos): those equal to the one before, with the first
    document of their run. The head of the last run passes from batch to batch. A row equal to
    its run's head in all three is the head again (a repeated row), not a repeat."""
    last, head = None, (0, 0)
    for pdf in batches:
        if not len(pdf):
            continue
        w, more, docs, pos = (pdf[c].to_numpy() for c in ("window", "more", "doc_id", "pos"))
        start = np.append((w[0], more[0]) != last, (w[1:] != w[:-1]) | (more[1:] != more[:-1]))
        run = np.cumsum(start)
        first = np.append(head[0], docs[start])[run]
        first_pos = np.append(head[1], pos[start])[run]
        last, head = (w[-1], more[-1]), (first[-1], first_pos[-1])
        keep = (docs != first) | (pos != first_pos)
        yield pd.DataFrame({"doc_id": docs[keep], "pos": pos[keep], "first_doc_id": first[keep]})


def _merge(width: int):
    """Of the windows of each text, as sorted `pos` and the documents `first`, the maximal spans. The
    arrays stay arrays: an object per window would take some hundred bytes each."""

    def merge(batches):
        release()
        for pdf in batches:
            rows = []
            for doc_id, pos, first in zip(pdf.doc_id, pdf.pos, pdf["first"], strict=True):
                pos = np.asarray(pos)
                new = np.flatnonzero(np.diff(pos) > width) + 1
                begin, end = np.append(0, new), np.append(new, len(pos)) - 1
                spans = zip(pos[begin].tolist(), (pos[end] + width).tolist(), np.asarray(first)[begin].tolist(), strict=True)
                rows.append((doc_id, [dict(zip(("start", "stop", "first_doc_id"), x, strict=True)) for x in spans]))
            yield pd.DataFrame(rows, columns=["doc_id", "spans"])

    return merge


def _based(docs: DataFrame) -> DataFrame:
    """The texts by doc_id, other columns in `rest`: search and removal share this exchange."""
    parts = partitions(docs.sparkSession)
    rest = [F.col(c) for c in docs.columns if c not in ("doc_id", "text")]
    present = docs.where("doc_id is not null and text is not null")
    return present.select("doc_id", "text", F.md5("text").alias("fp"), F.struct(F.lit(0).alias("_"), *rest).alias("rest")).repartition(parts, "doc_id")


def repeated_spans(docs: DataFrame, width: int = 50, gram: int = GRAM, hot: int = HOT, based: DataFrame | None = None) -> DataFrame:
    """doc_id, fp (digest of the text searched) and spans: word positions [start, stop) whose
    words occur earlier, with the document of that occurrence. Only documents with spans."""
    if not gram <= width:
        raise ValueError("a gram must fit into the width")
    parts = partitions(docs.sparkSession)
    present = docs.where("doc_id is not null and text is not null").select("doc_id", "text", F.md5("text").alias("fp"))
    seeds = save(
        present.mapInPandas(_seeds(width, gram), "doc_id long, fp string, n int, grams array<long>, at array<int>")
    )
    ids = seeds.groupBy("doc_id").agg(F.min(F.struct("fp", "n")).alias("x")).select("doc_id", "x.*")
    ids = with_representatives(ids)
    copies = ids.where("doc_id <> rep").select(
        "doc_id", "fp", F.expr(f"cast(array(struct(0 as start, n as stop, rep as first_doc_id)) as {SPANS})").alias("spans")
    )
    reps = ids.where("doc_id = rep").select("doc_id", "fp")
    suffixes = (
        seeds.join(reps, ["doc_id", "fp"])
        .dropDuplicates(["doc_id"])
        .select("doc_id", F.explode(F.arrays_zip("grams", "at")).alias("s"))
        .select("doc_id", F.col("s.grams").alias("gram"), "s.at")
    )
    # As a table of its own, so that the join below can split the partitions of frequent grams.
    counts = save(suffixes.groupBy("gram").agg(F.count("*").alias("c")).where("c > 1"))
    retained = (
        suffixes.join(counts, "gram")
        .groupBy("doc_id")
        .agg(F.collect_list("at").alias("at"), F.collect_list(F.col("c") > hot).alias("hot"))
        .join(reps.select("doc_id", F.col("fp").alias("rep_fp")), "doc_id")
    )
    windows = (
        (_based(docs) if based is None else based)
        .join(retained, "doc_id")
        .where("fp = rep_fp")
        .mapInPandas(_windows(width, gram), "window long, more int, doc_id long, pos int, hot boolean")
    )
    found = (
        windows.where("not hot")
        .repartition(parts, "window")
        .sortWithinPartitions("window", "more", "doc_id", "pos")
        .select("window", "more", "doc_id", "pos")
        .mapInPandas(_neighbours, "doc_id long, pos int, first_doc_id long")
    )
    if not counts.where(F.col("c") > hot).isEmpty():
        crowd = windows.where("hot")
        first = crowd.groupBy("window", "more").agg(F.min(F.struct("doc_id", "pos")).alias("first"))
        found = found.union(
            crowd.join(first, ["window", "more"])
            .where("doc_id <> first.doc_id or pos <> first.pos")
            .select("doc_id", "pos", "first.doc_id")
        )
    return (
        found.groupBy("doc_id")
        .agg(F.sort_array(F.collect_set(F.struct("pos", "first_doc_id"))).alias("found"))
        .select("doc_id", "found.pos", F.col("found.first_doc_id").alias("first"))
        .mapInPandas(_merge(width), f"doc_id long, spans {SPANS}")
        .join(reps, "doc_id")
        .select("doc_id", "fp", "spans")
        .union(copies)
    )


def _cut(text: str, spans) -> str:
    """The text without the words of the spans and the white space after them."""
    starts = [m.start() for m in _WORD.finditer(text)] + [len(text)]
    out, at = [], 0
    for x in spans:
        out.append(text[at : starts[x["start"]]])
        at = starts[x["stop"]]
    return "".join([*out, text[at:]])


def without_repeats(docs: DataFrame, width: int = 50, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """The documents, columns as given, without the words of their repeated spans; documents of
    which no word is left are dropped. Rows that were not searched stay as they are."""
    based = _based(docs)
    spans = repeated_spans(docs, width, gram, hot, based).select("doc_id", F.col("fp").alias("span_fp"), "spans")

    def cut(batches):
        release()
        for pdf in batches:
            pdf["text"] = [_cut(t, s) if s is not None else t for t, s in zip(pdf.text, pdf.spans, strict=True)]
            yield pdf[["doc_id", "text", "rest", "spans"]]

    joined = based.join(spans, "doc_id", "left").withColumn("spans", F.when(F.col("fp") == F.col("span_fp"), F.col("spans")))
    kept = joined.drop("span_fp", "fp")
    kept = kept.mapInPandas(cut, kept.select("doc_id", "text", "rest", "spans").schema)
    kept = kept.where(r"spans is null or text rlike '[^\\x20\\x09-\\x0D]'")
    inner = [F.col(f"rest.`{c}`").alias(c) if c not in ("doc_id", "text") else F.col(c) for c in docs.columns]
    return kept.select(*inner).union(docs.where("doc_id is null or text is null"))
