import re

import numpy as np

from skewindex.llm import suffix_dedup as sd

SCHEMA = "doc_id long, text string, spans string, n_chars long"


def brute(rows, width):
    """doc_id -> word positions covered by a window that occurs earlier in (doc_id, position)."""
    seen, out = {}, {}
    for doc_id, text in sorted({r for r in rows if r[0] is not None and r[1] is not None}):
        words = re.findall(r"[^\x20\x09-\x0D]+", text)
        for i in range(len(words) - width + 1):
            w = tuple(words[i : i + width])
            if seen.setdefault(w, (doc_id, i)) != (doc_id, i):
                out.setdefault(doc_id, set()).update(range(i, i + width))
    return out


def covered(spans):
    return {r.doc_id: {p for s in r.spans for p in range(s.start, s.stop)} for r in spans.collect()}


def test_equals_brute_force_on_documents(spark, data_dir):
    docs = spark.read.parquet(f"{data_dir}/documents.parquet")
    want = brute([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()], 50)
    assert covered(sd.repeated_spans(docs)) == want
    assert covered(sd.repeated_spans(docs, hot=3)) == want


def sample():
    rng = np.random.default_rng(3)
    fresh = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 10**7, n))
    passage, other = fresh(60), fresh(20)
    rows = [(0, None), (1, ""), (2, " "), (3, fresh(10)), (4, fresh(10)), (None, passage)]
    rows += [(10 + i, f"{fresh(int(rng.integers(0, 90)))}\n{passage}\t {fresh(int(rng.integers(0, 90)))}") for i in range(40)]
    rows += [(60, f"{other} {passage} {other} {passage}"), (61, "a " * 300), (62, "b"), (63, "b")]
    same = fresh(200)
    rows += [(70 + i, same) for i in range(30)] + [(70, same), (101, same[: len(same) // 2]), (102, f"{fresh(7)} {same} {fresh(9)}")]
    rows += [(103, " ".join(passage.split()[5:55])), (104, " ".join(passage.split()[:49]))]
    return rows


def test_edges_and_removal(spark):
    rows = sample()
    docs = spark.createDataFrame([(a, b, "clash", 1) for a, b in rows], SCHEMA)
    want = brute(rows, 50)
    for hot in (5, 10**6):
        assert covered(sd.repeated_spans(docs, hot=hot)) == want
    kept = sd.without_repeats(docs)
    assert kept.columns == docs.columns
    left = {}
    for r in kept.collect():
        left.setdefault(r.doc_id, set()).add(r.text)
    for doc_id, text in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
        gone = want.get(doc_id, set())
        if gone and len(gone) == len(words):
            assert doc_id not in left
        elif text and doc_id is not None:
            assert [w for i, w in enumerate(words) if i not in gone] in [x.split() for x in left[doc_id]]
    assert left[None] and left[0] == {None} and left[1] == {""}
    assert not brute([(d, t) for d, x in left.items() if d is not None for t in x], 50)


def test_empty_and_short_tables(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert sd.repeated_spans(none).collect() == [] and sd.without_repeats(none).collect() == []


def test_run_hashes_depend_on_the_run_only():
    h = np.random.default_rng(1).integers(0, 2**63, 300).astype(np.uint64)
    for k in (1, 2, 7, 8, 43, 50, 300):
        got = sd.run_hashes(np.concatenate([h[5:], h]), k)
        assert len(got) == 595 - k + 1
        assert got[295] == sd.run_hashes(h[:k], k)[0]
    assert len(sd.run_hashes(h, 301)) == 0


def test_equal_64_bits_are_no_repeat():
    """Windows that share the first 64 bits of their digest are told apart by the others."""
    import pandas as pd

    rows = [(5, 1, 1, 0), (5, 1, 2, 0), (5, 2, 3, 0), (5, 2, 3, 9), (6, 2, 4, 0)]
    frame = pd.DataFrame(rows, columns=["window", "more", "doc_id", "pos"])
    for cut in range(6):  # wherever a batch ends
        got = pd.concat(sd._neighbours([frame[:cut], frame[cut:]]))
        assert [tuple(x) for x in got[["doc_id", "pos", "first_doc_id"]].to_numpy().tolist()] == [(2, 0, 1), (3, 9, 3)]


def test_further_bits_are_independent():
    h = np.random.default_rng(1).integers(0, 2**63, 20_000).astype(np.uint64)
    more = sd.more_bits(h, 50).astype(np.int64) & 0xFFFF
    main = (sd.run_hashes(h, 50) & np.uint64(0xFFFF)).astype(np.int64)
    assert abs(np.corrcoef(more, main)[0, 1]) < 0.03 and len(np.unique(sd.more_bits(h, 50))) > 19_900


def test_minimisers_are_the_first_smallest_and_take_linear_memory():
    import tracemalloc

    rng = np.random.default_rng(5)
    for n, kinds, width, gram in ((0, 9, 50, 8), (49, 9, 50, 8), (50, 9, 50, 8), (400, 2**60, 50, 8), (400, 1, 50, 8), (60, 3, 8, 8), (300, 4, 9, 2)):
        g, at = sd.minimisers(rng.integers(0, kinds, n).astype(np.uint64), width, gram)
        span = width - gram + 1
        assert at.tolist() == [i + int(np.argmin(g[i : i + span])) for i in range(max(0, n - width + 1))]
    tracemalloc.start()
    sd.minimisers(rng.integers(0, 2**63, 10**6).astype(np.uint64), 50, 8)
    assert tracemalloc.get_traced_memory()[1] < 100 * 10**6
    tracemalloc.stop()
