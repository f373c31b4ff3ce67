import numpy as np
import pytest
from pyspark.sql import functions as F

from skewindex.llm import cover_tree as ct
from skewindex.llm.queries import ORACLES, QUERIES
from tests.llm.helpers import oracle, rows_of


def brute(rows, k=5, every=50):
    vectors = {}
    for i, v in rows:
        if i is not None and v and all(x is not None and np.isfinite(x) for x in v):
            vectors[i] = min(vectors.get(i, v), v)
    ints = {i: [int(np.floor(256 * x)) for x in v] for i, v in vectors.items()}
    out = set()
    for q in ints:
        if q % every == 0:
            found = sorted((-sum(a * b for a, b in zip(ints[q], v, strict=True)), i) for i, v in ints.items() if i != q and len(v) == len(ints[q]))
            out |= {(q, r, i, -s) for r, (s, i) in enumerate(found[:k], 1)}
    return out


def test_equals_the_oracle(spark, data_dir):
    assert rows_of(QUERIES["op8_cover_tree"](spark, data_dir)) == oracle(ORACLES["op8_cover_tree"], data_dir)


def work_and_best(queries, query_ids, data, data_ids, k=5):
    qt, dt = ct.CoverTree(queries), ct.CoverTree(data)
    best, work = ct.dual_tree_topk(qt, queries[qt.order], query_ids[qt.order], dt, data[dt.order], data_ids[dt.order], k)
    for own, score, found in zip(best.own, best.score, best.id, strict=True):
        s = data @ queries[list(query_ids).index(own)]
        want = sorted((-x, j) for x, j in zip(s, data_ids, strict=True) if j != own)[:k]
        assert [(-x, j) for x, j in zip(score, found, strict=True)] == want
    return work


def test_prunes_clusters_and_stays_exact():
    """Bounds and scores together are well below queries x rows."""
    rng = np.random.default_rng(2)
    centres = rng.normal(size=(40, 64)) * 100
    data = np.floor(centres[rng.integers(0, 40, 4000)] + rng.normal(size=(4000, 64)) * 2)
    ids = rng.permutation(4000)
    assert work_and_best(data[:400], ids[:400], data, ids) < 0.5 * 400 * 4000


@pytest.mark.parametrize("dim", [3, 64])
def test_random_vectors_cost_no_more_than_all_scores(dim):
    rng = np.random.default_rng(3)
    data = np.floor(rng.normal(size=(4000, dim)) * 30)
    ids = rng.permutation(4000)
    assert work_and_best(data[:400], ids[:400], data, ids) <= 1.02 * 400 * 4000


def test_cover_tree_covers():
    x = np.random.default_rng(4).normal(size=(800, 2))
    t = ct.CoverTree(x)
    assert sorted(t.order) == list(range(800)) and (t.first < t.last).sum() > 5
    for n in range(len(t.radius)):
        kids = range(t.first[n], t.last[n])
        assert np.linalg.norm(x[t.order[t.lo[n] : t.hi[n]]] - t.centre[n], axis=1).max() <= t.radius[n] + 1e-9
        assert not kids or (min(t.lo[kids.start : kids.stop]), max(t.hi[kids.start : kids.stop])) == (t.lo[n], t.hi[n])
        for a in kids:
            assert t.radius[a] <= t.radius[n] / 2 + 1e-9
            assert all(np.linalg.norm(t.centre[a] - t.centre[b]) > t.radius[n] / 2 - 1e-9 for b in kids if b != a)


def test_large_integers_are_exact():
    rng = np.random.default_rng(5)
    q, d = (rng.integers(-(2**30), 2**30, (7, 5)).astype(float) for _ in range(2))
    want = [[sum(int(x) * int(y) for x, y in zip(a, b, strict=True)) for b in d] for a in q]
    assert ct.scores(q, d, np.zeros((7, 7), bool)).tolist() == want
    with pytest.raises(OverflowError):
        ct.scores(q * 2.0**10, d, np.zeros((7, 7), bool))


@pytest.mark.parametrize("small", [True, False])
def test_edges(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(ct, "DATA_BLOCK", 7)
        monkeypatch.setattr(ct, "QUERY_BLOCK", 2)
        monkeypatch.setattr(ct, "GRID", 3)
    rng = np.random.default_rng(1)
    rows = [(i, rng.integers(-3, 3, 4).astype(float).tolist()) for i in range(0, 300, 2)] + [(i, [1.0, 1.0, 1.0, 1.0]) for i in range(1, 99, 2)]
    rows += [(400, None), (450, []), (500, [1.0, None, 1.0, 1.0]), (550, [float("nan")] * 4), (600, [float("inf")] * 4), (None, [9.0] * 4)]
    rows += [(650, [0.0] * 4), (700, [1e8] * 4), (750, [1.5, 2.5]), (751, [1.0, 1.0]), (100, [1.0, 2.0, 3.0, 4.0])]
    table = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, score string")
    got = {tuple(r) for r in ct.top_k(table, F.col("vec_id") % 50 == 0).collect()}
    assert got == brute(rows)
    assert ct.top_k(table.limit(0), F.col("vec_id") % 50 == 0).collect() == []
