import pytest

from skewindex.llm import entropy_mix as em
from tests.llm.helpers import oracle, rows_of


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_equals_the_oracle_and_meets_targets(spark, sf):
    path = f"/root/testdata/{sf}"
    docs = spark.read.parquet(f"{path}/documents.parquet")
    got = em.mix(docs)
    assert rows_of(got) == oracle(em.ORACLE, path)
    rows = got.collect()
    assert len(rows) == docs.count()
    by = {}
    for r in rows:
        assert 0 <= r.taken <= 2 * r.size
        by.setdefault((r.source_size, r.target), []).append(r.taken)
    assert sum(t for _, t in by) == pytest.approx(1.5 * sum(s for s, _ in by))
    for (size, target), taken in by.items():
        assert target <= 2 * size
        assert sum(taken) == pytest.approx(target, rel=0.01, abs=60)


def targets(sizes, **kw):
    """Shares the wanted words again and again until no source is above its ceiling."""
    want, left, out = 1.5 * sum(sizes), dict(enumerate(sizes)), {}
    weights = {i: (3, 1, 2)[i % 3] for i in left}
    left = {i: s for i, s in left.items() if s}
    while left:
        level = want / sum(weights[i] for i in left)
        over = {i for i in left if level * weights[i] > 2 * left[i]}
        if not over:
            out |= {i: level * weights[i] for i in left}
            break
        for i in over:
            out[i] = 2.0 * left.pop(i)
            want -= out[i]
    return [out.get(i, 0.0) for i in range(len(sizes))]


@pytest.mark.parametrize("sizes", [[100, 100, 100], [5, 1000, 3], [0, 7, 9, 1], [1, 1, 1, 1, 1, 1, 500], [4], [0, 0]])
def test_targets(spark, sizes):
    rows = [(f"={i:03}", f"{i:03}", s) for i, s in enumerate(sizes)]
    got = em.source_targets(spark.createDataFrame(rows, "k string, source string, size long")).orderBy("k").collect()
    assert [r.target for r in got] == pytest.approx(targets(sizes))


def test_edges(spark):
    rows = [(i, "w " * (i % 7), ["a", "b", None, "Z"][i % 4]) for i in range(200)]
    rows += [(1000 + i, "same size here", "a") for i in range(500)] + [(None, None, None), (None, "x", "a"), (3, "w", "b"), (3, "w", "b")]
    docs = spark.createDataFrame([(*r, "clash") for r in rows], "doc_id long, text string, source string, size string")
    got = em.mix(docs).collect()
    assert len(got) == len(rows)
    assert sorted(map(str, got)) == sorted(map(str, em.mix(docs.repartition(5)).collect()))
    assert all(r.taken == r.copies * r.size <= 2 * r.size for r in got)
    assert em.mix(docs.limit(0)).collect() == []
    unique = docs.where("doc_id is not null and doc_id <> 3")
    mixed = em.repeated_rows(unique)
    assert mixed.columns == docs.columns
    assert mixed.count() == sum(r.copies for r in em.mix(unique).collect())


def test_main_path_is_native(spark, data_dir):
    df = em.mix(spark.read.parquet(f"{data_dir}/documents.parquet"))
    assert not any(x in df._jdf.queryExecution().toString() for x in ("Python", "Pandas", "Arrow"))


def test_ids_in_steps_and_more_buckets(spark, monkeypatch):
    """One size, ids in steps of 64: each bucket holds a small share, and more buckets give as good a mix."""
    docs = spark.range(0, 64 * 6400, 64).selectExpr("id AS doc_id", "'two words' AS text", "IF(id % 192 = 0, 'a', 'b') AS source")
    taken = {}
    for rows in (100_000, 20):
        monkeypatch.setattr(em, "BUCKET_ROWS", rows)
        got = em.mix(docs).toPandas()
        sums = got.groupby("source_size").agg({"taken": "sum", "target": "first"})
        assert (abs(sums.taken - sums.target) <= 2).all() and got.copies.between(0, 2).all() and len(got) == 6400
        taken[rows] = sums.taken.tolist()
    assert taken[100_000] == taken[20]
