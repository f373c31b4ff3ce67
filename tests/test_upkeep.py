"""Moves between the classes, unfinished storage, and the SQL entry on a stored index."""

import pytest

from skewindex.operators import index as ix
from skewindex.operators import search, statistics, upkeep
from skewindex.plans.collection import Collection

SETS = {0: "ab", 1: "ac", 2: "abd", 3: "a", 4: "abe", 5: "ab", 6: "c", 7: ""}


def small(spark, kind, r):
    docs = spark.createDataFrame([(i,) for i in SETS], "doc_id long")
    inc = spark.createDataFrame([(i, t) for i, s in SETS.items() for t in s], "doc_id long, term string")
    ranked = statistics.rank_terms(inc.groupBy("term").count().selectExpr("term", "count as tf", "count as df"))
    return (ix.build_static if kind == "static" else ix.build_dynamic)(inc, docs, ranked, r), ranked


@pytest.mark.parametrize("kind", ["static", "dynamic"])
@pytest.mark.parametrize(("before", "after"), [(0, 2), (3, 1), (2, 0), (2, 2), (1, 5)])
def test_reorganize(spark, kind, before, after):
    index, ranked = small(spark, kind, before)
    got = upkeep.reorganize(index, ranked, after)
    assert got.lexicon.where("is_frequent").count() == after
    for terms, want in ((["a"], [0, 1, 2, 3, 4, 5]), (["a", "b"], [0, 2, 4, 5]), (["c"], [1, 6]), (["b", "d"], [2]), (["z"], [])):
        assert sorted(r.doc_id for r in search.search(got, terms).collect()) == want


def test_new_ranking_swaps_slots(spark):
    """b falls, c rises: c takes the freed slot, so that signatures do not grow."""
    index, ranked = small(spark, "dynamic", 2)
    swapped = spark.createDataFrame([(r.term, r.tf, r.df, {"b": 3, "c": 2}.get(r.term, r.rnk)) for r in ranked.collect()], "term string, tf long, df long, rnk long")
    got = upkeep.reorganize(index, swapped, 2)
    assert got.r == 2
    assert {r.term: r.slot for r in got.lexicon.where("is_frequent").collect()} == {"a": 0, "c": 1}
    assert sorted(r.doc_id for r in search.search(got, ["b"]).collect()) == [0, 2, 4, 5]
    assert sorted(r.doc_id for r in search.search(got, ["c"]).collect()) == [1, 6]


def test_stored_index(spark, smoke_dir, tmp_path):
    c = Collection(spark, smoke_dir)
    path = f"file://{tmp_path}/index"
    upkeep.store(c.index("static"), path)
    spark.udtf.register("search_terms", upkeep.SearchTerms)
    back = upkeep.restore(spark, path)
    for terms in (c.terms(1, 2), c.terms(1, 900), c.terms(3000)):
        for mode in ("all", "any"):
            want = {r.doc_id for r in search.search(back, terms, mode).collect()}
            args = {"p": path, "t": terms, "m": mode}
            assert (want or mode == "all") and {r.doc_id for r in spark.sql("SELECT * FROM search_terms(:p, :t, :m)", args).collect()} == want
    assert spark.sql("SELECT * FROM search_terms(:p, array('no such term'), 'any')", {"p": path}).count() == 0
