"""Insertion by micro-batch: what enters, what is rewritten, and what survives a restart."""

from skewindex.operators import cost, search, statistics
from skewindex.operators import index as ix
from skewindex.params import MAGNETIC
from skewindex.streaming.insertion import Inserter

TEXTS = {0: "the a b", 1: "the a c", 2: "the a b d", 3: "a the the"}
BATCHES = [{4: "the a b e", 5: "a b the"}, {6: "c f", 7: "", 5: "again a"}]


def frame(spark, texts):
    return spark.createDataFrame(list(texts.items()), "doc_id long, text string")


def first_index(spark):
    inc = spark.createDataFrame([(i, t) for i, s in TEXTS.items() for t in set(s.split()) - {"the"}], "doc_id long, term string")
    ranked = statistics.rank_terms(inc.groupBy("term").count().selectExpr("term", "count AS tf", "count AS df"))
    return ix.build_dynamic(inc, frame(spark, TEXTS).select("doc_id"), ranked, 1, record=2, noise=spark.createDataFrame([("the",)], "term string"))


def answers(index):
    return {t: sorted(r.doc_id for r in search.search(index, [t]).collect()) for t in ("a", "b", "c", "d", "e", "f", "the")}


WANT = {"a": [0, 1, 2, 3, 4, 5], "b": [0, 2, 4, 5], "c": [1, 6], "d": [2], "e": [4], "f": [6], "the": []}


def test_noise_stays_out_and_replays_change_nothing(spark):
    inserter = Inserter(first_index(spark))
    for batch_id in (0, 1, 0, 1):
        inserter(frame(spark, BATCHES[batch_id]), batch_id)
    assert answers(inserter.index) == WANT
    assert inserter.index.n_docs == 8 and inserter.index.n_terms == inserter.index.lexicon.count() == 6
    tails = inserter.index.tails.groupBy("term_id").max("total").join(inserter.index.lexicon, "term_id").collect()
    assert {r.term: r["max(total)"] for r in tails} == {"b": 4, "c": 2, "d": 1, "e": 1, "f": 1}
    merged = ix.compact(inserter.index).lists.where("n > 2").count()
    assert merged == 0


def test_a_new_inserter_goes_on_after_the_last_commit(spark, tmp_path):
    index, folder = first_index(spark), f"file://{tmp_path}/kept"
    Inserter(index, folder)(frame(spark, BATCHES[0]), 0)
    unfinished = Inserter(index, folder)
    unfinished.folder = None  # its rows are lost, and there is no commit
    unfinished(frame(spark, BATCHES[1]), 1)
    later = Inserter(index, folder)
    assert later.done == {0} and later.index.n_docs == 6
    later(frame(spark, BATCHES[0]), 0)
    later(frame(spark, BATCHES[1]), 1)
    assert answers(Inserter(index, folder).index) == WANT


def test_a_batch_adds_rows_only(spark):
    index = first_index(spark)
    grown = ix.insert_documents(index, spark.createDataFrame([(9, "b"), (9, "z")], "doc_id long, term string"), spark.createDataFrame([(9,)], "doc_id long"), 1)
    for name, more in (("lexicon", 1), ("doc_map", 1), ("lists", 2), ("matrix", 1), ("tails", 2)):
        assert getattr(grown, name).count() == getattr(index, name).count() + more
        assert getattr(index, name).exceptAll(getattr(grown, name)).count() == 0


def plan_of(df):
    return df._jdf.queryExecution().toString()


def test_a_log_meets_signatures_by_equality(spark):
    log = spark.createDataFrame([(1, "a"), (1, "b"), (2, "a"), (3, "z")], "query_id long, term string")
    found = search.search_batch(first_index(spark), log)
    assert "NestedLoop" not in plan_of(found) and "Cartesian" not in plan_of(found)
    assert sorted(map(tuple, found.collect())) == [(1, 0), (1, 2), (2, 0), (2, 1), (2, 2), (2, 3)]
    some = search.search_batch_at_least(first_index(spark), log, 1)
    assert sorted(tuple(r) for r in some.where("query_id = 1").collect()) == [(1, 0, 2), (1, 1, 1), (1, 2, 2), (1, 3, 1)]


def test_lookups_push_their_filter(spark):
    index = first_index(spark)
    assert "PushedFilters: [In(term_id" in search.search(index, ["b", "c"], "any")._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_pages_of_lists(spark):
    rows = [("a", 0, 300), ("b", 1, 200), ("c", 2, 12), ("d", 3, 1)]  # 1200, 800, 48 and 4 bytes
    lexicon = spark.createDataFrame(rows, "term string, term_id long, df long")
    pages = lambda align: [r.pages for r in cost.list_pages(lexicon, MAGNETIC, align).orderBy("term").collect()]
    assert pages(True) == [2, 1, 1, 1]
    assert pages(False) == [2, 1, 1, 1]
    wide = spark.createDataFrame([("a", 0, 250), ("b", 1, 200), ("c", 70_000, 300)], "term string, term_id long, df long")
    assert [r.pages for r in cost.list_pages(wide, MAGNETIC, False).orderBy("term").collect()] == [1, 2, 2]


def test_growing_records(spark):
    rows = spark.range(15).selectExpr("7L AS term_id", "id AS doc_ord")
    got = {r.rec_no: (r.room, r.docs) for r in ix.growing_chains(rows).collect()}
    assert got == {0: (2, [0, 1]), 1: (4, [2, 3, 4, 5]), 2: (8, [*range(6, 14)]), 3: (16, [14])}


def test_count_min_never_underestimates(spark):
    inc = spark.range(3000).selectExpr("id AS doc_id", "concat('t', cast(floor(sqrt(id)) AS string)) AS term")
    sketch = statistics.count_min(inc, width=64)
    truth = {r.term: r["count"] for r in inc.groupBy("term").count().collect()}
    got = {r.term: r.estimate for r in statistics.count_min_estimate(sketch, inc.select("term").distinct(), width=64).collect()}
    assert all(got[t] >= n for t, n in truth.items()) and sketch.count() <= 4 * 64
    halves = statistics.count_min(inc.where("doc_id < 1000"), width=64).union(statistics.count_min(inc.where("doc_id >= 1000"), width=64))
    assert sorted(map(tuple, halves.groupBy("line", "spot").sum("n").collect())) == sorted(map(tuple, sketch.collect()))
