"""Row-wise bit matrices of a whole vocabulary: zero words are left out, results stay."""

import pytest
from pyspark.sql import functions as F

from skewindex.functions.text import incidence_from_text
from skewindex.operators import index as ix
from skewindex.operators import search, statistics, upkeep

TEXTS = {0: "a b", 1: "a c", 2: "a b d", 3: "a", 4: "b a e", 5: "a b", 6: "c f", 7: ""}
WIDTH = 3 * ix.WIDE  # slots of the hand-made terms lie anywhere in it


@pytest.fixture(scope="module")
def built(spark):
    docs = spark.createDataFrame(list(TEXTS.items()), "doc_id long, text string")
    inc = incidence_from_text(docs)
    ranked = statistics.rank_terms(statistics.document_frequency(inc).withColumn("tf", F.col("df")))
    far = ranked.withColumn("rnk", F.when(F.col("rnk") > 1, F.col("rnk") * 8000).otherwise(F.col("rnk")))
    return docs, inc, ranked, ix.build_dynamic(inc, docs, far, WIDTH, record=2)


def test_size_follows_the_documents(built):
    i = built[3]
    words = len({(d, t) for d, s in TEXTS.items() for t in s.split()})  # no two terms share a word
    row = ix.stored(i).first()
    assert (row.matrix_rows, row.matrix_bytes, row.postings) == (len(TEXTS), 12 * words, 0)
    seen = {r.term: (r.rows_read, r.bytes) for r in search.observe(i, ["b"]).collect()}
    assert seen == {"b": (len(TEXTS), 12 * words)}


def answers(i):
    ids = lambda *a, **k: sorted(x.doc_id for x in search.search(i, *a, **k).collect())
    return [ids(["a", "b"]), ids(["c", "d"], "any"), ids(["a"], exclude=("b",)), ids(["a", "b", "c"], 2), ids(["f"]), ids(["z"]), search.count_matches(i, ["a", "b"]).first().n]


WANT = [[0, 2, 4, 5], [1, 2, 6], [1, 3], [0, 1, 2, 4, 5], [6], [], 4]


def test_searches(spark, built):
    i = built[3]
    assert answers(i) == WANT
    log = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c"), (3, "a"), (3, "z")], "query_id long, term string")
    assert sorted(map(tuple, search.search_batch(i, log).collect())) == [(1, 0), (1, 2), (1, 4), (1, 5), (2, 1), (2, 6)]
    assert sorted(map(tuple, search.search_batch_at_least(i, log, 2).collect())) == [(1, d, 2) for d in (0, 2, 4, 5)]


def test_insertion_storage_and_reorganisation(spark, built, tmp_path):
    _, _, ranked, i = built
    more = spark.createDataFrame([(10, "a new"), (11, "b c")], "doc_id long, text string")
    grown = ix.insert_documents(i, incidence_from_text(more), more, 1)
    found = lambda x, *t: sorted(r.doc_id for r in search.search(x, list(t)).collect())
    assert found(grown, "a") == [0, 1, 2, 3, 4, 5, 10] and found(grown, "b", "c") == [11] and found(grown, "new") == [10]
    upkeep.store(i, f"file://{tmp_path}/kept")
    assert answers(upkeep.restore(spark, f"file://{tmp_path}/kept")) == WANT
    fewer = upkeep.reorganize(i, ranked, 2)
    assert answers(fewer) == WANT and fewer.lexicon.where("is_frequent").count() == 2
    assert ix.stored(fewer).first().postings == sum(s.split().count(t) for s in TEXTS.values() for t in "cdef")
