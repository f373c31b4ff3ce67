"""Golden values of the cost model, brute-force optimality, and the hand-made collection."""

import pytest
from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.operators import cost, cutoff, search, signature_file, statistics
from skewindex.operators import index as ix
from skewindex.params import DEVICES, MAGNETIC, OPTICAL, tree_geometry
from skewindex.plans.collection import Collection
from skewindex.plans.registry import PRINTED_DYNAMIC, PRINTED_STATIC


def priced(spark, values, names, p=MAGNETIC):
    filled = dict.fromkeys(("lists", "lists_f", "chain", "chain_f"), 0) | values
    row = spark.createDataFrame([tuple(filled.values())], ", ".join(f"{k} long" for k in filled))
    return cost.priced(row, p, tuple(names)).first().asDict()


def test_published_static_example(spark):
    got = priced(spark, PRINTED_STATIC, ["plain_static", "hybrid_static", "t1_freq_hybrid_static"])
    assert got["plain_static"] / 1e6 == pytest.approx(8.10, abs=0.01)
    assert got["hybrid_static"] / 1e6 == pytest.approx(6.13, abs=0.01)
    assert got["plain_static"] / got["hybrid_static"] - 1 == pytest.approx(0.32, abs=0.01)
    assert got["t1_freq_hybrid_static"] == pytest.approx(90.6, abs=0.1)
    assert priced(spark, PRINTED_STATIC, ["t1_freq_hybrid_static"], OPTICAL)["t1_freq_hybrid_static"] == 400


def test_published_dynamic_example(spark):
    names = ["plain_dynamic", "hybrid_dynamic", "t1_freq_plain_dynamic", "t1_freq_hybrid_dynamic", "t1_plain_dynamic", "t1_hybrid_dynamic", "tc_plain_dynamic", "tc_hybrid_dynamic", "insert_plain_tail", "insert_hybrid_tail"]
    got = priced(spark, PRINTED_DYNAMIC, names)
    want = {"plain_dynamic": 10.78e6, "hybrid_dynamic": 8.41e6, "t1_freq_plain_dynamic": 4580, "t1_freq_hybrid_dynamic": 3039, "t1_plain_dynamic": 1610, "t1_hybrid_dynamic": 1100, "tc_plain_dynamic": 6440, "insert_plain_tail": 21360, "insert_hybrid_tail": 17090}
    for k, v in want.items():
        assert got[k] == pytest.approx(v, rel=0.012), k
    # The published 3.04 s is the single-term time; the formula of the shared scan gives 2.87 s.
    assert got["tc_hybrid_dynamic"] == pytest.approx(2870, rel=0.005)


def test_measured_golden_values(spark, data_dir):
    c = Collection(spark, data_dir)
    assert (c.n(), c.freq().count(), c.inc().count()) == (1000, 68596, 219920)
    assert (c.static_cut(), c.search_cut()) == (805, 506)
    assert cutoff.cutoff_by_frequency(c.spec(), 1000, MAGNETIC, "space").first().r == 1144
    assert cutoff.cutoff_multi(c.spec(), 1000, MAGNETIC).first().r == 738
    m = cost.measures(c.spec(), spark.createDataFrame([(805,), (506,), (1144,)], "r long"), 1000, MAGNETIC)
    row = {r.r: r.asDict() for r in m.collect()}
    assert round(row[805]["plain_static"]) == 1771428 and round(row[805]["hybrid_static"]) == 1680589
    assert row[805]["t1_freq_hybrid_static"] == pytest.approx(87.366, abs=1e-3)
    assert row[506]["plain_dynamic"] == 3468645 and row[506]["hybrid_dynamic"] == 3352751
    for name, v in {"t1_freq_plain_dynamic": 439.33, "t1_freq_hybrid_dynamic": 272.30, "t1_plain_dynamic": 208.11, "t1_hybrid_dynamic": 152.99, "tc_plain_dynamic": 832.43, "tc_hybrid_dynamic": 501.24, "insert_plain_tail": 26390.4, "insert_hybrid_tail": 24194.2}.items():
        assert row[506][name] == pytest.approx(v, abs=0.05), name
    # Past the search optimum space improves and single-term search gets worse than the plain index.
    assert row[1144]["hybrid_dynamic"] < row[506]["hybrid_dynamic"]
    assert row[1144]["t1_hybrid_dynamic"] > row[1144]["t1_plain_dynamic"]
    one = cost.priced(cost.class_sums(c.spec(), spark.createDataFrame([(506,)], "r long"), 1000, MAGNETIC), MAGNETIC.with_(c=1), ("tc_hybrid_dynamic", "t1_hybrid_dynamic")).first()
    assert one.tc_hybrid_dynamic == pytest.approx(one.t1_hybrid_dynamic)


def test_cutoffs_are_optimal_by_trying_all(spark, smoke_dir):
    c = Collection(spark, smoke_dir)
    freq = [r.df for r in c.freq().orderBy("rnk").collect()]
    n = c.n()
    static, best, r = 0.0, 0.0, 0
    for i, f in enumerate(freq, 1):
        static += 4 * f - n / 8
        if static > best:
            best, r = static, i
    assert r == c.static_cut()
    holds = [i for i, f in enumerate(freq, 1) if 30 - 3 + 3 * n * i / 8192 < 30 * -(-f // 6)]
    assert max(holds) == c.search_cut()
    sizes = {s: sum((s + 1) * 4 * -(-f // s) for f in freq) for s in range(1, 17)}
    assert {x.s: x.bytes for x in cutoff.best_record_size(c.spec(), MAGNETIC).collect()} == sizes


def test_geometry_and_devices():
    assert tree_geometry(71814, MAGNETIC) == {"fanout": 78, "height": 3, "levels": 2}
    assert tree_geometry(71814, OPTICAL)["height"] == 2
    assert set(DEVICES) == {"magnetic", "optical", "ssd", "object_store"}


HAND = {0: "a b", 1: "a c", 2: "a b d", 3: "a", 4: "a b e", 5: "a b", 6: "c", 7: ""}


@pytest.fixture(scope="module")
def hand(spark):
    from skewindex.functions.text import incidence_from_text

    docs = spark.createDataFrame(list(HAND.items()), "doc_id long, text string")
    inc = incidence_from_text(docs)
    ranked = statistics.rank_terms(statistics.document_frequency(inc).withColumn("tf", F.col("df")))
    return docs, inc, ranked


@pytest.mark.parametrize("kind", ["static", "dynamic"])
@pytest.mark.parametrize("r", [0, 1, 3, 5])
def test_hand_made_collection(spark, hand, kind, r):
    docs, inc, ranked = hand
    i = ix.build_static(inc, docs, ranked, r) if kind == "static" else ix.build_dynamic(inc, docs, ranked, r, record=2)
    ids = lambda *a, **k: sorted(x.doc_id for x in search.search(i, *a, **k).collect())
    assert ids(["a", "b"]) == [0, 2, 4, 5]
    assert ids(["c", "d"], "any") == [1, 2, 6]
    assert ids(["a"], exclude=("b",)) == [1, 3]
    assert ids(["a", "b", "c"], 2) == [0, 1, 2, 4, 5]
    assert ids(["z"]) == [] and ids(["a", "z"]) == [] and ids(["a", "a"]) == [0, 1, 2, 3, 4, 5]
    assert search.count_matches(i, ["a", "b"]).first().n == 4
    log = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c"), (3, "a"), (3, "z")], "query_id long, term string")
    assert sorted(map(tuple, search.search_batch(i, log).collect())) == [(1, 0), (1, 2), (1, 4), (1, 5), (2, 1), (2, 6)]
    if kind == "dynamic":
        more = spark.createDataFrame([(10, "a new"), (11, "b c")], "doc_id long, text string")
        from skewindex.functions.text import incidence_from_text

        i = ix.insert_documents(i, incidence_from_text(more), more, 1)
        assert ids(["a"]) == [0, 1, 2, 3, 4, 5, 10] and ids(["new"]) == [10] and ids(["b", "c"]) == [11]
        assert sum(x.n for x in ix.compact(i).lists.collect()) == sum(x.n for x in i.lists.collect())


def test_chain_invariants(spark, hand):
    docs, inc, ranked = hand
    i = ix.build_dynamic(inc, docs, ranked, 0, record=2)
    names = {r.term_id: r.term for r in i.lexicon.collect()}
    tails = {names[r.term_id]: (r.last_rec + 1, r.fill) for r in ix.chain_tail(i.lists).collect()}
    assert tails == {"a": (3, 2), "b": (2, 2), "c": (1, 2), "d": (1, 1), "e": (1, 1)}
    assert sorted(map(tuple, ix.negative_lists(inc, docs.select("doc_id"), 8).collect())) == [("a", 6), ("a", 7)]


def test_bit_layouts(spark):
    ords = [0, 63, 64, 127, 32767, 32768, 40000]
    rows = spark.createDataFrame([(o, 5) for o in ords], "doc_ord long, slot long")
    assert sorted(r.doc_ord for r in bits.decode_words(ix.bit_words(rows)).collect()) == ords
    blocks = ix.bit_slices(rows)
    got = blocks.select("bucket", F.explode(bits.bitmap_positions("bits")).alias("p")).collect()
    assert sorted((r.bucket - 1) * bits.BLOCK + r.p for r in got) == ords
    gone = blocks.select("bucket", F.explode(bits.bitmap_positions(bits.bitmap_not(40001)("bits", "bucket"))).alias("p"))
    assert gone.count() == 40001 - len(ords)


def test_one_matrix_pass_and_pruned_lists(spark, data_dir):
    c = Collection(spark, data_dir)
    i = c.index("dynamic")
    plan = search.matching(i, c.terms(1, 2, 3))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Scan parquet") == 1
    plan = search.matching(c.index("static"), c.terms(3000))._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(term_id), EqualTo(term_id" in plan.replace("In(term_id", "EqualTo(term_id")


def test_signature_false_rate(spark, data_dir):
    c = Collection(spark, data_dir)
    rows = signature_file.build_signatures(c.inc(), c.docs(), 4096, 3)
    drops = spread = 0
    for r in (300, 500, 700):
        t = c.terms(r)
        x = search.accuracy(signature_file.candidates(rows, t, 4096, 3), search.scan_search(c.docs(), t)).first()
        assert x.missed == 0
        drops, spread = drops + x.wrong, spread + 1000
    assert 0 < signature_file.expected_false_rate(220, 4096, 3) < 0.02 and drops / spread < 0.2


def test_stability_guard_and_dominance(spark, data_dir):
    assert statistics.stability_guard(5000, 300) and not statistics.stability_guard(500, 300)
    c = Collection(spark, data_dir)
    assert cutoff.dominance(c.spec(), 1000, MAGNETIC, 2000, "dynamic").first().violations > 0
