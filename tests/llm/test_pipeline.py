import corpus_pipeline as cp
from tests.llm.test_jaccard_join import brute as brute_groups
from tests.llm.test_suffix_dedup import brute as brute_repeats
from tests.llm.test_token_codec import PATH, PATTERN, tc


def test_every_stage_against_brute_force(spark, smoke_dir):
    docs = spark.read.parquet(f"{smoke_dir}/documents.parquet")
    columns, kept = docs.columns, []
    for name, stage in cp.STAGES:
        docs = cp.save(stage(spark, docs, smoke_dir))
        kept.append({r.doc_id: r for r in docs.collect()})
        if name != cp.STAGES[-1][0]:
            assert docs.columns == columns
        if name == "source_mixing":
            mixed = docs
    clean, single, cut, _, tokens = kept
    assert set(single) == {i for i, _, c in brute_groups([(i, r.text) for i, r in clean.items()], 5, 8, 10) if i == c}
    gone = brute_repeats([(i, r.text) for i, r in single.items()], 50)
    for i, r in single.items():
        words = [w for p, w in enumerate(r.text.split()) if p not in gone.get(i, ())]
        assert (cut[i].text.split() == words and cut[i].n_chars == len(cut[i].text)) if words else i not in cut
    assert docs.count() == mixed.count()
    encoding = tc.encoder(PATH, PATTERN)
    assert all(list(r.ids) == encoding.encode_ordinary(cut[i].text) for i, r in tokens.items())


def test_rows_without_an_id_of_their_own_stay(spark):
    """Missing and repeated ids, null and empty texts, and a column named like the stage's own."""
    same, near = " ".join(f"w{i}" for i in range(60)), " ".join(f"w{i}" for i in range(59))
    fresh = [" ".join(f"{c}{i}" for i in range(30)) for c in "abcd"]
    rows = [(5, same), (7, near), (None, same), (7, fresh[0]), (7, fresh[1]), (None, fresh[2]), (None, fresh[2])]
    rows += [(None, fresh[3]), (None, None), (None, ""), (9, None), (9, None), (2**63 - 1, fresh[3]), (-(2**63), "x")]
    docs = spark.createDataFrame([(a, b, "clash", 0) for a, b in rows], "doc_id long, text string, row string, doc int")
    kept = cp.one_of_each_group(spark, docs, "")
    assert kept.columns == docs.columns
    want = [(5, same), (7, fresh[0]), (7, fresh[1]), (None, fresh[2]), (2**63 - 1, fresh[3]), (None, None), (None, "")]
    want += [(9, None), (9, None), (-(2**63), "x")]
    assert sorted(map(str, ((r.doc_id, r.text) for r in kept.collect()))) == sorted(map(str, want))
    assert cp.one_of_each_group(spark, docs.limit(0), "").collect() == []


def test_run(spark, smoke_dir):
    assert cp.run(spark, smoke_dir).count() > 0
