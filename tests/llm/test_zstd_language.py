import unicodedata
import zlib

import zstandard

from pyspark.sql import functions as F

from skewindex.llm import zstd_language as zl


def test_held_out_accuracy_and_fold(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    model = zl.learn(docs)
    assert set(model) == {"de", "en", "es", "fr"}
    assert all(len(x) <= zl.DICTIONARY for x in model.values())
    got = zl.predict(docs, model).join(docs.select("doc_id", "lang", zl.held_out(F.col("doc_id")).alias("out")), "doc_id").toPandas()
    assert (got.out == [zlib.crc32(str(i).encode()) % 4 == 2 for i in got.doc_id]).all()
    test = got[got.out & got.lang.notna()]
    assert len(test) > 2000 and (test.lang == test.lang_pred).mean() > 0.98
    assert got.score.between(0, 1).all()
    assert (test.lang == test.lang_pred)[~test.rejected].mean() >= (test.lang == test.lang_pred).mean()


def test_edges(spark):
    rows = [(None, "the cat and the dog", "en"), (1, None, "en"), (2, "", "en"), (3, "12 !? 3 ² ½ Ⅷ _", "en"), (4, "the cat and the dog", "en"), (8, "der Hund und die Katze", "de")]
    rows += [(8, "der Hund und die Katze", "de"), (10, "la casa y el perro", "es"), (6, "the " * 200_000, None)]
    docs = spark.createDataFrame([(*r, "clash") for r in rows], "doc_id long, text string, lang string, score string")
    model = zl.learn(docs)
    got = {(r.doc_id, r.lang_pred) for r in zl.predict(docs, model).collect()}
    assert {(1, "und"), (2, "und"), (3, "und"), (4, "en"), (8, "de"), (10, "es"), (6, "en"), (None, "en")} == got
    assert zl.learn(docs.limit(0)) == {} and {r.lang_pred for r in zl.predict(docs, {}).collect()} == {"und"}
    assert [r.score for r in zl.predict(docs.where("doc_id = 4"), {"en": b"the"}).collect()] == [1.0]
    assert zl.predict(docs.limit(0), model).collect() == []


def test_equals_brute_force(spark, data_dir):
    """Folding by character category, and one compressor of its own for every piece."""
    docs = spark.read.parquet(f"{data_dir}/documents.parquet")
    model = zl.learn(docs)
    got = {r.doc_id: (r.lang_pred, round(r.score, 9)) for r in zl.predict(docs, model).collect()}
    how = {lang: zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT) for lang, content in model.items()}
    for r in docs.where("doc_id % 5 = 0").collect():
        letters = "".join(c if unicodedata.category(c)[0] == "L" else " " for c in (r.text or "").lower()).split()
        data = f" {' '.join(letters)} ".encode()
        sizes = []
        for lang, content in how.items():
            level = zstandard.ZstdCompressionParameters.from_level(zl.LEVEL, dict_size=len(model[lang]), source_size=zl.PIECE, write_content_size=False)
            parts = (zstandard.ZstdCompressor(compression_params=level, dict_data=content).compress(data[i : i + zl.PIECE]) for i in range(0, len(data), zl.PIECE))
            sizes.append((sum(map(len, parts)), lang))
        (best, _), (second, _) = sorted(sizes)[:2]
        known = {lang: len(set(" ".join(letters).encode().split()) & set(model[lang].split())) for size, lang in sizes if size == best}
        named = min(lang for lang in known if known[lang] == max(known.values()))
        assert got[r.doc_id] == ((named, round(1 - best / second, 9)) if letters else ("und", 0))


def test_little_text_reaches_the_driver(spark, monkeypatch):
    docs = spark.createDataFrame([(i, "word " * 50_000 + str(i), "en") for i in range(30)], "doc_id long, text string, lang string")
    seen = []
    monkeypatch.setattr(zl, "folded", lambda t: seen.append(len(t)) or t)
    zl.learn(docs, size=3000)
    assert 0 < sum(seen) <= 2 * 3000 + 30
