"""Formats, the table-valued dictionary, SQL functions, repeated batches and sketches."""

import pytest
from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.functions.text import incidence_from_text
from skewindex.operators import index as ix
from skewindex.operators import search, statistics
from skewindex.operators.lexicon import write_tree
from skewindex.plans.collection import Collection
from skewindex.sources import tables
from skewindex.sources.index_source import LexiconSource
from skewindex.streaming import insertion


@pytest.mark.parametrize("kind", ["json", "csv", "orc"])
def test_formats_round_trip(spark, tmp_path, kind):
    docs = spark.createDataFrame([(1, 'a "quoted", text'), (2, "two\nlines")], "doc_id long, text string")
    tables.write_collection(docs, str(tmp_path / kind), kind)
    assert sorted(map(tuple, tables.read_collection(spark, str(tmp_path / kind), kind).collect())) == sorted(map(tuple, docs.collect()))


def test_lexicon_source(spark, smoke_dir, tmp_path):
    lexicon = Collection(spark, smoke_dir).index("static").lexicon
    write_tree(lexicon, str(tmp_path / "lex"))
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(LexiconSource)
    term = lexicon.first()
    got = spark.read.format("lexicon").option("path", str(tmp_path / "lex")).load().where(F.col("term") == term.term).collect()
    assert [(r.term, r.df, r.is_frequent) for r in got] == [(term.term, term.df, term.is_frequent)]


def test_sql_functions(spark):
    bits.register_sql_functions(spark)
    assert tuple(spark.sql("SELECT list_pages(300L, 4, 1024), chain_records(7L, 6)").first()) == (2, 2)
    spark.udtf.register("ngrams", bits.NgramTable)
    assert [r.gram for r in spark.sql("SELECT gram FROM ngrams('a B c', 2)").collect()] == ["a b", "b c"]


def test_repeated_batches_change_nothing(spark, smoke_dir):
    c = Collection(spark, smoke_dir)
    early, late = c.docs().where("doc_id < 150"), c.docs().where("doc_id >= 150")
    base = ix.build_dynamic(c.inc().where("doc_id < 150"), early, c.freq(), c.search_cut())
    inserter = insertion.Inserter(base)
    inserter(late, 0)
    once = inserter.index
    inserter(late, 0)
    assert inserter.index is once
    inserter(late, 1)  # the same documents in another batch
    assert inserter.index.n_docs == once.n_docs == c.n()
    t = c.terms(5)
    want = {r.doc_id for r in search.scan_search(c.docs(), t).collect()}
    assert {r.doc_id for r in search.search(once, t).collect()} == want
    gone = spark.createDataFrame([(x,) for x in sorted(want)[:2]], "doc_id long")
    assert insertion.without_tombstones(search.search(once, t), gone).count() == len(want) - 2


def test_sketch_finds_the_frequent(spark, data_dir):
    c = Collection(spark, data_dir)
    top = {r.term for r in c.freq().where("rnk <= 50").collect()}
    assert len(top & {r.term for r in statistics.frequent_candidates(c.inc(), 100).collect()}) >= 48


def test_edge_texts(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "12 !"), (4, "Éa éA ea"), (5, "x " * 20_000)], "doc_id long, text string")
    assert sorted(map(tuple, incidence_from_text(docs).collect())) == [(4, "ea"), (4, "éa"), (5, "x")]


def test_entry_without_optional_parts(spark, monkeypatch):
    import __spark_entry__ as e

    real = e.importlib.import_module

    def missing(name):
        if name.startswith(("skewindex.llm", "corpus_pipeline")):
            raise ModuleNotFoundError(name)
        return real(name)

    monkeypatch.setattr(e.importlib, "import_module", missing)
    assert set(e.oracle_sql()) <= set(e.queries()) and not any(k.startswith("op1_") or k == "pipeline" for k in e.queries())
