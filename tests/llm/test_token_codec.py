import hashlib

import numpy as np
from skewindex import _tokenizer_assets

from skewindex.llm import token_codec as tc

PATH, PATTERN = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def expected(text):
    ids = tc.encoder(PATH, PATTERN).encode_ordinary(text or "")
    raw = np.array(ids, "<u4").tobytes()
    return len(ids), hashlib.sha256(raw).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest()


def test_equals_the_library_and_round_trips(spark, data_dir):
    docs = spark.read.parquet(f"{data_dir}/documents.parquet")
    got = {r.doc_id: tuple(r)[1:] for r in tc.encode_documents(docs, PATH, PATTERN, tc.Digests(PATH)).collect()}
    assert got == {r.doc_id: expected(r.text) for r in docs.collect()}


def test_edges(spark):
    texts = [None, "", " ", "\n\n a  b\t\tc ", "it's 12,5 €  ünï 漢字 🙂🙂 \x00", "x" * 50_000, "a b " * 20_000, "same", "same"]
    rows = [(None if i == 3 else min(i, 7), t, "clash") for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids string")
    got = sorted(map(str, tc.encode_documents(docs, PATH, PATTERN, tc.Digests(PATH)).collect()))
    want = spark.createDataFrame([(i, *expected(t)) for i, t, _ in rows], "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
    assert got == sorted(map(str, want.collect()))
    ids = tc.encode_documents(docs.where("doc_id = 4"), PATH, PATTERN).first().ids
    assert tc.decode(np.array(ids), PATH).decode() == texts[4]
    assert tc.encode_documents(docs.limit(0), PATH, PATTERN).collect() == []


def test_one_exchange_serves_both_readers(spark, data_dir):
    docs = spark.read.parquet(f"{data_dir}/documents.parquet")
    df = tc.encode_documents(docs, PATH, PATTERN, tc.Digests(PATH))
    df.collect()
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "ReusedExchange" in plan


