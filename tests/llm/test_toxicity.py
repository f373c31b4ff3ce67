import math
import re

import numpy as np
import xxhash
from pyspark.sql import functions as F

from skewindex.llm import toxicity as tx
from skewindex.llm.queries import TOXIC_FROM

CATEGORIES = {"low_quality": "1 - quality", "toxic": "toxic"}


def test_held_out_accuracy(spark):
    path = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{path}/{t}.parquet") for t in ("documents", "labels"))
    models = tx.train(docs, labels.where("doc_id % 3 <> 0"), CATEGORIES)
    held_out = docs.select("doc_id", "text").join(labels.where("doc_id % 3 = 0").select("doc_id", F.col("toxic").alias("truth")), "doc_id")
    got = tx.probabilities(held_out, models, list(CATEGORIES)).select("truth", "p_toxic").toPandas()
    said = got.p_toxic >= TOXIC_FROM
    assert (said & (got.truth == 1)).sum() >= 0.88 * (got.truth == 1).sum()
    assert (said & (got.truth == 0)).sum() <= 0.005 * (got.truth == 0).sum()


def test_the_chain_uses_earlier_categories():
    rng = np.random.default_rng(5)
    first = rng.integers(0, 2, 900)
    rows = [np.unique(np.append(rng.integers(0, 3000, 20), 5000 + c)).astype(np.int32) for c in first]
    y = np.column_stack([first, first]).astype(float)
    models = tx.fit_chain(rows, y, np.arange(900) % tx.FOLDS)
    assert models[1].chained[0] > 0.5 and len(models[0].chained) == 0


def test_edges(spark):
    docs = spark.createDataFrame(
        [(1, None, "x"), (2, "", "x"), (None, "awful awful", "x"), (4, "nice", "x"), (4, "nice", "x"), (5, "b " * 90_000 + "awful", "x")],
        "doc_id long, text string, p_toxic string",
    )
    labels = spark.createDataFrame([(4, 1, 0), (5, 1, 1), (9, 1, 1), (2, None, 1), (None, 1, 1)], "doc_id long, quality int, toxic int")
    models = tx.train(docs, labels, CATEGORIES)
    got = tx.probabilities(docs, models, list(CATEGORIES)).collect()
    assert len(got) == 6 and all(0 <= r.p_toxic <= 1 for r in got)
    none = tx.train(docs, labels.limit(0), CATEGORIES)
    assert all(r.p_toxic < 0.01 for r in tx.probabilities(docs, none, list(CATEGORIES)).collect())
    assert tx.probabilities(docs.limit(0), models, list(CATEGORIES)).collect() == []


def test_probabilities_equal_brute_force(spark):
    """Each document by itself: every word and beginning looked up, the chain followed by hand."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet") for t in ("documents", "labels"))
    models = tx.train(docs, labels, CATEGORIES)
    for r in tx.probabilities(docs, models, list(CATEGORIES)).collect():
        present = set()
        for word in re.findall(r"\w+", (r.text or "").lower()):
            for part in [word] + ["^" + word[:n] for n in (3, 4, 5, 6) if len(word) >= n]:
                present.add(xxhash.xxh3_64_intdigest(part.encode()) % tx.SPACE)
        before = []
        for model, said in zip(models, (r.p_low_quality, r.p_toxic), strict=True):
            raw = model.bias + sum(w for b, w in zip(model.buckets, model.weights, strict=True) if b in present) + sum(c * p for c, p in zip(model.chained, before, strict=True))
            before.append(1 / (1 + math.exp(-raw)))
            assert math.isclose(said, before[-1], rel_tol=1e-6, abs_tol=1e-9)


def test_the_fit_is_the_optimum():
    """The loss of the fitted weights against that of Newton's method on the same selected features."""
    rng = np.random.default_rng(3)
    rows = [np.unique(rng.integers(0, 40, 8)).astype(np.int32) for _ in range(400)]
    y = np.array([float((3 in r) ^ (rng.random() < 0.2)) for r in rows])
    model = tx.fit_linear(rows, np.zeros((400, 0)), y)
    x = np.array([[*(float(b in r) for b in model.buckets), 1.0] for r in rows])
    ridge = np.append(np.full(len(model.buckets), 0.3), 0.0)
    loss = lambda w: np.logaddexp(0, x @ w).sum() - y @ (x @ w) + (ridge * w * w).sum() / 2
    w = np.zeros(x.shape[1])
    for _ in range(30):
        p = 1 / (1 + np.exp(-x @ w))
        w -= np.linalg.solve(x.T * (p * (1 - p)) @ x + np.diag(ridge + 1e-9), x.T @ (p - y) + ridge * w)
    assert loss(np.append(model.weights, model.bias)) <= loss(w) * 1.001
