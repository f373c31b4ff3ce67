"""Toxicity by a classifier chain of linear models.

Categories are predicted one after the other. Each has a logistic model on the presence of
words and word beginnings in the whole text, and on the probabilities of all categories before it.
While training, those probabilities come from models that have not seen the row (out of fold),
as they will at prediction.

Training takes a bounded, documented sample of the labelled rows (`MAX_TRAIN`, the rows of
smallest id hash, half of them with the last category where there are enough); prediction covers
every document. The model is a few thousand weights, of fixed size.

Defined results: a null or empty text, or one without a letter or digit, gets the chain's base rates and is not
rejected by words. Rows keep their doc_id, null or repeated. Labels that are null, or whose
document is missing, are not used; if no label is left, or one value only, the category's
probability is its mean (0 without rows). Columns other than doc_id and text are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MAX_TRAIN = 4000
FOLDS = 5
SPACE = 1 << 22  # feature buckets while training
FEATURES = 500  # kept by each model
BEGINNINGS = (3, 4, 5, 6)
_TOKEN = re.compile(r"\w+")


def features(word: str) -> list[int]:
    """Buckets of a word and of its beginnings."""
    found = [word, *(f"^{word[:n]}" for n in BEGINNINGS if len(word) >= n)]
    return [xxhash.xxh3_64_intdigest(x.encode()) % SPACE for x in found]


class _Known(dict):
    LIMIT = 300_000

    def __init__(self, of):
        super().__init__()
        self.of = of

    def __missing__(self, word):
        if len(self) > self.LIMIT:
            self.clear()
        value = self[word] = self.of(word)
        return value


def words(text: str | None) -> set[str]:
    return set(_TOKEN.findall(text.lower())) if text else set()


def _buckets(batches):
    known = _Known(features)
    for pdf in batches:
        found = [np.unique(np.fromiter((f for w in words(t) for f in known[w]), np.int32)) for t in pdf.text]
        yield pd.DataFrame({"doc_id": pdf.doc_id, "buckets": [x.tobytes() for x in found], "y": list(pdf.y)})


@dataclass
class Linear:
    """Weights of the kept buckets and of the earlier categories' probabilities."""

    buckets: np.ndarray
    weights: np.ndarray
    chained: np.ndarray
    bias: float

    def raw(self, rows: list[np.ndarray], before: np.ndarray) -> np.ndarray:
        at = {b: w for b, w in zip(self.buckets.tolist(), self.weights.tolist(), strict=True)}
        words_part = np.array([sum(at.get(b, 0.0) for b in r.tolist()) for r in rows])
        return words_part + before @ self.chained + self.bias


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _select(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """Buckets whose presence tells most about y (log-likelihood ratio of the 2 x 2 table)."""
    flat = np.concatenate(rows) if rows else np.zeros(0, np.int32)
    sign = np.repeat(y == 1, [len(r) for r in rows])
    pos = np.bincount(flat[sign], minlength=SPACE)
    neg = np.bincount(flat[~sign], minlength=SPACE)
    p, n = (y == 1).sum(), (y == 0).sum()
    live = np.flatnonzero(pos + neg >= 3)
    a, b = pos[live].astype(float), neg[live].astype(float)
    table = [(a, p), (b, n), (p - a, p), (n - b, n)]
    expected = [(a + b) * p / (p + n), (a + b) * n / (p + n), (p + n - a - b) * p / (p + n), (p + n - a - b) * n / (p + n)]
    score = sum(o * np.log(np.maximum(o, 1e-12) / np.maximum(e, 1e-12)) for (o, _), e in zip(table, expected, strict=True))
    top = live[np.argsort(-score, kind="stable")[:FEATURES]]
    return np.sort(top)


def fit_linear(rows: list[np.ndarray], before: np.ndarray, y: np.ndarray, l2: float = 0.3, rounds: int = 250) -> Linear:
    """Logistic regression by accelerated gradient steps on the selected presence matrix."""
    mean = float(y.mean()) if len(y) else 0.0
    if not 0 < mean < 1:
        return Linear(np.zeros(0, np.int64), np.zeros(0), np.zeros(before.shape[1]), float(np.log((mean + 1e-6) / (1 - mean + 1e-6))))
    chosen = _select(rows, y)
    slot = np.full(SPACE, -1, np.int32)
    slot[chosen] = np.arange(len(chosen))
    x = np.zeros((len(rows), len(chosen) + before.shape[1] + 1), np.float32)
    for i, r in enumerate(rows):
        s = slot[r]
        x[i, s[s >= 0]] = 1
    x[:, len(chosen) : -1] = before
    x[:, -1] = 1
    probe = np.ones(x.shape[1], np.float32)
    for _ in range(12):  # largest eigenvalue of x'x bounds the curvature
        probe = x.T @ (x @ probe)
        probe /= np.linalg.norm(probe)
    rate = 1 / (0.26 * float(np.linalg.norm(x.T @ (x @ probe))) + l2)
    w = look = np.zeros(x.shape[1], np.float32)
    t = 1.0
    for _ in range(rounds):
        grad = x.T @ (sigmoid(x @ look) - y).astype(np.float32) + np.float32(l2) * np.append(look[:-1], 0).astype(np.float32)
        new, t_new = look - np.float32(rate) * grad, (1 + (1 + 4 * t * t) ** 0.5) / 2
        look, w, t = new + np.float32((t - 1) / t_new) * (new - w), new, t_new
    return Linear(chosen, w[: len(chosen)].astype(float), w[len(chosen) : -1].astype(float), float(w[-1]))


def fit_chain(rows: list[np.ndarray], y: np.ndarray, fold: np.ndarray) -> list[Linear]:
    """A model per column of y, in order. fold: the fold of each row."""
    before, models = np.zeros((len(rows), 0)), []
    for j in range(y.shape[1]):
        models.append(fit_linear(rows, before, y[:, j]))
        if j + 1 < y.shape[1]:
            held_out = np.zeros(len(rows))
            for f in range(FOLDS):
                out = np.flatnonzero(fold == f)
                rest = np.flatnonzero(fold != f)
                model = fit_linear([rows[i] for i in rest], before[rest], y[rest, j])
                held_out[out] = sigmoid(model.raw([rows[i] for i in out], before[out]))
            before = np.column_stack([before, held_out])
    return models


def train(docs: DataFrame, labels: DataFrame, categories: dict[str, str], max_train: int = MAX_TRAIN) -> list[Linear]:
    """A chain over the categories (name -> SQL expression over labels with values 0 and 1), in the order given."""
    order = F.xxhash64("doc_id")
    marks = labels.where("doc_id is not null").select("doc_id", F.array(*(F.expr(c).cast("int") for c in categories.values())).alias("y"))
    marks = marks.where(~F.exists("y", lambda v: v.isNull())).dropDuplicates(["doc_id"])
    last = F.element_at("y", -1)
    some = marks.where(last == 1).orderBy(order, "doc_id").limit(max_train // 2)
    rest = marks.where(last == 0).orderBy(order, "doc_id").limit(max_train - max_train // 2)
    chosen = docs.where("text is not null").select("doc_id", "text").join(F.broadcast(some.union(rest)), "doc_id")
    found = chosen.mapInPandas(_buckets, "doc_id long, buckets binary, y array<int>").toPandas()
    found = found.sort_values("doc_id", kind="stable").drop_duplicates("doc_id")
    rows = [np.frombuffer(b, np.int32) for b in found.buckets]
    y = np.array([list(v) for v in found.y], float).reshape(len(rows), len(categories))
    fold = np.array([xxhash.xxh3_64_intdigest(str(i)) % FOLDS for i in found.doc_id], int)
    return fit_chain(rows, y, fold)


def probabilities(docs: DataFrame, models: list[Linear], names: list[str]) -> DataFrame:
    """docs with a probability column p_<name> for each category; their columns pass through
    (columns of these names are replaced)."""
    tables = [dict(zip(m.buckets.tolist(), m.weights.tolist(), strict=True)) for m in models]
    every = set().union(*tables)

    def predict(batches):
        known = _Known(lambda w: tuple(f for f in features(w) if f in every))
        for pdf in batches:
            p = np.zeros((len(pdf), len(models)))
            for i, text in enumerate(pdf.text):
                present = {f for w in words(text) for f in known[w]}
                for j, m in enumerate(models):
                    p[i, j] = sum(tables[j].get(f, 0.0) for f in sorted(present)) + p[i, :j] @ m.chained + m.bias
                    p[i, j] = sigmoid(p[i, j])
            yield pdf.assign(**{f"p_{n}": p[:, j] for j, n in enumerate(names)})

    docs = docs.drop(*(f"p_{n}" for n in names))
    schema = T.StructType([*docs.schema.fields, *(T.StructField(f"p_{n}", T.DoubleType()) for n in names)])
    return docs.mapInPandas(predict, schema)
