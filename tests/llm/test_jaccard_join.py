import re
from math import comb

import numpy as np
import pytest

from skewindex.llm import jaccard_join as jj

SCHEMA = "doc_id long, text string, lang string, component_id string"


def brute(rows, k, num, den):
    sets = {}
    for doc_id, text in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        grams = {tuple(words[i : i + k]) for i in range(len(words) - k + 1)} if len(words) >= k else {tuple(words)} if words else set()
        sets[doc_id] = grams
    comp = {i: i for i in sets}

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    index = {}
    for i, s in sorted(sets.items()):
        seen = set()
        for g in s:
            for j in index.setdefault(g, []):
                if j not in seen:
                    seen.add(j)
                    inter = len(s & sets[j])
                    if den * inter >= num * (len(s) + len(sets[j]) - inter):
                        a, b = sorted((root(i), root(j)))
                        comp[b] = a
            index[g].append(i)
    return {(i, len(s), root(i)) for i, s in sets.items()}


@pytest.mark.parametrize("k,num,den", [(3, 90, 100), (5, 8, 10)])
def test_equals_brute_force_on_documents(spark, data_dir, k, num, den):
    docs = spark.read.parquet(f"{data_dir}/documents.parquet")
    got = {(r.doc_id, r.n_shingles, r.component_id) for r in jj.jaccard_groups(docs, k, num, den).collect()}
    assert got == brute([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()], k, num, den)


def test_small_sets_near_copies_and_edges(spark):
    rng = np.random.default_rng(7)
    rows, i = [(0, None), (1, ""), (2, " \t\n"), (3, "One"), (4, "one"), (5, "one two")], 6
    for n in [3, 4, 8, 11, 12, 16, 19, 21, 22, 25, 31, 34, 60, 150]:
        for _ in range(6):
            base = [f"w{x}" for x in rng.integers(0, 10_000, n)]
            for edits in (0, 0, 1, 1, 1, 2, 3):
                words = list(base)
                for _ in range(edits):
                    words[rng.integers(0, n)] = f"w{rng.integers(0, 10_000)}"
                if rng.random() < 0.4:
                    words = words[: max(1, n - 1)]
                rows.append((i, " ".join(words)))
                i += 1
    common = " ".join(f"common{x}" for x in range(80))
    for _ in range(150):  # one frequent passage in different texts
        rows.append((i, f"{common} {' '.join(f'v{x}' for x in rng.integers(0, 10**6, 12))}"))
        i += 1
    base = [f"b{x}" for x in range(140)]
    for _ in range(150):  # a large group of near copies
        words = list(base)
        for _ in range(int(rng.integers(0, 5))):
            words[rng.integers(0, 140)] = f"e{rng.integers(0, 10**6)}"
        rows.append((i, " ".join(words)))
        i += 1
    docs = spark.createDataFrame([(a, b, None, "x") for a, b in rows] + [(None, "lost", None, None), (5, "one two", "en", "y")], SCHEMA)
    for k, num, den in ((3, 90, 100), (5, 8, 10)):
        got = {(r.doc_id, r.n_shingles, r.component_id) for r in jj.jaccard_groups(docs, k, num, den).collect()}
        assert got == brute(rows, k, num, den)


def test_empty_table(spark):
    assert jj.jaccard_groups(spark.createDataFrame([], SCHEMA)).collect() == []


def test_boundary_follows_cost():
    assert jj.enumeration_rows(19, 90, 100, 19) >= comb(19, 18)
    cheap = jj.choose_boundary([(10, 1000, 1.0)], 90, 100)
    dear = jj.choose_boundary([(10, 1000, 1e9), (20, 10, 1e9)], 90, 100)
    assert cheap < 10 <= 20 <= dear
