"""Near-duplicate removal against comparison of all pairs."""

import random
import re

from skewindex.operators import dedupe

SCHEMA = "doc_id long, text string"


def brute(rows, k=5, threshold=0.8):
    """doc_ids without a smaller one of equal text or at the threshold."""
    sets, texts = {}, dict(rows)
    for i, text in rows:
        w = re.findall(r"[^\W\d_]+", text.lower())
        sets[i] = {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if w else set()
    near = lambda a, b: sets[a] and len(sets[a] & sets[b]) >= threshold * len(sets[a] | sets[b])
    return {b for b in sets if not any(a < b and (texts[a] == texts[b] or near(a, b)) for a in sets)}


def kept(spark, rows):
    return {r.doc_id for r in dedupe.dedupe_near(spark.createDataFrame(rows, SCHEMA)).collect()}


def prose(rng, n):
    return ["".join(rng.choices("abcdefghij", k=6)) for _ in range(n)]


def test_equal_shingles_of_different_texts(spark):
    rng = random.Random(1)
    rows = []
    for i in range(10):
        w = prose(rng, 40)
        rows += [(4 * i, " ".join(w)), (4 * i + 1, " ".join(w).upper()), (4 * i + 2, ", ".join(w) + "."), (4 * i + 3, " 7 ".join(w))]
    assert brute(rows) == set(range(0, 40, 4))
    assert kept(spark, rows) == brute(rows)


def test_members_of_a_bucket_that_miss_its_first(spark):
    rng = random.Random(2)
    rows = []
    for g in range(40):  # the first is at about .65 with the others, these at .9 with each other
        w, tail = prose(rng, 160), prose(rng, 28)
        other = [*w[:-28], *tail]
        rows += [(3 * g, " ".join(w)), (3 * g + 1, " ".join(other)), (3 * g + 2, " ".join([*other[3:], *prose(rng, 3)]))]
    assert brute(rows) == {i for i, _ in rows if i % 3 < 2}
    assert kept(spark, rows) == brute(rows)


def test_chain_through_a_member_that_matches_the_first(spark):
    rng = random.Random(3)
    rows = []
    for g in range(40):  # windows of a passage: neighbours at about .88, the ends at about .77
        w = prose(rng, 200)
        rows += [(3 * g + i, " ".join(w[10 * i : 10 * i + 160])) for i in (0, 1, 2)]
    assert kept(spark, rows) == brute(rows) == {3 * g for g in range(40)}


def test_short_texts(spark):
    rows = [(1, "One two"), (2, "one, TWO!"), (3, "two one"), (4, ""), (5, "1 2"), (6, "3"), (7, "one two three four")]
    assert kept(spark, rows) == brute(rows) == {1, 3, 4, 5, 6, 7}
