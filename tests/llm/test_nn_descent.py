import numpy as np
import pytest

from skewindex.llm import nn_descent as nd

SCHEMA = "vec_id long, embedding array<double>, label int, kept string"


def brute(rows, cosine=0.93):
    """vec_id -> (links, component) by comparison of all pairs."""
    ids, units, labels, out = [], [], [], {}
    for i, v, label in rows:
        out[i] = (0, i)
        if label is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v):
            ids.append(i)
            units.append(np.asarray(v, float) / np.linalg.norm(v))
            labels.append(label)
    dims = {len(u) for u in units}
    for label in set(labels):
        for dim in dims:
            at = [j for j in range(len(ids)) if labels[j] == label and len(units[j]) == dim]
            if not at:
                continue
            m = np.vstack([units[j] for j in at])
            near = m @ m.T >= cosine
            np.fill_diagonal(near, False)
            comp = np.array([ids[j] for j in at])
            while True:
                new = np.array([min(comp[x], comp[near[x]].min(initial=comp[x])) for x in range(len(at))])
                if (new == comp).all():
                    break
                comp = new
            for x, j in enumerate(at):
                out[ids[j]] = (int(near[x].sum()), int(comp[x]))
    return out


def test_no_links_in_the_given_table(spark, data_dir):
    rows = spark.read.parquet(f"{data_dir}/embeddings.parquet")
    assert {(r.n_links, r.kept) for r in nd.near_duplicates(rows).collect()} == {(0, True)}


def test_recall_on_planted_copies(spark):
    rng = np.random.default_rng(9)
    given = [(r.vec_id, r.embedding, r.label) for r in spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").collect()]
    rows = list(given)
    for i, v, label in given[:400]:  # pairs, some longer chains and groups
        for c in range(1 + (i % 7 == 0) + 20 * (i % 61 == 0)):
            rows.append((10**6 + 100 * i + c, (np.asarray(v) + rng.normal(size=len(v)) * 0.03).tolist(), label))
    truth = brute(rows)
    got = {r.vec_id: (r.n_links, r.component_id) for r in nd.near_duplicates(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA)).collect()}
    linked = [i for i, x in truth.items() if x[0]]
    assert len(linked) > 700 and set(got) == set(truth)
    assert sum(got[i] == truth[i] for i in linked) >= 0.98 * len(linked)
    assert all(got[i][0] <= truth[i][0] for i in truth)


def test_saturated_lists_and_edges(spark, monkeypatch):
    monkeypatch.setattr(nd, "BLOCK", 40)
    rng = np.random.default_rng(8)
    base = rng.normal(size=16)
    rows = [(i, (base + rng.normal(size=16) * 0.1).tolist(), 1) for i in range(200)]  # far more links than a list holds
    rows += [(200 + i, base.tolist(), 1) for i in range(60)] + [(260 + i, (3 * base).tolist(), 2) for i in range(3)]
    rows += [(300 + i, rng.normal(size=16).tolist(), i % 3) for i in range(300)]
    rows += [(700, None, 1), (701, [], 1), (702, [0.0] * 16, 1), (703, [1.0, None], 1), (704, base.tolist(), None), (705, [float("nan")] * 16, 1), (706, base[:8].tolist(), 1), (707, base[:8].tolist(), 1)]
    table = spark.createDataFrame([(*r, "x") for r in rows] + [(None, base.tolist(), 1, "x"), (706, base[:8].tolist(), 1, "y")], SCHEMA)
    got = nd.near_duplicates(table).collect()
    truth = brute(rows)
    assert len(got) == len(rows)
    wrong = [r for r in got if (r.n_links, r.component_id) != truth[r.vec_id]]
    assert len(wrong) <= 2 and all(r.kept == (r.vec_id == r.component_id) for r in got)
    assert nd.near_duplicates(table.limit(0)).collect() == []


def around(rng, centre, n, cosine):
    """n unit vectors that have about the cosine with each other."""
    noise = rng.normal(size=(n, len(centre)))
    noise -= np.outer(noise @ centre, centre)
    noise /= np.linalg.norm(noise, axis=1, keepdims=True)
    return np.sqrt(cosine) * centre + np.sqrt(1 - cosine) * noise


def test_links_between_saturated_groups(spark):
    rng = np.random.default_rng(3)
    centre, aside = np.linalg.qr(rng.normal(size=(64, 2)))[0].T
    rows = []
    for g in range(3):  # cosine about .99 within a group, about .945 between neighbours
        angle = g * np.arccos(0.945 / 0.99)
        for v in around(rng, np.cos(angle) * centre + np.sin(angle) * aside, 30, 0.99):
            rows.append((len(rows), v.tolist(), 1))
    rows += [(1000 + i, rng.normal(size=64).tolist(), 1) for i in range(300)]
    truth = brute(rows)
    assert all(truth[i][0] > 40 and truth[i][1] == 0 for i in range(90))
    got = nd.near_duplicates(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA)).collect()
    assert {r.vec_id: (r.n_links, r.component_id) for r in got} == truth


def pairs(rng, n, cosine, noise):
    """n pairs at the cosine, and unrelated vectors, of one label."""
    rows = [(i, v.tolist(), 1) for i, v in enumerate(rng.normal(size=(noise, 64)))]
    for i in range(n):
        a = around(rng, np.linalg.qr(rng.normal(size=(64, 1)))[0][:, 0], 1, 0.5)[0]
        b = around(rng, a, 1, cosine**2)[0]
        rows += [(10**6 + 2 * i, a.tolist(), 1), (10**6 + 2 * i + 1, b.tolist(), 1)]
    return rows


def wrong(got, truth):
    return [i for i, x in truth.items() if got[i] != x]


def found(spark, rows):
    out, recall = nd.audited(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA))
    return {r.vec_id: (r.n_links, r.component_id) for r in out.collect()}, recall


def test_few_links_in_a_large_label(spark):
    rows = pairs(np.random.default_rng(4), 300, 0.94, 12_000)
    truth = brute(rows)
    got, recall = found(spark, rows)
    assert sum(n for n, _ in truth.values()) == 600
    assert len(wrong(got, truth)) <= 2 * 0.02 * 300 and recall >= nd.AIM


def test_projections_follow_the_label(spark):
    """Rounds of projections grow slowly, and a pair at the threshold meets in one of them."""
    rows = {}
    for n in (1_000, 64_000):
        vectors = spark.range(n).selectExpr("1L AS label", "4 AS dim", "id", "cast(concat(chr(id % 90), chr(id % 71), chr(id % 53), chr(id % 47)) AS binary) AS q")
        rows[n] = nd._meeting_groups(vectors, 0.93, 0).count() / n
    assert rows[1_000] < rows[64_000] < 4 * rows[1_000]


def test_an_audit_that_fails_leads_to_all_links(spark, monkeypatch):
    rows = pairs(np.random.default_rng(5), 60, 0.94, 200)
    truth = brute(rows)
    monkeypatch.setattr(nd, "BLOCK", 40)
    lists = spark.createDataFrame([], "u long, v long, s double, kth double")
    monkeypatch.setattr(nd, "descend", lambda *_: lists)  # finds nothing
    assert found(spark, rows) == (truth, 1.0)


def test_audit_counts_links(spark):
    rows = around(np.random.default_rng(6), np.eye(16)[0], 20, 0.99)
    vectors = spark.createDataFrame([(1, 16, i, v.tobytes(), 1, False) for i, v in enumerate(rows)], "label long, dim int, id long, unit binary, copies long, full boolean")
    counted = spark.createDataFrame([(i, 19 if i % 2 else 1) for i in range(20)], "id long, n long")
    assert nd.audit(counted, nd._blocks(vectors), nd._blocks(vectors), 0.93) == 200 / 380


@pytest.mark.parametrize("block", [1024, 30])
@pytest.mark.parametrize("cosine", [0.99, 0.935])
def test_one_large_component(spark, monkeypatch, block, cosine):
    """Balls that are linked as a whole, and balls that must be compared, with vectors near them."""
    monkeypatch.setattr(nd, "BLOCK", block)
    monkeypatch.setattr(nd, "MEETING", 64)
    rng = np.random.default_rng(7)
    base = np.linalg.qr(rng.normal(size=(32, 1)))[0][:, 0]
    rows = [(i, v.tolist(), 1) for i, v in enumerate(around(rng, base, 300, cosine))]
    rows += [(1000 + i, v.tolist(), 1) for i, v in enumerate(around(rng, base, 40, 0.9))] + [(2000 + i, rows[i][1], 1) for i in range(5)]
    rows += [(3000 + i, rng.normal(size=32).tolist(), 1 + i % 2) for i in range(100)]
    got, _ = found(spark, rows)
    assert wrong(got, brute(rows)) == []
