"""Exact top-k by integer inner product with cover trees over queries and data.

1. Coarse level: centres far apart in a bounded sample (SAMPLE vectors) cut the space into cells;
   data and queries are dealt to their nearest centre, and large cells by hash into blocks of bounded
   size. Every row lands in a block; the sample only shapes the blocks.
2. In a block the vectors form a cover tree: a node's children are centres more than half its radius
   apart, each covering the points within that distance; every node knows its exact covering
   radius. A node that would need more than a FANOUT-th of its points as children stays a leaf, since
   bounds would cost what scores cost. A block's tree is built once and stored with its vectors.
3. Every query block first meets the data block with the best bound, which gives each query a
   worst kth score. Then the pairs of a query block and a data block whose bound reaches the
   query block's worst kth score are searched ("a query set against all rows, in blocks").
4. A search descends both trees together, a level of node pairs at a time. A pair of nodes with
   centres q, p and radii r, s can score at most <q,p> + r|p| + s|q| + r s; if that is below the worst kth
   score of the query node's queries, the pair goes with all beneath it. Pairs of leaves, and
   pairs of few points, are scored by one matrix product.

Vectors are turned into integers floor(scale * x), and scores are exact: in doubles while sums
fit 2^52, else by products of 20-bit parts. Ties go to the smaller vec_id.

Defined results: vectors that are null, empty, or hold a null or non-finite component, and rows of
null vec_id, take no part; rows of equal vec_id count once (smallest row); only vectors of equal
length are compared; an empty table gives no rows; fewer than k candidates give fewer rows.
Scores that may need more than 64 bits raise. Other columns are not read.
"""

from __future__ import annotations

import pickle

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewindex.llm.common import save
from skewindex.llm.vectors import matrix, usable

DATA_BLOCK, QUERY_BLOCK = 4096, 1024
SAMPLE, CENTRES = 2048, 256  # vectors that shape the cells, cells at most
LEAF = 24  # points from which a node is split
FANOUT = 4  # points that a child must stand for on average
PROBE = 64  # points that tell whether a node is worth a split
CHEAP = 4096  # scores that are computed rather than bounded further
GATHER = 50_000  # node pairs whose bounds are computed at a time
GRID = 512  # data blocks whose bounds are computed together
NONE = np.iinfo(np.int64).min


class CoverTree:
    """Nodes as arrays: centre (a vector), radius, children [first, last) and points [lo, hi) in
    the order that the tree puts them in."""

    def __init__(self, points: np.ndarray):
        centre, self.radius, self.first, self.last, lo, hi, order = [], [], [], [], [], [], []

        def node(at: int, members: np.ndarray) -> tuple[int, np.ndarray]:
            centre.append(int(at))
            self.radius.append(float(np.linalg.norm(points[members] - points[at], axis=1).max()))
            for a in (self.first, self.last, lo, hi):
                a.append(0)
            return len(centre) - 1, members

        stack = [node(0, np.arange(len(points)))]
        while stack:  # depth first, so that a node's points are neighbours
            number, members = stack.pop()
            lo[number], hi[number] = len(order), len(order) + len(members)
            groups = self._split(points, members, centre[number], self.radius[number])
            self.first[number] = len(centre)
            stack += [node(at, group) for at, group in groups][::-1]
            self.last[number] = len(centre)
            if not groups:
                order.extend(members.tolist())
        self.first, self.last, self.lo, self.hi = (np.array(x, np.int64) for x in (self.first, self.last, lo, hi))
        self.radius, self.order = np.array(self.radius), np.array(order, np.int64)
        self.centre = points[centre]
        self.norm = np.linalg.norm(self.centre, axis=1)

    @staticmethod
    def _split(points: np.ndarray, members: np.ndarray, centre: int, radius: float) -> list[tuple[int, np.ndarray]]:
        """Centres more than radius/2 apart, the node's own first, with the points they cover;
        none if they are too many."""
        if len(members) <= LEAF or radius == 0:
            return []
        x = points[members]
        square = (x * x).sum(1)
        limit = (radius / 2) ** 2
        some = np.linspace(0, len(x) - 1, PROBE).astype(int)
        gaps = square[some][:, None] + square[some][None, :] - 2 * x[some] @ x[some].T
        if (np.triu(gaps <= limit, 1).sum(0) == 0).sum() > PROBE * (1 - 1 / FANOUT):
            return []
        nearest, owner, centres = np.full(len(members), np.inf), np.zeros(len(members), np.int64), []
        candidate = int(np.flatnonzero(members == centre)[0])
        while len(centres) <= 2 + len(members) // FANOUT:
            d = square + square[candidate] - 2 * (x @ x[candidate])
            d[candidate] = -1
            closer = d < nearest
            nearest[closer], owner[closer] = d[closer], len(centres)
            centres.append(candidate)
            far = np.flatnonzero(nearest > limit)
            if not len(far):
                return [(members[c], members[owner == i]) for i, c in enumerate(centres)] if len(centres) > 1 else []
            candidate = int(far[0])
        return []


def _beneath(tree: CoverTree, values: np.ndarray) -> np.ndarray:
    """Per node the smallest of the values (per ordered point) of all points under it."""
    out = np.full(len(tree.first), np.inf)
    for node in range(len(out) - 1, -1, -1):
        a, b = tree.first[node], tree.last[node]
        out[node] = out[a:b].min() if b > a else values[tree.lo[node] : tree.hi[node]].min()
    return out


def _parts(x: np.ndarray) -> list[np.ndarray]:
    """20-bit parts of integers, lowest first."""
    out, sign, rest = [], np.sign(x), np.abs(x)
    while not out or rest.any():
        high = np.floor(rest / 2.0**20)
        out.append(sign * (rest - high * 2.0**20))
        rest = high
    return out


def scores(q: np.ndarray, d: np.ndarray, same: np.ndarray) -> np.ndarray:
    """Exact integer inner products, NONE where `same`."""
    most = np.abs(q).max() * np.abs(d).max() * q.shape[1]
    if most < 2.0**52:
        out = (q @ d.T).astype(np.int64)
    else:
        about = q @ d.T
        error = 1e-12 * np.linalg.norm(q, axis=1)[:, None] * np.linalg.norm(d, axis=1)[None, :]
        if (np.where(same, 0, np.abs(about) + error) >= 2.0**63).any():
            raise OverflowError("a score may need more than 64 bits")
        out = np.zeros(about.shape, np.int64)
        for i, a in enumerate(_parts(q)):
            for j, b in enumerate(_parts(d)):
                if 20 * (i + j) < 64:  # what is above is a multiple of 2^64
                    out += (a @ b.T).astype(np.int64) << np.int64(20 * (i + j))
    out[same] = NONE
    return out


class _Best:
    """The k best (score, id) of every query so far; `least`: kth scores known from elsewhere."""

    def __init__(self, ids: np.ndarray, k: int, least: np.ndarray | None = None):
        self.own, self.k = ids, k
        self.least = np.full(len(ids), NONE) if least is None else least
        self.score = np.full((len(ids), k), NONE)
        self.id = np.full((len(ids), k), np.iinfo(np.int64).max)

    def worst(self, rows=slice(None)) -> np.ndarray:
        w = np.maximum(self.score[rows, -1], self.least[rows])
        return np.where(w == NONE, -np.inf, w.astype(np.float64))

    def offer(self, rows: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        """score: a row per query in `rows`, a column per id. No id is offered twice."""
        if score.shape[1] > 4 * self.k:  # the k best with all their ties
            edge = np.partition(score, -self.k, axis=1)[:, -self.k]
            at, col = np.nonzero((score >= np.maximum(edge, self.score[rows, -1])[:, None]) & (score > NONE))
        else:
            at, col = np.nonzero(score > NONE)
        if not len(at):
            return
        new = pd.DataFrame({"row": rows[at], "score": score[at, col], "id": ids[col]})
        some = np.unique(new.row.to_numpy())
        old_at, old_col = np.nonzero(self.score[some] > NONE)
        old = pd.DataFrame({"row": some[old_at], "score": self.score[some][old_at, old_col], "id": self.id[some][old_at, old_col]})
        both = pd.concat([old, new], ignore_index=True).sort_values(["row", "score", "id"], ascending=[True, False, True])
        place = both.groupby("row").cumcount().to_numpy()
        both, place = both[place < self.k], place[place < self.k]
        self.score[both.row, place], self.id[both.row, place] = both.score, both.id


def dual_tree_topk(qt: CoverTree, q: np.ndarray, q_ids: np.ndarray, dt: CoverTree, d: np.ndarray, d_ids: np.ndarray, k: int, least=None) -> tuple[_Best, int]:
    """The best k of every query among the data, and how many bounds and scores were computed.
    Vectors and ids stand in their tree's order."""
    best, work = _Best(q_ids, k, least), 0
    pairs = np.zeros((1, 2), np.int64)
    q_leaf, d_leaf = qt.first == qt.last, dt.first == dt.last
    q_size, d_size = qt.hi - qt.lo, dt.hi - dt.lo
    while len(pairs):
        a, b = pairs[:, 0], pairs[:, 1]
        bound = qt.radius[a] * dt.norm[b] + dt.radius[b] * qt.norm[a] + qt.radius[a] * dt.radius[b] + 1e-9 * (1 + qt.norm[a] * dt.norm[b])
        for i in range(0, len(pairs), GATHER):  # gathers two vectors a pair
            j = slice(i, i + GATHER)
            bound[j] += np.einsum("ij,ij->i", qt.centre[a[j]], dt.centre[b[j]])
        work += len(pairs)
        keep = bound >= _beneath(qt, best.worst())[a]
        pairs, bound = pairs[keep], bound[keep]
        a, b = pairs[:, 0], pairs[:, 1]
        done = q_leaf[a] & d_leaf[b] | (q_size[a] * d_size[b] <= CHEAP)
        ready, up = pairs[done], pairs[~done]
        # The most promising first; of a query node's pairs a share at a time, so that the scores found bound the rest.
        by = np.lexsort((-bound[done], ready[:, 0]))
        ready, edge = ready[by], bound[done][by]
        starts = np.flatnonzero(np.append(True, ready[1:, 0] != ready[:-1, 0])) if len(ready) else []
        for at, end in zip(starts, [*starts[1:], len(ready)], strict=False):
            rows = np.arange(qt.lo[ready[at, 0]], qt.hi[ready[at, 0]])
            step = 2
            while at < end and edge[at] >= best.worst(rows).min():
                cols = np.concatenate([np.arange(dt.lo[m], dt.hi[m]) for m in ready[at : min(at + step, end), 1]])
                work += len(rows) * len(cols)
                best.offer(rows, scores(q[rows], d[cols], q_ids[rows][:, None] == d_ids[cols][None, :]), d_ids[cols])
                at, step = at + step, 4 * step
        # Other pairs: the wider node opens.
        a, b = up[:, 0], up[:, 1]
        open_q = ~q_leaf[a] & (d_leaf[b] | (qt.radius[a] >= dt.radius[b]))
        parts = []
        for tree, side, rows in ((qt, 0, up[open_q]), (dt, 1, up[~open_q])):
            first, n = tree.first[rows[:, side]], tree.last[rows[:, side]] - tree.first[rows[:, side]]
            new = np.repeat(rows, n, axis=0)
            new[:, side] = np.repeat(first - (np.cumsum(n) - n), n) + np.arange(n.sum())
            parts.append(new)
        pairs = np.vstack(parts)
    return best, work


def _far_apart(vectors: DataFrame, count: int) -> dict[int, np.ndarray]:
    """Per length of vectors, up to `count` centres, each the sampled vector farthest from those before."""
    sample = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).collect()  # a bounded number of rows
    out = {}
    for dim in {r.dim for r in sample}:
        x = np.array([r.v for r in sample if r.dim == dim])
        at, near = [0], np.full(len(x), np.inf)
        while len(at) < min(count, len(x)):
            near = np.minimum(near, ((x - x[at[-1]]) ** 2).sum(1))
            if not near.max() > 0:
                break
            at.append(int(near.argmax()))
        out[dim] = x[at]
    return out


def _dealt(centres: dict[int, np.ndarray]):
    def dealt(batches):
        for pdf in batches:
            cell = np.zeros(len(pdf), np.int64)
            for dim, rows in pdf.groupby("dim").indices.items():
                if len(c := centres.get(dim, ())) > 1:
                    cell[rows] = ((c * c).sum(1) / 2 - matrix(pdf.v.iloc[rows]) @ c.T).argmin(1)
            yield pdf.assign(cell=cell)

    return dealt


def _built(pdf: pd.DataFrame) -> pd.DataFrame:
    """A block as one row: its tree, vectors and ids in the tree's order, and the ball around it."""
    x, ids = matrix(pdf.v), pdf.vec_id.to_numpy(np.int64)
    tree = CoverTree(x)
    x = x[tree.order]
    x = x.astype(np.int16) if np.abs(x).max() < 2**15 else x
    row = pdf[["dim", "block"]].head(1)
    return row.assign(packed=pickle.dumps((tree, x, ids[tree.order])), centre=tree.centre[0].tobytes(), radius=tree.radius[0])


def _blocks(vectors: DataFrame, centres: dict[int, np.ndarray], size: int) -> DataFrame:
    """(dim, block, packed, centre, radius) of all vectors."""
    dealt = vectors.mapInPandas(_dealt(centres), "vec_id long, v array<double>, dim int, cell long")
    parts = dealt.groupBy("dim", "cell").agg((F.floor(F.count("*") / size) + 1).alias("parts"))
    dealt = dealt.join(parts, ["dim", "cell"])
    dealt = dealt.withColumn("block", F.col("cell") * 2**32 + F.pmod(F.xxhash64("vec_id"), F.col("parts")))
    return save(dealt.groupBy("dim", "block").applyInPandas(_built, "dim int, block long, packed binary, centre binary, radius double"))


def _bounds(key, asked: pd.DataFrame, data: pd.DataFrame) -> pd.DataFrame:
    """The bound of the pairs of blocks that can reach the query block's worst kth score."""
    if not len(asked) or not len(data):
        return pd.DataFrame([], columns=["dim", "qb", "db", "bound"])
    q, d = (np.vstack([np.frombuffer(x) for x in side.centre]) for side in (asked, data))
    r, s = asked.radius.to_numpy()[:, None], data.radius.to_numpy()[None, :]
    qn, dn = np.linalg.norm(q, axis=1)[:, None], np.linalg.norm(d, axis=1)[None, :]
    bound = q @ d.T + r * dn + s * qn + r * s + 1e-9 * (1 + qn * dn)
    i, j = np.nonzero(bound >= asked.worst.to_numpy()[:, None])
    return pd.DataFrame({"dim": key[0], "qb": asked.block.to_numpy()[i], "db": data.block.to_numpy()[j], "bound": bound[i, j]})


def _pairs(asked: DataFrame, data: DataFrame, grids: int) -> DataFrame:
    """(dim, qb, db, bound) of pairs of blocks from their summaries; asked has `worst`."""
    left = asked.select("dim", "block", "centre", "radius", "worst").withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(grids - 1))))
    right = data.select("dim", "block", "centre", "radius", F.pmod(F.xxhash64("block"), F.lit(grids)).cast("int").alias("g"))
    return left.groupBy("dim", "g").cogroup(right.groupBy("dim", "g")).applyInPandas(_bounds, "dim int, qb long, db long, bound double")


def _search(k: int):
    """The best of a pair of blocks; with `least`, of those that reach the kth scores known before."""

    def search(key, asked: pd.DataFrame, data: pd.DataFrame) -> pd.DataFrame:
        if not len(asked) or not len(data):
            return pd.DataFrame([], columns=["query_id", "vec_id", "score"])
        (qt, q, q_ids), (dt, d, d_ids) = (pickle.loads(side.packed.iloc[0]) for side in (asked, data))
        least = np.frombuffer(asked.least.iloc[0], np.int64)
        best, _ = dual_tree_topk(qt, q.astype(np.float64), q_ids, dt, d.astype(np.float64), d_ids, k, least)
        rows, cols = np.nonzero(best.score > NONE)
        return pd.DataFrame({"query_id": best.own[rows], "vec_id": best.id[rows, cols], "score": best.score[rows, cols]})

    return search


def _first(k: int):
    """The kth scores of a query block's queries, in the tree's order, after one data block."""

    def first(key, asked: pd.DataFrame, data: pd.DataFrame) -> pd.DataFrame:
        (qt, q, q_ids), (dt, d, d_ids) = (pickle.loads(side.packed.iloc[0]) for side in (asked, data))
        best, _ = dual_tree_topk(qt, q.astype(np.float64), q_ids, dt, d.astype(np.float64), d_ids, k)
        row = asked[["dim", "qb"]].rename(columns={"qb": "block"})
        return row.assign(least=best.score[:, -1].tobytes(), worst=best.worst().min())

    return first


def _met(pairs: DataFrame, asked: DataFrame, data: DataFrame, columns: list[str]):
    """Cogroups of a pair's two blocks, one row each."""
    key = ["dim", "qb", "db"]
    left = pairs.select(*key).join(asked.withColumnRenamed("block", "qb"), ["dim", "qb"]).select(*(F.col(c).alias(c) for c in [*key, *columns]))
    right = pairs.select(*key).join(data.withColumnRenamed("block", "db"), ["dim", "db"]).select(*(F.col(c).alias(c) for c in [*key, "packed"]))
    return left.groupBy(*key).cogroup(right.groupBy(*key))


def top_k(rows: DataFrame, is_query: Column, k: int = 5, scale: int = 256) -> DataFrame:
    """query_id, rank (from 1), vec_id, score of the k best other rows of every query."""
    whole = F.transform("embedding", lambda x: F.floor(x * scale).cast("double"))
    vectors = save(usable(rows).select("vec_id", whole.alias("v"), F.size("embedding").alias("dim")))
    queries = vectors.where(is_query)
    centres = _far_apart(vectors, min(CENTRES, vectors.count() // DATA_BLOCK + 1))
    data = _blocks(vectors, centres, DATA_BLOCK)
    few = queries.count() // QUERY_BLOCK + 1
    asked = _blocks(queries, {dim: c[:few] for dim, c in centres.items()}, QUERY_BLOCK)
    grids = data.count() // GRID + 1
    best = _pairs(asked.withColumn("worst", F.lit(float("-inf"))), data, grids).groupBy("dim", "qb").agg(F.max_by("db", F.struct("bound", "db")).alias("db"))
    known = save(_met(best, asked, data, ["packed"]).applyInPandas(_first(k), "dim int, block long, least binary, worst double"))
    asked = asked.join(known, ["dim", "block"])
    found = _met(_pairs(asked, data, grids), asked, data, ["packed", "least"]).applyInPandas(_search(k), "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(f"rank <= {int(k)}").select("query_id", "rank", "vec_id", "score")
