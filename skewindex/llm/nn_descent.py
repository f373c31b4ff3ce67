"""Embedding near-duplicates by NN-descent.

1. Equal vectors of a label collapse to the one of smallest id. The rest are normalised.
2. First neighbours: in rounds of random projections, vectors of a label with the same sign pattern
   are compared in groups of about GROUP. The rounds are as many as make a pair at the threshold
   meet with a chance of 1 - MISS, which grows slowly with the label (about its size to the power 0.18).
3. Rounds of NN-descent: every vector is a hub that brings its neighbours, and those that have it as
   a neighbour, together; each of them proposes itself to the others where it beats their worst
   neighbour. The vectors travel as bytes (quantised), a hub's meeting is a small matrix product, and
   only improvements are written. Rounds end when they add few links.
4. Edges that could reach the threshold are verified in double precision.
5. A list that is full of links is saturated: its vector may have more links than the list holds.
   Only these are enlarged, to all their links: saturated vectors of a component form balls of at most
   about BLOCK vectors, and every vector of the label meets the balls' centres. By the triangle
   inequality of angles it is linked with none of a ball, with all of it, or has to be compared. A ball counts as a
   whole where it can, so that a dense group of any size moves each vector once.
6. The result is audited: AUDIT vectors are compared with their whole label, and the share of their links that the
   result holds is the recall. While it is below AIM, further projections are drawn (ATTEMPTS in
   all); if that does not help, all vectors of a label are compared in blocks.

Recall: links of a saturated vector are exact. A link of two others is missed only if no list shows
it; the audit's figure is returned by `audited`.

Defined results: vectors that are null, empty, zero or hold null or non-finite components, and
those of null label, link with nothing and keep their own component. Vectors of different
length never link. Rows of null vec_id are left out; rows of equal vec_id count once (smallest usable
row). Other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skewindex.llm.common import components, save
from skewindex.llm.vectors import usable

LIST = 12  # neighbours kept
NEAR = 4  # neighbours that a first comparison proposes beside links
REVERSED = 12  # hubs that a vector is shown to in reverse (chosen by hash)
GROUP = 256  # vectors of a first comparison
MISS = 0.01  # chance that a pair at the threshold meets in no first comparison
ROUNDS = 3
AUDIT, AIM, ATTEMPTS = 4096, 0.97, 3  # vectors audited, recall to reach, sets of projections drawn for it
BLOCK = 1024  # vectors of a ball or a block
BALLS = 512  # balls that a block of vectors meets at a time
MEETING = 4096  # vectors compared with a ball at a time
QUANTUM = 0.02  # more than the error of a cosine between quantised vectors
SLACK = 1e-6  # more than the error of an angle


def _pack(batches):
    """Unit vectors: exact, and as bytes scaled to their largest component."""
    for pdf in batches:
        if len(pdf):
            units = []
            for x in pdf.embedding:
                x = np.asarray(x, np.float64)
                x = x / np.abs(x).max()
                units.append(x / np.sqrt(x @ x))
            scaled = [np.round(u * (127 / np.abs(u).max())).astype(np.int8).tobytes() for u in units]
            yield pd.DataFrame({"label": pdf.label, "dim": [len(u) for u in units], "id": pdf.vec_id, "unit": [u.tobytes() for u in units], "q": scaled})


def _signs(width: int, rounds: int, seed: int):
    """Sign pattern of each vector in every projection round."""

    def signs(batches):
        for pdf in batches:
            out = []
            for dim, part in pdf.groupby("dim"):
                planes = np.random.default_rng([seed, int(dim)]).normal(size=(rounds, int(dim), width))
                v = np.vstack([np.frombuffer(x, np.int8) for x in part.q]).astype(np.float32)
                for t in range(rounds):
                    code = ((v @ planes[t].astype(np.float32)) > 0) @ (np.int64(1) << np.arange(width))
                    own = part.rounds.to_numpy() > t
                    out.append(pd.DataFrame({"label": part.label, "dim": dim, "t": t, "code": code, "bits": part.bits, "id": part.id})[own])
            if out:
                yield pd.concat(out, ignore_index=True)

    return signs


def _cosines(q) -> np.ndarray:
    v = np.vstack([np.frombuffer(x, np.int8) for x in q]).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    return v @ v.T


def _first(threshold: float):
    """First neighbours in a group: the NEAR nearest, and more where they could be links."""

    def first(batches):
        for pdf in batches:
            out = []
            for members in pdf.members:
                ids = np.array([m["id"] for m in members])
                sims = _cosines([m["q"] for m in members])
                np.fill_diagonal(sims, -2)
                k = min(LIST, len(ids) - 1)
                top = np.argpartition(-sims, k - 1, axis=1)[:, :k]
                near = np.take_along_axis(sims, top, 1)
                at, col = np.nonzero((near >= threshold) | (near >= -np.sort(-near, axis=1)[:, min(NEAR, k) - 1][:, None]))
                out.append(pd.DataFrame({"u": ids[at], "v": ids[top[at, col]], "s": near[at, col].astype(np.float64)}))
            if out:
                yield pd.concat(out, ignore_index=True)

    return first


def _meet(batches):
    """Meetings of hubs: members' mutual cosines, those that better a member's list."""
    for pdf in batches:
        out = []
        for members in pdf.members:
            ids = np.array([m["id"] for m in members])
            ids, at = np.unique(ids, return_index=True)
            if len(ids) < 2:
                continue
            kth = np.array([members[i]["kth"] for i in at])
            sims = _cosines([members[i]["q"] for i in at])
            np.fill_diagonal(sims, -2)
            a, b = np.nonzero(sims > kth[:, None] + 1e-6)
            out.append(pd.DataFrame({"u": ids[a], "v": ids[b], "s": sims[a, b].astype(np.float64)}))
        if out:
            yield pd.concat(out, ignore_index=True)


def _best_of(proposals: DataFrame) -> DataFrame:
    """Lists (u, v, s, kth) out of proposals (u, v, s): the LIST nearest, and the worst of a full list."""
    once = proposals.groupBy("u", "v").agg(F.max("s").alias("s"))
    own = Window.partitionBy("u")
    best = once.withColumn("place", F.row_number().over(own.orderBy(F.desc("s"), "v"))).where(f"place <= {LIST}")
    kth = F.when(F.count("*").over(own) == LIST, F.min("s").over(own)).otherwise(F.lit(-1.0))
    return best.select("u", "v", "s", kth.alias("kth"))


def _meeting_groups(vectors: DataFrame, cosine: float, seed: int) -> DataFrame:
    """(label, dim, t, code, part, id): who meets whom in the first comparisons."""
    stay = 1 - np.arccos(cosine) / np.pi  # a pair at the threshold agrees in a sign
    bits = F.greatest(F.lit(0), F.ceil(F.log2(F.col("count") / GROUP))).cast("int")
    rounds = F.when(F.col("bits") == 0, 1).otherwise(F.ceil(np.log(MISS) / F.log(1 - F.pow(F.lit(float(stay)), F.col("bits"))))).cast("int")
    sizes = vectors.groupBy("label", "dim").count().withColumn("bits", bits).withColumn("rounds", rounds).drop("count")
    most = sizes.agg(F.max("bits"), F.max("rounds")).first()
    width = min((most[0] or 0) + 16, 62)
    dealt = vectors.join(sizes, ["label", "dim"]).select("label", "dim", "id", "q", "bits", "rounds")
    codes = save(dealt.mapInPandas(_signs(width, most[1] or 1, seed), "label long, dim int, t int, code long, bits int, id long"))
    key = ["label", "dim", "t", "code"]
    # Frequent patterns take further bits, and are split by hash beyond that, differently in each round.
    prefix = "code & (shiftleft(1L, bits) - 1)"
    hot = codes.withColumn("code", F.expr(prefix)).groupBy(*key).count().where(f"count > {2 * GROUP}")
    longer = F.ceil(F.log2(F.col("count") / GROUP)).cast("int")
    hot = hot.select(*key[:3], F.col("code").alias("p"), longer.alias("more"))
    codes = codes.withColumn("p", F.expr(prefix)).join(hot, [*key[:3], "p"], "left").drop("p")
    codes = codes.withColumn("bits", F.least(F.col("bits") + F.coalesce("more", F.lit(0)), F.lit(width))).withColumn("code", F.expr(prefix))
    codes = codes.withColumn("code", F.concat_ws(":", "bits", "code")).select(*key, "id")
    hot = codes.groupBy(*key).count().where(f"count > {2 * GROUP}")
    part = F.when(F.col("count").isNull(), 0).otherwise(F.pmod(F.xxhash64("id", "t"), F.expr(f"count div {GROUP} + 1")))
    return codes.join(hot, key, "left").select(*key, part.alias("part"), "id")


def descend(vectors: DataFrame, cosine: float, seed: int = 0, known: DataFrame | None = None) -> DataFrame:
    """Neighbour lists of packed vectors; `known`: lists to go on from."""
    coded, groups = vectors.select("id", "q"), _meeting_groups(vectors, cosine, seed)
    members = groups.join(coded, "id").groupBy("label", "dim", "t", "code", "part").agg(F.collect_list(F.struct("id", "q")).alias("members"))
    first = members.where("size(members) > 1").select("members").mapInPandas(_first(cosine - QUANTUM), "u long, v long, s double")
    lists = save(_best_of(first if known is None else first.union(known.select("u", "v", "s"))))
    links = lists.where(F.col("s") >= cosine - QUANTUM).count()
    for _ in range(ROUNDS):
        ends = lists.groupBy("u").agg(F.min("kth").alias("kth"))
        reversed_ = (
            lists.select(F.col("v").alias("hub"), F.col("u").alias("id"))
            .withColumn("place", F.row_number().over(Window.partitionBy("hub").orderBy(F.xxhash64("hub", "id"), "id")))
            .where(f"place <= {REVERSED}")
            .select("hub", "id")
        )
        seats = lists.select(F.col("u").alias("hub"), F.col("v").alias("id")).union(reversed_).union(ends.select(F.col("u").alias("hub"), F.col("u").alias("id"))).distinct()
        members = (
            seats.join(coded, "id")
            .join(ends.select(F.col("u").alias("id"), "kth"), "id", "left")
            .groupBy("hub")
            .agg(F.collect_list(F.struct("id", "q", F.coalesce("kth", F.lit(-1.0)).alias("kth"))).alias("members"))
        )
        better = members.select("members").mapInPandas(_meet, "u long, v long, s double")
        lists = save(_best_of(lists.select("u", "v", "s").union(better)))
        before, links = links, lists.where(F.col("s") >= cosine - QUANTUM).count()
        if links <= 1.005 * before:
            break
    return lists


def _packed(pdf: pd.DataFrame) -> pd.DataFrame:
    """The vectors of a block as one row."""
    first = pdf[["label", "dim", "block"]].head(1)
    return first.assign(ids=pdf.id.to_numpy(np.int64).tobytes(), units=b"".join(pdf.unit), copies=pdf.copies.to_numpy(np.int64).tobytes(), full=pdf.full.to_numpy(bool).tobytes())


def _roots(near: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each row and column of a matrix of links the smallest row that it reaches over links."""
    rows, none = np.arange(len(near)), len(near)
    while True:
        columns = np.where(near, rows[:, None], none).min(axis=0)
        new = np.minimum(rows, np.where(near, columns[None, :], none).min(axis=1))
        if (new == rows).all():
            return rows, columns
        rows = new


def _block_links(cosine: float):
    def compare(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        columns = ["id", "n", "root"]
        if not len(left) or not len(right):
            return pd.DataFrame([], columns=columns)
        a, b = (np.frombuffer(side.ids.iloc[0], np.int64) for side in (left, right))
        u, v = (np.frombuffer(side.units.iloc[0]).reshape(len(ids), -1) for side, ids in ((left, a), (right, b)))
        near = (u @ v.T >= cosine) & (a[:, None] != b[None, :])
        n = near @ np.frombuffer(right.copies.iloc[0], np.int64)
        i, j = np.flatnonzero(near.any(axis=1)), np.flatnonzero(near.any(axis=0))
        if not len(i):
            return pd.DataFrame([], columns=columns)
        rows, cols = _roots(near[np.ix_(i, j)])
        return pd.DataFrame({"id": np.concatenate([a[i], b[j]]), "n": np.concatenate([n[i], np.zeros(len(j), np.int64)]), "root": a[i][np.concatenate([rows, cols])]})

    return compare


def _blocks(vectors: DataFrame) -> DataFrame:
    """Packed blocks by hash of id in each label and dimension."""
    counts = vectors.groupBy("label", "dim").agg((F.floor(F.count("*") / BLOCK) + 1).alias("blocks"))
    dealt = vectors.join(counts, ["label", "dim"]).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")))
    return save(dealt.groupBy("label", "dim", "block").applyInPandas(_packed, "label long, dim int, block long, ids binary, units binary, copies binary, full binary"))


def _against_label(chosen: DataFrame, every: DataFrame, cosine: float) -> DataFrame:
    """Chosen blocks against all blocks of their label. Rows (id, n, root): the sum of n over an
    id of a chosen block is its number of links, and id and root are one component."""
    key = ["label", "dim"]
    left = chosen.withColumnRenamed("block", "x").join(every.select(*key, F.col("block").alias("y")), key)
    right = every.withColumnRenamed("block", "y").join(chosen.select(*key, F.col("block").alias("x")), key)
    key += ["x", "y"]
    left, right = (side.select(*(F.col(c).alias(c) for c in [*key, "ids", "units", "copies"])) for side in (left, right))
    return save(left.groupBy(*key).cogroup(right.groupBy(*key)).applyInPandas(_block_links(cosine), "id long, n long, root long"))


def _ball(pdf: pd.DataFrame) -> pd.DataFrame:
    """Saturated vectors of a component as one row, with the ball of angles around them."""
    units = np.vstack([np.frombuffer(x) for x in pdf.unit])
    centre = units.sum(0)
    centre = centre / max(np.sqrt(centre @ centre), 1e-300)
    radius = float(np.arccos(np.clip(units @ centre, -1, 1)).max())
    copies = pdf.copies.to_numpy(np.int64)
    row = pdf[["label", "dim"]].head(1)
    return row.assign(ball=pdf.id.min(), centre=centre.tobytes(), radius=radius, weight=copies.sum(), ids=pdf.id.to_numpy(np.int64).tobytes(), units=units.tobytes(), copies=copies.tobytes())


def _meet_balls(cosine: float):
    """A block of vectors against the centres of balls. Rows (id, n, root, ball): links of a vector with balls that
    it is linked with as a whole (no ball); n to be added to all members of a ball (no id); and
    vectors to be compared with a ball (no n)."""
    edge = float(np.arccos(cosine))

    def meet(key, block: pd.DataFrame, balls: pd.DataFrame) -> pd.DataFrame:
        columns = ["id", "n", "root", "ball"]
        if not len(block) or not len(balls):
            return pd.DataFrame([], columns=columns)
        ids, copies = (np.frombuffer(block[c].iloc[0], np.int64) for c in ("ids", "copies"))
        full, units = np.frombuffer(block.full.iloc[0], bool), np.frombuffer(block.units.iloc[0]).reshape(len(ids), -1)
        names, radius = balls.ball.to_numpy(), balls.radius.to_numpy()[None, :]
        angle = np.arccos(np.clip(units @ np.vstack([np.frombuffer(x) for x in balls.centre]).T, -1, 1))
        whole = angle + radius <= edge - SLACK
        open_ = ~whole & (angle - radius <= edge + SLACK)
        own = np.stack([np.isin(ids, np.frombuffer(x, np.int64)) for x in balls.ids], axis=1)
        n = whole @ balls.weight.to_numpy() - (whole & own).any(axis=1) * copies
        i, j = np.flatnonzero(whole.any(axis=1)), np.flatnonzero(whole.any(axis=0))
        out = []
        if len(i):
            rows, cols = _roots(whole[np.ix_(i, j)])
            out.append(pd.DataFrame({"id": np.concatenate([ids[i], names[j]]), "n": np.concatenate([n[i], np.zeros(len(j), np.int64)]), "root": ids[i][np.concatenate([rows, cols])]}))
            out.append(pd.DataFrame({"ball": names[j], "n": (copies * ~full) @ whole[:, j]}))
        i, j = np.nonzero(open_)
        out.append(pd.DataFrame({"id": ids[i], "ball": names[j]}))
        return pd.concat(out, ignore_index=True).reindex(columns=columns).astype("Int64")

    return meet


def _compare(cosine: float):
    """Vectors against the members of a ball. Rows (id, n, root): links with members, and of
    members with vectors that are not saturated."""

    def compare(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame([], columns=["id", "n", "root"])
        a, b = left.id.to_numpy(np.int64), np.frombuffer(right.ids.iloc[0], np.int64)
        u, v = np.vstack([np.frombuffer(x) for x in left.unit]), np.frombuffer(right.units.iloc[0]).reshape(len(b), -1)
        near = (u @ v.T >= cosine) & (a[:, None] != b[None, :])
        n = near @ np.frombuffer(right.copies.iloc[0], np.int64)
        back = (left.copies.to_numpy(np.int64) * ~left.full.to_numpy(bool)) @ near
        i, j = np.flatnonzero(near.any(axis=1)), np.flatnonzero(near.any(axis=0))
        rows, cols = _roots(near[np.ix_(i, j)])
        return pd.DataFrame({"id": np.concatenate([a[i], b[j]]), "n": np.concatenate([n[i], back[j]]), "root": a[i][np.concatenate([rows, cols])]})

    return compare


def _saturated_links(vectors: DataFrame, blocks: DataFrame, links: DataFrame, cosine: float) -> DataFrame:
    """(id, n, root) of all links with a saturated end: sums of n by id, and edges id-root of components."""
    groups = components(links).withColumnRenamed("node", "id")
    full = vectors.where("full").join(groups, "id", "left").withColumn("component", F.coalesce("component", "id"))
    parts = full.groupBy("label", "dim", "component").agg((F.floor(F.count("*") / BLOCK) + 1).alias("parts"))
    full = full.join(parts, ["label", "dim", "component"]).withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")))
    schema = "label long, dim int, ball long, centre binary, radius double, weight long, ids binary, units binary, copies binary"
    balls = save(full.groupBy("label", "dim", "component", "part").applyInPandas(_ball, schema))
    grids = balls.groupBy("label", "dim").agg((F.floor(F.count("*") / BALLS) + 1).alias("grids"))
    dealt = balls.join(grids, ["label", "dim"]).withColumn("g", F.pmod(F.xxhash64("ball"), F.col("grids")))
    key = ["label", "dim", "block", "g"]
    left = blocks.join(grids, ["label", "dim"]).withColumn("g", F.explode(F.sequence(F.lit(0).cast("long"), F.col("grids") - 1)))
    right = dealt.join(blocks.select("label", "dim", "block"), ["label", "dim"])
    left = left.select(*(F.col(c).alias(c) for c in [*key, "ids", "units", "copies", "full"]))
    right = right.select(*(F.col(c).alias(c) for c in [*key, "ball", "centre", "radius", "weight", "ids"]))
    met = save(left.groupBy(*key).cogroup(right.groupBy(*key)).applyInPandas(_meet_balls(cosine), "id long, n long, root long, ball long"))
    open_ = met.where("n is null").select("ball", "id")
    sizes = open_.groupBy("ball").agg((F.floor(F.count("*") / MEETING) + 1).alias("parts"))
    part = F.pmod(F.xxhash64("id"), F.col("parts"))
    asked = open_.join(sizes, "ball").select("ball", part.alias("part"), "id").join(vectors.select("id", "unit", "copies", "full"), "id")
    held = balls.join(sizes, "ball").withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    held = held.select(*(F.col(c).alias(c) for c in ("ball", "part", "ids", "units", "copies")))
    compared = save(asked.groupBy("ball", "part").cogroup(held.groupBy("ball", "part")).applyInPandas(_compare(cosine), "id long, n long, root long"))
    sums = met.where("id is null").groupBy("ball").agg(F.sum("n").alias("n")).where("n > 0")
    members = balls.select("ball", "ids").mapInPandas(_members, "ball long, id long")
    spread = members.join(sums, "ball").select("id", "n", F.col("id").alias("root"))
    return compared.union(met.where("ball is null").select("id", "n", "root")).union(spread)


def _members(batches):
    for pdf in batches:
        for ball, ids in zip(pdf.ball, pdf.ids, strict=True):
            yield pd.DataFrame({"ball": ball, "id": np.frombuffer(ids, np.int64)})


def _counted(vectors: DataFrame, lists: DataFrame, cosine: float) -> tuple[DataFrame, DataFrame]:
    """(id, n) with the links of every vector, copies counted, and (node, component)."""
    close = lists.where(F.col("s") >= cosine - QUANTUM).select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).distinct()

    def exact(batches):
        for pdf in batches:
            s = [np.frombuffer(x) @ np.frombuffer(y) for x, y in zip(pdf.x, pdf.y, strict=True)]
            yield pdf[np.array(s, float) >= cosine][["a", "b"]]

    side = vectors.select("id", "unit")
    links = (
        close.join(side.select(F.col("id").alias("a"), F.col("unit").alias("x")), "a")
        .join(side.select(F.col("id").alias("b"), F.col("unit").alias("y")), "b")
        .mapInPandas(exact, "a long, b long")
    )
    links = save(links)
    saturated = lists.where(F.col("kth") >= cosine - QUANTUM).select(F.col("u").alias("id")).distinct().withColumn("full", F.lit(True))
    marked = save(vectors.drop("full").join(saturated, "id", "left").withColumn("full", F.coalesce("full", F.lit(False))))
    hidden = save(_saturated_links(marked, _blocks(marked), links, cosine))
    both = links.union(links.select("b", "a"))
    light = marked.where("not full").select("id", "copies")
    shown = both.join(light.select(F.col("id").alias("b"), "copies"), "b").join(light.select(F.col("id").alias("a")), "a", "left_semi")
    counted = shown.select(F.col("a").alias("id"), F.col("copies").alias("n")).union(hidden.select("id", "n"))
    groups = components(links.union(hidden.where("id <> root").select("id", "root")))
    return save(counted.groupBy("id").agg(F.sum("n").alias("n"))), save(groups)


def audit(counted: DataFrame, chosen: DataFrame, every: DataFrame, cosine: float) -> float:
    """The share of the links of the vectors of chosen blocks that the counts (id, n) hold (1.0 if they have none)."""
    truth = _against_label(chosen, every, cosine).groupBy("id").agg(F.sum("n").alias("links")).where("links > 0")
    found = F.least("links", F.coalesce("n", F.lit(0)))
    sums = truth.join(counted, "id", "left").agg(F.sum("links"), F.sum(found)).first()
    return sums[1] / sums[0] if sums[0] else 1.0


def audited(rows: DataFrame, cosine: float = 0.93) -> tuple[DataFrame, float]:
    """near_duplicates, and the recall of its links as audited (1.0 if all vectors were compared)."""
    every = rows.where("vec_id is not null").select(F.col("vec_id").cast("long")).distinct()
    valid = usable(rows.where("label is not null").withColumn("label", F.col("label").cast("long")), "label")
    valid = valid.where(F.exists("embedding", lambda x: x != 0))
    classes = save(valid)
    reps = classes.groupBy("label", "embedding").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("copies"))
    reps = save(reps)  # -0.0 and 0.0 group as one value
    packed = reps.mapInPandas(_pack, "label long, dim int, id long, unit binary, q binary")
    vectors = save(packed.join(reps.select(F.col("vec_id").alias("id"), "copies"), "id").withColumn("full", F.lit(False)))
    blocks = _blocks(vectors)
    chosen = _blocks(vectors.orderBy(F.xxhash64("id"), "id").limit(AUDIT))
    lists, recall = None, 0.0
    for attempt in range(ATTEMPTS):
        lists = descend(vectors, cosine, attempt, lists)
        counted, groups = _counted(vectors, lists, cosine)
        recall = audit(counted, chosen, blocks, cosine)
        if recall >= AIM:
            break
    else:
        seen = _against_label(blocks, blocks, cosine)
        counted, recall = seen.groupBy("id").agg(F.sum("n").alias("n")), 1.0
        groups = save(components(seen.select(F.col("id").alias("a"), F.col("root").alias("b"))))
    per_rep = vectors.select("id", "copies").join(counted, "id", "left").join(groups.withColumnRenamed("node", "id"), "id", "left")
    per_class = per_rep.select(
        F.col("id").alias("rep"),
        (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"),
        F.coalesce("component", "id").alias("component_id"),
    )
    reps_of = classes.join(reps.select("label", "embedding", F.col("vec_id").alias("rep")), ["label", "embedding"]).select("vec_id", "rep")
    found = reps_of.join(per_class, "rep").drop("rep")
    out = (
        every.join(found, "vec_id", "left")
        .select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
        .withColumn("kept", F.col("vec_id") == F.col("component_id"))
    )
    return out, recall


def near_duplicates(rows: DataFrame, cosine: float = 0.93) -> DataFrame:
    """vec_id, n_links (other vectors of its label at the cosine or above), component_id
    (smallest vec_id reachable over links) and kept (vec_id = component_id)."""
    return audited(rows, cosine)[0]
