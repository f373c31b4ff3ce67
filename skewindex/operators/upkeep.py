"""Keeping an index: other cut-offs without a rebuild, storage with a manifest, chain access by link kind."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow.dataset as ds
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.operators import index as ix
from skewindex.operators.lexicon import write_tree
from skewindex.operators.statistics import dense
from skewindex.session import save


def _reclassed(index: ix.Index, ranked: DataFrame, r: int) -> DataFrame:
    """The dictionary under a new ranking, `was` being the old class and `old_slot` the old slot.
    Terms that stay frequent keep their slots; new ones take freed slots, then further ones."""
    now = ranked.select("term", F.col("tf").alias("tf_"), F.col("df").alias("df_"), F.col("rnk").alias("rnk_"))
    joined = index.lexicon.join(now, "term", "left").select(
        "term", "term_id", F.coalesce("tf_", "tf").alias("tf"), F.coalesce("df_", "df").alias("df"), F.coalesce("rnk_", "rnk").alias("rnk"),
        F.coalesce(F.col("rnk_") <= r, F.lit(False)).alias("is_frequent"), F.col("is_frequent").alias("was"), F.col("slot").alias("old_slot"),
    )
    joined = save(joined)
    up = dense(joined.where("is_frequent and not was").select("term", "rnk"), F.asc("rnk"), F.asc("term"), out="at")
    free = dense(joined.where("was and not is_frequent").select(F.col("old_slot").alias("free_slot")), F.asc("free_slot"), out="at")
    freed = free.count()
    given = up.join(free, "at", "left").select("term", F.coalesce("free_slot", F.col("at") - freed + index.r).alias("new_slot"))
    slot = F.when(F.col("is_frequent"), F.coalesce("new_slot", "old_slot"))
    return joined.join(given, "term", "left").withColumn("slot", slot).withColumn("head", F.when(F.col("is_frequent"), -slot - 1).otherwise(F.col("term_id"))).drop("new_slot")


def _bits_of(index: ix.Index, down: DataFrame) -> DataFrame:
    """(term_id, doc_ord) of terms that leave the matrix (term_id, old_slot), in one scan of it."""
    if index.kind == "static":
        words = index.matrix.join(F.broadcast(down), F.col("slot") == F.col("old_slot"))
        return bits.decode_words(words.select("term_id", "w", "word"))
    if index.r > ix.WIDE:
        return ix.signature_bits(index.matrix).join(down, F.col("slot") == F.col("old_slot")).select("term_id", "doc_ord")
    # One row, of at most as many entries as a signature has bits.
    asked = down.agg(F.collect_list(F.struct("old_slot", "term_id")).alias("asked"))
    held = F.expr("filter(asked, x -> getbit(sig[cast(x.old_slot div 64 as int)], cast(x.old_slot % 64 as int)) = 1)")
    return index.matrix.crossJoin(F.broadcast(asked)).select("doc_ord", F.explode(held).alias("x")).select("x.term_id", "doc_ord")


def _masked(index: ix.Index, risen: DataFrame, down: DataFrame, width: int) -> DataFrame:
    """Signature rows with the bits of `down` cleared by one mask and those of `risen` set."""
    one = index.doc_map.sparkSession.range(1).select(F.col("id").alias("doc_ord"))
    clear = ix.signatures(down.select(F.lit(0).cast("long").alias("doc_ord"), F.col("old_slot").alias("slot")), one, width).select(F.col("sig").alias("clear"))
    put = ix.signatures(risen, risen.select("doc_ord").distinct(), width).select("doc_ord", F.col("sig").alias("put"))
    n = max(1, -(-width // 64))
    sig = F.expr(f"transform(sequence(0, {n - 1}), k -> (coalesce(get(sig, k), 0L) & ~clear[k]) | coalesce(get(put, k), 0L))")
    return index.matrix.crossJoin(F.broadcast(clear)).join(put, "doc_ord", "left").select("doc_ord", "epoch", sig.alias("sig"))


def _redrawn(index: ix.Index, risen: DataFrame, down: DataFrame, width: int) -> DataFrame:
    """The same for rows of more than WIDE bits, whose mask would be as long as the vocabulary: from single bits."""
    still = ix.signature_bits(index.matrix).join(down.select(F.col("old_slot").alias("slot")), "slot", "left_anti")
    rows = still.select("doc_ord", "slot").unionByName(risen.select("doc_ord", "slot"))
    return ix.signatures(rows, index.doc_map, width).join(index.matrix.select("doc_ord", "epoch"), "doc_ord").select("doc_ord", "epoch", "sig")


def reorganize(index: ix.Index, ranked: DataFrame, r: int) -> ix.Index:
    """The index with the terms of rank up to r frequent. Only terms that change their class move:
    lists become bits, bits become lists; all other lists and slices stay as they are."""
    lexicon = save(_reclassed(index, ranked, r))
    up = lexicon.where("is_frequent and not was").select("term_id", "slot")
    down = lexicon.where("was and not is_frequent").select("term_id", "old_slot")
    risen = index.lists.join(up, "term_id").select("slot", F.explode("docs").alias("doc_ord"))
    fallen = _bits_of(index, down)
    kept = index.lists.join(up, "term_id", "left_anti").select(*index.lists.columns)
    width = max(index.r, (lexicon.agg(F.max("slot")).first()[0] or -1) + 1)
    if index.kind == "static":
        lists = kept.unionByName(ix.packed_lists(fallen))
        still = index.matrix.join(F.broadcast(down.select(F.col("old_slot").alias("slot"))), "slot", "left_anti")
        matrix = still.select(*index.matrix.columns).unionByName(ix.bit_words(risen))
    else:
        records = ix.chained_lists(fallen, index.record).withColumn("epoch", F.lit(0).cast("long"))
        lists = kept.unionByName(records.select(*index.lists.columns))
        matrix = _redrawn(index, risen, down, width) if width > ix.WIDE else _masked(index, risen, down, width)
    lists = save(lists)
    tails = None if index.tails is None else save(lists.groupBy("term_id").agg(F.sum("n").alias("total")))
    return replace(index, r=width, lexicon=lexicon.drop("was", "old_slot").select(*index.lexicon.columns), lists=lists, matrix=save(matrix), tails=tails)


TABLES = ("lexicon", "doc_map", "lists", "matrix")
MANIFEST = "kind string, n_docs long, r long, record int, n_terms long, kept array<string>"


def store(index: ix.Index, path: str) -> None:
    """Writes the tables, the dictionary in term order, and last the manifest: an index without one is unfinished."""
    write_tree(index.lexicon, f"{path}/lexicon")
    index.doc_map.write.mode("overwrite").parquet(f"{path}/doc_map")
    key = "slot" if index.kind == "static" else "doc_ord"
    for name, df, by in (("lists", index.lists, "term_id"), ("matrix", index.matrix, key)):
        df.repartitionByRange(by).sortWithinPartitions(by).write.mode("overwrite").parquet(f"{path}/{name}")
    kept = [name for name in ("tails", "noise") if getattr(index, name) is not None]
    for name in kept:
        getattr(index, name).write.mode("overwrite").parquet(f"{path}/{name}")
    row = [(index.kind, index.n_docs, index.r, index.record, index.n_terms, kept)]
    index.lexicon.sparkSession.createDataFrame(row, MANIFEST).coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")


def restore(spark: SparkSession, path: str) -> ix.Index:
    m = spark.read.schema(MANIFEST).parquet(f"{path}/manifest").first()
    return ix.Index(m.kind, m.n_docs, m.r, *(spark.read.parquet(f"{path}/{name}") for name in TABLES), m.record, m.n_terms, **{name: spark.read.parquet(f"{path}/{name}") for name in m.kept})


def chain_access(tails: DataFrame) -> DataFrame:
    """(link, records_read): records read to append one posting to every chain. Forward links are
    walked to the end; a kept tail, or links from new to old, reach the place at once."""
    total = tails.agg(F.sum(F.col("last_rec") + 1).cast("long").alias("walk"), F.count("*").alias("tail"), F.count("*").alias("reverse"))
    return total.unpivot([], ["walk", "tail", "reverse"], "link", "records_read")


@F.udtf(returnType="doc_id bigint")
class SearchTerms:
    """SQL entry for small results: SELECT * FROM search_terms(path, array('a', 'b'), 'all' or 'any')
    on a stored static index, read with pushed filters and without a Spark job."""

    def eval(self, path: str, terms: list, mode: str):
        def read(name, field, values):
            # Files only: folders of stored tables also hold success markers.
            data = ds.dataset(f"{path.removeprefix('file://')}/{name}", format="parquet")
            return data.to_table(filter=ds.field(field).isin(list(values))).to_pylist()

        known = read("lexicon", "term", sorted(set(terms)))
        if not known or (mode == "all" and len(known) < len(set(terms))):
            return
        listed, sliced = ({r[key]: r["term"] for r in known if r["is_frequent"] is want} for key, want in (("term_id", False), ("slot", True)))
        found = {r["term"]: set() for r in known}
        if listed:
            for row in read("lists", "term_id", listed):
                found[listed[row["term_id"]]].update(row["docs"])
        if sliced:
            for row in read("matrix", "slot", sliced):
                on = np.flatnonzero(np.unpackbits(np.array([row["word"]], np.int64).view(np.uint8), bitorder="little"))
                found[sliced[row["slot"]]].update((on + 64 * row["w"]).tolist())
        hits = set.intersection(*found.values()) if mode == "all" else set().union(*found.values())
        if hits:
            for row in read("doc_map", "doc_ord", sorted(hits)):
                yield (row["doc_id"],)
