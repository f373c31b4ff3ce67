"""Search over an index: the dictionary decides, above the optimizer, which tables a query reads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.functions.text import words
from skewindex.operators.index import Index, signature_bytes
from skewindex.operators.lexicon import lookup


def _rare(index: Index, ids: list[int]) -> DataFrame:
    """(doc_ord, term_id) from the lists of rare terms."""
    return index.lists.where(F.col("term_id").isin(*ids)).select("term_id", F.explode("docs").alias("doc_ord"))


def _frequent(index: Index, slots: list[int], every: bool) -> DataFrame:
    """doc_ord of documents with all (or any) of the frequent terms, in one pass."""
    if index.kind == "static":
        found = index.matrix.where(F.col("slot").isin(*slots))
        if every:
            joint = found.groupBy("w").agg(F.bit_and("word").alias("word"), F.count("*").alias("k")).where(F.col("k") == len(slots))
        else:
            joint = found.groupBy("w").agg(F.bit_or("word").alias("word"))
        return bits.decode_words(joint.select("w", "word"))
    return index.matrix.where(_mask(slots, every)).select("doc_ord")


def _mask(slots: list[int], every: bool):
    """Condition on sig. A word that a map leaves out is null, which no test passes."""
    masks: dict[int, int] = {}
    for s in slots:
        masks[s // 64] = masks.get(s // 64, 0) | 1 << s % 64
    signed = {k: m - (1 << 64) if m >> 63 else m for k, m in masks.items()}
    tests = [(F.col("sig")[k].bitwiseAND(F.lit(m)) == F.lit(m)) if every else (F.col("sig")[k].bitwiseAND(F.lit(m)) != 0) for k, m in signed.items()]
    return reduce((lambda a, b: a & b) if every else (lambda a, b: a | b), tests)


def hits(index: Index, rows: list) -> DataFrame:
    """(doc_ord, term_id) of all given dictionary rows; one scan of each table."""
    rare, frequent = [r.term_id for r in rows if not r.is_frequent], [r for r in rows if r.is_frequent]
    parts = [_rare(index, rare)] if rare else []
    if frequent and index.kind == "static":
        ids = F.create_map(*(x for r in frequent for x in (F.lit(r.slot), F.lit(r.term_id))))
        words_ = index.matrix.where(F.col("slot").isin(*[r.slot for r in frequent]))
        parts.append(bits.decode_words(words_.select("slot", "w", "word")).select(ids[F.col("slot")].alias("term_id"), "doc_ord"))
    elif frequent:
        pairs = [F.when(F.getbit(F.col("sig")[r.slot // 64], F.lit(r.slot % 64)) == 1, F.lit(r.term_id)) for r in frequent]
        some = index.matrix.where(_mask([r.slot for r in frequent], False))
        parts.append(some.select(F.explode(F.array_compact(F.array(*pairs))).alias("term_id"), "doc_ord"))
    return reduce(DataFrame.unionByName, parts)


def _none(index: Index) -> DataFrame:
    return index.doc_map.select("doc_ord").where("false")


def matching(index: Index, terms: list[str], mode: str | int = "all", exclude: tuple = ()) -> DataFrame:
    """doc_ord of the documents. mode: all, any, or the least number of terms that must match."""
    terms, exclude = sorted(set(terms)), sorted(set(exclude))
    found = {r.term: r for r in lookup(index.lexicon, [*terms, *exclude])}
    rows = [found[t] for t in terms if t in found]
    if mode == "all" and (len(rows) < len(terms) or not terms) or not rows:
        return _none(index)
    if isinstance(mode, int):
        out = hits(index, rows).groupBy("doc_ord").agg(F.count("*").alias("k")).where(F.col("k") >= mode).select("doc_ord")
    else:
        every = mode == "all"
        rare, slots = sorted((r for r in rows if not r.is_frequent), key=lambda r: r.df), [r.slot for r in rows if r.is_frequent]
        parts = [_frequent(index, slots, every)] if slots else []
        if rare:
            listed = _rare(index, [r.term_id for r in rare])
            parts.append(
                listed.groupBy("doc_ord").agg(F.count("*").alias("k")).where(F.col("k") == len(rare)).select("doc_ord") if every else listed.select("doc_ord").distinct()
            )
        out = reduce(lambda a, b: a.join(b, "doc_ord", "left_semi"), parts) if every else reduce(DataFrame.union, parts).distinct()
    gone = [found[t] for t in exclude if t in found]
    return out.join(hits(index, gone).select("doc_ord").distinct(), "doc_ord", "left_anti") if gone else out


def search(index: Index, terms: list[str], mode: str | int = "all", exclude: tuple = ()) -> DataFrame:
    """doc_id of the matching documents."""
    return matching(index, terms, mode, exclude).join(index.doc_map, "doc_ord").select("doc_id")


def count_matches(index: Index, terms: list[str], mode: str | int = "all") -> DataFrame:
    """(n): for frequent terms of a static index from the bits, undecoded."""
    rows = lookup(index.lexicon, sorted(set(terms)))
    if index.kind == "static" and mode == "all" and rows and len(rows) == len(set(terms)) and all(r.is_frequent for r in rows):
        joint = index.matrix.where(F.col("slot").isin(*[r.slot for r in rows])).groupBy("w").agg(F.bit_and("word").alias("word"), F.count("*").alias("k"))
        return joint.where(F.col("k") == len(rows)).agg(F.coalesce(F.sum(F.bit_count("word")), F.lit(0)).cast("long").alias("n"))
    return matching(index, terms, mode).agg(F.count("*").alias("n"))


def search_batch_at_least(index: Index, log: DataFrame, least: int) -> DataFrame:
    """(query_id, doc_id, matched) of documents with at least so many terms of a query, for a whole log."""
    known = log.select("query_id", "term").distinct().join(index.lexicon.select("term", "term_id", "slot", "is_frequent"), "term")
    rare = known.where("not is_frequent").join(index.lists.select("term_id", "docs"), "term_id").select("query_id", F.explode("docs").alias("doc_ord"))
    frequent = known.where("is_frequent").select("query_id", "slot")
    if index.kind == "static":
        on = bits.decode_words(frequent.join(index.matrix, "slot").select("query_id", "w", "word"))
    else:
        on = _signature_bits(index, frequent).join(frequent, "slot")
    both = rare.union(on.select("query_id", "doc_ord")).groupBy("query_id", "doc_ord").agg(F.count("*").alias("matched"))
    return both.where(F.col("matched") >= least).join(index.doc_map, "doc_ord").select("query_id", "doc_id", "matched")


def _signature_bits(index: Index, frequent: DataFrame) -> DataFrame:
    """(doc_ord, slot) of set bits of the slots. One mask of them, as wide as a signature, removes
    all others at the scan."""
    mask = frequent.select(F.floor(F.col("slot") / 64).cast("int").alias("i"), bits.bit_of(F.col("slot")).alias("b")).groupBy("i").agg(F.bit_or("b").alias("m"))
    masks = sorted((r.i, r.m) for r in mask.collect())
    pairs = [F.struct(F.lit(i).alias("w"), F.col("sig")[i].bitwiseAND(F.lit(m)).alias("word")) for i, m in masks]
    pairs = F.filter(F.array(*pairs).cast("array<struct<w:int,word:bigint>>"), lambda x: x["word"] != 0)
    on = index.matrix.select("doc_ord", F.explode(pairs).alias("x")).select("doc_ord", "x.w", "x.word")
    return bits.decode_words(on, out="slot").select("doc_ord", "slot")


def search_batch(index: Index, log: DataFrame) -> DataFrame:
    """(query_id, doc_id) of queries that need all their terms: one pass over the tables for the
    whole log (query_id, term), whose size is not limited. Signatures give up their bits of the terms
    that the log names, and meet the log by equality of the slot."""
    wanted = log.select("query_id", "term").distinct()
    size = wanted.groupBy("query_id").agg(F.count("*").alias("of"))
    known = wanted.join(index.lexicon.select("term", "term_id", "slot", "is_frequent"), "term")
    rare = known.where("not is_frequent").join(index.lists.select("term_id", "docs"), "term_id").select("query_id", F.explode("docs").alias("doc_ord"))
    if index.kind == "static":
        joint = known.where("is_frequent").join(index.matrix, "slot").groupBy("query_id", "w").agg(F.bit_and("word").alias("word"), F.count("*").alias("k"))
        per = known.where("is_frequent").groupBy("query_id").agg(F.count("*").alias("fk"))
        whole = joint.join(per, "query_id").where("k = fk").select("query_id", "fk", "w", "word")
        bit_hits = bits.decode_words(whole).select("query_id", "doc_ord", F.col("fk").alias("k"))
    else:
        frequent = known.where("is_frequent").select("query_id", "slot")
        per = frequent.groupBy("query_id").agg(F.count("*").alias("fk"))
        counted = _signature_bits(index, frequent).join(frequent, "slot").groupBy("query_id", "doc_ord").agg(F.count("*").alias("k"))
        bit_hits = counted.join(per, "query_id").where("k = fk").select("query_id", "doc_ord", "k")
    hits_ = rare.groupBy("query_id", "doc_ord").agg(F.count("*").alias("k")).union(bit_hits.select("query_id", "doc_ord", "k"))
    full = hits_.groupBy("query_id", "doc_ord").agg(F.sum("k").alias("k")).join(size, "query_id").where("k = of")
    return full.join(index.doc_map, "doc_ord").select("query_id", "doc_id")


def fetch(docs: DataFrame, found: DataFrame) -> DataFrame:
    return docs.join(found.select("doc_id").distinct(), "doc_id", "left_semi")


def explain_search(index: Index, terms: list[str]) -> DataFrame:
    """Branch and observed rows per term: list rows, matrix rows. Only lists of the terms are read."""
    rows = lookup(index.lexicon, sorted(set(terms)))
    spark = index.lexicon.sparkSession
    shape = "term string, branch string, df long, rows_read long"
    if not rows:
        return spark.createDataFrame([], shape)
    base = spark.createDataFrame([(r.term, "bits" if r.is_frequent else "list", r.df, r.term_id, r.slot) for r in rows], "term string, branch string, df long, term_id long, slot long")
    lists = index.lists.where(F.col("term_id").isin(*[r.term_id for r in rows])).groupBy("term_id").agg(F.count("*").alias("a"))
    if index.kind == "static":
        bit_rows = index.matrix.groupBy("slot").agg(F.count("*").alias("b"))
        base = base.join(bit_rows, "slot", "left")
    else:
        base = base.crossJoin(index.matrix.agg(F.count("*").alias("b")))
    read = F.when(F.col("branch") == "bits", F.coalesce("b", F.lit(0))).otherwise(F.coalesce("a", F.lit(0)))
    return base.join(lists, "term_id", "left").select("term", "branch", "df", read.cast("long").alias("rows_read"))


def observe(index: Index, terms: list[str], pointer: int = 4) -> DataFrame:
    """What reading each term costs as stored: (term, branch, rows_read, bytes, files)."""
    rows = lookup(index.lexicon, sorted(set(terms)))
    parts = []
    for r in rows:
        if not r.is_frequent:
            read, size = index.lists.where(F.col("term_id") == r.term_id), F.size("docs") * pointer
        elif index.kind == "static":
            read, size = index.matrix.where(F.col("slot") == r.slot), F.lit(8)
        else:
            read, size = index.matrix, signature_bytes(index.matrix)
        parts.append(
            read.select(size.alias("b"), F.input_file_name().alias("f")).agg(
                F.lit(r.term).alias("term"), F.lit("bits" if r.is_frequent else "list").alias("branch"), F.count("*").alias("rows_read"),
                F.coalesce(F.sum("b"), F.lit(0)).cast("long").alias("bytes"), F.count_distinct("f").alias("files"),
            )
        )
    empty = index.lexicon.sparkSession.createDataFrame([], "term string, branch string, rows_read long, bytes long, files long")
    return reduce(DataFrame.union, parts, empty)


def scan_search(docs: DataFrame, terms: list[str], mode: str = "all") -> DataFrame:
    """No index: reads every text."""
    held = words(F.col("text"))
    tests = [F.array_contains("_w", t) for t in sorted(set(terms))]
    op = (lambda a, b: a & b) if mode == "all" else (lambda a, b: a | b)
    return docs.withColumn("_w", held).where(reduce(op, tests)).select("doc_id")


def accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(hits, wrong, missed)."""
    a = found.select("doc_id", F.lit(1).alias("f"))
    b = truth.select("doc_id", F.lit(1).alias("t"))
    both = a.join(b, "doc_id", "full_outer")
    count = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    return both.agg(
        count(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("hits"), count(F.col("t").isNull()).alias("wrong"), count(F.col("f").isNull()).alias("missed")
    )
