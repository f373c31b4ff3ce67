"""Index structures as tables.

Static hybrid: packed lists of rare terms in chunks of 32,768 ordinals, bit words of frequent
terms column by column. Dynamic hybrid: chained records of rare terms, a signature row per
document for the frequent ones, in epochs. Cut-off 0 gives the plain inverted indexes, a cut-off of
all terms the pure bit matrices.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from skewindex.functions import bits
from skewindex.operators.lexicon import build_lexicon, chain_of
from skewindex.operators.statistics import dense
from skewindex.session import save


@dataclass(frozen=True)
class Index:
    kind: str  # static or dynamic
    n_docs: int
    r: int
    lexicon: DataFrame
    doc_map: DataFrame  # doc_id, doc_ord
    lists: DataFrame  # static: term_id, chunk, docs, n; dynamic: term_id, rec_no, epoch, docs, n
    matrix: DataFrame  # static: slot, w, word; dynamic: doc_ord, epoch, sig (an array of words, or a map beyond WIDE bits)
    record: int = 6
    n_terms: int = 0  # terms are numbered from 0
    tails: DataFrame | None = None  # dynamic: term_id, total postings, a row or more per rare term
    noise: DataFrame | None = None  # term; words that never enter


APPENDED = ("lexicon", "doc_map", "lists", "matrix", "tails")
BROADCAST_TERMS = 100_000  # frequent terms that are sent to all tasks: some 10 MB
WIDE = 16_384  # bits of a signature beyond which its zero words are left out; no search optimum of the model is as high


def document_map(docs: DataFrame, doc: str = "doc_id") -> DataFrame:
    return dense(docs.select(F.col(doc).alias("doc_id")), F.asc("doc_id"), out="doc_ord")


def classed(inc: DataFrame, lexicon: DataFrame, frequent: bool) -> DataFrame:
    """(doc_id, term_id, slot) of the incidences of one class of terms. Frequent terms are the most
    skewed keys there are, and few: they are broadcast while they are at most BROADCAST_TERMS."""
    side = lexicon.where("is_frequent" if frequent else "not is_frequent").select("term", "term_id", "slot")
    terms = side.count()
    if not terms:
        inc = inc.where("false")  # else all incidences are dealt out to meet no term
    elif frequent and terms <= BROADCAST_TERMS:
        side = F.broadcast(side)
    return inc.join(side, "term").select("doc_id", "term_id", "slot")


def placed(inc: DataFrame, lexicon: DataFrame, doc_map: DataFrame, frequent: bool) -> DataFrame:
    """The same by ordinals: (doc_ord, term_id, slot)."""
    return classed(inc, lexicon, frequent).join(doc_map, "doc_id").select("doc_ord", "term_id", "slot")


def packed_lists(rows: DataFrame) -> DataFrame:
    """Lists in chunks of document ranges: no chunk outgrows 32,768 ids, however common the term."""
    chunk = F.floor(F.col("doc_ord") / bits.BLOCK).cast("int").alias("chunk")
    return rows.groupBy("term_id", chunk).agg(F.sort_array(F.collect_list("doc_ord")).alias("docs"), F.count("*").alias("n"))


def bit_words(rows: DataFrame, key: str = "slot") -> DataFrame:
    return rows.groupBy(key, bits.word_of(F.col("doc_ord")).alias("w")).agg(F.bit_or(bits.bit_of(F.col("doc_ord"))).alias("word"))


def bit_slices(rows: DataFrame, key: str = "slot") -> DataFrame:
    """Binary blocks of 32,768 documents; buckets count from 1."""
    at = F.col("doc_ord") + 1
    return rows.groupBy(key, F.bitmap_bucket_number(at).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))


def signatures(rows: DataFrame, doc_map: DataFrame, r: int, key: str = "doc_ord") -> DataFrame:
    """A row of r bits per document, zero where it has no frequent term: (doc_ord, sig). Beyond WIDE bits sig maps numbers
    of words to those that are not zero: a row grows with its document's terms, not with the vocabulary. `rows` name
    documents by doc_ord or doc_id (key)."""
    n = max(1, -(-r // 64))
    word = F.floor(F.col("slot") / 64).cast("int")
    if r > WIDE:
        rows = rows.select(key, "slot").repartition(key)  # serves both groupings and the join; few bits share a word
    parts = rows.groupBy(key, word.alias("k")).agg(F.bit_or(bits.bit_of(F.col("slot"))).alias("word"))
    per_doc = parts.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("k", "word"))).alias("m"))
    every = "coalesce(m, cast(map() as map<int,bigint>))" if r > WIDE else f"transform(sequence(0, {n - 1}), k -> coalesce(m[k], 0L))"
    docs = doc_map.select(*dict.fromkeys((key, "doc_ord")))
    return docs.join(per_doc, key, "left").select("doc_ord", F.expr(every).alias("sig"))


def _sparse(matrix: DataFrame) -> bool:
    return isinstance(matrix.schema["sig"].dataType, T.MapType)


def signature_bits(matrix: DataFrame) -> DataFrame:
    """(doc_ord, slot) of all set bits of signature rows."""
    words = F.explode("sig") if _sparse(matrix) else F.posexplode("sig")
    on = matrix.select("doc_ord", words.alias("w", "word")).where("word <> 0")
    return bits.decode_words(on, out="slot")


def signature_bytes(matrix: DataFrame):
    """Bytes of a signature row: its words, and their numbers (4 bytes) where zero words are left out."""
    return F.size("sig") * (12 if _sparse(matrix) else 8)


def chained_lists(rows: DataFrame, size: int) -> DataFrame:
    """Records of `size` pointers: (term_id, rec_no, docs, n)."""
    return chain_of(rows, size).groupBy("term_id", "rec_no").agg(F.sort_array(F.collect_list("doc_ord")).alias("docs"), F.count("*").alias("n"))


def chain_tail(lists: DataFrame) -> DataFrame:
    """(term_id, last_rec, fill, total): the state that makes the last record reachable at once."""
    per = lists.groupBy("term_id", "rec_no").agg(F.sum("n").alias("n"))
    return per.groupBy("term_id").agg(F.max("rec_no").alias("last_rec"), F.max_by("n", "rec_no").alias("fill"), F.sum("n").alias("total"))


def growing_records(df_counts: DataFrame, first: int = 2, growth: int = 2) -> DataFrame:
    """Records that grow by a factor at every overflow (an extension): records per term."""
    n = F.ceil(F.round(F.log(float(growth), 1 + F.col("df") * (growth - 1) / F.lit(first)), 9)).cast("long")
    return df_counts.select("term", "df", n.alias("records"))


def clustered(df: DataFrame, *keys: str) -> DataFrame:
    """Files and row groups of key intervals, so that a lookup's filter skips the others."""
    return df.repartitionByRange(*keys).sortWithinPartitions(*keys)


def build_static(inc: DataFrame, docs: DataFrame, ranked: DataFrame, r: int, noise: DataFrame | None = None) -> Index:
    doc_map = save(document_map(docs))
    lexicon = save(build_lexicon(ranked, r))
    lists = save(clustered(packed_lists(placed(inc, lexicon, doc_map, False)), "term_id", "chunk"))
    words = save(clustered(bit_words(placed(inc, lexicon, doc_map, True)), "slot", "w"))
    return Index("static", doc_map.count(), r, lexicon, doc_map, lists, words, n_terms=lexicon.count(), noise=noise)


def build_dynamic(inc: DataFrame, docs: DataFrame, ranked: DataFrame, r: int, record: int = 6, epoch: int = 0, noise: DataFrame | None = None) -> Index:
    doc_map = save(document_map(docs))
    lexicon = save(build_lexicon(ranked, r))
    stamp = F.lit(epoch).cast("long").alias("epoch")
    lists = chained_lists(placed(inc, lexicon, doc_map, False), record).select("term_id", "rec_no", stamp, "docs", "n")
    lists = save(clustered(lists, "term_id", "rec_no"))
    rows = save(signatures(classed(inc, lexicon, True), doc_map, r, "doc_id").select("doc_ord", stamp, "sig"))
    tails = save(lists.groupBy("term_id").agg(F.sum("n").alias("total")))
    return Index("dynamic", doc_map.count(), r, lexicon, doc_map, lists, rows, record, lexicon.count(), tails, noise)


def insert_documents(index: Index, inc: DataFrame, docs: DataFrame, epoch: int, folder: str | None = None) -> Index:
    """Appends a batch at a cost of the batch: new ordinals and signature rows, rare postings on the tails of
    their chains (a partly filled record goes on in a further row of its number), new terms as rare ones. Noise
    words of the index are left out. Only rows are added to each table, in `folder` if one is given."""
    at = {name: f"{folder}/{name}" if folder else None for name in (*APPENDED, "batch")}
    fresh = save(document_map(docs).withColumn("doc_ord", F.col("doc_ord") + index.n_docs), at["doc_map"])
    if index.noise is not None:
        inc = inc.join(index.noise.select("term"), "term", "left_anti")
    inc = save(inc.join(fresh, "doc_id").select("term", "doc_ord"), at["batch"])
    counts = inc.groupBy("term").agg(F.count("*").alias("df"))
    held = save(index.lexicon.join(counts.select("term"), "term", "left_semi"))
    new = dense(counts.join(held.select("term"), "term", "left_anti"), F.asc("term"), out="at")
    number = F.col("at") + index.n_terms
    added = new.select(
        "term", number.alias("term_id"), F.col("df").alias("tf"), "df", (number + 1).alias("rnk"),
        F.lit(False).alias("is_frequent"), F.lit(None).cast(index.lexicon.schema["slot"].dataType).alias("slot"), number.alias("head"),
    )
    added = save(added.select(*index.lexicon.columns), at["lexicon"])
    known = held.unionByName(added).select("term", "term_id", "slot", "is_frequent")
    placed_ = inc.join(known, "term").drop("term")
    rare = placed_.where("not is_frequent").select("term_id", "doc_ord")
    # Chains only grow, so that the latest tail of a term is its largest.
    tails = index.tails.join(rare.select("term_id").distinct(), "term_id", "left_semi").groupBy("term_id").agg(F.max("total").alias("total"))
    place = F.coalesce("total", F.lit(0)) + F.row_number().over(Window.partitionBy("term_id").orderBy("doc_ord")) - 1
    positioned = rare.join(tails, "term_id", "left").withColumn("place", place)
    stamp = F.lit(epoch).cast("long").alias("epoch")
    records = positioned.groupBy("term_id", F.floor(F.col("place") / index.record).cast("int").alias("rec_no"))
    records = records.agg(F.sort_array(F.collect_list("doc_ord")).alias("docs"), F.count("*").alias("n"), (F.max("place") + 1).alias("total"))
    records = save(records.select("term_id", "rec_no", stamp, "docs", "n", "total"), at["lists"])
    grown = save(records.groupBy("term_id").agg(F.max("total").alias("total")), at["tails"])
    rows = save(signatures(placed_.where("is_frequent"), fresh, index.r).select("doc_ord", stamp, "sig"), at["matrix"])
    return joined(index, {"lexicon": added, "doc_map": fresh, "lists": records.drop("total"), "matrix": rows, "tails": grown}, fresh.count(), added.count())


def joined(index: Index, delta: dict[str, DataFrame], n_docs: int, n_terms: int) -> Index:
    """The index with the rows that a batch adds."""
    whole = {name: getattr(index, name).unionByName(delta[name]) for name in APPENDED}
    return replace(index, n_docs=index.n_docs + n_docs, n_terms=index.n_terms + n_terms, **whole)


def compact(index: Index) -> Index:
    """Merges the continuation rows of records."""
    merged = index.lists.groupBy("term_id", "rec_no").agg(F.max("epoch").alias("epoch"), F.sort_array(F.flatten(F.collect_list("docs"))).alias("docs"), F.sum("n").alias("n"))
    return replace(index, lists=save(merged.select("term_id", "rec_no", "epoch", "docs", "n")))


def moved_terms(lexicon: DataFrame, ranked: DataFrame, r: int) -> DataFrame:
    """Terms whose class changes under a new ranking and cut-off: all that a reorganisation rewrites."""
    new = ranked.select("term", (F.col("rnk") <= r).alias("now"))
    old = lexicon.select("term", F.col("is_frequent").alias("was"))
    both = old.join(new, "term", "full_outer").select("term", F.coalesce("was", F.lit(False)).alias("was"), F.coalesce("now", F.lit(False)).alias("now"))
    return both.where("was <> now")


def group_slices(rows: DataFrame, epoch: int, key: str = "slot") -> DataFrame:
    """The compromise between rows and columns: per epoch and group of 32,768 documents a slice of each
    term. A batch appends rows of its own epoch and rewrites none: (epoch, grp, slot, bits)."""
    slices = bit_slices(rows, key)
    return slices.select(F.lit(epoch).cast("long").alias("epoch"), F.col("bucket").alias("grp"), key, "bits")


def reverse_chains(lists: DataFrame) -> DataFrame:
    """Records linked from new to old: (term_id, head, rec_no, older, docs). The dictionary points at the newest
    record (head), which is where an insertion goes on; `older` is the next record of a search."""
    own = Window.partitionBy("term_id")
    merged = lists.groupBy("term_id", "rec_no").agg(F.sort_array(F.flatten(F.collect_list("docs"))).alias("docs"))
    older = F.when(F.col("rec_no") > 0, F.col("rec_no") - 1)
    return merged.select("term_id", F.max("rec_no").over(own).alias("head"), "rec_no", older.alias("older"), "docs")


def growing_chains(rows: DataFrame, first: int = 2, growth: int = 2) -> DataFrame:
    """Chains whose records grow by a factor at every overflow (an extension): (term_id, rec_no, room, docs).
    Record i has room for first * growth^i postings."""
    at = F.row_number().over(Window.partitionBy("term_id").orderBy("doc_ord")) - 1
    # The small addend keeps exact powers from falling below their logarithm.
    rec = F.floor(F.log(float(growth), 1 + at * (growth - 1) / F.lit(first)) + 1e-9).cast("int")
    held = rows.withColumn("rec_no", rec).groupBy("term_id", "rec_no").agg(F.sort_array(F.collect_list("doc_ord")).alias("docs"))
    return held.select("term_id", "rec_no", (first * F.pow(F.lit(growth), F.col("rec_no"))).cast("long").alias("room"), "docs")


def negative_lists(inc: DataFrame, doc_map: DataFrame, n_docs: int) -> DataFrame:
    """(term, doc_id) of the absences of terms in more than half of the documents. There are at
    most twice the mean vocabulary of a document of such terms, so that their table is small."""
    common = inc.groupBy("term").agg(F.count("*").alias("df")).where(F.col("df") * 2 > n_docs).select("term")
    every = doc_map.select("doc_id").crossJoin(F.broadcast(common))
    return every.join(inc, ["doc_id", "term"], "left_anti").select("term", "doc_id")


def stored(index: Index, pointer: int = 4) -> DataFrame:
    """Observed sizes: postings, records or chunks, matrix rows and their bytes."""
    lists = index.lists.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("postings"), F.count("*").alias("list_rows"))
    size = F.lit(8) if index.kind == "static" else signature_bytes(index.matrix)
    rows = index.matrix.agg(F.count("*").alias("matrix_rows"), F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("matrix_bytes"))
    return lists.crossJoin(rows).withColumn("list_bytes", F.col("postings") * pointer)
