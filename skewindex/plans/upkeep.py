"""Queries on kept indexes: reorganisation, storage, chain access, running frequencies, deletions."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.operators import index as ix
from skewindex.operators import search, statistics, upkeep
from skewindex.plans.collection import Collection
from skewindex.plans.registry import _CHAINED, FREQ, INC, hits_sql, query
from skewindex.session import shared_dir
from skewindex.streaming.insertion import running_frequency, without_tombstones

BEFORE, AFTER = 400, 500


def _reorganized(spark, d, kind):
    """An index ranked by the first half of the documents, reorganised by the ranks of all."""
    c = Collection(spark, d)
    half = statistics.document_frequency(c.inc().where(F.col("doc_id") < c.n() / 2)).withColumnRenamed("df", "half_df")
    known = c.freq().select("term", "tf").join(half, "term", "left").select("term", "tf", F.coalesce("half_df", F.lit(0)).cast("long").alias("df"))
    build = ix.build_static if kind == "static" else ix.build_dynamic
    return upkeep.reorganize(build(c.inc(), c.docs(), statistics.rank_terms(known), BEFORE), c.freq(), AFTER)


for _kind in ("static", "dynamic"):

    @query(f"reorganize_{_kind}", f"SELECT term, df, rnk <= {AFTER} AS is_frequent FROM freq", FREQ)
    def _(spark, d, kind=_kind):
        """Postings per term in the tables after the moves, and the class that holds them."""
        i = _reorganized(spark, d, kind)
        if kind == "static":
            ones = i.matrix.groupBy("slot").agg(F.sum(F.bit_count("word")).cast("long").alias("n"))
        else:
            words = i.matrix.select(F.posexplode("sig").alias("w", "word"))
            ones = bits.decode_words(words, out="slot").groupBy("slot").agg(F.count("*").alias("n"))
        bit_rows = i.lexicon.where("is_frequent").join(ones, "slot").select("term", F.col("n").alias("df"), "is_frequent")
        listed = i.lists.groupBy("term_id").agg(F.sum("n").alias("n"))
        return bit_rows.union(i.lexicon.where("not is_frequent").join(listed, "term_id").select("term", F.col("n").alias("df"), "is_frequent"))


@query("reorganize_search", "SELECT DISTINCT doc_id FROM hits", hits_sql("2,450,900"))
def _(spark, d):
    return search.search(_reorganized(spark, d, "dynamic"), Collection(spark, d).terms(2, 450, 900), "any")


def _stored(spark, d, kind):
    path = f"{shared_dir(spark)}/skewindex-{uuid.uuid4().hex}"
    upkeep.store(Collection(spark, d).index(kind), path)
    return path


for _kind in ("static", "dynamic"):

    @query(f"restored_search_{_kind}", "SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 3", hits_sql("1,2,1000"))
    def _(spark, d, kind=_kind):
        return search.search(upkeep.restore(spark, _stored(spark, d, kind)), Collection(spark, d).terms(1, 2, 1000))


@query("chain_access", "SELECT 'walk' AS link, (sum(records))::BIGINT AS records_read FROM c UNION ALL SELECT unnest(['tail', 'reverse']), (SELECT count(*) FROM c)", _CHAINED + ", c AS (SELECT term, max(rec_no) + 1 AS records FROM posts GROUP BY term)")
def _(spark, d):
    return upkeep.chain_access(ix.chain_tail(Collection(spark, d).index("dynamic").lists))


@query("running_df", "SELECT term, df FROM freq", FREQ)
def _(spark, d):
    """Frequencies after three batches of documents, as mergeable sums."""
    c = Collection(spark, d)
    third = F.floor(F.col("doc_id") * 3 / c.n())
    batches = [c.inc().where(third == k) for k in range(3)]
    none = statistics.document_frequency(c.inc().where("false"))
    return reduce(lambda counts, batch: running_frequency(batch, counts), batches, none)


@query("search_tombstones", "SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 2 AND doc_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)", hits_sql("1,4"))
def _(spark, d):
    """Deleted documents (here: those labelled toxic) no longer answer."""
    c = Collection(spark, d)
    gone = spark.read.parquet(f"{d}/labels.parquet").where("toxic = 1")
    return without_tombstones(search.search(c.index("dynamic"), c.terms(1, 4)), gone)


@query("vocabulary_growth", "SELECT part::INT AS part, count(*) AS new_terms, sum(count(*)) OVER (ORDER BY part)::BIGINT AS vocabulary FROM first_seen GROUP BY part", INC + ", first_seen AS (SELECT term, min(doc_id) * 10 // (SELECT count(*) FROM documents) AS part FROM inc GROUP BY term)")
def _(spark, d):
    """Terms that enter the dictionary in each tenth of the documents: what insertion must register."""
    from pyspark.sql import Window

    c = Collection(spark, d)
    first = c.inc().groupBy("term").agg(F.min("doc_id").alias("doc_id"))
    per = first.groupBy(F.floor(F.col("doc_id") * 10 / c.n()).cast("int").alias("part")).agg(F.count("*").alias("new_terms"))
    return per.withColumn("vocabulary", F.sum("new_terms").over(Window.orderBy("part")))  # ten rows
