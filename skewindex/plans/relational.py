"""Streaming and relational queries around the index: windows, as-of, interval and range joins, pivots."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from skewindex.functions import bits
from skewindex.functions.text import incidence_from_text, tokenize
from skewindex.operators import advisor, search, statistics
from skewindex.operators import index as ix
from skewindex.params import MAGNETIC
from skewindex.plans.collection import Collection
from skewindex.plans.registry import FREQ, INC, hits_sql, query
from skewindex.session import shared_dir
from skewindex.sources import tables
from skewindex.streaming import insertion, state


def _events(spark, d):
    # As a pattern the path may name a file, which a stream does not take otherwise, or a folder of files.
    stream = spark.readStream.schema(spark.read.parquet(f"{d}/events.parquet").schema).parquet(f"{d}/events.parque[t]")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def _name() -> str:
    return f"sink_{uuid.uuid4().hex}"


@query("stream_insert", "SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 3", hits_sql("1,2,1000"))
def _(spark, d):
    """Builds on the first half and streams the rest in as files."""
    c, index = _streamed(spark, d)
    return search.search(index, c.terms(1, 2, 1000))


def _streamed(spark, d):
    c = Collection(spark, d)
    n = c.n()
    early, late = c.docs().where(F.col("doc_id") < n // 2), c.docs().where(F.col("doc_id") >= n // 2)
    folder = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    late.repartitionByRange(3, "doc_id").write.parquet(f"{folder}/in")
    noise = tuple(r.term for r in c.noise().select("term").collect())  # 128 words
    inc = incidence_from_text(early, drop=noise)
    ranked = statistics.rank_terms(statistics.document_frequency(inc).withColumn("tf", F.col("df")))
    index = ix.build_dynamic(inc, early, ranked, c.search_cut(), noise=c.noise())
    inserter = insertion.Inserter(index, f"{folder}/kept")
    insertion.insert_stream(insertion.file_stream(spark, f"{folder}/in", c.docs().schema, 2), inserter, f"{folder}/state")
    return c, insertion.Inserter(index, f"{folder}/kept").index  # as read back from the commits


@query("stream_equals_rebuild", "SELECT term, count(*) AS n, sum(doc_id)::BIGINT AS docs FROM inc GROUP BY term", INC)
def _(spark, d):
    """Every term and document of an index that grew by a stream, from its lists and its signatures."""
    _, index = _streamed(spark, d)
    listed = index.lists.select("term_id", F.explode("docs").alias("doc_ord")).join(index.lexicon.select("term", "term_id"), "term_id")
    words = index.matrix.select("doc_ord", F.posexplode("sig").alias("w", "word"))
    on = bits.decode_words(words.where("word <> 0"), out="slot").join(index.lexicon.where("is_frequent").select("term", "slot"), "slot")
    every = listed.select("term", "doc_ord").union(on.select("term", "doc_ord")).join(index.doc_map, "doc_ord")
    return every.groupBy("term").agg(F.count("*").alias("n"), F.sum("doc_id").alias("docs"))


@query("stream_tumbling", "SELECT date_trunc('day', ts) AS start, event_type AS term, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    out = insertion.run_to_memory(insertion.windowed_counts(_events(spark, d), "1 day"), _name(), "complete")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "term", "n")


@query("stream_sliding", "SELECT date_trunc('hour', ts) - to_hours(i) AS start, event_type AS term, count(*) AS n FROM events, (SELECT unnest(range(0, 6)) AS i) GROUP BY ALL")
def _(spark, d):
    out = insertion.run_to_memory(insertion.windowed_counts(_events(spark, d), "6 hours", "1 hour"), _name(), "complete")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "term", "n")


@query(
    "stream_session",
    "SELECT user_id, min(ts) AS start, count(*) AS n_events FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, (coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE, true))::INT AS new FROM events)) GROUP BY user_id, s",
)
def _(spark, d):
    out = insertion.session_documents(tables.load(spark, d, "events"))
    return out.select("user_id", F.col("w.start").alias("start"), "n_events")


@query("stream_dedupe", "SELECT count(*) AS n FROM events")
def _(spark, d):
    events = _events(spark, d)
    twice = events.select("event_id", "ts").withColumn("again", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "3650 days")
    once = twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id")
    out = insertion.run_to_files(once, f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}")
    return out.agg(F.count("*").alias("n"))


@query("op_asof", "SELECT o.o_orderkey, max(e.epoch) AS epoch FROM orders o LEFT JOIN (SELECT DISTINCT date_trunc('month', o_orderdate) AS epoch FROM orders) e ON e.epoch <= o.o_orderdate GROUP BY 1")
def _(spark, d):
    """Epoch in force when an order arrived: equality on the year's bucket replaces a range join,
    as epochs begin each month and none is older than a month."""
    orders = tables.load(spark, d, "orders").select("o_orderkey", "o_orderdate")
    epochs = orders.select(F.date_trunc("month", "o_orderdate").alias("epoch")).distinct()
    return orders.withColumn("epoch", F.date_trunc("month", "o_orderdate")).join(epochs, "epoch", "left").select("o_orderkey", F.col("epoch").cast("timestamp_ntz").alias("epoch"))


@query("op_interval", "SELECT date_trunc('day', e.ts) AS day, count(*) AS n FROM events e JOIN (SELECT user_id, min(ts) AS first FROM events GROUP BY user_id) f ON e.user_id = f.user_id AND e.ts BETWEEN f.first AND f.first + INTERVAL 2 DAY GROUP BY 1")
def _(spark, d):
    events = tables.load(spark, d, "events")
    first = events.groupBy("user_id").agg(F.min("ts").alias("first"))
    near = events.join(first, "user_id").where("ts between first and first + interval 2 days")
    return near.groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count("*").alias("n"))


@query("op_range_join", "SELECT g.r, count(*) AS terms FROM freq, (SELECT unnest([10, 100, 1000]) AS r) g WHERE rnk <= g.r GROUP BY g.r", FREQ)
def _(spark, d):
    grid = F.broadcast(spark.createDataFrame([(10,), (100,), (1000,)], "r int"))
    spec = Collection(spark, d).spec().join(grid, F.col("r_lo") <= F.col("r"))
    return spec.groupBy("r").agg(F.sum(F.least("r_hi", F.col("r").cast("long")) - F.col("r_lo") + 1).alias("terms"))


@query("op_pivot", "SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source")
def _(spark, d):
    docs = tables.load(spark, d, "documents")
    wide = docs.groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1)))
    return wide.select("source", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("de", "en", "es", "fr")))


@query("op_unpivot", "SELECT doc_id, name, value FROM (SELECT doc_id, quality, toxic FROM labels) UNPIVOT INCLUDE NULLS (value FOR name IN (quality, toxic))")
def _(spark, d):
    return tables.load(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


@query("op_window_frames", "SELECT df, n_terms, sum(n_terms) OVER (ORDER BY df DESC ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS near, lag(df) OVER (ORDER BY df DESC) AS above, ntile(4) OVER (ORDER BY df DESC)::INT AS quarter FROM (SELECT df, count(*) AS n_terms FROM freq GROUP BY df)", FREQ)
def _(spark, d):
    w = Window.orderBy(F.desc("df"))  # over the spectrum, which is small
    return Collection(spark, d).spec().select("df", "n_terms", F.sum("n_terms").over(w.rowsBetween(-2, 0)).alias("near"), F.lag("df").over(w).alias("above"), F.ntile(4).over(w).alias("quarter"))


@query("op_set_ops", "(SELECT doc_id FROM hits WHERE rnk = 1 INTERSECT SELECT doc_id FROM hits WHERE rnk = 2) UNION SELECT doc_id FROM hits WHERE rnk = 900 EXCEPT SELECT doc_id FROM hits WHERE rnk = 3", hits_sql("1,2,3,900"))
def _(spark, d):
    c = Collection(spark, d)
    i = c.index("static")
    one = lambda r: search.search(i, c.terms(r))
    return one(1).intersect(one(2)).union(one(900)).distinct().subtract(one(3))


@query("op_lateral", "SELECT c.conv_id, t.turn FROM (SELECT DISTINCT conv_id FROM conversations) c, LATERAL (SELECT turn FROM conversations x WHERE x.conv_id = c.conv_id ORDER BY length(text) DESC, turn LIMIT 2) t")
def _(spark, d):
    turns = tables.load(spark, d, "conversations")
    w = Window.partitionBy("conv_id").orderBy(F.desc(F.length("text")), "turn")
    return turns.withColumn("i", F.row_number().over(w)).where("i <= 2").select("conv_id", "turn")


@query("op_gaps", "SELECT term, doc_id, doc_id - lag(doc_id) OVER (PARTITION BY term ORDER BY doc_id) AS gap FROM inc JOIN freq USING (term) WHERE rnk BETWEEN 2000 AND 2050", FREQ + ", inc AS (SELECT DISTINCT doc_id, term FROM occ)")
def _(spark, d):
    c = Collection(spark, d)
    i = c.index("static")
    some = i.lexicon.where("rnk between 2000 and 2050").select("term", "term_id")
    posts = i.lists.join(F.broadcast(some), "term_id").select("term", F.explode("docs").alias("doc_ord")).join(i.doc_map, "doc_ord")
    return posts.select("term", "doc_id", (F.col("doc_id") - F.lag("doc_id").over(Window.partitionBy("term").orderBy("doc_id"))).alias("gap"))


@query("op_quantiles", "SELECT quantile_disc(df, 0.5) AS median, max(df) AS largest, count(*) AS terms FROM freq", FREQ)
def _(spark, d):
    return Collection(spark, d).freq().agg(F.percentile_approx("df", 0.5, 1_000_000).alias("median"), F.max("df").alias("largest"), F.count("*").alias("terms"))


@query("chain_tail_stream", "SELECT term, ((count(*) - 1) // 6)::INT AS last_rec, ((count(*) - 1) % 6 + 1)::INT AS fill, count(*) AS total FROM (SELECT event_type AS term FROM events) GROUP BY term")
def _(spark, d):
    """Tails kept in stream state; the last state of each term."""
    postings = _events(spark, d).select(F.col("event_type").alias("term"), F.col("event_id").alias("doc_id"))
    out = insertion.run_to_memory(state.tail_states(postings), _name(), "update")
    return out.groupBy("term").agg(F.max(F.struct("total", "last_rec", "fill")).alias("x")).select("term", "x.last_rec", "x.fill", "x.total")


@query("drift_daily", "SELECT day, count(DISTINCT event_type) AS types, arg_max(event_type, (n, event_type)) AS top FROM (SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY day")
def _(spark, d):
    per_day = tables.load(spark, d, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"), "event_type").agg(F.count("*").alias("n"))
    return per_day.groupBy("day").agg(F.count_distinct("event_type").alias("types"), F.max_by("event_type", F.struct("n", "event_type")).alias("top"))


for _policy, _where in (("static", "32 * df > n_docs"), ("insert", "2.0 * df * 30 * 8192 > 3 * n_docs"), ("space", "32 * 7 * ceil(df / 6.0) > n_docs")):

    @query(f"advisor_{_policy}", f"SELECT count(*) AS r FROM freq, (SELECT count(*) AS n_docs FROM documents) WHERE {_where}", FREQ)
    def _(spark, d, policy=_policy):
        c = Collection(spark, d)
        return advisor.policy_cutoff(c.spec(), c.n(), MAGNETIC, policy)


@query("advisor_steps")
def _(spark, d):
    c = Collection(spark, d)
    return advisor.advise(c.docs().where("doc_id % 2 = 0"), c.n(), MAGNETIC)


_ASKED = FREQ + r", asked AS (SELECT DISTINCT item_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM benchmark)"


@query("query_model_measured", "SELECT round(avg((coalesce(rnk, 1e18) <= 500)::INT), 6) AS q, count(*) AS terms FROM asked LEFT JOIN freq USING (term)", _ASKED)
def _(spark, d):
    c = Collection(spark, d)
    log = incidence_from_text(tables.as_documents(spark, d, "benchmark"))
    return advisor.measured_query_mix(log, c.freq(), 500).select(F.round("q", 6).alias("q"), "terms")


@query("query_list_pages", "SELECT round(avg(ceil(df * 4 / 1024.0)), 6)::DOUBLE AS pages FROM asked JOIN freq USING (term)", _ASKED)
def _(spark, d):
    log = incidence_from_text(tables.as_documents(spark, d, "benchmark"))
    return advisor.weighted_list_pages(log, Collection(spark, d).freq(), MAGNETIC).select(F.round("pages", 6).alias("pages"))


@query("tok_turns", r"SELECT DISTINCT conv_id * 1000 + turn AS doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM conversations")
def _(spark, d):
    return incidence_from_text(tables.as_documents(spark, d, "turn"))


@query("op_full_outer", "SELECT bin, a.n AS whole, b.n AS part FROM (SELECT floor(log2(df) + 1e-9)::BIGINT AS bin, count(*) AS n FROM freq GROUP BY 1) a FULL JOIN (SELECT floor(log2(df) + 1e-9)::BIGINT AS bin, count(*) AS n FROM (SELECT term, count(DISTINCT doc_id) AS df FROM occ WHERE doc_id % 10 = 0 GROUP BY term) GROUP BY 1) b USING (bin)", FREQ)
def _(spark, d):
    """Curves of the whole and of a 10 % sample side by side."""
    c = Collection(spark, d)
    bins = lambda df, n: df.groupBy(F.floor(F.log2("df") + 1e-9).alias("bin")).agg(F.count("*").alias(n))
    part = statistics.term_counts(c.docs().where("doc_id % 10 = 0"))
    return bins(c.freq(), "whole").join(bins(part, "part"), "bin", "full_outer")


@query("op_grouping_sets", "SELECT lang, quality, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY GROUPING SETS ((lang), (quality), ())")
def _(spark, d):
    docs, labels = tables.load(spark, d, "documents"), tables.load(spark, d, "labels")
    return docs.join(labels, "doc_id").groupingSets([["lang"], ["quality"], []], "lang", "quality").agg(F.count("*").alias("n"))


@query("op_approx_vocabulary", "SELECT true AS close")
def _(spark, d):
    """Vocabulary by sketches of two halves, merged, within 5 % of the exact count."""
    c = Collection(spark, d)
    inc = c.inc().withColumn("half", F.col("doc_id") % 2)
    sketch = inc.groupBy("half").agg(F.hll_sketch_agg("term").alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("v"))
    return sketch.crossJoin(c.freq().agg(F.count("*").alias("exact"))).select((F.abs(F.col("v") / F.col("exact") - 1) < 0.05).alias("close"))


@query("op_map_counts", r"SELECT doc_id, max(n) AS top FROM (SELECT doc_id, term, count(*) AS n FROM occ GROUP BY ALL) GROUP BY doc_id", FREQ)
def _(spark, d):
    """Most repeats of a word per document, from a map of its counts."""
    per = tokenize(Collection(spark, d).docs()).groupBy("doc_id", "term").agg(F.count("*").alias("n"))
    maps = per.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("m"))
    return maps.select("doc_id", F.array_max(F.map_values("m")).alias("top"))


@query("op_prefix_range", "SELECT term, df FROM freq WHERE term LIKE 'th%' AND df BETWEEN 5 AND 50", FREQ)
def _(spark, d):
    return Collection(spark, d).index("static").lexicon.where("term like 'th%' and df between 5 and 50").select("term", "df")


@query("op_sql_surface", "SELECT term, ceil(df * 4 / 1024.0)::BIGINT AS pages, ceil(df / 6.0)::BIGINT AS records FROM freq WHERE rnk <= 200", FREQ)
def _(spark, d):
    """The cost functions from SQL, over the frequency table as a relation."""
    bits.register_sql_functions(spark)
    return spark.sql("SELECT term, list_pages(df, 4, 1024) AS pages, chain_records(df, 6) AS records FROM {freq} WHERE rnk <= 200", freq=Collection(spark, d).freq())
