"""Further structures, measures and workloads: insertion savings, page alignment, group slices, link and record
variants, observed costs, drawn query logs, other units, curve comparisons and a frequency sketch.

The SQL of the cost queries is written out here from the published formulas, apart from the model's code.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.functions.text import incidence_from_text
from skewindex.operators import cost, search, statistics
from skewindex.operators import index as ix
from skewindex.params import MAGNETIC
from skewindex.plans.collection import Collection
from skewindex.plans.registry import _BITS, _CHAINED, COUNTS, FREQ, HTML, INC, SPEC, _curve, _rounded, _sample_sql, _sampled, _search, query
from skewindex.session import save
from skewindex.sources import tables

# --- insertion ------------------------------------------------------------------------------


@query(
    "insert_saved",
    "SELECT r, round(2 * 30 * (SELECT sum(df) FROM freq WHERE rnk <= r) / n_docs::DOUBLE - 30 - ceil(r / 8192.0) * 3 + 3, 6)::DOUBLE AS insert_saved_tail FROM n, (SELECT unnest([100, 800, 1420])::BIGINT AS r)",
    SPEC,
)
def _(spark, d):
    """Milliseconds that the hybrid saves on inserting a document, by cut-off."""
    c = Collection(spark, d)
    ranks = spark.createDataFrame([(r,) for r in (100, 800, 1420)], "r long")
    return cost.measures(c.spec(), ranks, c.n(), MAGNETIC, ("insert_saved_tail",))


@query("insert_marginal", "SELECT rnk, round(2.0 * df * 30 / n_docs - 3.0 / 8192, 6)::DOUBLE AS gain FROM freq, n WHERE rnk % 500 = 1", SPEC)
def _(spark, d):
    """What marking the term of a rank as frequent saves on inserting a document."""
    c = Collection(spark, d)
    gains = cost.per_term(c.freq(), c.n(), MAGNETIC).join(c.freq().select("term", "rnk"), "term")
    return gains.where("rnk % 500 = 1").select("rnk", F.col("insert_gain").alias("gain"))


# --- space ----------------------------------------------------------------------------------


@query("term_length", "SELECT round(avg(octet_length(encode(term))), 6) AS in_dictionary, round(sum(octet_length(encode(term)) * tf) / sum(tf)::DOUBLE, 6) AS in_text FROM counts", COUNTS)
def _(spark, d):
    return _rounded(cost.term_length(Collection(spark, d).counts()))


@query("dictionary_measured_length", "SELECT round((avg(octet_length(encode(term))) + 1 + 4) * count(*) / 0.8, 3) AS bytes FROM freq", FREQ)
def _(spark, d):
    """The dictionary's bytes with the measured length of a term."""
    freq = Collection(spark, d).freq()
    length = cost.term_length(freq).crossJoin(freq.agg(F.count("*").alias("v")))
    return length.select(F.round((F.col("in_dictionary") + 1 + MAGNETIC.pointer) * F.col("v") / MAGNETIC.fill_dynamic, 3).alias("bytes"))


_PLACED = FREQ + ", sized AS (SELECT term, df, df * 4 AS bytes, (sum(df * 4) OVER (ORDER BY term) - df * 4)::BIGINT AS start FROM freq)"


@query("list_pages", "SELECT term, ceil(bytes / 1024.0)::BIGINT AS aligned, ((start + bytes - 1) // 1024 - start // 1024 + 1)::BIGINT AS packed FROM sized", _PLACED)
def _(spark, d):
    """Pages that a list touches if long lists start a page, and if lists simply follow each other."""
    lexicon = Collection(spark, d).index("static", 0).lexicon
    aligned, packed = (cost.list_pages(lexicon, MAGNETIC, a) for a in (True, False))
    return aligned.select("term", F.col("pages").alias("aligned")).join(packed.select("term", F.col("pages").alias("packed")), "term")


# --- structures -----------------------------------------------------------------------------


def _group_slices(spark, d) -> tuple[Collection, ix.Index, DataFrame]:
    """Slices of the first half of the documents in epoch 0, of the others in epoch 1."""
    c = Collection(spark, d)
    i, half = c.index("static"), c.n() // 2

    def build():
        rows = save(ix.placed(c.inc(), i.lexicon, i.doc_map, True))
        return ix.group_slices(rows.where(F.col("doc_ord") < half), 0).union(ix.group_slices(rows.where(F.col("doc_ord") >= half), 1))

    return c, i, c._kept("group_slices", build)


_EPOCHS = _BITS + ", half AS (SELECT count(*) // 2 AS h FROM documents)"


@query("group_slice_epochs", "SELECT (doc_id >= h)::BIGINT AS epoch, doc_id // 32768 + 1 AS grp, slot, count(*) AS ones FROM on_bits, half GROUP BY ALL", _EPOCHS)
def _(spark, d):
    return _group_slices(spark, d)[2].select("epoch", "grp", "slot", F.bitmap_count("bits").alias("ones"))


@query("group_slice_both", "SELECT epoch, count(*) AS n FROM (SELECT doc_id, any_value(doc_id >= h)::BIGINT AS epoch FROM on_bits, half WHERE slot IN (2, 6) GROUP BY doc_id HAVING count(*) = 2) GROUP BY epoch", _EPOCHS)
def _(spark, d):
    """Documents with two frequent terms, counted on the slices of each epoch by a bitmap intersection."""
    rows = _group_slices(spark, d)[2].where("slot in (2, 6)")
    both = rows.groupBy("epoch", "grp").agg(F.expr("bitmap_and_agg(bits)").alias("bits"), F.count("*").alias("k")).where("k = 2")
    return both.groupBy("epoch").agg(F.sum(F.bitmap_count("bits")).alias("n")).where("n > 0")


@query("chain_reverse", "SELECT term, max(rec_no) OVER (PARTITION BY term)::INT AS head, rec_no::INT AS rec_no, (rec_no - 1)::INT AS older, n FROM (SELECT term, rec_no, count(*) AS n FROM posts GROUP BY ALL)", _CHAINED)
def _(spark, d):
    """Chains that start at the newest record."""
    i = Collection(spark, d).index("dynamic")
    rows = ix.reverse_chains(i.lists).join(i.lexicon.select("term", "term_id"), "term_id")
    return rows.select("term", "head", "rec_no", F.coalesce("older", F.lit(-1)).alias("older"), F.size("docs").cast("long").alias("n"))


@query(
    "chain_growing",
    "SELECT term, rec_no, any_value(2 * 2 ** rec_no)::BIGINT AS room, count(*) AS n, min(doc_id) AS first_doc FROM (SELECT term, doc_id, floor(log2(1 + place / 2.0) + 1e-9)::INT AS rec_no FROM (SELECT term, doc_id, row_number() OVER (PARTITION BY term ORDER BY doc_id) - 1 AS place FROM posts)) GROUP BY term, rec_no",
    _CHAINED,
)
def _(spark, d):
    """Records that double at every overflow."""
    c = Collection(spark, d)
    i = c.index("dynamic")
    rows = ix.growing_chains(ix.placed(c.inc(), i.lexicon, i.doc_map, False).select("term_id", "doc_ord"))
    named = rows.join(i.lexicon.select("term", "term_id"), "term_id")
    return named.select("term", "rec_no", "room", F.size("docs").cast("long").alias("n"), F.array_min("docs").alias("first_doc"))


_search("bitmatrix_row_search", "dynamic", (1, 2, 3000), "any", "all")


@query(
    "observed_costs",
    "SELECT term, CASE WHEN any_value(32 * df > n_docs) THEN 'bits' ELSE 'list' END AS branch, CASE WHEN any_value(32 * df > n_docs) THEN count(DISTINCT doc_id // 64) ELSE count(DISTINCT doc_id // 32768) END AS rows_read, CASE WHEN any_value(32 * df > n_docs) THEN 8 * count(DISTINCT doc_id // 64) ELSE 4 * count(*) END AS bytes, true AS few_files FROM inc JOIN freq USING (term), (SELECT count(*) AS n_docs FROM documents) WHERE rnk IN (1, 10, 3000, 6000) GROUP BY term",
    INC,
)
def _(spark, d):
    """Rows, bytes and files that a search for a term reads: a term's rows lie together."""
    c = Collection(spark, d)
    return search.observe(c.index("static"), c.terms(1, 10, 3000, 6000)).select("term", "branch", "rows_read", "bytes", (F.col("files") <= 2).alias("few_files"))


@query("frequent_by_sketch", "SELECT f.term, f.df, min(s.n) AS estimate FROM freq f, cells s WHERE f.rnk <= 100 AND ((s.line = 0 AND s.spot = ('0x' || substr(md5(term), 1, 7))::BIGINT % 4096) OR (s.line = 1 AND s.spot = ('0x' || substr(md5(term), 8, 7))::BIGINT % 4096) OR (s.line = 2 AND s.spot = ('0x' || substr(md5(term), 15, 7))::BIGINT % 4096) OR (s.line = 3 AND s.spot = ('0x' || substr(md5(term), 22, 7))::BIGINT % 4096)) GROUP BY ALL", INC + ", cells AS (SELECT line, ('0x' || substr(md5(term), 1 + 7 * line, 7))::BIGINT % 4096 AS spot, count(*) AS n FROM inc, (SELECT unnest([0, 1, 2, 3]) AS line) GROUP BY ALL)")
def _(spark, d):
    """Document frequencies of the most frequent terms from a count-min sketch, beside the true ones."""
    c = Collection(spark, d)
    top = c.freq().where("rnk <= 100").select("term", "df")
    return top.join(statistics.count_min_estimate(statistics.count_min(c.inc()), top), "term")


# --- workloads ------------------------------------------------------------------------------


@query("curve_tf_sample10", _curve("tf", "SELECT tf, row_number() OVER (ORDER BY tf DESC, term) AS rnk FROM sample_tf"), _sample_sql("doc_id % 10 = 0") + ", sample_tf AS (SELECT term, count(*) AS tf FROM socc GROUP BY term)")
def _(spark, d):
    ranked = statistics.rank_terms(statistics.term_counts(Collection(spark, d).docs().where("doc_id % 10 = 0")), "tf")
    return _rounded(statistics.rank_frequency_curve(ranked, "tf"))


@query(
    "curve_gap",
    "SELECT bin, round(f.y, 6) AS \"full\", round(s.y, 6) AS sample, round(f.y - s.y, 6) AS gap FROM (SELECT floor(log2(rnk) + 1e-9)::BIGINT AS bin, avg(ln(df)) AS y FROM a GROUP BY 1) f FULL JOIN (SELECT floor(log2(rnk) + 1e-9)::BIGINT AS bin, avg(ln(df)) AS y FROM sample GROUP BY 1) s USING (bin)",
    COUNTS + ", a AS (SELECT df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts), " + _sample_sql("doc_id % 10 = 0"),
)
def _(spark, d):
    """The curve of all documents beside that of a tenth."""
    c = Collection(spark, d)
    full, part = (statistics.rank_frequency_curve(x, "df") for x in (statistics.rank_terms(c.counts()), _sampled(c, "doc_id % 10 = 0")))
    return _rounded(statistics.compare_curves(full, part))


_FIT = "SELECT '{name}' AS part, round(regr_slope(ln(df), ln(rnk)), 6) AS slope, round(regr_r2(ln(df), ln(rnk)), 6) AS r2 FROM {of}"


def _fits(ranked: dict[str, DataFrame]) -> DataFrame:
    parts = [_rounded(statistics.zipf_fit(x).select(F.lit(name).alias("part"), "slope", "r2")) for name, x in ranked.items()]
    return parts[0].union(parts[1])


@query("curve_slopes", f"{_FIT.format(name='full', of='a')} UNION ALL {_FIT.format(name='tenth', of='sample')}", COUNTS + ", a AS (SELECT df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts), " + _sample_sql("doc_id % 10 = 0"))
def _(spark, d):
    c = Collection(spark, d)
    return _fits({"full": statistics.rank_terms(c.counts()), "tenth": _sampled(c, "doc_id % 10 = 0")})


@query("noise_effect", f"{_FIT.format(name='with', of='a')} UNION ALL {_FIT.format(name='without', of='freq')}", FREQ + ", a AS (SELECT df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts)")
def _(spark, d):
    """The line through the curve with the noise words and without them."""
    c = Collection(spark, d)
    return _fits({"with": statistics.rank_terms(c.counts()), "without": c.freq()})


_EXAMPLE = """
SELECT round(4 * 7 * c_all + 13 * v / 0.8, 3)::DOUBLE AS plain_space, round(4 * 7 * (c_all - c_f) + 13 * v / 0.8 + n * 800 / 8.0, 3)::DOUBLE AS hybrid_space,
  round((2 + c_f / 800.0) * 30, 6)::DOUBLE AS freq_plain, round(2 * 30 + 30 + (n * 800 / 8192.0 - 1) * 3, 6)::DOUBLE AS freq_hybrid,
  round(0.33 * (2 + c_f / 800.0) * 30 + 0.67 * (2 + (c_all - c_f) / (v - 800.0)) * 30, 6)::DOUBLE AS one_plain,
  round(0.33 * (90 + (n * 800 / 8192.0 - 1) * 3) + 0.67 * (2 + (c_all - c_f) / (v - 800.0)) * 30, 6)::DOUBLE AS one_hybrid,
  round((2 + 2) * 30 * i_all / n::DOUBLE, 6)::DOUBLE AS insert_plain, round(2 * 30 * i_all / n::DOUBLE + 30 + (ceil(800 / 8192.0) - 1) * 3 + 2 * 30 * (i_all - i_f) / n::DOUBLE, 6)::DOUBLE AS insert_hybrid
FROM (SELECT sum(ceil(df / 6.0)) AS c_all, sum(ceil(df / 6.0)) FILTER (rnk <= 800) AS c_f, sum(df) AS i_all, sum(df) FILTER (rnk <= 800) AS i_f, count(*) AS v, any_value(n_docs) AS n FROM freq, n)
"""


@query("dynamic_example_r800", _EXAMPLE, SPEC)
def _(spark, d):
    """The published dynamic example's cut-off on these documents."""
    c = Collection(spark, d)
    names = {
        "plain_dynamic": "plain_space", "hybrid_dynamic": "hybrid_space", "t1_freq_plain_dynamic": "freq_plain", "t1_freq_hybrid_dynamic": "freq_hybrid",
        "t1_plain_dynamic": "one_plain", "t1_hybrid_dynamic": "one_hybrid", "insert_plain_tail": "insert_plain", "insert_hybrid_tail": "insert_hybrid",
    }
    row = cost.measures(c.spec(), spark.createDataFrame([(800,)], "r long"), c.n(), MAGNETIC, tuple(names))
    return row.select(*(F.round(F.col(a), 3 if "space" in b else 6).alias(b) for a, b in names.items()))


_STATIC_EXAMPLE = """
SELECT round(13 * v + 4.0 * i_all, 3)::DOUBLE AS plain_space, round(13 * v + 4.0 * (i_all - i_f) + n * 1214 / 8.0, 3)::DOUBLE AS hybrid_space,
  round(60 + 30 + (l_f / 1214.0 - 1) * 3, 6)::DOUBLE AS freq_plain, round(60 + 30 + (n / 8192.0 - 1) * 3, 6)::DOUBLE AS freq_hybrid
FROM (SELECT sum(ceil(df * 4 / 1024.0)) FILTER (rnk <= 1214) AS l_f, sum(df) AS i_all, sum(df) FILTER (rnk <= 1214) AS i_f, count(*) AS v, any_value(n_docs) AS n FROM freq, n)
"""


@query("static_example_r1214", _STATIC_EXAMPLE, SPEC)
def _(spark, d):
    """The published static example's cut-off on these documents."""
    c = Collection(spark, d)
    names = {"plain_static": "plain_space", "hybrid_static": "hybrid_space", "t1_freq_plain_static": "freq_plain", "t1_freq_hybrid_static": "freq_hybrid"}
    row = cost.measures(c.spec(), spark.createDataFrame([(1214,)], "r long"), c.n(), MAGNETIC, tuple(names))
    return row.select(*(F.round(F.col(a), 3 if "space" in b else 6).alias(b) for a, b in names.items()))


# 60 queries of four draws each: frequent with probability .33, then a rank of the class, by digests.
_DRAWN = """drawn AS (SELECT q AS query_id, ('0x' || substr(md5(q || ':' || j), 1, 7))::BIGINT AS a, ('0x' || substr(md5(q || ':' || j), 8, 7))::BIGINT AS b FROM (SELECT unnest(range(0, 60)) AS q), (SELECT unnest(range(0, 4)) AS j)),
log AS (SELECT DISTINCT query_id, CASE WHEN a % 100 < 33 THEN 1 + b % 400 ELSE 401 + b % ((SELECT count(*) FROM freq) - 400) END AS rnk FROM drawn)"""


def drawn_log(freq: DataFrame, queries: int = 60, terms: int = 4, q: float = 0.33, frequent: int = 400) -> DataFrame:
    """(query_id, term): each draw is one of the `frequent` first terms with probability q, else one of the others."""
    spark = freq.sparkSession
    draws = spark.range(queries).withColumnRenamed("id", "query_id").withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(terms - 1))))
    number = lambda at: F.conv(F.substring(F.md5(F.concat_ws(":", "query_id", "j")), at, 7), 16, 10).cast("long")
    others = freq.count() - frequent
    rank = F.when(number(1) % 100 < round(100 * q), 1 + number(8) % frequent).otherwise(frequent + 1 + number(8) % others)
    asked = draws.select("query_id", rank.alias("rnk")).distinct()
    return freq.join(F.broadcast(asked), "rnk").select("query_id", "term")  # as many rows as draws


for _kind in ("static", "dynamic"):

    @query(f"search_drawn_log_{_kind}", "SELECT query_id, doc_id, count(*) AS matched FROM log JOIN freq USING (rnk) JOIN inc ON inc.term = freq.term GROUP BY ALL HAVING count(*) >= 2", INC + ", " + _DRAWN)
    def _(spark, d, kind=_kind):
        c = Collection(spark, d)
        return search.search_batch_at_least(c.index(kind), drawn_log(c.freq()), 2)


# Other units as documents: all distinct words, the search for two frequent terms and a rare one.
_UNITS = {
    "page": ("pages", rf"SELECT DISTINCT page_id AS doc_id, unnest(regexp_extract_all(lower({HTML}), '\p{{L}}+')) AS term FROM pages"),
    "conversation": ("conversations", r"SELECT DISTINCT conv_id AS doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM conversations"),
}
for _unit, (_name, _sql) in _UNITS.items():

    @query(
        f"search_{_name}",
        "SELECT doc_id FROM uinc JOIN ufreq USING (term) WHERE rnk IN (3, 30, 600) GROUP BY doc_id HAVING count(*) >= 2",
        f"uinc AS ({_sql}), ufreq AS (SELECT term, row_number() OVER (ORDER BY count(*) DESC, term) AS rnk FROM uinc GROUP BY term)",
    )
    def _(spark, d, unit=_unit):
        docs = save(tables.as_documents(spark, d, unit))
        inc = save(incidence_from_text(docs))
        ranked = save(statistics.rank_terms(statistics.document_frequency(inc).withColumn("tf", F.col("df"))))
        index = ix.build_static(inc, docs, ranked, 100)
        terms = [r.term for r in ranked.where("rnk in (3, 30, 600)").collect()]
        return search.search(index, terms, 2)


# --- relational -----------------------------------------------------------------------------


@query("op_lateral_join", "SELECT s_suppkey, l_orderkey FROM supplier, LATERAL (SELECT l_orderkey FROM lineitem WHERE l_suppkey = s_suppkey AND l_linenumber = 1 AND l_quantity > 49)")
def _(spark, d):
    """A subquery that refers to the row beside it."""
    lineitem = tables.load(spark, d, "lineitem").where("l_linenumber = 1 and l_quantity > 49")
    right = lineitem.where(F.col("l_suppkey") == F.col("s_suppkey").outer()).select("l_orderkey")
    return tables.load(spark, d, "supplier").lateralJoin(right).select("s_suppkey", "l_orderkey")


@query("op_bit_aggregates", "SELECT l_suppkey, bit_xor(l_orderkey) AS x, bit_and(l_orderkey) AS a, bit_or(l_orderkey) AS o FROM lineitem GROUP BY l_suppkey")
def _(spark, d):
    return tables.load(spark, d, "lineitem").groupBy("l_suppkey").agg(F.bit_xor("l_orderkey").alias("x"), F.bit_and("l_orderkey").alias("a"), F.bit_or("l_orderkey").alias("o"))


@query("op_dense_rank", "SELECT term, df, dense_rank() OVER (PARTITION BY length(term) ORDER BY df DESC)::INT AS place FROM freq WHERE rnk <= 500", FREQ)
def _(spark, d):
    from pyspark.sql import Window

    top = Collection(spark, d).freq().where("rnk <= 500")
    return top.select("term", "df", F.dense_rank().over(Window.partitionBy(F.char_length("term")).orderBy(F.desc("df"))).alias("place"))


@query("op_except_all", "SELECT l_suppkey FROM lineitem EXCEPT ALL SELECT s_suppkey FROM supplier")
def _(spark, d):
    return tables.load(spark, d, "lineitem").select("l_suppkey").exceptAll(tables.load(spark, d, "supplier").select("s_suppkey"))


@query("op_levenshtein", "SELECT p_partkey, levenshtein(p_type, p_name)::INT AS steps FROM part")
def _(spark, d):
    return tables.load(spark, d, "part").select("p_partkey", F.levenshtein("p_type", "p_name").alias("steps"))


@query("op_histogram", "SELECT least(floor(l_quantity / 5.0)::BIGINT + 1, 11) AS bucket, count(*) AS n FROM lineitem GROUP BY 1")
def _(spark, d):
    bucket = F.width_bucket("l_quantity", F.lit(0.0), F.lit(50.0), F.lit(10))
    return tables.load(spark, d, "lineitem").groupBy(bucket.alias("bucket")).agg(F.count("*").alias("n"))


@query("op_variant", "SELECT event_type, sum((props->>'$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY event_type")
def _(spark, d):
    k = F.variant_get(F.parse_json("props"), "$.k", "bigint")
    return tables.load(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("k"))


@query("op_map_filter", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'O') AS open_orders FROM orders GROUP BY o_custkey HAVING count(*) FILTER (o_orderstatus = 'O') > 0")
def _(spark, d):
    per = tables.load(spark, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"))
    maps = per.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    kept = F.map_filter("m", lambda k, _: k == "O")
    return maps.where(F.size(kept) > 0).select("o_custkey", F.element_at(kept, "O").alias("open_orders"))
