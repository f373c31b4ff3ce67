"""Queries of the core library by name, each with DuckDB SQL over the raw tables.

The queries go through the library's tables and indexes; the SQL reads the raw texts again, so
that agreement speaks for the structures. Cost queries share the model's arithmetic with their
SQL; golden values in the tests hold that arithmetic to the published examples.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.functions import bits, text
from skewindex.operators import cost, cutoff, dedupe, search, signature_file, statistics
from skewindex.operators import index as ix
from skewindex.operators.lexicon import build_lexicon
from skewindex.params import MAGNETIC, OPTICAL, Params, tree_geometry
from skewindex.plans.collection import Collection
from skewindex.session import save
from skewindex.sources import tables

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

OCC = r"occ AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM documents)"
COUNTS = OCC + ", counts AS (SELECT term, count(*) AS tf, count(DISTINCT doc_id) AS df FROM occ GROUP BY term)"
NOISE = COUNTS + ", noise AS (SELECT term, tf, df FROM counts ORDER BY tf DESC, term LIMIT 128)"
FREQ = NOISE + ", freq AS (SELECT term, tf, df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts WHERE term NOT IN (SELECT term FROM noise))"
SPEC = FREQ + (
    ", classes AS (SELECT df, count(*) AS n_terms FROM freq GROUP BY df)"
    ", spec AS (SELECT df, n_terms, (sum(n_terms) OVER (ORDER BY df DESC) - n_terms + 1)::BIGINT AS r_lo, (sum(n_terms) OVER (ORDER BY df DESC))::BIGINT AS r_hi FROM classes)"
    ", n AS (SELECT count(*) AS n_docs FROM documents)"
)
INC = FREQ + ", inc AS (SELECT DISTINCT doc_id, term FROM occ WHERE term NOT IN (SELECT term FROM noise))"


def query(name: str, sql: str | None = None, prefix: str | None = None):
    """Registers a function; its SQL is put behind the common tables of `prefix`."""

    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = (f"WITH {prefix} " if prefix else "") + sql
        return f

    return add


def flagship(spark, sf_dir) -> DataFrame:
    """Static hybrid index, and a search for three of three frequent terms and a rare one."""
    c = Collection(spark, sf_dir)
    return search.search(c.index("static"), c.terms(1, 2, 3, 3000), 3)


# --- text front end -------------------------------------------------------------------------


@query("tok_occurrences", "SELECT term, count(*) AS tf, count(DISTINCT doc_id) AS df FROM occ GROUP BY term", OCC)
def _(spark, d):
    occ = text.tokenize(tables.load(spark, d, "documents", spread=True))
    return occ.groupBy("term").agg(F.count("*").alias("tf"), F.count_distinct("doc_id").alias("df"))


@query("tok_incidence", "SELECT DISTINCT doc_id, term FROM occ", OCC)
def _(spark, d):
    return text.incidence_from_text(tables.load(spark, d, "documents", spread=True))


GRAMS = r"SELECT term, count(*) AS tf FROM (SELECT unnest(list_transform(range(1, len(w) - {m}), lambda i: array_to_string(w[i:i + {m}], ' '))) AS term FROM (SELECT regexp_extract_all(lower(text), '\p{{L}}+') AS w FROM documents) WHERE len(w) > {m}) GROUP BY term"

for _name, _n in (("tok_bigrams", 2), ("tok_trigrams", 3)):

    @query(_name, GRAMS.format(m=_n - 1).replace(f"range(1, len(w) - {_n - 1})", f"range(1, len(w) - {_n - 1} + 1)"))
    def _(spark, d, n=_n):
        return statistics.term_frequency(text.ngram_terms(tables.load(spark, d, "documents", spread=True), n))


@query("tok_keywords", "SELECT DISTINCT doc_id, term FROM occ WHERE term IN (SELECT DISTINCT unnest(string_split(p_name, ' ')) FROM part) OR term IN (SELECT term FROM (SELECT term FROM counts ORDER BY tf DESC, term LIMIT 20))", COUNTS)
def _(spark, d):
    c = Collection(spark, d)
    listed = tables.load(spark, d, "part").select(F.explode(F.split("p_name", " ")).alias("term"))
    return text.restrict_to_keywords(text.incidence_from_text(c.docs()), listed.union(statistics.noise_by_rank(c.counts(), 20).select("term")))


HTML = r"regexp_replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '&[a-z]+;', ' ', 'g')"


@query("tok_pages", rf"SELECT DISTINCT page_id AS doc_id, unnest(regexp_extract_all(lower({HTML}), '\p{{L}}+')) AS term FROM pages")
def _(spark, d):
    return text.incidence_from_text(tables.as_documents(spark, d, "page"))


@query("tok_conversations", r"SELECT DISTINCT conv_id AS doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM conversations")
def _(spark, d):
    return text.incidence_from_text(tables.as_documents(spark, d, "conversation"))


@query("tok_split", r"SELECT doc_id, ((i - 1) // 450)::INT AS part, count(*) AS words FROM (SELECT doc_id, unnest(range(1, len(w) + 1)) AS i FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM documents)) GROUP BY ALL")
def _(spark, d):
    parts = text.split_documents(tables.load(spark, d, "documents", spread=True))
    return parts.select("doc_id", "part", F.size(F.split("text", " ")).cast("long").alias("words"))


@query("tok_json_keys", "SELECT DISTINCT event_id AS doc_id, unnest(json_keys(props)) AS term FROM events")
def _(spark, d):
    return tables.incidence_from_json(tables.load(spark, d, "events"), "event_id", "props")


@query("tok_labels", "SELECT DISTINCT doc_id, unnest(['quality=' || quality, 'toxic=' || toxic]) AS term FROM labels JOIN documents USING (doc_id)")
def _(spark, d):
    return tables.incidence_from_labels(tables.load(spark, d, "documents"), tables.load(spark, d, "labels"))


@query("noise_rank128", "SELECT term, tf, df FROM noise", NOISE)
def _(spark, d):
    return Collection(spark, d).noise()


@query("noise_half_docs", "SELECT term, tf, df FROM counts WHERE df * 2 > (SELECT count(*) FROM documents)", COUNTS)
def _(spark, d):
    c = Collection(spark, d)
    return statistics.noise_by_doc_share(c.counts(), c.n())


@query(
    "noise_audit",
    "SELECT count(h.term) AS in_top_200, count(h.term) FILTER (r <= 50) AS in_top_50, max(r) FILTER (h.term IS NOT NULL) AS deepest, (SELECT count(*) FROM half) AS listed FROM top LEFT JOIN half h USING (term)",
    COUNTS + ", half AS (SELECT term FROM counts WHERE df * 2 > (SELECT count(*) FROM documents)), top AS (SELECT term, row_number() OVER (ORDER BY tf DESC, term)::INT AS r FROM counts QUALIFY r <= 200)",
)
def _(spark, d):
    c = Collection(spark, d)
    return statistics.noise_rank_audit(c.counts(), statistics.noise_by_doc_share(c.counts(), c.n()))


@query("dedupe_exact", "SELECT min(doc_id) AS doc_id FROM documents GROUP BY text")
def _(spark, d):
    return dedupe.dedupe_exact(tables.load(spark, d, "documents"))


_NEAR = r"""w AS (SELECT doc_id, text, regexp_extract_all(lower(text), '\p{L}+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS g FROM w WHERE len(w) > 0),
size AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
near AS (SELECT DISTINCT b AS doc_id FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM sh x JOIN sh y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL) JOIN size p ON p.doc_id = a JOIN size q ON q.doc_id = b WHERE c >= 0.8 * (p.n + q.n - c))"""


@query("dedupe_near", "SELECT min(doc_id) AS doc_id FROM documents GROUP BY text HAVING min(doc_id) NOT IN (SELECT doc_id FROM near)", _NEAR)
def _(spark, d):
    return dedupe.dedupe_near(tables.load(spark, d, "documents", spread=True))


# --- statistics -----------------------------------------------------------------------------


@query("tf_rank", "SELECT term, tf, row_number() OVER (ORDER BY tf DESC, term) AS rnk FROM counts", COUNTS)
def _(spark, d):
    return statistics.rank_terms(Collection(spark, d).counts().select("term", "tf"), "tf")


@query("df_rank", "SELECT term, tf, df, rnk FROM freq", FREQ)
def _(spark, d):
    return Collection(spark, d).freq()


@query("df_spectrum", "SELECT df, n_terms, r_lo, r_hi FROM spec", SPEC)
def _(spark, d):
    return Collection(spark, d).spec()


def _curve(by: str, ranked: str) -> str:
    return f"SELECT floor(log2(rnk) + 1e-9)::BIGINT AS bin, count(*) AS n, round(avg(ln(rnk)), 6) AS mean_ln_rank, round(avg(ln({by})), 6) AS mean_ln_freq FROM ({ranked}) GROUP BY 1"


def _rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*(F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))


@query("curve_tf", _curve("tf", "SELECT tf, row_number() OVER (ORDER BY tf DESC, term) AS rnk FROM counts"), COUNTS)
def _(spark, d):
    return _rounded(statistics.rank_frequency_curve(statistics.rank_terms(Collection(spark, d).counts(), "tf"), "tf"))


@query("curve_df", _curve("df", "SELECT df, rnk FROM freq"), FREQ)
def _(spark, d):
    return _rounded(statistics.rank_frequency_curve(Collection(spark, d).freq(), "df"))


def _sampled(c: Collection, where: str) -> DataFrame:
    """Ranked df counts of a part of the documents, all words."""
    return statistics.rank_terms(statistics.term_counts(c.docs().where(where)))


def _sample_sql(where: str) -> str:
    return (
        OCC.replace("FROM documents", f"FROM documents WHERE {where}").replace("occ AS", "socc AS")
        + ", sample AS (SELECT term, df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM (SELECT term, count(DISTINCT doc_id) AS df FROM socc GROUP BY term))"
    )


@query("curve_sample10", _curve("df", "SELECT df, rnk FROM sample"), _sample_sql("doc_id % 10 = 0"))
def _(spark, d):
    return _rounded(statistics.rank_frequency_curve(_sampled(Collection(spark, d), "doc_id % 10 = 0"), "df"))


for _by, _ranked in (("tf", "SELECT tf, row_number() OVER (ORDER BY tf DESC, term) AS rnk FROM counts"), ("df", "SELECT df, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts")):

    @query(f"zipf_fit_{_by}", f"SELECT round(regr_slope(ln({_by}), ln(rnk)), 6) AS slope, round(regr_intercept(ln({_by}), ln(rnk)), 6) AS intercept, round(regr_r2(ln({_by}), ln(rnk)), 6) AS r2 FROM ({_ranked})", COUNTS)
    def _(spark, d, by=_by):
        ranked = statistics.rank_terms(Collection(spark, d).counts(), by)
        return _rounded(statistics.zipf_fit(ranked, by).drop("k"))


@query("zipf_residual", "SELECT term, rnk, round(df * rnk / (SELECT count(*) FROM freq)::DOUBLE, 6) AS ratio FROM freq", FREQ)
def _(spark, d):
    freq = Collection(spark, d).freq()
    return _rounded(statistics.zipf_residual(freq, float(freq.count())))


@query(
    "skew_share",
    "SELECT x, round(sum(df) FILTER (rnk <= floor(x * (SELECT count(*) FROM freq))) / sum(df)::DOUBLE, 6) AS share FROM freq, (SELECT unnest([0.01, 0.1, 0.2])::DOUBLE AS x) GROUP BY x",
    FREQ,
)
def _(spark, d):
    return _rounded(statistics.skew_share(Collection(spark, d).spec()))


@query("doc_vocab", "SELECT doc_id, count(*) AS v_i FROM inc GROUP BY doc_id", INC)
def _(spark, d):
    return statistics.doc_vocabulary(Collection(spark, d).inc())


@query(
    "split_vocab",
    "SELECT round(sum(df) FILTER (32 * df > n_docs) / any_value(n_docs)::DOUBLE, 6) AS v_frequent, round(sum(df) FILTER (32 * df <= n_docs) / any_value(n_docs)::DOUBLE, 6) AS v_rare, round(sum(df) / any_value(n_docs)::DOUBLE, 6) AS v_d FROM freq, n",
    SPEC,
)
def _(spark, d):
    c = Collection(spark, d)
    sums = cost.class_sums(c.spec(), spark.createDataFrame([(c.static_cut(),)], "r long"), c.n(), MAGNETIC)
    return _rounded(sums.selectExpr("inc_f / n_docs AS v_frequent", "(inc - inc_f) / n_docs AS v_rare", "inc / n_docs AS v_d"))


@query("profile", "SELECT count(*) AS n_docs, sum(octet_length(encode(text)))::BIGINT AS bytes, (SELECT count(*) FROM counts) AS v, (SELECT sum(tf)::BIGINT FROM counts) AS occurrences FROM documents", COUNTS)
def _(spark, d):
    c = Collection(spark, d)
    a = c.docs().agg(F.count("*").alias("n_docs"), F.sum(F.octet_length("text").cast("long")).alias("bytes"))
    return a.crossJoin(c.counts().agg(F.count("*").alias("v"), F.sum("tf").alias("occurrences")))


_GROUPS = r"SELECT lang, source, grouping(lang, source)::BIGINT AS g, count(*) AS docs, sum(len(regexp_extract_all(lower(text), '\p{L}+')))::BIGINT AS words FROM documents GROUP BY "
for _kind, _sql in (("profile_by_lang_rollup", "ROLLUP (lang, source)"), ("profile_cube", "CUBE (lang, source)")):

    @query(_kind, _GROUPS + _sql)
    def _(spark, d, kind=_kind):
        docs = tables.load(spark, d, "documents").withColumn("w", F.size(text.words(F.col("text"))))
        grouped = docs.rollup("lang", "source") if "rollup" in kind else docs.cube("lang", "source")
        return grouped.agg(F.grouping_id().alias("g"), F.count("*").alias("docs"), F.sum("w").alias("words"))


_STABLE = (
    "SELECT count(*) AS k, avg((coalesce(f.rnk, 1e18) <= {k})::INT)::DOUBLE AS in_k, avg((coalesce(f.rnk, 1e18) <= 2 * {k})::INT)::DOUBLE AS in_2k, max(f.rnk) AS depth "
    "FROM (SELECT term FROM sample ORDER BY rnk LIMIT {k}) s LEFT JOIN (SELECT term, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM counts) f USING (term)"
)


def _stability(name: str, where: str, k: int):
    @query(name, _STABLE.format(k=k).replace("avg(", "round(avg(").replace("::DOUBLE", "::DOUBLE, 6)").replace("::INT), 6)", "::INT)"), COUNTS + ", " + _sample_sql(where))
    def _(spark, d):
        c = Collection(spark, d)
        return _rounded(statistics.topk_stability(_sampled(c, where), statistics.rank_terms(c.counts()), k))


for _k in (300, 1000, 2000):
    _stability(f"stability_{_k}_5pct", "doc_id % 20 = 0", _k)
    _stability(f"stability_{_k}_50pct", "doc_id % 2 = 0", _k)
_stability("stability_prefix_growth", "doc_id < (SELECT count(*) FROM documents) / 2", 300)


def _prefix(spark, d):
    c = Collection(spark, d)
    return _rounded(statistics.topk_stability(_sampled(c, f"doc_id < {c.n() / 2}"), statistics.rank_terms(c.counts()), 300))


QUERIES["stability_prefix_growth"] = _prefix

# --- cut-offs -------------------------------------------------------------------------------

for _kind in ("static", "space", "insert"):

    @query(f"cut_{_kind}", f"SELECT coalesce(sum(n_terms), 0)::BIGINT AS r FROM spec, n WHERE {cutoff.condition(_kind, MAGNETIC, 'n_docs')}", SPEC)
    def _(spark, d, kind=_kind):
        c = Collection(spark, d)
        return cutoff.cutoff_by_frequency(c.spec(), c.n(), MAGNETIC, kind)


# The SQL finds the largest rank by trying all of them, not by the closed form per class.
_CHAIN = "SELECT coalesce(max(rnk), 0)::BIGINT AS r FROM freq, n WHERE 30.0 - 3 + 3 * n_docs * rnk / 8192.0 < {x} * 30.0 * ceil(df / 6.0)"


@query("cut_search", _CHAIN.format(x="1.0"), SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cutoff.cutoff_search(c.spec(), c.n(), MAGNETIC)


@query("cut_multi_c4", _CHAIN.format(x="(4 * 0.33 / (1 - 0.67 ** 4))"), SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cutoff.cutoff_multi(c.spec(), c.n(), MAGNETIC)


@query("cut_from_sample", "SELECT count(*) AS r FROM sample, n WHERE 32 * df * n_docs / (SELECT count(*) FROM documents WHERE doc_id % 10 = 0)::DOUBLE > n_docs", SPEC + ", " + _sample_sql("doc_id % 10 = 0"))
def _(spark, d):
    c = Collection(spark, d)
    part = c.docs().where("doc_id % 10 = 0")
    return cutoff.cutoff_from_sample(statistics.spectrum(_sampled(c, "doc_id % 10 = 0")), part.count(), c.n(), MAGNETIC)


@query("marginal_saving", "SELECT df, n_terms, round(4 * df - n_docs / 8.0, 6)::DOUBLE AS gain, round(sum((4 * df - n_docs / 8.0) * n_terms) OVER (ORDER BY df DESC), 6)::DOUBLE AS total_gain FROM spec, n", SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cutoff.marginal_saving(c.spec(), c.n(), MAGNETIC)


for _env in ("static", "dynamic"):

    @query(f"dominance_{_env}", "SELECT 0::BIGINT AS violations")
    def _(spark, d, env=_env):
        c = Collection(spark, d)
        return cutoff.dominance(c.spec(), c.n(), MAGNETIC, c.static_cut() if env == "static" else c.search_cut(), env)


_SIZES = "SELECT s, sum((s + 1) * 4 * ceil(df / s::DOUBLE))::BIGINT AS bytes FROM freq, (SELECT unnest(range(1, 17)) AS s) GROUP BY s"
for _unit, _source in (
    ("document", "documents"),
    ("page", f"(SELECT page_id AS doc_id, {HTML} AS text FROM pages)"),
    ("conversation", "(SELECT conv_id AS doc_id, string_agg(text, ' ' ORDER BY turn) AS text FROM conversations GROUP BY conv_id)"),
):

    @query(f"best_s_{_unit}s", _SIZES, FREQ.replace("FROM documents", f"FROM {_source}"))
    def _(spark, d, unit=_unit):
        return cutoff.best_record_size(Collection(spark, d, unit).spec(), MAGNETIC)


@query(
    "best_s_by_lang",
    "SELECT lang, arg_min(s, bytes) AS s, min(bytes) AS bytes FROM (SELECT lang, s, sum((s + 1) * 4 * ceil(df / s::DOUBLE))::BIGINT AS bytes FROM (SELECT lang, term, count(DISTINCT doc_id) AS df FROM occ JOIN documents USING (doc_id) GROUP BY ALL), (SELECT unnest(range(1, 17)) AS s) GROUP BY ALL) GROUP BY lang",
    OCC,
)
def _(spark, d):
    docs = tables.load(spark, d, "documents", spread=True)
    inc = docs.select("lang", F.explode(F.array_distinct(text.words(F.col("text")))).alias("term"))
    spec = inc.groupBy("lang", "term").agg(F.count("*").alias("df")).groupBy("lang", "df").agg(F.count("*").alias("n_terms"))
    sizes = F.broadcast(spark.range(1, 17).select(F.col("id").alias("s")))
    sums = spec.crossJoin(sizes).groupBy("lang", "s").agg(F.sum(F.expr("(s + 1) * 4 * ceil(df * 1.0 / s) * n_terms")).cast("long").alias("bytes"))
    return sums.groupBy("lang").agg(F.min_by("s", F.struct("bytes", "s")).alias("s"), F.min("bytes").alias("bytes"))


_SWEEP = ("hybrid_dynamic", "t1_hybrid_dynamic", "tc_hybrid_dynamic", "insert_hybrid_tail")


def _grid(spark):
    return spark.range(100, 2001, 100).select(F.col("id").alias("r"))


@query("sweep_dynamic", cost.measures_sql(MAGNETIC, _SWEEP, cost.sums_sql(MAGNETIC, "SELECT unnest(range(100, 2001, 100)) AS r")), SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cutoff.sweep(c.spec(), c.n(), MAGNETIC, _grid(spark), _SWEEP)


_SCORE = " + ".join(f"{n} / avg({n}) OVER ()" for n in _SWEEP)


@query("advisor_choice", f"SELECT r, round({_SCORE}, 9) AS score, {', '.join(_SWEEP)} FROM ({ORACLES['sweep_dynamic'].removeprefix(f'WITH {SPEC} ')}) ORDER BY score, r LIMIT 1", SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cutoff.choose(cutoff.sweep(c.spec(), c.n(), MAGNETIC, _grid(spark), _SWEEP), dict.fromkeys(_SWEEP, 1.0))


# --- costs ----------------------------------------------------------------------------------

_STATIC_R = f"SELECT coalesce(sum(n_terms), 0)::BIGINT AS r FROM spec, n WHERE {cutoff.condition('static', MAGNETIC, 'n_docs')}"
_SEARCH_R = _CHAIN.format(x="1.0")


def _cost(name: str, names: tuple, p: Params = MAGNETIC, cut: str = "static"):
    @query(name, cost.measures_sql(p, names, cost.sums_sql(p, _STATIC_R if cut == "static" else _SEARCH_R)), SPEC)
    def _(spark, d):
        c = Collection(spark, d)
        r = c.static_cut() if cut == "static" else c.search_cut()
        return cost.measures(c.spec(), spark.createDataFrame([(r,)], "r long"), c.n(), p, names)


_TIMES = ("t1_freq_plain_static", "t1_freq_hybrid_static", "t1_rare_static", "t1_plain_static", "t1_hybrid_static", "tc_plain_static", "tc_hybrid_static")
_cost("cost_static_space", ("dictionary_static", "postings_static", "postings_frequent_static", "bitmap", "plain_static", "hybrid_static", "saved_static"))
_cost("cost_static_time_magnetic", _TIMES)
_cost("cost_static_time_optical", _TIMES, OPTICAL)
_cost("cost_dynamic_space", ("dictionary_dynamic", "postings_dynamic", "bitmap", "plain_dynamic", "hybrid_dynamic"), cut="search")
_cost("cost_dynamic_time", ("t1_freq_plain_dynamic", "t1_freq_hybrid_dynamic", "t1_rare_dynamic", "t1_plain_dynamic", "t1_hybrid_dynamic"), cut="search")
_cost("cost_dynamic_multi", ("tc_plain_dynamic", "tc_hybrid_dynamic"), cut="search")
_cost("cost_insert_walk", ("insert_plain_walk", "insert_hybrid_walk"), cut="search")
_cost("cost_insert_tail", ("insert_plain_tail", "insert_hybrid_tail"), cut="search")

_PER_TERM = "SELECT term, df, round(60.0 + 30.0 + (ceil(df * 4 / 1024.0) - 1) * 3.0, 6)::DOUBLE AS t1_static, round((2 + ceil(df / 6.0)) * 30.0, 6)::DOUBLE AS t1_dynamic, round(4 * df - n_docs / 8.0, 6)::DOUBLE AS space_gain, round(2.0 * df * 30.0 / n_docs - 3.0 / 8192, 6)::DOUBLE AS insert_gain FROM freq, n"


@query("cost_per_term", _PER_TERM, SPEC)
def _(spark, d):
    c = Collection(spark, d)
    return cost.per_term(c.freq(), c.n(), MAGNETIC)


_QS, _CS = (0.0, 0.25, 0.33, 0.5, 0.75, 1.0), (1, 2, 3, 4, 6, 8)
for _name, _field, _values, _shown in (("cost_q_sweep", "q", _QS, ("t1_plain_dynamic", "t1_hybrid_dynamic")), ("cost_c_sweep", "c", _CS, ("tc_plain_dynamic", "tc_hybrid_dynamic"))):
    _parts = [f"SELECT {v}::DOUBLE AS {_field}, * FROM ({cost.measures_sql(MAGNETIC.with_(**{_field: v}), _shown, 'SELECT * FROM sums')})" for v in _values]

    @query(_name, " UNION ALL ".join(_parts), SPEC + f", sums AS ({cost.sums_sql(MAGNETIC, _SEARCH_R)})")
    def _(spark, d, field=_field, values=_values, shown=_shown):
        c = Collection(spark, d)
        sums = save(cost.class_sums(c.spec(), spark.createDataFrame([(c.search_cut(),)], "r long"), c.n(), MAGNETIC))
        rows = [cost.priced(sums, MAGNETIC.with_(**{field: v}), shown).select(F.lit(float(v)).alias(field), "*") for v in values]
        out = rows[0]
        for x in rows[1:]:
            out = out.union(x)
        return out


@query("overhead_ratio", f"SELECT round(plain_static / (SELECT sum(octet_length(encode(text))) FROM documents), 6) AS plain, round(hybrid_static / (SELECT sum(octet_length(encode(text))) FROM documents), 6) AS hybrid FROM ({cost.measures_sql(MAGNETIC, ('plain_static', 'hybrid_static'), cost.sums_sql(MAGNETIC, _STATIC_R))})", SPEC)
def _(spark, d):
    c = Collection(spark, d)
    m = cost.measures(c.spec(), spark.createDataFrame([(c.static_cut(),)], "r long"), c.n(), MAGNETIC, ("plain_static", "hybrid_static"))
    size = c.docs().agg(F.sum(F.octet_length("text").cast("long")).alias("bytes"))
    return m.crossJoin(size).selectExpr("round(plain_static / bytes, 6) AS plain", "round(hybrid_static / bytes, 6) AS hybrid")


@query("btree_geometry", "SELECT 78::BIGINT AS fanout, (1 + (v > 78)::INT + (v > 78 * 78)::INT + (v > 78 * 78 * 78)::INT)::BIGINT AS height, greatest((v > 78)::INT + (v > 78 * 78)::INT + (v > 78 * 78 * 78)::INT, 1)::BIGINT AS levels FROM (SELECT count(*) AS v FROM freq)", FREQ)
def _(spark, d):
    g = tree_geometry(Collection(spark, d).freq().count(), MAGNETIC)
    return spark.createDataFrame([(g["fanout"], g["height"], g["levels"])], "fanout long, height long, levels long")


# The published inputs, which the tests price; the queries price the sums of the documents at the published cut-offs.
PRINTED_STATIC = {"r": 1214, "v": 71814, "inc": 1792079, "inc_f": 875951, "n_docs": 10075}
PRINTED_DYNAMIC = {"r": 800, "v": 71814, "inc": 1792079, "inc_f": 721531, "chain": 343320, "chain_f": 120603, "n_docs": 10075}


def _printed(name: str, r: int, names: tuple):
    @query(name, cost.measures_sql(MAGNETIC, names, cost.sums_sql(MAGNETIC, f"SELECT CAST({r} AS BIGINT) AS r")), SPEC)
    def _(spark, d):
        c = Collection(spark, d, fresh=True)
        return cost.measures(c.spec(), spark.createDataFrame([(r,)], "r long"), c.n(), MAGNETIC, names)


_printed("paper_static_table", PRINTED_STATIC["r"], ("plain_static", "hybrid_static", "t1_freq_hybrid_static"))
_printed(
    "paper_dynamic_table", PRINTED_DYNAMIC["r"],
    ("plain_dynamic", "hybrid_dynamic", "t1_freq_plain_dynamic", "t1_freq_hybrid_dynamic", "t1_plain_dynamic", "t1_hybrid_dynamic", "tc_plain_dynamic", "tc_hybrid_dynamic", "insert_plain_tail", "insert_hybrid_tail"),
)

# --- search ---------------------------------------------------------------------------------

def hits_sql(ranks: str) -> str:
    return INC + f", hits AS (SELECT doc_id, rnk FROM inc JOIN freq USING (term) WHERE rnk IN ({ranks}))"


def _search(name: str, kind: str, ranks: tuple, mode="all", r: int | str | None = None, exclude: tuple = ()):
    least = {"all": len(ranks), "any": 1}.get(mode, mode)
    wanted = ",".join(map(str, ranks))
    sql = f"SELECT doc_id FROM hits WHERE rnk IN ({wanted}) GROUP BY doc_id HAVING count(*) >= {least}"
    if exclude:
        sql += f" EXCEPT SELECT doc_id FROM hits WHERE rnk IN ({','.join(map(str, exclude))})"

    @query(name, sql, hits_sql(",".join(map(str, ranks + exclude))))
    def _(spark, d):
        c = Collection(spark, d)
        cut = c.freq().count() if r == "all" else r
        return search.search(c.index(kind, cut), c.terms(*ranks), mode, tuple(c.terms(*exclude)) if exclude else ())


_search("search_rare", "static", (3000,))
_search("search_freq_slice", "static", (10,))
_search("search_freq_signature", "dynamic", (10,))
_search("search_all2", "static", (3, 7))
_search("search_all4_mixed", "static", (1, 2, 3, 1000))
_search("search_all4_mixed_dynamic", "dynamic", (1, 2, 3, 1000))
_search("search_any", "static", (100, 2000, 6000), "any")
_search("search_any_dynamic", "dynamic", (100, 2000, 6000), "any")
_search("search_atleast", "static", (5, 20, 900, 1500), 2)
_search("search_atleast_dynamic", "dynamic", (5, 20, 900, 1500), 2)
_search("search_not", "static", (1,), "all", None, (2, 4000))
_search("search_not_dynamic", "dynamic", (1,), "all", None, (2, 4000))
_search("inv_static_search", "static", (1, 2), "all", 0)
_search("inv_dynamic_search", "dynamic", (1, 2), "all", 0)
_search("bitmatrix_search", "static", (1, 2, 3000), "any", "all")


@query("search_unknown", "SELECT doc_id FROM documents WHERE false")
def _(spark, d):
    return search.search(Collection(spark, d).index("static"), ["no such term"])


@query("search_count", "SELECT count(*) AS n FROM (SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 2)", hits_sql("3,7"))
def _(spark, d):
    c = Collection(spark, d)
    return search.count_matches(c.index("static"), c.terms(3, 7))


_LOG = "log AS (SELECT rnk % 40 AS query_id, term FROM freq WHERE rnk <= 80 OR rnk BETWEEN 1001 AND 1020)"


def _log(c: Collection) -> DataFrame:
    return c.freq().where("rnk <= 80 or rnk between 1001 and 1020").select((F.col("rnk") % 40).alias("query_id"), "term")


for _kind in ("static", "dynamic"):

    @query(
        "search_batch" + ("" if _kind == "static" else "_dynamic"),
        "SELECT query_id, doc_id FROM inc JOIN log USING (term) GROUP BY query_id, doc_id HAVING count(*) = (SELECT count(*) FROM log l WHERE l.query_id = log.query_id)".replace("FROM inc JOIN log USING (term)", "FROM inc JOIN log ON inc.term = log.term"),
        INC + ", " + _LOG,
    )
    def _(spark, d, kind=_kind):
        c = Collection(spark, d)
        return search.search_batch(c.index(kind), _log(c))


@query("search_fetch", "SELECT doc_id, lang, source FROM documents WHERE doc_id IN (SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 2)", hits_sql("3,7"))
def _(spark, d):
    c = Collection(spark, d)
    docs = tables.load(spark, d, "documents").select("doc_id", "lang", "source")
    return search.fetch(docs, search.search(c.index("static"), c.terms(3, 7)))


@query("search_lang_filter", "SELECT doc_id FROM documents JOIN labels USING (doc_id) WHERE lang = 'en' AND quality = 1 AND doc_id IN (SELECT doc_id FROM hits)", hits_sql("3"))
def _(spark, d):
    c = Collection(spark, d)
    kept = tables.load(spark, d, "documents").where("lang = 'en'").select("doc_id").join(tables.load(spark, d, "labels").where("quality = 1"), "doc_id", "left_semi")
    return search.search(c.index("static"), c.terms(3)).join(kept, "doc_id", "left_semi")


@query("search_topk", "SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 2 ORDER BY doc_id LIMIT 10", hits_sql("3,7"))
def _(spark, d):
    c = Collection(spark, d)
    return search.search(c.index("static"), c.terms(3, 7)).orderBy("doc_id").limit(10)


@query(
    "search_benchmark_kofn",
    "SELECT item_id, doc_id, count(*) AS matched FROM q JOIN inc ON q.term = inc.term GROUP BY ALL HAVING count(*) >= 8",
    INC + r", q AS (SELECT DISTINCT item_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS term FROM benchmark)",
)
def _(spark, d):
    c = Collection(spark, d)
    asked = text.incidence_from_text(tables.as_documents(spark, d, "benchmark")).withColumnRenamed("doc_id", "item_id")
    index = c.index("static")
    known = asked.join(index.lexicon.select("term", "term_id", "slot", "is_frequent"), "term")
    rare = known.where("not is_frequent").join(index.lists, "term_id").select("item_id", F.explode("docs").alias("doc_ord"))
    frequent = bits.decode_words(known.where("is_frequent").join(index.matrix, "slot").select("item_id", "w", "word"))
    found = rare.union(frequent).groupBy("item_id", "doc_ord").agg(F.count("*").alias("matched")).where("matched >= 8")
    return found.join(index.doc_map, "doc_ord").select("item_id", "doc_id", "matched")


@query("search_accuracy", "SELECT (SELECT count(*) FROM (SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 2)) AS hits, 0::BIGINT AS wrong, 0::BIGINT AS missed", hits_sql("3,7"))
def _(spark, d):
    c = Collection(spark, d)
    return search.accuracy(search.search(c.index("dynamic"), c.terms(3, 7)), search.scan_search(c.docs(), c.terms(3, 7)))


@query(
    "explain_search",
    "SELECT term, CASE WHEN any_value(32 * df > n_docs) THEN 'bits' ELSE 'list' END AS branch, any_value(df) AS df, CASE WHEN any_value(32 * df > n_docs) THEN count(DISTINCT doc_id // 64) ELSE count(DISTINCT doc_id // 32768) END AS rows_read FROM inc JOIN freq USING (term), (SELECT count(*) AS n_docs FROM documents) WHERE rnk IN (1, 10, 3000) GROUP BY term",
    INC,
)
def _(spark, d):
    c = Collection(spark, d)
    return search.explain_search(c.index("static"), c.terms(1, 10, 3000))


# --- structures and baselines ---------------------------------------------------------------


@query("neglist_search", "SELECT term, doc_id FROM half, documents EXCEPT SELECT term, doc_id FROM occ", COUNTS + ", half AS (SELECT term FROM counts WHERE df * 2 > (SELECT count(*) FROM documents))")
def _(spark, d):
    c = Collection(spark, d)
    return ix.negative_lists(text.incidence_from_text(c.docs()), c.docs().select("doc_id"), c.n())


@query("neglist_gain", "SELECT count(*) AS terms, coalesce(sum(4 * (2 * df - n_docs)), 0)::BIGINT AS bytes FROM freq, n WHERE 2 * df > n_docs", SPEC)
def _(spark, d):
    c = Collection(spark, d)
    n = c.n()
    return c.freq().where(F.col("df") * 2 > n).agg(F.count("*").alias("terms"), F.coalesce(F.sum(4 * (2 * F.col("df") - n)), F.lit(0)).alias("bytes"))


_SPOTS = ", ".join(f"('0x' || substr(md5(term), {1 + 7 * i}, 7))::BIGINT % 1024" for i in range(4))
_SIG = INC + (
    f", spots AS (SELECT DISTINCT doc_id, unnest([{_SPOTS}]) AS spot FROM inc)"
    f", asked AS (SELECT DISTINCT unnest([{_SPOTS}]) AS spot FROM freq WHERE rnk IN (20, 40))"
    ", cand AS (SELECT doc_id FROM spots WHERE spot IN (SELECT spot FROM asked) GROUP BY doc_id HAVING count(*) = (SELECT count(*) FROM asked))"
    ", truth AS (SELECT doc_id FROM inc JOIN freq USING (term) WHERE rnk IN (20, 40) GROUP BY doc_id HAVING count(*) = 2)"
)


def _signed(spark, d):
    c = Collection(spark, d)
    rows = c._kept("signature_file", lambda: signature_file.build_signatures(c.inc(), c.docs()))
    return c, signature_file.candidates(rows, c.terms(20, 40))


@query("sigfile_candidates", "SELECT doc_id FROM cand", _SIG)
def _(spark, d):
    return _signed(spark, d)[1]


@query("sigfile_search_verified", "SELECT doc_id FROM truth", _SIG)
def _(spark, d):
    c, found = _signed(spark, d)
    return signature_file.verified(found, c.docs(), c.terms(20, 40))


@query("false_drops", "SELECT (SELECT count(*) FROM truth) AS hits, (SELECT count(*) FROM cand) - (SELECT count(*) FROM truth) AS wrong, 0::BIGINT AS missed", _SIG)
def _(spark, d):
    c, found = _signed(spark, d)
    return search.accuracy(found, search.scan_search(c.docs(), c.terms(20, 40)))


@query("hash_lexicon_lookup", "SELECT term, df FROM freq WHERE rnk IN (1, 77, 5000)", FREQ)
def _(spark, d):
    c = Collection(spark, d)
    name = f"lexicon_{abs(hash((spark.sparkContext.applicationId, d)))}"
    if not spark.catalog.tableExists(name):
        from skewindex.operators.lexicon import write_hash

        write_hash(build_lexicon(c.freq(), c.static_cut()), name)
    return spark.table(name).where(F.col("term").isin(*c.terms(1, 77, 5000))).select("term", "df")


@query("lexicon_signed_head", "SELECT term, CASE WHEN 32 * df > n_docs THEN -rnk ELSE row_number() OVER (ORDER BY term) - 1 END AS head FROM freq, n", SPEC)
def _(spark, d):
    return Collection(spark, d).index("static").lexicon.select("term", "head")


_CHAINED = INC + (
    ", n AS (SELECT count(*) AS n_docs FROM documents)"
    f", cut AS ({_SEARCH_R})"
    ", posts AS (SELECT inc.term, doc_id, (row_number() OVER (PARTITION BY inc.term ORDER BY doc_id) - 1) // 6 AS rec_no FROM inc JOIN freq ON inc.term = freq.term, cut WHERE rnk > r)"
)


@query("chain_records", "SELECT term, rec_no::INT AS rec_no, count(*) AS n, min(doc_id) AS first_doc FROM posts GROUP BY ALL", _CHAINED)
def _(spark, d):
    i = Collection(spark, d).index("dynamic")
    return i.lists.join(i.lexicon.select("term", "term_id"), "term_id").select("term", "rec_no", "n", F.array_min("docs").alias("first_doc"))


@query("chain_tail", "SELECT term, max(rec_no)::INT AS last_rec, ((count(*) - 1) % 6 + 1)::BIGINT AS fill, count(*) AS total FROM posts GROUP BY term", _CHAINED)
def _(spark, d):
    i = Collection(spark, d).index("dynamic")
    return ix.chain_tail(i.lists).join(i.lexicon.select("term", "term_id"), "term_id").select("term", "last_rec", "fill", "total")


@query("chain_adaptive", "SELECT term, df, ceil(round(log2(1 + df / 2.0), 9))::BIGINT AS records FROM freq", FREQ)
def _(spark, d):
    return ix.growing_records(Collection(spark, d).freq())


_BITS = INC + ", n AS (SELECT count(*) AS n_docs FROM documents), on_bits AS (SELECT rnk - 1 AS slot, doc_id FROM inc JOIN freq USING (term), n WHERE 32 * df > n_docs)"


@query("slice_words", "SELECT slot, doc_id // 64 AS w, count(*) AS ones FROM on_bits GROUP BY ALL", _BITS)
def _(spark, d):
    return Collection(spark, d).index("static").matrix.select("slot", "w", F.bit_count("word").cast("long").alias("ones"))


@query("slice_popcount", "SELECT slot, count(*) AS ones FROM on_bits GROUP BY slot", _BITS)
def _(spark, d):
    c = Collection(spark, d)
    i = c.index("static")
    blocks = ix.bit_slices(ix.placed(c.inc(), i.lexicon, i.doc_map, True))
    return blocks.groupBy("slot").agg(F.sum(F.bitmap_count("bits")).alias("ones"))


@query("search_group_slice", "SELECT doc_id FROM on_bits WHERE slot = 9", _BITS)
def _(spark, d):
    c = Collection(spark, d)
    i = c.index("static")
    blocks = ix.bit_slices(ix.placed(c.inc(), i.lexicon, i.doc_map, True)).where("slot = 9")
    at = (F.col("bucket") - 1) * bits.BLOCK + F.col("p")
    return blocks.select("bucket", F.explode(bits.bitmap_positions("bits")).alias("p")).select(at.alias("doc_ord")).join(i.doc_map, "doc_ord").select("doc_id")


@query("signature_words", "SELECT doc_id, count(rnk) AS ones FROM documents LEFT JOIN (SELECT doc_id, rnk FROM inc JOIN freq ON inc.term = freq.term, cut WHERE rnk <= r) USING (doc_id) GROUP BY doc_id", _CHAINED)
def _(spark, d):
    i = Collection(spark, d).index("dynamic")
    ones = F.aggregate("sig", F.lit(0).cast("long"), lambda a, x: a + F.bit_count(x))
    return i.matrix.select("doc_ord", ones.alias("ones")).join(i.doc_map, "doc_ord").select("doc_id", "ones")


@query("stored_sizes", "SELECT (SELECT count(*) FROM posts) AS postings, (SELECT count(DISTINCT (term, rec_no)) FROM posts) AS list_rows, (SELECT count(*) FROM documents) AS matrix_rows, ((SELECT count(*) FROM documents) * 8 * ((SELECT r FROM cut) + 63) // 64)::BIGINT AS matrix_bytes, 4 * (SELECT count(*) FROM posts) AS list_bytes".replace("(SELECT count(*) FROM documents) * 8 * ((SELECT r FROM cut) + 63) // 64", "(SELECT count(*) FROM documents) * 8 * (((SELECT r FROM cut) + 63) // 64)"), _CHAINED)
def _(spark, d):
    return ix.stored(Collection(spark, d).index("dynamic"))


# --- insertion ------------------------------------------------------------------------------


def _grown(spark, d):
    """An index of 90 % of the documents with the rest inserted in two epochs."""
    c = Collection(spark, d)
    n = c.n()
    early = c.docs().where(F.col("doc_id") < n * 9 // 10)
    index = ix.build_dynamic(c.inc().join(early.select("doc_id"), "doc_id", "left_semi"), early, c.freq(), c.search_cut())
    for epoch, (lo, hi) in enumerate(((n * 9 // 10, n * 19 // 20), (n * 19 // 20, n)), 1):
        batch = c.docs().where(f"doc_id >= {lo} and doc_id < {hi}")
        index = ix.insert_documents(index, c.inc().where(f"doc_id >= {lo} and doc_id < {hi}"), batch, epoch)
    return c, index


@query("insert_then_search", "SELECT doc_id FROM hits GROUP BY doc_id HAVING count(*) = 3", hits_sql("1,2,1000"))
def _(spark, d):
    c, index = _grown(spark, d)
    return search.search(index, c.terms(1, 2, 1000))


@query("insert_equals_rebuild", "SELECT term, rec_no::INT AS rec_no, count(*) AS n, min(doc_id) AS first_doc FROM posts GROUP BY ALL", _CHAINED)
def _(spark, d):
    _, index = _grown(spark, d)
    i = ix.compact(index)
    return i.lists.join(i.lexicon.select("term", "term_id"), "term_id").select("term", "rec_no", "n", F.array_min("docs").alias("first_doc"))


_HALF = "half AS (SELECT term, count(*) AS df FROM inc WHERE doc_id < (SELECT count(*) FROM documents) / 2 GROUP BY term), hr AS (SELECT term, row_number() OVER (ORDER BY df DESC, term) AS rnk FROM half)"


@query("reorganize_moves", "SELECT coalesce(a.term, b.term) AS term, coalesce(a.rnk <= 800, false) AS was, coalesce(b.rnk <= 800, false) AS now FROM hr a FULL JOIN freq b ON a.term = b.term WHERE was <> now", INC + ", " + _HALF)
def _(spark, d):
    c = Collection(spark, d)
    half = c.inc().where(F.col("doc_id") < c.n() / 2)
    before = statistics.rank_terms(statistics.document_frequency(half)).withColumn("is_frequent", F.col("rnk") <= 800)
    return ix.moved_terms(before, c.freq(), 800)


@query("drift_halves", "SELECT count(*) / 300::DOUBLE AS overlap FROM (SELECT term FROM hr WHERE rnk <= 300) JOIN (SELECT term FROM freq WHERE rnk <= 300) USING (term)", INC + ", " + _HALF)
def _(spark, d):
    c = Collection(spark, d)
    half = statistics.document_frequency(c.inc().where(F.col("doc_id") < c.n() / 2))
    return statistics.drift(half, c.freq(), 300)


# --- other incidence tables: uniform, all frequent, all ones ----------------------------------


def _hybrid(name: str, table: str, doc: str, term: str, source: str, of: int = 1):
    """Static hybrid over (doc, term) pairs: postings per class, through the built tables."""
    inc = f"WITH inc AS (SELECT DISTINCT {doc}::BIGINT AS doc_id, {term}::VARCHAR AS term FROM {source}), n AS (SELECT count(DISTINCT doc_id) AS n_docs FROM inc), f AS (SELECT term, count(*) AS df FROM inc GROUP BY term) "

    @query(name, inc + "SELECT term, df, (32 * df > n_docs) AS is_frequent FROM f, n")
    def _(spark, d):
        base = tables.load(spark, d, table)
        if table == "part":
            base = base.select("p_partkey", F.explode(F.split("p_name", " ")).alias("word"))
        pairs = save(tables.incidence_from_columns(base, doc, "word" if table == "part" else term))
        docs = save(pairs.select("doc_id").distinct())
        ranked = statistics.rank_terms(statistics.document_frequency(pairs).withColumn("tf", F.col("df")))
        n = docs.count()
        r = cutoff.cutoff_by_frequency(statistics.spectrum(ranked), n, MAGNETIC, "static").first().r
        i = ix.build_static(pairs, docs, ranked, r)
        ones = i.matrix.groupBy("slot").agg(F.sum(F.bit_count("word")).cast("long").alias("df")).join(i.lexicon.select("slot", "term", "is_frequent"), "slot")
        listed = i.lists.groupBy("term_id").agg(F.sum("n").alias("df")).join(i.lexicon.select("term_id", "term", "is_frequent"), "term_id")
        return ones.select("term", "df", "is_frequent").union(listed.select("term", "df", "is_frequent"))


_hybrid("basket_part_hybrid", "lineitem", "l_orderkey", "l_partkey", "lineitem")
_hybrid("basket_supplier_hybrid", "lineitem", "l_orderkey", "l_suppkey", "lineitem")
_hybrid("user_event_hybrid", "events", "user_id", "event_type", "events")
_hybrid("part_name_hybrid", "part", "p_partkey", "word", "(SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part)")

from skewindex.plans import extras, relational, upkeep  # noqa: E402,F401  (register more queries)
