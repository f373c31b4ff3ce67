"""Thin queries over the training-data operators: one opN_<name> each, on whole tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewindex.llm import cover_tree, entropy_mix, jaccard_join, nn_descent, suffix_dedup, tag_paths, token_codec, tool_calls, toxicity, zstd_language
from skewindex.llm.common import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


@query
def op2_jaccard_join(spark, sf_dir):
    """Components of documents by Jaccard similarity >= 0.9 on 3-word shingles."""
    return jaccard_join.jaccard_groups(table(spark, sf_dir, "documents"), k=3, num=90, den=100)


VOCABULARY = "byte_bpe_multi_50k.tiktoken"


@query
def op9_token_codec(spark, sf_dir):
    """Ids of every text by the public byte-level vocabulary, as digests, and the decoded bytes'."""
    from skewindex import _tokenizer_assets

    path = _tokenizer_assets.path(VOCABULARY)
    return token_codec.encode_documents(
        table(spark, sf_dir, "documents"), path, _tokenizer_assets.PATTERN, token_codec.Digests(path)
    )


@query
def op6_suffix_dedup(spark, sf_dir):
    """Passages of 50 words or more that occur earlier: a row per span, with the earlier holder."""
    spans = suffix_dedup.repeated_spans(table(spark, sf_dir, "documents"))
    return spans.select("doc_id", F.explode("spans").alias("s")).select(
        "doc_id", F.col("s.start").alias("start_word"), F.col("s.stop").alias("stop_word"), "s.first_doc_id"
    )


@query
def op10_entropy_mix(spark, sf_dir):
    """Copies of documents so that sources meet their target words."""
    return entropy_mix.mix(table(spark, sf_dir, "documents"))


ORACLES["op10_entropy_mix"] = entropy_mix.ORACLE


TOXIC_FROM = 0.3  # probability from which a document is rejected


def toxicity_model(spark, docs, labels):
    """The chain over the label table's categories: low quality, then toxic."""
    categories = {"low_quality": "1 - quality", "toxic": "toxic"}
    return toxicity.train(docs, labels, categories), list(categories)


@query
def op4_toxicity(spark, sf_dir):
    """Probabilities of the categories for every document, and whether it is toxic."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    models, names = toxicity_model(spark, docs, table(spark, sf_dir, "labels"))
    scored = toxicity.probabilities(docs, models, names)
    return scored.select("doc_id", *(f"p_{n}" for n in names), (F.col("p_toxic") >= TOXIC_FROM).alias("toxic"))


@query
def op5_tag_paths(spark, sf_dir):
    """Main text of every page."""
    return tag_paths.extract(table(spark, sf_dir, "pages"))


@query
def op7_zstd_language(spark, sf_dir):
    """Language of every document, learned from the rows that are not held out."""
    docs = table(spark, sf_dir, "documents")
    said = zstd_language.predict(docs, zstd_language.learn(docs))
    return said.select("doc_id", zstd_language.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")


@query
def op8_cover_tree(spark, sf_dir):
    """The 5 rows of highest integer inner product for every 50th vector."""
    return cover_tree.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


ORACLES["op8_cover_tree"] = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, d.vec_id, list_inner_product(q.e, d.e)::BIGINT AS score
  FROM v q JOIN v d ON q.vec_id <> d.vec_id AND len(q.e) = len(d.e) WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INT AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""


@query
def op3_nn_descent(spark, sf_dir):
    """Links and components of vectors of a label by cosine >= 0.93."""
    return nn_descent.near_duplicates(table(spark, sf_dir, "embeddings"))


@query
def op1_tool_calls(spark, sf_dir):
    """Calls and results of every conversation, linked, ordered, validated and serialised."""
    calls, results = tool_calls.read_messages(table(spark, sf_dir, "conversations"))
    linked = tool_calls.link(calls, results, tool_calls.reply_schemas(spark))
    return linked.select("conv_id", "turn", "call_id", "result_turn", "status", "wave", "missing", "valid", "canonical")


ORACLES["op1_tool_calls"] = tool_calls.ORACLE


ORACLES["op2_jaccard_join"] = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, text, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')) END) AS g FROM w),
n AS (SELECT w.doc_id, count(g) AS n, any_value(w.text) AS text FROM w LEFT JOIN sh USING (doc_id) GROUP BY w.doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 90 * (x.n + y.n - c)),
reach AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT x, b FROM reach JOIN links ON y = a)
SELECT doc_id, n AS n_shingles, component_id, CASE WHEN n = 0 THEN doc_id ELSE min(doc_id) OVER (PARTITION BY text) END AS copy_of
FROM n JOIN (SELECT x AS doc_id, min(y) AS component_id FROM reach GROUP BY x) USING (doc_id)
"""

ORACLES["op3_nn_descent"] = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
reach AS (SELECT vec_id AS x, vec_id AS y FROM embeddings UNION SELECT x, b FROM reach JOIN links ON y = a)
SELECT vec_id, (SELECT count(*) FROM links WHERE a = vec_id) AS n_links, component_id, vec_id = component_id AS kept
FROM (SELECT x AS vec_id, min(y) AS component_id FROM reach GROUP BY x)
"""

ORACLES["op6_suffix_dedup"] = r"""
WITH r AS (
  SELECT *, min(doc_id) OVER (PARTITION BY text) AS rep
  FROM (SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS w FROM documents WHERE text IS NOT NULL) WHERE len(w) >= 50),
f AS (
  SELECT doc_id, i - 1 AS pos, md5(array_to_string(w[i:i + 49], ' ')) AS h
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM r WHERE doc_id = rep)),
g AS (SELECT doc_id, pos, first_value(doc_id) OVER k AS fd, row_number() OVER k AS rn FROM f WINDOW k AS (PARTITION BY h ORDER BY doc_id, pos)),
q AS (SELECT doc_id, pos, fd, coalesce(pos - lag(pos) OVER (PARTITION BY doc_id ORDER BY pos) > 50, true) AS new FROM g WHERE rn > 1),
s AS (SELECT *, sum(new::INT) OVER (PARTITION BY doc_id ORDER BY pos) AS part FROM q)
SELECT doc_id, min(pos)::INT AS start_word, (max(pos) + 50)::INT AS stop_word, arg_min(fd, pos) AS first_doc_id FROM s GROUP BY doc_id, part
UNION ALL SELECT doc_id, 0::INT, len(w)::INT, rep FROM r WHERE doc_id <> rep
"""
