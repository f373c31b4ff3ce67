"""Text front end: words, incidences, n-grams, stop and keyword lists, units. No shuffle before
the explode; all expressions run in the JVM."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LETTERS = r"\p{L}+"


def words(text: Column, pattern: str = LETTERS, lower: bool = True) -> Column:
    """Array of the words of a text; null text gives no words."""
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(pattern), F.lit(0))


def tokenize(docs: DataFrame, doc: str = "doc_id", text: str = "text", pattern: str = LETTERS, lower: bool = True) -> DataFrame:
    """Occurrences (doc_id, pos, term)."""
    return docs.select(F.col(doc).alias("doc_id"), F.posexplode(words(F.col(text), pattern, lower)).alias("pos", "term"))


def incidence(occurrences: DataFrame) -> DataFrame:
    """(doc_id, term) without repeats, from occurrences."""
    return occurrences.select("doc_id", "term").dropDuplicates(["doc_id", "term"])


def incidence_from_text(docs: DataFrame, doc: str = "doc_id", text: str = "text", drop: tuple = ()) -> DataFrame:
    """(doc_id, term) without repeats, narrow. `drop`: a small noise list, removed before the explode."""
    found = F.array_distinct(words(F.col(text)))
    if drop:
        found = F.array_except(found, F.array(*map(F.lit, drop)))
    return docs.select(F.col(doc).alias("doc_id"), F.explode(found).alias("term"))


def ngram_terms(docs: DataFrame, n: int = 2, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Occurrences of runs of n words; texts shorter than n give none."""
    tokens = docs.select(F.col(doc).alias("doc_id"), words(F.col(text)).alias("w")).where(F.size("w") >= n)
    runs = F.expr(f"transform(sequence(1, size(w) - {n} + 1), i -> array_join(slice(w, i, {n}), ' '))")
    return tokens.select("doc_id", F.posexplode(runs).alias("pos", "term"))


def restrict_to_keywords(inc: DataFrame, keywords: DataFrame) -> DataFrame:
    return inc.join(keywords.select("term").distinct(), "term", "left_semi").select(*inc.columns)


def drop_noise(inc: DataFrame, noise: DataFrame) -> DataFrame:
    return inc.join(noise.select("term").distinct(), "term", "left_anti").select(*inc.columns)


def split_documents(docs: DataFrame, size: int = 450, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Units of at most `size` words: (doc_id, part, text)."""
    tokens = docs.select(F.col(doc).alias("doc_id"), words(F.col(text)).alias("w")).where(F.size("w") > 0)
    parts = F.expr(f"transform(sequence(0, (size(w) - 1) div {size}), i -> array_join(slice(w, cast(i * {size} + 1 as int), {size}), ' '))")
    return tokens.select("doc_id", F.posexplode(parts).alias("part", "text"))


def html_to_text(pages: DataFrame, html: str = "html") -> DataFrame:
    """Pages with a `text` column: scripts, styles, comments and tags replaced by a space."""
    text = F.regexp_replace(F.col(html), r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    text = F.regexp_replace(text, r"<[^>]*>", " ")
    return pages.withColumn("text", F.regexp_replace(text, r"&[a-z]+;", " "))
