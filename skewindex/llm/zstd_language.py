"""Language identification by compression with per-language zstandard dictionaries.

Every language has a raw-content dictionary: words of its training texts. A text is folded to
lower-case runs of letters (by Unicode category), cut into pieces of bounded length, and each piece is compressed with every
dictionary; the language with the smallest total wins (ties: most of the
text's distinct words in the dictionary, then by name). The score is the share by
which the best total is below the second, from 0 to 1; a prediction whose score is under
`MARGIN` is marked as rejected but still named.

Training reads a bounded, documented sample: of each language the `SAMPLE` training rows of
smallest text digest (copies once), `DICTIONARY` bytes together. Slices are cut from the texts before they
leave the executors, so that what reaches the driver is bounded by language. Prediction reads whole texts.

Defined results: a null or empty text or one without a letter is `und` with score 0, as is
everything when no language was learned; with a single language its score is 1. Rows of null
doc_id are predicted but never learned from. Other columns are not read.
"""

from __future__ import annotations

import re

import pandas as pd
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SAMPLE = 240
DICTIONARY = 96_000
PIECE = 1000
LEVEL = 12
MARGIN = 0.01
_LETTERS = re.compile(r"[^\W\d_]+")


def folded(text: str | None) -> str:
    words = _LETTERS.findall(text.lower()) if text else []
    # The pattern also takes numerals such as those of fractions and exponents.
    clean = (w if w.isalpha() else " ".join("".join(c if c.isalpha() else " " for c in w).split()) for w in words)
    return " ".join(w for w in clean if w)


def held_out(doc_id):
    """Rows kept from learning: crc32 of the id's text leaves 2 by 4."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame, sample: int = SAMPLE, size: int = DICTIONARY) -> dict[str, bytes]:
    """Language -> dictionary content."""
    usable = docs.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    # Copies of a text count once, so that a much-copied text does not fill the dictionary.
    texts = usable.groupBy("lang", F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"))
    # Digests below a bound that leaves each language about four samples, whatever its rows.
    bound = F.lit(4.0 * sample * 2**32) / F.col("n")
    few = texts.join(F.broadcast(texts.groupBy("lang").agg(F.count("*").alias("n"))), "lang").where(
        F.conv(F.substring("h", 1, 8), 16, 10).cast("double") < bound
    )
    ids = few.withColumn("i", F.row_number().over(Window.partitionBy("lang").orderBy("h"))).where(f"i <= {int(sample)}")
    # Slices from anywhere in the texts (near copies share their beginnings), twice what is needed,
    # as some are short.
    ids = ids.select("doc_id", "lang", F.ceil(F.lit(2.0 * size) / F.least("n", F.lit(sample))).cast("int").alias("wide"))
    start = F.pmod(F.crc32("text"), F.greatest(F.lit(1), F.char_length("text") - F.col("wide"))) + 1
    rows = usable.join(F.broadcast(ids), ["doc_id", "lang"]).select("doc_id", "lang", F.col("text").substr(start.cast("int"), F.col("wide")).alias("slice")).distinct().collect()
    parts: dict[str, list[bytes]] = {}
    for r in sorted(rows, key=lambda r: (r.lang, r.doc_id, r.slice)):
        if t := folded(r.slice):
            parts.setdefault(r.lang, []).append(t.encode())
    out = {}
    for lang, data in sorted(parts.items()):
        each = size // len(data)
        content = b" ".join(t[:each] for t in data)
        for t in data:  # short texts leave room for more of the longer ones
            if len(content) >= size:
                break
            content += b" " + t[each : each + size - len(content)]
        out[lang] = content[-size:].decode(errors="ignore").encode()
    return out


def predict(docs: DataFrame, dictionaries: dict[str, bytes]) -> DataFrame:
    """docs (doc_id, text) with lang_pred, score and rejected instead of the text."""

    def run(batches):
        packers = {lang: (_packer(content), frozenset(content.split())) for lang, content in dictionaries.items()}
        for pdf in batches:
            found = [_best(folded(t).encode(), packers) for t in pdf.text]
            yield pd.DataFrame(
                {
                    "doc_id": pdf.doc_id.astype("Int64"),
                    "lang_pred": [x[0] for x in found],
                    "score": [x[1] for x in found],
                    "rejected": [x[1] < MARGIN for x in found],
                }
            )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInPandas(run, "doc_id long, lang_pred string, score double, rejected boolean")


def _packer(content: bytes) -> zstandard.ZstdCompressor:
    made = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    how = zstandard.ZstdCompressionParameters.from_level(LEVEL, dict_size=len(content), source_size=PIECE, write_content_size=False)
    made.precompute_compress(compression_params=how)
    return zstandard.ZstdCompressor(compression_params=how, dict_data=made)


def _best(data: bytes, packers: dict) -> tuple[str, float]:
    if not data or not packers:
        return "und", 0.0
    data = b" " + data + b" "
    pieces = [data[i : i + PIECE] for i in range(0, len(data), PIECE)]
    totals = sorted((sum(len(p.compress(x)) for x in pieces), lang) for lang, (p, _) in packers.items())
    if len(totals) == 1:
        return totals[0][1], 1.0
    words, least = set(data.split()), totals[0][0]
    ties = [lang for size, lang in totals if size == least]
    return max(ties, key=lambda lang: len(words & packers[lang][1])), 1 - least / totals[1][0]
