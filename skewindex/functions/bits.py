"""Bit vectors: 64 documents a word (no Python) or 32,768 a binary block (one Arrow UDF to list it)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

BLOCK = 32768


def word_of(ordinal: Column) -> Column:
    return F.floor(ordinal / 64).cast("long")


def bit_of(ordinal: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), (ordinal % 64).cast("int"))


def decode_words(df: DataFrame, w: str = "w", word: str = "word", out: str = "doc_ord") -> DataFrame:
    """A row per set bit, other columns kept."""
    keep = [c for c in df.columns if c not in (w, word)]
    on = F.expr(f"filter(sequence(0, 63), i -> getbit({word}, i) = 1)")
    return df.select(*keep, F.col(w).alias("_w"), F.explode(on).alias("_i")).select(*keep, (F.col("_w") * 64 + F.col("_i")).alias(out))


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def bitmap_positions(bits: pd.Series) -> pd.Series:
    """Set positions of binary blocks."""
    return bits.map(lambda b: np.flatnonzero(np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little")).astype(np.int32))


def bitmap_not(n_valid: int):
    """UDF (bits, bucket from 1) -> complement among the first n_valid documents."""

    @F.pandas_udf(T.BinaryType())
    def flip(bits: pd.Series, bucket: pd.Series) -> pd.Series:
        def one(b, k):
            on = ~np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little").astype(bool)
            on[max(0, n_valid - (k - 1) * BLOCK) :] = False
            return np.packbits(on, bitorder="little").tobytes()

        return pd.Series([one(b, k) for b, k in zip(bits, bucket, strict=True)])

    return flip


def register_sql_functions(spark: SparkSession) -> None:
    """Cost functions for SQL; the optimizer inlines them."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION list_pages(df BIGINT, p INT, page INT) RETURNS BIGINT RETURN CEIL(df * p / page)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION chain_records(df BIGINT, s INT) RETURNS BIGINT RETURN CEIL(df / s)")


@F.udtf(returnType="pos int, gram string")
class NgramTable:
    """SQL entry of n-grams: SELECT * FROM ngrams(text, n)."""

    def eval(self, text: str, n: int):
        tokens = (text or "").lower().split()
        for i in range(len(tokens) - n + 1):
            yield i, " ".join(tokens[i : i + n])
