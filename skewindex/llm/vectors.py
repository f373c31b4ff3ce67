"""Reading of vector tables, shared by the two vector operators."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def usable(rows: DataFrame, *more: str) -> DataFrame:
    """vec_id, embedding (array<double>) and `more` of the rows whose vector has only finite
    components. Rows of equal vec_id count once, by the smallest row; a null vec_id never."""
    finite = ~F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return (
        rows.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull())
        .select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>"), *more)
        .where(finite & (F.size("embedding") > 0))
        .groupBy("vec_id")
        .agg(F.min(F.struct("embedding", *more)).alias("x"))
        .select("vec_id", "x.*")
    )


def matrix(column) -> np.ndarray:
    return np.vstack([np.asarray(x, np.float64) for x in column])
