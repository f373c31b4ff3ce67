"""State kept over a stream: chain tails, late input, drift of the frequent set."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from skewindex.operators.statistics import drift

TAIL = "term string, last_rec int, fill int, total long"


def tail_states(postings: DataFrame, record: int = 6) -> DataFrame:
    """Running tail of each term's chain over a stream of postings (term, doc_id): last record, its fill
    and the total. State is three numbers a term."""

    def advance(key, batches, state):
        total = state.get[0] if state.exists else 0
        total += sum(len(b) for b in batches)
        state.update((total,))
        yield pd.DataFrame([(key[0], (total - 1) // record, (total - 1) % record + 1, total)], columns=["term", "last_rec", "fill", "total"])

    return postings.groupBy("term").applyInPandasWithState(advance, TAIL, "total long", "update", GroupStateTimeout.NoTimeout)


def lateness(events: DataFrame, delay: str) -> DataFrame:
    """Splits a batch of (ts, arrival) into `late` rows that a watermark of `delay` behind the newest
    event before them would drop, and the rest. The stream itself drops them by withWatermark."""
    newest = F.max("ts").over(Window.partitionBy("batch").orderBy("arrival").rowsBetween(Window.unboundedPreceding, -1))
    return events.withColumn("late", F.coalesce(F.col("ts") < newest - F.expr(f"interval {delay}"), F.lit(False)))


def drift_alarm(before: DataFrame, after: DataFrame, k: int, least: float) -> DataFrame:
    """(overlap, alarm): whether the frequent terms of two epochs overlap too little."""
    return drift(before, after, k).withColumn("alarm", F.col("overlap") < least)
