import datetime as dt

from pyspark.sql import functions as F

from skewindex.operators import advisor
from skewindex.params import MAGNETIC
from skewindex.plans.collection import Collection
from skewindex.streaming import insertion, state


def test_sample_advice_carries_over(spark, data_dir):
    c = Collection(spark, data_dir)
    rows = {r.policy: r for r in advisor.advise(c.docs().where("doc_id % 2 = 0"), c.n(), MAGNETIC).collect()}
    assert set(rows) == set(advisor.POLICIES)
    assert abs(rows["static"].r - c.static_cut()) < 0.1 * c.static_cut()
    assert rows["safe"].r <= rows["multi"].r <= rows["static"].r * 2
    assert 1 / 40 < rows["static"].share < 1 / 30


def test_late_rows_and_alarm(spark):
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    rows = [(1, i, at(h)) for i, h in enumerate([0, 30, 5, 31, 7])]
    got = state.lateness(spark.createDataFrame(rows, "batch long, arrival long, ts timestamp"), "24 hours")
    assert [r.late for r in got.orderBy("arrival").collect()] == [False, False, True, False, False]
    a, b = (spark.createDataFrame([(t, n) for t, n in x], "term string, df long") for x in ([("a", 3), ("b", 2)], [("a", 9), ("c", 8)]))
    assert tuple(state.drift_alarm(a, b, 2, 0.8).first()) == (0.5, True)


def test_late_events_are_dropped_by_the_stream(spark, tmp_path):
    shape = "event_id long, ts timestamp, event_type string"
    day = lambda d: dt.datetime(2024, 1, d)
    for i, rows in enumerate([[(1, day(1), "x"), (2, day(9), "x")], [(3, day(12), "x")], [(4, day(1), "x"), (5, day(12), "x")]]):
        spark.createDataFrame(rows, shape).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        del i
        import time

        time.sleep(1.1)  # files are taken by their time
    stream = insertion.file_stream(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema)
    query = insertion.windowed_counts(stream, "1 day", delay="1 day").writeStream.outputMode("update").format("memory").queryName("late_sink").start()
    query.processAllAvailable()
    query.stop()
    first = spark.table("late_sink").groupBy("w.start").agg(F.max("n").alias("n")).collect()
    assert {r.start: r.n for r in first}[day(1)] == 1  # event 4 came after the watermark had passed its window
