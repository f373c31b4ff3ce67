"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Builds are timed once; searches are the median of repeated runs on the built index.
"""

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([os.path.dirname(os.path.abspath(__file__)), os.environ.get("PYTHONPATH", "")])

from skewindex.operators import index as ix  # noqa: E402
from skewindex.operators import search  # noqa: E402
from skewindex.plans.collection import Collection  # noqa: E402
from skewindex.session import local_session  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(os.environ.get("BENCH_CPUS", "8"))
    spark.sparkContext.setLogLevel("ERROR")
    c, times = Collection(spark, sf_dir), {}

    def timed(name, f, repeats=1):
        took = []
        for _ in range(repeats):
            began = time.perf_counter()
            out = f()
            took.append(time.perf_counter() - began)
        times[name] = round(statistics.median(took), 4)
        return out

    timed("statistics", lambda: (c.counts(), c.freq().count(), c.inc().count(), c.spec().count()))
    built = {}
    for name, kind, r in (("hybrid_static", "static", None), ("hybrid_dynamic", "dynamic", None), ("inverted_static", "static", 0), ("inverted_dynamic", "dynamic", 0)):
        built[name] = timed(f"build_{name}", lambda: c.index(kind, r))  # noqa: B023
    size = {}
    for name, index in built.items():
        for kind, ranks in (("rare", (5000,)), ("frequent", (10,)), ("four", (1, 2, 3, 1000))):
            terms = c.terms(*ranks)
            timed(f"{kind}_{name}", lambda: search.search(index, terms).collect(), 3)  # noqa: B023
        size[name] = ix.stored(index).first().asDict()
    batch = c.docs().where("doc_id < 100").selectExpr("doc_id + 10000000 AS doc_id", "text")
    inc = c.inc().where("doc_id < 100").selectExpr("doc_id + 10000000 AS doc_id", "term")
    timed("insert_100_hybrid_dynamic", lambda: ix.insert_documents(built["hybrid_dynamic"], inc, batch, 1))
    timed("insert_100_inverted_dynamic", lambda: ix.insert_documents(built["inverted_dynamic"], inc, batch, 1))
    print(json.dumps({"metric": "total of headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf_dir), "stored": size}))
    spark.stop()


if __name__ == "__main__":
    main()
