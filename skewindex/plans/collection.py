"""A collection with its derived tables, each built once per application and directory, or anew for one caller."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.functions.text import drop_noise, incidence_from_text
from skewindex.operators import cutoff, statistics
from skewindex.operators.index import Index, build_dynamic, build_static
from skewindex.params import MAGNETIC
from skewindex.session import artefact
from skewindex.sources.tables import as_documents, load

NOISE = 128
_indexes: dict[tuple, Index] = {}


class Collection:
    """fresh: derived tables are built from the table as it is now and serve this object only."""

    def __init__(self, spark: SparkSession, sf_dir: str, unit: str = "document", noise: int = NOISE, fresh: bool = False):
        self.spark, self.sf_dir, self.unit, self.noise_size = spark, sf_dir, unit, noise
        self.own = uuid.uuid4().hex if fresh else None

    def _kept(self, name: str, build) -> DataFrame:
        return artefact(self.spark, (self.sf_dir, self.unit, self.noise_size, self.own, name), build)

    def docs(self) -> DataFrame:
        if self.unit == "document":
            return load(self.spark, self.sf_dir, "documents", spread=True).select("doc_id", "text")
        return as_documents(self.spark, self.sf_dir, self.unit)

    def n(self) -> int:
        return self.docs().count()

    def counts(self) -> DataFrame:
        return self._kept("counts", lambda: statistics.term_counts(self.docs()))

    def noise(self) -> DataFrame:
        return statistics.noise_by_rank(self.counts(), self.noise_size)

    def freq(self) -> DataFrame:
        return self._kept("freq", lambda: statistics.rank_terms(drop_noise(self.counts(), self.noise())))

    def inc(self) -> DataFrame:
        return self._kept("inc", lambda: drop_noise(incidence_from_text(self.docs()), self.noise()))

    def spec(self) -> DataFrame:
        return self._kept("spec", lambda: statistics.spectrum(self.freq()))

    def static_cut(self) -> int:
        return cutoff.cutoff_by_frequency(self.spec(), self.n(), MAGNETIC, "static").first().r

    def search_cut(self) -> int:
        return cutoff.cutoff_search(self.spec(), self.n(), MAGNETIC).first().r

    def index(self, kind: str, r: int | None = None) -> Index:
        r = (self.static_cut() if kind == "static" else self.search_cut()) if r is None else r
        key = (self.spark.sparkContext.applicationId, self.sf_dir, self.unit, self.noise_size, self.own, kind, r)
        if key not in _indexes:
            build = build_static if kind == "static" else build_dynamic
            _indexes[key] = build(self.inc(), self.docs(), self.freq(), r, noise=self.noise())
        return _indexes[key]

    def terms(self, *ranks: int) -> list[str]:
        rows = self.freq().where(F.col("rnk").isin(*ranks)).select("term").collect()
        return [r.term for r in rows]
