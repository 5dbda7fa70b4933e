"""Temporal relations and time-travel queries."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T, composite

QUERY_SCHEMA = "qid int, qtl bigint, qth bigint, qal double, qah double"


@dataclass(frozen=True)
class TimeTravelQuery:
    """Closed bounds in time (microseconds) and in the attribute."""

    qtl: int = -INF_T
    qth: int = INF_T
    qal: float = float("-inf")
    qah: float = float("inf")

    def __post_init__(self):
        if self.qtl > self.qth or self.qal > self.qah:
            raise ValueError("a bound lies beyond its other end")

    @property
    def kind(self) -> str:
        if self.qal == float("-inf") and self.qah == float("inf"):
            return "time_only"
        if self.qtl == -INF_T and self.qth == INF_T:
            return "attr_only"
        names = {(True, True): "equality_stabbing", (True, False): "stabbing", (False, True): "equality", (False, False): "general"}
        return names[self.qtl == self.qth, self.qal == self.qah]


def queries_frame(spark: SparkSession, queries: Iterable[TimeTravelQuery]) -> DataFrame:
    return spark.createDataFrame([(i, int(q.qtl), int(q.qth), float(q.qal), float(q.qah)) for i, q in enumerate(queries)], QUERY_SCHEMA)


@dataclass(frozen=True)
class TemporalRelation:
    """A DataFrame with a record id, a validity interval and one scalar attribute.

    ``bounds='[)'``: the source's periods are open at their end; they are closed by one microsecond less, and empty
    ones are invalid. A null end becomes ``sentinel`` if one is given.
    """

    df: DataFrame
    rid: str = "rid"
    tl: str = "tl"
    th: str = "th"
    a: str = "a"
    bounds: str = "[]"
    sentinel: int | None = None

    def _canonical(self) -> DataFrame:
        th = F.col(self.th).cast("bigint")
        if self.bounds == "[)":
            th = th - 1
        if self.sentinel is not None:
            th = F.coalesce(th, F.lit(self.sentinel))
        used = {self.rid, self.tl, self.th, self.a}
        payload = [c for c in self.df.columns if c not in used | {"rid", "tl", "th", "a"}]
        return self.df.select(F.col(self.rid).alias("rid"), F.col(self.tl).cast("bigint").alias("tl"), th.alias("th"), F.col(self.a).cast("double").alias("a"), *payload)

    @property
    def _valid(self):
        return F.coalesce((F.col("tl") <= F.col("th")) & F.col("a").isNotNull() & ~F.isnan("a"), F.lit(False))

    @property
    def rows(self) -> DataFrame:
        """Valid records as rid, tl, th, a and payload."""
        return self._canonical().where(self._valid)

    @property
    def quarantine(self) -> DataFrame:
        """Records with a null or NaN, or whose period ends before it starts."""
        return self._canonical().where(~self._valid)


def scan_query(rel: DataFrame, q: TimeTravelQuery) -> DataFrame:
    """Full scan with the conjunctive predicate as literals, so both parts are pushed to the source."""
    return rel.where(composite("tl", "th", "a", q.qtl, q.qth, q.qal, q.qah))


def scan_batch(rel: DataFrame, queries: DataFrame) -> DataFrame:
    """The theta join of records and queries (qid, rid): the yardstick of every index."""
    cond = composite("tl", "th", "a", F.col("qtl"), F.col("qth"), F.col("qal"), F.col("qah"))
    return rel.join(queries, cond).select("qid", "rid")
