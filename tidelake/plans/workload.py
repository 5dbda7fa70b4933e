"""Query batches, calibrated extents, and the mixed workload of inserts, deletes and queries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T
from tidelake.operators.model import TimeTravelQuery


def spread_queries(domain: tuple[int, int, float, float], n: int, time_share: float, a_share: float, kind: str = "general", values: list[float] | None = None) -> list[TimeTravelQuery]:
    """n queries spread over a domain by fixed steps: windows of ``time_share`` of the time, ranges of ``a_share`` of A."""
    t0, t1, a0, a1 = domain
    out = []
    for k in range(n):
        x, y = (k * 619 % n) / n, (k * 383 % n) / n
        qtl = int(t0 + x * (t1 - t0) * (1 - time_share))
        qth = qtl if kind in ("stabbing", "equality_stabbing") else qtl + int((t1 - t0) * time_share)
        qal = float(round(a0 + y * y * (a1 - a0) * (1 - a_share), 2))
        qah = float(round(qal + (a1 - a0) * a_share, 2))
        if kind in ("equality", "equality_stabbing"):
            qal = qah = values[k % len(values)] if values else qal
        if kind == "time_only":
            qal, qah = float("-inf"), float("inf")
        if kind == "attr_only":
            qtl, qth = -INF_T, INF_T
        out.append(TimeTravelQuery(qtl, qth, qal, qah))
    return out


def anchored_queries(rows: DataFrame, n: int, time_length: int, a_share: float, kind: str = "general") -> DataFrame:
    """Queries around records: a window from the anchor's start, and a range of A that holds about ``a_share`` of the records around its value.

    Anchors are the n records whose ids hash lowest, so no global order is needed. Ranges come from 1,000 approximate quantiles.
    """
    cuts = rows.agg(F.percentile_approx("a", [k / 1000 for k in range(1001)], 10_000)).first()[0] or [0.0]
    table = F.array(*[F.lit(float(c)) for c in cuts])
    anchors = rows.orderBy(F.xxhash64("rid"), "rid").limit(n).select("rid", "tl", "a")
    rank = F.size(F.filter(table, lambda c: c <= F.col("a")))
    half = max(0, round(a_share * 500))
    pick = lambda k: F.element_at(table, F.greatest(F.lit(1), F.least(F.lit(len(cuts)), k)).cast("int"))
    out = anchors.select(F.pmod(F.xxhash64("rid"), F.lit(1 << 31)).cast("int").alias("qid"), F.col("tl").alias("qtl"), (F.col("tl") + F.lit(0 if kind in ("stabbing", "equality_stabbing") else time_length)).alias("qth"), F.least("a", pick(rank - half)).alias("qal"), F.greatest("a", pick(rank + half)).alias("qah"), "a")
    if kind in ("equality", "equality_stabbing"):
        out = out.withColumn("qal", F.col("a")).withColumn("qah", F.col("a"))
    return out.drop("a")


def calibrate(rows: DataFrame, target: float, span: int, anchors: int = 40, rounds: int = 12) -> tuple[float, float, float]:
    """(share of A, share of time, reached selectivity): A by the rule min(sqrt(s), 0.8 s / share at an instant), time by bisection."""
    from tidelake.operators.model import scan_batch

    n = rows.count()
    at_instant = scan_batch(rows, anchored_queries(rows, anchors, 0, 1.0, "stabbing")).count() / (n * anchors)
    fa = min(target**0.5, 0.8 * target / max(at_instant, 1e-9), 1.0)
    reached = lambda ft: scan_batch(rows, anchored_queries(rows, anchors, int(span * ft), fa)).count() / (n * anchors)
    lo, hi, best = 0.0, 1.0, reached(0.0)
    if best >= target:
        return fa, 0.0, best
    for _ in range(rounds):
        mid = (lo + hi) / 2
        best = reached(mid)
        lo, hi = (mid, hi) if best < target else (lo, mid)
    return fa, hi, best


def split_of(rid: Column | str = "rid") -> Column:
    """0 to 99 from the id by multiplication; the same arithmetic in other engines."""
    c = F.col(rid) if isinstance(rid, str) else rid
    return F.pmod(F.pmod(c, F.lit(1_000_003)) * 2654435761, F.lit(100))


SPLIT_SQL = "((rid % 1000003) * 2654435761) % 100"
DELETE_SQL = "((rid % 1000003) * 40503) % 20"


def deleted(rid: Column | str = "rid") -> Column:
    """A twentieth of the ids, by another multiplier."""
    c = F.col(rid) if isinstance(rid, str) else rid
    return F.pmod(F.pmod(c, F.lit(1_000_003)) * 40503, F.lit(20)) == 0
