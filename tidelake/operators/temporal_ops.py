"""Operators around the index: joins, aggregates over time, coalescing, snapshots."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tidelake.functions.temporal import micros, overlaps
from tidelake.storage import materialise


def _cells(lo: Column, hi: Column, width: int) -> Column:
    return F.sequence(F.floor(lo / width).cast("bigint"), F.floor(hi / width).cast("bigint"))


def overlap_join(left: DataFrame, right: DataFrame, width: int, keys: list[str] | None = None) -> DataFrame:
    """Pairs (l_rid, r_rid) of records whose validity overlaps: both sides are put in time cells of ``width``, joined by cell,
    and a pair counts in the first cell that both reach. ``width`` near the longer side's mean length keeps replication low."""
    side = lambda df, p: df.select(*[F.col(k) for k in keys or []], F.col("rid").alias(f"{p}_rid"), F.col("tl").alias(f"{p}_tl"), F.col("th").alias(f"{p}_th"), F.explode(_cells(F.col("tl"), F.col("th"), width)).alias("cell"))
    both = side(left, "l").join(side(right, "r"), [*(keys or []), "cell"])
    first = F.col("cell") == F.greatest(F.floor(F.col("l_tl") / width), F.floor(F.col("r_tl") / width))
    return both.where(overlaps("l_tl", "l_th", F.col("r_tl"), F.col("r_th")) & first).select("l_rid", "r_rid")


def point_in_interval_join(points: DataFrame, at: str, intervals: DataFrame, width: int) -> DataFrame:
    """(point row, rid): intervals that hold each point; points are in one cell, so nothing is found twice."""
    p = points.withColumn("cell", F.floor(F.col(at) / width).cast("bigint"))
    i = intervals.select("rid", "tl", "th", F.explode(_cells(F.col("tl"), F.col("th"), width)).alias("cell"))
    return p.join(i, "cell").where(F.col(at).between(F.col("tl"), F.col("th"))).drop("cell", "tl", "th")


def _running_totals(right: DataFrame, asked: DataFrame, value: Column, width: int) -> DataFrame:
    """For each time ``t`` in the bounds of ``right`` and in ``asked``: rows, values and their sum of the intervals begun by then (b_*) and of those
    ended before it (e_*). Bounds are summed up by time, times run up within stretches of ``width``, stretches by a row for each."""
    bounds = right.select(value.cast("decimal(20,0)").alias("v"), F.explode(F.array(F.struct(F.col("tl").alias("t"), F.lit("b").alias("side")), F.struct(F.col("th").alias("t"), F.lit("e").alias("side")))).alias("x"))
    marks = bounds.select("x.t", "x.side", "v").unionAll(asked.select("t", F.lit(None).cast("string"), F.lit(None).cast("decimal(20,0)")))
    of = {s: F.col("side") == s for s in "be"}
    names = [f"{s}_{c}" for s in "be" for c in "nkv"]
    sums = [f(F.when(of[s], x)).alias(f"{s}_{c}") for s in "be" for c, f, x in (("n", F.count, F.lit(1)), ("k", F.count, F.col("v")), ("v", F.sum, F.col("v")))]
    steps = marks.groupBy("t").agg(*sums).withColumn("cell", F.col("t") - F.pmod("t", F.lit(width)))
    add = lambda c, w: F.coalesce(F.sum(c).over(w), F.lit(0))
    cells = W.orderBy("cell").rowsBetween(W.unboundedPreceding, -1)
    base = steps.groupBy("cell").agg(*[F.sum(c).alias(c) for c in names]).select("cell", *[add(c, cells).alias(f"{c}0") for c in names])
    own = W.partitionBy("cell").orderBy("t")
    upto = {"b": own.rowsBetween(W.unboundedPreceding, W.currentRow), "e": own.rowsBetween(W.unboundedPreceding, -1)}
    return steps.join(base, "cell").select("t", *[(F.col(f"{c}0") + add(c, upto[c[0]])).cast("decimal(38,0)" if c[-1] == "v" else "bigint").alias(c) for c in names])


def overlap_totals(left: DataFrame, right: DataFrame, value: Column, width: int) -> DataFrame:
    """(rid, n, total) of each rid of ``left`` that has partners: how many rows of ``right`` are valid at some instant of its validity, and the
    sum of ``value`` (an integer expression of ``rid``) over them; what grouping ``overlap_join`` gives, without its pairs.

    The partners of [tl, th] are those begun by th less those ended before tl, so two running totals over time answer each row, in
    n log n of the rows however many pairs there are. That holds for intervals with tl <= th. One that ends before it starts meets only
    those that hold it whole: such pairs, if there are any, are made one by one. A null bound has no partners.
    """
    proper = "tl <= th"
    asked = left.where(proper).select(F.explode(F.array("tl", "th")).alias("t"))
    totals = materialise(_running_totals(right.where(proper), asked, value, width), "totals", scratch=True)
    at = lambda key, side: totals.select(F.col("t").alias(key), *[c for c in totals.columns if c.startswith(side)])
    met = left.where(proper).select("rid", "tl", "th").join(at("th", "b_"), "th").join(at("tl", "e_"), "tl")
    met = met.select("rid", *[(F.col(f"b_{c}") - F.col(f"e_{c}")).alias(c) for c in "nkv"]).where("n > 0")
    for first, side, other in ((True, left, right), (False, right, left)):
        lo, hi = side.where("tl > th").agg(F.min("th"), F.max("tl")).first()
        if lo is not None:  # the others reach beyond these bounds in no pair that counts
            clipped = other.where(proper).where(overlaps("tl", "th", lo, hi)).withColumns({"tl": F.greatest("tl", F.lit(lo)), "th": F.least("th", F.lit(hi))})
            pairs = overlap_join(side.where("tl > th"), clipped, width) if first else overlap_join(clipped, side.where("tl > th"), width)
            met = met.unionAll(pairs.select("l_rid", F.col("r_rid").alias("rid")).select("l_rid", F.lit(1).cast("bigint"), value.isNotNull().cast("bigint"), value.cast("decimal(38,0)")))
    return met.groupBy("rid").agg(F.sum("n").alias("n"), F.when(F.sum("k") > 0, F.sum(F.col("v").cast("decimal(38,0)"))).cast("bigint").alias("total"))


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, since: str, values: list[str]) -> DataFrame:
    """left with the values of the last right row of its key at or before it: one union, one window, no pairs."""
    order = ["__t", "__side"]
    l = left.withColumns({"__t": F.col(at), "__side": F.lit(1), "__v": F.lit(None).cast(right.select(F.struct(*values)).schema[0].dataType)})
    r = right.select(F.col(key), F.col(since).alias("__t"), F.lit(0).alias("__side"), F.struct(*values).alias("__v"))
    w = W.partitionBy(key).orderBy(*order).rowsBetween(W.unboundedPreceding, W.currentRow)
    both = l.unionByName(r, allowMissingColumns=True).withColumn("__last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return both.select(*left.columns, *[F.col("__last")[v].alias(v) for v in values])


def hit_records(index, queries: DataFrame, rows: DataFrame) -> DataFrame:
    """Records that some query of the batch finds."""
    return rows.join(index.query_batch(queries).select("rid"), "rid", "left_semi")


def missed_records(index, queries: DataFrame, rows: DataFrame) -> DataFrame:
    """Records that no query of the batch finds."""
    return rows.join(index.query_batch(queries).select("rid"), "rid", "left_anti")


def valid_in_window(rows: DataFrame, qtl: int, qth: int) -> DataFrame:
    """count, sum, mean, least and largest A of the records valid in a window."""
    return rows.where(overlaps("tl", "th", qtl, qth)).agg(F.count("*").alias("n"), F.sum("a").alias("a_sum"), F.avg("a").alias("a_avg"), F.min("a").alias("a_min"), F.max("a").alias("a_max"))


def timeline(rows: DataFrame, bucket: int) -> DataFrame:
    """(bucket, n): records valid at the start of each bucket, by a sweep of +1 and -1 that is summed up first.

    Steps are aggregated to buckets before the running sum, whose rows are the buckets, not the records.
    """
    up = rows.select((F.ceil(F.col("tl") / bucket)).cast("bigint").alias("bucket"), F.lit(1).alias("d"))
    down = rows.select((F.floor(F.col("th") / bucket) + 1).cast("bigint").alias("bucket"), F.lit(-1).alias("d"))
    steps = up.unionAll(down).groupBy("bucket").agg(F.sum("d").alias("d"))
    return steps.select("bucket", F.sum("d").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)).alias("n"))


def coalesce_validity(rows: DataFrame, keys: list[str], width: int = 86_400_000_000) -> DataFrame:
    """Maximal periods of each key: overlapping or touching validity becomes one row with its number of records.

    Records are dealt by key and by the stretch of ``width`` in which they start, so a key of most records is not one task. What
    earlier stretches reach, and how many periods they begin, comes from a row for each stretch.
    """
    cell = [*keys, "cell"]
    x = rows.withColumn("cell", F.floor(F.col("tl") / width).cast("bigint"))
    before = W.partitionBy(*keys).orderBy("cell").rowsBetween(W.unboundedPreceding, -1)
    reach = x.groupBy(*cell).agg(F.max("th").alias("reach")).withColumn("reach", F.max("reach").over(before))
    w = W.partitionBy(*cell).orderBy("tl", "th", "rid")
    own = F.max("th").over(w.rowsBetween(W.unboundedPreceding, -1))
    flagged = x.join(reach, cell).withColumn("new", F.when(F.col("tl") <= F.greatest(own, F.col("reach")), 0).otherwise(1))
    begun = flagged.groupBy(*cell).agg(F.sum("new").alias("begun")).withColumn("begun", F.coalesce(F.sum("begun").over(before), F.lit(0)))
    island = F.col("begun") + F.sum("new").over(w.rowsBetween(W.unboundedPreceding, W.currentRow))
    return flagged.join(begun, cell).withColumn("island", island).groupBy(*keys, "island").agg(F.min("tl").alias("tl"), F.max("th").alias("th"), F.count("*").alias("n")).drop("island")


def versions(changes: DataFrame, key: str, at: str, ident: str, end: int) -> DataFrame:
    """Closed versions from a change log: each row is valid to the key's next change, the last one to ``end``."""
    nxt = F.lead(at).over(W.partitionBy(key).orderBy(at, ident))
    return changes.withColumn("th", F.coalesce(nxt, F.lit(end)))


def snapshot_diff(rows: DataFrame, t1: int, t2: int) -> DataFrame:
    """(rid, change): records valid at one of two instants or both: added, removed, kept."""
    live = lambda t: rows.where(overlaps("tl", "th", t, t)).select("rid")
    old, new = live(t1), live(t2)
    part = lambda df, c: df.select("rid", F.lit(c).alias("change"))
    return part(new.exceptAll(old), "added").unionAll(part(old.exceptAll(new), "removed")).unionAll(part(old.intersect(new), "kept"))


def top_snapshot(rows: DataFrame, t: int, k: int) -> DataFrame:
    """The k largest A among the records valid at an instant; ties go to the smaller id."""
    return rows.where(overlaps("tl", "th", t, t)).orderBy(F.desc("a"), "rid").limit(k)


def counts_with_zero(index, queries: DataFrame) -> DataFrame:
    """(qid, n) with a row for queries without answers too."""
    hits = index.query_batch(queries).groupBy("qid").agg(F.count("*").alias("n"))
    return queries.select("qid").join(hits, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))


def relation_profile(rows: DataFrame) -> DataFrame:
    """Cardinality, time domain, durations (least, largest, mean, mean as a share of the domain in percent), range of A."""
    d = F.col("th") - F.col("tl")
    return rows.agg(F.count("*").alias("n"), F.min("tl").alias("t_min"), F.max("th").alias("t_max"), F.min(d).alias("d_min"), F.max(d).alias("d_max"), F.avg(d).alias("d_avg"), F.min("a").alias("a_min"), F.max("a").alias("a_max"), F.countDistinct("a").alias("a_distinct")).withColumn("d_share", F.round(F.col("d_avg") / (F.col("t_max") - F.col("t_min")) * 100, 6)).withColumn("d_avg", F.round("d_avg", 1))


def shape(rows: DataFrame) -> DataFrame:
    """Skewness, deciles and a histogram of A."""
    return rows.agg(F.skewness("a").alias("skewness"), F.percentile_approx("a", [k / 10 for k in range(11)]).alias("deciles"), F.histogram_numeric("a", F.lit(20)).alias("histogram"))


def keyword_time_travel(docs: DataFrame, rows: DataFrame, word: str, qtl: int, qth: int) -> DataFrame:
    """Documents that hold a word and whose record is valid in a window."""
    has = F.array_contains(F.split(F.lower("text"), r"\W+"), word.lower())
    return docs.where(has).join(rows.where(overlaps("tl", "th", qtl, qth)).select(F.col("rid").alias("doc_id")), "doc_id").select("doc_id")


def similar_time_travel(vectors: DataFrame, rows: DataFrame, query: list[float], qtl: int, qth: int, k: int) -> DataFrame:
    """The k nearest vectors by cosine among those whose record is valid in a window: time first, then exact distances."""
    q = F.array(*[F.lit(float(x)) for x in query])
    dot = F.aggregate(F.zip_with("embedding", q, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda s, x: s + x * x))
    live = rows.where(overlaps("tl", "th", qtl, qth)).select(F.col("rid").alias("vec_id"))
    return vectors.join(live, "vec_id").select("vec_id", F.round(dot / (norm(F.col("embedding")) * norm(q)), 6).alias("cosine")).orderBy(F.desc("cosine"), "vec_id").limit(k)


def by_value_bitmap(rows: DataFrame, value: str, buckets: str = "rid") -> DataFrame:
    """Bitmaps of record ids for each value of a column of few values."""
    return rows.groupBy(value, F.bitmap_bucket_number(buckets).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(buckets)).alias("bits")).withColumn("n", F.bitmap_count("bits"))


def bitmap_valid_counts(index, values: DataFrame, value: str, q) -> DataFrame:
    """(value, n): records valid in a window for each value of a column of few values (values: rid and the column).

    Bitmaps of record ids by value and node of the index answer for nodes whose records all meet the window; only the other
    visited nodes' records are read.
    """
    from tidelake.operators.model import queries_frame

    valued = index.records.join(values, "rid")
    bits = valued.groupBy(value, "node", F.bitmap_bucket_number("rid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("rid")).alias("bits"))
    nodes = index.visited(queries_frame(index.records.sparkSession, [q])).select("node", "case", "qtl", "qth")
    whole = bits.join(nodes.where("case = 3"), "node").select(value, F.bitmap_count("bits").alias("n"))
    part = valued.join(nodes.where("case <> 3"), "node").where(overlaps("tl", "th", F.col("qtl"), F.col("qth"))).select(value, F.lit(1).cast("bigint").alias("n"))
    return whole.unionAll(part).groupBy(value).agg(F.sum("n").alias("n"))


def event_micros(df: DataFrame, ts: str) -> DataFrame:
    return df.withColumn("t", micros(ts))
