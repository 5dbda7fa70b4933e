"""The joins over whole tables hold the pairs of every row, against brute force."""

import threading

import pandas as pd
import pytest
from pyspark.sql import functions as F

from tidelake import catalog
from tidelake.operators import temporal_ops as ops
from tidelake.sources.relations import END_ORDERS

DAY = 86_400_000_000


@pytest.fixture(scope="module")
def small(tmp_path_factory, spark):
    """60 orders of 7 customers, some on one day, and 150 lines."""
    at = tmp_path_factory.mktemp("joins")
    src = "/root/testdata/sf0.001"
    orders = spark.read.parquet(f"{src}/orders.parquet").orderBy("o_orderkey").limit(60).withColumn("o_custkey", F.col("o_orderkey") % 7)
    orders.coalesce(1).write.parquet(f"{at}/orders.parquet")
    spark.read.parquet(f"{src}/lineitem.parquet").orderBy("l_orderkey", "l_linenumber", "l_partkey").limit(150).coalesce(1).write.parquet(f"{at}/lineitem.parquet")
    return str(at)


def micros(s):
    return (pd.to_datetime(s) - pd.Timestamp(0)) // pd.Timedelta(microseconds=1)


def test_overlap_join_has_all_pairs(spark, small):
    o = pd.read_parquet(f"{small}/orders.parquet")
    rows = sorted(zip(o.o_custkey, micros(o.o_orderdate), o.o_orderkey, strict=True))
    spans = [(k, t, rows[i + 1][1] if i + 1 < len(rows) and rows[i + 1][0] == c else END_ORDERS) for i, (c, t, k) in enumerate(rows)]
    want = sorted((x, y) for x, a, b in spans for y, c, d in spans if b >= c and a <= d)
    got = sorted(tuple(r) for r in catalog.overlap_pairs(spark, small).collect())
    assert got == want and len({x % 20 for x, _ in got}) > 2


def test_point_join_has_all_points(spark, small):
    o, x = pd.read_parquet(f"{small}/orders.parquet"), catalog.relation(spark, small, "rel_transit").toPandas()
    want = sorted((k, r.rid) for k, t in zip(o.o_orderkey, micros(o.o_orderdate), strict=True) for r in x.itertuples() if r.tl <= t <= r.th)
    got = sorted(tuple(r) for r in catalog.point_pairs(spark, small).collect())
    assert got == want and any(k % 50 for k, _ in got)


@pytest.fixture
def within(spark):
    """Ends all jobs after a minute: a query that makes the pairs does not come to its end."""
    stop = threading.Timer(60, spark.sparkContext.cancelAllJobs)
    stop.start()
    yield
    stop.cancel()


def test_overlap_totals_equal_pairs(spark):
    """Bounds that are null, turned, equal and at the end of time; ids repeated and null, as large as ids get."""
    big = 2**62
    rows = [(k, 7 * k % 40, 7 * k % 40 + k % 9 - 2) for k in range(60)] + [(3, 5, 9), (None, 4, 30), (None, 100, 101), (big, 1, 2), (big + 1, 38, 2**63 - 1), (90, None, 5), (91, 5, None), (92, -20, -3), (93, 30, 10)]
    few = [(big + 9, 200, 210), (1, 200, 200), (None, 205, 204), (2, 101, 100)]
    schema = "rid long, tl long, th long"
    for left, right in ((rows, rows[:62]), (rows[:62], rows[:63] + rows[64:]), (few, few), (few, rows[:63]), (rows[:63], []), ([], rows[:63])):
        want = {}
        for x, a, b in left:
            for y, c, d in right:
                if None not in (a, b, c, d) and b >= c and a <= d:
                    want.setdefault(x, []).append(y)
        want = {x: (len(v), sum(y for y in v if y is not None) if set(v) != {None} else None) for x, v in want.items()}
        got = ops.overlap_totals(spark.createDataFrame(left, schema), spark.createDataFrame(right, schema), F.col("rid"), 16)
        assert {r.rid: (r.n, r.total) for r in got.collect()} == want


def test_overlap_query_without_pairs(spark, tmp_path, within):
    """100,000 orders that are all valid together at the end: 10 billion pairs."""
    n = 100_000
    day = F.date_add(F.lit("1995-01-01").cast("date"), (F.col("id") % 1000).cast("int")).cast("timestamp_ntz")
    spark.range(n).select(F.col("id").alias("o_orderkey"), F.col("id").alias("o_custkey"), day.alias("o_orderdate"), F.lit(1.0).alias("o_totalprice")).write.parquet(f"{tmp_path}/orders.parquet")
    got = catalog.QUERIES["join_overlap"](spark, str(tmp_path))
    assert {tuple(r) for r in got.select("n", "r_sum").distinct().collect()} == {(n, n * (n - 1) // 2)} and got.count() == n


def test_point_query_without_pairs(spark, tmp_path, within):
    """50,000 orders made on one day while 150,000 lines are in transit: 7.5 billion pairs."""
    n = 50_000
    day = F.lit("1995-03-01").cast("timestamp_ntz")
    spark.range(n).select(F.col("id").alias("o_orderkey"), day.alias("o_orderdate")).write.parquet(f"{tmp_path}/orders.parquet")
    line = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").limit(1).drop("l_orderkey", "l_shipdate", "l_linenumber")
    spark.range(3 * n).select(F.col("id").alias("l_orderkey"), F.lit(3).alias("l_linenumber"), day.alias("l_shipdate")).crossJoin(line).write.parquet(f"{tmp_path}/lineitem.parquet")
    want = catalog.relation(spark, str(tmp_path), "rel_transit").agg(F.sum(F.col("rid") % 1_000_003)).first()[0]
    got = catalog.QUERIES["join_point_in_interval"](spark, str(tmp_path))
    assert {tuple(r) for r in got.select("n", "r_sum").distinct().collect()} == {(3 * n, want)} and got.count() == n
