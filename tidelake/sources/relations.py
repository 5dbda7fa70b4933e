"""Six temporal relations derived from the base tables, each with the SQL that another engine runs for the same rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tidelake.functions.temporal import micros

DAY = 86_400_000_000
END_EVENTS, END_ORDERS = 1_706_659_200_000_000, 1_009_756_800_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), ("l_quantity", "l_extendedprice", "l_discount", "l_tax"), ("l_returnflag", "l_linestatus")


def line_id() -> Column:
    """A 60-bit id of a whole lineitem row (no column set shorter than the row is a key)."""
    ints, money, text = _LINE
    parts = [F.col(c).cast("string") for c in ints] + [F.round(F.col(c) * 100).cast("bigint").cast("string") for c in money] + [F.col(c) for c in text] + [micros("l_shipdate").cast("string")]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 15), 16, 10).cast("bigint")


def _line_id_sql() -> str:
    ints, money, text = _LINE
    parts = [f"cast({c} as varchar)" for c in ints] + [f"cast(cast(round({c} * 100) as bigint) as varchar)" for c in money] + list(text) + ["cast(epoch_us(l_shipdate) as varchar)"]
    return f"cast('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 15) as bigint)"


def rel_burst(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("tl", micros("ts"))
    return e.select(F.col("event_id").alias("rid"), "tl", (F.col("tl") + F.get_json_object("props", "$.k").cast("int") * 1_000_000).alias("th"), F.col("value").alias("a"))


def rel_gap(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("tl", micros("ts"))
    nxt = F.lead("tl").over(W.partitionBy("user_id").orderBy("tl", "event_id"))
    return e.select(F.col("event_id").alias("rid"), "tl", F.coalesce(nxt, F.lit(END_EVENTS)).alias("th"), F.col("value").alias("a"))


def rel_transit(spark, sf_dir):
    x = table(spark, sf_dir, "lineitem").withColumn("tl", micros("l_shipdate"))
    return x.select(line_id().alias("rid"), "tl", (F.col("tl") + F.col("l_linenumber") * DAY).alias("th"), F.col("l_extendedprice").alias("a"))


def rel_version(spark, sf_dir):
    o = table(spark, sf_dir, "orders").withColumn("tl", micros("o_orderdate"))
    nxt = F.lead("tl").over(W.partitionBy("o_custkey").orderBy("tl", "o_orderkey"))
    return o.select(F.col("o_orderkey").alias("rid"), "tl", F.coalesce(nxt, F.lit(END_ORDERS)).alias("th"), F.col("o_totalprice").alias("a"))


def _span(spark, sf_dir, a):
    x, o = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders").select("o_orderkey", micros("o_orderdate").alias("od"))
    return x.join(o, F.col("l_orderkey") == F.col("o_orderkey")).withColumn("sd", micros("l_shipdate")).select(line_id().alias("rid"), F.least("od", "sd").alias("tl"), F.greatest("od", "sd").alias("th"), F.col(a).alias("a"))


_LEAD = "coalesce(lead(tl) over (partition by {k} order by tl, {i}), {end})"
_SPAN_SQL = f"select {_line_id_sql()} as rid, least(epoch_us(o_orderdate), epoch_us(l_shipdate)) as tl, greatest(epoch_us(o_orderdate), epoch_us(l_shipdate)) as th, {{a}} as a from lineitem join orders on l_orderkey = o_orderkey"


@dataclass(frozen=True)
class Carrier:
    """build(spark, sf_dir); sql: a query with the same rows; domain: bounds in time and attribute; instant, period: a sample query window."""

    build: object
    sql: str
    domain: tuple[int, int, float, float]
    window: tuple[int, int]
    a_range: tuple[float, float]
    equal: float


_EV, _TP = (1_704_067_200_000_000, END_EVENTS), (694_224_000_000_000, END_ORDERS)
_EV_WINDOW = (1_705_276_800_000_000, 1_705_276_800_000_000 + DAY)
_TP_WINDOW = (896_659_200_000_000, 896_659_200_000_000 + 30 * DAY)
RELATIONS: dict[str, Carrier] = {
    "rel_burst": Carrier(rel_burst, "select event_id as rid, epoch_us(ts) as tl, epoch_us(ts) + cast(json_extract_string(props, '$.k') as int) * 1000000 as th, value as a from events", (*_EV, 0.0, 400.0), _EV_WINDOW, (20.0, 60.0), 30.86),
    "rel_gap": Carrier(rel_gap, f"select event_id as rid, tl, {_LEAD.format(k='user_id', i='event_id', end=END_EVENTS)} as th, value as a from (select *, epoch_us(ts) as tl from events)", (*_EV, 0.0, 400.0), _EV_WINDOW, (20.0, 60.0), 33.73),
    "rel_transit": Carrier(rel_transit, f"select {_line_id_sql()} as rid, epoch_us(l_shipdate) as tl, epoch_us(l_shipdate) + l_linenumber * 86400000000 as th, l_extendedprice as a from lineitem", (*_TP, 0.0, 105_000.0), _TP_WINDOW, (40_000.0, 60_000.0), 53_275.57),
    "rel_version": Carrier(rel_version, f"select o_orderkey as rid, tl, {_LEAD.format(k='o_custkey', i='o_orderkey', end=END_ORDERS)} as th, o_totalprice as a from (select *, epoch_us(o_orderdate) as tl from orders)", (*_TP, 0.0, 500_000.0), _TP_WINDOW, (200_000.0, 300_000.0), 263_915.81),
    "rel_span": Carrier(lambda s, d: _span(s, d, "l_extendedprice"), _SPAN_SQL.format(a="l_extendedprice"), (*_TP, 0.0, 105_000.0), _TP_WINDOW, (40_000.0, 60_000.0), 53_029.1),
    "rel_span_qty": Carrier(lambda s, d: _span(s, d, "l_quantity"), _SPAN_SQL.format(a="l_quantity"), (*_TP, 1.0, 50.0), _TP_WINDOW, (20.0, 25.0), 25.0),
}


def generated(spark: SparkSession, n: int, attribute: str = "zipf", mean_share: float = 0.01, long_share: float = 0.05, span: int = 10**12, seed: int = 1) -> DataFrame:
    """A stress relation without random state: ids 0..n-1, start, duration (a few long ones) and a zipf or normal attribute from hashes."""
    u = lambda k: F.pmod(F.xxhash64("id", F.lit(seed * 10 + k)), F.lit(1 << 40)) / float(1 << 40)
    dur = F.when(u(2) < long_share, u(3) * span * 0.5).otherwise(-F.log(1 - u(3)) * span * mean_share)
    a = F.floor(F.pow(1 - u(4), F.lit(-1.2))).cast("double") if attribute == "zipf" else 50 + 10 * F.sqrt(-2 * F.log(1 - u(4))) * F.cos(2 * 3.141592653589793 * u(5))
    return spark.range(n).select(F.col("id").alias("rid"), F.floor(u(1) * span).alias("tl"), dur.cast("bigint").alias("d"), a.alias("a")).select("rid", "tl", (F.col("tl") + F.col("d")).alias("th"), "a")


SCHEMA = "rid bigint, tl bigint, th bigint, a double"


def read_relation(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = SCHEMA) -> DataFrame:
    """A relation from Parquet, ORC, CSV (with a header) or JSON lines, by a declared schema."""
    if fmt not in ("parquet", "orc", "csv", "json"):
        raise ValueError(fmt)
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_relation(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    w = df.write.mode("errorifexists").format(fmt)
    (w.option("header", True) if fmt == "csv" else w).save(path)
