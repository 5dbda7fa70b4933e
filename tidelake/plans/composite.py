"""The composite index: a center tree over time whose nodes are organised by the attribute."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.plans.center_tree import advised_depth, build_exact, build_sketch, node_table
from tidelake.plans.zones import DEFAULT_CAPACITY, FANOUT, ZonedIndex, bounds_of, pack, stack
from tidelake.storage import materialise


def _tree(rows: DataFrame, tree: str, depth: int | None, capacity: int):
    if tree == "exact":
        placed, nodes = build_exact(rows)
        return placed, nodes, None
    if depth is None:
        n, avg, lo, hi = rows.agg(F.count("*"), F.avg(F.col("th") - F.col("tl")), F.min("tl"), F.max("th")).first()
        depth = advised_depth(n, avg or 0.0, (hi or 1) - (lo or 0), capacity)
    return build_sketch(rows, depth)


def bounds_tree(rows: DataFrame, tree: str = "sketch", depth: int | None = None, capacity: int = DEFAULT_CAPACITY, a_pruning: bool = True, fanout: int = FANOUT) -> ZonedIndex:
    """Nodes as multi-way trees: records by (node, A, start), leaves of ``capacity``, inner entries of ``fanout``; bounds of A, start and end."""
    placed, nodes, centers = _tree(rows, tree, depth, capacity)
    records = pack(placed, ["node", "a", "tl"], capacity)
    levels = stack(bounds_of(records, ["node", "zone"]), fanout)
    return ZonedIndex("bounds_tree", records, levels, node_table(levels[-1].table, nodes, rows.sparkSession), a_pruning, meta={"centers": centers, "node_rows": nodes, "capacity": capacity, "fanout": fanout})


def segment_rtree(rows: DataFrame, tree: str = "sketch", depth: int | None = None, capacity: int = DEFAULT_CAPACITY, fanout: int = FANOUT) -> ZonedIndex:
    """Nodes as two-dimensional R-trees of segments: tiles by A, then by the middle of the interval inside a tile."""
    placed, nodes, centers = _tree(rows, tree, depth, capacity)
    # a tile is a slab of A of about sqrt(zones of the node) zones; slab borders come from approximate quantiles
    sizes = placed.groupBy("node").agg(F.count("*").alias("c"), F.percentile_approx("a", [k / 32 for k in range(1, 32)], 2000).alias("cuts"))
    slab = F.size(F.filter("cuts", lambda c: c < F.col("a")))
    slabs = F.greatest(F.lit(1), F.least(F.lit(32), F.ceil(F.sqrt(F.col("c") / capacity)))).cast("int")
    tiled = placed.join(sizes, "node").withColumn("slab", F.floor(slab * slabs / 32).cast("int")).withColumn("mid", F.col("tl") + (F.col("th") - F.col("tl")) / 2).drop("c", "cuts")
    records = pack(tiled, ["node", "slab", "mid"], capacity, code=F.col("slab"), codes=33)
    levels = stack(bounds_of(records, ["node", "zone"]), fanout)
    return ZonedIndex("segment_rtree", records, levels, node_table(levels[-1].table, nodes, rows.sparkSession), meta={"centers": centers, "node_rows": nodes, "capacity": capacity, "fanout": fanout})


def upper_levels(index: ZonedIndex) -> DataFrame:
    """All levels of the nodes' trees (node, level, entry, n, bounds), the zones at level 0: what a search goes down."""
    cols = ["node", "entry", "n", "a_min", "a_max", "tl_min", "th_max"]
    parts = [x.table.select("node", F.lit(k).alias("level"), *cols[1:]) for k, x in enumerate(index.levels)]
    return reduce(DataFrame.unionAll, parts)


@dataclass
class ListsIndex:
    """The plain interval tree: each node's records in a list by start and in a list by end.

    A window before the center reads the list of starts until one lies behind the window, a window behind it the list of
    ends from the far side: zones are runs of the lists, so the reading stops at the first zone beyond. Windows over the
    center take the whole list without comparing.
    """

    by_start: ZonedIndex
    by_end: ZonedIndex
    name: str = "interval_lists"

    @classmethod
    def build(cls, rows: DataFrame, tree: str = "sketch", depth: int | None = None, capacity: int = DEFAULT_CAPACITY) -> ListsIndex:
        placed, nodes, centers = _tree(rows, tree, depth, capacity)
        made = []
        for c in ("tl", "th"):
            records = pack(placed, ["node", c, "rid"], capacity)
            levels = stack(bounds_of(records, ["node", "zone"]))
            made.append(ZonedIndex(f"list_{c}", records, levels, node_table(levels[-1].table, nodes, rows.sparkSession), meta={"centers": centers, "node_rows": nodes, "capacity": capacity}))
        return cls(*made)

    def query_batch(self, queries: DataFrame, payload: list[str] | None = None) -> DataFrame:
        out = None
        for index, cases in ((self.by_start, (0, 1, 3)), (self.by_end, (2,))):
            cand = materialise(index.candidates(queries).where(F.col("case").isin(*cases)), "candidates", scratch=True)
            hit = index.records.join(cand, ["node", "zone"]).where(index.residual()).select("qid", "rid", *(payload or []))
            out = hit if out is None else out.unionAll(hit)
        return out


def query_endpoints(index: ListsIndex, queries: DataFrame) -> DataFrame:
    """(qid, case, zones, read): how far the lists were read, by case."""
    out = None
    for one, cases in ((index.by_start, (0, 1, 3)), (index.by_end, (2,))):
        part = one.candidates(queries).where(F.col("case").isin(*cases)).groupBy("qid", "case").agg(F.count("*").alias("zones"), F.sum("n").alias("read"))
        out = part if out is None else out.unionAll(part)
    return out


def leaves(index: ZonedIndex, layout: str = "arrays") -> DataFrame:
    """Leaf rows of the index: one array for each field, or one array of structs; both sorted by (A, start)."""
    packed = index.records.groupBy("node", "zone").agg(F.sort_array(F.collect_list(F.struct("a", "tl", "th", "rid"))).alias("recs"))
    if layout == "structs":
        return packed
    return packed.select("node", "zone", F.col("recs.rid").alias("ids"), F.col("recs.tl").alias("tls"), F.col("recs.th").alias("ths"), F.col("recs.a").alias("as_"))


def query_leaves(index: ZonedIndex, leaf_rows: DataFrame, queries: DataFrame, layout: str = "arrays") -> DataFrame:
    """The batch answered from leaf rows of either layout."""
    hit = leaf_rows.join(index.candidates(queries).drop("n"), ["node", "zone"])
    if layout == "arrays":
        hit = hit.withColumn("recs", F.arrays_zip(F.col("as_").alias("a"), F.col("tls").alias("tl"), F.col("ths").alias("th"), F.col("ids").alias("rid")))
    case = F.col("case")
    keep = lambda r: (F.col("covered") | r["a"].between(F.col("qal"), F.col("qah"))) & (~case.isin(0, 1) | (r["tl"] <= F.col("qth"))) & (~case.isin(0, 2) | (r["th"] >= F.col("qtl")))
    return hit.select("qid", F.explode(F.transform(F.filter("recs", keep), lambda r: r["rid"])).alias("rid"))
