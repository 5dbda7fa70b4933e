"""The backbone: an interval tree over time, as a node table.

Two builds. ``build_exact`` finds the median endpoint of every node level by level. ``build_sketch`` takes 2**d - 1
approximate quantiles of the endpoints as a perfect tree in one pass; an interval's node then is bit arithmetic
(``fork_rank``), and intervals between two neighbouring centers belong to a gap. Any centers give right answers.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T, sketch_node
from tidelake.storage import materialise

#: Node rows, then what their records and subtrees hold.
NODE_SCHEMA = "node bigint, level int, center bigint, lo bigint, hi bigint, parent bigint"


def endpoint_median(df: DataFrame, group: str) -> DataFrame:
    """Median of all starts and ends of each group: the lower middle one, so it is one of the endpoints."""
    ends = df.select(group, F.explode(F.array("tl", "th")).alias("x"))
    return ends.groupBy(group).agg(F.expr("cast(percentile_disc(0.5) within group (order by x) as bigint)").alias("center"), (F.count("*") / 2).cast("bigint").alias("members"))


def assign_step(df: DataFrame) -> DataFrame:
    """df with ``center``: adds ``side`` -1 (ends before it), 1 (starts after it) or 0 (contains it)."""
    return df.withColumn("side", F.when(F.col("th") < F.col("center"), -1).when(F.col("tl") > F.col("center"), 1).otherwise(0))


def build_exact(rows: DataFrame, max_levels: int = 40, max_nodes: int = 65_536) -> tuple[DataFrame, list[tuple]]:
    """(records with ``node``, node rows). Node ids are as in a heap: root 1, children 2k and 2k + 1.

    One aggregation for each level; its centers (at most the level's nodes, ``max_nodes`` in all) go through the
    driver. Records still without a node when a bound is reached go to a leaf whose window test is the full predicate.
    """
    spark = rows.sparkSession
    open_rows, placed, nodes = rows.withColumn("node", F.lit(1).cast("bigint")), [], []
    span = {1: (-INF_T, INF_T)}
    for level in range(max_levels):
        found = endpoint_median(open_rows, "node").collect() if len(nodes) < max_nodes else []
        if not found:
            break
        for r in found:
            lo, hi = span[r.node]
            nodes.append((r.node, level, r.center, lo, hi, r.node >> 1))
            span[2 * r.node], span[2 * r.node + 1] = (lo, r.center), (r.center, hi)
        centers = spark.createDataFrame([(r.node, r.center) for r in found], "node bigint, center bigint")
        stepped = materialise(assign_step(open_rows.join(F.broadcast(centers), "node")).drop("center"), "level")
        placed.append(stepped.where("side = 0").drop("side"))
        open_rows = stepped.where("side <> 0").withColumn("node", F.col("node") * 2 + (F.col("side") + 1) / 2).withColumn("node", F.col("node").cast("bigint")).drop("side")
        if open_rows.isEmpty():
            break
    rest = [] if open_rows.isEmpty() else [r[0] for r in open_rows.select("node").distinct().collect()]
    nodes += [(k, k.bit_length() - 1, None, *span[k], k >> 1) for k in rest]
    out = open_rows
    for p in placed:
        out = out.unionByName(p)
    return out, nodes


def sketch_centers(rows: DataFrame, depth: int, accuracy: int = 20_000) -> list[int]:
    """2**depth - 1 sorted distinct centers from approximate quantiles of the endpoints; padded with a sentinel that no record reaches."""
    n = 2**depth - 1
    got = rows.select(F.explode(F.array("tl", "th")).alias("x")).agg(F.percentile_approx("x", [k / (n + 1) for k in range(1, n + 1)], accuracy)).first()[0]
    kept = sorted({int(c) for c in got or []})
    return kept + [INF_T] * (n - len(kept))


def sketch_nodes(centers: list[int]) -> list[tuple]:
    """Node rows of a perfect tree: in-order ranks 1..n for centers, -(gap + 1) for the gaps between them."""
    n = len(centers)
    depth = (n + 1).bit_length() - 1
    at = lambda r: -INF_T if r <= 0 else INF_T if r > n else centers[r - 1]
    real = sum(c != INF_T for c in centers)

    def above(r: int) -> int:
        """The nearest ancestor of rank r that has a center: one bit higher, the lower one cleared, again and again."""
        while True:
            z = (r & -r).bit_length() - 1
            r = (r - (1 << z)) | (1 << (z + 1))
            if r <= real or r > n:
                return r if r <= real else 0

    out = []
    for r in range(1, real + 1):
        z = (r & -r).bit_length() - 1
        out.append((r, depth - 1 - z, centers[r - 1], at(r - (1 << z)), at(r + (1 << z)), above(r)))
    for g in range(real + 1):
        odd = g if g % 2 else g + 1  # the lowest node next to the gap
        out.append((-(g + 1), depth, None, at(g), at(g + 1), odd if odd <= real else above(odd)))
    return out


def advised_depth(n: int, avg_duration: float, span: float, capacity: int) -> int:
    """Depth by which centers are about as far apart as records are long, and gaps hold about a zone."""
    return max(1, min(12, math.ceil(math.log2(max(2.0, min(span / max(avg_duration, 1.0), n / capacity))))))


def build_sketch(rows: DataFrame, depth: int) -> tuple[DataFrame, list[tuple], list[int]]:
    centers = sketch_centers(rows, depth)
    return rows.withColumn("node", sketch_node(centers, F.col("tl"), F.col("th"))), sketch_nodes(centers), centers


def node_table(entries: DataFrame, nodes: list[tuple], spark: SparkSession) -> DataFrame:
    """Node rows with own and subtree sizes and A ranges, from the top entries of the nodes (node, n, a_min, a_max): records are not read."""
    own = {r.node: (r.n, r.lo, r.hi) for r in entries.groupBy("node").agg(F.sum("n").alias("n"), F.min("a_min").alias("lo"), F.max("a_max").alias("hi")).collect()}
    return _with_subtrees(spark, nodes, own)


def _with_subtrees(spark: SparkSession, nodes: list[tuple], own: dict[int, tuple]) -> DataFrame:
    """Sizes and ranges of subtrees go up the parents on the driver: there are at most some thousand nodes."""
    sub = {k: list(own.get(k, (0, None, None))) for k, *_ in nodes}
    for k, _, _, _, _, parent in sorted(nodes, key=lambda r: -r[1]):
        if parent in sub and parent != k:
            p, s = sub[parent], sub[k]
            p[0] += s[0]
            if s[1] is not None:
                p[1], p[2] = s[1] if p[1] is None else min(p[1], s[1]), s[2] if p[2] is None else max(p[2], s[2])
    rows = [(*r, *own.get(r[0], (0, None, None)), *sub[r[0]]) for r in nodes]
    return materialise(spark.createDataFrame(rows, NODE_SCHEMA + ", n_self bigint, own_a_min double, own_a_max double, n_subtree bigint, sub_a_min double, sub_a_max double"), "nodes")


def widened(nodes: DataFrame, added: DataFrame, rows: list[tuple]) -> DataFrame:
    """The node table after an insert: bounds and sizes of the new entries (node, n, a_min, a_max) are merged into the stored ones."""
    own = {r.node: (r.n_self, r.own_a_min, r.own_a_max) for r in nodes.collect()}
    for r in added.groupBy("node").agg(F.sum("n").alias("n"), F.min("a_min").alias("lo"), F.max("a_max").alias("hi")).collect():
        n, lo, hi = own.get(r.node, (0, None, None))
        own[r.node] = (n + r.n, r.lo if lo is None else min(lo, r.lo), r.hi if hi is None else max(hi, r.hi))
    return _with_subtrees(nodes.sparkSession, rows, own)


def tightened(nodes: DataFrame, left: DataFrame, rows: list[tuple]) -> DataFrame:
    """The node table after a delete: nodes in ``left`` (node, n, a_min, a_max; null bounds if empty) take the sizes and bounds given
    there, and their ancestors follow as far as no other child still holds the old bound."""
    own = {r.node: (r.n_self, r.own_a_min, r.own_a_max) for r in nodes.collect()}
    own |= {r.node: (r.n, r.a_min, r.a_max) for r in left.collect()}
    return _with_subtrees(nodes.sparkSession, rows, own)


def visited_by_recursion(nodes: list[tuple], qtl: int, qth: int) -> set[int]:
    """The textbook descent, for tests: centers decide which children are entered."""
    by, out = {r[0]: r for r in nodes}, set()
    children: dict[int, list[int]] = {}
    for r in nodes:
        children.setdefault(r[5], []).append(r[0])

    def go(k):
        out.add(k)
        c = by[k][2]
        for child in children.get(k, []):
            if child == k:
                continue
            left = c is not None and by[child][4] <= c
            if c is None or (left and c >= qtl) or (not left and c <= qth):
                go(child)

    for k in children.get(0, []):
        go(k)
    return out
