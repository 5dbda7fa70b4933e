"""Updates of a composite index as delta segments and tombstones, rebalancing and rebuilds."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T, in_range, sketch_node
from tidelake.plans.center_tree import node_table, sketch_centers, sketch_nodes, tightened, widened
from tidelake.plans.composite import bounds_tree
from tidelake.plans.zones import FANOUT, MAX_SEGMENTS, SEGMENT_BITS, ZonedIndex, bounds_of, join_levels, pack, stack
from tidelake.storage import materialise


def _centers(index: ZonedIndex) -> list[int]:
    if index.meta.get("centers") is None:
        raise ValueError("updates need an index that was built with tree='sketch'")
    return index.meta["centers"]


def add_segment(index: ZonedIndex, rows: DataFrame) -> tuple[ZonedIndex, DataFrame]:
    """The index with the new records as a sorted segment that has zones and levels of its own, and the segment's records.

    Stored records, zones and levels are not read: bounds of nodes widen by the segment's own."""
    centers, seq = _centers(index), index.meta.get("segments", 1)
    if seq >= MAX_SEGMENTS:
        raise ValueError("too many segments: compact the index first")
    placed = rows.select("rid", "tl", "th", "a").withColumn("node", sketch_node(centers, F.col("tl"), F.col("th")))
    added = pack(placed, ["node", "a", "tl"], index.meta["capacity"], base=seq << SEGMENT_BITS)
    levels = stack(bounds_of(added, ["node", "zone"]), index.meta.get("fanout", FANOUT), base=seq << SEGMENT_BITS)
    cols = ["node", "zone", "rid", "tl", "th", "a"]
    nodes = widened(index.nodes, levels[-1].table, index.meta["node_rows"])
    return replace(index, records=index.records.select(*cols).unionByName(added.select(*cols)), levels=join_levels(index.levels, levels), nodes=nodes, meta={**index.meta, "segments": seq + 1}), added


def insert(index: ZonedIndex, rows: DataFrame) -> ZonedIndex:
    """New records go to the nodes of the current centers as a segment. An id that was deleted may come back only after ``compact``."""
    return add_segment(index, rows)[0]


def delete(index: ZonedIndex, rows: DataFrame) -> ZonedIndex:
    """Deletes by id: tombstones, which queries leave out, and tighter bounds of A in the nodes that lost records.

    With tl, th and a beside the ids the bounds of the levels lead to the zones that can hold them, and only these are
    read; ids alone are looked up in all records. Zones keep their bounds (too wide, still right) until ``compact``.
    """
    guided = {"rid", "tl", "th", "a"} <= set(rows.columns) and index.meta.get("centers") is not None
    ids = rows.select("rid").distinct()
    at = index.records.join(touched_zones(index, rows), ["node", "zone"], "left_semi") if guided else index.records
    gone = materialise(index._alive(at).join(ids, "rid", "left_semi").select("rid", "node", "zone", "a"), "gone")
    dead = gone.select("rid").distinct()
    if index.tombstones is not None:
        dead = dead.unionByName(index.tombstones).distinct()
    out = replace(index, tombstones=materialise(dead, "tombstones"))
    if index.nodes is None:
        return out
    # a node's range can only change where a removed value was its bound; what is left there is read again
    lost = gone.groupBy("node").agg(F.count("*").alias("lost"), F.min("a").alias("lost_lo"), F.max("a").alias("lost_hi"))
    state = materialise(lost.join(index.nodes.select("node", "n_self", "own_a_min", "own_a_max"), "node"), "lost")
    bound = (F.col("lost_lo") <= F.col("own_a_min")) | (F.col("lost_hi") >= F.col("own_a_max"))
    again = out._alive(index.records.join(state.where(bound).select("node"), "node", "left_semi")).groupBy("node").agg(F.min("a").alias("lo"), F.max("a").alias("hi"))
    left = state.join(again, "node", "left").select("node", (F.col("n_self") - F.col("lost")).alias("n"), F.when(bound, F.col("lo")).otherwise(F.col("own_a_min")).alias("a_min"), F.when(bound, F.col("hi")).otherwise(F.col("own_a_max")).alias("a_max"))
    return replace(out, nodes=tightened(index.nodes, left, index.meta["node_rows"]))


def touched_zones(index: ZonedIndex, rows: DataFrame) -> DataFrame:
    """(node, zone) that can hold the records to delete: down the levels of each record's node by its A, start and end."""
    placed = rows.select("tl", "th", "a").withColumn("node", sketch_node(_centers(index), F.col("tl"), F.col("th")))
    inside = F.col("a").between(F.col("a_min"), F.col("a_max")) & F.col("tl").between(F.col("tl_min"), F.col("tl_max")) & F.col("th").between(F.col("th_min"), F.col("th_max"))
    kept = None
    for k in range(len(index.levels) - 1, -1, -1):
        level, met = index.levels[k], []
        if level.roots:
            met.append(placed.join(level.table.where("parent is null").drop("parent"), "node"))
        if level.inner and kept is not None:
            met.append(kept.withColumnRenamed("entry", "parent").join(level.table, ["node", "parent"]).drop("parent"))
        both = met[0] if len(met) == 1 else met[0].unionByName(met[1])
        kept = both.where(inside).select("node", "tl", "th", "a", "entry")
    return kept.select("node", F.col("entry").alias("zone")).distinct()


def compact(index: ZonedIndex) -> ZonedIndex:
    """Merges segments, drops dead records, packs leaves anew and tightens all bounds, with the centers as they are."""
    alive = index._alive(index.records).select("rid", "tl", "th", "a", "node")
    records = pack(alive, ["node", "a", "tl"], index.meta["capacity"])
    levels = stack(bounds_of(records, ["node", "zone"]), index.meta.get("fanout", FANOUT))
    return replace(index, records=records, levels=levels, nodes=node_table(levels[-1].table, index.meta["node_rows"], records.sparkSession), tombstones=None, meta={**index.meta, "segments": 1})


def rebuild(index: ZonedIndex) -> ZonedIndex:
    """A new tree from the living records."""
    alive = index._alive(index.records).select("rid", "tl", "th", "a")
    depth = (len(_centers(index)) + 1).bit_length() - 1
    return bounds_tree(alive, depth=depth, capacity=index.meta["capacity"], a_pruning=index.a_pruning)


def maybe_rebuild(index: ZonedIndex) -> tuple[ZonedIndex, bool]:
    """Rebuild once fewer records live than half the nodes there are."""
    alive = index._alive(index.records).count()
    return (rebuild(index), True) if alive < index.nodes.count() / 2 else (index, False)


def unbalanced(index: ZonedIndex, lam: float = 0.75, least: int = 64) -> list[int]:
    """Highest nodes with a child subtree of more than ``lam`` of their own; subtrees below ``least`` records are left alone."""
    if not 0.5 < lam < 1:
        raise ValueError("lam must be between 0.5 and 1")
    rows = {r.node: r for r in index.nodes.select("node", "parent", "level", "n_subtree").collect()}
    bad = {r.parent for r in rows.values() if r.parent in rows and r.parent != r.node and rows[r.parent].n_subtree >= least and r.n_subtree > lam * rows[r.parent].n_subtree}

    def has_bad_ancestor(k):
        p = rows[k].parent
        return p in rows and p != k and (p in bad or has_bad_ancestor(p))

    return sorted(k for k in bad if not has_bad_ancestor(k))


def rebalance(index: ZonedIndex, lam: float = 0.75, least: int = 64) -> tuple[ZonedIndex, list[int]]:
    """Rebuilds only the highest unbalanced subtrees: their centers become quantiles of the records they hold.

    A subtree is an interval of in-order ranks; new centers keep inside the old span, so the records of other nodes stay
    where they are. The parts that change are repacked, the rest is carried over.
    """
    bad = [k for k in unbalanced(index, lam, least) if k > 0]
    if not bad:
        return index, []
    centers = list(_centers(index))
    n, ranges = len(centers), []
    for k in bad:
        half = k & -k
        lo, hi = k - half + 1, k + half - 1  # ranks of the subtree
        ranges.append((lo, hi))
        inside = index._alive(index.records).where(F.col("node").between(lo, hi) | F.col("node").between(-(hi + 1), -lo)).select("tl", "th")
        low, high = (centers[lo - 2] if lo > 1 else -INF_T), (centers[hi] if hi < n else INF_T)
        depth = (hi - lo + 2).bit_length() - 1
        new = [c for c in sketch_centers(inside, depth) if low < c < high]
        # without a right neighbour padding is the sentinel; else it repeats distinct points of the old span
        spare = [c for c in centers[lo - 1 : hi] if c not in new and c != INF_T]
        pad = [INF_T] * (hi - lo + 1) if high == INF_T else spare + [high - 1 - j for j in range(hi - lo + 1)]
        for c in pad:
            if len(new) >= hi - lo + 1:
                break
            if c == INF_T or (low < c < high and c not in new):
                new.append(c)
        centers[lo - 1 : hi] = sorted(new)
    changed = F.lit(False)
    for lo, hi in ranges:
        changed = changed | F.col("node").between(lo, hi) | F.col("node").between(-(hi + 1), -lo)
    cols = ["node", "zone", "rid", "tl", "th", "a"]
    alive = index._alive(index.records).select(*cols)
    moved = alive.where(changed).drop("zone", "node").withColumn("node", sketch_node(centers, F.col("tl"), F.col("th")))
    seq = index.meta.get("segments", 1)
    packed = pack(moved, ["node", "a", "tl"], index.meta["capacity"], base=seq << SEGMENT_BITS)
    records = materialise(alive.where(~changed).unionByName(packed.select(*cols)), "records")
    levels = stack(bounds_of(records, ["node", "zone"]), index.meta.get("fanout", FANOUT), base=seq << SEGMENT_BITS)
    nodes = sketch_nodes(centers)
    return replace(index, records=records, levels=levels, nodes=node_table(levels[-1].table, nodes, records.sparkSession), tombstones=None, meta={**index.meta, "centers": centers, "node_rows": nodes, "segments": seq + 1}), bad


@dataclass
class LiveDead:
    """Records that are still valid apart from those that have ended: the live ones are a plain table (rid, tl, a), short and often
    changed, the ended ones an index. A record moves over when it is closed."""

    live: DataFrame
    dead: ZonedIndex

    def open(self, rows: DataFrame) -> LiveDead:
        """New records without an end."""
        return replace(self, live=materialise(self.live.unionByName(rows.select("rid", "tl", "a")), "live"))

    def close(self, ends: DataFrame) -> LiveDead:
        """ends (rid, th): these records are valid to th and join the index; ids that are not live are left alone."""
        done = materialise(self.live.join(ends.select("rid", "th").dropDuplicates(["rid"]), "rid").select("rid", "tl", "th", "a"), "closed")
        return LiveDead(materialise(self.live.join(done.select("rid"), "rid", "left_anti"), "live"), insert(self.dead, done))

    def query_batch(self, queries: DataFrame) -> DataFrame:
        """A live record answers if it started by the window's end: it has no end to test."""
        alive = self.live.join(queries, (F.col("tl") <= F.col("qth")) & in_range("a", F.col("qal"), F.col("qah"))).select("qid", "rid")
        return self.dead.query_batch(queries).unionAll(alive)
