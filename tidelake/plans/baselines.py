"""Competing index designs, answering the same batches: grids, bands, space trees, virtual trees, attribute first."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidelake.functions.temporal import hilbert2, in_range, query_kind
from tidelake.plans.zones import DEFAULT_CAPACITY, QUERY, SEGMENT_BITS, KeyedIndex, Level, ZonedIndex, bounds_of, join_levels, pack, stack
from tidelake.storage import materialise


def _scaled(t: Column, lo: int, span: int, levels: int) -> Column:
    """Finest cell of a time, 0 to 2**levels - 1; times outside the domain go to its edge cells."""
    raw = F.floor((t.cast("double") - float(lo)) / float(max(1, span)) * float(1 << levels)).cast("bigint")
    return F.least(F.greatest(raw, F.lit(0)), F.lit((1 << levels) - 1)).cast("bigint")


def dyadic_cells(rows: DataFrame, s: Column, e: Column, levels: int) -> DataFrame:
    """A row for each cell of the canonical cover of the finest cells s..e, at most two a level: adds level, cell, original.

    The cell in which the interval starts is the original, the others are replicas. What is left after k steps is the range
    from the ceiling of s / 2^k to the floor of (e + 1) / 2^k, less one; so each level is plain bit arithmetic.
    """
    each = rows.withColumns({"s": s, "e": e}).withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    each = each.withColumns({"left": F.expr("shiftright(s + shiftleft(1L, k) - 1, k)"), "right": F.expr("shiftright(e + 1, k) - 1")}).where("left <= right")
    takes_left = F.expr(f"left % 2 = 1 or k = {levels}")
    takes_right = F.expr(f"right % 2 = 0 and k < {levels} and (right > left or left % 2 = 0)")
    two = F.array_compact(F.array(F.when(takes_left, F.col("left")), F.when(takes_right, F.col("right"))))
    out = each.withColumn("cell", F.explode(two)).withColumn("level", F.lit(levels) - F.col("k")).withColumn("original", F.expr("cell = shiftright(s, k)"))
    return out.drop("s", "e", "k", "left", "right")


#: Bits of a cell number and of a level in a grid's key: (band, level, cell).
CELL_BITS, LEVEL_BITS = 40, 8


def _key(band: Column, level: Column, cell: Column) -> Column:
    return (band.cast("bigint") * F.lit(1 << (CELL_BITS + LEVEL_BITS)) + level.cast("bigint") * F.lit(1 << CELL_BITS) + cell).cast("bigint")


class GridIndex(KeyedIndex):
    """Hierarchical grid over time; with ``bands`` > 1, one grid for each quantile band of A. A record is replicated to its
    cells, and the cells are kept in order of (band, level, cell).

    A query is one run of cells for each level and band. Replicas count in the run's first cell only, so no record is
    found twice; ends are tested in its first and last cell only, and A not in inner bands.
    """

    carried = ("key_lo", "key_hi", "edge")

    @classmethod
    def build(cls, rows: DataFrame, levels: int = 10, bands: int = 1, capacity: int = DEFAULT_CAPACITY, post_filter: bool = True) -> GridIndex:
        lo, hi = rows.agg(F.min("tl"), F.max("th")).first()
        lo, hi = lo or 0, hi or 1
        cuts = sorted(set(rows.agg(F.percentile_approx("a", [k / bands for k in range(1, bands)], 5000)).first()[0] or [])) if bands > 1 else []
        name = "grid_time_only" if not post_filter else "banded_grid" if bands > 1 else "grid_postfilter"
        grid = cls(name, rows, [], meta={"lo": lo, "span": hi - lo + 1, "levels": levels, "cuts": [float(c) for c in cuts], "post_filter": post_filter, "capacity": capacity, "segments": 1})
        grid.records, grid.levels = grid._packed(rows, 0)
        return grid

    @property
    def cells(self) -> DataFrame:
        return self.records

    def band(self, a: Column) -> Column:
        cuts = self.meta["cuts"]
        return F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda c: c <= a)) if cuts else F.lit(0)

    def _finest(self, t: Column) -> Column:
        return _scaled(t, self.meta["lo"], self.meta["span"], self.meta["levels"])

    def _packed(self, rows: DataFrame, base: int) -> tuple[DataFrame, list[Level]]:
        placed = dyadic_cells(rows.select("rid", "tl", "th", "a"), self._finest(F.col("tl")), self._finest(F.col("th")), self.meta["levels"])
        placed = placed.select(F.lit(0).cast("bigint").alias("node"), _key(self.band(F.col("a")), F.col("level"), F.col("cell")).alias("key"), "original", "rid", "tl", "th", "a")
        records = pack(placed, ["key"], self.meta["capacity"], base)
        return records, stack(bounds_of(records, ["node", "zone"], ["key"]), base=base)

    def probes(self, queries: DataFrame) -> DataFrame:
        """One run of cells for each level and band that a query meets."""
        m = self.meta["levels"]
        q = queries.withColumn("s", self._finest(F.col("qtl"))).withColumn("e", self._finest(F.col("qth"))).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(m))))
        lo_b, hi_b = self.band(F.col("qal")), self.band(F.col("qah"))
        q = q.withColumn("band", F.explode(F.sequence(lo_b, hi_b))).withColumn("edge", (F.col("band") == lo_b) | (F.col("band") == hi_b))
        first, last = F.expr(f"shiftright(s, {m} - level)"), F.expr(f"shiftright(e, {m} - level)")
        return q.select(*QUERY, F.lit(0).alias("case"), _key(F.col("band"), F.col("level"), first).alias("key_lo"), _key(F.col("band"), F.col("level"), last).alias("key_hi"), "edge")

    @property
    def _free_a(self) -> Column:
        """Whether A needs no test: in inner bands, and when only time is asked for."""
        return F.lit(True) if not self.meta["post_filter"] else ~F.col("edge") if self.meta["cuts"] else F.lit(False)

    def _may_hold(self) -> Column:
        # a grid keeps no bounds of A or of ends: a cell is all it knows
        return (F.col("key_max") >= F.col("key_lo")) & (F.col("key_min") <= F.col("key_hi"))

    def residual(self) -> Column:
        key, inner = F.col("key"), (F.col("key") > F.col("key_lo")) & (F.col("key") < F.col("key_hi"))
        there = key.between(F.col("key_lo"), F.col("key_hi")) & (F.col("original") | (key == F.col("key_lo")))
        ends = inner | ((F.col("tl") <= F.col("qth")) & (F.col("th") >= F.col("qtl")))
        return there & ends & (self._free_a | in_range("a", F.col("qal"), F.col("qah")))

    def count_batch(self, queries: DataFrame) -> DataFrame:
        return queries.select("qid").join(self.query_batch(queries), "qid", "left").groupBy("qid").agg(F.count("rid").alias("n"))

    def explain_cost(self, queries: DataFrame) -> DataFrame:
        """Cells in the runs, zones probed, records met in the cells (temporal matches included that A rejects), answers."""
        cells = self.probes(queries).groupBy("qid").agg(F.sum(F.col("key_hi") - F.col("key_lo") + 1).alias("cells"))
        cand = self.found(queries)
        there = F.col("key").between(F.col("key_lo"), F.col("key_hi")) & (F.col("original") | (F.col("key") == F.col("key_lo")))
        met = self.records.join(cand, ["node", "zone"]).where(there).groupBy("qid").agg(F.count("*").alias("records_read"))
        out = queries.select("qid").join(cells, "qid", "left").join(cand.groupBy("qid").agg(F.count("*").alias("zones")), "qid", "left").join(met.withColumn("records_compared", F.col("records_read")), "qid", "left")
        return out.join(self.query_batch(queries).groupBy("qid").agg(F.count("*").alias("results")), "qid", "left").na.fill(0)

    def insert(self, rows: DataFrame) -> GridIndex:
        """Appends the records' cells as a segment; nothing that is stored is touched."""
        seq = self.meta["segments"]
        records, levels = self._packed(rows, seq << SEGMENT_BITS)
        return replace(self, records=self.records.unionByName(records), levels=join_levels(self.levels, levels), meta={**self.meta, "segments": seq + 1})

    def delete(self, rids: DataFrame) -> GridIndex:
        """Rewrites the cells without the records: a linear pass."""
        return replace(self, records=materialise(self.records.join(rids.select("rid"), "rid", "left_anti"), "cells"))


def grid_time_only(rows: DataFrame, levels: int = 10) -> GridIndex:
    """The grid without the test of A, for time-only queries."""
    return GridIndex.build(rows, levels, post_filter=False)


def _spatial(name: str, rows: DataFrame, order: list[str], capacity: int, code: Column | None = None, codes: int = 1, time: bool = True) -> ZonedIndex:
    """Records packed in an order, under one tree whose entries have bounds of start, end and A (``time``: of all three)."""
    records = pack(rows.withColumn("node", F.lit(0).cast("bigint")), order, capacity, code=code, codes=codes).select("node", "zone", "rid", "tl", "th", "a")
    zones = bounds_of(records, ["node", "zone"])
    if not time:
        far = {f"{c}_{k}": F.lit((-1 if k == "min" else 1) * 2**62) for c in ("tl", "th") for k in ("min", "max")}
        zones = zones.withColumns(far)
    return ZonedIndex(name, records, stack(zones), meta={"capacity": capacity})


def attr_first(rows: DataFrame, capacity: int = DEFAULT_CAPACITY) -> ZonedIndex:
    """A secondary index on A: records by A, time tested afterwards; bounds of time are not kept."""
    return _spatial("attr_first", rows, ["a", "rid"], capacity, time=False)


def _slabs(rows: DataFrame, c: str, parts: int, within: list[str], name: str) -> DataFrame:
    """Adds ``name``: the number of the slab of about equal counts that ``c`` falls into, inside each combination of ``within``."""
    if parts <= 1:
        return rows.withColumn(name, F.lit(0))
    cuts = rows.groupBy(*within).agg(F.percentile_approx(c, [k / parts for k in range(1, parts)], 2000).alias("cuts"))
    joined = rows.join(cuts, within) if within else rows.crossJoin(cuts)  # one row without ``within``
    return joined.withColumn(name, F.size(F.filter("cuts", lambda k: k < F.col(c)))).drop("cuts")


def point_rtree(rows: DataFrame, capacity: int = DEFAULT_CAPACITY) -> ZonedIndex:
    """Records as points (start, end, A) in a packed R-tree: slabs of start, in them slabs of end, in them runs of A."""
    n = rows.count()
    side = max(1, min(24, round((n / capacity) ** (1 / 3))))
    tiled = _slabs(_slabs(rows, "tl", side, [], "s1"), "th", side, ["s1"], "s2")
    return _spatial("point_rtree", tiled, ["s1", "s2", "a", "rid"], capacity, F.col("s1") * 24 + F.col("s2"), 24 * 24)


def kd_tree(rows: DataFrame, depth: int = 6, capacity: int = DEFAULT_CAPACITY) -> ZonedIndex:
    """Records as points in a kd-tree: halves by the median of start, end and A in turn, ``depth`` times."""
    cut = rows.withColumn("cell", F.lit(0).cast("bigint"))
    for k in range(depth):
        c = ("tl", "th", "a")[k % 3]
        med = cut.groupBy("cell").agg(F.percentile_approx(c, 0.5, 2000).alias("med"))
        cut = cut.join(med, "cell").withColumn("cell", F.col("cell") * 2 + (F.col(c) > F.col("med")).cast("int")).drop("med")
    return _spatial("kd_tree", cut, ["cell", "a", "rid"], capacity, F.col("cell"), 1 << depth)


#: Six sort orders of the virtual tree, and the query kinds that each serves.
ORDERINGS = {
    "O1": ("h_node_a", ("general",)), "O2": ("node_a_tl", ("stabbing",)), "O3": ("node_h_a_tl", ("general", "stabbing")),
    "O4": ("node_h_a_th", ("general", "stabbing")), "O5": ("a_node_tl", ("equality", "equality_stabbing")), "O6": ("a_node_th", ("equality", "equality_stabbing")),
}


class VirtualCopy(KeyedIndex):
    """One sorted copy of a virtual tree; the key is the node. In a copy that A leads, nodes are tested inside runs of A."""

    def probes(self, queries: DataFrame) -> DataFrame:
        """The nodes that can hold answers, by arithmetic: ancestors of the window's first cell before it (their records reach the
        window if they end late enough), ancestors of its last cell behind it (if they start early enough), the cells of
        its ends (both tests), and all nodes between these as one run, whose records need no test of time."""
        m = self.meta
        cell = lambda t: _scaled(t, m["lo"], m["span"], m["height"]) + 1
        q = queries.withColumn("s", cell(F.col("qtl"))).withColumn("e", cell(F.col("qth")))
        up = lambda c, k: F.call_function("shiftleft", F.call_function("shiftright", c, F.lit(k)).bitwiseOR(F.lit(1).cast("bigint")), F.lit(k))
        probe = lambda lo, hi, case: F.struct(lo.cast("bigint").alias("key_lo"), hi.cast("bigint").alias("key_hi"), F.lit(case).alias("case"))
        s, e = F.col("s"), F.col("e")
        runs = [F.when(e - s >= 2, probe(s + 1, e - 1, 3)), probe(s, s, 0), F.when(e > s, probe(e, e, 0))]
        for k in range(m["height"] + 1):
            runs.append(F.when(up(s, k) < s, probe(up(s, k), up(s, k), 2)))
            runs.append(F.when(up(e, k) > e, probe(up(e, k), up(e, k), 1)))
        # the ancestor of a cell on its own level and below is the cell itself, and the same ancestor comes once
        return q.withColumn("p", F.explode(F.array_distinct(F.array_compact(F.array(*runs))))).select(*QUERY, "p.case", "p.key_lo", "p.key_hi")


@dataclass
class VirtualTree:
    """Intervals hashed by arithmetic to the nodes of a virtual tree over the time domain, in up to six sorted copies."""

    copies: dict[str, VirtualCopy]
    lo: int
    span: int
    height: int
    name: str = "virtual_tree_composites"

    @classmethod
    def build(cls, rows: DataFrame, height: int = 12, orderings: tuple[str, ...] = tuple(ORDERINGS), capacity: int = DEFAULT_CAPACITY, bits: int = 16) -> VirtualTree:
        lo, hi, a_lo, a_hi = rows.agg(F.min("tl"), F.max("th"), F.min("a"), F.max("a")).first()
        lo, hi = lo or 0, hi or 1
        tree = cls({}, lo, hi - lo + 1, height)
        h = bits
        unit = lambda c, x, y: F.greatest(F.lit(0), F.least(F.lit((1 << h) - 1), F.floor((c.cast("double") - float(x)) / max(float(y) - float(x), 1e-9) * ((1 << h) - 1)))).cast("bigint")
        ha, hl, hh = unit(F.col("a"), a_lo or 0.0, a_hi or 1.0), unit(F.col("tl"), lo, hi), unit(F.col("th"), lo, hi)
        keys = {
            "h_node_a": (["hk", "a"], hilbert2(F.col("key") * F.lit(max(1, (1 << h) >> (height + 1))), ha, h)), "node_a_tl": (["key", "a", "tl"], None),
            "node_h_a_tl": (["key", "hk"], hilbert2(ha, hl, h)), "node_h_a_th": (["key", "hk"], hilbert2(ha, hh, h)),
            "a_node_tl": (["a", "key", "tl"], None), "a_node_th": (["a", "key", "th"], None),
        }
        noded = rows.select("rid", "tl", "th", "a").withColumn("key", tree.node(F.col("tl"), F.col("th"))).withColumn("node", F.lit(0).cast("bigint"))
        for o in orderings:
            order, hk = keys[ORDERINGS[o][0]]
            records = pack(noded if hk is None else noded.withColumn("hk", hk), [*order, "rid"], capacity)
            levels = stack(bounds_of(records, ["node", "zone"], ["key"]))
            tree.copies[o] = VirtualCopy(f"virtual_{o}", records, levels, meta={"lo": lo, "span": tree.span, "height": height, "capacity": capacity})
        return tree

    def node(self, tl: Column, th: Column) -> Column:
        """Fork node of an interval: the value in [s, e] + 1 with the most trailing zeros (cells are numbered from 1)."""
        s, e = _scaled(tl, self.lo, self.span, self.height) + 1, _scaled(th, self.lo, self.span, self.height) + 1
        low = F.length(F.bin((s - 1).bitwiseXOR(e))) - 1
        return F.call_function("shiftleft", F.call_function("shiftright", e, low), low)

    def choose(self, kind: str) -> str:
        order = {"general": ("O3", "O4", "O1"), "stabbing": ("O2", "O3", "O4"), "time_only": ("O3", "O4", "O1"), "attr_only": ("O5", "O6", "O3")}.get(kind, ("O5", "O6"))
        return next((o for o in order if o in self.copies), next(iter(self.copies)))

    def query_batch(self, queries: DataFrame, ordering: str | None = None) -> DataFrame:
        """The batch on one ordering, or each kind of query on the ordering that serves it."""
        if ordering:
            return self.copies[ordering].query_batch(queries)
        kinds, by = [r[0] for r in queries.select(query_kind().alias("k")).distinct().collect()], {}  # six values at most
        for k in kinds or ["general"]:
            by.setdefault(self.choose(k), []).append(k)
        parts = [self.copies[o].query_batch(queries.where(query_kind().isin(*ks))) for o, ks in sorted(by.items())]
        return reduce(DataFrame.unionAll, parts)

    def explain_cost(self, queries: DataFrame, ordering: str = "O3") -> DataFrame:
        return self.copies[ordering].explain_cost(queries)

    def size(self) -> dict:
        """The sum over the copies."""
        each = [c.size() for c in self.copies.values()]
        return {k: sum(x[k] for x in each) for k in each[0]}

    def insert(self, rows: DataFrame) -> VirtualTree:
        """Every copy is rebuilt with the new records: six sorted copies are costly to keep."""
        base = next(iter(self.copies.values())).records.select("rid", "tl", "th", "a")
        return VirtualTree.build(base.unionByName(rows.select("rid", "tl", "th", "a")), self.height, tuple(self.copies))

    def delete(self, rids: DataFrame) -> VirtualTree:
        base = next(iter(self.copies.values())).records.select("rid", "tl", "th", "a")
        return VirtualTree.build(base.join(rids.select("rid"), "rid", "left_anti"), self.height, tuple(self.copies))
