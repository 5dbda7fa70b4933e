"""Zones: bounded runs of sorted records with their bounds, the levels of entries above them, and the batch search that
every index here shares.

An index is a table of records (node, zone, rid, tl, th, a) and a multi-way tree over the zones of each node: a level is a
table of entries (node, entry, parent) with the bounds of what lies below, and the zones are its lowest level. A batch of
queries goes down the levels by equi-joins on (node, parent), so a query meets the children of entries that it could not
rule out, never all zones of a node, however many there are. Records are joined last, by (node, zone). Each record
is in one zone, so no answer is found twice.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidelake.functions.temporal import in_range
from tidelake.storage import materialise

DEFAULT_CAPACITY = 1024
#: Entries of an inner node of the multi-way tree.
FANOUT = 64
#: Segments of an index before it has to be compacted: their zone numbers lie 2**SEGMENT_BITS apart.
SEGMENT_BITS, MAX_SEGMENTS = 52, 1 << 10

BOUNDS = [f"{c}_{k}" for c in ("a", "tl", "th") for k in ("min", "max")]
QUERY = ["qid", "qtl", "qth", "qal", "qah"]


def pack(df: DataFrame, order: list[str], capacity: int, base: int = 0, code: Column | None = None, codes: int = 1) -> DataFrame:
    """Adds ``zone``: the rows are range-partitioned and sorted by ``order`` and cut every ``capacity`` rows.

    No node or value is gathered in one task: the range partitioning splits a heavy one by the rest of ``order``. Zones are
    numbered exactly and in order; with ``code`` (0 to ``codes`` - 1) a cut is also made where it changes. Rows of different
    nodes in one run share its number, so a zone is named by (node, zone).
    """
    dealt = df.repartitionByRange(*order).sortWithinPartitions(*order)
    # the counter is fixed by writing the rows; without that a recomputed task could number them anew
    run = F.expr(f"monotonically_increasing_id() div {int(capacity)}")
    zone = run if code is None else run * codes + code
    return materialise(dealt.withColumn("zone", (zone + F.lit(base)).cast("bigint")), "records")


def bounds_of(records: DataFrame, keys: list[str], more: list[str] | None = None) -> DataFrame:
    """Size and bounds of A, start and end (and of the columns ``more``) of each combination of ``keys``."""
    agg = [F.count("*").alias("n")] + [f(c).alias(f"{c}_{k}") for c in ("a", "tl", "th", *(more or [])) for k, f in (("min", F.min), ("max", F.max))]
    return records.groupBy(*keys).agg(*agg)


@dataclass(frozen=True)
class Level:
    """Entries of one level; ``roots``: some have no parent, ``inner``: some have one."""

    table: DataFrame
    roots: bool
    inner: bool


def stack(zones: DataFrame, fanout: int = FANOUT, base: int = 0) -> list[Level]:
    """The levels over a table of zones, lowest first: runs of ``fanout`` entries in the zones' order, until no node has more."""
    bounds = [c for c in zones.columns if c.endswith(("_min", "_max"))]
    current, out = materialise(zones.withColumnRenamed("zone", "entry"), "zones"), []
    while (current.groupBy("node").count().agg(F.max("count")).first()[0] or 0) > fanout:
        packed = pack(current, ["node", "entry"], fanout, base).withColumnRenamed("zone", "parent")
        out.append(Level(packed, False, True))
        merged = [F.sum("n").alias("n")] + [(F.min if c.endswith("_min") else F.max)(c).alias(c) for c in bounds]
        current = materialise(packed.groupBy("node", F.col("parent").alias("entry")).agg(*merged), "level")
    out.append(Level(current.withColumn("parent", F.lit(None).cast("bigint")), True, False))
    return out


def join_levels(a: list[Level], b: list[Level]) -> list[Level]:
    """Two stacks side by side, counted from the zones: nothing that is stored is written again."""
    out = []
    for k in range(max(len(a), len(b))):
        both = [x[k] for x in (a, b) if k < len(x)]
        out.append(both[0] if len(both) == 1 else Level(both[0].table.unionByName(both[1].table), any(x.roots for x in both), any(x.inner for x in both)))
    return out


@dataclass
class ZonedIndex:
    """``nodes`` (or None: one node 0, both ends tested), ``levels`` from the zones up, and ``records``."""

    name: str
    records: DataFrame
    levels: list[Level]
    nodes: DataFrame | None = None
    a_pruning: bool = True
    meta: dict = field(default_factory=dict)
    tombstones: DataFrame | None = None

    #: Columns that probes carry beside the query's and the case.
    carried = ()

    @property
    def zones(self) -> DataFrame:
        return self.levels[0].table.withColumnRenamed("entry", "zone").drop("parent")

    def visited(self, queries: DataFrame) -> DataFrame:
        """(query, node, case): nodes that the recursive search would enter, as one filter.

        A subtree is entered exactly if the window meets the span between the nearest centers around it; ranges of A
        nest, so testing a node's own subtree range equals testing those of all its ancestors. Case 0 tests both ends of a
        record, 1 starts, 2 ends, 3 none.
        """
        if self.nodes is None:
            return queries.select(*QUERY, F.lit(0).cast("bigint").alias("node"), F.lit(0).alias("case"))
        n = self.nodes.select("node", "center", F.col("lo").alias("span_lo"), F.col("hi").alias("span_hi"), F.col("sub_a_min"), F.col("sub_a_max"))
        cond = (F.col("qtl") <= F.col("span_hi")) & (F.col("qth") >= F.col("span_lo"))
        if self.a_pruning:
            cond = cond & (F.col("sub_a_max") >= F.col("qal")) & (F.col("sub_a_min") <= F.col("qah"))
        case = (
            F.when(F.col("center").isNull(), F.when((F.col("qtl") <= F.col("span_lo")) & (F.col("qth") >= F.col("span_hi")), 3).otherwise(0))
            .when(F.col("center") > F.col("qth"), 1).when(F.col("center") < F.col("qtl"), 2).otherwise(3)
        )
        return queries.join(n, cond).select(*QUERY, "node", case.alias("case"))

    def descend(self, queries: DataFrame) -> Iterator[tuple[int, DataFrame, DataFrame]]:
        """From the top level to the zones: (level, entries met, entries that bounds cannot rule out). An entry inside the range of A is
        covered: A is tested no more below it."""
        start, kept = self.visited(queries).withColumn("over", F.lit(False)), None
        for k in range(len(self.levels) - 1, -1, -1):
            level, met = self.levels[k], []
            if level.roots:
                top = level.table.where("parent is null") if level.inner else level.table
                met.append(start.join(top.drop("parent"), "node"))
            if level.inner and kept is not None:
                above = kept.select(*QUERY, "case", *self.carried, "node", F.col("entry").alias("parent"), F.col("covered").alias("over"))
                met.append(above.join(level.table, ["node", "parent"]).drop("parent"))
            both = reduce(DataFrame.unionByName, met)
            covered = F.col("over") | ((F.col("a_min") >= F.col("qal")) & (F.col("a_max") <= F.col("qah")))
            kept = both.where(self._may_hold()).select(*QUERY, "case", *self.carried, "node", "entry", "n", covered.alias("covered"))
            yield k, both, kept

    def candidates(self, queries: DataFrame) -> DataFrame:
        """(query, case, node, zone, covered): zones that bounds cannot rule out."""
        for _, _, kept in self.descend(queries):
            last = kept
        return last.withColumnRenamed("entry", "zone")

    def _may_hold(self) -> Column:
        case = F.col("case")
        test = F.col("over") | ((F.col("a_max") >= F.col("qal")) & (F.col("a_min") <= F.col("qah")))
        return test & (~case.isin(0, 1) | (F.col("tl_min") <= F.col("qth"))) & (~case.isin(0, 2) | (F.col("th_max") >= F.col("qtl")))

    def residual(self) -> Column:
        """What is left to test of a record: nothing in a covered zone of case 3."""
        case = F.col("case")
        return (F.col("covered") | in_range("a", F.col("qal"), F.col("qah"))) & (~case.isin(0, 1) | (F.col("tl") <= F.col("qth"))) & (~case.isin(0, 2) | (F.col("th") >= F.col("qtl")))

    def _alive(self, df: DataFrame) -> DataFrame:
        return df if self.tombstones is None else df.join(self.tombstones, "rid", "left_anti")

    def found(self, queries: DataFrame) -> DataFrame:
        """Candidates as a table: Catalyst then knows its size and broadcasts it only below its threshold."""
        return materialise(self.candidates(queries), "candidates", scratch=True)

    def query_batch(self, queries: DataFrame, payload: list[str] | None = None) -> DataFrame:
        """(qid, rid, payload): all answers of a batch of queries."""
        hit = self.records.join(self.found(queries), ["node", "zone"]).where(self.residual())
        return self._alive(hit.select("qid", "rid", *(payload or [])))

    def query_branches(self, queries: DataFrame) -> DataFrame:
        """The same answers as a union of a branch for each case, of which each reads only the columns it tests."""
        cand, out = self.found(queries), None
        tests = {0: (F.col("tl") <= F.col("qth")) & (F.col("th") >= F.col("qtl")), 1: F.col("tl") <= F.col("qth"), 2: F.col("th") >= F.col("qtl"), 3: F.lit(True)}
        for case, test in tests.items():
            part = cand.where(F.col("case") == case).drop("case")
            a_test = F.col("covered") | in_range("a", F.col("qal"), F.col("qah"))
            hit = self.records.select("node", "zone", "rid", "a", *{1: ["tl"], 2: ["th"], 3: []}.get(case, ["tl", "th"])).join(part, ["node", "zone"]).where(a_test & test).select("qid", "rid")
            out = hit if out is None else out.unionAll(hit)
        return self._alive(out)

    def count_batch(self, queries: DataFrame) -> DataFrame:
        """(qid, n): zones that a query covers in case 3 are counted by their size and not read; no deleted records allowed."""
        if self.tombstones is not None:
            return queries.select("qid").join(self.query_batch(queries), "qid", "left").groupBy("qid").agg(F.count("rid").alias("n"))
        cand = self.found(queries)
        whole = (F.col("case") == 3) & F.col("covered")
        known = cand.where(whole).groupBy("qid").agg(F.sum("n").alias("n"))
        read = self.records.join(cand.where(~whole), ["node", "zone"]).where(self.residual()).groupBy("qid").agg(F.count("*").alias("n"))
        return queries.select("qid").join(known.unionAll(read), "qid", "left").groupBy("qid").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))

    def query(self, q) -> DataFrame:
        """Records that answer one query."""
        from tidelake.operators.model import queries_frame

        one = queries_frame(self.records.sparkSession, [q])
        return self.query_batch(one, ["tl", "th", "a"]).drop("qid")

    def explain_cost(self, queries: DataFrame) -> DataFrame:
        """Counters for each query: nodes visited by case, entries met and pruned at all levels, zones probed and covered, records
        read and compared, answers."""
        out, parts = queries.select("qid"), []
        for k, met, kept in self.descend(queries):
            parts.append(met.groupBy("qid").agg(F.count("*").alias("entries_met"), F.lit(0).cast("bigint").alias("entries_kept")))
            parts.append(kept.groupBy("qid").agg(F.lit(0).cast("bigint").alias("entries_met"), F.count("*").alias("entries_kept")))
        entries = reduce(DataFrame.unionAll, parts).groupBy("qid").agg(F.sum("entries_met").alias("entries_met"), (F.sum("entries_met") - F.sum("entries_kept")).alias("entries_pruned"))
        cand = self.found(queries)
        free = F.col("covered") & (F.col("case") == 3)
        per = cand.groupBy("qid").agg(F.count("*").alias("zones"), F.sum(F.col("covered").cast("int")).alias("zones_covered"), F.sum("n").alias("records_read"), F.sum(F.when(free, 0).otherwise(F.col("n"))).alias("records_compared"))
        out = out.join(per, "qid", "left").join(entries, "qid", "left")
        v = self.visited(queries).groupBy("qid").agg(F.count("*").alias("nodes"), *[F.sum((F.col("case") == c).cast("int")).alias(f"nodes_case{c}") for c in range(4)])
        hits = self.query_batch(queries).groupBy("qid").agg(F.count("*").alias("results"))
        return out.join(v, "qid", "left").join(hits, "qid", "left").na.fill(0)

    def tables(self) -> list[DataFrame]:
        return [self.records, *(x.table for x in self.levels), *([] if self.nodes is None else [self.nodes])]

    def size(self) -> dict:
        """Records, zones, entries above them, nodes, and bytes of the index on storage."""
        above = sum(x.table.count() for x in self.levels[1:])
        return {"records": self.records.count(), "zones": self.zones.count(), "entries": above, "nodes": 0 if self.nodes is None else self.nodes.count(), "bytes": stored_bytes(self.tables())}


def stored_bytes(tables: list[DataFrame]) -> int:
    """Bytes of the files of tables."""
    files = sorted({f for t in tables for f in t.inputFiles()})
    spark = tables[0].sparkSession
    jvm, conf = spark._jvm, spark._jsparkSession.sessionState().newHadoopConf()
    return sum(p.getFileSystem(conf).getFileStatus(p).getLen() for p in (jvm.org.apache.hadoop.fs.Path(f) for f in files))


class KeyedIndex(ZonedIndex):
    """Records by a key, in one node. A query is a set of probes, each a range of keys with a case of its own; the probes of
    a query do not overlap. Zones and entries have bounds of the key (``key_min``, ``key_max``)."""

    carried = ("key_lo", "key_hi")

    def probes(self, queries: DataFrame) -> DataFrame:
        raise NotImplementedError

    def visited(self, queries: DataFrame) -> DataFrame:
        return self.probes(queries).select(*QUERY, F.lit(0).cast("bigint").alias("node"), "case", *self.carried)

    def _may_hold(self) -> Column:
        return super()._may_hold() & (F.col("key_max") >= F.col("key_lo")) & (F.col("key_min") <= F.col("key_hi"))

    def residual(self) -> Column:
        return super().residual() & F.col("key").between(F.col("key_lo"), F.col("key_hi"))
