"""Published indexes: a directory of shelves with a manifest, and a data source that prunes zones for plain SQL filters."""

from __future__ import annotations

import json
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from tidelake.plans.zones import SEGMENT_BITS, ZonedIndex, bounds_of, stack


def publish(index: ZonedIndex, path: str, shelves: int = 64) -> str:
    """Writes records by shelf (runs of the nodes' order), zones and nodes under a new version, then the manifest that names it.

    Readers see the old version until the manifest is replaced; a failed publish leaves it as it was.
    """
    spark, version = index.records.sparkSession, uuid.uuid4().hex[:12]
    base = f"{path}/v-{version}"
    # a gap stands next to its left center, so shelves follow time
    at = F.when(F.col("node") < 0, -F.col("node") - 1).otherwise(F.col("node"))
    top = index.records.agg(F.max(at)).first()[0] or 0
    shelf = F.floor(at * shelves / (top + 1)).cast("int")
    alive = index._alive(index.records).withColumn("shelf", shelf)
    alive.repartitionByRange("shelf", "node", "a").sortWithinPartitions("shelf", "node", "a", "tl").write.partitionBy("shelf").parquet(f"{base}/records")
    bounds_of(spark.read.parquet(f"{base}/records"), ["node", "zone"]).write.parquet(f"{base}/zones")
    if index.nodes is not None:
        index.nodes.write.parquet(f"{base}/nodes")
    manifest = {"version": version, "name": index.name, "capacity": index.meta.get("capacity"), "centers": index.meta.get("centers"), "a_pruning": index.a_pruning, "has_nodes": index.nodes is not None, "segments": index.meta.get("segments", 1), "at": int(time.time())}
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")
    return version


def manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/manifest").first()[0])


def load(spark: SparkSession, path: str) -> ZonedIndex:
    m = manifest(spark, path)
    base = f"{path}/v-{m['version']}"
    nodes = spark.read.parquet(f"{base}/nodes") if m["has_nodes"] else None
    rows = [tuple(r) for r in nodes.select("node", "level", "center", "lo", "hi", "parent").collect()] if nodes is not None else None
    levels = stack(spark.read.parquet(f"{base}/zones"), base=m["segments"] << SEGMENT_BITS)
    return ZonedIndex(m["name"], spark.read.parquet(f"{base}/records").drop("shelf"), levels, nodes, m["a_pruning"], meta={"centers": m["centers"], "capacity": m["capacity"], "node_rows": rows, "segments": m["segments"] + 1})


class _Shelf(InputPartition):
    def __init__(self, files: list[str]):
        self.files = files


class _Reader(DataSourceReader):
    """Prunes files by the bounds in their Parquet footers; filters are kept and applied to the rows as well by Spark."""

    COLUMNS = ("rid", "tl", "th", "a")

    def __init__(self, path: str):
        self.path, self.bounds = path, {c: [None, None] for c in self.COLUMNS}

    def pushFilters(self, filters):
        for f in filters:
            c = f.attribute[0] if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)) else None
            if c in self.bounds:
                b = self.bounds[c]
                if not isinstance(f, (LessThan, LessThanOrEqual)):
                    b[0] = f.value if b[0] is None else max(b[0], f.value)
                if not isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                    b[1] = f.value if b[1] is None else min(b[1], f.value)
            yield f

    def _keeps(self, row_group) -> bool:
        for k in range(row_group.num_columns):
            col = row_group.column(k)
            lo, hi = self.bounds.get(col.path_in_schema, (None, None))
            s = col.statistics
            if s is not None and s.has_min_max and ((lo is not None and s.max < lo) or (hi is not None and s.min > hi)):
                return False
        return True

    def partitions(self):
        import pyarrow.fs as pafs
        import pyarrow.parquet as pq

        fs, root = pafs.FileSystem.from_uri(self.path)
        found = [x.path for x in fs.get_file_info(pafs.FileSelector(root, recursive=True)) if x.path.endswith(".parquet")]
        kept = []
        for p in sorted(found):
            with fs.open_input_file(p) as f:
                meta = pq.ParquetFile(f).metadata
                if any(self._keeps(meta.row_group(g)) for g in range(meta.num_row_groups)):
                    kept.append(p)
        return [_Shelf([p]) for p in kept] or [_Shelf([])]

    def read(self, partition):
        import pyarrow.fs as pafs
        import pyarrow.parquet as pq

        fs, _ = pafs.FileSystem.from_uri(self.path)
        for p in partition.files:
            with fs.open_input_file(p) as f:
                file = pq.ParquetFile(f)
                for g in range(file.metadata.num_row_groups):
                    if self._keeps(file.metadata.row_group(g)):
                        yield from file.read_row_group(g, columns=list(self.COLUMNS)).to_batches()


class TimeTravelSource(DataSource):
    """``spark.read.format("time_travel").option("path", records_dir)``; filters are pushed with spark.sql.python.filterPushdown.enabled."""

    @classmethod
    def name(cls):
        return "time_travel"

    def schema(self):
        return "rid bigint, tl bigint, th bigint, a double"

    def reader(self, schema):
        path = self.options["path"]
        return _Reader(path if "://" in path else f"file://{path}")


def register_sql(spark: SparkSession, name: str, index: ZonedIndex) -> None:
    """Views ``name`` (records) and ``name_nodes``, and a table function ``visited_nodes(qtl, qth)`` over the index's nodes (node, case)."""
    from pyspark.sql.functions import udtf

    index._alive(index.records).createOrReplaceTempView(name)
    spans = [(r.node, r.center, r.lo, r.hi) for r in index.nodes.select("node", "center", "lo", "hi").collect()]
    index.nodes.createOrReplaceTempView(f"{name}_nodes")

    @udtf(returnType="node: bigint, case: int")
    class VisitedNodes:
        def eval(self, qtl: int, qth: int):
            for node, center, lo, hi in spans:
                if qtl <= hi and qth >= lo:
                    if center is None:
                        yield node, 3 if qtl <= lo and qth >= hi else 0
                    else:
                        yield node, 1 if center > qth else 2 if center < qtl else 3

    spark.udtf.register("visited_nodes", VisitedNodes)


def time_travel(spark: SparkSession, name: str, t_from: int, t_to: int, a_lo: float, a_hi: float) -> DataFrame:
    """The composite query in SQL over a registered index."""
    return spark.sql(f"""
        select r.rid, r.tl, r.th, r.a from {name} r join visited_nodes(:t0, :t1) v on r.node = v.node
        where r.a between :a0 and :a1 and (v.case not in (0, 1) or r.tl <= :t1) and (v.case not in (0, 2) or r.th >= :t0)
    """, args={"t0": t_from, "t1": t_to, "a0": a_lo, "a1": a_hi})  # fmt: skip
