"""Helpers shared by the training-data operators: shared storage, lineage cuts, connected components."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidelake.storage import materialise, shared_dir  # noqa: F401

#: Column names used inside plans carry this prefix, so that they cannot clash with a caller's columns.
P = "__tl_"


def discard(table: DataFrame) -> None:
    """Deletes a table of ``materialise`` once everything made from it has been written itself."""
    spark, path = table.sparkSession, table.__dict__.get("tidelake_path")
    if path:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (splitmix64), elementwise on uint64."""
    x = x + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected edge list by alternating large-star and small-star contraction.

    Returns ``node``, ``comp`` (smallest node id of the component). Every round is two aggregations with
    map-side combining and two equi-joins, so a hub never gathers its neighbours in one task; each round is
    cut with a table in the shared folder. Self loops and null ends are ignored; no edges give no rows.
    """
    a, b = F.col(src), F.col(dst)
    state = materialise(
        edges.where(a.isNotNull() & b.isNotNull() & (a != b))
        .select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "cc")
    last = None
    for _ in range(max_rounds):
        both = state.unionAll(state.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(low, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low2 = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low2, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("e"))
        before, state = state, materialise(small.select(F.col("e.v").alias("u"), F.col("e.m").alias("v")).where("u != v").distinct(), "cc")
        discard(before)
        now = state.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == last or not now[0]:
            break
        last = now
    else:
        raise RuntimeError("components did not settle")
    return state.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionAll(state.select(F.col("v").alias("node"), F.col("v").alias("comp"))).distinct()


def keep_rows(docs: DataFrame, text_col: str, make_test) -> DataFrame:
    """The rows whose text passes: all columns as they are, no shuffle. ``make_test()`` is called once in each task and
    returns a function from a list of texts to a list of booleans."""
    at = docs.columns.index(text_col)

    def run(batches):
        import pyarrow as pa

        test = make_test()
        for batch in batches:
            for s in range(0, batch.num_rows, 256):
                part = batch.slice(s, 256)
                yield part.filter(pa.array(test(part.column(at).to_pylist()), pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
