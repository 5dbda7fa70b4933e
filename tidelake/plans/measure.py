"""Cost measures: build, update and query times, bytes, selectivity, and answers compared across methods."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.operators import updates
from tidelake.plans import baselines, composite, triple

from tidelake.plans.workload import deleted, split_of
from tidelake.storage import materialise, scratch_tables

BUILDERS: dict[str, Callable] = {
    "bounds_tree": composite.bounds_tree, "triple": triple.triple, "segment_rtree": composite.segment_rtree, "grid_postfilter": baselines.GridIndex.build,
    "banded_grid": lambda rows: baselines.GridIndex.build(rows, bands=16), "point_rtree": baselines.point_rtree, "virtual_tree_composites": baselines.VirtualTree.build,
    "attr_first": baselines.attr_first, "kd_tree": baselines.kd_tree,
}


def timed(f: Callable):
    t = time.perf_counter()
    out = f()
    return out, time.perf_counter() - t


def run(df: DataFrame) -> int:
    return df.agg(F.count("*")).first()[0]


def measure_build(method: str, rows: DataFrame):
    return timed(lambda: BUILDERS[method](rows))


def measure_queries(index, queries: DataFrame) -> tuple[int, float]:
    """(answers, seconds) of a batch."""
    with scratch_tables():
        return timed(lambda: run(index.query_batch(queries)))


def selectivity(answers: int, queries: int, rows: int) -> float:
    return answers / max(1, queries * rows)


def same_answers(a: DataFrame, b: DataFrame) -> bool:
    a, b = a.select("qid", "rid"), b.select("qid", "rid")
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def measure_mixed(method: str, rows: DataFrame, queries: DataFrame, batches: int = 5) -> dict:
    """Build on 85 % of the records; then inserts of the other 15 %, deletes of 5 % of those built and the queries in turn.

    The log of operations is dealt to ``batches`` by hashes of the ids, and each batch of queries sees what was done before
    it. Seconds of each part and their sum, and all answers: the same for every method.
    """
    first = materialise(rows.where(split_of() < 85), "first")
    rest, gone = rows.where(split_of() >= 85), first.where(deleted())
    index, build = timed(lambda: BUILDERS[method](first))
    out = {"method": method, "build": build, "insert": 0.0, "delete": 0.0, "query": 0.0, "answers": 0}
    part = lambda df, c, k: df.where(F.pmod(F.xxhash64(c), F.lit(batches)) == k)
    for k in range(batches):
        more, less = part(rest, "rid", k), part(gone, "rid", k)
        if hasattr(index, "insert"):
            index, put = timed(lambda index=index, more=more: index.insert(more))
            index, took = timed(lambda index=index, less=less: index.delete(less))
        elif index.meta.get("centers") is not None:
            index, put = timed(lambda index=index, more=more: updates.insert(index, more))
            index, took = timed(lambda index=index, less=less: updates.delete(index, less))
        else:  # packed once: the records that are there, and new ones, are packed anew
            base = index.records.select("rid", "tl", "th", "a")
            index, put = timed(lambda base=base, more=more: BUILDERS[method](base.unionByName(more.select("rid", "tl", "th", "a"))))
            base = index.records.select("rid", "tl", "th", "a")
            index, took = timed(lambda base=base, less=less: BUILDERS[method](base.join(less.select("rid"), "rid", "left_anti")))
        n, asked = measure_queries(index, part(queries, "qid", k))
        out["insert"], out["delete"], out["query"], out["answers"] = out["insert"] + put, out["delete"] + took, out["query"] + asked, out["answers"] + n
    out["total"] = out["insert"] + out["delete"] + out["query"]
    return out


def measure_bytes(index) -> int:
    """Bytes of an index on storage, all its copies and structures together."""
    return index.size()["bytes"]
