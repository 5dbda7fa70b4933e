"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line. ``--report`` prints the experiments too."""

from __future__ import annotations

import json
import os
import sys
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")


def session():
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("tidelake-bench").config("spark.sql.shuffle.partitions", str(max(4, int(CPUS)))).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.sql.adaptive.enabled", "true").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


#: The methods that the reference compares, with virtual trees in all six copies.
METHODS = ("bounds_tree", "grid_postfilter", "banded_grid", "point_rtree", "virtual_tree_composites")


def anchored(rows, span: int, kind: str, time_share: float, a_share: float, n: int = 1000):
    """n queries around records, so that each has an answer; written, so that their choice is not timed."""
    from tidelake.plans.workload import anchored_queries
    from tidelake.storage import materialise

    return materialise(anchored_queries(rows, n, int(span * time_share), a_share, kind), "queries")


def headline(spark) -> tuple[dict[str, float], dict[str, int]]:
    """Seconds of the builds of the composite index and its competitors, and of batches of 1,000 queries of each kind on two
    relations; and the answers of each batch. The methods take turns after a first build that is not counted."""
    from tidelake.catalog import relation
    from tidelake.plans.measure import BUILDERS, measure_queries, run, timed
    from tidelake.sources.relations import RELATIONS
    from tidelake.storage import materialise

    out: dict[str, float] = {}
    answers: dict[str, int] = {}
    for name in ("rel_transit", "rel_span"):
        rows, (t0, t1, *_) = materialise(relation(spark, SF, name), "rows"), RELATIONS[name].domain
        kinds = {"general": (0.03, 0.03), "stabbing": (0.0, 0.03), "equality": (0.03, 0.0), "equality_stabbing": (0.0, 0.0)}
        batches = {k: anchored(rows, t1 - t0, k, *x) for k, x in kinds.items()}
        if not out:
            warm = BUILDERS["bounds_tree"](rows.limit(20_000))
            measure_queries(warm, batches["stabbing"])
        for method in METHODS:
            index, out[f"build_{method}_{name}"] = timed(lambda method=method, rows=rows: BUILDERS[method](rows))
            for kind, q in batches.items() if method == "bounds_tree" else [(k, batches[k]) for k in ("general", "equality_stabbing")]:
                n, out[f"{kind}_1000_{method}_{name}"] = measure_queries(index, q)
                if answers.setdefault(f"{kind}_{name}", n) != n:
                    raise AssertionError(f"{method} gives {n} answers to {kind} on {name}, not {answers[f'{kind}_{name}']}")
            if method == "bounds_tree":
                _, out[f"count_1000_{method}_{name}"] = timed(lambda index=index, q=batches["general"]: run(index.count_batch(q)))
    return out, answers


def report(spark) -> None:
    """The experiments: profiles, layout, capacity, pruning, node structures, competitors by kind and extent, mixed workload.

    Extents come from a calibration to 0.01, 0.1, 1 and 10 % of the records; each batch has 1,000 queries (BENCH_QUERIES).
    """
    from pyspark.sql import functions as F

    from tidelake.catalog import relation
    from tidelake.operators import updates
    from tidelake.operators.temporal_ops import relation_profile
    from tidelake.plans import composite
    from tidelake.plans.measure import BUILDERS, measure_build, measure_bytes, measure_mixed, measure_queries, selectivity, timed
    from tidelake.plans.workload import calibrate, deleted, split_of
    from tidelake.sources.relations import DAY, RELATIONS
    from tidelake.storage import materialise, scratch_tables

    say = lambda **x: print(json.dumps({k: round(v, 6) if isinstance(v, float) else v for k, v in x.items()}), flush=True)
    asked = int(os.environ.get("BENCH_QUERIES", "1000"))
    parts = os.environ.get("BENCH_PARTS", "profile,layout,capacity,pruning,methods,kinds,mixed").split(",")

    def total(index, q) -> dict:
        with scratch_tables():
            cost = index.explain_cost(q)
            return cost.agg(*[F.sum(c).alias(c) for c in cost.columns if c != "qid"]).first().asDict()

    hour = DAY // 24
    times = {"rel_burst": [hour * h for h in (1, 6, 12, 18, 24)], "rel_gap": [hour * h for h in (1, 6, 12, 18, 24)], "rel_transit": [DAY * d for d in (1, 2, 3, 4, 5)]}
    for name in os.environ.get("BENCH_RELATIONS", ",".join(RELATIONS)).split(","):
        rows, domain = materialise(relation(spark, SF, name), "rows"), RELATIONS[name].domain
        n, span = rows.count(), domain[1] - domain[0]
        if "profile" in parts:
            say(experiment="profile", relation=name, **{k: float(v) for k, v in relation_profile(rows).first().asDict().items()})
        sweeps = {}
        for s in (0.0001, 0.001, 0.01, 0.1):
            fa, ft, got = calibrate(rows, s, span, 20, 8)
            sweeps[s] = anchored(rows, span, "general", ft, fa, asked)
            say(experiment="calibration", relation=name, target=s, a_share=fa, t_share=ft, reached=got)
        if "layout" in parts:  # leaves of 128 in either layout: bytes, queries, and the cost of an insert of 15 % and a delete of 5 %
            first, rest = rows.where(split_of() < 85), rows.where(split_of() >= 85)
            small, build = timed(lambda first=first: composite.bounds_tree(first, capacity=128))
            for layout in ("arrays", "structs"):
                leaf, made = timed(lambda layout=layout, small=small: materialise(composite.leaves(small, layout), f"leaves_{layout}"))
                grown, put = timed(lambda small=small, rest=rest, layout=layout: (ix := updates.insert(small, rest), materialise(composite.leaves(ix, layout), "grown"))[0])
                _, gone = timed(lambda grown=grown, first=first, layout=layout: materialise(composite.leaves(updates.compact(updates.delete(grown, first.where(deleted()))), layout), "left"))
                from tidelake.plans.zones import stored_bytes

                for s, q in sweeps.items():
                    with scratch_tables():
                        k, took = timed(lambda small=small, leaf=leaf, q=q, layout=layout: composite.query_leaves(small, leaf, q, layout).count())
                    say(experiment="layout", relation=name, layout=layout, target=s, build=build + made, insert=put, delete=gone, bytes=stored_bytes([leaf]), query=took, answers=k)
        if "capacity" in parts:
            for capacity in (128, 256, 512, 1024, 2048):
                index, build = timed(lambda capacity=capacity, rows=rows: composite.bounds_tree(rows, capacity=capacity))
                k, took = measure_queries(index, sweeps[0.001])
                say(experiment="capacity", relation=name, capacity=capacity, build=build, query=took, answers=k, **total(index, sweeps[0.001]), **{f"index_{a}": b for a, b in index.size().items()})
        if "pruning" in parts:
            on, off = composite.bounds_tree(rows), composite.bounds_tree(rows, a_pruning=False)
            for s, q in sweeps.items():
                for label, ix in (("on", on), ("off", off)):
                    k, took = measure_queries(ix, q)
                    say(experiment="pruning", relation=name, target=s, pruning=label, query=took, answers=k, **total(ix, q))
        windows = times.get(name, [DAY * d for d in (1, 7, 14, 21, 30)])
        methods = [m for m in BUILDERS if m not in ("kd_tree", "attr_first")]
        for method in methods if "methods" in parts or "kinds" in parts else []:
            ix, build = measure_build(method, rows)
            say(experiment="build", relation=name, method=method, build=build, bytes=measure_bytes(ix))
            for s, q in sweeps.items() if "methods" in parts else []:
                k, took = measure_queries(ix, q)
                say(experiment="general", relation=name, method=method, target=s, query=took, answers=k, selectivity=selectivity(k, q.count(), n))
            if "kinds" in parts and method in METHODS:
                for w in (windows[0], windows[2], windows[4]):
                    for kind in ("equality", "time_only"):
                        q = anchored(rows, span, "equality", w / span, 0.0, asked)
                        q = q if kind == "equality" else q.withColumns({"qal": F.lit(float("-inf")), "qah": F.lit(float("inf"))})
                        k, took = measure_queries(ix, q)
                        say(experiment=kind, relation=name, method=method, extent=w // hour, query=took, answers=k)
                for a in (0.01, 0.05, 0.2):
                    k, took = measure_queries(ix, anchored(rows, span, "stabbing", 0.0, a, asked))
                    say(experiment="stabbing", relation=name, method=method, extent=a, query=took, answers=k)
                k, took = measure_queries(ix, anchored(rows, span, "equality_stabbing", 0.0, 0.0, asked))
                say(experiment="equality_stabbing", relation=name, method=method, query=took, answers=k)
        for method in METHODS if "mixed" in parts else []:
            say(experiment="mixed", relation=name, **measure_mixed(method, rows, sweeps[0.001], 5))


if __name__ == "__main__":
    spark = session()
    if "--report" in sys.argv:
        report(spark)
    else:
        found, answers = headline(spark)
        print(json.dumps({"metric": "temporal_index_headline_total", "value": round(sum(found.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in found.items()}, "answers": answers, "sf": SF.rsplit("sf", 1)[-1].strip("/")}))
    spark.stop()
