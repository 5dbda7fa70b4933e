"""All methods against the scan on edge cases; invariants, counters, updates, storage, SQL surface, streams."""

import random

import pytest
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T, overlaps, query_kind
from tidelake.operators import temporal_ops as ops
from tidelake.operators import updates
from tidelake.operators.model import TemporalRelation, TimeTravelQuery, queries_frame, scan_query
from tidelake.plans import baselines, composite, triple
from tidelake.plans.baselines import ORDERINGS, GridIndex, VirtualTree, grid_time_only
from tidelake.plans.measure import BUILDERS, measure_mixed, same_answers
from tidelake.plans.workload import anchored_queries, calibrate, deleted, split_of, spread_queries
from tidelake.sources import store
from tidelake.sources.relations import generated, read_relation, write_relation

SCHEMA = "rid long, tl long, th long, a double"


def data(seed=1, n=260):
    r = random.Random(seed)
    out = [(i, t := r.randrange(100), t + r.choice([0, 0, 1, 5, 60]), float(r.randrange(12))) for i in range(n)]
    return out + [(1000 + k, 50, 50, 5.0) for k in range(12)] + [(2000, 0, 10**6, 3.0)]


QUERIES = [
    TimeTravelQuery(10, 20, 2, 5), TimeTravelQuery(50, 50, 5, 5), TimeTravelQuery(50, 50, 0, 11), TimeTravelQuery(0, 99, 4, 4), TimeTravelQuery(-9, -1, 0, 9),
    TimeTravelQuery(160, 200, 0, 20), TimeTravelQuery(30, 31), TimeTravelQuery(qal=2, qah=3), TimeTravelQuery(99, 100, 11.5, 30), TimeTravelQuery(),
]


def brute(rows, queries=QUERIES):
    return sorted((i, r[0]) for i, q in enumerate(queries) for r in rows if r[2] >= q.qtl and r[1] <= q.qth and q.qal <= r[3] <= q.qah)


def answers(index, spark, queries=QUERIES, **k):
    return sorted((r.qid, r.rid) for r in index.query_batch(queries_frame(spark, queries), **k).collect())


@pytest.fixture(scope="module")
def rows(spark):
    return spark.createDataFrame(data(), SCHEMA)


@pytest.mark.parametrize("method", list(BUILDERS))
def test_methods_agree_with_brute_force(spark, rows, method):
    assert answers(BUILDERS[method](rows), spark) == brute(data())
    empty = BUILDERS[method](rows.where("false"))
    assert answers(empty, spark) == []
    one = spark.createDataFrame([(7, 3, 3, 1.0)], SCHEMA)
    assert answers(BUILDERS[method](one), spark) == brute([(7, 3, 3, 1.0)])


@pytest.mark.parametrize("make", [lambda r: composite.bounds_tree(r, depth=4, capacity=3), lambda r: composite.bounds_tree(r, tree="exact", capacity=3), lambda r: composite.segment_rtree(r, depth=3, capacity=4), lambda r: composite.bounds_tree(r, depth=4, capacity=3, a_pruning=False)])
def test_small_capacities(spark, rows, make):
    index = make(rows)
    want, q = brute(data()), queries_frame(spark, QUERIES)
    assert answers(index, spark) == want
    assert sorted((r.qid, r.rid) for r in index.query_branches(q).collect()) == want
    assert {r.qid: r.n for r in index.count_batch(q).collect()} == {i: sum(w[0] == i for w in want) for i in range(len(QUERIES))}
    bad = index.records.join(index.zones, ["node", "zone"]).where("a < a_min or a > a_max or tl < tl_min or th > th_max")
    assert bad.isEmpty() and index.records.count() == len(data()) and index.zones.agg(F.max("n")).first()[0] <= 4


def test_sibling_order_and_layouts(spark, rows):
    index = composite.bounds_tree(rows, depth=3, capacity=5)
    zones = sorted((z.node, z.a_min, z.a_max) for z in index.zones.collect())
    assert all(x[0] != y[0] or x[2] <= y[1] for x, y in zip(zones, zones[1:], strict=False))
    q = queries_frame(spark, QUERIES)
    for layout in ("arrays", "structs"):
        assert sorted((r.qid, r.rid) for r in composite.query_leaves(index, composite.leaves(index, layout), q, layout).collect()) == brute(data())
    up = composite.upper_levels(composite.bounds_tree(rows, depth=3, capacity=5, fanout=4))
    assert up.agg(F.max("level")).first()[0] >= 1
    assert up.groupBy("node", "level").agg(F.sum("n").alias("n")).groupBy("node").agg(F.countDistinct("n").alias("d")).where("d > 1").isEmpty()


def test_cover_and_prune(spark):
    """One node, two leaves of three: a window over the center takes the covered leaf whole; one before it prunes a leaf."""
    six = [(1, 10, 30, 1.0), (2, 12, 30, 2.0), (3, 14, 30, 3.0), (4, 25, 30, 4.0), (5, 11, 30, 5.0), (6, 13, 30, 6.0)]
    index = composite.bounds_tree(spark.createDataFrame(six, SCHEMA), tree="exact", capacity=3)
    over, before = TimeTravelQuery(24, 27, 3, 6), TimeTravelQuery(0, 13, 4, 6)
    assert answers(index, spark, [over, before]) == brute(six, [over, before])
    cost = {r.qid: r for r in index.explain_cost(queries_frame(spark, [over, before])).collect()}
    assert cost[1].zones <= cost[0].zones and cost[0].results == 4


def test_counters(spark, rows):
    q = queries_frame(spark, QUERIES)
    on, off = composite.bounds_tree(rows, depth=5, capacity=4), composite.bounds_tree(rows, depth=5, capacity=4, a_pruning=False)
    a, b = on.explain_cost(q).orderBy("qid").collect(), off.explain_cost(q).orderBy("qid").collect()
    assert all(x.nodes <= y.nodes and x.results == y.results for x, y in zip(a, b, strict=True)) and sum(x.nodes for x in a) < sum(y.nodes for y in b)
    assert a[2].nodes <= 6 + 1  # stabbing: one path and its gap
    big = composite.bounds_tree(rows, depth=5, capacity=64)
    assert big.zones.count() < on.zones.count() and on.size()["records"] == len(data()) and on.size()["bytes"] > 0


def test_virtual_orderings_and_grids(spark, rows):
    v = VirtualTree.build(rows, height=6, capacity=8)
    for o in ORDERINGS:
        assert answers(v.copies[o], spark) == brute(data()), o
    assert answers(v, spark) == brute(data())  # each kind on its own ordering
    probes = v.copies["O3"].probes(queries_frame(spark, QUERIES)).collect()
    assert max(sum(p.qid == i for p in probes) for i in range(len(QUERIES))) <= 2 * 6 + 3 and {p.case for p in probes} <= {0, 1, 2, 3}
    for i in range(len(QUERIES)):  # the runs of a query do not meet
        runs = sorted((p.key_lo, p.key_hi) for p in probes if p.qid == i)
        assert all(x[1] < y[0] for x, y in zip(runs, runs[1:], strict=False))
    assert [v.choose(k) for k in ("general", "stabbing", "equality", "equality_stabbing")] == ["O3", "O2", "O5", "O5"]
    timed = [TimeTravelQuery(5, 9), TimeTravelQuery(50, 50), TimeTravelQuery(0, 10**7)]
    assert answers(grid_time_only(rows, 5), spark, timed) == brute(data(), timed)
    g = GridIndex.build(rows, 5, bands=4)
    assert answers(g, spark) == brute(data())
    assert g.cells.where("original").count() == len(data())  # one original for each record


def test_model(spark):
    assert [q.kind for q in QUERIES[:4]] == ["general", "equality_stabbing", "stabbing", "equality"] and TimeTravelQuery(1, 2).kind == "time_only"
    kinds = [r[0] for r in queries_frame(spark, QUERIES[:8]).orderBy("qid").select(query_kind()).collect()]
    assert kinds == [q.kind for q in QUERIES[:8]]
    with pytest.raises(ValueError):
        TimeTravelQuery(3, 2)
    raw = spark.createDataFrame([(1, 5, 9, 1.0, "p"), (2, 5, 5, 1.0, "p"), (3, 9, 5, 1.0, "p"), (4, None, 5, 1.0, "p"), (5, 1, None, 1.0, "p"), (6, 1, 2, float("nan"), "p")], "id long, s long, e long, v double, p string")
    closed = TemporalRelation(raw, "id", "s", "e", "v")
    assert sorted(r.rid for r in closed.rows.collect()) == [1, 2] and closed.quarantine.count() == 4
    half = TemporalRelation(raw, "id", "s", "e", "v", bounds="[)", sentinel=100)
    assert sorted((r.rid, r.th, r.p) for r in half.rows.collect()) == [(1, 8, "p"), (5, 100, "p")]
    ends = spark.createDataFrame([(1, 0, 5), (2, 5, 9)], "rid long, tl long, th long")
    assert ends.where(overlaps("tl", "th", 5, 5)).count() == 2 and ends.where(overlaps("tl", "th", 5, 6, "[)")).count() == 1
    plan = scan_query(spark.read.parquet("/root/testdata/sf0.001/events.parquet").select(F.col("event_id").alias("rid"), F.col("event_id").alias("tl"), F.col("event_id").alias("th"), F.col("value").alias("a")), QUERIES[0])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in plan and "IsNotNull(value)" in plan and "Filter" in plan


def test_worked_example(spark):
    """Employment records: who worked in a window with a salary in a range."""
    people = [(1, "s", 2015, 2019, 35.0), (2, "s", 2020, 2023, 45.0), (3, "y", 2019, 2030, 52.0), (4, "w", 2016, 2020, 50.0), (5, "k", 2021, 2025, 60.0), (6, "k", 2018, 2020, 41.0)]
    rel = TemporalRelation(spark.createDataFrame(people, "rid long, name string, tl long, th long, a double"), bounds="[)").rows
    assert sorted(r.rid for r in composite.bounds_tree(rel.select("rid", "tl", "th", "a")).query(TimeTravelQuery(2021, 2023, 40, 55)).collect()) == [2, 3]


def test_updates(spark, rows):
    all_rows = data()
    base = [r for r in all_rows if r[0] % 3]
    index = composite.bounds_tree(spark.createDataFrame(base, SCHEMA), depth=4, capacity=6)
    new = [r for r in all_rows if r[0] % 3 == 0] + [(5000 + k, 10**7 + k, 10**7 + k + 5, 4.0) for k in range(120)]
    index = updates.insert(index, spark.createDataFrame(new[:60], SCHEMA))
    index = updates.insert(index, spark.createDataFrame(new[60:], SCHEMA))
    assert answers(index, spark) == brute(base + new)
    gone = {r[0] for r in base[::4]}
    index = updates.delete(index, spark.createDataFrame([(i,) for i in gone], "rid long"))
    left = [r for r in base + new if r[0] not in gone]
    assert answers(index, spark) == brute(left)
    assert {r.qid: r.n for r in index.count_batch(queries_frame(spark, QUERIES)).collect()} == {i: sum(w[0] == i for w in brute(left)) for i in range(len(QUERIES))}
    zones = {(z.node, z.zone) for z in updates.touched_zones(index, spark.createDataFrame(base[:5], SCHEMA)).collect()}
    assert zones >= {(r.node, r.zone) for r in index.records.where(F.col("rid").isin([b[0] for b in base[:5]])).collect()}
    assert len(zones) < index.zones.count() / 4
    packed = updates.compact(index)
    assert answers(packed, spark) == brute(left) and packed.zones.count() <= index.zones.count()
    assert updates.unbalanced(packed, 0.75, 16)
    even, bad = updates.rebalance(packed, 0.75, 16)
    assert bad and answers(even, spark) == brute(left)
    low = lambda ix: max(r.n_self for r in ix.nodes.collect() if r.node < 0)
    assert low(even) < low(packed)
    assert updates.maybe_rebuild(even)[1] is False
    few, done = updates.maybe_rebuild(updates.delete(even, even.records.where("rid > 3").select("rid")))
    assert done and answers(few, spark) == brute([r for r in left if r[0] <= 3])


def test_bounds_follow_deletes(spark, rows):
    """Ranges of A of nodes and subtrees equal those of the living records after each delete, by ids or guided by the records."""
    index, left = composite.bounds_tree(rows, depth=4, capacity=6), data()
    for part, guided in (([r for r in left if r[3] >= 10], True), ([r for r in left if r[3] < 2], False)):
        index = updates.delete(index, spark.createDataFrame(part, SCHEMA) if guided else spark.createDataFrame(part, SCHEMA).select("rid"))
        gone = {r[0] for r in part}
        left = [r for r in left if r[0] not in gone]
        at = {r.rid: r.node for r in index.records.collect()}
        for n in index.nodes.collect():
            own = [r[3] for r in left if at[r[0]] == n.node]
            assert (n.n_self, n.own_a_min, n.own_a_max) == (len(own), min(own, default=None), max(own, default=None))
        whole = index.nodes.agg(F.min("sub_a_min"), F.max("sub_a_max")).first()
        assert tuple(whole) == (min(r[3] for r in left), max(r[3] for r in left))
        assert answers(index, spark) == brute(left)


def test_triple_is_kept_up(spark, rows):
    base, new = data()[:200], data()[200:]
    index = triple.triple(spark.createDataFrame(base, SCHEMA), depth=3, piece=16).insert(spark.createDataFrame(new, SCHEMA))
    assert answers(index, spark) == brute(data())
    gone = {r[0] for r in data()[::5]}
    index = index.delete(spark.createDataFrame([(i,) for i in gone], "rid long"))
    assert answers(index, spark) == brute([r for r in data() if r[0] not in gone])
    assert index.meta["pieces"].agg(F.sum(F.size("rid"))).first()[0] == len(data()) - len(gone)


def test_interval_lists(spark, rows):
    index = composite.ListsIndex.build(rows, depth=4, capacity=4)
    assert answers(index, spark) == brute(data())
    early = composite.query_endpoints(index, queries_frame(spark, [TimeTravelQuery(0, 3), TimeTravelQuery(0, 60)])).where("case = 1").groupBy("qid").agg(F.sum("read").alias("read")).collect()
    assert len(early) <= 2  # the list of starts is read up to the window's end only
    stop = {r.qid: r.zones for r in composite.query_endpoints(index, queries_frame(spark, [TimeTravelQuery(10, 10), TimeTravelQuery()])).groupBy("qid").agg(F.sum("zones").alias("zones")).collect()}
    assert stop[0] < stop[1]


def test_live_and_dead(spark):
    dead = [r for r in data() if r[2] < 60]
    live = [(r[0], r[1], r[3]) for r in data() if r[2] >= 60]
    both = updates.LiveDead(spark.createDataFrame(live, "rid long, tl long, a double"), composite.bounds_tree(spark.createDataFrame(dead, SCHEMA), depth=3, capacity=8))
    both = both.open(spark.createDataFrame([(7000, 90, 5.0)], "rid long, tl long, a double"))
    closed = {r[0]: r[1] + 100 for r in live[::3]}
    both = both.close(spark.createDataFrame(list(closed.items()), "rid long, th long"))
    want = dead + [(i, t, closed.get(i, 2**62), a) for i, t, a in [*live, (7000, 90, 5.0)]]
    assert answers(both, spark) == brute(want) and both.live.count() == len(live) + 1 - len(closed)


def test_levels_of_many_zones(spark):
    """Four levels: a search meets the children of kept entries only, and segments of other heights are searched beside."""
    r = random.Random(2)
    many = [(i, t := r.randrange(10_000), t + r.randrange(50), float(r.randrange(1000))) for i in range(3000)]
    index = composite.bounds_tree(spark.createDataFrame(many, SCHEMA), depth=1, capacity=4, fanout=4)
    assert len(index.levels) >= 4
    index = updates.insert(index, spark.createDataFrame([(10_000 + i, 5, 9, float(i)) for i in range(9)], SCHEMA))
    grown = many + [(10_000 + i, 5, 9, float(i)) for i in range(9)]
    assert answers(index, spark) == brute(grown)
    few = [TimeTravelQuery(5, 9, 3, 5)]
    assert answers(index, spark, few) == brute(grown, few)
    cost = index.explain_cost(queries_frame(spark, few)).first()
    assert cost.entries_met < index.zones.count() / 4 and cost.entries_pruned > 0
    point = baselines.point_rtree(spark.createDataFrame(many, SCHEMA), capacity=8)
    plan = point.candidates(queries_frame(spark, few))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("NestedLoopJoin") <= 1 and "Cartesian" not in plan  # queries by the top entries, a node's worth


def test_scratch_tables_go(spark, rows):
    import glob

    from tidelake.storage import scratch_tables, shared_dir

    index = composite.bounds_tree(rows, depth=3)
    there = lambda: set(glob.glob(f"{shared_dir(spark).removeprefix('file:')}/candidates-*"))
    before = there()
    with scratch_tables():
        assert answers(index, spark) == brute(data())
        assert there() > before
    assert there() == before


def test_mixed_workload(spark, rows):
    q = queries_frame(spark, QUERIES)
    batches, want, now = 2, 0, {r[0]: r for r in data()}
    row = rows.select("rid", (split_of() < 85).alias("first"), deleted().alias("gone"), F.pmod(F.xxhash64("rid"), F.lit(batches)).alias("k")).collect()
    turn = {r.qid: r.k for r in q.select("qid", F.pmod(F.xxhash64("qid"), F.lit(batches)).alias("k")).collect()}
    for k in range(batches):
        there = [now[r.rid] for r in row if (r.first or r.k <= k) and not (r.first and r.gone and r.k <= k)]
        want += sum(1 for i, _ in brute(there) if turn[i] == k)
    assert {m: measure_mixed(m, rows, q, batches)["answers"] for m in ("bounds_tree", "triple", "grid_postfilter", "point_rtree")} == dict.fromkeys(("bounds_tree", "triple", "grid_postfilter", "point_rtree"), want)


def test_workloads(spark):
    g = generated(spark, 4000)
    assert g.where("tl > th or a is null").isEmpty() and generated(spark, 500, "normal").agg(F.avg("a")).first()[0] == pytest.approx(50, abs=2)
    fa, ft, s = calibrate(g, 0.01, 10**12, anchors=20, rounds=8)
    assert 0 < fa <= 1 and 0 <= ft <= 1 and 0.005 < s < 0.03
    assert anchored_queries(g, 25, 10**9, 0.1).count() == 25
    qs = spread_queries((0, 10**12, 0.0, 50.0), 40, 0.05, 0.1)
    assert same_answers(composite.bounds_tree(g).query_batch(queries_frame(spark, qs)), BUILDERS["grid_postfilter"](g).query_batch(queries_frame(spark, qs)))


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "json"])
def test_formats(spark, rows, tmp_path, fmt):
    write_relation(rows, str(tmp_path / fmt), fmt)
    assert sorted(map(tuple, read_relation(spark, str(tmp_path / fmt), fmt).collect())) == sorted(data())


def test_publish_and_sql(spark, rows, tmp_path):
    path = str(tmp_path / "ix")
    index = composite.bounds_tree(rows, depth=4, capacity=8)
    v1 = store.publish(index, path, 8)
    again = store.load(spark, path)
    assert answers(again, spark) == brute(data()) and store.manifest(spark, path)["version"] == v1
    grown = updates.insert(again, spark.createDataFrame([(9999, 1, 2, 3.0)], SCHEMA))
    assert store.publish(grown, path, 8) != v1
    assert answers(store.load(spark, path), spark) == brute([*data(), (9999, 1, 2, 3.0)])
    store.register_sql(spark, "ix", index)
    for i in (0, 1, 2, 6):
        q = QUERIES[i]
        lo, hi = max(q.qal, -1e9), min(q.qah, 1e9)
        assert sorted(r.rid for r in store.time_travel(spark, "ix", q.qtl, q.qth, lo, hi).collect()) == [w[1] for w in brute(data(), [q])]
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(store.TimeTravelSource)
    src = spark.read.format("time_travel").option("path", f"{path}/v-{v1}/records").load()
    assert sorted(r.rid for r in src.where("tl <= 20 and th >= 10 and a between 2 and 5").collect()) == [w[1] for w in brute(data(), QUERIES[:1])]


def test_time_operators(spark):
    a, b = spark.createDataFrame(data(3, 60), SCHEMA), spark.createDataFrame(data(4, 60), SCHEMA)
    want = sorted((x[0], y[0]) for x in data(3, 60) for y in data(4, 60) if x[2] >= y[1] and x[1] <= y[2])
    assert sorted(tuple(r) for r in ops.overlap_join(a.where("rid < 2000"), b, 20).collect()) == [w for w in want if w[0] < 2000]
    line = {r.bucket: r.n for r in ops.timeline(a.where("rid < 2000"), 10).collect()}
    for k, n in line.items():
        assert n == sum(x[1] <= k * 10 <= x[2] for x in data(3, 60) if x[0] < 2000)
    diff = {(r.rid, r.change) for r in ops.snapshot_diff(a, 10, 50).collect()}
    live = lambda t: {x[0] for x in data(3, 60) if x[1] <= t <= x[2]}
    assert diff == {(i, "added") for i in live(50) - live(10)} | {(i, "removed") for i in live(10) - live(50)} | {(i, "kept") for i in live(10) & live(50)}


def test_streams(spark, rows, tmp_path):
    from tidelake.streaming.maintain import IndexMaintainer, close_versions, once, session_counts, valid_counts

    all_rows = data()
    keep = IndexMaintainer(composite.bounds_tree(spark.createDataFrame(all_rows[:100], SCHEMA), depth=3, capacity=16))
    for k, part in enumerate((all_rows[100:200], all_rows[200:])):
        spark.createDataFrame(part, SCHEMA).write.mode("append").parquet(str(tmp_path / "in"))
        keep.start(spark.readStream.schema(SCHEMA).parquet(str(tmp_path / "in")), str(tmp_path / "cp")).awaitTermination()
        assert answers(keep.index, spark) == brute(all_rows[: 200 + k * 10**6])
    keep.apply(spark.createDataFrame(all_rows[:5], SCHEMA), 0)  # a replayed batch changes nothing
    assert answers(keep.index, spark) == brute(all_rows)
    spark.createDataFrame([(1, 1, 10, 1.0), (1, 2, 20, 2.0), (2, 3, 5, 3.0), (1, 4, 40, 4.0), (1, 5, 15, 5.0)], "key long, rid long, tl long, a double").coalesce(1).write.parquet(str(tmp_path / "ch"))
    out = close_versions(spark.readStream.schema("key long, rid long, tl long, a double").parquet(str(tmp_path / "ch")))
    q = out.writeStream.format("memory").queryName("closed").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r.rid, r.tl, r.th) for r in spark.table("closed").collect()) == [(1, 10, 15), (2, 20, 40), (5, 15, 20)]
    ev = spark.read.parquet("/root/testdata/sf0.001/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    ev.write.parquet(str(tmp_path / "ev"))
    stream = lambda: spark.readStream.schema(ev.schema).parquet(str(tmp_path / "ev"))
    for name, df in {"w": valid_counts(stream(), "ts", "10 minutes", "1 day"), "s": session_counts(stream(), "ts", "user_id", "10 minutes", "2 hours"), "o": once(stream(), "ts", "40 days", "event_id")}.items():
        q = df.writeStream.format("memory").queryName(f"out_{name}").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        assert spark.table(f"out_{name}").count() > 0
    assert spark.table("out_o").count() == ev.count()


def test_open_ends():
    assert INF_T == 2**63 - 1
