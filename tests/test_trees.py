"""Backbone, priority search trees, Hilbert codes and dyadic covers against their definitions."""

import random

import numpy as np
from pyspark.sql import functions as F

from tidelake.functions.temporal import INF_T, fork_rank, hilbert2, rank_in, sketch_node
from tidelake.plans.baselines import dyadic_cells
from tidelake.plans.center_tree import build_exact, node_table, sketch_nodes, visited_by_recursion
from tidelake.plans.zones import bounds_of
from tidelake.plans.triple import pst_build, pst_delete, pst_insert, pst_query


def test_fork_rank_equals_descent(spark):
    got = {(r.i, r.j): r.k for r in spark.range(1, 64).select(F.col("id").alias("i")).join(spark.range(1, 64).select(F.col("id").alias("j")), F.expr("i <= j")).select("i", "j", fork_rank(F.col("i"), F.col("j")).alias("k")).collect()}
    for (i, j), k in got.items():
        node, step = 32, 16
        while not i <= node <= j:
            node, step = node + (step if node < i else -step), step // 2
        assert node == k


def test_rank_and_gaps(spark):
    centers = [10, 20, 30]
    rows = spark.createDataFrame([(1, 0, 5), (2, 10, 10), (3, 11, 19), (4, 5, 35), (5, 20, 30), (6, 31, 40), (7, 30, 99)], "rid long, tl long, th long")
    got = {r.rid: r.node for r in rows.select("rid", sketch_node(centers, F.col("tl"), F.col("th")).alias("node")).collect()}
    assert got == {1: -1, 2: 1, 3: -2, 4: 2, 5: 2, 6: -4, 7: 3}
    assert [r[0] for r in spark.range(9, 32).select(rank_in(centers, F.col("id"), True)).collect()] == [sum(c < x for c in centers) for x in range(9, 32)]


def test_visited_filter_equals_recursion(spark):
    r = random.Random(5)
    for n_real in (1, 3, 5, 7, 13, 15):
        size = 1
        while size < n_real:
            size = size * 2 + 1
        nodes = sketch_nodes(sorted(r.sample(range(100), n_real)) + [INF_T] * (size - n_real))
        for _ in range(60):
            a, b = sorted((r.randrange(-5, 105), r.randrange(-5, 105)))
            by_filter = {k for k, _, c, lo, hi, _ in nodes if a <= hi and b >= lo}
            assert by_filter == visited_by_recursion(nodes, a, b)


def test_exact_tree(spark):
    r = random.Random(6)
    data = [(i, t := r.randrange(200), t + r.choice([0, 0, 3, 40]), 1.0) for i in range(300)]
    rows = spark.createDataFrame(data, "rid long, tl long, th long, a double")
    placed, nodes = build_exact(rows)
    by = {k: (c, lo, hi) for k, _, c, lo, hi, _ in nodes}
    assert placed.count() == 300
    for x in placed.collect():
        c, lo, hi = by[x.node]
        assert x.tl <= c <= x.th and lo < x.tl and x.th < hi
    sizes = {r.node: r.n_subtree for r in node_table(bounds_of(placed, ["node"]), nodes, spark).collect()}
    assert sizes[1] == 300
    for k, n in sizes.items():
        assert sizes.get(2 * k, 0) <= n / 2 and sizes.get(2 * k + 1, 0) <= n / 2
    for q in ((0, 10), (50, 50), (-9, 999), (199, 260)):
        assert {k for k, (_, lo, hi) in by.items() if q[0] <= hi and q[1] >= lo} == visited_by_recursion(nodes, *q)


def test_bounded_exact_build_keeps_all(spark):
    rows = spark.createDataFrame([(i, i * 10, i * 10 + 1, 1.0) for i in range(64)], "rid long, tl long, th long, a double")
    placed, nodes = build_exact(rows, max_levels=2)
    assert placed.count() == 64 and sum(n[2] is None for n in nodes) == 4


def brute(x, y, q):
    return [i for i in range(len(x)) if q[0] <= x[i] <= q[1] and y[i] >= q[2]]


def test_priority_search_tree():
    x, y = np.array([10, 1, 2, 3, 4.0]), np.array([9, 1, 2, 3, 4.0])
    assert pst_query(pst_build(x, y), x, y, 3, 4, 0).tolist() == [3, 4]  # steering by stored points would lose both
    r = np.random.default_rng(2)
    for _ in range(200):
        n = int(r.integers(0, 40))
        x, y = r.integers(0, 12, n).astype(float), r.integers(0, 12, n).astype(float)
        q = (*sorted(r.integers(-1, 13, 2).tolist()), int(r.integers(-1, 13)))
        assert pst_query(pst_build(x, y), x, y, *q).tolist() == brute(x, y, q)


def test_heap_order_and_halves():
    r = np.random.default_rng(3)
    x, y = r.random(200), r.random(200)
    t = pst_build(x, y)
    for k in range(200):
        for side in ("left", "right"):
            if (c := t[side][k]) >= 0:
                assert y[t["at"][c]] <= y[t["at"][k]] and (x[t["at"][c]] <= t["split"][k]) == (side == "left")


def test_hilbert_is_a_walk(spark):
    n = 16
    code = {r.c: (r.x, r.y) for r in spark.range(n).select(F.col("id").alias("x")).join(spark.range(n).select(F.col("id").alias("y"))).select("x", "y", hilbert2(F.col("x"), F.col("y"), 4).alias("c")).collect()}
    assert sorted(code) == list(range(n * n))
    assert all(abs(code[k][0] - code[k + 1][0]) + abs(code[k][1] - code[k + 1][1]) == 1 for k in range(n * n - 1))


def test_dyadic_cover(spark):
    m = 4
    rows = spark.range(16).select(F.col("id").alias("s")).join(spark.range(16).select(F.col("id").alias("e")), F.expr("s <= e"))
    got = {}
    for r in dyadic_cells(rows.select("s", "e", F.col("s").alias("from"), F.col("e").alias("to")), F.col("s"), F.col("e"), m).collect():
        got.setdefault((r["from"], r["to"]), []).append(r)
    assert len(got) == 16 * 17 // 2
    for (s, e), cells in got.items():
        cover = sorted(x for c in cells for x in range(c.cell << (m - c.level), (c.cell + 1) << (m - c.level)))
        assert cover == list(range(s, e + 1)), (s, e, cells)
        assert all(sum(c.level == k for c in cells) <= 2 for k in range(m + 1))
        assert [c.cell << (m - c.level) <= s < (c.cell + 1) << (m - c.level) for c in cells] == [c.original for c in cells]


def test_search_trees_that_change():
    """Points come and go one by one; the tree answers as a scan does after every step."""
    r = random.Random(8)
    x, y = np.array([r.randrange(20) for _ in range(80)], float), np.array([r.randrange(30) for _ in range(80)], float)
    tree, there = pst_build(x[:30], y[:30]), set(range(30))
    for step in range(200):
        p = r.randrange(80)
        tree = pst_delete(tree, x, y, p) if p in there else pst_insert(tree, x, y, p)
        there ^= {p}
        lo = r.randrange(20)
        hi, least = lo + r.randrange(8), r.randrange(30)
        assert pst_query(tree, x, y, lo, hi, least).tolist() == sorted(i for i in there if lo <= x[i] <= hi and y[i] >= least), step
    for p in sorted(there):
        tree = pst_delete(tree, x, y, p)
    assert pst_query(tree, x, y, 0, 99, -1).tolist() == []
