"""Node structure of three parts: records sorted by A, and two priority search trees for the three-sided searches.

A priority search tree keeps at its root the point of largest y; the rest is halved by its median x, which is kept as
the split. The search is steered by the splits (the x of a stored point says nothing about where the halves part). The
arrays of the trees are stored beside the records' when the index is built, a row for each piece of a node.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.plans.center_tree import node_table
from tidelake.plans.composite import _tree
from tidelake.plans.zones import QUERY, ZonedIndex, bounds_of, pack, stack
from tidelake.storage import materialise

#: A node of more records is cut by A into pieces of this size, so no task holds an unbounded node.
PIECE = 8192


def pst_build(x: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
    """Arrays by tree node, level after level: ``at`` (index of the point), ``split`` (median x of the rest), ``left``, ``right`` (-1: none).

    All nodes of a level are made together: points stay sorted by x, in runs that belong to one node each.
    """
    n = len(x)
    at, left, right, split = np.empty(n, np.int64), np.full(n, -1), np.full(n, -1), np.full(n, np.nan)
    points = np.lexsort((np.arange(n), x))
    starts, node, used = np.zeros(1 if n else 0, np.int64), np.arange(1 if n else 0), 1 if n else 0
    while len(points):
        sizes = np.diff(np.r_[starts, len(points)])
        run = np.repeat(np.arange(len(starts)), sizes)
        best = np.maximum.reduceat(y[points], starts)
        tops = np.flatnonzero(y[points] == best[run])
        tops = tops[np.r_[True, run[tops][1:] != run[tops][:-1]]]  # the first of equals
        at[node] = points[tops]
        points, run, sizes = np.delete(points, tops), np.delete(run, tops), sizes - 1
        starts = np.cumsum(sizes) - sizes
        some = np.flatnonzero(sizes)
        split[node[some]] = x[points[starts[some] + (sizes[some] - 1) // 2]]
        low = x[points] <= split[node[run]]
        lows = np.bincount(run[low], minlength=len(sizes))[some]
        ends = starts[some] + sizes[some]
        cuts = starts[some] + lows
        kids_l, kids_r = used + np.arange(len(some)), np.full(len(some), -1)
        has_r = cuts < ends
        kids_r[has_r] = used + len(some) + np.arange(has_r.sum())
        left[node[some]], right[node[some]] = kids_l, kids_r
        used += len(some) + int(has_r.sum())
        order = np.argsort(np.r_[starts[some], cuts[has_r]], kind="stable")
        starts, node = np.r_[starts[some], cuts[has_r]][order], np.r_[kids_l, kids_r[has_r]][order]
    return {"at": at, "split": split, "left": left, "right": right}


def pst_query(tree: dict, x: np.ndarray, y: np.ndarray, x_lo: float, x_hi: float, y_lo: float) -> np.ndarray:
    """Points with x in [x_lo, x_hi] and y >= y_lo, level after level: nodes whose point lies too low end their branch."""
    out, todo = [], np.zeros(1 if len(tree["at"]) and tree["at"][0] >= 0 else 0, np.int64)
    while len(todo):
        p = tree["at"][todo]
        live = y[p] >= y_lo
        todo, p = todo[live], p[live]
        out.append(p[(x[p] >= x_lo) & (x[p] <= x_hi)])
        s, l, r = tree["split"][todo], tree["left"][todo], tree["right"][todo]
        todo = np.r_[l[(l >= 0) & (x_lo <= s)], r[(r >= 0) & (x_hi > s)]]
    return np.sort(np.concatenate(out)) if out else np.empty(0, np.int64)


def pst_insert(tree: dict, x: np.ndarray, y: np.ndarray, point: int) -> dict:
    """The tree with one more point of ``x`` and ``y``: on the way down the higher point stays and the lower one goes on, by the splits.

    A node without a split takes the x of the point that goes below it, which then belongs to its left side. Paths grow with uneven
    inserts; ``pst_build`` evens them out.
    """
    t = {k: v.copy() for k, v in tree.items()}

    def fresh(p: int) -> int:
        for k, v in (("at", p), ("split", np.nan), ("left", -1), ("right", -1)):
            t[k] = np.append(t[k], v)
        return len(t["at"]) - 1

    if not len(t["at"]) or t["at"][0] < 0:
        if len(t["at"]):
            t["at"][0] = point
        else:
            fresh(point)
        return t
    k = 0
    while True:
        if y[point] > y[t["at"][k]]:
            point, t["at"][k] = int(t["at"][k]), point
        if np.isnan(t["split"][k]):
            t["split"][k] = x[point]
        side = "left" if x[point] <= t["split"][k] else "right"
        if t[side][k] < 0:
            child = fresh(point)
            t[side][k] = child
            return t
        k = int(t[side][k])


def pst_delete(tree: dict, x: np.ndarray, y: np.ndarray, point: int) -> dict:
    """The tree without a point: it is found by the splits and the heap order, and the higher child moves up, again and again."""
    t = {k: v.copy() for k, v in tree.items()}
    todo = [(0, -1, "")] if len(t["at"]) and t["at"][0] >= 0 else []
    while todo:
        k, parent, side = todo.pop()
        if t["at"][k] == point:
            break
        if y[t["at"][k]] < y[point]:
            continue
        s = t["split"][k]
        go = "left" if x[point] <= s else "right"
        if t[go][k] >= 0:
            todo.append((int(t[go][k]), k, go))
    else:
        return t
    while True:
        kids = [(s, int(t[s][k])) for s in ("left", "right") if t[s][k] >= 0]
        if not kids:
            if parent >= 0:
                t[side][parent] = -1
            else:
                t["at"][k] = -1
            return t
        up_side, up = max(kids, key=lambda c: y[t["at"][c[1]]])
        t["at"][k] = t["at"][up]
        k, parent, side = up, k, up_side


_TREES = ("by_start", "by_end")
_PIECE = "node bigint, zone bigint, rid array<bigint>, tl array<bigint>, th array<bigint>, a array<double>, " + ", ".join(f"{t}_at array<int>, {t}_split array<double>, {t}_left array<int>, {t}_right array<int>" for t in _TREES)


def _make_piece(pdf: pd.DataFrame) -> pd.DataFrame:
    pdf = pdf.sort_values(["a", "tl", "rid"])
    col = {c: pdf[c].to_numpy() for c in ("rid", "tl", "th", "a")}
    row = {"node": pdf["node"].iloc[0], "zone": pdf["zone"].iloc[0], **{c: [v] for c, v in col.items()}}
    for name, y in (("by_start", -col["tl"]), ("by_end", col["th"])):
        for k, v in pst_build(col["a"], y).items():
            row[f"{name}_{k}"] = [v if k == "split" else v.astype(np.int32)]
    return pd.DataFrame(row)


def pieces_of(records: DataFrame) -> DataFrame:
    """A row for each piece: its records in order of A as arrays, and its two trees. A piece is bounded, so a task is."""
    return materialise(records.groupBy("node", "zone").applyInPandas(_make_piece, _PIECE), "pieces")


def probe(part: dict, case: int, q) -> np.ndarray:
    """Positions (in order of A) of the records of a piece that answer q (qtl, qth, qal, qah): the structure that the case calls for."""
    a, tl, th = part["a"], part["tl"], part["th"]
    qtl, qth, qal, qah = q
    if case == 3:
        return np.arange(np.searchsorted(a, qal, "left"), np.searchsorted(a, qah, "right"))
    if case == 1:
        return pst_query(part["by_start"], a, -tl, qal, qah, -qth)
    found = pst_query(part["by_end"], a, th, qal, qah, qtl)
    return found if case == 2 else found[tl[found] <= qth]


def _probe_pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            cell = lambda c, k=k, batch=batch: batch.column(c)[k].values.to_numpy(zero_copy_only=False)
            part = {c: cell(c) for c in ("rid", "tl", "th", "a")}
            part |= {t: {c: cell(f"{t}_{c}") for c in ("at", "split", "left", "right")} for t in _TREES}
            qid, rid = [], []
            for q in batch.column("asked")[k].as_py():
                found = part["rid"][probe(part, q["case"], (q["qtl"], q["qth"], q["qal"], q["qah"]))]
                qid.append(np.full(len(found), q["qid"], np.int32))
                rid.append(found)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(qid)), pa.array(np.concatenate(rid).astype(np.int64))], names=["qid", "rid"])


class TripleIndex(ZonedIndex):
    """The same center tree and levels; a piece is a stored row (``meta['pieces']``) that its three structures answer from."""

    def query_batch(self, queries: DataFrame, payload: list[str] | None = None) -> DataFrame:
        asked = self.found(queries).groupBy("node", "zone", (F.col("qid") % 64).alias("part")).agg(F.collect_list(F.struct(*QUERY, "case")).alias("asked"))
        hits = self.meta["pieces"].join(asked, ["node", "zone"]).drop("part").mapInArrow(_probe_pieces, "qid int, rid bigint")
        hits = self._alive(hits)
        return hits if not payload else hits.join(self.records.select("rid", *payload), "rid")

    def tables(self) -> list[DataFrame]:
        return [self.meta["pieces"], *super().tables()[1:]]

    def insert(self, rows: DataFrame) -> TripleIndex:
        """New records become pieces of their nodes, with trees of their own; stored pieces are not touched."""
        from tidelake.operators.updates import add_segment

        index, added = add_segment(self, rows)
        return replace(index, meta={**index.meta, "pieces": self.meta["pieces"].unionByName(pieces_of(added))})

    def delete(self, rids: DataFrame) -> TripleIndex:
        """Only pieces that hold a deleted record are built anew."""
        gone = rids.select("rid").distinct()
        touched = materialise(self.records.join(gone, "rid", "left_semi").select("node", "zone").distinct(), "touched")
        left = self.records.join(touched, ["node", "zone"], "left_semi").join(gone, "rid", "left_anti")
        pieces = self.meta["pieces"].join(touched, ["node", "zone"], "left_anti").unionByName(pieces_of(left))
        return replace(self, records=materialise(self.records.join(gone, "rid", "left_anti"), "records"), meta={**self.meta, "pieces": materialise(pieces, "pieces")})


def triple(rows: DataFrame, tree: str = "sketch", depth: int | None = None, piece: int = PIECE) -> TripleIndex:
    placed, nodes, centers = _tree(rows, tree, depth, piece)
    records = pack(placed, ["node", "a", "tl"], piece)
    levels = stack(bounds_of(records, ["node", "zone"]))
    return TripleIndex("triple", records, levels, node_table(levels[-1].table, nodes, rows.sparkSession), meta={"centers": centers, "node_rows": nodes, "capacity": piece, "pieces": pieces_of(records)})

