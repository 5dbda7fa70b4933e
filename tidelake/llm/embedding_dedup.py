"""Near-duplicate vectors: spherical k-means cells, blocked cosine products within cells, one representative of each group.

Equal vectors are one vector with a count first. Centroids are fitted on a bounded sample; every vector then goes to its
nearest cell and, as a guest, to cells whose centroid is nearly as near: linked vectors differ by at most a chord, and one of
the two is no farther than half of it, along the line between the two centroids, from where both cells are equally near. So
one end looks into the other's cell and no pair is missed, however the vectors lie; a ``margin`` of so many standard deviations
of a random direction looks less far and may miss pairs. Members meet members and guests of their cell; a pair seen from both
sides counts in one cell. Members beyond ``block`` rows and guests beyond four times that are cut into blocks; a pair of blocks is
compared by tiles of half a block, so that pairs of a group in which all link are held for one pair of tiles at a time.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.llm.common import components, materialise

#: Bounds: vectors that the centroids are fitted on, centroids, members of a block.
SAMPLE, MAX_CELLS, BLOCK = 20_000, 4096, 4096
CELL_ROWS, ROUNDS = 2500, 12


def unit(x: np.ndarray) -> np.ndarray:
    """Rows scaled to length 1 without overflow."""
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = ROUNDS, seed: int = 5) -> np.ndarray:
    """Unit centroids of the rows of ``x`` (unit vectors); an emptied cell takes the row farthest from its centroid."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(rounds):
        sims = x @ c.T
        home = sims.argmax(1)
        new = np.zeros_like(c)
        np.add.at(new, home, x)
        size = np.sqrt((new * new).sum(1))
        for j in np.flatnonzero(size < 1e-9):
            new[j], size[j] = x[sims.max(1).argmin()], 1.0
        c = new / size[:, None]
    return c


def _matrix(column: pa.Array, d: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, d)


_CELL = "cell int, home int, probes array<int>, id long, count long, v array<double>"


def _assign(broadcast, d: int, share: float, margin: float | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = broadcast.value
        gap = np.sqrt(np.maximum(0, 2 - 2 * c @ c.T)) * np.sqrt(2 - 2 * share) * (0.5 if margin is None else min(1.0, margin / np.sqrt(d))) + 1e-9
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                x = unit(_matrix(part.column("v"), d))
                sims = x @ c.T
                home = sims.argmax(1)
                near = sims[np.arange(len(x)), home][:, None] - sims <= gap[home]
                near[np.arange(len(x)), home] = True
                row, cell = np.nonzero(near)
                probes = pa.array([np.flatnonzero(n).astype(np.int32) for n in near], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(cell.astype(np.int32)), pa.array(home[row].astype(np.int32)), probes.take(pa.array(row)), part.column("id").take(pa.array(row)), part.column("count").take(pa.array(row)), pa.FixedSizeListArray.from_arrays(pa.array(x[row].ravel()), d).cast(pa.list_(pa.float64()))],
                    names=["cell", "home", "probes", "id", "count", "v"])

    return run


def _hits(x: np.ndarray, y: np.ndarray, share: float) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j) with x[i] . y[j] >= share: products in single precision, those near the bound again in double."""
    rows, cols = [], []
    y32 = y.astype(np.float32).T
    for s in range(0, len(x), 512):
        p = x[s : s + 512].astype(np.float32) @ y32
        i, j = np.nonzero(p >= share - 1e-5)
        v = p[i, j]
        close = np.flatnonzero(v < share + 1e-5)
        keep = np.ones(len(i), bool)
        for c in range(0, len(close), 50_000):
            k = close[c : c + 50_000]
            keep[k] = np.einsum("ij,ij->i", x[s + i[k]], y[j[k]]) >= share
        rows.append((i[keep] + s).astype(np.int32))
        cols.append(j[keep].astype(np.int32))
    return (np.concatenate(rows), np.concatenate(cols)) if rows else (np.empty(0, np.int32),) * 2


def _block_links(cell: int, same: bool, left: dict, right: dict, share: float):
    """Links of two blocks of a cell (or of one with itself): ids, links each counts here, smallest id of its local group.

    Guests meet members only. A pair of two homes that both cells see counts in the smaller home.
    """
    n, m = len(left["id"]), len(right["id"])
    own_l, own_r = left["home"] == cell, right["home"] == cell
    parts = []
    for rows, cols in ((np.flatnonzero(own_l), np.arange(m)), (np.flatnonzero(~own_l), np.flatnonzero(own_r))):
        if same and len(rows) and not own_l[rows[0]]:
            continue  # the same pairs as members by guests
        if len(rows) and len(cols):
            i, j = _hits(left["v"][rows], right["v"][cols], share)
            parts.append((rows[i], cols[j]))
    i, j = (np.concatenate([p[k] for p in parts]) if parts else np.empty(0, np.int64) for k in (0, 1))
    if same:  # once for each pair
        once = (i < j) | ~own_r[j]
        i, j = i[once], j[once]
    ids = left["id"] if same else np.concatenate([left["id"], right["id"]])
    links, label = np.zeros(len(ids), np.int64), ids.copy()
    if not len(i):
        return ids, links, label
    counted = own_l[i] & own_r[j]
    for k in np.flatnonzero(~counted & (own_l[i] | own_r[j])):
        host, guest = (left["probes"][i[k]], right["home"][j[k]]) if own_l[i[k]] else (right["probes"][j[k]], left["home"][i[k]])
        counted[k] = cell < guest or guest not in host
    jj = j if same else j + n
    c = counted
    links += np.bincount(i[c], right["count"][j[c]], len(ids)).astype(np.int64) + np.bincount(jj[c], left["count"][i[c]], len(ids)).astype(np.int64)
    while True:
        low = np.minimum(label[i], label[jj])
        if (low == label[i]).all() and (low == label[jj]).all():
            return ids, links, label
        np.minimum.at(label, i, low)
        np.minimum.at(label, jj, low)


def _tiles(side: dict, rows: int) -> list[dict]:
    return [{k: v[s : s + rows] for k, v in side.items()} for s in range(0, len(side["id"]), rows)]


def _compare(d: int, share: float, tile: int):
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("links", pa.int64())])

    def solve(key, parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(parts).combine_chunks()
        block, a, b = t["block"].to_numpy(), *key[1:]

        def side(k):
            rows = t.filter(pa.array(block == k))
            return {"id": rows["id"].to_numpy(), "home": rows["home"].to_numpy(), "count": rows["count"].to_numpy(), "probes": [frozenset(p) for p in rows["probes"].to_pylist()], "v": _matrix(rows["v"].combine_chunks() if rows["v"].num_chunks != 1 else rows["v"].chunk(0), d)}

        lefts = _tiles(side(a), tile)
        rights = lefts if a == b else _tiles(side(b), tile)
        for p, left in enumerate(lefts):
            for right in rights[p:] if a == b else rights:
                ids, links, low = _block_links(key[0], left is right, left, right, share)
                some = (links > 0) | (low != ids)
                yield pa.RecordBatch.from_arrays([pa.array(ids[some]), pa.array(low[some]), pa.array(links[some])], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, parts = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            k = np.stack([batch.column(c).to_numpy() for c in ("cell", "a", "b")])
            cuts = [0, *(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(0)) + 1), batch.num_rows]
            for s, e in zip(cuts, cuts[1:]):  # noqa: B905
                now = tuple(int(x) for x in k[:, s])
                if now != key and parts:
                    yield from solve(key, parts)
                    parts = []
                key = now
                parts.append(batch.slice(s, e - s))
        if parts:
            yield from solve(key, parts)

    return run


def near_vectors(vectors: DataFrame, share: float = 0.95, id_col: str = "vec_id", vec_col: str = "embedding", margin: float | None = None, cell_rows: int = CELL_ROWS, block: int = BLOCK) -> DataFrame:
    """One row per input row: ``vec_id``, ``n_links``, ``component_id``, ``kept``.

    Vectors that are null, empty, zero or hold null or non-finite components link with nothing; vectors of different
    lengths never link. Equal vectors link with each other, repeated ids included. Rows with a null id take no part
    (component null, kept). An empty table gives an empty result.
    """
    v = F.col("v")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v"))
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    usable = F.col("vec_id").isNotNull() & v.isNotNull() & (F.size(v) > 0) & ~F.coalesce(bad, F.lit(True)) & F.exists(v, lambda x: x != 0)
    h = F.struct(F.xxhash64(v), F.hash(v), F.size(v).alias("d"))
    known = rows.select("vec_id", F.when(usable, h).alias("h"), "v")
    groups = materialise(known.where("h is not null").groupBy("h").agg(F.min("vec_id").alias("id"), F.count("*").alias("count"), F.first("v").alias("v")), "vectors")
    parts = None
    for d, n in ((r[0], r[1]) for r in groups.groupBy("h.d").count().orderBy("d").collect()):
        part = _search(groups.where(F.col("h.d") == d).select("id", "count", "v"), d, n, share, margin, cell_rows, block)
        parts = part if parts is None else parts.unionAll(part)
    slim = known.select("vec_id", "h")
    if parts is None:
        return slim.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    found = materialise(parts, "links")
    comp = components(found.where("src != dst"))
    links = found.groupBy(F.col("src").alias("id")).agg(F.sum("links").alias("links"))
    # written, so that the join below is of two plain exchanges, whose hot keys adaptive execution splits
    of = groups.select("h", "id", "count").join(links, "id", "left").join(comp.withColumnRenamed("node", "id"), "id", "left").select("h", (F.coalesce("links", F.lit(0)) + F.col("count") - 1).alias("links"), F.coalesce("comp", "id").alias("comp"))
    of = materialise(of, "groups")
    out = slim.join(of, "h", "left").select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.when(F.col("vec_id").isNotNull(), F.coalesce("comp", "vec_id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def _search(groups: DataFrame, d: int, n: int, share: float, margin: float | None, cell_rows: int, block: int) -> DataFrame:
    k = max(1, min(MAX_CELLS, -(-n // cell_rows)))
    sample = groups.select("v") if n <= SAMPLE else groups.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < int((1 << 30) * SAMPLE / n)).select("v").limit(2 * SAMPLE)
    x = unit(np.array([r[0] for r in sample.collect()], np.float64).reshape(-1, d))
    b = groups.sparkSession.sparkContext.broadcast(spherical_kmeans(x, k) if len(x) else np.eye(1, d))  # at most MAX_CELLS centroids
    # shares that round up to the bound in another order of summation stay in: the products are exact to 1e-15
    cells = groups.mapInArrow(_assign(b, d, share, margin), _CELL)
    cells = materialise(cells, "cells")
    # guests meet members only, so their blocks are paired with blocks of members alone; guests of a cell without members meet none
    member, blocks = F.col("home") == F.col("cell"), lambda n, rows: F.ceil(n / rows).cast("int")
    size = cells.groupBy("cell").agg(blocks(F.count_if(member), block).alias("own"), blocks(F.count_if(~member), 4 * block).alias("others")).where("own > 0")  # at most MAX_CELLS rows
    i, h = F.col("block"), F.xxhash64("id")
    dealt_to = F.when(member, F.pmod(h, F.col("own"))).otherwise(F.col("own") + F.pmod(h, F.greatest("others", F.lit(1)))).cast("int")
    last = F.when(member, F.col("own") + F.col("others") - 1).otherwise(F.col("own") - 1)
    tasks = cells.join(F.broadcast(size), "cell").withColumn("block", dealt_to).withColumn("t", F.explode(F.transform(F.sequence(F.lit(0), last), lambda j: F.struct(F.least(i, j).alias("a"), F.greatest(i, j).alias("b")))))
    dealt = tasks.select("cell", "t.a", "t.b", "block", "home", "probes", "id", "count", "v").repartition("cell", "a", "b").sortWithinPartitions("cell", "a", "b")
    return dealt.mapInArrow(_compare(d, share, max(1, block // 2)), "src long, dst long, links long")
