"""N-gram Jaccard join: exact classes of documents whose shingle sets overlap by a given share.

Method. The shingles of a set are hashed into groups and the group counts make the set a point. Points are
indexed in an R-tree whose nodes keep the largest count of each coordinate; the summed coordinate minima of a
point and a node (or of two points) bound the overlap from above, and pairs that survive are verified on
the sets themselves.

Distribution. One R-tree over all points cannot be one task and prunes badly in so many dimensions, so a forest is built:
shingles are put in one order, those of thinly filled hash groups of the whole corpus first, and a set's first
n - ceil(t n) + 1 shingles are its keys. Linked sets have a key in common (exact), and shingles of passages that many
documents share come last, so they seldom are keys. At its place in the order a key tells how many shingles are left, and so which
sizes a partner can have; the sets of a key are cut where no such range reaches the next size. The points (not the texts) of the
sets of such a stretch meet in an R-tree of their own; stretches with the same sets need one tree. Pairs whose bound reaches the share join their sets to a
neighbourhood, of which each tree reports a spanning forest only. Texts are read for the neighbourhoods alone, each text
once, and verified there, again through an R-tree; a pair already in one class is not verified again, so a group of
copies costs in proportion to its size and never yields its pairs.

Very large groups. A tree of more than ``bucket_rows`` points is not built at this stage: its sets are one neighbourhood.
A neighbourhood beyond ``block_shingles`` is verified in blocks, the first of which meets all the others. Sets whose
classes still differ then meet once more as points, and only texts with a surviving partner go to the pair of blocks
where that partner lies. Nothing is dropped, capped or sampled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidelake.llm.common import P, components, discard, materialise
from tidelake.llm.shingles import batches_of, sequences, shingle_sets

BLOCK_SHINGLES = 4_000_000
BUCKET_ROWS = 8192
#: Hash groups whose counts over the corpus order the shingles: a fixed number, so what the driver gathers is bounded.
GROUPS = 1 << 18
_SHIFT = np.uint64(64 - 18)
_REST = np.uint64((1 << 46) - 1)
#: Coordinates of a point in the trees; a pair that they leave is held against finer counts.
DIMENSIONS = 128
_AXIS = np.uint64(64 - 7)
FANOUT = 32


def places(order: np.ndarray) -> np.ndarray:
    """The place of each hash group when the groups are sorted by their counts over the corpus, rarest first."""
    out = np.empty(GROUPS, np.uint64)
    out[np.argsort(order, kind="stable")] = np.arange(GROUPS, dtype=np.uint64)
    return out


def prefix_keys(seq: np.ndarray, place: np.ndarray, num: int, den: int) -> np.ndarray:
    """The first n - ceil(n * num / den) + 1 distinct shingles in the global order (rarest group first, then by hash), each
    renamed by its group's place, which keeps them distinct.

    Linked sets share at least ceil(num / den * larger size) shingles, so their prefixes under one order share one.
    """
    s = np.unique((place[(seq >> _SHIFT).astype(np.int64)] << np.uint64(46)) | (seq & _REST))
    n = len(s)
    return s[: n + num * n // -den + 1].view(np.int64) if n else s.view(np.int64)


def size_caps(n: int, keys: int, num: int, den: int) -> np.ndarray:
    """For each of a set's first keys, the largest size of a set that can link with it if no key before is common: what is left of
    the set from that key on is all that the two can share."""
    return (n - np.arange(keys, dtype=np.int64)) * (num + den) // num - n


def set_hash(s: np.ndarray) -> np.int64:
    return np.uint64(xxhash.xxh3_64_intdigest(s.tobytes())).view(np.int64)


_KINDS = {1: np.uint8, 2: np.uint16, 4: np.uint32}


def pack_point(s: np.ndarray) -> bytes:
    """Counts of the shingles by group, in groups so many that about two shingles share one, however large the set is (2^16 at
    most). The first byte is the width of a count: the narrowest of 1, 2 or 4 bytes that holds the largest."""
    bits = min(max((len(s) // 2).bit_length(), 7), 16)
    c = np.bincount((s >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits)
    top = int(c.max())
    width = 1 if top < 1 << 8 else 2 if top < 1 << 16 else 4
    return bytes([width]) + c.astype(_KINDS[width]).tobytes()


def unpack_point(packed: bytes) -> np.ndarray:
    return np.frombuffer(packed, _KINDS[packed[0]], offset=1).astype(np.int32)


def folded(point: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """The point in fewer groups: groups are prefixes of the hash, so neighbours add up."""
    return point.reshape(dimensions, -1).sum(1, dtype=np.int32) if len(point) > dimensions else point


def bound(a: np.ndarray, b: np.ndarray) -> int:
    """Summed coordinate minima in the finest groups that both points have: no overlap is larger."""
    d = min(len(a), len(b))
    return int(np.minimum(folded(a, d), folded(b, d)).sum())


def coarse_points(sets: list[np.ndarray]) -> np.ndarray:
    return np.stack([np.bincount((s >> _AXIS).astype(np.int64), minlength=DIMENSIONS) for s in sets]).astype(np.int32)


_SIGNED = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("h", pa.int64()), ("point", pa.binary()), ("sketch", pa.bool_())])


def _sign(width: int):
    """doc_id, text to rows (doc_id, n, h, point): size, hash and counts of the set (null for the empty set), and to rows
    (group, count, null, null, true) of the task's shingles by group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(GROUPS, np.int64)
        for batch in batches:
            for part in batches_of(batch, 1):
                sets = shingle_sets(part.column(1), width)
                every = (np.concatenate(sets) >> _SHIFT).astype(np.int64)
                counts += np.bincount(every, minlength=GROUPS)
                some = [s if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays([
                    part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([None if s is None else set_hash(s) for s in some], pa.int64()),
                    pa.array([None if s is None else pack_point(s) for s in some], pa.binary()), pa.array([False] * len(sets))], schema=_SIGNED)
        found = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(found), pa.array(counts[found]), pa.nulls(len(found), pa.int64()), pa.nulls(len(found), pa.binary()), pa.array(np.ones(len(found), bool))], schema=_SIGNED)

    return run


def _keys(width: int, num: int, den: int, place, remembered: int = 200_000):
    """text to rows (key, h, n, cap); the keys of a set that the task has lately written are not written again, which is the map-side
    combine of exact copies."""
    schema = pa.schema([("key", pa.int64()), ("h", pa.int64()), ("n", pa.int64()), ("cap", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            for part in batches_of(batch, 0):
                keys, caps, owners, sizes = [], [], [], []
                for seq in sequences(part.column(0), width):
                    if not len(seq) or (h := int(set_hash(s := np.unique(seq)))) in seen:
                        continue
                    if len(seen) >= remembered:
                        seen.clear()
                    seen.add(h)
                    keys.append(prefix_keys(s, place.value, num, den))
                    caps.append(size_caps(len(s), len(keys[-1]), num, den))
                    owners.append(h)
                    sizes.append(len(s))
                if keys:
                    each = [len(k) for k in keys]
                    yield pa.RecordBatch.from_arrays([
                        pa.array(np.concatenate(keys)), pa.array(np.repeat(np.array(owners, np.int64), each)),
                        pa.array(np.repeat(np.array(sizes, np.int64), each)), pa.array(np.concatenate(caps))], schema=schema)

    return run


class CountRTree:
    """Static R-tree over count vectors. Entries are put in order of size and, within slabs of it, of their counts, so that
    leaves hold alike points; a node keeps the largest count of each coordinate and the range of sizes below it."""

    def __init__(self, n: np.ndarray, points: np.ndarray, fanout: int = FANOUT):
        slab = np.empty(len(n), np.int64)
        slab[np.argsort(n, kind="stable")] = np.arange(len(n)) // (fanout * fanout)
        axes = np.argsort(-points.astype(np.float64).var(axis=0))[:4]  # the coordinates that tell most
        self.rank = np.lexsort((n, *(points[:, a] for a in axes[::-1]), slab))
        self.n, self.points, self.fanout = n[self.rank], points[self.rank], fanout
        self.levels = [(self.points, self.n, self.n)]
        while len(self.levels[-1][1]) > fanout:
            top, low, high = self.levels[-1]
            at = np.arange(0, len(low), fanout)
            self.levels.append((np.maximum.reduceat(top, at, axis=0), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at)))

    def candidates(self, i: int, num: int, den: int, wanted: np.ndarray) -> np.ndarray:
        """Entries marked in ``wanted`` whose overlap with entry ``i`` can reach the share; both in the tree's order."""
        x, n = self.points[i], self.n[i]
        at = np.arange(len(self.levels[-1][1]))
        for depth in range(len(self.levels) - 1, -1, -1):
            top, low, high = self.levels[depth]
            if depth == 0:
                at = at[wanted[at]]
            at = at[(low[at] * num <= n * den) & (high[at] * den >= n * num)]
            if len(at):  # the least size below a node asks for the least overlap
                at = at[np.minimum(top[at], x).sum(1) * (num + den) >= num * (n + low[at])]
            if depth and len(at):
                at = (at[:, None] * self.fanout + np.arange(self.fanout)).ravel()
                at = at[at < len(self.levels[depth - 1][1])]
        return at


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    if len(a) > len(b):
        a, b = b, a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int((b[at] == a).sum())


def spanning_pairs(n: np.ndarray, points: np.ndarray, label: np.ndarray, num: int, den: int, linked) -> list[tuple[int, int]]:
    """Pairs that join the classes in ``label`` as far as pairs for which ``linked(a, b)`` holds join them, among those whose bound in
    the tree reaches the share. A pair of one class is not looked at."""
    tree, out = CountRTree(n, points), []
    lab = label[tree.rank].copy()
    after = np.ones(len(n), bool)
    for i in range(len(n)):
        after[i] = False
        wanted = after & (lab != lab[i])
        if not wanted.any():
            continue
        found = tree.candidates(i, num, den, wanted)
        a = int(tree.rank[i])
        while len(found):
            b = int(tree.rank[found[0]])
            if linked(a, b):
                out.append((a, b))
                lab[lab == lab[found[0]]] = lab[i]
                found = found[lab[found] != lab[i]]
            else:
                found = found[1:]
    return out


def _reaches(fine: list[np.ndarray], n: np.ndarray, num: int, den: int):
    """Whether the finest bound of two points reaches the share."""
    return lambda a, b: bound(fine[a], fine[b]) * (num + den) >= num * int(n[a] + n[b])


def _runs(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...]) -> Iterator[tuple[tuple, list[dict]]]:
    """The rows of sorted batches by runs of equal ``keys``."""
    now, rows = None, []
    for batch in batches:
        for row in batch.to_pylist():
            if (k := tuple(row[c] for c in keys)) != now:
                if rows:
                    yield now, rows
                now, rows = k, []
            rows.append(row)
    if rows:
        yield now, rows


_PAIR = pa.schema([("src", pa.int64()), ("dst", pa.int64())])


def _pairs(found: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist([{"src": a, "dst": b} for a, b in found], schema=_PAIR)


def _bound_forest(num: int, den: int):
    """key, n, h, point (sorted by key) to the pairs that span what the bounds of each key's tree connect."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple[int, int]] = []
        for _, rows in _runs(batches, ("key",)):
            n, fine = np.array([r["n"] for r in rows]), [unpack_point(r["point"]) for r in rows]
            points = np.stack([folded(p) for p in fine])
            out += [(rows[a]["h"], rows[b]["h"]) for a, b in spanning_pairs(n, points, np.arange(len(rows)), num, den, _reaches(fine, n, num, den))]
            if len(out) > 10_000:
                yield _pairs(out)
                out = []
        if out:
            yield _pairs(out)

    return run


def _verify(width: int, num: int, den: int):
    """nb, task, h, label, text (sorted by nb and task) to links that span the classes of each task."""

    def solve(group: dict) -> list[tuple[int, int]]:
        hs, sets = list(group), [s for _, s in group.values()]
        _, label = np.unique(np.array([v[0] for v in group.values()]), return_inverse=True)

        def linked(a: int, b: int) -> bool:
            inter = overlap(sets[a], sets[b])
            return den * inter >= num * (len(sets[a]) + len(sets[b]) - inter)

        return [(hs[a], hs[b]) for a, b in spanning_pairs(np.array([len(s) for s in sets]), coarse_points(sets), label, num, den, linked)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, group = None, {}
        for batch in batches:
            for part in batches_of(batch, batch.schema.get_field_index("text")):
                d = {c: part.column(c).to_pylist() for c in ("nb", "task", "h", "label")}
                out: list[tuple[int, int]] = []
                for nb, task, h, label, s in zip(*d.values(), shingle_sets(part.column("text"), width), strict=True):
                    if (nb, task) != now:
                        out += solve(group) if len(group) > 1 else []
                        now, group = (nb, task), {}
                    if len(s) and set_hash(s) == h:  # rows of one id may have other texts
                        group[h] = (label, s)
                if out:
                    yield _pairs(out)
        if len(group) > 1 and (out := solve(group)):
            yield _pairs(out)

    return run


def _links(rows: DataFrame, width: int, num: int, den: int) -> DataFrame:
    """rows: nb, task, h, label, text; each (nb, task) is one bounded R-tree."""
    dealt = rows.repartition("nb", "task").sortWithinPartitions("nb", "task")
    return dealt.mapInArrow(_verify(width, num, den), "src long, dst long")


def _buckets(keyed: DataFrame) -> DataFrame:
    """key, h, m, lo of the sets that can link at a key, one key for those with the same sets; m: how many, lo: the least of them.

    Two sets can link at their first common key only if the size of each is at most the other's ``cap`` there, that is if their [n, cap]
    meet. A key's sets fall into the stretches of sizes that these intervals cover without a gap; each is a bucket of its own,
    and a set that is alone in its stretch has no partner at this key.
    """
    w = W.partitionBy("key").orderBy("n", "h")
    begins = F.when(F.col("n") <= F.max("cap").over(w.rowsBetween(W.unboundedPreceding, -1)), 0).otherwise(1)
    once = keyed.select("*", F.lag("h").over(w).alias("last"), begins.alias("begins")).where("last is null or last <> h")
    alone = (F.col("begins") == 1) & (F.coalesce(F.lead("begins").over(w), F.lit(1)) == 1)
    stretch = F.sum("begins").over(w.rowsBetween(W.unboundedPreceding, W.currentRow))
    rows = once.select("key", "h", alone.alias("alone"), stretch.alias("stretch")).where("not alone")
    rows = materialise(rows.select(F.xxhash64("key", "stretch").alias("key"), "h"), "shared")
    half = F.lit(0xFFFFFFFF)
    sets = rows.groupBy("key").agg(
        F.min("h").alias("lo"), F.max("h").alias("hi"), F.count("*").alias("m"), F.sum(F.col("h").bitwiseAND(half)).alias("s"), F.sum(F.shiftrightunsigned("h", 32)).alias("t"))
    one = sets.groupBy("lo", "hi", "m", "s", "t").agg(F.min("key").alias("key"))
    return materialise(rows.join(one.select("key", "m", "lo"), "key"), "buckets")


def ngram_jaccard_classes(docs: DataFrame, width: int = 5, share: tuple[int, int] = (80, 100), id_col: str = "doc_id", text_col: str = "text", block_shingles: int = BLOCK_SHINGLES, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """One row per input row: ``doc_id``, ``n_shingles``, ``component_id``, ``set_hash``, ``class_hash``.

    Two documents link when ``den * |A ∩ B| >= num * |A ∪ B|`` for their sets of distinct ``width``-word shingles;
    ``component_id`` is the smallest id reachable by links. Null and empty texts have size 0 and link with nothing
    (component: their own id); repeated rows are copies of each other; rows with a null id keep it, take part in no
    link, and have a null component; an empty table gives an empty result. Sets are told apart by a 64-bit hash.
    ``class_hash`` names the class itself: rows of one id may hold texts of several classes. It is null without words.
    """
    num, den = share
    base = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    signed = materialise(base.mapInArrow(_sign(width), "doc_id long, n long, h long, point binary, sketch boolean"), "sets")
    order = np.zeros(GROUPS, np.int64)
    for g, c in signed.where("sketch").groupBy("doc_id").agg(F.sum("n")).collect():  # GROUPS rows at most
        order[g] = c
    place = docs.sparkSession.sparkContext.broadcast(places(order))
    signed = signed.where("not sketch").drop("sketch")
    reps = signed.where("h is not null and doc_id is not null").groupBy("h").agg(F.min("doc_id").alias("rep"), F.max("n").alias("n"), F.max("point").alias("point"))
    reps = materialise(reps, "reps")

    keyed = materialise(base.where("doc_id is not null").select("text").mapInArrow(_keys(width, num, den, place), "key long, h long, n long, cap long"), "keys")
    buckets = _buckets(keyed)
    discard(keyed)
    trees = buckets.where(F.col("m") <= bucket_rows).join(reps, "h").select("key", "n", "h", "point")
    forest = trees.repartition("key").sortWithinPartitions("key", "n", "h").mapInArrow(_bound_forest(num, den), "src long, dst long")
    wholes = buckets.where(F.col("m") > bucket_rows).where("h <> lo").select(F.col("h").alias("src"), F.col("lo").alias("dst"))
    near = components(forest.unionAll(wholes)).withColumnsRenamed({"node": "h", "comp": "nb"})

    members = near.join(reps.drop("point"), "h")
    sizes = members.groupBy("nb").agg(F.ceil(F.sum("n") / block_shingles).cast("int").alias("blocks"))
    members = materialise(members.join(sizes, "nb").select("nb", "h", "rep", "blocks", F.pmod(F.xxhash64("h"), F.col("blocks")).cast("int").alias("block")), "members")
    # block 0 meets every block; a neighbourhood of one block is done with that
    first = members.withColumn("task", F.explode(F.when(F.col("block") == 0, F.sequence(F.lit(0), F.col("blocks") - 1)).otherwise(F.array("block"))))
    first = first.select("nb", F.col("task").cast("string").alias("task"), "h", F.col("h").alias("label"), "rep")
    links = materialise(_links(_texts(base, first), width, num, den), "links")
    wide = members.where("blocks > 1")
    if not wide.isEmpty():
        links = links.unionAll(_rest(base, wide, buckets, reps, links, width, num, den, bucket_rows))
    comp = components(links)

    # the smallest document of each class, copies included
    low = comp.withColumnRenamed("node", "h").join(reps.select("h", "rep"), "h")
    low = low.join(low.groupBy("comp").agg(F.min("rep").alias("component")), "comp").select("h", "component", "comp")
    # written, so that the join below is of two plain exchanges, whose hot keys adaptive execution splits
    label = materialise(reps.select("h", "rep").join(low, "h", "left").select("h", F.coalesce("component", "rep").alias("component"), F.coalesce("comp", "h").alias("class")), "labels")
    known = F.col("doc_id").isNotNull()
    return signed.select("doc_id", "n", "h").join(label, "h", "left").select(
        "doc_id", F.col("n").alias("n_shingles"), F.when(known, F.coalesce("component", "doc_id")).alias("component_id"),
        F.col("h").alias("set_hash"), F.when(known, F.col("class")).alias("class_hash"))


def _with_hash(width: int, at: int):
    """Rows with the hash of their text's set behind the other columns."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batches_of(batch, at):
                found = [set_hash(s) if len(s) else None for s in shingle_sets(part.column(at), width)]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(found, pa.int64())], names=[*part.schema.names, P + "h"])

    return run


def one_per_class(docs: DataFrame, width: int = 5, share: tuple[int, int] = (80, 100), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each class of near copies: of the smallest id, and of its sets in that class the smallest hash.

    Rows are told apart by id and text, so an id with texts of several classes keeps a row for each of them that it leads.
    Rows with a null id, and without words, belong to no class and stay, repeated or not. All columns are kept.
    """
    classes = ngram_jaccard_classes(docs, width, share, id_col, text_col)
    keep = classes.where("class_hash is not null").groupBy("class_hash").agg(F.min(F.struct("doc_id", "set_hash")).alias("k"))
    keep = keep.select(F.col("k.doc_id").alias(P + "id"), F.col("k.set_hash").alias(P + "kept"))
    there = F.col(id_col).isNotNull() & F.coalesce(F.col(text_col).cast("string").rlike(r"[^\x20\x09-\x0D]"), F.lit(False))
    schema = T.StructType([*docs.schema.fields, T.StructField(P + "h", T.LongType())])
    hashed = docs.where(there).mapInArrow(_with_hash(width, docs.columns.index(text_col)), schema)
    same = hashed.join(keep, (F.col(id_col).cast("long") == F.col(P + "id")) & (F.col(P + "h") == F.col(P + "kept")))
    return same.dropDuplicates([P + "id", P + "h"]).select(*docs.columns).unionAll(docs.where(~there))


def _texts(base: DataFrame, rows: DataFrame) -> DataFrame:
    """rows (nb, task, h, label, rep) with the text of the document ``rep``. Texts are dealt by id at every size of the input, and
    not sorted."""
    return base.join(rows.hint("shuffle_hash"), base["doc_id"] == rows["rep"]).select("nb", "task", "h", "label", "text")


def _partners(num: int, den: int):
    """key, task, nb, h, label, n, point, block (sorted by key and task) to (nb, task, h): the pairs of blocks in which a set
    has a partner of another class whose bound reaches the share."""
    schema = pa.schema([("nb", pa.int64()), ("task", pa.string()), ("h", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in _runs(batches, ("key", "task")):
            n, fine = np.array([r["n"] for r in rows]), [unpack_point(r["point"]) for r in rows]
            tree, reaches = CountRTree(n, np.stack([folded(p) for p in fine])), _reaches(fine, n, num, den)
            rows, at = [rows[i] for i in tree.rank], tree.rank
            _, lab = np.unique(np.array([r["label"] for r in rows]), return_inverse=True)
            out = set()
            for i, r in enumerate(rows):
                for b in {rows[j]["block"] for j in tree.candidates(i, num, den, lab != lab[i]) if reaches(at[i], at[j])}:
                    out.add((r["nb"], f"{min(b, r['block'])}-{max(b, r['block'])}", r["h"]))
            if out:
                yield pa.RecordBatch.from_pylist([dict(zip(schema.names, x, strict=True)) for x in out], schema=schema)

    return run


def _rest(base: DataFrame, wide: DataFrame, buckets: DataFrame, reps: DataFrame, links: DataFrame, width: int, num: int, den: int, bucket_rows: int) -> DataFrame:
    """Links of neighbourhoods of several blocks that their first block did not show. Points meet by key once more, those of
    one class never; a key of more than ``bucket_rows`` sets is dealt to pairs of parts."""
    comp = components(links).withColumnsRenamed({"node": "h", "comp": "label"})
    state = materialise(wide.join(comp, "h", "left").select("nb", "h", "rep", "block", F.coalesce("label", "h").alias("label")), "state")
    met = buckets.join(state, "h")
    open_keys = met.groupBy("key").agg(F.min("label").alias("a"), F.max("label").alias("b")).where("a < b").select("key")
    parts = F.ceil(F.col("m") / bucket_rows).cast("int")
    own = F.pmod(F.xxhash64("h", F.lit(1)), parts).cast("int")
    tasks = F.transform(F.sequence(F.lit(0), parts - 1), lambda p: F.concat_ws("-", F.least(p, own).cast("string"), F.greatest(p, own).cast("string")))
    points = met.join(open_keys, "key").join(reps.select("h", "n", "point"), "h").select("key", F.explode(tasks).alias("task"), "nb", "h", "label", "n", "point", "block")
    found = points.repartition("key", "task").sortWithinPartitions("key", "task").mapInArrow(_partners(num, den), "nb long, task string, h long").distinct()
    rows = found.join(state.select("h", "label", "rep"), "h").select("nb", "task", "h", "label", "rep")
    return materialise(_links(_texts(base, rows), width, num, den), "links")
