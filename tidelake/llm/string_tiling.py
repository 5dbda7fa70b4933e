"""Benchmark decontamination by greedy string tiling.

A document and a benchmark item that share a seed (a run of ``seed`` words, by its hash) are tiled: the longest match of
words not yet marked is found by running Karp-Rabin hashes and marked on both sides, again and again, until none of
``seed`` words is left. The marked share of the item is its coverage, whatever the order of the passages; from
``threshold`` on the document is a leak.

The seeds of the benchmark are a table, however large it is. A bit filter of a fixed size (2^26 bits) made from it is
all that is broadcast: documents are read once and stay where they are, and those with a seed in the filter go on to an
equi-join with the seeds, which also removes what the filter let through by chance. Copies of a text are tiled once.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.llm.common import P, materialise, mix64
from tidelake.llm.shingles import batches_of, sequences, utf8, windows, word_hashes

#: Bits of the filter (as a power of two) and probes for each seed.
FILTER_BITS, PROBES = 26, 4
_BASE = 0xBF58476D1CE4E5B9


def _prefix(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Running sums of the hashes times powers of the base, and the powers of its inverse."""
    n = len(h)
    up, down = (np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(max(n - 1, 0), b, np.uint64)]))[:n] for b in (_BASE, pow(_BASE, -1, 1 << 64)))
    return np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * up)]), down


def _runs(hit: np.ndarray) -> np.ndarray:
    """For each place the number of hits in a row from there on."""
    n = len(hit)
    misses = np.flatnonzero(~hit)
    after = np.concatenate([misses, [n]])
    return after[np.searchsorted(misses, np.arange(n))] - np.arange(n)


def tile(doc: np.ndarray, item: np.ndarray, seed: int) -> list[tuple[int, int, int]]:
    """Tiles (start in doc, start in item, words), longest first, of equals the first in the document; from word hashes.

    A match of n words is there if one of n - 1 is, so the longest length is bisected; for each length tried the windows of
    both sides are hashed from running sums. Pairs of places are never listed, so repetitive texts cost no more memory.
    """
    tiles: list[tuple[int, int, int]] = []
    if min(len(doc), len(item)) < seed:
        return tiles
    both = [(doc, windows(doc, seed)), (item, windows(item, seed))]
    live = [np.isin(both[0][1], both[1][1]), np.isin(both[1][1], both[0][1])]
    sums = [_prefix(h) for h, _ in both]

    def at(side: int, length: int) -> np.ndarray:
        return np.flatnonzero(runs[side] >= length - seed + 1)

    def match(length: int) -> tuple[int, int] | None:
        places = [at(0, length), at(1, length)]
        if not len(places[0]) or not len(places[1]):
            return None
        keys = [(s[p + length] - s[p]) * down[p] for (s, down), p in zip(sums, places, strict=True)]
        there = np.flatnonzero(np.isin(keys[0], keys[1]))
        if not len(there):
            return None
        return int(places[0][there[0]]), int(places[1][np.flatnonzero(keys[1] == keys[0][there[0]])[0]])

    most = len(item)
    while True:
        runs = [_runs(x) for x in live]
        low, high, found = seed - 1, min(most, *(int(r.max(initial=0)) + seed - 1 for r in runs)), None
        tried = high  # the last length again is the likeliest
        while low < high:
            if got := match(tried):
                low, found = tried, got
            else:
                high = tried - 1
            tried = (low + high + 1) // 2
        if found is None:
            return tiles
        d, i = found
        if not (doc[d : d + low] == item[i : i + low]).all():  # two runs of one hash: not seen in practice
            live[0][d] = False
            continue
        tiles.append((d, i, low))
        most = low
        for x, start in ((live[0], d), (live[1], i)):
            x[max(0, start - seed + 1) : start + low] = False


_SEED = pa.schema([("item", pa.string()), ("words", pa.int64()), ("width", pa.int64()), ("h", pa.int64()), ("places", pa.int64())])


def _item_seeds(seed: int):
    """Item texts to one row for each different seed: an item of fewer words than ``seed`` is its own seed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batches_of(batch, 1):
                h, first = word_hashes(*utf8(part.column(1)))
                rows = []
                for item, a, b in zip(part.column(0).to_pylist(), first[:-1].tolist(), first[1:].tolist(), strict=True):
                    if b > a:
                        width = min(seed, b - a)
                        found, places = np.unique(windows(h[a:b], width).view(np.int64), return_counts=True)
                        rows += [{"item": item, "words": b - a, "width": width, "h": x, "places": c} for x, c in zip(found.tolist(), places.tolist(), strict=True)]
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=_SEED)

    return run


def _slot(h: np.ndarray, k: int) -> np.ndarray:
    """The bit that probe ``k`` of a seed asks for."""
    return mix64(h ^ np.uint64(0x9E3779B97F4A7C15 * (k + 1) % (1 << 64))) >> np.uint64(64 - FILTER_BITS)


def _filter_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Seeds to the words of the bit filter that they set, those of a batch together."""
    for batch in batches:
        h = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        bits = np.unique(np.concatenate([_slot(h, k) for k in range(PROBES)]))
        word = bits >> np.uint64(6)
        starts = np.flatnonzero(np.r_[True, word[1:] != word[:-1]]) if len(bits) else np.empty(0, np.int64)
        values = np.bitwise_or.reduceat(np.uint64(1) << (bits & np.uint64(63)), starts) if len(bits) else bits
        yield pa.RecordBatch.from_arrays([pa.array(word[starts].view(np.int64)), pa.array(values.view(np.int64))], names=["word", "bits"])


_SUSPECT = pa.schema([("doc_id", pa.int64()), ("key", pa.string()), ("text", pa.string()), ("hits", pa.list_(pa.int64()))])


def _hits(column: pa.Array, mask: np.ndarray, widths: list[int]) -> dict[int, np.ndarray]:
    """The different seeds in the filter of each text that has any, by its place in the column."""
    found: dict[int, list[np.ndarray]] = {}
    for width in widths:
        every = sequences(column, width)
        flat, owner = np.concatenate(every), np.repeat(np.arange(len(every)), [len(s) for s in every])
        for k in range(PROBES):
            slot = _slot(flat, k)
            there = (mask[slot >> np.uint64(6)] >> (slot & np.uint64(63)) & np.uint64(1)) == 1
            flat, owner = flat[there], owner[there]
        for at in np.unique(owner).tolist():
            found.setdefault(at, []).append(np.unique(flat[owner == at]))
    return {at: np.concatenate(x) for at, x in sorted(found.items())}


def _suspects(bits, widths: list[int], remembered: int = 100_000):
    """doc_id, text to the rows with a seed in the filter; text and hits only at the first of equal texts lately read in the task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = set()
        for batch in batches:
            for part in batches_of(batch, 1):
                rows = []
                for at, hits in _hits(part.column(1), bits.value, widths).items():
                    text = part.column(1)[at].as_py()
                    key = hashlib.md5(text.encode()).hexdigest()
                    new = key not in seen
                    if len(seen) >= remembered:
                        seen.clear()
                    seen.add(key)
                    rows.append({"doc_id": part.column(0)[at].as_py(), "key": key, "text": text if new else None, "hits": hits.view(np.int64).tolist() if new else None})
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=_SUSPECT)

    return run


def _rows_with_seeds(bits, widths: list[int], at: int, wanted: bool):
    """The rows whose text has a seed in the filter, or those whose text has none; all columns."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batches_of(batch, at):
                there = np.zeros(part.num_rows, bool)
                there[list(_hits(part.column(at), bits.value, widths))] = True
                yield part.filter(pa.array(there == wanted))

    return run


_TILE = pa.struct([("doc_start", pa.int64()), ("item_start", pa.int64()), ("words", pa.int64())])
_OUT = pa.schema([("key", pa.string()), ("item", pa.string()), ("coverage", pa.float64()), ("tiles", pa.list_(_TILE))])


def _tiled(seed: int, threshold: float):
    """key, item, text, item_text to the pairs that are covered from ``threshold`` on."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batches_of(batch, 2):
                docs, items = (word_hashes(*utf8(part.column(c))) for c in (2, 3))
                rows = []
                for k in range(part.num_rows):
                    doc, item = (h[first[k] : first[k + 1]] for h, first in (docs, items))
                    tiles = tile(doc, item, min(seed, len(item)))
                    share = sum(n for *_, n in tiles) / len(item)
                    if share >= threshold:
                        rows.append({"key": part.column(0)[k].as_py(), "item": part.column(1)[k].as_py(), "coverage": share, "tiles": [dict(zip(("doc_start", "item_start", "words"), t, strict=True)) for t in tiles]})
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=_OUT)

    return run


def _seed_tables(texts: DataFrame, seed: int):
    """Seeds of the items (item, words, width, h, places), the bit filter as a broadcast of fixed size, and the widths of the seeds."""
    seeds = materialise(texts.select("item", "text").mapInArrow(_item_seeds(seed), "item string, words long, width long, h long, places long"), "seeds")
    widths = sorted(r[0] for r in seeds.select("width").distinct().collect())  # ``seed`` values at most
    words = seeds.select("h").mapInArrow(_filter_words, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    mask = np.zeros(1 << (FILTER_BITS - 6), np.uint64)  # a fixed size, and the table above has no more rows
    mask[words.column("word").to_numpy()] = words.column("bits").to_numpy().view(np.uint64)
    return seeds, texts.sparkSession.sparkContext.broadcast(mask), widths


def _leaks(docs: DataFrame, texts: DataFrame, tables: tuple, seed: int, threshold: float) -> tuple[DataFrame, DataFrame]:
    """Suspects (doc_id, key of the text) and leaks (key, item, coverage, tiles) of the different texts and items."""
    seeds, bits, widths = tables
    suspects = materialise(docs.where("text is not null").mapInArrow(_suspects(bits, widths), "doc_id long, key string, text string, hits array<long>"), "suspects")
    once = suspects.where("text is not null").dropDuplicates(["key"])
    pairs = once.select("key", F.explode("hits").alias("h")).join(seeds, "h").groupBy("key", "item", "words", "width").agg(F.sum("places").alias("places"))
    # each of its seeds covers ``width`` words at most
    pairs = pairs.where(F.col("places") * F.col("width") >= threshold * F.col("words")).select("key", "item")
    rows = pairs.join(once.select("key", "text"), "key").join(texts.select("item", F.col("text").alias("item_text")), "item").select("key", "item", "text", "item_text")
    leaks = rows.mapInArrow(_tiled(seed, threshold), "key string, item string, coverage double, tiles array<struct<doc_start:long,item_start:long,words:long>>")
    return suspects.select("doc_id", "key"), materialise(leaks, "leaks")


def _items(benchmark: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), text.alias("text"), F.md5(text).alias("item"))


def find_leaks(docs: DataFrame, benchmark: DataFrame, seed: int = 5, threshold: float = 0.4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document and item that it covers from ``threshold`` on: doc_id, item_id, coverage, tiles (in words).

    Null and empty texts and items match nothing; repeated documents or items give a row each; of tiles of the same
    length the first in the document is taken; an empty table on either side gives an empty result. Texts are told apart by MD5.
    """
    slim, items = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")), _items(benchmark)
    texts = items.dropDuplicates(["item"])
    suspects, leaks = _leaks(slim, texts, _seed_tables(texts, seed), seed, threshold)
    return suspects.join(leaks, "key").join(items.select("item_id", "item"), "item").select("doc_id", "item_id", "coverage", "tiles")


def without_leaks(docs: DataFrame, benchmark: DataFrame, seed: int = 5, threshold: float = 0.4, text_col: str = "text") -> DataFrame:
    """The rows whose text covers no item from ``threshold`` on, with all their columns. Rows without a seed of any item are not
    moved at all; the few with one are joined with the leaks."""
    text, at = F.col(text_col).cast("string"), docs.columns.index(text_col)
    texts = _items(benchmark).dropDuplicates(["item"])
    tables = _, bits, widths = _seed_tables(texts, seed)
    _, leaks = _leaks(docs.select(F.lit(None).cast("long").alias("doc_id"), text.alias("text")), texts, tables, seed, threshold)
    gone = leaks.select(F.col("key").alias(P + "key")).distinct()
    clean, suspects = (docs.mapInArrow(_rows_with_seeds(bits, widths, at, wanted), docs.schema) for wanted in (False, True))
    return clean.unionAll(suspects.join(gone.hint("shuffle_hash"), F.md5(text) == F.col(P + "key"), "left_anti"))
