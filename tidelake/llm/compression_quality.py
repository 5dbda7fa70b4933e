"""Quality by compression: which of two zstandard dictionaries, of good and of bad text, shortens a text more.

Two views of a text are compressed: its bytes, in slices, and its word shapes (one symbol for each word: case, letters
or signs, repetition of the word before, the last sign), in which shouting, noise, tables and stuttering look alike in
every language. Slices are compressed on their own, so that a text's own repetition cannot hide the difference. The
normalised difference of compressed sizes of each view is fitted to the labels by logistic regression.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bound of the training sample: labelled rows of each class.
TRAIN_ROWS = 1500
DICT_BYTES = 112_640
BYTE_SLICE, SHAPE_SLICE = 1024, 64
#: Bytes added to the sum of sizes, so that a few words decide little.
DAMP = 16
LEVEL = 3


class _Shape(dict):
    def __missing__(self, w: str) -> str:
        if len(self) > 200_000:
            self.clear()
        core = w.rstrip(".,;:!?*%&$#|")
        tail = w[len(core) :]
        if not core:
            s = "|" if "|" in w else "."
        elif not any(c.isalpha() for c in core):
            s = "0" if any(c.isdigit() for c in core) else "/"
        else:
            s = "U" if core.isupper() and len(core) > 1 else "W" if core[0].isupper() else "w"
        s += {"": "", ".": ".", ",": ","}.get(tail, tail[:1] + "~" if len(tail) > 1 else tail)
        self[w] = s
        return s


_shape = _Shape()
_REPEATED = [chr(0xC0 + k) for k in range(60)]


def shapes(text: str) -> bytes:
    """The shape view of a text, with a line end for each line. The k-th repetition of a word has a sign of its own for
    each k (mod 60), so that stuttering is a long sequence that only a dictionary of bad text holds."""
    out = []
    for line in text.split("\n"):
        words = line.split()
        if words:
            row, last, k = [], None, 0
            for w in words:
                if w == last:
                    row.append(_REPEATED[k % 60])
                    k += 1
                else:
                    row.append(_shape[w])
                    last, k = w, 0
            out.append("".join(row))
    return "\n".join(out).encode("latin-1", "replace")


def _slices(b: bytes, n: int) -> list[bytes]:
    return [b[i : i + n] for i in range(0, len(b), n)]


@dataclass(frozen=True)
class QualityModel:
    """Four dictionaries (bytes: good, bad; shapes: good, bad) and the calibration."""

    dictionaries: tuple[bytes, bytes, bytes, bytes]
    weights: tuple[float, float, float] = (0.0, 0.0, 0.0)


@lru_cache(8)
def _compressor(data: bytes):
    import zstandard as z

    d = z.ZstdCompressionDict(data, dict_type=z.DICT_TYPE_AUTO)
    d.precompute_compress(level=LEVEL)
    c = z.ZstdCompressor(dict_data=d, compression_params=z.ZstdCompressionParameters.from_level(LEVEL, format=z.FORMAT_ZSTD1_MAGICLESS, write_content_size=False, write_dict_id=False, write_checksum=False))
    return c, len(c.compress(b"")) - 1


def difference(parts: list[bytes], good: bytes, bad: bytes) -> float:
    """(bad size - good size) / (bad size + good size + DAMP), without the frames' constant cost; 0 for nothing."""
    (g, g0), (b, b0) = _compressor(good), _compressor(bad)
    gs, bs = sum(len(g.compress(p)) - g0 for p in parts), sum(len(b.compress(p)) - b0 for p in parts)
    return (bs - gs) / (bs + gs + DAMP)


def features(text: str | None, dictionaries) -> tuple[float, float]:
    text = text or ""
    return difference(_slices(text.encode("utf-8", "surrogatepass"), BYTE_SLICE), *dictionaries[:2]), difference(_slices(shapes(text), SHAPE_SLICE), *dictionaries[2:])


def _dictionary(samples: list[bytes], size: int) -> bytes:
    import zstandard as z

    try:
        return z.train_dictionary(size, samples, level=LEVEL).as_bytes() if len(samples) >= 8 else b"".join(samples)[-size:] or b" "
    except z.ZstdError:  # too little text for a trained one: the text itself is the dictionary
        return b"".join(samples)[-size:] or b" "


def logistic(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, rounds: int = 50) -> np.ndarray:
    """Weights (bias last) by Newton's method; classes count the same."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w, c = np.zeros(x.shape[1]), np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum()))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (c * (p - y)) + l2 * w * np.r_[np.ones(len(w) - 1), 0]
        hess = (x * (c * p * (1 - p) + 1e-9)[:, None]).T @ x + l2 * np.eye(len(w)) * 1.0
        step = np.linalg.solve(hess, grad)
        w -= step
        if abs(step).max() < 1e-8:
            break
    return w


def fit(rows: list[tuple[str, int]]) -> QualityModel:
    """From (text, label 0 or 1): even rows make the dictionaries, odd ones the calibration."""
    made, held = rows[::2] or rows, rows[1::2] or rows
    parts = {k: ([], []) for k in (1, 0)}
    for text, y in made:
        raw = (text or "").encode("utf-8", "surrogatepass")
        parts[y][0].extend(_slices(raw, BYTE_SLICE))
        parts[y][1].extend(_slices(shapes(text or ""), SHAPE_SLICE))
    dicts = (_dictionary(parts[1][0], DICT_BYTES), _dictionary(parts[0][0], DICT_BYTES), _dictionary(parts[1][1], 16384), _dictionary(parts[0][1], 16384))
    x = np.array([features(t, dicts) for t, _ in held]).reshape(-1, 2)
    w = logistic(x * 10, np.array([y for _, y in held]), l2=1e-4) if held else np.zeros(3)
    return QualityModel(dicts, tuple(float(v) for v in w))


def score(text: str | None, model: QualityModel) -> float:
    a, b = features(text, model.dictionaries)
    w = model.weights
    return float(1 / (1 + np.exp(-np.clip(10 * (w[0] * a + w[1] * b) + w[2], -30, 30))))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, use: Column, per_class: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text") -> list[tuple[str, int]]:
    """A bounded sample of labelled rows: the ``per_class`` smallest hashes of the id in each class, in hash order."""
    known = labels.where(F.col(label).isin(0, 1) & use).select(F.col(id_col).alias("__tl_id"), F.col(label).cast("int").alias("__tl_y"))
    out = []
    for y in (0, 1):
        # ids first: at most ``per_class`` of them, so the texts are found by a bounded broadcast
        ids = known.where(F.col("__tl_y") == y).select("__tl_id").distinct().orderBy(F.xxhash64("__tl_id"), "__tl_id").limit(per_class)
        got = docs.join(F.broadcast(ids), docs[id_col] == ids["__tl_id"]).select("__tl_id", F.col(text_col).alias("t"))
        out += [(int(r[0]), r[1], y) for r in got.collect()]
    return [(t, y) for _, t, y in sorted(out, key=lambda r: ((r[0] * 2654435761) % (1 << 32), r[0], r[1] or ""))]


def _score(broadcast):
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = broadcast.value
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([score(t, model) for t in part.column(1).to_pylist()], pa.float64())], schema=schema)

    return run


def quality_scores(docs: DataFrame, model: QualityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id`` and ``score`` (0 to 1, higher: good likelier) for every row; whole texts; null and empty texts get the calibration's bias.

    Repeated rows are scored each; an empty table gives an empty result; other columns are not read.
    """
    b = docs.sparkSession.sparkContext.broadcast(model)  # four dictionaries of fixed size
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return slim.mapInArrow(_score(b), "doc_id long, score double")
