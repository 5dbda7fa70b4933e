"""Toxicity by a support vector machine with a gap-weighted subsequence string kernel and Nyström landmarks.

A text is a bag of units: its words without punctuation, and runs of single letters joined. Every unit is compared with
landmark strings by the subsequences of three letters, discounted by ``DECAY`` for each letter they span: a unit's value is
the share of the landmark's own subsequences that a window of it holds, less ``GAP`` for each letter in between, so a stem is
still seen with letters put in or around it. A text's value at a landmark is the saturating sum
over its different units; the landmarks' own kernel matrix whitens the values (Nyström), a linear support vector machine separates
them, and a logistic curve turns margins into scores. Landmarks come from labelled texts: strings that cover toxic texts
and not clean ones.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.llm.common import keep_rows
from tidelake.llm.compression_quality import logistic

DECAY = 0.6
#: A unit without this share of a landmark's letters has value 0 there; other values are raised to a power (a kernel too).
SHARED, SHARP = 0.75, 6
#: Factor for each letter that a window has beyond the landmark's.
GAP = 0.67
#: Values below this are 0, so that a long text of faint likenesses does not add up to a hit.
FLOOR = 0.1
#: Landmarks that chance alone may bring, as an expected number over all words that occur often enough to bring one.
CHANCE = 0.05
#: Texts of a class that share half of so many smallest hashes of word triples count as one: copies are no new evidence.
SIGNATURE = 16
#: Share of its finds that a landmark may not fall below when it is made longer.
KEPT = 0.7
#: Units of more letters are read through windows of this length, each half over the one before.
UNIT = 32
#: Bound of the training sample: labelled rows of each class.
TRAIN_ROWS = 1000
_DROP = re.compile(r"[^\w\s]|_")
_SPELLED = re.compile(r"(?<!\S)\S(?:\s+\S(?!\S)){2,}")


def units(text: str | None) -> list[str]:
    """Lower-case words without punctuation, each with a space in front; three or more single letters in a row also as one word."""
    if not text:
        return []
    plain = _DROP.sub("", text.lower())
    return plain.split() + ["".join(m[0].split()) for m in _SPELLED.finditer(plain)]


def _codes(strings: list[str], width: int) -> np.ndarray:
    return np.array(strings, dtype=f"U{width}").view(np.uint32).reshape(len(strings), width)


def pair_kernel(s: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Gap-weighted subsequence kernel of order 3 of s[k] and t[k] (codes, 0 behind the end), for all k at once.

    The discount of a common subsequence depends on its first and last letters only, so it is put on these two, and
    what lies between is counted with two-dimensional prefix sums.
    """
    n, ls, rs = len(s), s.shape[1], t.shape[1]
    s, t, lam = np.ascontiguousarray(s.T), np.ascontiguousarray(t.T), np.float32(DECAY)
    one, two = np.zeros((rs + 1, n), np.float32), np.zeros((rs + 1, n), np.float32)
    total = np.zeros(n, np.float32)
    for a in range(ls):
        there = s[a] != 0
        if not there.any():
            break
        row1, row2 = np.zeros(n, np.float32), np.zeros(n, np.float32)
        new1, new2 = one.copy(), two.copy()
        for j in range(rs):
            hit = ((s[a] == t[j]) & there).astype(np.float32)
            total += hit * two[j] * lam ** (a + j + 2)
            row1 += hit * lam ** -(a + j)
            row2 += hit * one[j]
            new1[j + 1] += row1
            new2[j + 1] += row2
        one, two = new1, new2
    return total


def kernel(left: list[str], right: list[str]) -> np.ndarray:
    """``pair_kernel`` for all pairs."""
    i, j = np.divmod(np.arange(len(left) * len(right)), len(right))
    return pair_kernel(_codes(left, max(map(len, left)))[i], _codes(right, max(map(len, right)))[j]).reshape(len(left), len(right))


def shared(s: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Share of the subsequences of three letters of t[k], each discounted by its span, that s[k] holds too, for all k at once."""
    n, ls, rs = len(s), s.shape[1], t.shape[1]
    rows = np.arange(n)
    # place behind the next t[j] at or after a place of s; ls + 1: none
    after = np.full((rs, ls + 2, n), ls + 1, np.int8)
    for a in range(ls - 1, -1, -1):
        after[:, a] = np.where(s[:, a] == t.T, a + 1, after[:, a + 1])
    found, own = np.zeros(n, np.float32), np.zeros(n, np.float32)
    for i in range(rs - 2):
        first = after[i, 0]
        for j in range(i + 1, rs - 1):
            second = after[j][first, rows]
            for k in range(j + 1, rs):
                weight = np.float32(DECAY ** (k - i - 2)) * (t[:, k] != 0)
                own += weight
                found += weight * (after[k][second, rows] <= ls)
    return found / np.maximum(own, np.float32(1e-9))


def _letters(codes: np.ndarray) -> np.ndarray:
    """Bit set of the letters of each string."""
    return np.bitwise_or.reduce(np.where(codes > 0, np.uint64(1) << (codes.astype(np.uint64) & np.uint64(63)), np.uint64(0)), axis=1)


def _windows(unit: str) -> list[str]:
    """The unit, in windows if it is long; and every second letter of it, so that a stem with a letter behind each of its own is whole."""
    out = []
    for w in (" " + unit, " " + unit[::2])[: 2 if len(unit) > 6 else 1]:
        out += [w] if len(w) <= UNIT else [w[i : i + UNIT] for i in range(0, len(w) - UNIT // 2, UNIT // 2)]
    return out


class UnitValues:
    """Kernel values of units with the landmarks, by their best windows; at most ``limit`` units are remembered."""

    def __init__(self, landmarks: tuple[str, ...], limit: int = 200_000):
        self.landmarks, self.limit = list(landmarks), limit
        self.codes = _codes(self.landmarks, max(map(len, self.landmarks)))
        self.sizes = np.array([len(m) for m in self.landmarks])
        self.letters = _letters(self.codes)
        self.least = np.ceil(SHARED * np.bitwise_count(self.letters))
        self._forget()

    def _forget(self) -> None:
        self.at: dict[str, int] = {}
        self.values = np.zeros((1024, len(self.landmarks)), np.float32)

    def learn(self, new: list[str]) -> None:
        parts = sorted(((p, k) for k, u in enumerate(new) for p in _windows(u)), key=lambda x: len(x[0]))
        got = np.zeros((len(new), len(self.landmarks)), np.float32)
        for b in range(0, len(parts), 16384):
            chunk = parts[b : b + 16384]
            codes, owner = _codes([p for p, _ in chunk], len(chunk[-1][0])), np.array([k for _, k in chunk])
            u, m = np.nonzero(np.bitwise_count(_letters(codes)[:, None] & self.letters) >= self.least)
            for c in range(0, len(u), 8192):
                uu, mm = u[c : c + 8192], m[c : c + 8192]
                near = shared(codes[uu], self.codes[mm]) ** SHARP >= FLOOR  # no window holds more than the whole
                if near.any():
                    uu, mm = uu[near], mm[near]
                    np.maximum.at(got, (owner[uu], mm), self._windowed([chunk[k][0] for k in uu], mm))
        n = len(self.at)
        while n + len(new) > len(self.values):
            self.values = np.concatenate([self.values, np.zeros_like(self.values)])
        self.values[n : n + len(new)] = got
        self.at.update((u, n + k) for k, u in enumerate(new))

    def _windowed(self, strings: list[str], marks: np.ndarray) -> np.ndarray:
        """Largest share (to the power ``SHARP``) of a landmark's subsequences in a window of the string, from the landmark's
        length to as many letters more as leave ``FLOOR`` (words of three letters: none more), less ``GAP`` for each of these."""
        gaps = int(np.log(FLOOR) / np.log(GAP))
        parts, at = [], []
        for k, (s, m) in enumerate(zip(strings, marks, strict=True)):
            n = len(self.landmarks[m])
            found = {s[i : i + w] for w in range(n, n + 1 + (gaps if n > 4 else 0)) for i in range(max(1, len(s) - w + 1))}
            parts += found
            at += [k] * len(found)
        at, codes, out = np.array(at), _codes(parts, UNIT), np.zeros(len(strings), np.float32)
        more = np.maximum(0, np.array([len(p) for p in parts]) - self.sizes[marks[at]])
        for c in range(0, len(at), 8192):
            a = at[c : c + 8192]
            np.maximum.at(out, a, shared(codes[c : c + 8192], self.codes[marks[a]]) ** SHARP * np.float32(GAP) ** more[c : c + 8192])
        return np.where(out < FLOOR, 0, out)

    def of_texts(self, texts: list[str | None]) -> np.ndarray:
        """For each landmark the sum s of the values of each text's different units, as 2 s / (1 + s): 1 for one full hit; zeros without units."""
        bags = [units(t) for t in texts]
        out = np.zeros((len(texts), len(self.landmarks)), np.float32)
        for b in range(0, len(bags), 64):
            part = bags[b : b + 64]
            new = [u for u in set().union(*part) if u not in self.at]
            if len(self.at) + len(new) > self.limit and self.at:
                self._forget()
                new = list(set().union(*part))
            if new:
                self.learn(new)
            for i, bag in enumerate(part):
                if bag:
                    total = self.values[np.fromiter({self.at[u] for u in bag}, np.int64)].sum(0)
                    out[b + i] = 2 * total / (1 + total)
        return out


@dataclass(frozen=True)
class ToxicityModel:
    landmarks: tuple[str, ...]
    weights: tuple[float, ...]
    bias: float
    curve: tuple[float, float]


def _grams(word: str) -> set[str]:
    w = " " + word
    return {w[i : i + n] for n in range(5, 9) for i in range(len(w) - n + 1)} or {w}


def _originals(texts: list[str]) -> list[set[str]]:
    """The different units of each group of near copies."""
    bags, odd = [units(t) for t in texts], (2 * np.arange(SIGNATURE, dtype=np.uint64) + 1) * np.uint64(0x9E3779B1)
    marks = np.zeros((len(bags), SIGNATURE), np.uint32)
    for k, bag in enumerate(bags):
        h = np.array([zlib.crc32(" ".join(bag[i : i + 3]).encode("utf-8", "surrogatepass")) for i in range(max(1, len(bag) - 2))], np.uint64)
        marks[k] = [(h * m >> np.uint64(8) & np.uint64(0xFFFFFFFF)).min() for m in odd]
    group, out = np.arange(len(bags)), {}
    for k in range(len(bags)):
        same = np.flatnonzero((marks == marks[k]).sum(1) >= SIGNATURE // 2)
        group[np.isin(group, group[same])] = group[same].min()
    for k, bag in enumerate(bags):
        out.setdefault(int(group[k]), set()).update(bag)
    return list(out.values())


def _needed(found: np.ndarray, surest: float) -> float:
    """Log-likelihood ratio that chance passes ``CHANCE`` times. found: texts with each word; surest: the ratio of a toxic
    text without a clean one. Only words that could pass are counted, so the bar grows with the logarithm of their number."""
    low, high = 0.0, float(np.log((len(found) + 1) / CHANCE))
    for _ in range(40):
        mid = (low + high) / 2
        low, high = (low, mid) if np.log(max(1, (found * surest >= mid).sum()) / CHANCE) <= mid else (mid, high)
    return high


def _evidence(k: int, c: int, share: float) -> float:
    """Log-likelihood ratio of k toxic and c clean occurrences against the share of toxic occurrences overall; 0 if not above it."""
    p = k / (k + c)
    if p <= share:
        return 0.0
    return k * np.log(p / share) + (c * np.log((1 - p) / (1 - share)) if c else 0.0)


def choose_landmarks(toxic: list[str], clean: list[str]) -> tuple[str, ...]:
    """Strings of 5 to 8 letters (whole words of three letters, too) that occur in toxic texts beyond chance, strongest first.

    Near copies count once. Units that hold a chosen string count no more for the next one. All strings with enough
    evidence are taken, however many.
    """
    groups, others = _originals(toxic), _originals(clean)
    df_t, df_c = Counter(u for g in groups for u in g), Counter(u for g in others for u in g)
    share = max(1e-9, sum(df_t.values()) / max(1, sum(df_t.values()) + sum(df_c.values())))
    surest = float(-np.log(min(share, 0.999)))
    needed = _needed(np.array([n + df_c.get(u, 0) for u, n in df_t.items()] + [n for u, n in df_c.items() if u not in df_t]), surest)
    least = needed / surest
    odd = {u: _grams(u) for u, n in df_t.items() if len(u) >= 3 and n > 8 * share / (1 - share + 1e-9) * df_c.get(u, 0)}
    total: Counter = Counter()
    for u, grams in odd.items():
        for g in grams:
            total[g] += df_t[u]
    holders: dict[str, set[str]] = {}
    for u, grams in odd.items():
        for g in grams:
            if total[g] >= least:
                holders.setdefault(g, set()).add(u)
    seen: Counter = Counter()
    for u, n in df_c.items():
        for g in _grams(u) & holders.keys():
            seen[g] += n
    of = lambda g: sum(df_t[u] for u in holders[g])
    count = {g: of(g) for g in holders}
    out = []
    while count:
        worth, best = max((_evidence(n, seen[g], share) + 0.001 * len(g), g) for g, n in count.items())
        if worth < needed:
            break
        while longer := [(n, g) for g, n in count.items() if best in g and len(g) == len(best) + 1 and n >= KEPT * count[best]]:
            best = max(longer)[1]  # a longer string that keeps most finds is surer
        out.append(best)
        gone = set(holders[best])
        for g in set().union(*(odd[u] for u in gone)) & count.keys():
            holders[g] -= gone
            count[g] = of(g)
        count = {g: n for g, n in count.items() if n >= least}
    return tuple(out or [" none"])


def svm(x: np.ndarray, y: np.ndarray, c: float = 10.0, rounds: int = 60) -> np.ndarray:
    """Linear support vector machine with squared hinge loss in the primal, by Newton steps on the active rows; bias last."""
    x, s = np.hstack([x, np.ones((len(x), 1))]), np.where(y == 1, 1.0, -1.0)
    # clean rows weigh four times as much in total: a clean text lost is worse than a toxic one kept
    cost = c * np.where(y == 1, 0.2 / max(1, (y == 1).sum()), 0.8 / max(1, (y == 0).sum())) * len(y)
    w, reg = np.zeros(x.shape[1]), np.r_[np.ones(x.shape[1] - 1), 1e-6]
    for _ in range(rounds):
        m = 1 - s * (x @ w)
        act = m > 0
        grad = reg * w - 2 * (x[act].T @ (cost[act] * s[act] * m[act]))
        step = np.linalg.solve(np.diag(reg) + 2 * (x[act].T * cost[act]) @ x[act] + 1e-9 * np.eye(len(w)), grad)
        w = w - step
        if abs(step).max() < 1e-7:
            break
    return w


def fit(rows: list[tuple[str, int]]) -> ToxicityModel:
    """From (text, label 0 or 1). """
    marks = choose_landmarks([t for t, y in rows if y == 1], [t for t, y in rows if y == 0])
    own = kernel(list(marks), list(marks)).astype(float)
    d = np.sqrt(np.diagonal(own))
    val, vec = np.linalg.eigh((own / np.outer(d, d)) ** SHARP)
    root = (vec / np.sqrt(np.maximum(val, 1e-3))) @ vec.T
    y = np.array([k for _, k in rows])
    if len(set(y.tolist())) < 2:
        return ToxicityModel(marks, (0.0,) * len(marks), 0.0, (1.0, 0.0))
    values = UnitValues(marks)
    z = values.of_texts([t for t, _ in rows])
    # a single toxic unit must do where clean texts hardly ever come near its landmark: units of toxic texts near such a
    # landmark, and in no clean text, are positive rows too
    clean = set().union(*(units(t) for t, k in rows if k == 0))
    near = sorted(set().union(*(units(t) for t, k in rows if k == 1)) - clean)
    sure = (z[y == 0] >= 0.5).mean(0) < 0.01
    single = values.of_texts(near) if near else z[:0]
    single = single[((single >= 0.9) & sure).any(1)]
    z, y = np.vstack([z, single]), np.r_[y, np.ones(len(single), int)]
    w = svm(z @ root, y)
    margin = z @ (root @ w[:-1]) + w[-1]
    curve = logistic(margin[:, None], y, l2=1e-4)
    return ToxicityModel(marks, tuple(float(v) for v in root @ w[:-1]), float(w[-1]), (float(curve[0]), float(curve[1])))


def scores(texts: list[str | None], model: ToxicityModel, values: UnitValues) -> np.ndarray:
    margin = values.of_texts(texts).astype(float) @ np.array(model.weights) + model.bias
    return 1 / (1 + np.exp(-np.clip(model.curve[0] * margin + model.curve[1], -30, 30)))


def _score(broadcast):
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = broadcast.value
        values = UnitValues(model.landmarks)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(scores(part.column(1).to_pylist(), model, values), pa.float64())], schema=schema)

    return run


def toxicity_scores(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id`` and ``score`` (0 to 1, higher: toxic likelier) for every row, from the whole text.

    Null and empty texts get the score of no units; repeated rows are scored each; an empty table gives an empty
    result; other columns are not read.
    """
    b = docs.sparkSession.sparkContext.broadcast(model)  # some dozens of short strings and numbers
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return slim.mapInArrow(_score(b), "doc_id long, score double")


def without_toxic(docs: DataFrame, model: ToxicityModel, threshold: float = 0.7, text_col: str = "text") -> DataFrame:
    """The rows that score below ``threshold``, with all their columns; texts without units score as such and stay or go by that."""
    b = docs.sparkSession.sparkContext.broadcast(model)

    def make_test():
        values = UnitValues(b.value.landmarks)
        return lambda texts: (scores(texts, b.value, values) < threshold).tolist()

    return keep_rows(docs, text_col, make_test)
