"""Column expressions of time-travel queries: predicates, query kinds, ranks in a search tree, Hilbert codes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

INF_T = 9_223_372_036_854_775_807


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def micros(ts: Column | str) -> Column:
    """Microseconds since the epoch of a timestamp with or without zone (session zone UTC)."""
    return F.unix_micros(col(ts).cast("timestamp"))


def overlaps(tl, th, qtl, qth, bounds: str = "[]") -> Column:
    """Validity meets the query's time window; both closed, or both half open with ``[)``."""
    tl, th, qtl, qth = map(_lit, (tl, th, qtl, qth))
    return (th >= qtl) & (tl <= qth) if bounds == "[]" else (th > qtl) & (tl < qth)


def in_range(a, lo, hi) -> Column:
    return _lit(a).between(_lit(lo), _lit(hi))


def composite(tl, th, a, qtl, qth, qal, qah) -> Column:
    """The conjunctive predicate of a composite time-travel query; with literals both parts reach the Parquet scan."""
    return overlaps(tl, th, qtl, qth) & in_range(a, qal, qah)


def _lit(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def query_kind(qtl="qtl", qth="qth", qal="qal", qah="qah") -> Column:
    """general, stabbing, equality, equality_stabbing, time_only or attr_only."""
    point, equal = F.col(qtl) == F.col(qth), F.col(qal) == F.col(qah)
    free_a = (F.col(qal) == float("-inf")) & (F.col(qah) == float("inf"))
    free_t = (F.col(qtl) == -INF_T) & (F.col(qth) == INF_T)
    return (
        F.when(free_a, "time_only").when(free_t, "attr_only").when(point & equal, "equality_stabbing")
        .when(point, "stabbing").when(equal, "equality").otherwise("general")
    )


def rank_in(centers: Sequence[int], value: Column, strict: bool) -> Column:
    """How many of the 2**d - 1 sorted centers are <= value (``strict``: < value): a binary search of d steps in the JVM."""
    d = (len(centers) + 1).bit_length() - 1
    table = F.array(*[F.lit(int(c)) for c in centers])
    steps = F.array(*[F.lit(1 << k) for k in range(d - 1, -1, -1)])

    def step(pos: Column, s: Column) -> Column:
        c = F.element_at(table, (pos + s).cast("int"))
        return F.when(c < value if strict else c <= value, pos + s).otherwise(pos)

    return F.aggregate(steps, F.lit(0), step)


def fork_rank(i: Column, j: Column) -> Column:
    """In-order rank of the highest node of a perfect tree with a rank in [i, j] (i <= j): j without the bits below the
    highest one in which i - 1 and j differ."""
    low = F.length(F.bin((i - 1).bitwiseXOR(j))) - 1
    return F.expr("0").cast("bigint") + F.call_function("shiftleft", F.call_function("shiftright", j.cast("bigint"), low), low)


def sketch_node(centers: Sequence[int], tl: Column, th: Column) -> Column:
    """Node of an interval: the fork rank of the centers it contains, or -(gap + 1) if it lies between two centers."""
    i, j = rank_in(centers, tl, True) + 1, rank_in(centers, th, False)
    return F.when(i <= j, fork_rank(i, j)).otherwise(-(j + 1).cast("bigint"))


def hilbert2(x: Column, y: Column, bits: int = 16) -> Column:
    """Position on the Hilbert curve of order ``bits`` of integer coordinates in [0, 2**bits).

    The turn of the curve at a level is one of four states, so position and state follow from the bits of x and y, two levels
    at a time, through a table made from the rule of the curve.
    """
    width = 1 if bits % 2 else 2
    low, table = (1 << width) - 1, F.array(*[F.lit(v) for v in _hilbert_steps(width)])
    steps = F.array(*[F.lit(k) for k in range(bits - width, -1, -width)])
    part = lambda c, k: F.call_function("shiftright", c.cast("bigint"), k).bitwiseAND(F.lit(low).cast("bigint"))

    def step(s: Column, k: Column) -> Column:
        """s: the position so far, times four, and the state."""
        at = s.bitwiseAND(F.lit(3).cast("bigint")) * (1 << 2 * width) + part(x, k) * (1 << width) + part(y, k)
        return F.call_function("shiftright", s, F.lit(2)) * (4 << 2 * width) + F.element_at(table, (at + 1).cast("int"))

    return F.call_function("shiftright", F.aggregate(steps, F.lit(0).cast("bigint"), step), F.lit(2))


def _hilbert_steps(width: int) -> list[int]:
    """For each state (axes swapped, mirrored) and ``width`` bits of x and of y: position within the square * 4 + next state."""
    out = []
    for state in range(4):
        for bx in range(1 << width):
            for by in range(1 << width):
                swap, mirror, at = state & 1, state >> 1, 0
                for k in range(width - 1, -1, -1):
                    u, v = (bx >> k & 1) ^ mirror, (by >> k & 1) ^ mirror
                    if swap:
                        u, v = v, u
                    at = at * 4 + ((3 * u) ^ v)
                    if v == 0:
                        swap, mirror = swap ^ 1, mirror ^ u
                out.append(at * 4 + swap + 2 * mirror)
    return out
