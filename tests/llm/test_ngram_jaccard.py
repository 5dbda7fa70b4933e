import random

import numpy as np

from tidelake.llm.ngram_jaccard import GROUPS, _buckets, ngram_jaccard_classes, one_per_class, places, prefix_keys, size_caps


def brute(rows, width, num, den):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        k = min(width, len(w))
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def corpus(seed=3):
    r = random.Random(seed)
    vocab = [f"w{i}" for i in range(40)]
    rows, i = [], 0
    for _ in range(25):
        base = [r.choice(vocab) for _ in range(r.choice([1, 2, 3, 6, 10, 14, 30, 60, 200]))]
        for _ in range(r.choice([1, 2, 5])):
            w = list(base)
            for _ in range(r.choice([0, 0, 1, 2])):
                w[r.randrange(len(w))] = r.choice(vocab)
            if r.random() < 0.3:
                w = w[: max(1, len(w) - r.randrange(3))]
            rows.append((i, " ".join(w).upper() if r.random() < 0.2 else "\t".join(w)))
            i += 1
    return [*rows, (i, None), (i + 1, ""), (i + 2, " \n"), (i + 3, "é É"), (i + 4, "É é")]


def test_against_brute_force(spark):
    rows = corpus()
    df = spark.createDataFrame([(a, b, "x", 1) for a, b in rows], "doc_id long, text string, h string, n int")
    for width, num, den, block, bucket in ((3, 90, 100, 400_000, 8192), (5, 80, 100, 150, 2), (1, 50, 100, 90, 3), (1, 50, 100, 150, 8192)):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_jaccard_classes(df, width, (num, den), block_shingles=block, bucket_rows=bucket).collect()}
        assert got == brute(rows, width, num, den), (width, block, bucket)


def test_empty_table_and_repeated_rows(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert ngram_jaccard_classes(df).count() == 0
    df = spark.createDataFrame([(5, "a b c d"), (5, "a b c d"), (None, "a b c d"), (2, "a b c d")], "doc_id long, text string")
    got = sorted((r.doc_id or -1, r.component_id or -1) for r in ngram_jaccard_classes(df).collect())
    assert got == [(-1, -1), (2, 2), (5, 2), (5, 2)]


def test_one_row_of_each_class_stays(spark):
    copy, own = "b c d e f g h", "a text of its own that no other row has"
    rows = [(5, own, 1), (5, copy, 2), (2, copy, 3), (None, copy, 4), (7, "", 5), (7, " ", 6), (8, None, 7), (9, own, 8), (9, own, 8), (3, "x y z", 9), (3, "x y z", 10), (3, "p q r", 11)]
    df = spark.createDataFrame(rows, "doc_id long, text string, bad_id int")
    got = one_per_class(df)
    assert got.columns == df.columns
    kept = sorted((r.doc_id if r.doc_id is not None else -1, r.text) for r in got.collect() if r.text)
    assert kept == sorted([(-1, copy), (2, copy), (5, own), (7, " "), (3, "x y z"), (3, "p q r")])
    assert got.where("bad_id in (5, 6, 7)").count() == 3
    assert one_per_class(df.where("false")).count() == 0


def test_buckets_hold_what_can_link_and_leave_the_rest(spark):
    """All sets share their first key: sets of alike sizes that link meet at some key, sizes too far apart at none."""
    r = np.random.default_rng(5)
    place, sets = places(np.zeros(GROUPS, np.int64)), []
    for n in (1, 2, 9, 10, 11, 40, 41, 60, 300, 1000):
        own = r.integers(1 << 40, 1 << 63, n, dtype=np.uint64)
        for changed in (0, 0, n // 40, n // 25, n // 18, n // 9, n // 2):
            some = own.copy()
            some[r.permutation(n)[:changed]] = r.integers(1 << 40, 1 << 63, changed, dtype=np.uint64)
            sets.append(np.unique(np.append(some[r.integers(0, 2) * (changed > 1) :], np.uint64(7))))
    for num, den in ((90, 100), (50, 100)):
        rows = []
        for h, s in enumerate(sets):
            keys = prefix_keys(s, place, num, den)
            rows += [(int(k), h, len(s), int(c)) for k, c in zip(keys, size_caps(len(s), len(keys), num, den), strict=True)] * (1 + h % 2)
        at = {}
        for x in _buckets(spark.createDataFrame(rows, "key long, h long, n long, cap long")).collect():
            at.setdefault(x.key, []).append(x.h)
            assert x.m > 1 and x.lo <= x.h
        assert all(len(set(v)) == len(v) for v in at.values())
        met = {(a, b) for v in at.values() for a in v for b in v if a < b}
        can = {(a, b) for a in range(len(sets)) for b in range(a + 1, len(sets)) if den * len(np.intersect1d(sets[a], sets[b])) >= num * len(np.union1d(sets[a], sets[b]))}
        assert can <= met and can
        for size in (150, 500):  # no set of one side is within the share of a set of the other
            assert not any((len(sets[a]) < size) != (len(sets[b]) < size) for a, b in met)
