"""The set join against brute force on planted groups, and its defined results for odd rows."""

import random

import numpy as np
import pytest

from bucketjoin.llm.set_join import allocate_narrow, allocate_wide, most_shared, near_duplicates, set_bits, word_shingles


def brute(rows, percent=75):
    sets = {i: word_shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def planted(seed, groups, most):
    """Copies with edits around the limit, in all sizes, and one line that stands in most texts."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    line = " ".join(word() for _ in range(12))
    rows, i = [], 0
    for _ in range(groups):
        base = [word() for _ in range(rng.choice([1, 3, 6, 7, 9, 14, 30, 60, 70, 130, 300]))]
        for _ in range(rng.randrange(1, most)):
            w = list(base)
            for _ in range(rng.randrange(0, 1 + len(w) // 25 + 1)):
                w[rng.randrange(len(w))] = word()
            w = w[rng.randrange(0, 1 + len(w) // 12) :]
            rows.append((i, " ".join(w) + (" " + line if rng.random() < 0.3 else "")))
            i += rng.randrange(1, 4)
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_planted_groups_equal_brute_force(spark, seed):
    rows = planted(seed, 60, 9)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(df).collect()} == brute(rows)


def test_one_large_group(spark):
    rng = random.Random(9)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(400):
        w = list(base)
        for _ in range(rng.randrange(5)):
            w[rng.randrange(len(w))] = f"x{i}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(df).collect()} == brute(rows)


def test_odd_rows(spark):
    a = "one two three four five six seven eight"
    rows = [(5, a, 1), (3, a.upper(), 2), (3, "other text of this id in some words", 3), (None, a, 4), (7, None, 5), (8, "", 6), (9, " \n\t", 7), (10, "two words", 8), (11, "Two  words", 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, key int")
    got = sorted(((-1 if r.doc_id is None else r.doc_id), r.n_shingles, r.component_id) for r in near_duplicates(df).collect())
    assert got == [(-1, 4, None), (3, 4, 3), (3, 4, 3), (5, 4, 3), (7, 0, 7), (8, 0, 8), (9, 0, 9), (10, 1, 10), (11, 1, 10)]
    assert near_duplicates(df.where("doc_id > 100")).count() == 0


def test_allocation_reaches_what_it_needs():
    rng = np.random.default_rng(4)
    place, key = np.repeat([0, 1], [6, 9]), rng.integers(0, 2**60, 15).astype(np.uint64)
    level = rng.integers(4, 40, 15)
    pick, before = allocate_wide(place, key, level, np.array([6, 4]), np.array([3, 7]))
    assert (place[pick] == 1).all() and len(pick) == 5
    assert level[pick].max() <= np.sort(level[6:])[4] and before.tolist() == list(range(3, 8))
    # one cell of four is not repeated and counts two for nothing: three more are needed
    tag = np.array([0, 64, 64, 1, 65, 2])
    at, chosen = allocate_narrow(np.zeros(6, np.int64), tag, np.array([8, 4, 4, 4, 40, 8]), np.array([4]), np.array([5]))
    assert len(at) == 6
    reached = 2 + sum(2 if chosen[tag & 63 == c].all() else int(chosen[tag & 63 == c].any()) for c in range(3))
    assert reached >= 5


def test_bitmap_bound_never_falls_below(rng=np.random.default_rng(1)):
    for _ in range(300):
        x = np.unique(rng.integers(0, 2**64, rng.integers(1, 300), dtype=np.uint64))
        y = np.unique(np.concatenate((rng.choice(x, rng.integers(0, len(x) + 1), replace=False), rng.integers(0, 2**64, rng.integers(0, 300), dtype=np.uint64))))
        if len(y):
            a, b = set_bits(np.concatenate((x, y)), np.array([len(x), len(y)]))
            assert most_shared(a, b, len(x), len(y)) >= len(np.intersect1d(x, y))
