import hashlib
import random

import numpy as np
import pytest

from bucketjoin.llm.repeats import remove_repeats, repeat_groups, repeated_spans


def brute(rows, least=100):
    seen, out = set(), {}
    for doc, text in sorted(rows):
        b = (text or "").encode()
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - least + 1):
            s = b[i : i + least]
            if s in seen:
                gone[i : i + least] = True
            seen.add(s)
        runs = int((gone & ~np.concatenate(([False], gone[:-1]))).sum()) if len(b) else 0
        out[doc] = (len(b), int(gone.sum()), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest())
    return out


def fixture():
    rng = random.Random(5)
    words = ["".join(rng.choice("abcdeé") for _ in range(rng.randrange(1, 9))) for _ in range(60)]
    def prose(n):
        return " ".join(rng.choice(words) for _ in range(n))
    passages = [prose(40) for _ in range(4)]
    rows = []
    for i in range(60):
        t = prose(rng.randrange(0, 60))
        for _ in range(rng.randrange(3)):
            p = rng.choice(passages)
            cut = rng.randrange(len(p) // 2)
            t += " " + p[cut:] + " " + prose(rng.randrange(20))
        rows.append((i, t))
    rows += [(100, rows[7][1]), (101, rows[7][1]), (102, "a" * 400), (103, "ab" * 150 + "a" * 120), (104, None), (105, ""), (106, "x" * 99)]
    return rows


def test_equals_brute_force(spark):
    rows = fixture()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute(rows)
    got = {r.doc_id: tuple(r)[1:] for r in remove_repeats(df).collect()}
    assert got == want


@pytest.mark.parametrize("most", [1, 3])
def test_split_bins_give_the_same_spans(spark, most):
    """Bins split by more bytes around the anchor, down to single strings."""
    df = spark.createDataFrame(fixture(), "doc_id long, text string")
    cover = lambda d: {(r.doc, x) for r in d.collect() for x in range(r.s, r.e)}
    assert cover(repeated_spans(df, most=most)) == cover(repeated_spans(df))


def test_one_line_in_every_document(spark):
    """A line of less than a string's length with other words around it: one anchor, many pieces."""
    rng = random.Random(3)
    line = "licensed to whom it may concern under the usual terms of this place."
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    rows = [(i, " ".join(word() for _ in range(6)) + " " + line + " " + " ".join(rng.choice(["same end of it", word() + word()]) for _ in range(6))) for i in range(300)]
    rows += [(1000 + i, rows[i][1][20:]) for i in range(0, 300, 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r.doc_id: tuple(r)[1:] for r in remove_repeats(df, most=5).collect()}
    assert got == brute(rows)


def test_repeated_ids_null_ids_and_repeated_rows(spark):
    a, b = "the quick brown fox jumps over a lazy dog and runs away from it all the day, " * 2, "q" * 130
    df = spark.createDataFrame([(1, a), (1, b), (1, b), (None, a), (None, b + "r"), (2, a + b)], "doc_id long, text string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.n_bytes, r.n_removed) for r in remove_repeats(df).collect())
    # rows without an id come first and keep their texts, but for what either repeats in itself
    own = lambda t: brute([(0, t)])[0][1]
    assert got[:2] == sorted([(-1, len(a), own(a)), (-1, len(b) + 1, own(b + "r"))])
    assert got[2:] == sorted([(1, len(a), len(a)), (1, len(b), len(b)), (1, len(b), len(b)), (2, len(a + b), len(a + b))])


def test_empty_table_and_extra_columns(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert remove_repeats(df).count() == 0
    df = spark.createDataFrame([(1, "t" * 150, "x", 3)], "doc_id long, text string, spans string, s int")
    assert remove_repeats(df).first().n_removed == 149


def test_groups_are_maximal():
    texts = [b"xxabcdefyy", b"zzabcdefww", b"qabcdq", b"abcd"]
    data = np.frombuffer(b"".join(texts), np.uint8)
    offs = np.cumsum([0] + [len(t) for t in texts])
    raw = data.tobytes()
    got = {(raw[p[0] : p[0] + n], len(p)) for n, p in repeat_groups(data, offs[:-1], offs[1:], 4)}
    assert got == {(b"abcdef", 2), (b"abcd", 4)}
