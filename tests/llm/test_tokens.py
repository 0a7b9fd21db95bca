import random
import zlib

import numpy as np
from bucketjoin import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from bucketjoin.llm.packed_ids import bits_for, decode_block, encode_block, new_path, pack, read_ids, unpack, unpack_slice, write_ids, ids_digest
from bucketjoin.llm.pieces import PieceTable
from bucketjoin.llm.token_counts import token_counts

PATH = str(_tokenizer_assets.path("byte_bpe_50k.json"))
TRICKY = [
    "", " ", "  ", "\n", "a", " a", "it's", "it'sabc", "we've'll 're 'd don't!'s", "x '  y", "\n's", "a \n b", "a\n\nb", "tab\t\tx ", "end   ", "3.14 and 1,000", "é è ç", "×÷ a×b",
    "“quoted” — dash…", "naïve café's", "<|endoftext|> mid <|endoftext|>", "日本語 text", "a b", " x", "''s", "'", "'re", " 're", "x\x1cy", "Привет мир", "a'", "l'", "''ll", "A'S", "1's", "\r\n x", "!\n?", "é",
]


def reference():
    return Tokenizer.from_file(PATH)


def as_bytes(texts):
    raw = [t.encode() for t in texts]
    offs = np.concatenate(([0], np.cumsum([len(r) for r in raw]))).astype(np.int64)
    return np.frombuffer(b"".join(raw), np.uint8), offs


def test_ids_equal_the_library():
    rng = random.Random(3)
    alphabet = list(" \n\t'aAbsdtmrevl019.,!é×“—Ж") + ["'s", "  ", "the"]
    texts = TRICKY + ["".join(rng.choice(alphabet) for _ in range(rng.randrange(40))) for _ in range(3000)]
    t = PieceTable(PATH)
    data, offs = as_bytes(texts)
    flat, n = t.ids(data, offs)
    want = [e.ids for e in reference().encode_batch(texts, add_special_tokens=False)]
    assert [len(w) for w in want] == n.tolist() == t.count(data, offs).tolist()
    assert flat.tolist() == [i for w in want for i in w]


def test_counts(spark):
    rows = [(1, "it's here", "x"), (1, "it's here", "x"), (None, None, None), (2, "", "y"), (3, "ab " * 4000, "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts(df, PATH).collect())
    ref = reference()
    want = sorted((i or 0, len((t or "").encode()), len(ref.encode(t or "", add_special_tokens=False).ids)) for i, t, _ in rows)
    assert [g[:3] for g in got] == want and all(g[3] == (g[2] > 512) for g in got)
    assert token_counts(df.limit(0), PATH).count() == 0


@pytest.mark.parametrize("vocabulary", [2, 3, 200, 256, 4097, 50257, 100_000, 2**20 + 1])
def test_packing_round_trip(vocabulary):
    rng = np.random.default_rng(vocabulary)
    bits = bits_for(vocabulary)
    for n in (0, 1, 7, 64, 1001):
        ids = rng.integers(0, vocabulary, n)
        raw = pack(ids, bits)
        assert len(raw) == (n * bits + 63) // 64 * 8
        assert (unpack(raw, bits, n) == ids).all()
        for lo, hi in ((0, n), (n // 3, n // 2), (n, n)):
            assert (unpack_slice(raw, bits, lo, hi) == ids[lo:hi]).all()
        if n > 3:
            block = encode_block(ids, [2, 2, n], bits)
            assert (decode_block(block)[0] == ids).all() and (decode_block(block, 2)[0] == ids[2:]).all() and not len(decode_block(block, 1)[0])
    with pytest.raises(ValueError):
        pack(np.array([2**bits]), bits)


def test_files(spark):
    rows = [(5, "five words are in here"), (2, None), (9, "it's " * 3000), (2, "twice"), (0, "<|endoftext|>"), (None, "no id")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    path = new_path(spark)
    write_ids(df, path, PATH, 50257, end_id=2)
    got = {(r.doc_id, r.n_tokens): r for r in ids_digest(spark, path).collect()}
    ref = reference()
    lengths = {}
    for i, t in rows:
        ids = [*ref.encode(t or "", add_special_tokens=False).ids, 2]
        r = got[(i, len(ids))]
        assert r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        lengths[(i, len(ids))] = r.start
    order = sorted(got.values(), key=lambda r: r.start)
    assert [r.start for r in order] == np.concatenate(([0], np.cumsum([r.n_tokens for r in order])[:-1])).tolist()
    assert [r.doc_id for r in order] == [None, 0, 2, 2, 5, 9]
    full = {r.start: r.ids for r in read_ids(spark, path).collect()}
    assert all(zlib.crc32(np.array(full[r.start], "<u4").tobytes()) == r.ids_crc32 for r in order)
    empty = new_path(spark)
    write_ids(df.limit(0), empty, PATH, 50257, end_id=2)
    assert ids_digest(spark, empty).count() == 0
