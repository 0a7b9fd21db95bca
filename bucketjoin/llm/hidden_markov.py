"""A hidden Markov language model over words.

Emissions are class-based so that the model has a fixed size: each of the most
frequent words is a class of its own, every other word belongs to one of some
classes by its ending, and within such a class words are weighted by their corpus
counts.  Baum-Welch expectations are computed per partition and summed; the
likelihood of a text comes from the scaled forward recursion times the within-class
probabilities.  Counts of all words stay in a table; a block of documents gets the
counts of its own words by a join.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import drop, lean, stage
from .textbytes import chunks, first_and_codes, mix, text_column, words

__all__ = ["HmmModel", "in_training", "word_counts", "train_hmm", "start_counts", "score_documents", "forward_log10", "expectations"]

_U = np.uint64
END = 0x0123456789ABCDEF  # key of the end token
RARE = 4096
PROFILE = 128  # numbers of a text's profile
_LOW = np.arange(256, dtype=np.int64)
_LOW[65:91] += 32


def in_training(id_col: str = "doc_id", folds: int = 10):
    """False where crc32 of the id as text leaves remainder 0; a null id counts as the empty string."""
    return (F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % folds) != 0


def tokens(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word keys, ending classes and documents; END closes each document."""
    starts, ends, h, doc = words(data, offs)
    a = _LOW[data[ends - 1]] if len(ends) else np.zeros(0, np.int64)
    b = np.where(ends - 2 >= starts, _LOW[data[ends - 2]] if len(ends) else 0, 0)
    c = np.where(ends - 3 >= starts, _LOW[data[ends - 3]] if len(ends) else 0, 0)
    rare = ((a * 0x9E3779B1 + b * 0x85EBCA77 + c * 0xC2B2AE3D) >> 7) % RARE
    return h, rare, doc


@dataclass
class HmmModel:
    """Keys of own-class words (sorted) with their counts, start, transition and emission tables, and totals."""

    top: np.ndarray
    top_count: np.ndarray
    start: np.ndarray
    trans: np.ndarray
    emit: np.ndarray  # class by state: own-class words, then ending classes, then the end token
    rare_count: np.ndarray  # occurrences of each ending class
    rare_kinds: np.ndarray  # distinct words of each ending class
    end_count: int
    n: int
    v: int

    def classes(self, h: np.ndarray, rare: np.ndarray) -> np.ndarray:
        if not len(self.top):
            return rare.copy()
        at = np.minimum(np.searchsorted(self.top, h), len(self.top) - 1)
        return np.where(self.top[at] == h, at, len(self.top) + rare)


def _lookup(model: HmmModel, h: np.ndarray, rare: np.ndarray) -> np.ndarray:
    """Classes, looked up once per distinct key."""
    if not len(h):
        return np.zeros(0, np.int64)
    uniq, at, codes = first_and_codes(h)
    return model.classes(uniq, rare[at])[codes]


def _with_end(cls: np.ndarray, doc: np.ndarray, n_docs: int, end: int) -> tuple[np.ndarray, np.ndarray]:
    """Class sequences with the end token after each document, and the length of each."""
    size = np.bincount(doc, minlength=n_docs)
    return np.insert(cls, np.cumsum(size), end), size + 1


def _batches(size: np.ndarray, most: int = 400_000) -> Iterator[np.ndarray]:
    """Sequences by falling length, in groups of bounded padded size."""
    order, lo = np.argsort(-size, kind="stable"), 0
    while lo < len(order):
        n = max(1, min(most // max(int(size[order[lo]]), 1), 1024))
        yield order[lo : lo + n]
        lo += n


def _padded(seq: np.ndarray, begin: np.ndarray, size: np.ndarray, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Time-major observations of the picked sequences (falling length) and how many are alive at each step."""
    steps = int(size[pick[0]])
    at = begin[pick][None, :] + np.arange(steps)[:, None]
    alive = (np.arange(steps)[:, None] < size[pick][None, :]).sum(1)
    return seq[np.minimum(at, len(seq) - 1)], alive


def forward_log10(start: np.ndarray, trans: np.ndarray, emit: np.ndarray, seq: np.ndarray, size: np.ndarray) -> np.ndarray:
    """log10 likelihood of each sequence by the scaled forward recursion."""
    begin, out = np.cumsum(size) - size, np.zeros(len(size))
    for pick in _batches(size, 1_000_000):
        obs, alive = _padded(seq, begin, size, pick)
        a, total = start * emit[obs[0]], np.zeros(len(pick))
        for t in range(len(obs)):
            m = alive[t]
            if t:
                a = (a[:m] @ trans) * emit[obs[t, :m]]
            c = a.sum(1)
            a /= c[:, None]
            total[:m] += np.log10(c)
        out[pick] = total
    return out


def expectations(start: np.ndarray, trans: np.ndarray, emit: np.ndarray, seq: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Expected starts, transitions and emissions of the sequences."""
    k, begin = len(start), np.cumsum(size) - size
    e_start, e_trans, e_emit = np.zeros(k), np.zeros((k, k)), np.zeros_like(emit)
    for pick in _batches(size):
        obs, alive = _padded(seq, begin, size, pick)
        steps = len(obs)
        e = emit[obs]
        alpha, scale = np.zeros(e.shape), np.ones(obs.shape)
        alpha[0] = start * e[0]
        for t in range(steps):
            m = alive[t]
            if t:
                alpha[t, :m] = (alpha[t - 1, :m] @ trans) * e[t, :m]
            scale[t, :m] = alpha[t, :m].sum(1)
            alpha[t, :m] /= scale[t, :m, None]
        e /= scale[:, :, None]
        beta, acc = np.ones(e.shape[1:]), np.zeros((k, k))
        for t in range(steps - 1, 0, -1):
            m = alive[t]
            w = e[t, :m] * beta[:m]
            acc += alpha[t - 1, :m].T @ w
            beta[:m] = w @ trans.T
            alpha[t - 1, :m] *= beta[:m]  # now the state probabilities
        e_trans += acc * trans
        e_start += alpha[0].sum(0)
        live = np.arange(obs.shape[1])[None, :] < alive[:, None]
        o, g = obs[live], alpha[live]
        for s in range(k):
            e_emit[:, s] += np.bincount(o, g[:, s], len(emit))
    return e_start, e_trans, e_emit


def word_counts(train: DataFrame) -> DataFrame:
    """``h, r, c`` of every distinct word of the training texts (END with r = -1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            got = []
            for _, _, d, o in chunks(data, offs):
                h, rare, _ = tokens(d, o)
                if len(h):
                    uniq, at, codes = first_and_codes(h)
                    got.append((uniq, rare[at], np.bincount(codes)))
            h, r, c = (np.concatenate(x) for x in zip(*got, strict=True)) if got else (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))
            if len(h):
                uniq, at, codes = first_and_codes(h)
                h, r, c = uniq, r[at], np.bincount(codes, c).astype(np.int64)
            h = np.append(h.view(np.int64), END)
            yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(np.append(r, -1).astype(np.int32)), pa.array(np.append(c, b.num_rows).astype(np.int64))], names=["h", "r", "c"])

    return train.select("text").mapInArrow(run, "h long, r int, c long").groupBy("h", "r").agg(F.sum("c").alias("c"))


def _normalised(e: np.ndarray, share: np.ndarray, weight: float = 20.0, floor: float = 0.1) -> np.ndarray:
    """Emission columns smoothed towards the corpus shares of the classes; each sums to 1.

    ``floor`` per class keeps words that a state has not met as likely as the base model keeps unknown ones.
    """
    e = e + weight * share[:, None] + floor
    return e / e.sum(0)


def _sequences(batch: pa.RecordBatch, model: HmmModel) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Class sequences of a batch's texts, end tokens included, and the length of each."""
    data, offs = text_column(batch, "text")
    for lo, hi, d, o in chunks(data, offs):
        h, rare, doc = tokens(d, o)
        yield _with_end(_lookup(model, h, rare), doc, hi - lo, len(model.emit) - 1)


def _profiles(seq: np.ndarray, size: np.ndarray) -> np.ndarray:
    """A vector for each sequence: roots of its classes' counts, hashed to few places, of one length; whole numbers, so that sums are exact."""
    at = np.repeat(np.arange(len(size)), size) * PROFILE + (mix(seq.astype(np.uint64) + _U(1)) % _U(PROFILE)).astype(np.int64)
    x = np.sqrt(np.bincount(at, minlength=len(size) * PROFILE).reshape(-1, PROFILE))
    return np.rint(x * (1024 / np.sqrt((x**2).sum(1, keepdims=True)))).astype(np.int16)


def _summed(profiles: DataFrame, fn, shape: tuple[int, ...]) -> np.ndarray:
    """Sum of ``fn`` (whole numbers) over all staged profiles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(shape)
        for b in batches:
            for raw in b.column(0):
                total += fn(np.frombuffer(raw.as_py(), np.int16).reshape(-1, PROFILE).astype(float))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(total.size)), pa.array(total.ravel().astype(np.int64))], names=["i", "v"])

    got = profiles.mapInArrow(lean(run), "i long, v long").groupBy("i").agg(F.sum("v").alias("v")).toPandas()
    out = np.zeros(int(np.prod(shape)))
    out[got.i.to_numpy()] = got.v.to_numpy()
    return out.reshape(shape)


def _near(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return (x @ centres.T).argmax(1)


def _centres(profiles: DataFrame, k: int, rounds: int = 12) -> np.ndarray:
    """Directions of ``k`` groups of all profiles (spherical k-means, begun on both sides of the mean along the main axes)."""
    ones = lambda x: np.column_stack((x, np.ones(len(x))))
    m = _summed(profiles, lambda x: ones(x).T @ ones(x), (PROFILE + 1, PROFILE + 1))
    mean = m[-1, :-1] / m[-1, -1]
    value, axis = np.linalg.eigh(m[:-1, :-1] / m[-1, -1] - np.outer(mean, mean))
    c = []
    for j in range(k):
        v = axis[:, -1 - j // 2]
        v = v * np.sign(v[np.abs(v).argmax()]) * np.sqrt(max(value[-1 - j // 2], 0.0))
        c.append(mean + (v if j % 2 == 0 else -v))
    c = np.array(c)
    c /= np.sqrt((c**2).sum(1, keepdims=True))
    for _ in range(rounds):
        new = _summed(profiles, lambda x, c=c: np.eye(k)[_near(x, c)].T @ x, (k, PROFILE))
        size = np.sqrt((new**2).sum(1, keepdims=True))
        new = np.where(size > 0, new / np.maximum(size, 1e-9), c)  # a group that lost all its members stays where it was
        if np.array_equal(new, c):
            break
        c = new
    return c


def start_counts(train: DataFrame, model: HmmModel, k: int) -> np.ndarray:
    """Class counts of ``k`` groups of all training texts, each text in the group its profile is nearest to."""

    def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [_profiles(seq, size).tobytes() for seq, size in _sequences(b, model)]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], names=["x"])

    profiles, path = stage(train.select("text").mapInArrow(lean(profile), "x binary"), "profiles")
    centres = _centres(profiles, k)
    drop(train.sparkSession, path)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(model.emit) * k, np.int64)
        for b in batches:
            for seq, size in _sequences(b, model):
                total += np.bincount(seq * k + np.repeat(_near(_profiles(seq, size).astype(float), centres), size), minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["i", "v"])

    got = train.select("text").mapInArrow(lean(counted), "i long, v long").groupBy("i").agg(F.sum("v").alias("v")).toPandas()
    out = np.zeros(len(model.emit) * k)
    out[got.i.to_numpy()] = got.v.to_numpy()
    return out.reshape(-1, k)


def _e_step(train: DataFrame, model: HmmModel) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Expectations of all training texts, summed over partitions; only totals of the fixed-size model reach the driver."""
    k, n_class = len(model.start), len(model.emit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start, trans, emit = np.zeros(k), np.zeros((k, k)), np.zeros((n_class, k))
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs, 16 << 20):
                parts = []
                for l2, h2, d2, o2 in chunks(d, o):
                    h, rare, doc = tokens(d2, o2)
                    parts.append(_with_end(_lookup(model, h, rare), doc, h2 - l2, n_class - 1))
                seq, size = (np.concatenate(x) for x in zip(*parts, strict=True))
                for total, part in zip((start, trans, emit), expectations(model.start, model.trans, model.emit, seq, size), strict=True):
                    total += part
        keep = np.flatnonzero(emit.any(1))
        key = np.concatenate((keep, [-1], np.arange(-2, -2 - k, -1)))
        yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), *(pa.array(np.concatenate((emit[keep, s], [start[s]], trans[:, s]))) for s in range(k))], names=["key", *(f"s{s}" for s in range(k))])

    got = train.select("text").mapInArrow(run, "key long, " + ", ".join(f"s{s} double" for s in range(k))).groupBy("key").agg(*(F.sum(f"s{s}").alias(f"s{s}") for s in range(k))).toPandas()
    key, val = got.key.to_numpy(), got.drop(columns="key").to_numpy(float)
    start, trans, emit = np.zeros(k), np.zeros((k, k)), np.zeros((n_class, k))
    if len(key):
        emit[key[key >= 0]] = val[key >= 0]
        start = val[key == -1].sum(0)
        trans[-2 - key[key < -1]] = val[key < -1]
    return start, trans, emit


def train_hmm(train: DataFrame, counts: DataFrame, states: int = 6, own_words: int = 50_000, iterations: int = 2) -> HmmModel:
    """Baum-Welch over all training texts.

    ``own_words`` and the number of ending classes fix the model's size.  The start
    comes from grouping all training texts by their profiles; every iteration takes
    all of them, too.
    """
    totals = counts.groupBy("r").agg(F.sum("c").alias("c"), F.count("*").alias("v")).collect()
    n, v = sum(t.c for t in totals), sum(t.v for t in totals)
    top = counts.where("r >= 0").orderBy(F.desc("c"), "h").limit(own_words).toPandas()
    key = top.h.to_numpy(np.int64).view(np.uint64)
    order = np.argsort(key)
    rare_count, rare_kinds = np.zeros(RARE), np.zeros(RARE)
    for t in totals:
        if t.r >= 0:
            rare_count[t.r], rare_kinds[t.r] = t.c, t.v
    own = top.r.to_numpy(np.int64)
    rare_count -= np.bincount(own, top.c.to_numpy(float), RARE)
    rare_kinds -= np.bincount(own, minlength=RARE)
    end_count = sum(t.c for t in totals if t.r < 0)
    share = np.concatenate((top.c.to_numpy(float)[order], rare_count, [end_count])) + 0.1
    share /= share.sum()
    model = HmmModel(key[order], top.c.to_numpy(np.int64)[order], np.full(states, 1 / states), np.full((states, states), 0.06 / max(states - 1, 1)), np.repeat(share[:, None], states, 1), rare_count, rare_kinds, int(end_count), int(n), int(v))
    np.fill_diagonal(model.trans, 0.94)
    model.trans /= model.trans.sum(1, keepdims=True)
    if not n:
        return model
    model.emit = _normalised(start_counts(train, model, states), share, 200.0)
    for _ in range(iterations):
        start, trans, emit = _e_step(train, model)
        model.start = (start + 1.0) / (start.sum() + states)
        model.trans = (trans + 0.5) / (trans.sum(1, keepdims=True) + 0.5 * states)
        model.emit = _normalised(emit, share)
    return model


def score_documents(docs: DataFrame, counts: DataFrame, model: HmmModel, block_bytes: int = 16 << 20) -> DataFrame:
    """Scores of every document: the base model's and the hidden Markov model's log10 probabilities.

    Documents are hashed into blocks of about ``block_bytes``.  A block's words
    outside the own-class ones meet their counts in a join by word, and return to
    the block, so a task holds one block and its words only.
    A null or empty text is its end token alone; without training texts all words
    are unknown (``train_tokens`` 0) and both scores are those of one unknown word
    type.  Rows are scored one by one.
    """
    n_bytes = docs.agg(F.sum(F.octet_length("text")).alias("n")).first().n or 0
    blocks = max(1, -(-n_bytes // block_bytes))
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"), (~in_training()).alias("held_out"))
    src = src.withColumn("block", F.pmod(F.xxhash64("doc_id", F.octet_length("text")), F.lit(blocks)).cast("int"))

    def need(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            block = b.column(0).to_numpy(zero_copy_only=False).astype(np.uint64)
            got = []
            for lo, hi, d, o in chunks(data, offs):
                h, rare, doc = tokens(d, o)
                if len(h):
                    uniq, _, codes = first_and_codes(h)
                    out = model.classes(uniq, np.zeros(len(uniq), np.int64)) >= len(model.top)
                    keep = out[codes]
                    h, of = h[keep], block[lo:hi][doc[keep]]
                    _, at, _ = first_and_codes(h ^ (of * _U(0x9E3779B97F4A7C15)))
                    got.append((h[at], of[at]))
            if got:
                h, of = (np.concatenate(x) for x in zip(*got, strict=True))
                _, at, _ = first_and_codes(h ^ (of * _U(0x9E3779B97F4A7C15)))
                yield pa.RecordBatch.from_arrays([pa.array(of[at].astype(np.int32)), pa.array(h[at].view(np.int64))], names=["block", "h"])

    wanted = src.select("block", "text").mapInArrow(need, "block int, h long")
    known = wanted.join(counts.where("r >= 0").select("h", "c"), "h").select("block", "h", "c")
    base_log = lambda c: np.log10((c + 0.1) / (model.n + 0.1 * (model.v + 1)))
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        key = right.column("h").to_numpy().view(np.uint64)
        order = np.argsort(key, kind="stable")
        key, count = key[order], right.column("c").to_numpy()[order]
        out, seqs = [], []
        for b in left.to_batches():
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs):
                h, rare, doc = tokens(d, o)
                n_docs = hi - lo
                uniq, at, codes = first_and_codes(h) if len(h) else (h, np.zeros(0, np.int64), np.zeros(0, np.int64))
                cls = model.classes(uniq, rare[at])  # once per distinct word, like its count and logarithms
                own = len(model.top)
                c = np.zeros(len(uniq))
                inside = cls < own
                c[inside] = model.top_count[cls[inside]]
                if len(key):
                    at = np.minimum(np.searchsorted(key, uniq), len(key) - 1)
                    c = np.where(~inside & (key[at] == uniq), count[at], c)
                r = np.where(inside, 0, cls - own)
                within = np.where(inside, 0.0, np.log10((c + 0.1) / (model.rare_count[r] + 0.1 * (model.rare_kinds[r] + 1))))
                seq, size = _with_end(cls[codes], doc, n_docs, len(model.emit) - 1)
                seqs.append(seq.astype(np.int32))
                extra = np.bincount(doc, within[codes], n_docs)
                base = np.bincount(doc, base_log(c)[codes], n_docs) + base_log(model.end_count)
                seen = np.bincount(doc, (c > 0)[codes], n_docs).astype(np.int64) + (model.end_count > 0)
                out.append(pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(x)).slice(lo, n_docs) for x in ("doc_id", "held_out")] + [pa.array(size.astype(np.int64)), pa.array(seen), pa.array(np.full(n_docs, model.n)), pa.array(base), pa.array(extra)], schema=schema))
        done = pa.Table.from_batches(out, schema=schema)
        if not len(done):
            return done
        hmm = forward_log10(model.start, model.trans, model.emit, np.concatenate(seqs), done.column("n_tokens").to_numpy())
        return done.set_column(6, schema.field(6), pa.array(hmm + done.column("score").to_numpy()))

    return src.groupBy("block").cogroup(known.groupBy("block")).applyInArrow(score, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def language_model_scores(docs: DataFrame, **kwargs) -> DataFrame:
    """Train on the training folds of ``docs`` and score all of it."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
    train = docs.where(in_training())
    counts, _ = stage(word_counts(train), "word-counts")
    return score_documents(docs, counts, train_hmm(train, counts, **kwargs))
