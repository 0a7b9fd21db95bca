"""Quality classifier learnt from positive and unlabelled texts.

A small network on text statistics is fitted by the non-negative unbiased risk of
positive-unlabelled learning: ``prior * E_pos[loss(+)] + max(0, E_unl[loss(-)] -
prior * E_pos[loss(-)])``.  The positives are rows marked good, the unlabelled rows
are any documents of the training folds, and the class prior is estimated from the
marked rows of the training folds.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import lean
from .textbytes import chunks, mix, text_column, words

__all__ = ["features", "QualityModel", "fit_pu", "train_quality", "score_quality", "held_out"]

MAX_POSITIVE, MAX_UNLABELLED = 6000, 12000
_U = np.uint64


def _byte_groups() -> np.ndarray:
    groups = ["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t", "\n\r", ".", ",", "!", "?", "|", "#$%&*", "'\"()-:;/", "<>[]{}=+_\\~^`@"]
    g = np.full(256, len(groups), np.uint8)
    for i, s in enumerate(groups):
        g[[ord(c) for c in s]] = i
    g[128:] = len(groups) + 1
    return g


_GROUP = _byte_groups()
_N_GROUPS = int(_GROUP.max()) + 1


def _distinct(doc: np.ndarray, h: np.ndarray, n: int) -> np.ndarray:
    """Distinct values of each document."""
    key = mix(h + doc.astype(np.uint64) * _U(0x9E3779B97F4A7C15))
    return np.bincount(doc[np.unique(key, return_index=True)[1]], minlength=n)


def features(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Statistics of whole texts: shares of byte groups, word shapes and repetition."""
    n = len(offs) - 1
    size = (offs[1:] - offs[:-1]).astype(float)
    doc_of = np.repeat(np.arange(n), offs[1:] - offs[:-1])
    hist = np.bincount(doc_of * _N_GROUPS + _GROUP[data], minlength=n * _N_GROUPS).reshape(n, _N_GROUPS)
    share = hist / np.maximum(size, 1)[:, None]
    starts, ends, h, doc = words(data, offs)
    count = np.bincount(doc, minlength=n).astype(float)
    safe = np.maximum(count, 1)
    length = (ends - starts).astype(float)
    mean = np.bincount(doc, length, n) / safe
    spread = np.sqrt(np.maximum(np.bincount(doc, length**2, n) / safe - mean**2, 0))
    if len(h) > 1:
        same_doc = doc[1:] == doc[:-1]
        repeat = np.bincount(doc[1:], same_doc & (h[1:] == h[:-1]), n) / safe
        pair = h[1:] * _U(3) + h[:-1]
        pairs = _distinct(doc[1:][same_doc], pair[same_doc], n) if same_doc.any() else np.zeros(n)
    else:
        repeat, pairs = np.zeros(n), np.zeros(n)
    kinds = _distinct(doc, h, n) if len(h) else np.zeros(n)
    first, last = data[starts], data[ends - 1]
    group_last = _GROUP[last] if len(h) else np.zeros(0, np.uint8)
    cap = np.bincount(doc, (first >= 65) & (first <= 90), n) / safe
    sign_end = np.bincount(doc, group_last == 10, n) / safe
    bang_end = np.bincount(doc, group_last == 7, n) / safe
    stop_end = np.bincount(doc, group_last == 5, n) / safe
    lone = np.bincount(doc, (length == 1) & (group_last == 9), n) / safe
    lines = hist[:, 4] + 1.0
    cols = [np.log1p(size), np.log1p(count), mean / 10, spread / 10, repeat, kinds / safe, pairs / safe, cap, sign_end, bang_end, stop_end, lone, np.log1p(lines) / 5, count / lines / 100]
    return np.column_stack([share, *cols]).astype(np.float64)


@dataclass
class QualityModel:
    """Standardisation and a network with one hidden layer; a constant score without training rows."""

    mean: np.ndarray | None
    scale: np.ndarray | None
    weights: list[np.ndarray] | None
    prior: float

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.full(len(x), self.prior)
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        w1, b1, w2, b2 = self.weights
        g = np.tanh(z @ w1 + b1) @ w2 + b2
        return 1 / (1 + np.exp(-np.clip(g, -30, 30)))


def fit_pu(pos: np.ndarray, unl: np.ndarray, prior: float, hidden: int = 24, steps: int = 600, rate: float = 0.01, decay: float = 1e-3, seed: int = 7) -> QualityModel:
    """Minimise the non-negative risk by full-batch Adam; where the estimated negative risk drops below 0, step against it."""
    if not len(pos) or not len(unl):
        return QualityModel(None, None, None, prior)
    both = np.concatenate((pos, unl))
    mean, scale = unl.mean(0), both.std(0) + 1e-6
    p, u = (np.clip((a - mean) / scale, -6, 6) for a in (pos, unl))
    rng = np.random.default_rng(seed)
    w = [rng.normal(0, 1 / np.sqrt(p.shape[1]), (p.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 0.1, hidden), np.array(np.log(prior / (1 - prior)))]
    m, v = [np.zeros_like(a) for a in w], [np.zeros_like(a) for a in w]
    sig = lambda g: 1 / (1 + np.exp(-np.clip(g, -30, 30)))
    for t in range(1, steps + 1):
        hp, hu = np.tanh(p @ w[0] + w[1]), np.tanh(u @ w[0] + w[1])
        gp, gu = hp @ w[2] + w[3], hu @ w[2] + w[3]
        neg = np.logaddexp(0, gu).mean() - prior * np.logaddexp(0, gp).mean()
        d_pos = -prior * sig(-gp) / len(p)  # of the positives' own risk
        d_neg_p, d_neg_u = -prior * sig(gp) / len(p), sig(gu) / len(u)
        if neg < 0:
            dp, du = -d_neg_p, -d_neg_u
        else:
            dp, du = d_pos + d_neg_p, d_neg_u
        bp, bu = dp[:, None] * w[2] * (1 - hp**2), du[:, None] * w[2] * (1 - hu**2)
        grads = [p.T @ bp + u.T @ bu + decay * w[0], bp.sum(0) + bu.sum(0), hp.T @ dp + hu.T @ du + decay * w[2], dp.sum() + du.sum()]
        for i, g in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.999 * v[i] + 0.001 * g * g
            w[i] = w[i] - rate * (m[i] / (1 - 0.9**t)) / (np.sqrt(v[i] / (1 - 0.999**t)) + 1e-8)
    return QualityModel(mean, scale, w, prior)


def held_out(id_col: str = "doc_id", folds: int = 5):
    """True where crc32 of the id as text leaves remainder 0; a null id counts as the empty string."""
    return (F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % folds) == 0


def _featured(docs: DataFrame, extra: list[str]) -> DataFrame:
    """``doc_id``, the columns ``extra`` and the feature vector."""
    ddl = {n: t for n, t in docs.dtypes}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs):
                x = features(d, o)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([*(b.column(i).slice(lo, hi - lo) for i in range(1 + len(extra))), lists], names=["doc_id", *extra, "x"])

    return docs.select("doc_id", *extra, "text").mapInArrow(lean(run), "doc_id long, " + "".join(f"{c} {ddl[c]}, " for c in extra) + "x array<double>")


def train_quality(docs: DataFrame, labels: DataFrame, folds: int = 5, max_positive: int = MAX_POSITIVE, max_unlabelled: int = MAX_UNLABELLED, prior: float | None = None) -> QualityModel:
    """Fit on a bounded sample of the training folds.

    Of the good rows the ``max_positive`` ids with the smallest hash are taken, of
    all documents the ``max_unlabelled`` ones; only their features reach the driver.
    Labels of the held-out fold are never read.
    """
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("q")).where(F.col("q").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(folds=folds))
    if prior is None:
        r = marks.agg(F.sum("q").alias("good"), F.count("q").alias("n")).first()
        prior = ((r.good or 0) + 1) / ((r.n or 0) + 2)
    order = F.xxhash64("doc_id")
    chosen_p = marks.where("q = 1").select("doc_id").distinct().orderBy(order, "doc_id").limit(max_positive)
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where(F.col("doc_id").isNotNull() & ~held_out(folds=folds))
    chosen_u = ids.distinct().orderBy(order, "doc_id").limit(max_unlabelled)
    chosen = chosen_p.withColumn("p", F.lit(1)).unionByName(chosen_u.withColumn("p", F.lit(0))).groupBy("doc_id").agg(F.max("p").alias("pos"), F.min("p").alias("only"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"))
    got = _featured(texts.join(F.broadcast(chosen), "doc_id"), ["pos", "only"]).toPandas().sort_values("doc_id", kind="stable")
    if got.empty:
        return QualityModel(None, None, None, prior)
    x = np.array(got.x.tolist())
    return fit_pu(x[got.pos == 1], x[got.only == 0], prior)


def score_quality(docs: DataFrame, model: QualityModel, threshold: float = 0.3, folds: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every document, from its text alone.

    A null or empty text gets the model's score of zero statistics; without any
    training rows every score is the prior (0.5 without labels).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs):
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(model.score(features(d, o)))], names=["doc_id", "score"])

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    out = src.mapInArrow(lean(run), "doc_id long, score double")
    return out.select("doc_id", held_out(folds=folds).alias("held_out"), "score", F.when(F.col("score") >= threshold, 1).otherwise(0).cast("int").alias("predicted"))
