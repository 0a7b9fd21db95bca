"""Personal data: pattern spans, and a character BiLSTM with CRF transitions that adds to them."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import lean
from .textbytes import chunks, text_column

__all__ = ["KINDS", "base_spans", "PiiModel", "train_tagger", "labelled_windows", "train_from_documents", "find_personal_data", "redact"]

# Kinds in their order, and the patterns of the base finder (anchored so that each scans in linear time).
KINDS = ("email", "ip", "card", "phone")
_LOCAL = set("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_TRIGGER = np.zeros(256, bool)
_TRIGGER[[*range(48, 58), 64]] = True

Span = tuple[int, int, int]  # kind number, start, end in code points


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def valid(kind: int, s: str) -> bool:
    """The rule that a match of a kind has to pass."""
    if kind == 0:
        local, _, domain = s.rpartition("@")
        return bool(local) and set(local) <= _LOCAL and _DOMAIN.fullmatch(domain) is not None
    if kind == 1:
        p = s.split(".")
        return len(p) == 4 and all(x.isascii() and x.isdigit() and len(x.lstrip("0")) <= 3 and int(x) <= 255 for x in p)
    d = _digits(s)
    if kind == 2:
        return 13 <= len(d) <= 19 and luhn(d)
    return 9 <= len(d) <= 15


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each kind; a failing match is dropped and not retried."""
    out: list[Span] = []
    at, done = text.find("@"), 0
    while at >= 0:
        lo = at
        while lo > done and text[lo - 1] in _LOCAL:
            lo -= 1
        m = _DOMAIN.match(text, at + 1) if lo < at else None
        if m:
            done = m.end()
            out.append((0, lo, done))
        at = text.find("@", max(at + 1, done))
    for kind, pattern in ((1, _IP), (2, _CARD), (3, _PHONE)):
        out += [(kind, m.start(), m.end()) for m in pattern.finditer(text) if valid(kind, m.group())]
    return out


def spell(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in sorted(spans))


# ------------------------------------------------------------------ the tagger
_TAGS = 1 + 2 * len(KINDS)  # outside, then begin and inside of each kind
_CHARS = 98
WINDOW, STRIDE, REACH = 96, 48, 24


def char_ids(s: str) -> np.ndarray:
    """Printable ASCII characters one by one; letters beyond, white space and the rest as one class each. 0 pads."""
    c = np.frombuffer(s.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    out = np.where((c > 32) & (c < 127), c - 32, np.where(c >= 0xA0, 95, np.where(c == 32, 96, 97)))
    return out


def _allowed() -> np.ndarray:
    """Transition mask: the inside of a kind follows its own begin or inside only."""
    ok = np.ones((_TAGS, _TAGS), bool)
    for k in range(len(KINDS)):
        ok[:, 2 + 2 * k] = False
        ok[[1 + 2 * k, 2 + 2 * k], 2 + 2 * k] = True
    return ok


_OK = _allowed()


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


def _logsum(a: np.ndarray, axis: int) -> np.ndarray:
    m = a.max(axis, keepdims=True)
    return (m + np.log(np.exp(a - m).sum(axis, keepdims=True))).squeeze(axis)


@dataclass
class PiiModel:
    """Parameters: embedding, two LSTMs (input, recurrent, bias), emission layer, transitions."""

    p: dict[str, np.ndarray]

    def _lstm(self, x: np.ndarray, side: str, keep: bool = False):
        w, u, b = self.p["w" + side], self.p["u" + side], self.p["b" + side]
        steps, n, hid = x.shape[0], x.shape[1], u.shape[0]
        gates = x @ w + b
        h, c = np.zeros((n, hid)), np.zeros((n, hid))
        out, saved = np.empty((steps, n, hid)), []
        for t in range(steps):
            z = gates[t] + h @ u
            s = _sigmoid(z[:, : 3 * hid])
            g = np.tanh(z[:, 3 * hid :])
            i, f, o = s[:, :hid], s[:, hid : 2 * hid], s[:, 2 * hid :]
            before, c = c, f * c + i * g
            tc = np.tanh(c)
            if keep:
                saved.append((i, f, o, g, before, tc, h))
            h = o * tc
            out[t] = h
        return out, saved

    def _lstm_back(self, x: np.ndarray, saved: list, d_out: np.ndarray, side: str, grads: dict[str, np.ndarray]) -> np.ndarray:
        w, u = self.p["w" + side], self.p["u" + side]
        hid, dx = u.shape[0], np.empty_like(x)
        dh, dc = np.zeros(d_out.shape[1:]), np.zeros(d_out.shape[1:])
        for t in range(len(saved) - 1, -1, -1):
            i, f, o, g, before, tc, h = saved[t]
            dh = dh + d_out[t]
            dc = dc + dh * o * (1 - tc * tc)
            dz = np.concatenate((dc * g * i * (1 - i), dc * before * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - g * g)), 1)
            grads["w" + side] += x[t].T @ dz
            grads["u" + side] += h.T @ dz
            grads["b" + side] += dz.sum(0)
            dx[t] = dz @ w.T
            dh, dc = dz @ u.T, dc * f
        return dx

    def emissions(self, ids: np.ndarray) -> np.ndarray:
        """Scores (step, window, tag) for character ids (window, step)."""
        x = self.p["emb"][ids.T]
        fwd, _ = self._lstm(x, "f")
        bwd, _ = self._lstm(x[::-1], "b")
        return np.concatenate((fwd, bwd[::-1]), 2) @ self.p["wo"] + self.p["bo"]

    def transitions(self) -> np.ndarray:
        return np.where(_OK, self.p["tr"], -1e4)

    def loss(self, ids: np.ndarray, tags: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log-likelihood of the CRF and its gradients."""
        n, steps = ids.shape
        x = self.p["emb"][ids.T]
        fwd, keep_f = self._lstm(x, "f", True)
        bwd, keep_b = self._lstm(x[::-1], "b", True)
        h = np.concatenate((fwd, bwd[::-1]), 2)
        e = h @ self.p["wo"] + self.p["bo"]
        tr, start = self.transitions(), np.where(np.arange(_TAGS) % 2 == 0, -1e4, 0.0)
        start[0] = 0.0
        alpha, beta = np.empty_like(e), np.zeros_like(e)
        alpha[0] = e[0] + start
        for t in range(1, steps):
            alpha[t] = e[t] + _logsum(alpha[t - 1][:, :, None] + tr, 1)
        for t in range(steps - 2, -1, -1):
            beta[t] = _logsum(tr + (e[t + 1] + beta[t + 1])[:, None, :], 2)
        z = _logsum(alpha[-1], 1)
        d_e = np.exp(alpha + beta - z[None, :, None])
        y, rows = tags.T, np.arange(n)
        gold = e[np.arange(steps)[:, None], rows, y].sum(0) + tr[y[:-1], y[1:]].sum(0) + start[y[0]]
        d_tr = np.zeros_like(tr)
        for t in range(1, steps):
            d_tr += np.exp(alpha[t - 1][:, :, None] + tr + (e[t] + beta[t])[:, None, :] - z[:, None, None]).sum(0)
        np.add.at(d_tr, (y[:-1].ravel(), y[1:].ravel()), -1.0)
        d_e[np.arange(steps)[:, None], rows, y] -= 1.0
        d_e /= n
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        g["tr"] = np.where(_OK, d_tr / n, 0.0)
        g["wo"] = np.einsum("tnh,tnk->hk", h, d_e)
        g["bo"] = d_e.sum((0, 1))
        d_h = d_e @ self.p["wo"].T
        hid = fwd.shape[2]
        dx = self._lstm_back(x, keep_f, d_h[:, :, :hid], "f", g) + self._lstm_back(x[::-1], keep_b, d_h[::-1, :, hid:], "b", g)[::-1]
        np.add.at(g["emb"], ids.T, dx)
        return float((z - gold).mean()), g

    def decode(self, ids: np.ndarray) -> np.ndarray:
        """Best tag sequence of each window (window, step)."""
        e, tr = self.emissions(ids), self.transitions()
        steps, n, _ = e.shape
        start = np.where(np.arange(_TAGS) % 2 == 0, -1e4, 0.0)
        start[0] = 0.0
        best, back = e[0] + start, np.empty(e.shape, np.int8)
        for t in range(1, steps):
            s = best[:, :, None] + tr
            back[t] = s.argmax(1)
            best = s.max(1) + e[t]
        out = np.empty((n, steps), np.int64)
        out[:, -1] = best.argmax(1)
        for t in range(steps - 1, 0, -1):
            out[:, t - 1] = back[t][np.arange(n), out[:, t]]
        return out


def train_tagger(windows: list[tuple[str, list[Span]]], embed: int = 10, hidden: int = 16, steps: int = 320, batch: int = 48, rate: float = 0.02, seed: int = 5) -> PiiModel:
    """Fit on labelled windows of at most ``WINDOW`` characters by Adam."""
    rng = np.random.default_rng(seed)
    ids, tags = np.zeros((len(windows), WINDOW), np.int64), np.zeros((len(windows), WINDOW), np.int64)
    for i, (s, spans) in enumerate(windows):
        ids[i, : len(s)] = char_ids(s)[:WINDOW]
        for k, lo, hi in spans:
            tags[i, lo:hi] = 2 + 2 * k
            tags[i, lo] = 1 + 2 * k
    p = {"emb": rng.normal(0, 0.5, (_CHARS, embed)), "wo": rng.normal(0, 0.2, (2 * hidden, _TAGS)), "bo": np.zeros(_TAGS), "tr": np.zeros((_TAGS, _TAGS))}
    p["bo"][0] = 2.0
    for side in "fb":
        p |= {"w" + side: rng.normal(0, 0.3, (embed, 4 * hidden)), "u" + side: rng.normal(0, 0.2, (hidden, 4 * hidden)), "b" + side: np.zeros(4 * hidden)}
        p["b" + side][hidden : 2 * hidden] = 1.0
    model = PiiModel(p)
    m, v = ({k: np.zeros_like(a) for k, a in p.items()} for _ in range(2))
    for t in range(1, steps + 1):
        pick = rng.integers(0, len(ids), batch)
        _, g = model.loss(ids[pick], tags[pick])
        norm = np.sqrt(sum(float((a * a).sum()) for a in g.values()))
        pace = rate * min(1.0, 2 * (1 - t / (steps + 1)))
        for k, a in g.items():
            a = a * min(1.0, 5.0 / (norm + 1e-9))
            m[k] = 0.9 * m[k] + 0.1 * a
            v[k] = 0.99 * v[k] + 0.01 * a * a
            p[k] -= pace * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.99**t)) + 1e-7)
    return model


def _card(rng: np.random.Generator, size: int = 16) -> str:
    d = "".join(map(str, rng.integers(0, 10, size - 1)))
    return next(d + str(c) for c in range(10) if luhn(d + str(c)))


def _example(rng: np.random.Generator, kind: int) -> str:
    """A made-up piece of personal data in one of several spellings."""
    num = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    word = lambda n: "".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), n))
    if kind == 0:
        name = [word(rng.integers(3, 9)), word(3) + "." + word(6), word(5) + num(2), word(2) + "_" + word(4), num(2), word(1) + "." + num(2)][rng.integers(6)]
        return f"{name}@{[word(5), 'mail' + num(1), word(3) + '-' + word(3)][rng.integers(3)]}.{['com', 'org', 'net', 'example.com', 'co.uk', 'de', 'fr'][rng.integers(7)]}"
    if kind == 1:
        return ".".join(str(x) for x in rng.integers(1, 256, 4))
    if kind == 2:
        d = _card(rng)
        sep = ["", "", " ", "-"][rng.integers(4)]
        return sep.join(d[i : i + 4] for i in range(0, 16, 4))
    a, b, c = num(3), num(3), num(4)
    return [f"+1 ({a}) {b}-{c}", f"+1 ({a}) 555-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"+{rng.integers(20, 99)} {num(2)} {num(4)} {num(4)}", f"+1-{a}-{b}-{c}", f"1-{a}-{b}-{c}"][rng.integers(8)]


def _decoy(rng: np.random.Generator) -> str:
    """Numbers and signs that are no personal data."""
    num = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    bad = _card(rng)
    bad = bad[:-1] + str((int(bad[-1]) + int(rng.integers(1, 10))) % 10)
    return [num(4), num(rng.integers(1, 9)), f"{num(1)}.{num(1)}", f"{num(1)}.{num(1)}.{num(2)}", '"' + "".join(rng.choice(list("0123456789abcdef"), 40)) + '"', "@" + num(2), f"{num(2)}:{num(2)}", f"{num(4)}-{num(2)}-{num(2)}", f"${num(2)}.{num(2)}", bad, f"{num(1)},{num(3)}", "@home"][rng.integers(12)]


def labelled_windows(contexts: list[str], count: int = 2400, seed: int = 11) -> list[tuple[str, list[Span]]]:
    """Windows of real surroundings with inserted examples and decoys, and their labelled spans."""
    rng = np.random.default_rng(seed)
    plain = [c for c in contexts if c] or ["lorem ipsum dolor sit amet consectetur "]
    out = []
    for _ in range(count):
        host = plain[rng.integers(len(plain))]
        lo = int(rng.integers(0, max(1, len(host) - 40)))
        text, spans = host[lo : lo + int(rng.integers(0, 40))], []
        for _ in range(int(rng.integers(1, 4))):
            kind = int(rng.integers(-2, len(KINDS)))
            piece = _decoy(rng) if kind < 0 else _example(rng, kind)
            text += ["", " ", " ", " ", "\n"][rng.integers(5)] if kind != 0 and rng.random() < 0.9 else " "
            if text[-1:].isalnum() or text[-1:] in {"+", "-", "."}:
                text += " "
            if len(text) + len(piece) > WINDOW:
                break
            if kind >= 0:
                spans.append((kind, len(text), len(text) + len(piece)))
            text += piece
            if rng.random() < 0.25:  # two numbers side by side
                text += " "
                continue
            lo = int(rng.integers(0, max(1, len(host) - 40)))
            text += [" ", " ", ". ", ", ", "\n"][rng.integers(5)] + host[lo : lo + int(rng.integers(4, 30))]
        text = text[:WINDOW]
        out.append((text, [s for s in spans if s[2] <= len(text)]))
    return out


def train_from_documents(docs: DataFrame, max_documents: int = 400, **kwargs) -> PiiModel:
    """Train with surroundings taken from at most ``max_documents`` documents (smallest id hashes)."""
    chosen = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_documents)
    return train_tagger(labelled_windows(_contexts(docs, chosen)), **kwargs)


def _contexts(docs: DataFrame, chosen: DataFrame) -> list[str]:
    """2,000 characters of each chosen document, from a place in the whole text that its id's hash decides."""
    at = F.expr("cast(pmod(xxhash64(cast(doc_id as long), 1), greatest(length(text) - 1999, 1)) + 1 as int)")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.substring("text", at, 2000).alias("t"))
    rows = sorted((r.doc_id, r.t or "") for r in texts.join(F.broadcast(chosen), "doc_id").collect())
    return [re.sub(r"[0-9@]", "", t) for _, t in rows]


def _windows(text: str) -> list[int]:
    """Starts of overlapping windows that cover every character near a digit or an at sign."""
    starts: list[int] = []
    for m in re.finditer(r"[0-9@]", text):
        lo = max(0, m.start() - REACH) // STRIDE * STRIDE
        hi = m.start() + REACH
        at = max(lo - STRIDE, 0)
        if starts and at <= starts[-1]:
            at = starts[-1] + STRIDE
        while at <= max(hi - STRIDE, 0) or not starts:
            starts.append(at)
            at += STRIDE
    return starts


def _tagged(model: PiiModel, texts: list[str]) -> list[list[Span]]:
    """Spans of the tagger: all windows are decoded together, and each character takes its tag from the window in which it lies most centrally."""
    spot = [(i, s) for i, t in enumerate(texts) for s in _windows(t)]
    found: list[list[Span]] = [[] for _ in texts]
    if not spot:
        return found
    ids = [char_ids(t) for t in texts]
    tags: dict[int, np.ndarray] = {}
    near: dict[int, np.ndarray] = {}
    middle = -np.abs(np.arange(WINDOW) - (WINDOW - 1) / 2)
    for lo in range(0, len(spot), 512):
        part = spot[lo : lo + 512]
        x = np.zeros((len(part), WINDOW), np.int64)
        for j, (i, s) in enumerate(part):
            piece = ids[i][s : s + WINDOW]
            x[j, : len(piece)] = piece
        for (i, s), best in zip(part, model.decode(x), strict=True):
            n = min(WINDOW, len(texts[i]) - s)
            if n <= 0:
                continue
            if i not in tags:
                tags[i], near[i] = np.zeros(len(texts[i]), np.int64), np.full(len(texts[i]), -1e9)
            rank = middle[:n].copy()
            if s == 0:
                rank[: WINDOW // 2] = 0
            better = rank > near[i][s : s + n]
            tags[i][s : s + n][better] = best[:n][better]
            near[i][s : s + n][better] = rank[better]
    for i, y in tags.items():
        hot = np.flatnonzero(y)
        at = 0
        while at < len(hot):
            lo = int(hot[at])
            kind = (y[lo] - 1) // 2
            hi = lo + 1
            while hi < len(y) and y[hi] == 2 + 2 * kind:
                hi += 1
            found[i].append((int(kind), lo, hi))
            at += hi - lo
    return found


def _added(text: str, base: list[Span], tagged: list[Span]) -> list[Span]:
    """Tagged spans that pass their kind's rule, stand free of other letters and digits, and touch no base span."""
    out = []
    for k, lo, hi in tagged:
        s = text[lo:hi]
        cut = len(s) - len(s.lstrip(" \n\t,;:"))
        lo, s = lo + cut, s[cut:]
        s = s.rstrip(" \n\t.,;:-")
        hi = lo + len(s)
        if not s or not valid(k, s) or (lo and text[lo - 1].isalnum()) or (hi < len(text) and text[hi].isalnum()):
            continue
        if k == 2 and _CARD.fullmatch(s) is None or k == 3 and re.fullmatch(r"\+?[0-9(][\x20().0-9-]*[0-9]", s) is None or k == 3 and not re.search(r"[0-9)][\x20.-][\x20(]*[0-9]", s):
            continue
        if all(hi <= b or lo >= e for _, b, e in [*base, *out]):
            out.append((k, lo, hi))
    return out


def spans_of(model: PiiModel | None, texts: list[str]) -> list[tuple[list[Span], list[Span]]]:
    """Base spans and added spans of each text."""
    base = [base_spans(t) for t in texts]
    if model is None:
        return [(b, []) for b in base]
    return [(b, _added(t, b, g)) for t, b, g in zip(texts, base, _tagged(model, texts), strict=True)]


def _triggered(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Documents that hold a digit or an at sign; without one no kind can occur."""
    hits = np.flatnonzero(_TRIGGER[data])
    return np.unique(np.searchsorted(offs, hits, side="right") - 1)


def find_personal_data(docs: DataFrame, model: PiiModel | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Base counts and digest, and all spans (base and added), of every whole text.

    A span that passes its kind's rule holds a digit or an at sign, so only windows near
    one are decoded.  A null or empty text has no spans (digest of the empty
    string).  Counts and digest are of the base patterns; ``n_added`` counts what the
    tagger adds.  Rows are handled one by one: repeated rows and ids repeat.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, "text")
            for lo, hi, d, o in chunks(data, offs):
                n = hi - lo
                counts = np.zeros((n, len(KINDS)), np.int64)
                digest, spans, added = [_EMPTY] * n, [""] * n, np.zeros(n, np.int64)
                some = _triggered(d, o)
                texts = [d[o[i] : o[i + 1]].tobytes().decode() for i in some]
                for i, (base, more) in zip(some.tolist(), spans_of(model, texts), strict=True):
                    for k, _, _ in base:
                        counts[i, k] += 1
                    digest[i] = hashlib.sha256(spell(base).encode()).hexdigest()
                    spans[i] = spell(base + more)
                    added[i] = len(more)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(lo, n), *(pa.array(counts[:, k]) for k in range(len(KINDS))), pa.array(digest, pa.string()), pa.array(spans, pa.string()), pa.array(added)],
                    names=["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"],
                )

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return src.mapInArrow(lean(run), "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")


_EMPTY = hashlib.sha256(b"").hexdigest()


def redact(docs: DataFrame, model: PiiModel | None, text_col: str = "text") -> DataFrame:
    """The same rows and columns with every span replaced by ``[KIND]``; a null text stays null."""
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offs = text_column(b, text_col)
            out = b.column(at).to_pylist()
            for lo, _, d, o in chunks(data, offs):
                some = _triggered(d, o)
                texts = [d[o[i] : o[i + 1]].tobytes().decode() for i in some]
                for i, t, (base, more) in zip(some.tolist(), texts, spans_of(model, texts), strict=True):
                    pieces, end = [], 0
                    for s, e, k in sorted((s, e, k) for k, s, e in base + more):
                        if s >= end:
                            pieces += [t[end:s], f"[{KINDS[k].upper()}]"]
                        elif e <= end:
                            continue
                        end = max(end, e)
                    if pieces:
                        out[lo + i] = "".join([*pieces, t[end:]])
            cols = [pa.array(out, b.schema.field(at).type) if i == at else b.column(i) for i in range(b.num_columns)]
            yield pa.RecordBatch.from_arrays(cols, schema=b.schema)

    return docs.mapInArrow(lean(run), docs.schema)
