"""Document quality by attention over passages (multiple-instance learning with document labels only).

A text is cut into passages of PASSAGE_WORDS words. Every passage is described by shares of
character classes and word shapes, encoded by a tanh layer, and weighed by gated attention
(tanh times sigmoid, softmax over the document's passages); the weighted passage representation
is scored by a logistic unit. All weights are learned together, in numpy on the driver, from at
most ``sample_docs`` labelled documents; scoring is one pass over all texts without a shuffle.

Inputs of a score are the words of the text alone. Nulls: a null text is the empty text, which is
one passage of zeros and gets a score like any other. Labels that are null take no part; a
document labelled twice counts with its larger label. Without two kinds of labels every score is
the share of label 1 (one half without labels).
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.bpe import byte_slices
from seqphrase.llm.common import ddl_type, text_or_empty, trimmed

PASSAGE_WORDS = 48
LOWER, UPPER, DIGIT, SHOUT, PIPE, SYMBOL, STOP, PUNCT, WIDE, BREAK, BLANK = range(11)


def byte_classes() -> np.ndarray:
    table = np.full(256, PUNCT, np.int64)
    for kind, chars in ((SHOUT, b"!?"), (PIPE, b"|<>{}[]\\/="), (SYMBOL, b"#$%&*@^~+_"), (STOP, b".,;:"), (BREAK, b"\n\r\x0b\x0c"), (BLANK, b" \t")):
        table[list(chars)] = kind
    table[97:123], table[65:91], table[48:58], table[128:] = LOWER, UPPER, DIGIT, WIDE
    return table


CLASSES = byte_classes()
FEATURES = 24


def passages(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(passage features, first passage of each text); every text has at least one passage."""
    raw = np.frombuffer(" ".join(texts).encode() + b" ", np.uint8)
    sizes = np.fromiter((len(t.encode()) + 1 for t in texts), np.int64, len(texts))
    begin = np.cumsum(sizes) - sizes
    kind = CLASSES[raw]
    space = kind >= BREAK
    first = np.flatnonzero(~space & np.concatenate([[True], space[:-1]]))
    if not len(first):
        return np.zeros((len(texts), FEATURES), np.float32), np.arange(len(texts))
    last = np.flatnonzero(~space & np.concatenate([space[1:], [True]]))
    n = last - first + 1
    doc = np.searchsorted(begin, first, side="right") - 1
    number = np.arange(len(first)) - np.searchsorted(doc, doc)
    opens = number % PASSAGE_WORDS == 0
    passage = np.cumsum(opens) - 1
    count = int(passage[-1]) + 1
    words = np.bincount(passage, minlength=count).astype(np.float64)
    edge = first[opens]
    of_byte = np.repeat(np.arange(count), np.diff(np.append(edge, len(raw))))
    shares = np.bincount(of_byte * 11 + kind[edge[0] :], minlength=count * 11).reshape(count, 11).astype(np.float64)
    shares /= np.maximum(shares.sum(1, keepdims=True), 1)
    lower = np.add.reduceat((kind == LOWER).astype(np.int32), first)
    upper = np.add.reduceat((kind == UPPER).astype(np.int32), first)
    view = np.ndarray((len(raw),), "<u8", buffer=raw.tobytes() + bytes(16), strides=(1,))
    keep = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
    code = (view[first] & keep[np.minimum(n, 8)]) * np.uint64(0x9E3779B97F4A7C15) + n.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + raw[last]
    same = np.zeros(len(first), bool)
    same[1:] = (code[1:] == code[:-1]) & (number[1:] > 0)
    distinct = np.unique(code ^ (passage.astype(np.uint64) * np.uint64(0x165667B19E3779F9)), return_index=True)[1]
    head, tail = kind[first], kind[last]
    per_word = [head == UPPER, (upper > 0) & (lower == 0) & (n > 1), tail == SHOUT, tail == SYMBOL, head == PIPE, tail == STOP, same, n == 1, head == DIGIT]
    out = np.empty((count, FEATURES), np.float32)
    out[:, :11] = shares
    for j, flag in enumerate(per_word, 11):
        out[:, j] = np.bincount(passage, weights=flag, minlength=count) / words
    out[:, 20] = np.bincount(passage[distinct], minlength=count) / words
    out[:, 21] = np.bincount(passage, weights=n, minlength=count) / words / 10
    out[:, 22] = np.log1p(words) / 4
    out[:, 23] = np.bincount(passage, weights=n.astype(np.float64) ** 2, minlength=count) / words / 100
    owner = doc[opens]
    have = np.zeros(len(texts), bool)
    have[owner] = True
    if have.all():
        return out, np.searchsorted(owner, np.arange(len(texts)))
    bare = np.flatnonzero(~have)
    owner, out = np.concatenate([owner, bare]), np.concatenate([out, np.zeros((len(bare), FEATURES), np.float32)])
    order = np.argsort(owner, kind="stable")
    return out[order], np.searchsorted(owner[order], np.arange(len(texts)))


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class AttentionModel:
    """Weights of encoder, gated attention and output; forward and backward over ragged bags."""

    NAMES = ("w", "b", "v", "u", "a", "c", "d")

    def __init__(self, hidden: int = 16, attention: int = 8, seed: int = 5):
        rng = np.random.default_rng(seed)
        draw = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s)
        self.mean, self.scale = np.zeros(FEATURES), np.ones(FEATURES)
        self.w, self.b = draw(FEATURES, hidden), np.zeros(hidden)
        self.v, self.u, self.a = draw(hidden, attention), draw(hidden, attention), draw(attention)
        self.c, self.d = draw(hidden), np.zeros(1)

    def forward(self, x: np.ndarray, first: np.ndarray) -> dict:
        x = np.clip((x - self.mean) / self.scale, -8, 8)
        h = np.tanh(x @ self.w + self.b)
        t, s = np.tanh(h @ self.v), sigmoid(h @ self.u)
        e = (t * s) @ self.a
        bag = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(x))))
        e = np.exp(e - np.maximum.reduceat(e, first)[bag])
        weight = e / np.add.reduceat(e, first)[bag]
        z = np.add.reduceat(h * weight[:, None], first, axis=0)
        return {"x": x, "h": h, "t": t, "s": s, "bag": bag, "weight": weight, "z": z, "p": sigmoid(z @ self.c + self.d[0])}

    def gradients(self, f: dict, y: np.ndarray) -> dict:
        g = (f["p"] - y) / len(y)
        dz = g[:, None] * self.c
        dh = f["weight"][:, None] * dz[f["bag"]]
        dw = (f["h"] * dz[f["bag"]]).sum(1)
        mean = np.bincount(f["bag"], weights=f["weight"] * dw, minlength=len(y))
        de = f["weight"] * (dw - mean[f["bag"]])
        dt, ds = de[:, None] * self.a * f["s"] * (1 - f["t"] ** 2), de[:, None] * self.a * f["t"] * f["s"] * (1 - f["s"])
        dh = (dh + dt @ self.v.T + ds @ self.u.T) * (1 - f["h"] ** 2)
        return {"w": f["x"].T @ dh, "b": dh.sum(0), "v": f["h"].T @ dt, "u": f["h"].T @ ds, "a": (f["t"] * f["s"]).T @ de, "c": f["z"].T @ g, "d": g.sum(keepdims=True)}

    def fit(self, x: np.ndarray, first: np.ndarray, y: np.ndarray, epochs: int = 40, bags: int = 64, rate: float = 0.01, decay: float = 1e-4, seed: int = 3) -> AttentionModel:
        self.mean, self.scale = x.mean(0).astype(np.float64), x.std(0).astype(np.float64) + 1e-3
        ends, rng, step = np.append(first[1:], len(x)), np.random.default_rng(seed), 0
        m = {k: np.zeros_like(getattr(self, k)) for k in self.NAMES}
        v = {k: np.zeros_like(getattr(self, k)) for k in self.NAMES}
        for epoch in range(epochs):
            order = rng.permutation(len(y))
            for lo in range(0, len(y), bags):
                pick = order[lo : lo + bags]
                rows = np.concatenate([np.arange(first[i], ends[i]) for i in pick])
                size = ends[pick] - first[pick]
                grads = self.gradients(self.forward(x[rows], np.cumsum(size) - size), y[pick])
                step += 1
                for k, g in grads.items():
                    g = g + decay * getattr(self, k)
                    m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.999 * v[k] + 0.001 * g * g
                    setattr(self, k, getattr(self, k) - rate * 0.5 ** (epoch // 15) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8))
        return self

    def predict(self, texts: list[str]) -> np.ndarray:
        return self.forward(*passages(texts))["p"] if texts else np.empty(0)


class ConstantModel:
    def __init__(self, share: float):
        self.share = share

    def predict(self, texts: list[str]) -> np.ndarray:
        return np.full(len(texts), self.share)


def train(docs: DataFrame, labels: DataFrame, sample_docs: int = 4000, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text"):
    """Learn from at most ``sample_docs`` labelled documents, picked by a hash of the id."""
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max(label_col).alias("__y"))
    share = min(1.0, sample_docs / max(1, known.count()))
    picked = known.where(F.pmod(F.xxhash64(id_col), F.lit(1 << 20)) < int(share * (1 << 20))).limit(sample_docs)  # ids and labels only, bounded by the parameter
    bound = docs.select(F.col(id_col), text_or_empty(text_col).alias("__text")).join(F.broadcast(picked), id_col).select("__text", "__y")

    def describe(batches):
        for b in batches:
            for lo, hi in byte_slices(b.column(0), 2_000_000):
                x, first = passages(b.column(0).slice(lo, hi - lo).to_pylist())
                parts = np.split(x, first[1:])
                yield pa.RecordBatch.from_arrays([pa.array([p.astype("<f4").tobytes() for p in parts], pa.binary()), b.column(1).slice(lo, hi - lo).cast(pa.int32())], names=["x", "y"])

    rows = bound.mapInArrow(trimmed(describe), "x binary, y int").toArrow()
    y = np.array(rows["y"].to_pylist(), np.float64)
    if len(np.unique(y)) < 2:
        return ConstantModel(float(y.mean()) if len(y) else 0.5)
    order = np.argsort([zlib.crc32(b) for b in rows["x"].to_pylist()], kind="stable")  # the order of rows must not matter
    parts = [np.frombuffer(rows["x"][int(i)].as_py(), "<f4").reshape(-1, FEATURES) for i in order]
    size = np.array([len(p) for p in parts])
    return AttentionModel().fit(np.concatenate(parts), np.cumsum(size) - size, y[order])


def score(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text", score_col: str = "score", keep: list[str] | None = None) -> DataFrame:
    """Columns ``keep`` of ``docs`` (default: all) and the score; a column of that name is replaced."""
    kept = [c for c in keep or docs.columns if c not in (score_col, "__text")]
    given = docs.select(*kept, text_or_empty(text_col).alias("__text"))

    def run(batches):
        for b in batches:
            at = b.schema.get_field_index("__text")
            for lo, hi in byte_slices(b.column(at), 2_000_000):
                part = b.slice(lo, hi - lo)
                p = model.predict(part.column(at).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(i) for i in range(at)] + [pa.array(p, pa.float64())], names=[*kept, score_col])

    fields = ", ".join(f"`{c}` {ddl_type(docs, c)}" for c in kept)
    return given.mapInArrow(trimmed(run), f"{fields}, `{score_col}` double")
