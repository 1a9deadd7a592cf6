"""Conditional random fields on Spark: training with a driver optimiser, decoding without a shuffle.

A row holds a sentence as ``ids`` (array per position of hashed feature ids) and, for training,
``labels`` (array of label numbers). Every objective evaluation is one job: weights travel to the
tasks, each task adds up its partial gradient, and partial sums meet in ``groupBy``. Weights are
quantised after training, so that decoding adds integers and does not depend on partitioning.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from copy import copy
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqphrase.crf import inference
from seqphrase.crf.features import POSITIONS, distinct, flat, positions, slices

SCALE = 1 << 16
#: Templates of packed windows whose distinct combinations are weighed together.
GROUP = 4
#: Sentences in one kernel call shrink with their length, so that memory does not grow with it.
CELLS = 2_000_000


def buckets(lengths: np.ndarray, labels: int) -> Iterator[np.ndarray]:
    """Rows grouped by like length, each group bounded in cells."""
    order = np.argsort(lengths, kind="stable")
    at = 0
    while at < len(order):
        top = max(8, 1 << int(max(lengths[order[at]], 1) - 1).bit_length())
        stop = at + int(np.searchsorted(lengths[order[at:]], top, side="right"))
        most = max(1, CELLS // (top * labels * max(labels // 8, 1)))
        for lo in range(at, stop, most):
            yield order[lo : min(lo + most, stop)]
        at = stop


def sequences(column: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """(ids, a row per position, -1 where a position has fewer; offsets of the sentences) of an array<array<int>>."""
    inner, offsets = flat(column)
    values, cuts = flat(inner) if len(inner) else (pa.array([], pa.int32()), np.zeros(1, np.int64))
    values, sizes = np.asarray(values, np.int64), np.diff(cuts)
    width = int(sizes.max(initial=1))
    if (sizes == width).all():
        return values.reshape(-1, width), offsets
    out = np.full((len(sizes), width), -1, np.int64)
    out[np.repeat(np.arange(len(sizes)), sizes), np.arange(len(values)) - np.repeat(cuts[:-1], sizes)] = values
    return out, offsets


def distinct_rows(matrix: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places of the first of each distinct row, the number of its row for every place). Rows meet by a hash and are compared."""
    odd = np.random.default_rng(1).integers(1, 1 << 62, matrix.shape[1]) * 2 + 1
    first, inverse = distinct(matrix.astype(np.int64) @ odd)
    if (matrix[first[inverse]] == matrix).all():
        return first, inverse
    _, first, inverse = np.unique(matrix, axis=0, return_index=True, return_inverse=True)
    return first, inverse.reshape(-1)


class Batch:
    """Sentences of a batch with equal ones taken once: ``windows`` (distinct rows of ids), ``at`` (window of every position),
    ``first`` (a row of each distinct sentence), ``which`` (its number for every row) and ``lengths`` of the distinct ones."""

    def __init__(self, ids: np.ndarray, offsets: np.ndarray, also: np.ndarray | None = None, apart: bool = False, at: np.ndarray | None = None):
        """``also``: a number per position that equal sentences must share, too; ``apart``: every row is taken by itself;
        ``at``: the row of ``ids`` of every position, if ``ids`` are windows already."""
        if at is None:
            place, self.at = distinct_rows(ids)
            self.windows, self.offsets = ids[place], offsets
        else:
            self.windows, self.at, self.offsets = ids, at, offsets
        self.apart, self.groups = apart, None
        key = self.at.astype(np.int32) if also is None else np.stack([self.at, also], 1).astype(np.int32)
        rows = len(offsets) - 1
        if apart:
            self.first = self.which = np.arange(rows)
        else:
            known: dict = {}
            raw, size, cuts = key.tobytes(), key.strides[0], offsets.tolist()
            self.which = np.fromiter((known.setdefault(raw[lo * size : hi * size], len(known)) for lo, hi in zip(cuts, cuts[1:])), np.int64, rows)
            self.first = np.unique(self.which, return_index=True)[1] if rows else np.zeros(0, np.int64)
        self.lengths = np.diff(offsets)[self.first]

    @property
    def times(self) -> np.ndarray:
        """How often each distinct sentence occurs."""
        if "_times" not in self.__dict__:
            self._times = np.bincount(self.which, minlength=len(self.lengths)).astype(float)
        return self._times

    def compact(self, gold: np.ndarray) -> tuple[Batch, np.ndarray]:
        """(the distinct sentences alone, which still count as often, their gold labels): rows can't be told apart any more.

        Unless rows are apart, windows are held as ``groups`` of templates: the distinct combinations of each, and the one of every window.
        """
        out = copy(self)
        place = np.repeat(self.offsets[self.first] - (np.cumsum(self.lengths) - self.lengths), self.lengths) + np.arange(int(self.lengths.sum()))
        out.windows, out.at, out.offsets = self.windows.astype(np.int32), self.at[place].astype(np.int32), np.concatenate([[0], np.cumsum(self.lengths)])
        if not self.apart:
            out.groups = []
            for lo in range(0, self.windows.shape[1], GROUP):
                place_of, which = distinct_rows(out.windows[:, lo : lo + GROUP])
                out.groups.append((list(range(lo, min(lo + GROUP, self.windows.shape[1]))), out.windows[place_of, lo : lo + GROUP], which.astype(np.int32)))
            out.windows = None
        out._times, out.first, out.which = self.times, np.arange(len(self.lengths)), np.arange(len(self.lengths))
        return out, gold[place].astype(np.int32)

    def only(self, columns: list[int] | None) -> Batch:
        """The same sentences with these templates alone."""
        if columns is None:
            return self
        out = copy(self)
        if self.groups is None:
            out.windows = self.windows[:, columns]
        else:
            wanted = [(np.isin(of, columns), ids, which) for of, ids, which in self.groups]
            out.groups = [(list(columns), ids[:, some], which) for some, ids, which in wanted if some.any()]
        return out

    def combinations(self) -> list[tuple[np.ndarray, np.ndarray]]:
        """(ids of combinations of templates, the combination of every window), for each group of templates."""
        return [(self.windows, np.arange(len(self.windows)))] if self.groups is None else [(ids, which) for _, ids, which in self.groups]

    def emission(self, weights: Weights) -> np.ndarray:
        """Of every window."""
        parts = self.combinations()
        if len(parts) == 1:
            return weights.emission(weights.rows(parts[0][0]))[parts[0][1]]
        out = np.zeros((len(parts[0][1]), weights.state.shape[1]), weights.state.dtype)
        for ids, which in parts:
            out += weights.emission(weights.rows(ids))[which]
        return out

    def buckets(self, weights: Weights):
        """(numbers of distinct sentences, emission, places of their positions with -1 beyond the end) per bucket."""
        by_window = weights.emission(weights.rows(self.windows)) if self.groups is None else self.emission(weights)
        for rows in buckets(self.lengths, by_window.shape[1]):
            n = self.lengths[rows]
            span = np.arange(int(n.max(initial=0)))
            place = np.where(span[None, :] < n[:, None], self.offsets[self.first[rows]][:, None] + span[None, :], -1)
            e = np.zeros((*place.shape, by_window.shape[1]), by_window.dtype)
            e[place >= 0] = by_window[self.at[place[place >= 0]]]
            yield rows, e, place


def listed(values: pa.Array, lengths: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)), values)


@dataclass
class Weights:
    """State weights per used feature id and label, transition weights; ``index`` maps ids to rows, the last row is zero."""

    ids: np.ndarray
    state: np.ndarray
    transition: np.ndarray
    table: np.ndarray = field(init=False, repr=False)

    def __post_init__(self):
        size = int(self.ids.max()) + 1 if len(self.ids) else 1
        self.table = np.full(size + 1, len(self.ids), np.int64)
        self.table[self.ids] = np.arange(len(self.ids))

    def __getstate__(self):
        return {"ids": self.ids, "state": self.state, "transition": self.transition}  # the table is made again where they arrive

    def __setstate__(self, state):
        self.__dict__.update(state)
        self.__post_init__()

    def rows(self, ids: np.ndarray) -> np.ndarray:
        return self.table[np.minimum(np.where(ids < 0, len(self.table) - 1, ids), len(self.table) - 1)]

    def alike(self, windows: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(windows, window of every position): windows that differ only in features without weights become one."""
        first, number = distinct_rows(self.rows(windows))
        return windows[first], number[at]

    def emission(self, rows: np.ndarray) -> np.ndarray:
        padded_state = np.concatenate([self.state, np.zeros((1, self.state.shape[1]), self.state.dtype)])
        out = np.zeros((*rows.shape[:-1], self.state.shape[1]), self.state.dtype)
        for k in range(rows.shape[-1]):
            out += padded_state[rows[..., k]]
        return out


@dataclass
class CRFModel:
    labels: list[str]
    weights: Weights

    @property
    def quantised(self) -> Weights:
        w = self.weights
        return Weights(w.ids, np.round(w.state * SCALE).astype(np.int64), np.round(w.transition * SCALE).astype(np.int64))

    def to_table(self, spark: SparkSession) -> DataFrame:
        """Rows (kind, feat, label, w) with quantised weights, for storage."""
        q = self.quantised
        f, y = np.nonzero(q.state)
        a, b = np.nonzero(q.transition)
        rows = pa.table({"kind": ["state"] * len(f) + ["transition"] * len(a), "feat": np.concatenate([q.ids[f], a]), "label": np.concatenate([y, b]), "w": np.concatenate([q.state[f, y], q.transition[a, b]])})
        return spark.createDataFrame(rows.to_pandas(), "kind string, feat bigint, label bigint, w bigint")

    @classmethod
    def from_table(cls, df: DataFrame, labels: list[str]) -> CRFModel:
        rows = df.toPandas()
        s, t = rows[rows.kind == "state"], rows[rows.kind == "transition"]
        ids = np.unique(s.feat.to_numpy(np.int64))
        state, trans = np.zeros((len(ids), len(labels))), np.zeros((len(labels), len(labels)))
        state[np.searchsorted(ids, s.feat), s.label] = s.w / SCALE
        trans[t.feat, t.label] = t.w / SCALE
        return cls(labels, Weights(ids, state, trans))

    def scored(self, batch: Batch, allowed: list | None = None, real: bool = False):
        """Yields (numbers of distinct sentences, emission, transition, lengths, places) per bucket; ``real``: floats instead of integers."""
        w = self.weighed
        if real:
            w = Weights(w.ids, w.state / SCALE, w.transition / SCALE)
        for rows, e, place in batch.buckets(w):
            if allowed is not None and e.shape[1]:
                mask = np.ones(e.shape, bool)
                for r, i in enumerate(rows):
                    for t, a in enumerate(allowed[batch.first[i]] or []):
                        if a:
                            mask[r, t] = False
                            mask[r, t, a] = True
                e = inference.masked(e, mask)
            yield rows, e, w.transition, batch.lengths[rows], place

    @property
    def weighed(self) -> Weights:
        """Quantised weights, kept with the model of a process."""
        if "_weighed" not in self.__dict__:
            self._weighed = self.quantised
        return self._weighed

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_weighed"}

    def map_rows(self, df: DataFrame, keep: list[str], schema: str, fn: Callable, ids: str = "ids", allowed: str | None = None) -> DataFrame:
        """Applies ``fn(model, batch, allowed, table)`` -> columns, over slices of Arrow batches; ``keep`` columns go along.

        Ids that ``df`` would only hand on are made here (``features.Recipe``): no column of ids passes between two Python passes.
        """
        model, out_names = self, [f.split()[0] for f in schema.split(", ")]
        recipe = None if allowed else getattr(df, "recipe", None)
        source = "__source" if recipe else ids
        use = [*dict.fromkeys([*keep, source, *([allowed] if allowed else [])])]
        kinds = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)

        def batch_of(column):
            if recipe is None:
                return Batch(*sequences(column), apart=bool(allowed))
            windows, at, offsets = recipe.windows(column)
            windows, at = model.weighed.alike(windows, at)
            return Batch(windows, offsets, at=at)

        def run(batches):
            for b in batches:
                at = {n: b.column(i) for i, n in enumerate(b.schema.names)}
                for lo, hi in slices(positions(at[source])):
                    part = {n: c.slice(lo, hi - lo) for n, c in at.items()}
                    cols = fn(model, batch_of(part[source]), part[allowed].to_pylist() if allowed else None, part)
                    yield pa.RecordBatch.from_arrays([*[part[k] for k in keep], *cols], names=[*keep, *out_names])

        return (recipe.rows if recipe else df).select(*use).mapInArrow(run, ", ".join(x for x in (kinds, schema) if x))

    def decode(self, df: DataFrame, keep: list[str], allowed: str | None = None, out: str = "tags") -> DataFrame:
        """Adds the best label sequence and its integer score. No shuffle."""
        return self.map_rows(df, keep, f"{out} array<string>, score bigint", lambda model, batch, mask, _: model.best(batch, mask), allowed=allowed)

    def best(self, batch: Batch, allowed: list | None = None) -> list[pa.Array]:
        """[tags, score] of every row."""
        labels, score = self.best_labels(batch, allowed)
        which = pa.array(batch.which)
        return [listed(self.names.take(pa.array(labels)), batch.lengths).take(which), pa.array(score).take(which)]

    def best_labels(self, batch: Batch, allowed: list | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(label numbers of the distinct sentences, one after the other; their scores)."""
        begin = np.cumsum(batch.lengths) - batch.lengths
        labels, score = np.zeros(int(batch.lengths.sum()), np.int32), np.zeros(len(batch.lengths), np.int64)
        for rows, e, tr, n, place in self.scored(batch, allowed):
            path, score[rows] = inference.best_path_arrays(e, tr, n)
            r, t = np.nonzero(place >= 0)
            labels[begin[rows][r] + t] = path[r, t]
        return labels, score

    @property
    def names(self) -> pa.Array:
        return pa.array(self.labels, pa.string())

    def nbest(self, df: DataFrame, keep: list[str], n: int, allowed: str | None = None) -> DataFrame:
        """Adds ``nbest``: array of (rank, score, loglik, tags), best first."""
        return self.map_rows(df, keep, "nbest array<struct<rank:int,score:bigint,loglik:double,tags:array<string>>>", lambda model, batch, mask, _: [model.best_n(batch, n, mask)], allowed=allowed)

    def best_n(self, batch: Batch, n_best: int, allowed: list | None = None) -> pa.ListArray:
        """Array of (rank, score, loglik, tags) of every row, best first."""
        count = np.zeros(len(batch.lengths), np.int64)
        parts = []
        for rows, e, tr, n, _ in self.scored(batch, allowed):
            z = inference.forward(np.where(e <= inference.LOW // 2, -np.inf, e / SCALE), tr / SCALE, n)[1]
            if n_best == 1:
                path, score = inference.best_path_arrays(e, tr, n)
                path, score, found = path[:, None], score[:, None], (score > inference.LOW // 2)[:, None]
            else:
                path, score, found = inference.n_best_arrays(e, tr, n, n_best)
            count[rows] = found.sum(1)
            r, j = np.nonzero(found)
            rank = (np.cumsum(found, 1))[r, j]
            inside = np.arange(path.shape[2])[None, :] < n[r][:, None]
            parts.append((rows[r], rank, score[r, j], np.round(score[r, j] / SCALE - z[r], 9), n[r], path[r, j][inside]))
        if not parts:
            parts = [(np.zeros(0, np.int64),) * 6]
        row, rank, score, loglik, size, labels = (np.concatenate(c) for c in zip(*parts))
        tags = listed(self.names.take(pa.array(labels.astype(np.int32))), size)
        made = pa.StructArray.from_arrays([pa.array(rank.astype(np.int32)), pa.array(score.astype(np.int64)), pa.array(loglik), tags], names=["rank", "score", "loglik", "tags"])
        made = made.take(pa.array(np.argsort(row, kind="stable")))  # buckets back to the order of the sentences
        return listed(made, count).take(pa.array(batch.which))

    def nbest_rows(self, ids: list, n: int, allowed: list | None = None) -> list:
        given = pa.array(ids, pa.list_(pa.list_(pa.int32())))
        return self.best_n(Batch(*sequences(given), apart=allowed is not None), n, allowed).to_pylist()

    def loglik(self, df: DataFrame, keep: list[str], labels: str = "labels") -> DataFrame:
        """Adds ``logz`` and ``loglik`` of the label sequence in column ``labels`` (numbers)."""

        def run(model, batch, _, at):
            gold = np.asarray(flat(at[labels])[0], np.int64)
            batch = Batch(batch.windows, batch.offsets, also=gold, at=batch.at)
            z, ll = np.zeros(len(batch.lengths)), np.zeros(len(batch.lengths))
            for rows, e, tr, lengths, place in model.scored(batch, real=True):
                z[rows] = inference.forward(e, tr, lengths)[1]
                if e.shape[1]:
                    ll[rows] = inference.path_scores(e, tr, lengths, np.where(place >= 0, gold[place], 0)) - z[rows]
            return [pa.array(np.round(z, 6)[batch.which]), pa.array(np.round(ll, 6)[batch.which])]

        return self.map_rows(df, [*keep, labels], "logz double, loglik double", run)

    def marginals(self, df: DataFrame, keep: list[str]) -> DataFrame:
        """Adds ``marginals``: per position the posterior of each label, in label order."""

        def run(model, batch, *_):
            begin = np.cumsum(batch.lengths) - batch.lengths
            out = np.zeros((int(batch.lengths.sum()), len(model.labels)))
            for rows, e, tr, lengths, place in model.scored(batch, real=True):
                node = inference.posteriors(e, tr, lengths)[0]
                r, t = np.nonzero(place >= 0)
                out[begin[rows][r] + t] = np.round(node[r, t], 6)
            inner = listed(pa.array(out.reshape(-1)), np.full(len(out), len(model.labels)))
            return [listed(inner, batch.lengths).take(pa.array(batch.which))]

        return self.map_rows(df, keep, "marginals array<array<double>>", run)


def objective_part(weights: Weights, ids: list, labels: list) -> tuple[float, np.ndarray, np.ndarray]:
    """(log-likelihood, state gradient, transition gradient) of some sentences, without the penalty."""
    given = pa.array(ids, pa.list_(pa.list_(pa.int32())))
    return objective_of(weights, *labelled(given, pa.array(labels, pa.list_(pa.int32()))))


def labelled(ids: pa.ListArray, labels: pa.ListArray) -> tuple[Batch, np.ndarray]:
    """(sentences, gold labels by position): equal sentences with equal labels are taken once."""
    gold = np.asarray(flat(labels)[0], np.int64)
    return Batch(*sequences(ids), also=gold), gold


def prepared(df: DataFrame, apart: bool = False) -> DataFrame:
    """``b``: pickled and compressed (sentences, gold labels) of about POSITIONS positions of a task: what every step of training reads.

    Equal sentences are taken once, or all in their order where ``apart``.
    """
    recipe = getattr(df, "recipe", None)

    def pack(held):
        given, labels = (pa.concat_arrays([h[i] for h in held]) for i in (0, 1))
        gold = np.asarray(flat(labels)[0], np.int64)
        if recipe is None:
            batch = Batch(*sequences(given), also=gold, apart=apart)
        else:
            windows, at, offsets = recipe.windows(given)
            batch = Batch(windows, offsets, also=gold, at=at, apart=apart)
        raw = pickle.dumps(batch.compact(gold), 5)
        return pa.RecordBatch.from_arrays([pa.array([len(raw).to_bytes(8, "little") + pa.compress(raw, "zstd", asbytes=True)], pa.binary())], names=["b"])

    def run(batches):
        held, n = [], 0
        for b in batches:
            for lo, hi in slices(positions(b.column(0))):
                part = (b.column(0).slice(lo, hi - lo), b.column(1).slice(lo, hi - lo))
                size = int(positions(part[0])[-1])
                if held and n + size > POSITIONS:
                    yield pack(held)
                    held, n = [], 0
                held, n = [*held, part], n + size
        if held:
            yield pack(held)

    rows = recipe.rows.select("__source", "labels") if recipe else df.select("ids", "labels")
    return rows.mapInArrow(run, "b binary")


def unpacked(batches) -> Iterator[tuple[Batch, np.ndarray]]:
    for b in batches:
        for blob in b.column(0):
            raw = blob.as_buffer()
            yield pickle.loads(pa.decompress(raw[8:], int.from_bytes(raw[:8].to_pybytes(), "little"), "zstd"))


def used_features(packed: DataFrame, columns: list[int] | None = None) -> DataFrame:
    """feat, count of ``prepared`` sentences; ``columns``: of these templates alone."""

    def run(batches):
        for batch, _ in unpacked(batches):
            batch = batch.only(columns)
            parts = batch.combinations()
            n = np.bincount(batch.at, np.repeat(batch.times, batch.lengths), len(parts[0][1]))
            ids, which = np.unique(np.concatenate([c.reshape(-1) for c, _ in parts]), return_inverse=True)
            often = [np.repeat(np.bincount(w, n, len(c)), c.shape[1]) for c, w in parts]
            count = np.bincount(which.reshape(-1), np.concatenate(often), len(ids))
            real = ids >= 0
            yield pa.RecordBatch.from_arrays([pa.array(ids[real], pa.int64()), pa.array(count[real].astype(np.int64))], names=["feat", "n"])

    return packed.mapInArrow(run, "feat bigint, n bigint").groupBy("feat").agg(F.sum("n").alias("count"))


def objective_of(weights: Weights, batch: Batch, gold: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """The same for a prepared batch; a sentence counts as often as it occurs."""
    y = weights.transition.shape[0]
    trans, total = np.zeros((y, y)), 0.0
    parts = batch.combinations()
    by_window = np.zeros((y, len(parts[0][1])))
    times = batch.times
    for rows, e, place in batch.buckets(weights):
        n, count = batch.lengths[rows], times[rows]
        if not e.shape[1]:
            continue
        wanted = np.where(place >= 0, gold[place], 0)
        node, edge, z = inference.posteriors(e, weights.transition, n, count)
        total += float((count * (inference.path_scores(e, weights.transition, n, wanted) - z)).sum())
        b, t = np.nonzero(place >= 0)
        at, right, often = batch.at[place[b, t]], wanted[b, t], count[b]
        for k in range(y):
            by_window[k] += np.bincount(at, ((right == k) - node[:, :, k][b, t]) * often, by_window.shape[1])
        trans -= edge
        if e.shape[1] > 1:
            real = place[:, 1:] >= 0
            pairs = wanted[:, :-1][real] % y * y + wanted[:, 1:][real] % y
            trans += np.bincount(pairs, np.broadcast_to(count[:, None], real.shape)[real], y * y).reshape(y, y)
    state = np.zeros((len(weights.ids) + 1, y))
    for ids, which in parts:
        feats = weights.rows(ids)
        for k in range(y):
            part = by_window[k] if batch.groups is None else np.bincount(which, by_window[k], len(ids))
            state[:, k] += np.bincount(feats.reshape(-1), np.repeat(part, feats.shape[1]), len(state))
    return total, state[:-1], trans


def lbfgs(evaluate: Callable, x: np.ndarray, iterations: int, tol: float, memory: int = 6) -> np.ndarray:
    """Minimises by limited-memory BFGS with backtracking; ``evaluate`` gives value and gradient."""
    f, g = evaluate(x)
    pairs: list = []
    for _ in range(iterations):
        q, alphas = g.copy(), []
        for s, y, rho in reversed(pairs):
            a = rho * (s @ q)
            alphas.append(a)
            q -= a * y
        q *= (pairs[-1][0] @ pairs[-1][1]) / (pairs[-1][1] @ pairs[-1][1]) if pairs else 1 / max(np.sqrt(g @ g), 1e-12)
        for (s, y, rho), a in zip(pairs, reversed(alphas)):
            q += (a - rho * (y @ q)) * s
        step, slope = 1.0, -(g @ q)
        if slope >= 0:
            q, slope, pairs = g.copy(), -(g @ g), []
        for _ in range(12):
            new = x - step * q
            fn, gn = evaluate(new)
            if fn <= f + 1e-4 * step * slope:
                break
            step /= 2
        else:
            break
        s, y = new - x, gn - g
        if s @ y > 1e-12:
            pairs = [*pairs, (s, y, 1 / (s @ y))][-memory:]
        done = abs(f - fn) <= tol * max(1.0, abs(fn))
        x, f, g = new, fn, gn
        if done:
            break
    return x


#: Cells of a gradient that travel together.
GRADIENT_BLOCK = 1 << 15
#: Weights of models that are trained at the same time; the driver keeps some twenty numbers for each.
SIDE_BY_SIDE = 1 << 21


@dataclass
class CRFTrainer:
    """Penalised conditional log-likelihood, maximised by the driver over jobs of partial gradients."""

    labels: list[str]
    variance: float = 1.0
    iterations: int = 30
    tol: float = 1e-4
    min_count: int = 1
    history: list = field(default_factory=list)

    def fit(self, df: DataFrame) -> CRFModel:
        """``df``: ``ids`` and ``labels`` (numbers), packed once for all steps: each step is one job over what was packed."""
        packed = prepared(df).persist()
        try:
            return self._fit(df.sparkSession, packed)
        finally:
            packed.unpersist()

    def fit_each(self, df: DataFrame, choices: list[list[int]]) -> list[CRFModel]:
        """A model for each choice of templates (their places among those of ``df``), all over the same packs; the jobs of different models overlap,
        as far as the driver holds SIDE_BY_SIDE weights."""
        packed = prepared(df).persist()
        try:
            cells = used_features(packed).count() * len(self.labels)
            with ThreadPoolExecutor(max(1, min(len(choices), SIDE_BY_SIDE // max(cells, 1)))) as pool:
                return list(pool.map(lambda columns: replace(self, history=[])._fit(df.sparkSession, packed, columns), choices))
        finally:
            packed.unpersist()

    def _fit(self, spark: SparkSession, packed: DataFrame, columns: list[int] | None = None) -> CRFModel:
        used = used_features(packed, columns).where(F.col("count") >= self.min_count).select("feat").toArrow()
        ids = np.sort(used["feat"].to_numpy().astype(np.int64))
        y = len(self.labels)
        size = len(ids) * y

        def evaluate(x: np.ndarray):
            w = Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y))
            shared = spark.sparkContext.broadcast(w)

            def run(batches):
                value, state, trans = 0.0, None, None
                for batch, gold in unpacked(batches):
                    v, s, t = objective_of(shared.value, batch.only(columns), gold)
                    value, state, trans = value + v, s if state is None else state + s, t if trans is None else trans + t
                if state is not None:
                    flat = np.concatenate([state.ravel(), trans.ravel(), [value]])
                    cuts = range(0, len(flat), GRADIENT_BLOCK)
                    yield pa.RecordBatch.from_arrays([pa.array(cuts, pa.int64()), pa.array([flat[k : k + GRADIENT_BLOCK].tobytes() for k in cuts], pa.binary())], names=["k", "g"])

            def total(t):
                return pa.table({"k": t["k"][:1], "g": pa.array([sum(np.frombuffer(x) for x in t["g"].to_pylist()).tobytes()], pa.binary())})

            # Dense blocks of a task meet by block: one row a block and task, one sum a block for the driver.
            parts = packed.mapInArrow(run, "k bigint, g binary").groupBy("k").applyInArrow(lambda t: total(t), "k bigint, g binary").toArrow()
            shared.destroy()
            g = np.zeros(size + y * y + 1)
            for k, block in zip(parts["k"].to_pylist(), parts["g"].to_pylist()):
                g[k : k + GRADIENT_BLOCK] = np.frombuffer(block)
            value = -g[-1] + (x @ x) / (2 * self.variance)
            self.history.append(value)
            return value, -g[:-1] + x / self.variance

        x = lbfgs(evaluate, np.zeros(size + y * y), self.iterations, self.tol)
        return CRFModel(self.labels, Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y)))

    def fit_sample(self, df: DataFrame, most: int) -> CRFModel:
        """The same optimum from at most ``most`` rows, evaluated on the driver: for experiments that train many models."""
        rows = df.select("ids", "labels").limit(most).toArrow()
        batch, gold = labelled(pa.concat_arrays(rows["ids"].chunks or [pa.array([], rows["ids"].type)]), pa.concat_arrays(rows["labels"].chunks or [pa.array([], rows["labels"].type)]))
        seen = batch.windows[batch.at]
        used, n = np.unique(seen[seen >= 0], return_counts=True)
        ids, y = used[n >= self.min_count], len(self.labels)
        size = len(ids) * y

        def evaluate(x: np.ndarray):
            value, state, trans = objective_of(Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y)), batch, gold)
            total = -value + (x @ x) / (2 * self.variance)
            self.history.append(total)
            return total, x / self.variance - np.concatenate([state.ravel(), trans.ravel()])

        x = lbfgs(evaluate, np.zeros(size + y * y), self.iterations, self.tol)
        return CRFModel(self.labels, Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y)))


#: Sentences that are decoded ahead with the same weights.
AHEAD = 4096


def perceptron_pass(w: Weights, packs) -> np.ndarray | None:
    """Mean of the weights after each sentence of the packs, for one pass over them in order.

    Sentences are decoded ahead: those up to the first error leave the weights as they are, so they are decoded
    as one by one; after an error the rest is decoded again.
    """
    y = w.transition.shape[0]
    state, trans = np.concatenate([w.state, np.zeros((1, y))]), w.transition.copy()
    late_s, late_t, n, ahead = np.zeros_like(state), np.zeros_like(trans), 0, 1  # changes times the sentences before them
    for batch, gold in packs:
        feats, offsets = w.rows(batch.windows), batch.offsets
        real = np.flatnonzero(np.diff(offsets))
        i = 0
        while i < len(real):
            rows = real[i : i + ahead]
            rows = rows[: max(1, CELLS // (int((offsets[rows + 1] - offsets[rows]).max()) * y))]
            lengths = offsets[rows + 1] - offsets[rows]
            span = np.arange(int(lengths.max()))
            inside = span[None, :] < lengths[:, None]
            place = np.where(inside, offsets[rows][:, None] + span[None, :], 0)
            seen, which = np.unique(batch.at[place[inside]], return_inverse=True)
            by_window, e = np.zeros((len(seen), y)), np.zeros((*place.shape, y))
            for k in feats[seen].T:
                by_window += state[k]
            e[inside] = by_window[which.reshape(-1)]
            path = inference.best_path_arrays(e, trans, lengths)[0]
            wrong = np.flatnonzero(((path != gold[place]) & inside).any(1))
            if not len(wrong):
                i, n, ahead = i + len(rows), n + len(rows), min(2 * ahead, AHEAD)
                continue
            j = int(wrong[0])
            n, i, ahead = n + j, i + j + 1, max(1, min(ahead, 2 * (j + 1)))
            lo, hi = offsets[rows[j]], offsets[rows[j] + 1]
            got, right = path[j, : hi - lo], gold[lo:hi]
            for t in np.flatnonzero(got != right):
                f = np.unique(feats[batch.at[lo + t]])
                for label, d in ((right[t], 1), (got[t], -1)):
                    state[f, label] += d
                    late_s[f, label] += d * n
            for labels, d in ((right, 1), (got, -1)):
                for a, c in zip(labels[:-1], labels[1:]):
                    trans[a, c] += d
                    late_t[a, c] += d * n
            state[-1] = 0
            n += 1
    return np.concatenate([(state - late_s / n)[:-1].ravel(), (trans - late_t / n).ravel()]) if n else None


@dataclass
class PerceptronTrainer:
    """Averaged structured perceptron with parameter mixing: each task makes one pass, the driver averages."""

    labels: list[str]
    epochs: int = 4

    def fit(self, df: DataFrame) -> CRFModel:
        packed = prepared(df, apart=True).persist()
        try:
            return self._fit(df.sparkSession, packed)
        finally:
            packed.unpersist()

    def _fit(self, spark: SparkSession, packed: DataFrame) -> CRFModel:
        ids = np.sort(used_features(packed).select("feat").toArrow()["feat"].to_numpy().astype(np.int64))
        y = len(self.labels)
        size = len(ids) * y
        x = np.zeros(size + y * y)
        for _ in range(self.epochs):
            shared = spark.sparkContext.broadcast(Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y)))

            def run(batches):
                flat = perceptron_pass(shared.value, unpacked(batches))
                if flat is not None:
                    hit = np.flatnonzero(flat)
                    yield pa.RecordBatch.from_arrays([pa.array(np.append(hit, -1)), pa.array(np.append(flat[hit], 1.0))], names=["k", "g"])

            parts = packed.mapInArrow(run, "k bigint, g double").groupBy("k").agg(F.sum("g").alias("g")).toArrow()
            shared.destroy()
            k, g = parts["k"].to_numpy(), parts["g"].to_numpy()
            tasks = float(g[k == -1].sum()) or 1.0
            x = np.zeros_like(x)
            x[k[k >= 0]] = g[k >= 0] / tasks
        return CRFModel(self.labels, Weights(ids, x[:size].reshape(-1, y), x[size:].reshape(y, y)))
