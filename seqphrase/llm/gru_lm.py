"""Gated recurrent language model with class-factored output, scoring whole documents.

*Counts*: every training word is counted over the whole corpus (pre-aggregated in the tasks). The
HEAD most frequent words, a fixed bound, travel to the tasks; all other words of a text are
answered by a join with the stored counts, so nothing that grows with the corpus is broadcast.

*Model*: a GRU over the VOCABULARY most frequent words and RARE_KINDS kinds of other words (by
letters, last character and length), learned in numpy by truncated backpropagation. A warm start
on the driver reads about ``sample_docs`` documents, drawn evenly; from there every
task learns from all tokens of all its training documents, and the weights of the tasks, stored as
a table, are averaged by their tokens. The next token is predicted as class, then member of the
class; a rare word is its kind times its add-one share among the counted words of that kind, so
that the probabilities of a text are proper. A text starts from the zero state,
which is carried across windows to its end token: the score is of the complete document.

Nulls: a null text is empty and is its end token alone; a null id counts as the empty text in
splits. Rows that repeat are scored each. Very long texts are scored whole; memory grows with
the window, not with the text. Without training rows every count is zero.
"""

from __future__ import annotations

import copy
from collections import Counter
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.bpe import byte_slices
from seqphrase.llm.common import ddl_type, heaviest, stage_table, text_or_empty, trimmed

HEAD, VOCABULARY, CLASSES, RARE_KINDS = 65_536, 2_048, 48, 16
#: Counter entries before a task hands on its counts; tokens scored together, documents of them side by side, and rows of a softmax at a time.
COUNTER_WORDS, GROUP_TOKENS, SIDE_BY_SIDE, OUTPUT_ROWS, CLASS_ROWS = 500_000, 1_500_000, 512, 20_000, 1024
#: Tokens of a task learned together, streams side by side, step size after the warm start; slices of the weights, and tasks that one group averages.
BLOCK_TOKENS, STREAMS, LATER_RATE, SLICES, TASKS_A_GROUP = 1_000_000, 256, 0.003, 32, 64
END = b""
LAST_MARKS = frozenset(b".,;:!?|#$%&*\"')]}-")


def words_of(text: str) -> list[bytes]:
    """Lower-cased (A-Z) words between white space of the ASCII kind."""
    return text.encode().lower().split()


def rare_kind(word: bytes) -> int:
    """0 to 15: letters beyond ASCII, a mark at the end, and length in characters."""
    chars = len(word.decode())
    return 8 * (chars != len(word)) + 4 * (word[-1] in LAST_MARKS) + min(3, (chars - 1) // 3)


def rare_kind_sql(word: Column) -> Column:
    marks = "[" + "".join("\\" + chr(c) for c in sorted(LAST_MARKS)) + "]$"
    return 8 * (F.octet_length(word) != F.length(word)).cast("int") + 4 * word.rlike(marks).cast("int") + F.least(F.lit(3), ((F.length(word) - 1) / 3).cast("int"))


def word_counts(texts: DataFrame) -> DataFrame:
    """``word`` and ``c`` over the single text column; the end token is the empty word."""

    def run(batches):
        held: Counter = Counter()
        for b in batches:
            for lo, hi in byte_slices(b.column(0), 2_000_000):
                for t in b.column(0).slice(lo, hi - lo).to_pylist():
                    held.update(words_of(t))
                held[END] += hi - lo
                if len(held) > COUNTER_WORDS:
                    yield listed(held)
                    held = Counter()
        yield listed(held)

    def listed(held):
        return pa.RecordBatch.from_arrays([pa.array(list(held), pa.binary()).cast(pa.string()), pa.array(list(held.values()), pa.int64())], names=["word", "c"])

    return texts.mapInArrow(trimmed(run), "word string, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


class GatedModel:
    """GRU with class-factored softmax. Token ids are grouped by frequency into classes of equal size."""

    def __init__(self, tokens: int, hidden: int = 24, classes: int = CLASSES, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.hidden, self.classes = hidden, min(classes, tokens)
        self.members = -(-tokens // self.classes)
        draw = lambda *s: (rng.normal(0, 0.5 / np.sqrt(s[-1]), s)).astype(np.float32)
        self.p = {"e": draw(tokens, 3 * hidden), "u": draw(hidden, 3 * hidden), "b": np.zeros(3 * hidden, np.float32), "wc": draw(self.classes, hidden), "bc": np.zeros(self.classes, np.float32), "wm": draw(self.classes, self.members, hidden), "bm": np.zeros((self.classes, self.members), np.float32)}
        room = np.arange(self.classes * self.members).reshape(self.classes, self.members) < tokens
        self.p["bm"][~room] = -1e9  # members that no token has

    def start_from(self, counts: np.ndarray) -> None:
        """Output biases from token frequencies."""
        full = np.zeros(self.classes * self.members)
        full[: len(counts)] = counts + 0.5
        by_class = full.reshape(self.classes, self.members)
        self.p["bc"] = np.log(by_class.sum(1) + 1e-9).astype(np.float32)
        self.p["bm"] = np.where(by_class > 0, np.log(np.maximum(by_class, 1e-9)), -1e9).astype(np.float32)

    def inputs(self) -> np.ndarray:
        """What each token adds to the gates: a row per token."""
        return self.p["e"] + self.p["b"]

    def step(self, h: np.ndarray, x: np.ndarray) -> np.ndarray:
        """Next state from rows of ``inputs``."""
        n = self.hidden
        r = h @ self.p["u"]
        gate, c = r[:, : 2 * n], r[:, 2 * n :]
        gate += x[:, : 2 * n]
        np.negative(gate, out=gate)
        np.exp(gate, out=gate)
        gate += 1
        np.reciprocal(gate, out=gate)
        c *= gate[:, n:]
        c += x[:, 2 * n :]
        np.tanh(c, out=c)
        c -= h
        c *= gate[:, :n]
        c += h
        return c

    def outputs(self):
        """Of classes and of members: weights with the bias as a last column, and whether logits need a shift by row.

        States lie in [-1, 1], so that the weights bound the logits; the bias holds the shift where that bound is small.
        """

        def joined(w, b):
            reach = np.abs(w).sum(-1).max(-1)
            far = reach >= 30
            shift = np.where(far, 0, b.max(-1) + reach)[..., None].astype(b.dtype)
            return np.concatenate([w, (b - shift)[..., None]], -1), far

        return *joined(self.p["wc"], self.p["bc"]), *joined(self.p["wm"], self.p["bm"])

    @staticmethod
    def exponents(h: np.ndarray, w: np.ndarray, far: bool, row: np.ndarray, at: np.ndarray):
        """(exponentials of the shifted logits, their sums by row, log probability of column ``at`` of each row)."""
        a = h @ w.T
        if far:
            a -= a.max(1, keepdims=True)
        chosen = a[row, at].astype(np.float64)
        np.exp(a, out=a)
        s = a @ np.ones(a.shape[1], a.dtype)
        return a, s, chosen - np.log(s)

    def log_prob(self, h: np.ndarray, target: np.ndarray, grads: dict | None = None, scale: np.ndarray | None = None):
        """Natural log probability of each target after state h; with ``grads`` also the gradient on h, each row times its ``scale``."""
        p, n, cls, member = self.p, self.hidden, target // self.members, target % self.members
        order = np.argsort(cls.astype(np.int16), kind="stable")  # rows of a class lie together
        given = np.ones((len(h), n + 1), h.dtype)
        given[:, :n] = h[order]
        cls, member = cls[order], member[order]
        cuts = np.searchsorted(cls, np.arange(self.classes + 1))
        row = np.arange(len(h))
        wc, class_far, wm, far = self.outputs()
        lp, dh = np.empty(len(h)), None
        if grads is not None:
            scale, dh = scale[order], np.empty_like(h)
        for lo in range(0, len(h), CLASS_ROWS):
            part = slice(lo, lo + CLASS_ROWS)
            inner, at = row[: len(cls[part])], cls[part]
            e, s, lp[part] = self.exponents(given[part], wc, class_far, inner, at)
            if grads is not None:
                e *= (scale[part] / s)[:, None]
                e[inner, at] -= scale[part]
                both = e.T @ given[part]
                grads["wc"] += both[:, :n]
                grads["bc"] += both[:, n]
                np.matmul(e, p["wc"], out=dh[part])
        for k in np.flatnonzero(np.diff(cuts)).tolist():
            lo, hi = cuts[k], cuts[k + 1]
            inner, at = row[: hi - lo], member[lo:hi]
            e, s, found = self.exponents(given[lo:hi], wm[k], far[k], inner, at)
            lp[lo:hi] += found
            if grads is not None:
                e *= (scale[lo:hi] / s)[:, None]
                e[inner, at] -= scale[lo:hi]
                both = e.T @ given[lo:hi]
                grads["wm"][k] += both[:, :n]
                grads["bm"][k] += both[:, n]
                dh[lo:hi] += e @ p["wm"][k]
        back = np.empty_like(order)
        back[order] = row
        return lp[back], dh if dh is None else dh[back]

    def window(self, h: np.ndarray, inputs: np.ndarray, targets: np.ndarray, fresh: np.ndarray, real: np.ndarray | None = None):
        """Loss, gradients and last state of a window (steps x streams); ``fresh`` resets a stream's state before a step, targets that are not ``real`` are padding.

        Inside, a step's values lie as units x streams, so that each gate is one run of memory.
        """
        n, p, steps, wide, kind = self.hidden, self.p, len(inputs), h.shape[0], h.dtype
        grads = {k: np.zeros_like(v) for k, v in p.items()}
        going = (~fresh).astype(kind)[:, None, :]
        token = inputs.reshape(-1)
        table, ut = np.ascontiguousarray(self.inputs().T), np.ascontiguousarray(p["u"].T)
        table[: 2 * n] *= -1  # a gate is 1 / (1 + exp(-a))
        ut[: 2 * n] *= -1
        prev, c, states = np.empty((3, steps, n, wide), kind)
        r, x = np.empty((steps, 3 * n, wide), kind), np.empty((3 * n, wide), kind)
        h = np.ascontiguousarray(h.T)
        for t in range(steps):  # as ``step``, into arrays of the window
            before, gate, cand = prev[t], r[t, : 2 * n], c[t]
            np.multiply(h, going[t], out=before)
            np.matmul(ut, before, out=r[t])
            np.take(table, inputs[t], axis=1, out=x, mode="clip")  # ids are in range; this mode writes in place
            gate += x[: 2 * n]
            np.exp(gate, out=gate)
            gate += 1
            np.reciprocal(gate, out=gate)
            np.multiply(gate[n:], r[t, 2 * n :], out=cand)
            cand += x[2 * n :]
            np.tanh(cand, out=cand)
            h = np.subtract(cand, before, out=states[t])
            h *= gate[:n]
            h += before
        weight = np.ones(targets.size, kind) if real is None else real.reshape(-1).astype(kind)
        weight /= weight.sum()
        lp, dflat = self.log_prob(states.transpose(0, 2, 1).reshape(-1, n), targets.reshape(-1), grads, weight)
        dstate = dflat.reshape(steps, wide, n)
        dh, past = np.zeros_like(h), np.empty((n, wide), kind)
        for t in range(steps - 1, -1, -1):  # a step's values stay in the cache; those of the gates' inputs take the place of ``r``
            dh += dstate[t].T
            z, g, cand, rc = r[t, :n], r[t, n : 2 * n], c[t], r[t, 2 * n :]
            np.subtract(1, z, out=past)
            direct = cand - prev[t]
            cand *= cand
            np.subtract(1, cand, out=cand)
            cand *= z
            cand *= dh  # gradient of the candidate's input
            direct *= z
            direct *= past
            direct *= dh
            through = 1 - g
            through *= g
            through *= rc
            through *= cand
            np.multiply(cand, g, out=rc)
            z[:], g[:] = direct, through
            grads["u"] += prev[t] @ r[t].T
            dh *= past
            dh += p["u"] @ r[t]
            dh *= going[t]
            rc[:] = cand
        for unit, gates in enumerate(r.transpose(1, 0, 2).reshape(3 * n, -1)):
            grads["e"][:, unit] = np.bincount(token, gates, len(p["e"]))
        grads["b"] += grads["e"].sum(0)
        return -(lp * weight).sum(), grads, np.ascontiguousarray(h.T)

    def fit(self, docs: list[np.ndarray], end: int, streams: int = 32, steps: int = 32, epochs: int = 3, rate: float = 0.01, clip: float = 1.0, memory: dict | None = None) -> GatedModel:
        """Truncated backpropagation: windows of ``steps`` tokens, the state carried from one to the next.

        Every token is a target once an epoch: streams are padded to equal length, the last window may
        be shorter. ``memory`` keeps the optimiser's moments from one call to the next.
        """
        line = np.concatenate([np.append(d, end) for d in docs]) if docs else np.empty(0, np.int64)
        if not len(line):
            return self
        streams = max(1, min(streams, len(line) // (2 * steps)))
        long = -(-len(line) // streams)
        real = (np.arange(long * streams) < len(line)).reshape(streams, long).T
        target = np.append(line, np.full(long * streams - len(line), end)).reshape(streams, long).T
        given = np.concatenate([np.full((1, streams), end), target[:-1]])
        given[0, 1:] = target[-1, :-1]
        memory = {} if memory is None else memory
        moment = memory.setdefault("moment", {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in self.p.items()})
        for epoch in range(epochs):
            h = np.zeros((streams, self.hidden), np.float32)
            for lo in range(0, long, steps):
                x = given[lo : lo + steps]
                if not real[lo : lo + steps].any():
                    break
                _, grads, h = self.window(h, x, target[lo : lo + steps], x == end, real[lo : lo + steps])
                norm = np.sqrt(sum(float(np.vdot(g, g)) for g in grads.values()))
                n = memory["n"] = memory.get("n", 0) + 1
                for k, g in grads.items():
                    g *= min(1.0, clip / (norm + 1e-12))
                    m, v = moment[k]
                    m *= 0.9
                    m += 0.1 * g
                    v *= 0.999
                    g *= g
                    g *= 0.001
                    v += g
                    root = np.sqrt(v)
                    root += 1e-8 * np.sqrt(1 - 0.999**n)
                    np.divide(m, root, out=root)
                    root *= rate * 0.5**epoch * np.sqrt(1 - 0.999**n) / (1 - 0.9**n)
                    self.p[k] = self.p[k] - root
        return self

    def flat(self) -> np.ndarray:
        return np.concatenate([v.reshape(-1) for v in self.p.values()])

    def with_flat(self, values: np.ndarray) -> GatedModel:
        at = 0
        for k, v in self.p.items():
            self.p[k] = values[at : at + v.size].reshape(v.shape).astype(np.float32)
            at += v.size
        return self

    def score(self, docs: list[np.ndarray], end: int) -> np.ndarray:
        """Natural log probability of every complete document with its end token.

        Documents run side by side, longest first; the state of each is carried from window to window.
        """
        order = sorted(range(len(docs)), key=lambda i: -len(docs[i]))
        out, x = np.empty(len(docs)), self.inputs()
        for lo in range(0, len(order), SIDE_BY_SIDE):
            some = order[lo : lo + SIDE_BY_SIDE]
            out[some] = self._score_sorted([docs[i] for i in some], end, x)
        return out

    def _score_sorted(self, docs: list[np.ndarray], end: int, x: np.ndarray) -> np.ndarray:
        size = np.array([len(d) + 1 for d in docs], np.int64)
        begin = np.cumsum(size) - size
        line = np.concatenate([np.append(d, end) for d in docs]).astype(np.int64)
        alive = np.searchsorted(-size, -np.arange(size[0]), side="left")  # documents longer than t
        h, total = np.zeros((len(docs), self.hidden), np.float32), np.zeros(len(docs))
        token, states, rows, wanted, held = np.full(len(docs), end), [], [], [], 0
        for t in range(int(size[0])):
            b = int(alive[t])
            h = self.step(h[:b], x.take(token[:b], axis=0))
            token = line[begin[:b] + t]
            states.append(h)
            rows.append(b)
            wanted.append(token)
            held += b
            if held >= OUTPUT_ROWS or t + 1 == size[0]:
                lp, _ = self.log_prob(np.concatenate(states), np.concatenate(wanted))
                total += np.bincount(np.concatenate([np.arange(b) for b in rows]), weights=lp, minlength=len(docs))
                states, rows, wanted, held = [], [], [], 0
        return total


class Lexicon:
    """Head counts and the model's token ids; plain data that travels to the tasks."""

    def __init__(self, head: list[tuple[bytes, int]], total: int, distinct: int, kinds: dict[int, tuple[int, int]], vocabulary: int):
        self.total, self.distinct = total, distinct
        self.count = dict(head)
        model = [END] + [w for w, _ in head if w != END][: vocabulary - 1]
        self.id = {w: i for i, w in enumerate(model)}
        self.tokens = len(model) + RARE_KINDS
        inside = [(rare_kind(w), self.count[w]) for w in model if w != END]
        sums = {k: list(kinds.get(k, (0, 0))) for k in range(RARE_KINDS)}
        for k, c in inside:
            sums[k][0] -= c
            sums[k][1] -= 1
        self.kind_mass = np.array([np.log10(sums[k][0] + sums[k][1] + 1) for k in range(RARE_KINDS)])
        self.model_counts = np.array([self.count.get(w, 0) for w in model] + [sums[k][0] for k in range(RARE_KINDS)], np.float64)
        # What a head word adds, by its place: token id, log10(c + 1), and its constant part in the score. Other words have the last place.
        self.first_rare = len(model)
        self.at = {w: i for i, (w, _) in enumerate(head)}
        self.log = np.array([np.log10(c + 1) for _, c in head] + [0.0])
        rare = np.array([-1 if w in self.id else rare_kind(w) for w, _ in head] + [-1])
        self.token = np.where(rare >= 0, self.first_rare + rare, [self.id.get(w, 0) for w, _ in head] + [0])
        self.constant = np.where(rare >= 0, self.log - self.kind_mass[rare], 0.0)

    def places(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.at.get, words, repeat(len(self.at))), np.int64, len(words))

    def ids(self, words: list[bytes]) -> np.ndarray:
        place = self.places(words)
        ids = self.token[place]
        other = np.flatnonzero(place == len(self.at))
        ids[other] = [self.first_rare + rare_kind(words[i]) for i in other.tolist()]
        return ids

    def read(self, words: list[bytes]) -> tuple[np.ndarray, float, float, list[bytes]]:
        """(token ids, sum of log10(c + 1) over head words, constant part of the score, words that the head lacks)."""
        place = self.places(words)
        ids = self.token[place]
        other = np.flatnonzero(place == len(self.at))
        tail = [words[i] for i in other.tolist()]
        kinds = np.fromiter(map(rare_kind, tail), np.int64, len(tail))
        ids[other] = self.first_rare + kinds
        return ids, float(self.log[place].sum()), float(self.constant[place].sum() - self.kind_mass[kinds].sum()), tail


def learn_everywhere(texts: DataFrame, lexicon: Lexicon, model: GatedModel) -> GatedModel:
    """Every task goes on from ``model`` over all tokens of its texts; the mean of the tasks' weights, by tokens.

    A task hands on its weights in SLICES rows; TASKS_A_GROUP tasks are averaged first, then the groups.
    """
    end = lexicon.id[END]

    def run(batches):
        mine, memory, block, held, tokens = copy.deepcopy(model), {}, [], 0, 0
        for b in batches:
            for lo, hi in byte_slices(b.column(0), 2_000_000):
                for text in b.column(0).slice(lo, hi - lo).to_pylist():
                    block.append(lexicon.ids(words_of(text)))
                    held += len(block[-1]) + 1
                    if held >= BLOCK_TOKENS:
                        mine.fit(block, end, streams=STREAMS, epochs=1, rate=LATER_RATE, memory=memory)
                        block, held, tokens = [], 0, tokens + held
        mine.fit(block, end, streams=STREAMS, epochs=1, rate=LATER_RATE, memory=memory)
        tokens += held
        if tokens:
            parts = [p.tobytes() for p in np.array_split(mine.flat(), SLICES)]
            task = TaskContext.get().partitionId()
            yield pa.RecordBatch.from_arrays([pa.array(range(SLICES), pa.int64()), pa.array([task] * SLICES, pa.int64()), pa.array([tokens] * SLICES, pa.int64()), pa.array(parts, pa.binary())], names=["slice", "task", "tokens", "weights"])

    def mean(t):
        order = np.argsort(t["task"].to_numpy(), kind="stable")
        tokens, weights = t["tokens"].to_numpy(), t["weights"].to_pylist()
        whole = sum(np.frombuffer(weights[i], np.float32).astype(np.float64) * (tokens[i] / tokens.sum()) for i in order)
        return pa.table({"slice": t["slice"][:1], "task": [int(t["task"][int(order[0])].as_py())], "tokens": [int(tokens.sum())], "weights": pa.array([whole.astype(np.float32).tobytes()], pa.binary())})

    kind = "slice bigint, task bigint, tokens bigint, weights binary"
    stored = stage_table(texts.mapInArrow(trimmed(run), kind), "weights")
    grouped = stored.groupBy("slice", F.floor(F.col("task") / TASKS_A_GROUP)).applyInArrow(lambda t: mean(t), kind)
    rows = grouped.groupBy("slice").applyInArrow(lambda t: mean(t), kind).collect()  # SLICES rows, one model
    rows.sort(key=lambda r: r["slice"])
    return model.with_flat(np.concatenate([np.frombuffer(r["weights"], np.float32) for r in rows])) if rows else model


def build(docs: DataFrame, in_training: Column, text_col: str = "text", head: int = HEAD, vocabulary: int = VOCABULARY, sample_docs: int = 400, sample_tokens: int = 250_000, epochs: int = 3):
    """(stored counts, lexicon, model) from the rows where ``in_training`` holds."""
    texts = docs.where(in_training).select(text_or_empty(text_col).alias("__text"))
    counts = stage_table(word_counts(texts), "counts")
    sums = counts.where("word <> ''").groupBy(rare_kind_sql(F.col("word")).alias("kind")).agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("v")).collect()  # RARE_KINDS rows
    ends = counts.where("word = ''").agg(F.sum("c")).first()[0] or 0
    top = [(r["word"].encode(), r["c"]) for r in heaviest(counts, "c", head).collect()]  # at most `head` rows
    top.sort(key=lambda x: (-x[1], x[0]))
    lexicon = Lexicon(top, ends + sum(r["n"] for r in sums), (ends > 0) + sum(r["v"] for r in sums), {r["kind"]: (r["n"], r["v"]) for r in sums}, vocabulary)
    model = GatedModel(lexicon.tokens)
    if lexicon.total:
        model.start_from(lexicon.model_counts)
        sample, held = [], 0
        drawn = texts.sample(fraction=min(1.0, sample_docs / ends), seed=17).collect()  # about sample_docs rows of all partitions; a warm start only
        for i in np.random.default_rng(17).permutation(len(drawn)):
            if held < sample_tokens:
                sample.append(lexicon.ids(words_of(drawn[i][0])))
                held += len(sample[-1]) + 1
        model.fit(sample, lexicon.id[END], epochs=epochs)
        model = learn_everywhere(texts, lexicon, model)
    return counts, lexicon, model


def score(docs: DataFrame, counts: DataFrame, lexicon: Lexicon, model: GatedModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_tokens, n_known, train_tokens, base_score, score for every row."""
    norm = float(np.log10(lexicon.total + lexicon.distinct + 1))
    end = lexicon.id[END]
    schema = pa.schema([("__row", pa.int64()), ("n_tokens", pa.int64()), ("known", pa.int64()), ("base", pa.float64()), ("lm", pa.float64()), ("tail", pa.list_(pa.string()))])
    ln10 = float(np.log(10))
    end_known = END in lexicon.count
    end_log = float(np.log10(lexicon.count.get(END, 0) + 1))

    def run(batches):
        block, ordinal, group, held = TaskContext.get().partitionId() << 33, 0, [], 0

        def finish():
            lp = model.score([g[1] for g in group], end) / ln10
            n = [len(g[1]) + 1 for g in group]
            cols = [[g[5] for g in group], n, [len(g[1]) - len(g[4]) + end_known for g in group], [g[2] + end_log for g in group], [float(p + g[3]) for p, g in zip(lp, group)], [[w.decode() for w in g[4]] for g in group]]
            arrays = [pa.array(c, t.type) for c, t in zip(cols, schema)]
            return pa.RecordBatch.from_arrays([pa.array([g[0] for g in group], key_type), *arrays], names=[id_col, *schema.names])

        for b in batches:
            key_type = b.schema.field(0).type
            for lo, hi in byte_slices(b.column(1), 2_000_000):
                for key, text in zip(b.column(0).slice(lo, hi - lo).to_pylist(), b.column(1).slice(lo, hi - lo).to_pylist()):
                    group.append((key, *lexicon.read(words_of(text)), block + ordinal))
                    ordinal += 1
                    held += len(group[-1][1]) + 1
                    if held >= GROUP_TOKENS:
                        yield finish()
                        group, held = [], 0
        if group:
            yield finish()

    given = docs.select(F.col(id_col), text_or_empty(text_col).alias("__text"))
    read = stage_table(given.mapInArrow(trimmed(run), f"`{id_col}` {ddl_type(docs, id_col)}, __row bigint, n_tokens bigint, known bigint, base double, lm double, tail array<string>"), "read")
    asked = read.select("__row", F.explode("tail").alias("word"))
    answer = asked.join(counts, "word", "left").groupBy("__row").agg(F.sum(F.log10(F.coalesce("c", F.lit(0)) + 1)).alias("__log"), F.count("c").alias("__known"))
    whole = read.drop("tail").join(answer, "__row", "left")
    more = F.coalesce("__log", F.lit(0.0))
    return whole.select(F.col(id_col), "n_tokens", (F.col("known") + F.coalesce("__known", F.lit(0))).cast("bigint").alias("n_known"), F.lit(lexicon.total).cast("bigint").alias("train_tokens"), (F.col("base") + more - F.col("n_tokens") * norm).alias("base_score"), (F.col("lm") + more).alias("score"))
