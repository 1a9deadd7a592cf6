"""Byte-pair encoding by speculation: propose greedily, verify every boundary, merge exactly only where that fails.

Texts are cut into words with array operations over code points, words are looked up in a
bounded cache, and the words it lacks are encoded together:

1. *Propose*: a dense trie over the vocabulary gives the longest token at each position.
2. *Verify*: a proposal is the true encoding when every token encodes to itself and no merge can
   cross any boundary before the merges that built its neighbours. The check walks the right
   spine of the left token against the left spine of the right token, for all pairs at once.
3. *Repair*: words with a failing boundary go through exact merging by rank.

Vocabulary files are the JSON files of the public ``tokenizers`` library, byte-level, with or
without an end-of-word suffix. Nulls: a null text is empty and has no tokens. Repeated rows are
encoded each on its own. Very long texts are taken whole; memory is bound by the longest text.
Special strings in a text become their special ids, as that library does by default.
"""

from __future__ import annotations

import heapq
import json
import re
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.common import batch_of, ddl_type, text_or_empty, trimmed

SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
NEVER = np.int64(1) << 40
LANE_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Code points handled together, and words remembered between batches: both bound a worker's memory.
SLICE_CHARS, CACHE_WORDS, LONG_WORD = 500_000, 400_000, 40


def byte_characters() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    visible = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    hidden = [b for b in range(256) if b not in set(visible)]
    return {chr(b): b for b in visible} | {chr(256 + i): b for i, b in enumerate(hidden)}


@lru_cache(maxsize=1)
def character_classes() -> np.ndarray:
    """Class of every code point: white space, letter, number or other."""
    every = "".join(chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000)
    table = np.full(0x110000, OTHER, np.uint8)
    for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\p{White_Space}+")):
        for m in regex.finditer(pattern, every):
            lo, hi = ord(m[0][0]), ord(m[0][-1])
            table[lo : hi + 1] = kind
    table[0xD800:0xE000] = OTHER
    return table


@lru_cache(maxsize=1)
def lower_table() -> np.ndarray:
    table = np.arange(0x110000, dtype=np.uint32)
    for c in range(0x20000):
        if not 0xD800 <= c < 0xE000 and len(low := chr(c).lower()) == 1:
            table[c] = ord(low)
    return table


class Vocabulary:
    """A byte-level BPE vocabulary with the arrays that proposing and verifying need."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.splits = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        byte_of = byte_characters()
        size = max([*model["vocab"].values(), *self.special.values()]) + 1
        self.token_bytes: list[bytes] = [b""] * size
        symbols: dict[int, list[int]] = {}
        for token, i in model["vocab"].items():
            ends = bool(self.suffix) and token.endswith(self.suffix)
            body = token[: -len(self.suffix)] if ends else token
            raw = [byte_of[c] for c in body]
            self.token_bytes[i] = bytes(raw) + (b" " if ends else b"")
            symbols[i] = raw + [256] * ends
        for token, i in self.special.items():
            self.token_bytes[i] = token.encode()
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.left, self.right = np.full(size, -1, np.int64), np.full(size, -1, np.int64)
        self.rank = np.full(size, -1, np.int64)
        self.pair_rank: dict[tuple[int, int], tuple[int, int]] = {}
        vocab = model["vocab"]
        for r, (a, b) in enumerate(merges):
            x, y, z = vocab[a], vocab[b], vocab[a + b]
            self.pair_rank.setdefault((x, y), (r, z))
            if self.rank[z] < 0 and len(symbols[z]) > 1 + (symbols[z][-1] == 256):
                self.left[z], self.right[z], self.rank[z] = x, y, r
        self._hash_pairs()
        self.base = {}
        for i, s in symbols.items():
            if len(s) == 1 and s[0] < 256:
                self.base[s[0]] = i
            elif len(s) == 2 and s[1] == 256:
                self.base[s[0] | 512] = i
        made = np.flatnonzero(self.rank >= 0)
        sound = np.ones(size, bool)
        sound[made] = self.compatible(self.left[made], self.right[made], self.rank[made])
        for i in made[np.argsort(self.rank[made])]:  # parts come before wholes
            sound[i] &= sound[self.left[i]] and sound[self.right[i]]
        self._build_trie({i: s for i, s in symbols.items() if sound[i]})
        lengths = np.array([len(b) for b in self.token_bytes], np.int64)
        self._byte_start = np.concatenate([[0], np.cumsum(lengths)])
        self._byte_pool = np.frombuffer(b"".join(self.token_bytes), np.uint8)
        self._forget()

    def _build_trie(self, symbols: dict[int, list[int]]) -> None:
        children: dict[tuple[int, int], int] = {}
        accept = [-1]
        for i, seq in symbols.items():
            node = 0
            for s in seq:
                nxt = children.get((node, s))
                if nxt is None:
                    nxt = children[(node, s)] = len(accept)
                    accept.append(-1)
                node = nxt
            accept[node] = i
        self.accept = np.array(accept, np.int32)
        at = np.array(list(children), np.int64)
        bits = int(len(at) * 4).bit_length()
        self._edge_shift = np.uint64(64 - bits)
        self._edge_key = np.full((1 << bits) + 64, -1, np.int64)
        self._edge_to = np.zeros(len(self._edge_key), np.int32)  # 0: no such edge
        keys = at[:, 0] * 257 + at[:, 1]
        for key, slot, to in zip(keys.tolist(), self._edge_slot(keys).tolist(), children.values()):
            while self._edge_key[slot] >= 0:
                slot += 1
            self._edge_key[slot], self._edge_to[slot] = key, to

    def _edge_slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self._edge_shift).astype(np.int64)

    def step(self, node: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        """Next trie node of each pair, 0 where there is none."""
        key = node * 257 + symbol
        slot = self._edge_slot(key)
        held = self._edge_key[slot]
        out = np.where(held == key, self._edge_to[slot], 0).astype(np.int64)
        off = np.flatnonzero((held != key) & (held >= 0))
        while off.size:
            slot[off] += 1
            held = self._edge_key[slot[off]]
            hit = held == key[off]
            out[off[hit]] = self._edge_to[slot[off[hit]]]
            off = off[~hit & (held >= 0)]
        return out

    def _hash_pairs(self) -> None:
        """Open addressing over (left, right) pairs, so that ranks of many pairs are looked up at once."""
        bits = max(10, int(len(self.pair_rank) * 5).bit_length())
        self._shift = np.uint64(64 - bits)
        self._slots = np.full((1 << bits) + 64, -1, np.int64)
        self._slot_rank = np.full(len(self._slots), NEVER, np.int64)
        self._slot_made = np.full(len(self._slots), -1, np.int64)
        keys = np.array([x << 32 | y for x, y in self.pair_rank], np.int64)
        for key, slot, (r, z) in zip(keys.tolist(), self._slot(keys).tolist(), self.pair_rank.values()):
            while self._slots[slot] >= 0:
                slot += 1
            self._slots[slot], self._slot_rank[slot], self._slot_made[slot] = key, r, z

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self._shift).astype(np.int64)

    def _find(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Slot of each pair; pairs without a merge get the last slot, whose rank is NEVER."""
        key = x << 32 | y
        slot = self._slot(key)
        held = self._slots[slot]
        off = np.flatnonzero((held != key) & (held >= 0))
        slot[(held != key) & (held < 0)] = len(self._slots) - 1
        while off.size:
            slot[off] += 1
            held = self._slots[slot[off]]
            slot[off[held < 0]] = len(self._slots) - 1
            off = off[(held != key[off]) & (held >= 0)]
        return slot

    def _merge_rank(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return self._slot_rank[self._find(x, y)]

    def compatible(self, x: np.ndarray, y: np.ndarray, limit=None) -> np.ndarray:
        """Whether no merge crosses the boundary x|y before ``limit`` (default: ever)."""
        x, y = x.astype(np.int64), y.astype(np.int64)
        ok = np.ones(len(x), bool)
        until_x = np.full(len(x), NEVER) if limit is None else limit.astype(np.int64).copy()
        until_y = until_x.copy()
        if limit is not None:
            until_y -= 1  # the limiting merge is this very pair
        at = np.arange(len(x))
        while at.size:
            m = self._merge_rank(x, y)
            crossed = (m < until_x) & (m <= until_y)
            ok[at[crossed]] = False
            rx, ry = self.rank[x], self.rank[y]
            go = ~crossed & ((rx >= 0) | (ry >= 0))
            at, x, y, until_x, until_y, rx, ry = (v[go] for v in (at, x, y, until_x, until_y, rx, ry))
            open_y = ry >= rx  # equal ranks: the right one was built last
            until_y, y = np.where(open_y, ry, until_y), np.where(open_y, self.left[y], y)
            until_x, x = np.where(open_y, until_x, rx), np.where(open_y, x, self.right[x])
        return ok

    def exact(self, word: bytes) -> list[int]:
        """Merging by rank with a heap over a linked list of symbols."""
        ids = [self.base[b] for b in word]
        if self.suffix and ids:
            ids[-1] = self.base[word[-1] | 512]
        n = len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r[0], i, ids[i], ids[i + 1]) for i in range(n - 1) if (r := self.pair_rank.get((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j >= n or ids[j] != b:
                continue
            ids[i], ids[j] = self.pair_rank[(a, b)][1], -1
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                if r := self.pair_rank.get((ids[i], ids[after[i]])):
                    heapq.heappush(heap, (r[0], i, ids[i], ids[after[i]]))
            if before[i] >= 0 and (r := self.pair_rank.get((ids[before[i]], ids[i]))):
                heapq.heappush(heap, (r[0], before[i], ids[before[i]], ids[i]))
        return [i for i in ids if i >= 0]

    def exact_many(self, words: list[bytes]) -> list[list[int]]:
        """Merging by rank, one merge a word and round, over all words of up to LONG_WORD bytes at once."""
        out: list = [None if len(w) <= LONG_WORD else self.exact(w) for w in words]
        todo = sorted((i for i, w in enumerate(words) if out[i] is None), key=lambda i: len(words[i]))
        base = np.array([self.base.get(b, 0) for b in range(256)], np.int64)
        last = np.array([self.base.get(b | 512, 0) for b in range(256)], np.int64) if self.suffix else base
        for lo in range(0, len(todo), 8192):  # words of like length share a matrix
            rows = todo[lo : lo + 8192]
            n = np.array([len(words[i]) for i in rows])
            wide = int(n.max())
            raw = np.frombuffer(b"".join(words[i].ljust(wide, b"\0") for i in rows), np.uint8).reshape(len(rows), wide)
            ids = base[raw]
            every = np.arange(len(rows))
            ids[every, n - 1] = last[raw[every, n - 1]]
            column = np.arange(wide)
            ids[column >= n[:, None]] = -1
            rank = np.full((len(rows), wide), NEVER)
            made = np.full((len(rows), wide), -1, np.int64)
            at = np.nonzero(column < n[:, None] - 1)
            slot = self._find(ids[at], ids[at[0], at[1] + 1])
            rank[at], made[at] = self._slot_rank[slot], self._slot_made[slot]
            live = every
            done = np.empty_like(ids)
            while live.size:
                j = rank.argmin(axis=1)
                row = np.arange(len(live))
                more = rank[row, j] < NEVER
                done[live[~more], : ids.shape[1]] = ids[~more]
                done[live[~more], ids.shape[1] :] = -1
                live, ids, rank, made, j = live[more], ids[more], rank[more], made[more], j[more]
                if not live.size:
                    break
                row = np.arange(len(live))
                new = made[row, j]
                shift = np.arange(ids.shape[1] - 1) > j[:, None]
                ids = np.where(shift, ids[:, 1:], ids[:, :-1])
                rank, made = np.where(shift, rank[:, 1:], rank[:, :-1]), np.where(shift, made[:, 1:], made[:, :-1])
                ids[row, j] = new
                for side in (-1, 0):  # the pairs left and right of the new token
                    k = j + side
                    ok = (k >= 0) & (k + 1 < ids.shape[1])
                    ok[ok] = ids[row[ok], k[ok] + 1] >= 0
                    rank[row[~ok & (k >= 0) & (k < ids.shape[1])], k[~ok & (k >= 0) & (k < ids.shape[1])]] = NEVER
                    slot = self._find(ids[row[ok], k[ok]], ids[row[ok], k[ok] + 1])
                    rank[row[ok], k[ok]], made[row[ok], k[ok]] = self._slot_rank[slot], self._slot_made[slot]
            for i, found in zip(rows, done):
                out[i] = found[found >= 0]
        return out

    def encode_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, int]:
        """(flat ids, tokens per word, words that needed exact merging) for non-empty words."""
        extra = 1 if self.suffix else 0
        raw_len = np.fromiter(map(len, words), np.int64, len(words))
        size = raw_len + extra
        end = np.cumsum(size)
        start = end - size
        sym = np.full(int(end[-1]), 256, np.int64)
        if extra:
            keep = np.ones(len(sym), bool)
            keep[end - 1] = False
            sym[keep] = np.frombuffer(b"".join(words), np.uint8)
        else:
            sym[:] = np.frombuffer(b"".join(words), np.uint8)
        stop = np.repeat(end, size)
        best, reach = np.full(len(sym), -1, np.int64), np.zeros(len(sym), np.int64)
        at, node, depth = np.arange(len(sym)), np.zeros(len(sym), np.int64), 0
        while at.size:
            node = self.step(node, sym[at + depth])
            live = node > 0
            at, node, depth = at[live], node[live], depth + 1
            token = self.accept[node]
            hit = token >= 0
            best[at[hit]], reach[at[hit]] = token[hit], depth
            live = at + depth < stop[at]
            at, node = at[live], node[live]
        wrong = np.zeros(len(words), bool)
        who, pos, found, whose = np.arange(len(words)), start.copy(), [], []
        while who.size:
            token = best[pos]
            wrong[who[token < 0]] = True
            live = token >= 0
            who, pos, token = who[live], pos[live], token[live]
            found.append(token)
            whose.append(who)
            pos = pos + reach[pos]
            live = pos < end[who]
            who, pos = who[live], pos[live]
        ids, owner = np.concatenate(found), np.concatenate(whose)
        order = np.argsort(owner, kind="stable")
        ids, owner = ids[order], owner[order]
        inside = np.flatnonzero(owner[1:] == owner[:-1])
        pair, back = np.unique(ids[inside] << 32 | ids[inside + 1], return_inverse=True)
        fine = self.compatible(pair >> 32, pair & 0xFFFFFFFF)[back]
        wrong[owner[inside[~fine]]] = True
        count = np.bincount(owner, minlength=len(words))
        if wrong.any():
            bad = np.flatnonzero(wrong)
            fixed = self.exact_many([words[i] for i in bad])
            good = ~wrong[owner]
            count[bad] = [len(f) for f in fixed]
            flat = np.empty(int(count.sum()), np.int64)
            wrong_slot = np.repeat(wrong, count)
            flat[~wrong_slot] = ids[good]
            flat[wrong_slot] = np.concatenate(fixed)
            ids = flat
        return ids, count, int(wrong.sum())

    def _forget(self) -> None:
        self.known: dict = {}
        self._pool, self._first, self._count = np.empty(0, np.uint32), np.empty(0, np.int64), np.empty(0, np.int64)
        self._lanes = np.empty((3, 0), np.uint64)

    def _learn(self, keys: list, words: list[bytes], lanes=None) -> None:
        ids, count, _ = self.encode_words(words)
        first = len(self._pool) + np.cumsum(count) - count
        self.known.update(zip(keys, range(len(self._first), len(self._first) + len(words))))
        self._pool = np.concatenate([self._pool, ids.astype(np.uint32)])
        self._first, self._count = np.concatenate([self._first, first]), np.concatenate([self._count, count])
        self._lanes = np.concatenate([self._lanes, np.zeros((3, len(words)), np.uint64) if lanes is None else lanes], axis=1)

    def _by_bytes(self, words: list[bytes]) -> np.ndarray:
        new = [w for w in set(words) if w not in self.known]
        if new:
            self._learn(new, new)
        return np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))

    def lookup(self, raw: bytes, first: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Pool index of each word raw[first:last]; words not seen yet are encoded together first.

        Words of up to 24 bytes are told apart by three 64-bit lanes; a hash of the lanes finds
        equal ones and the lanes themselves are then compared, so that no hash is trusted.
        """
        if len(self.known) > CACHE_WORDS:
            self._forget()
        out = np.empty(len(first), np.int64)
        size = last - first
        short = size <= 24
        view = np.ndarray((len(raw) + 1,), "<u8", buffer=raw + bytes(40), strides=(1,))
        at, n = first[short], size[short]
        lanes = [view[np.minimum(at + 8 * k, len(raw))] & LANE_MASK[np.clip(n - 8 * k, 0, 8)] for k in range(3)]
        code = lanes[0] * np.uint64(0x9E3779B97F4A7C15) + lanes[1] * np.uint64(0xC2B2AE3D27D4EB4F) + lanes[2] * np.uint64(0x165667B19E3779F9) + n.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        code ^= code >> np.uint64(31)
        seen, where, back = np.unique(code, return_index=True, return_inverse=True)
        kept = np.stack([x[where] for x in lanes]) if len(seen) else np.empty((3, 0), np.uint64)
        sure = all(np.array_equal(x, k[back]) for x, k in zip(lanes, kept)) and np.array_equal(n, n[where][back])
        if sure:
            keys = seen.tolist()
            new = [i for i, k in enumerate(keys) if k not in self.known]
            if new:
                spans = zip(at[where[new]].tolist(), last[short][where[new]].tolist())
                self._learn([keys[i] for i in new], [raw[a:b] for a, b in spans], kept[:, new])
            index = np.fromiter(map(self.known.__getitem__, keys), np.int64, len(keys))
            sure = np.array_equal(self._lanes[:, index], kept)
            out[short] = index[back]
        rest = np.flatnonzero(~short) if sure else np.arange(len(first))
        if rest.size:
            out[rest] = self._by_bytes([raw[a:b] for a, b in zip(first[rest].tolist(), last[rest].tolist())])
        return out

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Token ids of each text, as unsigned 32-bit arrays."""
        out: list = [None] * len(texts)
        plain: list[tuple[int, str]] = []
        held = 0
        for i, t in enumerate(texts):
            if self.splits and "<|" in t and self.splits.search(t):
                parts = [np.array([self.special[p]], np.uint32) if p in self.special else self._encode_plain([p])[0] for p in self.splits.split(t) if p]
                out[i] = np.concatenate(parts) if parts else np.empty(0, np.uint32)
                continue
            plain.append((i, t))
            held += len(t)
            if held >= SLICE_CHARS:
                self._place(plain, out)
                plain, held = [], 0
        self._place(plain, out)
        return out

    def _place(self, plain: list[tuple[int, str]], out: list) -> None:
        for (i, _), ids in zip(plain, self._encode_plain([t for _, t in plain])):
            out[i] = ids

    def _encode_plain(self, texts: list[str]) -> list[np.ndarray]:
        if self.suffix:
            texts = [(t if unicodedata.is_normalized("NFC", t) else unicodedata.normalize("NFC", t)).replace("İ", "i̇") for t in texts]
        lengths = np.fromiter(map(len, texts), np.int64, len(texts))
        if not lengths.sum():
            return [np.empty(0, np.uint32) for _ in texts]
        joined = "".join(texts)
        cp = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        if self.suffix:
            cp = lower_table()[cp]
            joined = cp.tobytes().decode("utf-32-le")
        raw = joined.encode()
        first, last = word_spans(cp, np.cumsum(lengths), keep_space=not self.suffix)
        doc_of = np.searchsorted(np.cumsum(lengths), first, side="right")
        if len(raw) != len(cp):
            width = 1 + (cp >= 0x80).astype(np.int8) + (cp >= 0x800) + (cp >= 0x10000)
            byte_at = np.concatenate([[0], np.cumsum(width, dtype=np.int64)])
            first, last = byte_at[first], byte_at[last]
        if not len(first):
            return [np.empty(0, np.uint32) for _ in texts]
        index = self.lookup(raw, first, last)
        count = self._count[index]
        end = np.cumsum(count)
        ids = self._pool[np.repeat(self._first[index] - (end - count), count) + np.arange(int(end[-1]))]
        cuts = np.concatenate([[0], end])[np.searchsorted(doc_of, np.arange(len(texts) + 1))]
        return [ids[cuts[i] : cuts[i + 1]] for i in range(len(texts))]

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """Bytes of the tokens, one after the other."""
        first, count = self._byte_start[ids], self._byte_start[ids.astype(np.int64) + 1] - self._byte_start[ids]
        end = np.cumsum(count)
        if not len(end):
            return b""
        return self._byte_pool[np.repeat(first - (end - count), count) + np.arange(int(end[-1]))].tobytes()


def word_spans(cp: np.ndarray, doc_ends: np.ndarray, keep_space: bool) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of every word before merging.

    keep_space: white space is text: a word takes one blank before it, the rest of a run of white
    space stands alone. Otherwise white space only separates and each number character is a word.
    """
    n = len(cp)
    kind = character_classes()[cp]
    opens = np.empty(n + 1, bool)
    opens[0] = opens[n] = True
    opens[1:n] = kind[1:] != kind[:-1]
    fresh = np.zeros(n + 1, bool)  # a text begins here
    fresh[0] = True
    fresh[doc_ends] = True
    opens |= fresh
    joined = np.zeros(n + 1, bool)  # a word that took the blank before it
    if keep_space:
        tail = np.flatnonzero((kind[:-1] == SPACE) & opens[1:n] & ~fresh[1:n])
        opens[tail] = True
        blank = tail[cp[tail] == 0x20]
        opens[blank + 1] = False
        joined[blank + 1] = True
    else:
        opens[:n] |= kind == NUMBER
    quote = np.flatnonzero((cp[:-1] == 0x27) & opens[:-2] & (kind[1:] == LETTER) & ~fresh[1:n]) if n > 1 else np.empty(0, np.int64)
    if len(quote):  # 's 't 'm 'd 're 've 'll after the end of a word
        one = cp[quote + 1]
        more = np.minimum(quote + 2, n - 1)
        two = np.where((quote + 2 < n) & ~fresh[np.minimum(quote + 2, n)], cp[more], 0)
        short = np.isin(one, [0x73, 0x74, 0x6D, 0x64])
        long = ((one == 0x72) & (two == 0x65)) | ((one == 0x76) & (two == 0x65)) | ((one == 0x6C) & (two == 0x6C))
        opens[quote[short | long] + 1] = False
        opens[quote[short] + 2] = True
        opens[quote[long] + 3] = True
    edge = np.flatnonzero(opens)
    first, last = edge[:-1], edge[1:]
    if not keep_space:
        word = kind[first] != SPACE
        first, last = first[word], last[word]
    return first, last


@lru_cache(maxsize=2)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


def encode(docs: DataFrame, vocab_path: str, id_col: str = "doc_id", text_col: str = "text", with_decoded: bool = False) -> DataFrame:
    """Encode whole texts: id, ``n_tokens``, ``ids`` (packed little-endian unsigned 32-bit integers)
    and, on request, ``decoded`` (the text of those ids) in the same pass.

    One row out per row in, whatever the id (null and repeated ids are kept). No shuffle.
    """
    schema = pa.schema([("n_tokens", pa.int64()), ("ids", pa.binary())] + [("decoded", pa.string())] * with_decoded)

    def run(batches):
        words = vocabulary(vocab_path)
        for batch in batches:
            texts, keys = batch.column(1), batch.column(0)
            for lo, hi in byte_slices(texts):
                ids = words.encode(texts.slice(lo, hi - lo).to_pylist())
                cols = [[len(i) for i in ids], [i.astype("<u4").tobytes() for i in ids]]
                if with_decoded:
                    cols.append([words.decode_bytes(i).decode("utf-8", "replace") for i in ids])
                part = batch_of(schema, cols)
                yield pa.RecordBatch.from_arrays([keys.slice(lo, hi - lo), *part.columns], names=[batch.schema.names[0], *schema.names])

    out = f"`{id_col}` {ddl_type(docs, id_col)}, n_tokens bigint, ids binary" + ", decoded string" * with_decoded
    return docs.select(F.col(id_col), text_or_empty(text_col).alias("__text")).mapInArrow(trimmed(run), out)


def byte_slices(texts: pa.Array, most: int = 4_000_000):
    """Row ranges of about ``most`` bytes of text, so that a batch of long rows stays small."""
    sizes = np.asarray(pa.compute.binary_length(texts).to_numpy(zero_copy_only=False), np.int64)
    lo, held = 0, 0
    for i, s in enumerate(sizes.tolist()):
        held += s
        if held >= most:
            yield lo, i + 1
            lo, held = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


def decode(encoded: DataFrame, vocab_path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Text of packed ids: id and ``text``. Null ids give the empty text; bytes that are no UTF-8 become U+FFFD."""

    def run(batches):
        words = vocabulary(vocab_path)
        for batch in batches:
            texts = [words.decode_bytes(np.frombuffer(x or b"", "<u4")).decode("utf-8", "replace") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[batch.schema.names[0], "text"])

    return encoded.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {ddl_type(encoded, id_col)}, text string")
