"""Feature ids of whole Arrow batches: the same hashes as ``templates.feature_ids``, computed once per distinct window.

Items are numbered by their fields, windows by their items, so that strings are hashed once per
distinct combination of a batch. Positions lie flat; ``offsets`` cut them into sentences.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.crf.templates import Template
from seqphrase.functions import chars
from seqphrase.operators import lexicon

M64 = (1 << 64) - 1
P1, P2, P3, P4, P5 = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5
#: Positions of a batch that are taken together.
POSITIONS = 300_000
EDGES = ("<s>", "</s>")


def _turn(x: int, r: int) -> int:
    return ((x << r) | (x >> (64 - r))) & M64


def _round(acc: int, lane: int) -> int:
    return _turn((acc + lane * P2) & M64, 31) * P1 & M64


@lru_cache(maxsize=1 << 17)
def xxhash64(data: bytes, seed: int) -> int:
    """The 64-bit hash that Spark's function of this name gives a string, with the hash before it as ``seed``."""
    n, at = len(data), 0
    word = lambda at, k: int.from_bytes(data[at : at + k], "little")
    if n >= 32:
        v = [(seed + P1 + P2) & M64, (seed + P2) & M64, seed, (seed - P1) & M64]
        while at + 32 <= n:
            v = [_round(x, word(at + 8 * i, 8)) for i, x in enumerate(v)]
            at += 32
        h = sum(_turn(x, r) for x, r in zip(v, (1, 7, 12, 18))) & M64
        for x in v:
            h = ((h ^ _round(0, x)) * P1 + P4) & M64
    else:
        h = (seed + P5) & M64
    h = (h + n) & M64
    while at + 8 <= n:
        h = (_turn(h ^ _round(0, word(at, 8)), 27) * P1 + P4) & M64
        at += 8
    if at + 4 <= n:
        h = (_turn(h ^ (word(at, 4) * P1 & M64), 23) * P2 + P3) & M64
        at += 4
    for x in data[at:]:
        h = _turn(h ^ (x * P5 & M64), 11) * P1 & M64
    h = (h ^ (h >> 33)) * P2 & M64
    h = (h ^ (h >> 29)) * P3 & M64
    return h ^ (h >> 32)


def distinct(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places of the first of each distinct code, the number of its code for every place)."""
    _, first, inverse = np.unique(codes, return_index=True, return_inverse=True)
    return first, inverse.reshape(-1)


def _combined(columns: list[tuple[np.ndarray, int]]) -> np.ndarray:
    """One code per place for the codes of several columns (with the sizes of their ranges)."""
    code, size = np.zeros(len(columns[0][0]), np.int64), 1
    for more, n in columns:
        if size * n >= 1 << 62:
            code = distinct(code)[1]
            size = int(code.max(initial=0)) + 1
        code, size = code * n + more, size * n
    return code


def window_ids(items: np.ndarray, table: list[tuple], names: list[str], offsets: np.ndarray, parts: list[Template], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids of the distinct windows, a row of one id per template; the number of its window for every position)."""
    total, edge = len(items), len(table)
    if not total:
        return np.zeros((0, len(parts)), np.int32), np.zeros(0, np.int64)
    lengths = np.diff(offsets)
    start, end, place = np.repeat(offsets[:-1], lengths), np.repeat(offsets[1:], lengths), np.arange(total)
    near = {}
    for o in sorted({o for _, pairs in parts for _, o in pairs}):
        j = place + o
        near[o] = np.where(j < start, edge, np.where(j >= end, edge + 1, items[np.clip(j, 0, total - 1)]))
    first, inverse = distinct(_combined([(n, edge + 2) for n in near.values()]))
    near = {o: n[first] for o, n in near.items()}
    number, values = {}, {}
    for f in {f for _, pairs in parts for f, _ in pairs}:
        at = names.index(f)
        known: dict = {}
        number[f] = np.array([known.setdefault(x, len(known)) for x in [*(t[at] for t in table), *EDGES]], np.int64)
        values[f] = [None if x is None else x.encode() for x in known]
    ids = np.empty((len(first), len(parts)), np.int32)
    for k, (_, pairs) in enumerate(parts):
        cells = [number[f][near[o]] for f, o in pairs]
        one, which = distinct(_combined([(c, len(values[f])) for c, (f, _) in zip(cells, pairs)]))
        seed = xxhash64(k.to_bytes(4, "little"), 42)
        found = []
        for row in zip(*[c[one].tolist() for c in cells]):
            h = seed
            for (f, _), v in zip(pairs, row):
                if values[f][v] is not None:  # nulls leave a hash as it is
                    h = xxhash64(values[f][v], h)
            found.append(h & ((1 << bits) - 1))
        ids[:, k] = np.array(found, np.int32)[which]
    return ids, inverse


def flat(column: pa.ListArray) -> tuple[pa.Array, np.ndarray]:
    """(values of all rows, offsets of the rows); a null row is empty."""
    lengths = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return column.flatten(), np.concatenate([[0], np.cumsum(lengths)])


def coded(column: pa.Array) -> tuple[np.ndarray, list]:
    """(codes, values) of strings; null is a value."""
    d = column.dictionary_encode()
    values = [*d.dictionary.to_pylist(), None]
    return pc.fill_null(d.indices, len(values) - 1).to_numpy(zero_copy_only=False).astype(np.int64), values


def slices(offsets: np.ndarray, most: int = POSITIONS) -> Iterator[tuple[int, int]]:
    """Runs of rows of about ``most`` positions, one row at least."""
    lo, rows = 0, len(offsets) - 1
    while lo < rows:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1)
        yield lo, min(hi, rows)
        lo = hi


def nested(ids: np.ndarray, offsets: np.ndarray) -> pa.ListArray:
    """Rows of positions of ids as an array<array<int>>."""
    inner = pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1, dtype=np.int32) * ids.shape[1], pa.int32()), pa.array(ids.reshape(-1), pa.int32()))
    return pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), inner)


def mark(c: str | None) -> bool:
    return bool(c) and unicodedata.category(c[0])[0] == "P"


WORD_FIELDS = ["lpos", "pm", "wl", "fc", "lc"]


def word_items(column: pa.ListArray, words: dict[str, str]) -> tuple[np.ndarray, list[tuple], np.ndarray]:
    """(item numbers, fields of the items, offsets) of rows of words: the fields of tagging."""
    forms, offsets = flat(column)
    codes, values = coded(forms)
    known: dict = {}
    number = []
    for w in values:
        tags = words.get(w, "X")
        out = tags == "X" and w is not None
        item = (tags, w[0] if mark(w) else "X", None if w is None else str(len(w)), w[:1] if out else None if tags == "X" else "X", w[-1:] if out else None if tags == "X" else "X")
        number.append(known.setdefault(item, len(known)))
    return np.array(number, np.int64)[codes], list(known), offsets


TOKEN_FIELDS = ["pos", "sp", "lw", "fc", "ec", "sw1", "sw2"]
WHOLE_TAGS = frozenset({"DE", "SHI", "FW", "PM", "DM"})


def token_items(column: pa.ListArray) -> tuple[np.ndarray, list[tuple], np.ndarray]:
    """The same for rows of tokens (form, pos): the fields of chunking."""
    tokens, offsets = flat(column)
    forms, form_values = coded(pc.struct_field(tokens, "form"))
    tags, tag_values = coded(pc.struct_field(tokens, "pos"))
    start, place = np.repeat(offsets[:-1], np.diff(offsets)), np.arange(len(forms))
    null, empty = len(form_values) - 1, form_values.index("") if "" in form_values else -1
    same = []
    for back in (1, 2):
        before = np.where(place - back >= start, forms[np.maximum(place - back, 0)], empty)
        same.append(((before == forms) & (forms != null)).astype(np.int64))
    code = _combined([(forms, len(form_values)), (tags, len(tag_values)), (same[0], 2), (same[1], 2)])
    first, inverse = distinct(code)
    known: dict = {}
    number = []
    for f, p, a, b in zip(forms[first].tolist(), tags[first].tolist(), same[0][first].tolist(), same[1][first].tolist()):
        w, t = form_values[f], tag_values[p]
        item = (t, t if t is None or t in WHOLE_TAGS else t[:1], *((None, None, None) if w is None else (str(len(w)), w[:1], w[-1:])), str(a), str(b))
        number.append(known.setdefault(item, len(known)))
    return np.array(number, np.int64)[inverse] if number else np.zeros(0, np.int64), list(known), offsets


CHAR_FIELDS = ["c", "b", "sb", "wl", "wt", "d", "pm"]


def char_items(column: pa.StringArray, entries: frozenset[str], longest: int) -> tuple[np.ndarray, list[tuple], np.ndarray]:
    """The same for texts: the fields of segmentation."""
    known: dict = {}
    kind = lru_cache(maxsize=None)(lambda c: (chars.radicals(c)[0], "1" if c in chars.NUMERALS or unicodedata.category(c) == "Nd" else "0", "1" if mark(c) else "0"))
    number, offsets = [], [0]
    for text in column.to_pylist():
        before = 0
        for i, (c, (n, s)) in enumerate(zip(text or "", lexicon.cover(text or "", entries, longest))):
            key = (c, before, n, i - s)
            at = known.get(key)
            if at is None:
                at = known[key] = len(known)
            number.append(at)
            before = kind(c)[0]
        offsets.append(len(number))
    table = []
    for c, before, n, k in known:
        radical, digit, punct = kind(c)
        table.append((c, str(radical), "1" if radical and radical == before else "0", str(n), lexicon.position_tag(n, k) if n else "X", digit, punct))
    distinct_items: dict = {}
    merged = np.array([distinct_items.setdefault(x, len(distinct_items)) for x in table], np.int64)
    return (merged[np.array(number, np.int64)] if number else np.zeros(0, np.int64)), list(distinct_items), np.array(offsets, np.int64)


def windows_of(made: tuple[np.ndarray, list[tuple], np.ndarray], names: list[str], parts: list[Template], bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids of the distinct windows, window of every position, offsets)."""
    items, table, offsets = made
    return *window_ids(items, table, names, offsets, parts, bits), offsets


def ids_of(made: tuple[np.ndarray, list[tuple], np.ndarray], names: list[str], parts: list[Template], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids, a row per position; offsets)."""
    ids, which, offsets = windows_of(made, names, parts, bits)
    return ids[which], offsets


def positions(column: pa.Array) -> np.ndarray:
    """Where the rows of a column of lists or texts begin and end, in positions."""
    sizes = pc.list_value_length(column) if pa.types.is_list(column.type) else pc.utf8_length(column)
    return np.concatenate([[0], np.cumsum(pc.fill_null(sizes, 0).to_numpy(zero_copy_only=False).astype(np.int64))])


@dataclass
class Recipe:
    """How ids are made from ``__source``, so that a pass which only decodes them makes them itself and they never leave it."""

    rows: DataFrame
    make: Callable
    names: list[str]
    parts: list[Template]
    bits: int

    def windows(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids of the distinct windows, window of every position, offsets)."""
        return windows_of(self.make(column), self.names, self.parts, self.bits)

    def __getstate__(self):
        return self.__dict__ | {"rows": None}


def with_ids(df: DataFrame, keep: list[str], source: str, make: Callable, names: list[str], parts: list[Template], bits: int) -> DataFrame:
    """``keep`` columns and ``ids``; ``make`` gives (items, table, offsets) of the column ``source``."""

    def run(batches):
        for b in batches:
            at = {n: b.column(i) for i, n in enumerate(b.schema.names)}
            given = at["__source"]
            for lo, hi in slices(positions(given)):
                ids, offsets = ids_of(make(given.slice(lo, hi - lo)), names, parts, bits)
                yield pa.RecordBatch.from_arrays([*[at[k].slice(lo, hi - lo) for k in keep], nested(ids, offsets)], names=[*keep, "ids"])

    kinds = "".join(f"`{k}` {df.schema[k].dataType.simpleString()}, " for k in keep)
    rows = df.select(*keep, F.col(source).alias("__source"))
    out = rows.mapInArrow(run, kinds + "ids array<array<int>>")
    out.recipe = Recipe(rows, make, names, parts, bits)
    return out
