"""Exact duplicates by counting quotient filters and byte verification.

Every read partition builds counting quotient filters over 64-bit fingerprints of its normalised
texts (A-Z lower-cased, nothing else), one per slice of the fingerprint range. Filters of a slice
merge without loss by their sorted remainders; a slice holds a bounded share of the corpus.
Fingerprints counted more than once route their texts to byte verification, a grouping on the
text itself that collapses copies before the shuffle. All other texts are unique.

Nulls: a null text equals the empty text. A null id never stays while a group has another id.
Rows that repeat an id with the same text stand or fall together. Empty tables give empty tables.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.common import FILTER_BITS, bits_set, ddl_type, filter_bytes, stage_table, text_or_empty, trimmed

#: Fingerprints in one slice, about: bounds what one merging task holds.
SLICE_ROWS = 1 << 18


class CountingQuotientFilter:
    """Multiset of 64-bit fingerprints: a quotient bit vector, and sorted remainders with counts.

    The upper ``q`` bits of a fingerprint are its quotient, the rest its remainder. Remainders lie
    in order of quotient, then value; ``occupied`` marks quotients with a run and ``run_end`` the
    last remainder of each run, so the two bit vectors restore every quotient.
    """

    def __init__(self, q: int, occupied: np.ndarray, run_end: np.ndarray, remainders: np.ndarray, counts: np.ndarray):
        self.q, self.occupied, self.run_end, self.remainders, self.counts = q, occupied, run_end, remainders, counts

    @classmethod
    def of(cls, fingerprints: np.ndarray, counts: np.ndarray | None = None) -> CountingQuotientFilter:
        value, where = np.unique(fingerprints.astype(np.uint64), return_inverse=True)
        total = np.bincount(where, weights=counts, minlength=len(value)).astype(np.uint64)
        q = max(3, int(len(value) * 4 // 3).bit_length())
        quotient = (value >> np.uint64(64 - q)).astype(np.int64)
        occupied = np.zeros(1 << q, bool)
        occupied[quotient] = True
        run_end = np.ones(len(value), bool)
        run_end[:-1] = quotient[1:] != quotient[:-1]
        return cls(q, np.packbits(occupied), np.packbits(run_end), value & np.uint64((1 << (64 - q)) - 1), total)

    def items(self) -> tuple[np.ndarray, np.ndarray]:
        """Fingerprints in order, and their counts."""
        n = len(self.remainders)
        ends = np.unpackbits(self.run_end, count=n).astype(np.int64)
        run = np.cumsum(ends) - ends
        quotient = np.flatnonzero(np.unpackbits(self.occupied, count=1 << self.q))[run] if n else np.empty(0, np.int64)
        return quotient.astype(np.uint64) << np.uint64(64 - self.q) | self.remainders, self.counts

    @classmethod
    def merge(cls, filters: list[CountingQuotientFilter]) -> CountingQuotientFilter:
        parts = [f.items() for f in filters]
        return cls.of(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]))

    def above(self, least: int) -> np.ndarray:
        value, count = self.items()
        return value[count > least]

    def to_bytes(self) -> bytes:
        n = len(self.remainders)
        wide = self.counts > 254
        small = np.where(wide, 255, self.counts).astype(np.uint8)  # 255: the count follows in full
        head = np.array([self.q, n], "<u8").tobytes()
        return head + self.occupied.tobytes() + self.run_end.tobytes() + self.remainders.astype("<u8").tobytes() + small.tobytes() + self.counts[wide].astype("<u8").tobytes()

    @classmethod
    def from_bytes(cls, raw: bytes) -> CountingQuotientFilter:
        q, n = (int(x) for x in np.frombuffer(raw, "<u8", 2))
        at, sizes = 16, [((1 << q) + 7) // 8, (n + 7) // 8, 8 * n, n]
        parts = []
        for s in sizes:
            parts.append(raw[at : at + s])
            at += s
        counts = np.frombuffer(parts[3], np.uint8).astype(np.uint64)
        counts[counts == 255] = np.frombuffer(raw[at:], "<u8")
        return cls(q, np.frombuffer(parts[0], np.uint8), np.frombuffer(parts[1], np.uint8), np.frombuffer(parts[2], "<u8"), counts)


def normalised(text: str) -> bytes:
    """UTF-8 with A-Z lower-cased."""
    return text.encode().lower()


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, ``fp`` (first 64 bits of the digest), ``sha`` (SHA-256 of the normalised text)."""

    def run(batches):
        for batch in batches:
            sha = [hashlib.sha256(normalised(t)).digest() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), first_bits(sha), pa.array(sha, pa.binary())], names=[batch.schema.names[0], "fp", "sha"])

    return docs.select(F.col(id_col), text_or_empty(text_col).alias("__text")).mapInArrow(trimmed(run), f"`{id_col}` {ddl_type(docs, id_col)}, fp bigint, sha binary")


def first_bits(sha: list[bytes]) -> pa.Array:
    return pa.array(np.frombuffer(b"".join(s[:8] for s in sha), ">i8").astype(np.int64))


def place_of(fp: np.ndarray) -> np.ndarray:
    """Place of a fingerprint in the filter: its own low bits, as it is a hash."""
    return fp & np.int64(FILTER_BITS - 1)


def distinct_texts(docs: DataFrame, wanted: np.ndarray, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """fp, sha, ``norm`` (the normalised text), ``keep`` (largest id), ``n``: copies within a batch are one row already.

    Texts whose fingerprint the filter ``wanted`` rules out are not copies of others and stay in their task.
    """

    def run(batches):
        for batch in batches:
            held: dict[bytes, list] = {}
            for key, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                at = held.setdefault(normalised(t), [None, 0])
                at[0] = key if at[0] is None or key is not None and key > at[0] else at[0]
                at[1] += 1
            sha = [hashlib.sha256(t).digest() for t in held]
            fp = first_bits(sha)
            some = np.flatnonzero(bits_set(wanted, place_of(fp.to_numpy())))
            texts, values = list(held), list(held.values())
            cols = [fp.take(pa.array(some)), pa.array([sha[i] for i in some], pa.binary()), pa.array([texts[i] for i in some], pa.binary()), pa.array([values[i][0] for i in some], batch.schema.field(0).type), pa.array([values[i][1] for i in some], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=["fp", "sha", "norm", "keep", "n"])

    return docs.select(F.col(id_col), text_or_empty(text_col).alias("__text")).mapInArrow(trimmed(run), f"fp bigint, sha binary, norm binary, keep {ddl_type(docs, id_col)}, n bigint")


def repeated_fingerprints(marks: DataFrame, rows: int) -> DataFrame:
    """``fp`` of the fingerprints counted more than once."""
    bits = max(0, (rows // SLICE_ROWS).bit_length())

    def build(batches):
        held = [b.column(0).to_numpy() for b in batches]
        value = np.sort(np.concatenate(held).view(np.uint64)) if held else np.empty(0, np.uint64)
        part = (value >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(value), np.int64)
        cuts = np.flatnonzero(np.diff(part, prepend=-1)) if len(part) else []
        ends = [*cuts[1:], len(part)] if len(part) else []
        filters = [CountingQuotientFilter.of(value[a:b]).to_bytes() for a, b in zip(cuts, ends)]
        yield pa.RecordBatch.from_arrays([pa.array([int(part[a]) for a in cuts], pa.int64()), pa.array(filters, pa.binary())], names=["slice", "filter"])

    def merge(table):
        whole = CountingQuotientFilter.merge([CountingQuotientFilter.from_bytes(x) for x in table["filter"].to_pylist()])
        return pa.table({"fp": pa.array(whole.above(1).view(np.int64))})

    return marks.select("fp").mapInArrow(build, "slice bigint, filter binary").groupBy("slice").applyInArrow(merge, "fp bigint")


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, keep_id (largest id of the equal texts), group_size, kept, text_sha256."""
    marks = stage_table(fingerprints(docs, id_col, text_col), "fingerprints")
    repeated = stage_table(repeated_fingerprints(marks, marks.count()), "repeated")
    wanted = filter_bytes(repeated, F.col("fp").bitwiseAND(FILTER_BITS - 1))
    suspects = distinct_texts(docs, wanted, id_col, text_col).join(repeated, "fp", "left_semi")
    verified = suspects.groupBy("fp", "sha", "norm").agg(F.max("keep").alias("__keep"), F.sum("n").alias("__size"))
    classes = verified.groupBy("fp", "sha").agg(F.max("__keep").alias("__keep"), F.max("__size").alias("__size"), F.count(F.lit(1)).alias("__texts"))
    classes = classes.withColumn("__size", F.when(F.col("__texts") == 1, F.col("__size")).otherwise(F.raise_error(F.lit("two texts share a SHA-256 digest")).cast("bigint"))).drop("__texts")
    found = marks.join(classes, ["fp", "sha"], "left")
    keep = F.when(F.col("__size").isNull(), F.col(id_col)).otherwise(F.col("__keep"))
    return found.select(F.col(id_col), keep.alias("keep_id"), F.coalesce("__size", F.lit(1)).cast("bigint").alias("group_size"), F.col(id_col).eqNullSafe(keep).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))
