"""Best-fit packing planned over a length histogram.

Texts become pieces of at most ``capacity`` tokens. The histogram of piece lengths, at most
``capacity`` rows however large the corpus, is all the driver sees: best-fit decreasing runs over
counts, placing whole groups of equal bins at once, and leaves a short table of slots (length,
first rank, sequence, offset). Pieces then take their slots by joining on length and rank. The
rank of a piece among those of its length is its rank inside its block (a read partition) plus
the sizes of the blocks before, so that no length, however frequent, meets in one task.

Nulls: a null text is empty and still has its end token, so every row gives at least one piece.
Null and repeated ids are packed like others. An empty table gives an empty table.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from seqphrase.llm.bpe import byte_slices, vocabulary
from seqphrase.llm.common import batch_of, ddl_type, stage_table, text_or_empty, trimmed


def plan_best_fit(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Slots ``(length, first_rank, count, first_sequence, offset, per_sequence)`` for a histogram.

    Lengths are taken from the longest; a bin with the least room that still fits takes as many of
    one length as it can, which is what best fit does item by item. Item q of a slot row goes to
    sequence ``first_sequence + q div per_sequence`` at ``offset + (q mod per_sequence) * length``.
    """
    open_bins: dict[int, list[list[int]]] = defaultdict(list)  # room -> [first sequence, bins]
    slots, sequences = [], 0
    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        for room in sorted(r for r in open_bins if r >= length):
            groups, open_bins[room] = open_bins[room], []
            for first, bins in groups:
                each = room // length
                if not left:
                    open_bins[room].append([first, bins])
                    continue
                full = min(bins, left // each)
                rest = min(left - full * each, each) if full < bins else 0
                count = full * each + rest
                slots.append((length, rank, count, first, capacity - room, each))
                rank, left = rank + count, left - count
                if full:
                    open_bins[room - each * length].append([first, full])
                if rest:
                    open_bins[room - rest * length].append([first + full, 1])
                if bins - full - bool(rest):
                    open_bins[room].append([first + full + bool(rest), bins - full - bool(rest)])
            if not left:
                break
        if left:
            each = capacity // length
            slots.append((length, rank, left, sequences, 0, each))
            full, rest = divmod(left, each)
            if full:
                open_bins[capacity - each * length].append([sequences, full])
            if rest:
                open_bins[capacity - rest * length].append([sequences + full, 1])
            sequences += full + bool(rest)
    return slots


def token_pieces(docs: DataFrame, vocab_path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Tokenise whole texts, add the end token and cut only what is longer than ``capacity``.

    Columns: id, piece, start, length, ids_crc32, block, local_rank (and packed ids on request).
    """
    schema = pa.schema([("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("block", pa.int64()), ("local_rank", pa.int64())] + [("ids", pa.binary())] * with_ids)

    def run(batches):
        words, seen = vocabulary(vocab_path), np.zeros(capacity + 1, np.int64)
        block = TaskContext.get().partitionId()
        for batch in batches:
            for lo, hi in byte_slices(batch.column(1)):
                owner, rows = [], []
                for d, ids in enumerate(words.encode(batch.column(1).slice(lo, hi - lo).to_pylist())):
                    raw = np.append(ids, np.uint32(end_id)).astype("<u4").tobytes()
                    for k, at in enumerate(range(0, len(raw), 4 * capacity)):
                        part = raw[at : at + 4 * capacity]
                        n = len(part) // 4
                        owner.append(d)
                        rows.append((k, at // 4, n, zlib.crc32(part), block, int(seen[n]), *([part] if with_ids else [])))
                        seen[n] += 1
                part = batch_of(schema, [list(c) for c in zip(*rows)] if rows else [[] for _ in schema])
                keys = batch.column(0).slice(lo, hi - lo).take(pa.array(owner, pa.int64()))
                yield pa.RecordBatch.from_arrays([keys, *part.columns], names=[batch.schema.names[0], *schema.names])

    out = f"`{id_col}` {ddl_type(docs, id_col)}, piece int, start bigint, length bigint, ids_crc32 bigint, block bigint, local_rank bigint" + ", ids binary" * with_ids
    return docs.select(F.col(id_col), text_or_empty(text_col).alias("__text")).mapInArrow(trimmed(run), out)


def pack(pieces: DataFrame, capacity: int = 2048) -> DataFrame:
    """Give every piece its ``sequence_id`` and ``offset``; ``block`` and ``local_rank`` go.

    ``pieces`` is read twice and must be a stored table: its ranks must not change in between.
    """
    spark = pieces.sparkSession
    sizes = pieces.groupBy("length", "block").agg(F.count(F.lit(1)).alias("__n"))
    histogram = {r["length"]: r["n"] for r in sizes.groupBy("length").agg(F.sum("__n").alias("n")).collect()}  # at most `capacity` rows
    slots = plan_best_fit(histogram, capacity)
    before = Window.partitionBy("length").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    bases = sizes.select("length", "block", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__base"))
    plan = spark.createDataFrame(slots or [(0, 0, 0, 0, 0, 1)], "length bigint, __rank bigint, __count bigint, __sequence bigint, __at bigint, __each bigint")
    ranked = pieces.join(bases, ["length", "block"]).withColumn("__q", F.col("__base") + F.col("local_rank"))
    placed = ranked.join(F.broadcast(plan), "length").where("__q >= __rank and __q < __rank + __count")  # a row of the plan is a length and a group of equal bins
    q = F.col("__q") - F.col("__rank")
    return placed.withColumn("sequence_id", F.col("__sequence") + F.floor(q / F.col("__each"))).withColumn("offset", F.col("__at") + q % F.col("__each") * F.col("length")).drop("block", "local_rank", "__base", "__q", "__rank", "__count", "__sequence", "__at", "__each")


def pack_documents(docs: DataFrame, vocab_path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, sequence_id, offset."""
    pieces = stage_table(token_pieces(docs, vocab_path, capacity, end_id, id_col, text_col), "pieces")
    return pack(pieces, capacity).select(id_col, "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
