"""Helpers shared by the training-data operators: staging tables, shared folders, Arrow glue."""

from __future__ import annotations

import ctypes
import sys
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_local_dirs: dict[str, str] = {}
#: Bits of a filter on hashes (8 MB, at any size of input), and of one of its slices.
FILTER_BITS, SLICE_BITS = 1 << 26, 1 << 15


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share, taken from ``spark.checkpoint.dir``.

    Where the setting is missing, a local master gets a temporary folder and any other
    master the warehouse, so that no cluster run ever stages on one machine's disk.
    """
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_stage"
    app = spark.sparkContext.applicationId
    if app not in _local_dirs:
        _local_dirs[app] = "file://" + tempfile.mkdtemp(prefix="seqphrase-stage-")
    return _local_dirs[app]


def stage_table(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_staged(df: DataFrame) -> None:
    """Delete the files of a table that ``stage_table`` gave, once everything derived from it is stored."""
    spark = df.sparkSession
    folders = {f.rsplit("/", 1)[0] for f in df.inputFiles()}
    for folder in folders:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def filter_bit(*columns):
    """Place of a row's hash in a filter of FILTER_BITS bits."""
    return F.pmod(F.xxhash64(*columns), F.lit(FILTER_BITS))


def filter_slices(rows: DataFrame, bit) -> DataFrame:
    """``slice``, ``bits``: the bits set by ``rows``, at most FILTER_BITS / SLICE_BITS rows of 4 KB, built in the tasks."""
    return rows.select(F.floor(bit / SLICE_BITS).alias("slice"), (bit % SLICE_BITS).alias("bit")).groupBy("slice").agg(F.expr("bitmap_construct_agg(bit)").alias("bits"))


def filter_bytes(rows: DataFrame, bit) -> np.ndarray:
    """The filter as an array, for Python code in the tasks."""
    whole = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in filter_slices(rows, bit).collect():
        whole[int(r["slice"]) * SLICE_BITS // 8 :][: len(r["bits"])] = np.frombuffer(r["bits"], np.uint8)
    return whole


def bits_set(whole: np.ndarray, at: np.ndarray) -> np.ndarray:
    return (whole[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool)


def split_by_filter(df: DataFrame, key: str, rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows of ``df`` whose key may be among those of ``rows``, rows whose key is not), without moving any of them.

    A filter of fixed size (8 MB) is broadcast, so that an exact join needs to shuffle the first part only.
    """
    bits = filter_slices(rows, filter_bit(key)).select(F.col("slice").alias("__slice"), F.col("bits").alias("__bits"))
    held = F.expr("coalesce(shiftright(cast(conv(hex(substring(__bits, cast(__bit div 8 as int) + 1, 1)), 16, 10) as int), cast(__bit % 8 as int)) & 1 = 1, false)")
    placed = df.withColumn("__slice", F.floor(filter_bit(key) / SLICE_BITS)).withColumn("__bit", filter_bit(key) % SLICE_BITS)
    marked = placed.join(F.broadcast(bits), "__slice", "left").withColumn("__held", held).drop("__slice", "__bit", "__bits")
    return marked.where("__held").drop("__held"), marked.where("not __held").drop("__held")


def whole_groups(batches, keys: list[str]):
    """(table, cuts) of batches sorted by ``keys``: whole groups of equal keys, group i from cuts[i] to cuts[i + 1]."""

    def starts(t):
        new = np.zeros(t.num_rows, bool)
        new[0] = True
        for k in keys:
            c = t[k].to_numpy()
            new[1:] |= c[1:] != c[:-1]
        return np.flatnonzero(new)

    def same(held, t):
        return all(held[k][0].as_py() == t[k][t.num_rows - 1].as_py() for k in keys)

    held: list = []
    for b in batches:
        if not b.num_rows:
            continue
        if held and same(held[0], b):  # one group holds the whole batch
            held.append(b)
            continue
        t = pa.Table.from_batches([*held, b]).combine_chunks()
        cuts = starts(t)
        if len(cuts) > 1:
            yield t.slice(0, int(cuts[-1])), cuts
        held = t.slice(int(cuts[-1])).combine_chunks().to_batches()
    if held:
        t = pa.Table.from_batches(held).combine_chunks()
        yield t, np.append(starts(t), t.num_rows)


def trimmed(run):
    """Wraps a function over batches: at the end of a task, memory that it freed goes back to the system.

    Workers outlive their tasks; without this they sit on the largest amount they ever held.
    """

    def inner(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if sys.platform == "linux":
                ctypes.CDLL(None).malloc_trim(0)

    return inner


def text_or_empty(name: str):
    """A null text counts as the empty text."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def heaviest(df: DataFrame, count: str, most: int) -> DataFrame:
    """Rows with the highest counts, at most ``most`` of them: all above a cut taken from a histogram of log counts.

    Only the histogram, some hundred rows at any size of input, comes to the driver to find the cut;
    rows of the bucket that would pass ``most`` are left out together, so ties need no order.
    """
    bucket = F.floor(F.log2(F.col(count)) * 16)
    room, cut = most, None
    for r in sorted(df.groupBy(bucket.alias("b")).agg(F.count(F.lit(1)).alias("n")).collect(), key=lambda r: -r["b"]):
        room -= r["n"]
        if room < 0:
            break
        cut = r["b"]
    return df.where(bucket >= cut) if cut is not None else df.limit(0)


def ddl_type(df: DataFrame, name: str) -> str:
    return df.schema[name].dataType.simpleString()


def crc32_of_id(id_col: str):
    """CRC-32 of the decimal text of an id; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary"))


def batch_of(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t.type) for c, t in zip(columns, schema)], schema=schema)
