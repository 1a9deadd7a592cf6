"""Parquet tables and plain-text formats. Schemas of text formats are given, never inferred."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path in the folder that all executors share (a temporary one under a local master)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="seqphrase-") if spark.sparkContext.master.startswith("local") else spark.conf.get("spark.sql.warehouse.dir") + "/_scratch"
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def staged(df: DataFrame, label: str) -> DataFrame:
    """The rows written as Parquet in the shared folder and read again: later uses neither compute nor plan them anew.

    Shuffle files of the write are of no more use; Spark deletes them when the driver collects garbage, so it is told to.
    """
    path = scratch(df.sparkSession, label)
    df.write.option("compression", "zstd").parquet(path)
    df.sparkSession._jvm.System.gc()
    return df.sparkSession.read.schema(df.schema).parquet(path)


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Rows dealt over as many tasks as there is work for: small tables whose rows cost much lie in few files and joins of them in few partitions."""
    spark = df.sparkSession
    return df.repartition(max(3 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), *keys)


def read_jsonl(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", True).option("multiLine", True).option("escape", '"').csv(path)


def write_partitioned(df: DataFrame, path: str, by: str) -> None:
    df.write.mode("overwrite").partitionBy(by).parquet(path)


def write_jsonl(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)


def column_format(tokens: DataFrame) -> DataFrame:
    """One line per token (``form<TAB>pos``) and an empty line after each sentence, as one text value per sentence."""
    lines = F.transform("words", lambda t: F.concat(t["form"], F.lit("\t"), t["pos"]))
    return tokens.select(F.concat(F.array_join(lines, "\n"), F.lit("\n")).alias("value"))


def is_folder(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()


def stream_table(spark: SparkSession, sf_dir: str, name: str, files_per_trigger: int = 1) -> DataFrame:
    """The table as a file stream: same schema; of a single file its directory is watched, only for this file, of a folder all its files."""
    path = f"{sf_dir}/{name}.parquet"
    rows = spark.readStream.schema(table(spark, sf_dir, name).schema).option("maxFilesPerTrigger", files_per_trigger)
    return rows.parquet(path) if is_folder(spark, path) else rows.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
