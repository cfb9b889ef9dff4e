"""What the training-data operators share: staged tables in the shared folder, row keys, size checks and text primitives."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: ASCII white space: space and U+0009 to U+000D.
BLANKS = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
#: A side of a join is broadcast only if its counted rows fit this.
BROADCAST_BYTES = 64 << 20
#: The key of a row: its file's hash and its place in the file.
ROW = ["__file", "__at"]


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which all executors and the driver see. Where it is unset, a local session gets a temporary one
    and a cluster an error, as its executors would not see the driver's disk."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors see")
        base = "file://" + tempfile.mkdtemp(prefix="gleaner-shared-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def staged(df: DataFrame, tag: str, codec: str = "zstd") -> DataFrame:
    """df, written once as Parquet to the shared folder and read back: cuts lineage and survives lost executors."""
    path = fresh_path(df.sparkSession, tag)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def plain_scan(df: DataFrame) -> bool:
    """Whether df is a Parquet scan under filters and projections alone."""
    node = df._jdf.queryExecution().analyzed()
    while node.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        node = node.children().apply(0)
    return node.nodeName() == "LogicalRelation" and node.simpleString(9).endswith(" parquet")


def rowed(df: DataFrame) -> DataFrame:
    """df plus the columns ROW, which tell its rows apart whatever their values and stay the same when a task runs again on other splits:
    the place in a Parquet file. Anything but a plain scan is staged first."""
    if set(ROW) <= set(df.columns):
        return df
    df = df if plain_scan(df) else staged(df, "rows")
    return df.select("*", F.xxhash64("_metadata.file_path").alias(ROW[0]), F.col("_metadata.row_index").alias(ROW[1]))


def fitting(df: DataFrame, row_bytes: int = 16) -> DataFrame:
    """df with a broadcast hint if its rows, counted, fit BROADCAST_BYTES; else as it is, to be joined by shuffle."""
    return F.broadcast(df) if df.count() * row_bytes <= BROADCAST_BYTES else df


def aside(df: DataFrame, names: list[str]) -> DataFrame:
    """df with each column whose name is among names kept under that name with `_in` after it (again, until it is free)."""
    for c in [c for c in df.columns if c in names]:
        new = c + "_in"
        while new in df.columns or new in names:
            new += "_in"
        df = df.withColumnRenamed(c, new)
    return df


def ascii_lower(c: Column) -> Column:
    """A-Z to a-z, everything else as it is."""
    return F.translate(c, UPPER, LOWER)


def text_or_empty(c: Column | str = "text") -> Column:
    return F.coalesce(F.col(c) if isinstance(c, str) else c, F.lit(""))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
