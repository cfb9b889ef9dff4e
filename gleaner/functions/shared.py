"""Tables in the folder that driver and executors share, size checks of broadcasts, and numbering without a single task."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Rows of a side that may be broadcast; larger ones join by shuffle.
BROADCAST_ROWS = 200_000
#: Values that go into a plan as literals, so that scans can prune by them.
LITERALS = 1_000


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; where it is unset, a temporary one for a local session, and an error on a cluster."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors see")
        base = "file://" + tempfile.mkdtemp(prefix="gleaner-shared-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def staged(df: DataFrame, tag: str) -> DataFrame:
    """df written to the shared folder and read back: rounds keep short plans and outlive lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Grown:
    """A table in the shared folder that grows by parts: a part is written once and read back, and no earlier one is written again."""

    def __init__(self, spark: SparkSession, schema: str, tag: str) -> None:
        self.spark, self.empty, self.parts = spark, spark.createDataFrame([], schema), []
        self.path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"

    def add(self, df: DataFrame) -> DataFrame:
        """df as the next part, in the table's columns and types."""
        part = f"{self.path}/{len(self.parts)}"
        df.select(*(F.col(f.name).cast(f.dataType) for f in self.empty.schema)).write.parquet(part)
        self.parts.append(part)
        return self.spark.read.schema(self.empty.schema).parquet(part)

    def all(self) -> DataFrame:
        return self.spark.read.schema(self.empty.schema).parquet(*self.parts) if self.parts else self.empty


def bucketed(df: DataFrame, tag: str, key: str, order: list[str], buckets: int, segment: Column | None = None) -> DataFrame:
    """df as a table in the shared folder, bucketed by key and sorted by order within a bucket. segment cuts each bucket, so that a
    hot key is written by many tasks."""
    spark, name = df.sparkSession, f"{tag}_{uuid.uuid4().hex}"
    out = df if segment is None else df.withColumn("segment", segment)
    keys = [key] if segment is None else [key, "segment"]
    write = out.repartition(buckets, *keys).write.format("parquet").option("path", f"{shared_dir(spark)}/{name}")
    if segment is not None:
        write = write.partitionBy("segment")
    write.bucketBy(buckets, key).sortBy(*order).saveAsTable(name)
    return spark.table(name).select(*df.columns)


def fitting(df: DataFrame, rows: int | None = None) -> DataFrame:
    """df with a broadcast hint if its rows (counted, if not given) are at most BROADCAST_ROWS."""
    return F.broadcast(df) if (df.count() if rows is None else rows) <= BROADCAST_ROWS else df


def numbered(df: DataFrame, *order: str, rows: int | None = None, start: int = 0) -> DataFrame:
    """df plus `seq`, counted on from start in the given order: dealt by range, numbered within each part and moved on by the parts before."""
    rows = df.count() if rows is None else rows
    parts = staged(df.repartitionByRange(rows // 1_000_000 + 1, *order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = parts.groupBy("_part").agg(F.count("*").alias("_n"))
    before = counts.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return parts.join(F.broadcast(before), "_part").withColumn("seq", (F.lit(start) + F.col("_before") + place).cast("int")).drop("_part", "_before")
