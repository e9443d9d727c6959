"""Shared places and tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none (local tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def written(df: DataFrame, label: str, reading: dict[str, str] | None = None) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts lineage, survives lost executors and keeps column pruning. reading:
    options of the reader."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.options(**(reading or {})).schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_LOW = (1 << 33) - 1  # monotonically_increasing_id() counts a partition's rows in these bits


def in_ranges(df: DataFrame, *order: Column) -> DataFrame:
    """df sorted over all partitions and written; _i holds a row's partition (above 33 bits) and its place in it."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = df.repartitionByRange(n, *order).sortWithinPartitions(*order)
    return written(rows.withColumn("_i", F.monotonically_increasing_id()), "ranges")


def ranked(df: DataFrame, name: str, *order: Column) -> DataFrame:
    """df with the rows' numbers, from 0, in the given order: ranges are sorted side by side, and one number for each of them
    (its first rank) is joined back, so no task orders all rows."""
    rows = in_ranges(df, *order)
    counts = rows.groupBy(F.shiftright("_i", 33).alias("p")).agg(F.count("*").alias("n")).orderBy("p").collect()
    total, firsts = 0, []
    for r in counts:
        firsts.append((r["p"], total))
        total += r["n"]
    first = F.broadcast(df.sparkSession.createDataFrame(firsts, "_p long, _first long"))
    rows = rows.withColumn("_p", F.shiftright("_i", 33)).join(first, "_p")
    return rows.withColumn(name, F.col("_first") + F.col("_i").bitwiseAND(F.lit(_LOW))).drop("_p", "_first", "_i")
