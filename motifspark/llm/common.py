"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of anything but these six ASCII characters. Fixed by the contract of the word-based operators.
WORD = r"[^\x20\x09-\x0D]+"
#: Stands before every id, so that null ids are put first.
LOWEST = -(2**63)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none (local tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts lineage, survives lost executors and keeps column pruning."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def let(value: Column, use) -> Column:
    """use(value) with value computed once per row, however often use refers to it."""
    return F.element_at(F.transform(F.array(value), use), 1)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def quantile_bounds(df: DataFrame, column: str, parts: int) -> list[int]:
    """At most parts - 1 ascending values that cut the column's values into about equal ranges (from a sketch of all rows)."""
    if parts < 2:
        return []
    cuts = df.approxQuantile(column, [i / parts for i in range(1, parts)], 0.2 / parts)
    return sorted({int(x) for x in cuts})


def range_of(value: Column, bounds: list[int]) -> Column:
    """The number of bounds at or below value; null counts as lowest."""
    if not bounds:
        return F.lit(0)
    steps = F.from_json(F.lit(str(bounds)), "array<bigint>")  # folds to one literal
    return F.size(F.filter(steps, lambda b: b <= value))


def unused(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name
