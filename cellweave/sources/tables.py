"""Reading the given tables, with projections and filters that reach the files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load_table(spark: SparkSession, folder: str, name: str, cols: list[str] | None = None, where=None) -> DataFrame:
    """A Parquet table; wall-clock columns without a zone become timestamps of the session's zone (UTC in all queries here)."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    if cols is not None:
        df = df.select(*cols)
    return df


def events(spark: SparkSession, folder: str) -> DataFrame:
    return load_table(spark, folder, "events").withColumn("ts", F.col("ts").cast("timestamp"))
