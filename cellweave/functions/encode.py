"""Dictionaries between values and dense indices."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave.storage import settle


def dictionary(values: DataFrame, column: str, partitions: int = 64) -> DataFrame:
    """idx (from 0, in value order) and value, of the distinct non-null values of a column.

    Values are cut into buckets by ranges of the whole value, at cuts that Spark samples, so a shared prefix makes no bucket large; bucket
    sizes give offsets and each bucket numbers its own rows, so no window runs over all of them. Written to the shared folder, as joins read it often.
    """
    distinct = values.select(F.col(column).alias("value")).where("value is not null").distinct()
    placed, _ = settle(distinct.repartitionByRange(partitions, "value").withColumn("_bucket", F.spark_partition_id()), "values")
    sizes = placed.groupBy("_bucket").agg(F.count("*").alias("n"))
    offsets = sizes.select("_bucket", F.coalesce(F.sum("n").over(W.orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_before"))  # a row a bucket
    own = F.row_number().over(W.partitionBy("_bucket").orderBy("value"))
    words = placed.withColumn("_own", own).join(F.broadcast(offsets), "_bucket").select((F.col("_own") - 1 + F.col("_before")).cast("bigint").alias("idx"), "value")
    return settle(words, "dictionary")[0]


def encode(rows: DataFrame, column: str, words: DataFrame, out: str) -> DataFrame:
    """rows with the index of a column's value; rows without one are left out."""
    return rows.join(words.select(F.col("value").alias(column), F.col("idx").alias(out)), column)


def decode(indexed: DataFrame, words: DataFrame, idx: str = "idx", out: str = "value") -> DataFrame:
    return indexed.join(words.select(F.col("idx").alias(idx), F.col("value").alias(out)), idx, "left")


def day_index(ts: Column, origin: str = "1995-01-01") -> Column:
    return F.datediff(F.to_date(ts), F.lit(origin).cast("date")).cast("bigint")


def month_index(ts: Column, origin_year: int = 1995) -> Column:
    return ((F.year(ts) - origin_year) * 12 + F.month(ts) - 1).cast("bigint")


def code(column: Column, values: list[str]) -> Column:
    """The place of a value in a short fixed list, null if it is not there."""
    return F.nullif(F.array_position(F.array(*map(F.lit, values)), column), F.lit(0)) - 1


def bin_time(df: DataFrame, ts: str, edges: DataFrame) -> DataFrame:
    """A range join: rows get the idx of the edge row (idx, low, high) that holds their time, high exclusive. edges is a short list, one row by bin."""
    return df.join(F.broadcast(edges), (F.col(ts) >= F.col("low")) & (F.col(ts) < F.col("high"))).drop("low", "high")


def as_of(events: DataFrame, prices: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """events with the latest `value` of prices at or before their time, by key: one union and one window, no range join."""
    cols = [c for c in events.columns]
    left = events.select(*cols, F.lit(None).cast(dict(prices.dtypes)[value]).alias("_v"), F.lit(1).alias("_kind"))
    right = prices.select(*[F.col(c) if c in (key, ts) else F.lit(None).cast(dict(events.dtypes)[c]).alias(c) for c in cols], F.col(value).alias("_v"), F.lit(0).alias("_kind"))
    order = W.partitionBy(key).orderBy(ts, "_kind").rowsBetween(W.unboundedPreceding, 0)
    return left.unionByName(right).withColumn(value, F.last("_v", ignorenulls=True).over(order)).where("_kind = 1").select(*cols, value)
