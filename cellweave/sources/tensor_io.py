"""Arrays in files: coordinate text, CSV, JSON, ORC, Parquet, and bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.tensor import SparseTensor, TensorSpec

FORMATS = ("parquet", "orc", "csv", "json")


def schema_of(spec: TensorSpec) -> str:
    return ", ".join([*[f"{c} bigint" for c in spec.index_cols], f"x {spec.value_type}"])


def read_tns(spark: SparkSession, path: str, spec: TensorSpec, one_based: bool = True) -> SparseTensor:
    """Lines 'i j k ... x' apart by white space; empty lines and lines that begin with # are skipped. A malformed line raises."""
    lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#|$)"))
    parts = F.split(F.trim("value"), r"\s+")
    n = spec.order
    right = F.assert_true(F.size(parts) == n + 1, F.concat(F.lit("not a cell: "), F.col("value")))
    shift = 1 if one_based else 0
    df = lines.where(right.isNull()).select(*[(F.element_at(parts, k + 1).cast("bigint") - shift).alias(f"i{k}") for k in range(n)], F.element_at(parts, n + 1).cast(spec.value_type).alias("x"))
    return SparseTensor(df, spec)


def write_tns(st: SparseTensor, path: str, one_based: bool = True) -> None:
    shift = 1 if one_based else 0
    cols = [(F.col(c) + shift).cast("string") for c in st.index_cols]
    st.df.select(F.concat_ws(" ", *cols, F.col("x").cast("string")).alias("value")).write.mode("overwrite").text(path)


def save(st: SparseTensor, path: str, fmt: str = "parquet", cluster_by: int | None = None) -> None:
    """cluster_by: sorts by that mode's ranges, so slices of it skip files and row groups."""
    df = st.df if cluster_by is None else st.df.repartitionByRange(f"i{cluster_by}").sortWithinPartitions(f"i{cluster_by}")
    df.write.mode("overwrite").format(fmt).save(path)


def load(spark: SparkSession, path: str, spec: TensorSpec, fmt: str = "parquet") -> SparseTensor:
    return SparseTensor(spark.read.format(fmt).schema(schema_of(spec)).load(path).select(*spec.index_cols, "x"), spec)


def save_bucketed(st: SparseTensor, mode: int, buckets: int, table: str) -> DataFrame:
    """A table bucketed and sorted by a mode: joins and sums on that mode need no shuffle of the array."""
    st.df.write.mode("overwrite").bucketBy(buckets, f"i{mode}").sortBy(f"i{mode}").saveAsTable(table)
    return st.df.sparkSession.table(table)
