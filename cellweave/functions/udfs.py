"""Python functions for rows and tables, where built-in expressions are not wanted; each has a built-in twin that is faster."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.DoubleType())
def dot_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Inner products of array rows, by Arrow batches."""
    return pd.Series([float(np.dot(x, y)) for x, y in zip(a, b)])


@pandas_udf(T.DoubleType())
def sum_udaf(v: pd.Series) -> float:
    """A grouped sum; it gathers a group in one task, so it is for groups of bounded size."""
    return float(v.sum())


@udtf(returnType=T.StructType([T.StructField("r", T.IntegerType()), T.StructField("a", T.DoubleType())]))
class RowElements:
    """One row for each element of an array row."""

    def eval(self, row):
        for r, a in enumerate(row or []):
            yield r, float(a)


def elements(factor_arrays: DataFrame, name: str = "v") -> DataFrame:
    """idx, r, a from idx and array rows, through the table function."""
    spark = factor_arrays.sparkSession
    spark.udtf.register("cellweave_row_elements", RowElements)
    factor_arrays.createOrReplaceTempView("cellweave_rows")
    return spark.sql(f"SELECT idx, r, a FROM cellweave_rows, LATERAL cellweave_row_elements({name})")


def partition_sums(df: DataFrame, key: str, value: str) -> DataFrame:
    """Sums by key: partial ones in pandas, batch by batch, then a built-in aggregate; so groups are never gathered."""

    def part(batches):
        for b in batches:
            yield b.groupby("k", as_index=False)["v"].sum()

    return df.select(F.col(key).alias("k"), F.col(value).alias("v")).mapInPandas(part, "k bigint, v double").groupBy(F.col("k").alias(key)).agg(F.sum("v").alias(value))
