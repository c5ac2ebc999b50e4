"""Row-wise products in the two layouts of a factor row: scalar columns (wide) and arrays."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def hadamard(a: Column, b: Column) -> Column:
    """Elementwise product of two array rows."""
    return F.zip_with(a, b, lambda x, y: x * y)


def scale(x: Column, a: Column) -> Column:
    return F.transform(a, lambda v: v * x)


def fold_queue(q: Column, x: Column, rank: int) -> Column:
    """All rows of an array of array rows multiplied elementwise, and by x."""
    return F.aggregate(q, F.array_repeat(x, rank), hadamard)


def product(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a * b, columns)


def sum_rows(rank: int, column: str = "p") -> list[Column]:
    """Sums of an array column's elements, one aggregate each, so partial sums combine before the shuffle."""
    return [F.sum(F.element_at(column, r + 1)).alias(f"m{r}") for r in range(rank)]


def rank_of(factor: DataFrame) -> int:
    return sum(c.startswith("a") and c[1:].isdigit() for c in factor.columns)


def as_array(factor: DataFrame, name: str = "v") -> DataFrame:
    """idx and an array row."""
    return factor.select("idx", F.array(*[f"a{r}" for r in range(rank_of(factor))]).alias(name))


def as_wide(factor: DataFrame, rank: int, name: str = "v") -> DataFrame:
    """idx and a column for each component."""
    return factor.select("idx", *[F.element_at(name, r + 1).alias(f"a{r}") for r in range(rank)])


def as_long(factor: DataFrame) -> DataFrame:
    """idx, r, a: one row for each element."""
    n = rank_of(factor)
    return factor.select("idx", F.explode(F.array(*[F.struct(F.lit(r).alias("r"), F.col(f"a{r}").alias("a")) for r in range(n)])).alias("e")).select("idx", "e.r", "e.a")


def factor_as_map(factor: DataFrame, least: float = 0.0) -> DataFrame:
    """idx and a map from component to element, for elements larger than `least` in size."""
    n = rank_of(factor)
    entries = F.array(*[F.struct(F.lit(r).alias("k"), F.col(f"a{r}").alias("v")) for r in range(n)])
    return factor.select("idx", F.map_from_entries(F.filter(entries, lambda e: F.abs(e["v"]) > least)).alias("row"))
