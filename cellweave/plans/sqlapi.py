"""The SQL surface: arrays and factors as views, and the kernels as SQL text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from cellweave.functions.kernels import rank_of
from cellweave.tensor import SparseTensor


def register(st: SparseTensor, factors: list[DataFrame], prefix: str = "") -> tuple[str, list[str]]:
    """Temporary views <prefix>tensor and <prefix>factor_0, ..."""
    st.df.createOrReplaceTempView(f"{prefix}tensor")
    for m, f in enumerate(factors):
        f.createOrReplaceTempView(f"{prefix}factor_{m}")
    return f"{prefix}tensor", [f"{prefix}factor_{m}" for m in range(len(factors))]


def mttkrp_sql(order: int, rank: int, mode: int, tensor: str = "tensor", factors: list[str] | None = None) -> str:
    """The text of an MTTKRP over views, for Spark or any other engine."""
    factors = factors or [f"factor_{m}" for m in range(order)]
    others = [m for m in range(order) if m != mode]
    sums = ", ".join(f"sum(t.x * {' * '.join(f'f{m}.a{r}' for m in others)}) AS m{r}" for r in range(rank))
    joins = " ".join(f"JOIN {factors[m]} f{m} ON t.i{m} = f{m}.idx" for m in others)
    return f"SELECT t.i{mode} AS idx, {sums} FROM {tensor} t {joins} GROUP BY t.i{mode}"


def sql_mttkrp(spark: SparkSession, st: SparseTensor, factors: list[DataFrame], mode: int, prefix: str = "") -> DataFrame:
    tensor, names = register(st, factors, prefix)
    return spark.sql(mttkrp_sql(st.order, rank_of(factors[1 if mode == 0 else 0]), mode, tensor, names))
