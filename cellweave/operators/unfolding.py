"""Matricized forms: unfolding and back, fibers, and the explicit products that the kernels avoid."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellweave.functions.kernels import rank_of
from cellweave.tensor import SparseTensor, TensorSpec

LARGEST_PRODUCT = 5_000_000  # rows of an explicit product, beyond which it is refused


def strides(extents: list[int], mode: int) -> dict[int, int]:
    """How far one step of each other mode moves the column: the first other mode moves by one, as all indices count from zero."""
    out, step = {}, 1
    for m, e in enumerate(extents):
        if m != mode:
            out[m] = step
            step *= e
    return out


def unfold(st: SparseTensor, mode: int, key: str = "auto") -> DataFrame:
    """row, z, x: the array as a matrix. z is one BIGINT while the columns fit in 63 bits, else ('struct') the other indices."""
    extents = st.spec.extents
    if key == "auto":
        known = all(e is not None for e in extents)
        size = reduce(lambda a, b: a * b, [e for m, e in enumerate(extents) if m != mode], 1) if known else None
        key = "bigint" if size is not None and size < 2**63 else "struct"
    others = [m for m in range(st.order) if m != mode]
    if key == "struct":
        z = F.struct(*[f"i{m}" for m in others])
    else:
        if any(extents[m] is None for m in others):
            raise ValueError("a BIGINT column needs the extents of all other modes")
        if reduce(lambda a, b: a * b, [extents[m] for m in others], 1) >= 2**63:
            raise OverflowError("the unfolded columns do not fit in BIGINT; use key='struct'")
        s = strides(extents, mode)
        z = reduce(lambda a, b: a + b, [F.col(f"i{m}") * F.lit(s[m]).cast("bigint") for m in others])
    return st.df.select(F.col(f"i{mode}").alias("row"), z.alias("z"), "x")


def fold(matrix: DataFrame, spec: TensorSpec, mode: int) -> SparseTensor:
    """The array whose unfolding along `mode` the matrix is."""
    if dict(matrix.dtypes)["z"] == "bigint":
        s = strides(spec.extents, mode)
        col = lambda m: F.pmod(F.expr(f"z div {s[m]}L"), F.lit(spec.extents[m]).cast("bigint"))
    else:
        col = lambda m: F.col(f"z.i{m}")
    cols = [(F.col("row") if m == mode else col(m)).cast("bigint").alias(f"i{m}") for m in range(spec.order)]
    return SparseTensor(matrix.select(*cols, "x"), spec)


def fibers(st: SparseTensor, mode: int) -> DataFrame:
    """One row for each fiber of a mode: the other indices, its nonzeros sorted as array<struct<idx, x>>, their number and sum.

    A fiber's length is at most the mode's extent; for measures alone, its aggregates need no list.
    """
    others = [f"i{m}" for m in range(st.order) if m != mode]
    cell = F.struct(F.col(f"i{mode}").alias("idx"), "x")
    return st.df.groupBy(*others).agg(F.array_sort(F.collect_list(cell)).alias("fiber"), F.count("*").alias("length"), F.sum("x").alias("total"))


def binarize(st: SparseTensor) -> SparseTensor:
    """Every stored value becomes 1."""
    return st.like(st.df.withColumn("x", F.lit(1.0)))


def _guard(*sizes: int) -> None:
    if reduce(lambda a, b: a * b, sizes) > LARGEST_PRODUCT:
        raise ValueError(f"an explicit product of {sizes} rows; the kernels on nonzeros need none")


def khatri_rao(left: DataFrame, right: DataFrame, right_extent: int) -> DataFrame:
    """Columnwise Kronecker product: row l * right_extent + r for rows l, r. Refused beyond LARGEST_PRODUCT rows: it is the intermediate that the other kernels avoid."""
    _guard(left.count(), right.count())
    n = rank_of(left)
    b = right.select(F.col("idx").alias("_j"), *[F.col(f"a{r}").alias(f"_b{r}") for r in range(n)])
    return left.crossJoin(b).select((F.col("idx") * F.lit(right_extent) + F.col("_j")).alias("idx"), *[(F.col(f"a{r}") * F.col(f"_b{r}")).alias(f"a{r}") for r in range(n)])


def kronecker(a: DataFrame, b: DataFrame, b_rows: int) -> DataFrame:
    """Kronecker product of two factor-shaped matrices: all products of elements, columns in order of a then b."""
    _guard(a.count(), b.count())
    n, m = rank_of(a), rank_of(b)
    right = b.select(F.col("idx").alias("_j"), *[F.col(f"a{r}").alias(f"_b{r}") for r in range(m)])
    return a.crossJoin(right).select((F.col("idx") * F.lit(b_rows) + F.col("_j")).alias("idx"), *[(F.col(f"a{r}") * F.col(f"_b{s}")).alias(f"a{r * m + s}") for r in range(n) for s in range(m)])
