"""MTTKRP without a queue: joins on the nonzeros, broadcast and salted forms, the unfolding baseline and the explicit product.

A kernel takes an array, one factor for each mode (a DataFrame idx, a0 .. aR-1; a missing row is a zero row) and a mode, and
returns (idx, m0 .. mR-1), without rows for indices that no nonzero has.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellweave.functions.kernels import as_array, as_long, hadamard, rank_of, sum_rows
from cellweave.operators.unfolding import khatri_rao, strides, unfold
from cellweave.tensor import SparseTensor

BROADCAST_BYTES = 64 << 20  # of a factor, above which it is shuffled
JAVA_ROW = 64  # bytes of a broadcast row beside its numbers


def factor_bytes(extent: int | None, rank: int) -> float:
    return float("inf") if extent is None else extent * (8 * (rank + 1) + JAVA_ROW)


def sides(st: SparseTensor, factors: list[DataFrame], mode: int, strategy: str, limit: int = BROADCAST_BYTES) -> list[tuple[int, bool]]:
    """The other modes in join order, each with whether its factor is broadcast: those first, as they shrink nothing but cost no shuffle, then the largest extents.

    'broadcast' and 'auto' both check the size that the mode's extent bounds; only what fits is sent to all executors.
    """
    rank = rank_of(factors[mode if mode else 1])
    fits = {m: strategy != "shuffle" and factor_bytes(st.spec.extents[m], rank) <= limit for m in range(st.order) if m != mode}
    return sorted(fits.items(), key=lambda s: (not s[1], -(st.spec.extents[s[0]] or 0), s[0]))


def attach(df: DataFrame, factor: DataFrame, mode: int, prefix: str, broadcast: bool = False, how: str = "merge") -> DataFrame:
    """df joined with the factor's row of index i<mode>, as columns prefix0, prefix1, ..."""
    side = factor.select(F.col("idx").alias(f"i{mode}"), *[F.col(f"a{r}").alias(f"{prefix}{r}") for r in range(rank_of(factor))])
    return df.join(F.broadcast(side) if broadcast else side.hint(how), f"i{mode}")


def salted(df: DataFrame, factor: DataFrame, mode: int, salt: int, prefix: str) -> DataFrame:
    """The same join with each hot index spread over `salt` tasks: factor rows are copied, cells pick a copy by a hash of their other indices."""
    others = [c for c in df.columns if c.startswith("i") and c != f"i{mode}"]
    side = factor.select(F.col("idx").alias(f"i{mode}"), F.explode(F.sequence(F.lit(0), F.lit(salt - 1))).alias("_salt"), *[F.col(f"a{r}").alias(f"{prefix}{r}") for r in range(rank_of(factor))])
    return df.withColumn("_salt", F.pmod(F.xxhash64(*(others or [f"i{mode}"])), F.lit(salt)).cast("int")).join(side.hint("merge"), [f"i{mode}", "_salt"]).drop("_salt")


def mttkrp_coo(st: SparseTensor, factors: list[DataFrame], mode: int, strategy: str = "shuffle", layout: str = "wide", salt: int = 1) -> DataFrame:
    """On the nonzeros themselves: N - 1 joins that each multiply a factor row in, then one sum by the mode's index.

    strategy: shuffle (each join by key), broadcast, or auto (broadcast what is small by its extent). Spent indices are
    dropped as soon as they are joined. Partial sums combine before the last shuffle. layout 'array' keeps rows as arrays.
    """
    rank = rank_of(factors[1 if mode == 0 else 0])
    df = st.df
    if layout == "array":
        row = None
        for m, small in sides(st, factors, mode, strategy):
            side = as_array(factors[m], f"v{m}").withColumnRenamed("idx", f"i{m}")
            df = df.join(F.broadcast(side) if small else side.hint("merge"), f"i{m}").drop(f"i{m}")
            df = df.withColumn("p", F.transform(f"v{m}", lambda v: v * F.col("x")) if row is None else hadamard(F.col("p"), F.col(f"v{m}"))).drop(f"v{m}")
            row = "p"
        return df.groupBy(F.col(f"i{mode}").alias("idx")).agg(*sum_rows(rank))
    running = ["x"] * rank
    for m, small in sides(st, factors, mode, strategy):
        joined = salted(df, factors[m], m, salt, "b") if salt > 1 and not small else attach(df, factors[m], m, "b", small)
        left = [c for c in df.columns if c.startswith("i") and c != f"i{m}"]
        df = joined.select(*left, *[(F.col(running[r]) * F.col(f"b{r}")).alias(f"p{r}") for r in range(rank)])
        running = [f"p{r}" for r in range(rank)]
    return df.groupBy(F.col(f"i{mode}").alias("idx")).agg(*[F.sum(running[r]).alias(f"m{r}") for r in range(rank)])


def mttkrp_unfold(st: SparseTensor, factors: list[DataFrame], mode: int, partitions: int | None = None, component: int | None = None) -> DataFrame:
    """The older pipeline on the unfolded matrix, order 3 only: both factors are joined to copies of the matrix, one of them with its
    values made 1, and the copies meet on (row, column, component), are multiplied and summed.

    Kept with its four shuffles of the nonzeros as a baseline: each copy is dealt once by its column for the join and once by row. Dealt alike
    by row, the copies are put under each other and their cells met by an aggregate, so what follows stays within a task under any
    settings. partitions: of the last two exchanges. component: one column of the factors alone.
    """
    if st.order != 3:
        raise ValueError(f"the unfolding baseline is for arrays of order 3, not {st.order}")
    matrix = unfold(st, mode, "bigint")
    low, high = (m for m in range(3) if m != mode)
    step = strides(st.spec.extents, mode)[high]
    rank = rank_of(factors[low])
    c, b = (as_long(factors[m]).withColumnRenamed("idx", "k") for m in (high, low))
    if component is not None:
        c, b = c.where(F.col("r") == component), b.where(F.col("r") == component)
    parts = partitions or int(st.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    with_c = matrix.withColumn("k", F.expr(f"z div {step}L")).join(c.hint("merge"), "k").select("row", "z", "r", (F.col("x") * F.col("a")).alias("c"), F.lit(None).cast("double").alias("b"))
    pattern = matrix.select("row", "z", F.lit(1.0).alias("x"))  # the nonzeros' places
    with_b = pattern.withColumn("k", F.pmod("z", F.lit(step).cast("bigint"))).join(b.hint("merge"), "k").select("row", "z", "r", F.lit(None).cast("double").alias("c"), (F.col("x") * F.col("a")).alias("b"))
    both = with_c.repartition(parts, "row").union(with_b.repartition(parts, "row"))
    # A cell without a row in either factor has a null product, which sums leave out.
    cells = both.groupBy("row", "z", "r").agg((F.sum("c") * F.max("b")).alias("m"))
    rows = cells.groupBy("row", "r").agg(F.sum("m").alias("m"))
    return rows.groupBy(F.col("row").alias("idx")).agg(*[F.sum(F.when(F.col("r") == r, F.col("m"))).alias(f"m{r}") for r in range(rank) if component in (None, r)])


def mttkrp_unfold_by_column(st: SparseTensor, factors: list[DataFrame], mode: int) -> DataFrame:
    """The baseline with each component a job of its own, so a task holds one factor column at a time."""
    rank = rank_of(factors[1 if mode == 0 else 0])
    out = mttkrp_unfold(st, factors, mode, component=0)
    for r in range(1, rank):
        out = out.join(mttkrp_unfold(st, factors, mode, component=r), "idx")
    return out


def mttkrp_naive(st: SparseTensor, factors: list[DataFrame], mode: int) -> DataFrame:
    """The matrix product as written: unfolded array times explicit Khatri-Rao product. For small arrays, and as a second truth."""
    others = [m for m in range(st.order) if m != mode]
    product, rank = factors[others[-1]], rank_of(factors[others[0]])
    for m in reversed(others[:-1]):  # the first other mode moves fastest in a column's number
        product = khatri_rao(product, factors[m], st.spec.extents[m])
    joined = unfold(st, mode, "bigint").join(product.withColumnRenamed("idx", "z"), "z")
    return joined.groupBy(F.col("row").alias("idx")).agg(*[F.sum(F.col("x") * F.col(f"a{r}")).alias(f"m{r}") for r in range(rank)])


def densify(m: DataFrame, domain: DataFrame) -> DataFrame:
    """m with a zero row for each idx of the domain that it lacks."""
    return domain.select("idx").join(m, "idx", "left").select("idx", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in m.columns if c != "idx"])
