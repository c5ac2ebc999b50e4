"""Sparse multi-way arrays as DataFrames of coordinates and values, and the operators on them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.storagelevel import StorageLevel


@dataclass(frozen=True)
class ModeSpec:
    """One way of the array: a name, how many indices it has, and the column or dictionary it came from."""

    name: str
    extent: int | None = None
    encoder: str | None = None


@dataclass(frozen=True)
class TensorSpec:
    """The ways of an array, in order. Indices are BIGINT columns i0, i1, ...; the value is x."""

    modes: tuple[ModeSpec, ...]
    value_type: str = "double"

    @classmethod
    def of(cls, *names: str, extents: tuple[int, ...] | None = None, value_type: str = "double") -> TensorSpec:
        return cls(tuple(ModeSpec(n, None if extents is None else extents[k]) for k, n in enumerate(names)), value_type)

    @property
    def order(self) -> int:
        return len(self.modes)

    @property
    def index_cols(self) -> list[str]:
        return [f"i{n}" for n in range(self.order)]

    @property
    def extents(self) -> list[int | None]:
        return [m.extent for m in self.modes]

    def position(self, mode: int | str) -> int:
        """The number of a mode given by number or name."""
        if isinstance(mode, int):
            if not 0 <= mode < self.order:
                raise ValueError(f"mode {mode} of an array of order {self.order}")
            return mode
        return [m.name for m in self.modes].index(mode)


@dataclass
class SparseTensor:
    """A DataFrame (i0 .. iN-1, x) and its spec; cells that have no row are zero."""

    df: DataFrame
    spec: TensorSpec
    nnz: int | None = field(default=None)

    def __post_init__(self):
        types = dict(self.df.dtypes)
        want = {c: "bigint" for c in self.spec.index_cols} | {"x": self.spec.value_type}
        wrong = {c: (types.get(c), t) for c, t in want.items() if types.get(c) != t}
        if wrong or self.spec.order < 1:
            raise ValueError(f"columns (found, wanted): {wrong}, order {self.spec.order}")

    @property
    def order(self) -> int:
        return self.spec.order

    @property
    def index_cols(self) -> list[str]:
        return self.spec.index_cols

    def like(self, df: DataFrame, spec: TensorSpec | None = None) -> SparseTensor:
        return SparseTensor(df, spec or self.spec)

    # -- building and checking --

    @classmethod
    def build(cls, rows: DataFrame, modes: dict[str, Column], value: Column, on_duplicate: str = "sum", extents: tuple[int, ...] | None = None, value_type: str = "double") -> SparseTensor:
        """From any rows: an expression by mode, and one for the value. on_duplicate: 'sum' (and zeros dropped), 'keep' or 'raise' on use."""
        names = list(modes)
        df = rows.select(*[modes[n].cast("bigint").alias(f"i{k}") for k, n in enumerate(names)], value.cast(value_type).alias("x"))
        st = cls(df, TensorSpec.of(*names, extents=extents, value_type=value_type))
        return st.coalesced() if on_duplicate == "sum" else st

    def coalesced(self) -> SparseTensor:
        """Equal cells summed, zeros dropped."""
        return self.like(self.df.groupBy(*self.index_cols).agg(F.sum("x").cast(self.spec.value_type).alias("x")).where("x <> 0"))

    def faults(self) -> DataFrame:
        """Rows that are no cells, with a reason: null or negative index, index past the extent, null or non-finite value."""
        reason = F.lit(None).cast("string")
        for k, m in reversed(list(enumerate(self.spec.modes))):
            c = F.col(f"i{k}")
            if m.extent is not None:
                reason = F.when(c >= m.extent, F.lit(f"i{k} past extent")).otherwise(reason)
            reason = F.when(c.isNull(), F.lit(f"i{k} null")).when(c < 0, F.lit(f"i{k} negative")).otherwise(reason)
        x = F.col("x").cast("double")
        reason = F.when(x.isNull(), F.lit("x null")).when(F.isnan(x) | (F.abs(x) == float("inf")), F.lit("x not finite")).otherwise(reason)
        return self.df.withColumn("reason", reason).where("reason is not null")

    def validated(self, on_fault: str = "raise") -> SparseTensor:
        """Raises on the first faulty row, or, with 'drop', leaves faulty rows out."""
        bad = self.faults()
        if on_fault == "raise":
            first = bad.limit(1).collect()
            if first:
                raise ValueError(f"not a cell: {first[0].asDict()}")
            return self
        fine = F.lit(True)
        for k, m in enumerate(self.spec.modes):
            c = F.col(f"i{k}")
            fine = fine & c.isNotNull() & (c >= 0) & (F.lit(True) if m.extent is None else c < m.extent)
        x = F.col("x").cast("double")
        return self.like(self.df.where(fine & x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))))

    def cache(self, how: str = "raw") -> SparseTensor:
        """how: raw (columns in memory, decompressed rows), serialized (memory and disk), disk, or none."""
        levels = {"raw": StorageLevel.MEMORY_AND_DISK_DESER, "serialized": StorageLevel.MEMORY_AND_DISK, "disk": StorageLevel.DISK_ONLY}
        if how != "none":
            self.df.persist(levels[how])
        return self

    # -- parts and shapes --

    def slice_(self, **fixed: int) -> SparseTensor:
        """The cells with the named modes at the given indices; the filter reaches the source."""
        df = self.df
        for name, v in fixed.items():
            df = df.where(F.col(f"i{self.spec.position(name)}") == F.lit(v))
        return self.like(df)

    def within(self, mode: int | str, low: int, high: int) -> SparseTensor:
        """The cells whose index of a mode is from low to high, high exclusive."""
        c = F.col(f"i{self.spec.position(mode)}")
        return self.like(self.df.where((c >= low) & (c < high)))

    def where(self, condition) -> SparseTensor:
        return self.like(self.df.where(condition))

    def permuted(self, order: list[int]) -> SparseTensor:
        """Modes in another order."""
        if sorted(order) != list(range(self.order)):
            raise ValueError(f"not an order of {self.order} modes: {order}")
        df = self.df.select(*[F.col(f"i{o}").alias(f"i{k}") for k, o in enumerate(order)], "x")
        return self.like(df, replace(self.spec, modes=tuple(self.spec.modes[o] for o in order)))

    def drop_mode(self, mode: int | str, on_duplicate: str = "sum") -> SparseTensor:
        """One mode fewer: cells that then coincide are summed, or kept as they are."""
        gone = self.spec.position(mode)
        left = [k for k in range(self.order) if k != gone]
        df = self.df.select(*[F.col(f"i{o}").alias(f"i{k}") for k, o in enumerate(left)], "x")
        st = self.like(df, replace(self.spec, modes=tuple(self.spec.modes[o] for o in left)))
        return st.coalesced() if on_duplicate == "sum" else st

    def restrict(self, mode: int | str, indices: DataFrame) -> SparseTensor:
        """The cells whose index of a mode is among indices.idx (a semi join)."""
        return self.like(self.df.join(indices.select(F.col("idx").alias(f"i{self.spec.position(mode)}")), f"i{self.spec.position(mode)}", "left_semi").select(*self.index_cols, "x"))

    def empty_slices(self, mode: int | str, domain: DataFrame) -> DataFrame:
        """The idx of domain that no cell has."""
        c = f"i{self.spec.position(mode)}"
        return domain.select("idx").join(self.df.select(F.col(c).alias("idx")), "idx", "left_anti")

    # -- measures --

    def stats(self) -> DataFrame:
        """One row: nnz, norm2, largest index + 1 of each mode, number of indices seen, density over the observed extents."""
        ext = [(F.max(c) + 1).alias(f"extent{k}") for k, c in enumerate(self.index_cols)]
        seen = [F.count_distinct(c).alias(f"seen{k}") for k, c in enumerate(self.index_cols)]
        one = self.df.agg(F.count("*").alias("nnz"), F.sum(F.col("x") * F.col("x")).alias("norm2"), *ext, *seen)
        cells = F.lit(1.0)
        for k in range(self.order):
            cells = cells * F.col(f"extent{k}").cast("double")
        return one.withColumn("density", F.col("nnz") / cells)

    def approximate_extents(self, error: float = 0.02) -> DataFrame:
        return self.df.agg(*[F.approx_count_distinct(c, error).alias(f"seen{k}") for k, c in enumerate(self.index_cols)])

    def degrees(self, mode: int | str) -> DataFrame:
        """idx, degree (cells) and total (sum of values)."""
        c = f"i{self.spec.position(mode)}"
        return self.df.groupBy(F.col(c).alias("idx")).agg(F.count("*").alias("degree"), F.sum("x").alias("total"))

    def skew_report(self, mode: int | str, exact: bool = True) -> DataFrame:
        """One row: indices, mean, median, 99th percentile and maximum of the degrees, and the share of the hottest index."""
        d = self.degrees(mode)
        q = F.percentile if exact else F.percentile_approx
        return d.agg(F.count("*").alias("indices"), F.avg("degree").alias("mean_degree"), q("degree", F.lit(0.5)).cast("double").alias("median_degree"), q("degree", F.lit(0.99)).cast("double").alias("p99_degree"), F.max("degree").alias("max_degree"), (F.max("degree") / F.sum("degree")).alias("hot_share"))

    def marginals(self, *sets: tuple[int, ...]) -> DataFrame:
        """Sums over grouping sets of modes in one pass: columns of the modes (null where summed over), total and cells."""
        sets = sets or tuple((k,) for k in range(self.order))
        cols = [F.col(c) for c in self.index_cols]
        return self.df.groupingSets([[cols[k] for k in s] for s in sets], *cols).agg(F.sum("x").alias("total"), F.count("*").alias("cells"))

    def top_entries(self, k: int) -> DataFrame:
        return self.df.orderBy(F.desc("x"), *self.index_cols).limit(k)

    # -- elementwise operations of two arrays of one shape --

    def add(self, other: SparseTensor, sign: float = 1.0) -> SparseTensor:
        """Cell by cell sum; cells that cancel are dropped. A union and one aggregate: no outer join is needed."""
        return self.like(self.df.unionByName(other.df.select(*self.index_cols, (F.col("x") * F.lit(sign)).alias("x")))).coalesced()

    def subtract(self, other: SparseTensor) -> SparseTensor:
        return self.add(other, -1.0)

    def hadamard(self, other: SparseTensor) -> SparseTensor:
        """Cell by cell product."""
        right = other.df.select(*self.index_cols, F.col("x").alias("_y"))
        return self.like(self.df.join(right, self.index_cols).select(*self.index_cols, (F.col("x") * F.col("_y")).alias("x")))

    def inner(self, other: SparseTensor) -> DataFrame:
        return self.hadamard(other).df.agg(F.coalesce(F.sum("x"), F.lit(0.0)).alias("inner_product"))

    def append(self, batch: SparseTensor) -> SparseTensor:
        """This array with a batch of further cells added in."""
        return self.add(batch)

    def support_difference(self, other: SparseTensor, mode: int | str) -> DataFrame:
        """idx of a mode that this array has and the other lacks."""
        c = f"i{self.spec.position(mode)}"
        return self.df.select(F.col(c).alias("idx")).distinct().exceptAll(other.df.select(F.col(c).alias("idx")).distinct())

    def support_common(self, other: SparseTensor, mode: int | str) -> DataFrame:
        c = f"i{self.spec.position(mode)}"
        return self.df.select(F.col(c).alias("idx")).intersect(other.df.select(F.col(c).alias("idx")))


def empty_tensor(spark, spec: TensorSpec) -> SparseTensor:
    fields = [T.StructField(c, T.LongType()) for c in spec.index_cols] + [T.StructField("x", T.DoubleType())]
    return SparseTensor(spark.createDataFrame([], T.StructType(fields)), spec)
