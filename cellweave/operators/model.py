"""A CP model: weights and factors, what it says about cells, and how it is kept."""

from __future__ import annotations

import itertools
import json
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave.functions.kernels import as_array, as_long, as_wide, product
from cellweave.operators.linalg import gram
from cellweave.operators.mttkrp import attach
from cellweave.tensor import ModeSpec, SparseTensor, TensorSpec


@dataclass
class CPModel:
    spec: TensorSpec
    lam: np.ndarray
    factors: list[DataFrame]
    history: list[dict] = field(default_factory=list)

    @property
    def rank(self) -> int:
        return len(self.lam)

    @property
    def fit(self) -> float | None:
        return self.history[-1]["fit"] if self.history else None

    def reconstruct(self, cells: DataFrame) -> DataFrame:
        """cells with estimate, the model's value there; an index that a factor lacks is a zero row, so its estimate is 0."""
        df = cells
        for m, f in enumerate(self.factors):
            side = f.select(F.col("idx").alias(f"i{m}"), *[F.col(f"a{r}").alias(f"_f{m}_{r}") for r in range(self.rank)])
            df = df.join(side, f"i{m}", "left")
        terms = [product([F.lit(float(self.lam[r])), *[F.coalesce(F.col(f"_f{m}_{r}"), F.lit(0.0)) for m in range(len(self.factors))]]) for r in range(self.rank)]
        return df.select(*cells.columns, sum(terms[1:], terms[0]).alias("estimate"))

    def norm2(self) -> float:
        """Squared norm of the model over all cells of the array."""
        return float(self.lam @ np.multiply.reduce([gram(f) for f in self.factors]) @ self.lam)

    def residual_norm(self, st: SparseTensor) -> float:
        """Norm of array minus model over all cells, stored or not."""
        row = self.reconstruct(st.df).agg(F.sum(F.col("x") * F.col("x")), F.sum(F.col("x") * F.col("estimate"))).first()
        return float(np.sqrt(max((row[0] or 0.0) - 2 * (row[1] or 0.0) + self.norm2(), 0.0)))

    def top_k_per_component(self, k: int, modes: list[int] | None = None) -> DataFrame:
        """mode, r, place, idx, a: the k elements largest in size of each column, ties to smaller indices."""
        rows = None
        for m in modes if modes is not None else range(len(self.factors)):
            part = as_long(self.factors[m]).withColumn("mode", F.lit(m))
            rows = part if rows is None else rows.unionByName(part)
        order = W.partitionBy("mode", "r").orderBy(F.desc(F.abs("a")), "idx")
        return rows.withColumn("place", F.row_number().over(order)).where(F.col("place") <= k).select("mode", "r", "place", "idx", "a")

    def save(self, path: str) -> None:
        rows = None
        for m, f in enumerate(self.factors):
            part = as_array(f).select(F.lit(m).alias("mode"), "idx", "v")
            rows = part if rows is None else rows.unionByName(part)
        rows.write.mode("overwrite").partitionBy("mode").parquet(f"{path}/factors")
        about = {"lam": self.lam.tolist(), "modes": [[m.name, m.extent, m.encoder] for m in self.spec.modes], "value": self.spec.value_type, "history": self.history}
        rows.sparkSession.createDataFrame([(json.dumps(about),)], "about string").coalesce(1).write.mode("overwrite").parquet(f"{path}/about")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> CPModel:
        about = json.loads(spark.read.parquet(f"{path}/about").first()["about"])
        spec = TensorSpec(tuple(ModeSpec(*m) for m in about["modes"]), about["value"])
        rows = spark.read.schema("idx bigint, v array<double>, mode int").parquet(f"{path}/factors")
        n = len(about["lam"])
        return cls(spec, np.array(about["lam"]), [as_wide(rows.where(F.col("mode") == m), n) for m in range(spec.order)], about["history"])


def fit(st: SparseTensor, model: CPModel) -> float:
    """1 - |X - model| / |X|, from the model alone."""
    norm2 = st.df.agg(F.sum(F.col("x") * F.col("x"))).first()[0] or 0.0
    return 1.0 - model.residual_norm(st) / float(np.sqrt(norm2)) if norm2 else 1.0


def congruence(a: CPModel, b: CPModel) -> float:
    """How alike two models' components are, 1 at best: cosines multiplied over modes, for the best matching of components."""
    n = a.rank
    table = np.ones((n, n))
    for m, (f, g) in enumerate(zip(a.factors, b.factors)):
        both = attach(f.withColumnRenamed("idx", f"i{m}"), g, m, "b")
        row = both.agg(*[F.sum(F.col(f"a{r}") * F.col(f"b{s}")).alias(f"c{r}_{s}") for r in range(n) for s in range(n)]).first()
        cross = np.array([[row[f"c{r}_{s}"] or 0.0 for s in range(n)] for r in range(n)])
        size = np.outer(np.sqrt(np.diag(gram(f))), np.sqrt(np.diag(gram(g))))
        table *= cross / np.where(size > 0, size, 1.0)
    if n <= 8:
        return float(max(np.mean([table[r, p[r]] for r in range(n)]) for p in itertools.permutations(range(n))))
    left, total = set(range(n)), 0.0
    for r in np.argsort(-table.max(1)):
        s = max(left, key=lambda s: table[r, s])
        left.discard(s)
        total += table[r, s]
    return float(total / n)


def smooth_factor(factor: DataFrame, window: int = 3) -> DataFrame:
    """Moving averages and running sums along the index of a factor, for time modes: idx, avg0.., run0... One row an index of one mode."""
    n = sum(c.startswith("a") and c[1:].isdigit() for c in factor.columns)
    order = W.orderBy("idx")
    moving, running = order.rowsBetween(-(window - 1), 0), order.rowsBetween(W.unboundedPreceding, 0)
    return factor.select("idx", *[F.avg(f"a{r}").over(moving).alias(f"avg{r}") for r in range(n)], *[F.sum(f"a{r}").over(running).alias(f"run{r}") for r in range(n)])
