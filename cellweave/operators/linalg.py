"""Gram matrices, their products and pseudo-inverses, row solves and norms: small matrices on the driver, rows on the executors."""

from __future__ import annotations

from collections import deque

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellweave.functions.kernels import rank_of

ARROW_RANK = 32  # above it a Gram matrix is summed from blocks in numpy


def _upper(n: int) -> list[tuple[int, int]]:
    return [(r, s) for r in range(n) for s in range(r, n)]


def gram_frame(rows: DataFrame, prefix: str = "a") -> DataFrame:
    """One row g<r>_<s>, r <= s, of sums of products of the columns prefix0, prefix1, ..."""
    n = sum(c.startswith(prefix) and c[1:].isdigit() for c in rows.columns)
    return rows.agg(*[F.coalesce(F.sum(F.col(f"{prefix}{r}") * F.col(f"{prefix}{s}")), F.lit(0.0)).alias(f"g{r}_{s}") for r, s in _upper(n)])


def gram(rows: DataFrame, prefix: str = "a") -> np.ndarray:
    """The R x R matrix of inner products of the columns: partial sums on the executors, R^2 numbers to the driver."""
    n = sum(c.startswith(prefix) and c[1:].isdigit() for c in rows.columns)
    if n > ARROW_RANK:
        return gram_arrow(rows, prefix)
    row = gram_frame(rows, prefix).first()
    g = np.zeros((n, n))
    for r, s in _upper(n):
        g[r, s] = g[s, r] = row[f"g{r}_{s}"]
    return g


def gram_arrow(rows: DataFrame, prefix: str = "a") -> np.ndarray:
    """The same for many components: each task multiplies its blocks in numpy, and its sums are summed."""
    cols = [c for c in rows.columns if c.startswith(prefix) and c[1:].isdigit()]
    n = len(cols)

    def part(batches):
        import pyarrow as pa

        total = np.zeros((n, n))
        for b in batches:
            x = np.stack([b.column(k).to_numpy(zero_copy_only=False) for k in range(n)], axis=1) if b.num_rows else np.zeros((0, n))
            total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(n), n), pa.int32()), pa.array(np.tile(np.arange(n), n), pa.int32()), pa.array(total.ravel())], ["r", "s", "g"])

    g = np.zeros((n, n))
    for row in rows.select(*cols).mapInArrow(part, "r int, s int, g double").groupBy("r", "s").agg(F.sum("g").alias("g")).collect():
        g[row["r"], row["s"]] = row["g"]
    return g


def gram_product(grams: list[np.ndarray], skip: int | None = None) -> np.ndarray:
    """Elementwise product of all but one."""
    out = np.ones_like(next(g for k, g in enumerate(grams) if k != skip))
    for k, g in enumerate(grams):
        if k != skip:
            out = out * g
    return out


class GramQueue:
    """Gram matrices of the modes whose rows the queue holds, oldest first, over all sweeps: each update takes the oldest out and puts its own in."""

    def __init__(self, grams: list[np.ndarray]):
        self.held = deque(grams)

    def updated(self, new: np.ndarray) -> None:
        self.held.popleft()
        self.held.append(new)

    def product(self, n: int | None = None) -> np.ndarray:
        """For the mode that is next, whichever its number n."""
        return gram_product(list(self.held))


class GramPrefixSuffix:
    """Shared partial products: in a sweep mode n needs the new Grams before it times the old ones after it, each one product away."""

    def __init__(self, grams: list[np.ndarray]):
        one = np.ones_like(grams[0])
        self.suffix = [one]
        for g in reversed(grams[1:]):
            self.suffix.append(self.suffix[-1] * g)
        self.suffix.reverse()  # suffix[n]: old Grams after mode n
        self.prefix = one
        self.products = len(grams) - 1

    def product(self, n: int) -> np.ndarray:
        return self.prefix * self.suffix[n]

    def updated(self, new: np.ndarray) -> None:
        self.prefix = self.prefix * new


def pinv(v: np.ndarray) -> np.ndarray:
    """Eigenvalues under 1e-12 of the largest count as zero: a product of Grams has about so many digits, and the rest is noise."""
    return np.linalg.pinv(v, rcond=1e-12, hermitian=True)


def solve_rows(m: DataFrame, w: np.ndarray) -> DataFrame:
    """idx and the rows m W as a0, a1, ...: a narrow projection with the matrix as literals, so m's partitioning stays."""
    n, k = w.shape
    return m.select("idx", *[sum((F.col(f"m{s}") * F.lit(float(w[s, r])) for s in range(1, n)), F.col("m0") * F.lit(float(w[0, r]))).alias(f"a{r}") for r in range(k)])


def column_norms(factor: DataFrame, norm: str = "2") -> np.ndarray:
    n = rank_of(factor)
    if norm == "2":
        return np.sqrt(np.diag(gram(factor)))
    row = factor.agg(*[F.max(F.abs(f"a{r}")).alias(f"a{r}") for r in range(n)]).first()
    return np.array([max(1.0, row[f"a{r}"] or 0.0) for r in range(n)])


def normalize(factor: DataFrame, norm: str = "2") -> tuple[DataFrame, np.ndarray]:
    """Columns divided by their norms (a column of norm 0 stays), and the norms. norm 'max': the largest size, at least 1."""
    lam = column_norms(factor, norm)
    return factor.select("idx", *[(F.col(f"a{r}") / F.lit(float(v if v > 0 else 1.0))).alias(f"a{r}") for r, v in enumerate(lam)]), lam


def sum_vectors(df: DataFrame, key: str, vector: str, rank: int) -> DataFrame:
    """Sums of array rows by key, as R sums."""
    return df.groupBy(key).agg(*[F.sum(F.element_at(vector, r + 1)).alias(f"m{r}") for r in range(rank)])
