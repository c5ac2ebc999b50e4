"""What a method costs: the published formulas, and a like-for-like count of words and bytes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

ROW_BYTES = 12  # of a shuffled row beside its 8-byte fields


@dataclass(frozen=True)
class Cost:
    method: str
    flops: int
    intermediate: int
    shuffles: int


def paper_cost(method: str, order: int, nnz: int, rank: int, dims: tuple[int, ...], mode: int = 0) -> Cost:
    """Of one MTTKRP. The baseline's intermediate data is that of one column task, the others' that of the whole job."""
    if method == "unfold":
        if order != 3:
            raise ValueError("the unfolding baseline is for arrays of order 3")
        j, k = (d for m, d in enumerate(dims) if m != mode)
        return Cost(method, 5 * nnz * rank, max(j + nnz, k + nnz), 4)
    if method == "coo":
        return Cost(method, order * nnz * rank, nnz * rank, order)
    if method == "queue":
        return Cost(method, order * nnz * rank, (order - 1) * nnz * rank, 2)
    if method == "fused":
        return Cost(method, order * nnz * rank, (order - 1) * nnz * rank, 1)
    raise ValueError(method)


@dataclass(frozen=True)
class SweepCost:
    shuffles: int
    startup_shuffles: int
    communication: int


def sweep_cost(method: str, order: int, nnz: int, rank: int) -> SweepCost:
    """Of one sweep over all modes. The queue's communication counts its joins alone, as published."""
    if method == "coo":
        return SweepCost(order * order, 0, order * order * nnz * rank)
    if method == "queue":
        return SweepCost(2 * order, order, order * (order - 1) * nnz * rank)
    if method == "fused":
        return SweepCost(order, order, order * (order - 1) * nnz * rank)
    if method == "unfold":
        return SweepCost(4 * order, 0, 4 * order * nnz * rank)
    raise ValueError(method)


def predicted_saving(order: int) -> float:
    """Share of the coo communication that the queue saves."""
    return 1.0 / order


def words_per_nonzero(method: str, order: int, rank: int) -> int:
    """8-byte words of array rows that one MTTKRP ships, spent columns dropped, before partial sums."""
    n, r = order, rank
    return {"coo": n * (n + 1) // 2 + 1 + (n - 1) * r, "queue": n + 2 + (n - 1) * r, "fused": n + 1 + (n - 1) * r}[method]


def shuffle_bytes_model(method: str, order: int, rank: int, nnz: int, extents: tuple[int, ...], mode: int, reduced_rows: int) -> float:
    """Bytes written by the exchanges of one MTTKRP in steady state, uncompressed. reduced_rows: rows that partial sums leave for the last shuffle.

    coo ships, for its N - 1 joins, the indices still unspent and the running product; the queue one row with N - 2 queue
    rows, one factor and the sums; the fused queue one row with N - 1 queue rows and nothing else.
    """
    n, r = order, rank
    last = reduced_rows * (8 * (r + 1) + ROW_BYTES)
    factor = lambda m: extents[m] * (8 * (r + 1) + ROW_BYTES)
    if method == "coo":
        joins = sum(nnz * (8 * ((n - j) + (1 if j == 0 else r)) + ROW_BYTES) for j in range(n - 1))
        return joins + last + sum(factor(m) for m in range(n) if m != mode)
    if method == "queue":
        return nnz * (8 * (n + 1 + (n - 2) * r) + ROW_BYTES) + last + factor((mode - 1) % n)
    if method == "fused":
        return nnz * (8 * (n + 1 + (n - 1) * r) + ROW_BYTES)
    raise ValueError(method)


def cost_table(spark: SparkSession, nnz: int, rank: int, dims: tuple[int, ...]) -> DataFrame:
    """One row a method: flops, intermediate data and shuffles of a mode-1 MTTKRP of order 3."""
    rows = [(c.method, c.flops, c.intermediate, c.shuffles) for c in (paper_cost(m, 3, nnz, rank, dims) for m in ("unfold", "coo", "queue"))]
    return spark.createDataFrame(rows, "method string, flops bigint, intermediate bigint, shuffles bigint")
