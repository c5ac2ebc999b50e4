"""Which method a decomposition should use, from sizes alone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from cellweave.operators.mttkrp import BROADCAST_BYTES, factor_bytes
from cellweave.plans.cost import shuffle_bytes_model
from cellweave.tensor import SparseTensor


@dataclass(frozen=True)
class Plan:
    method: str
    partitions: int
    queue_bytes: int
    reason: str
    broadcast_modes: tuple[int, ...] = ()
    spread: bool = False


def queue_bytes(order: int, rank: int, nnz: int) -> int:
    """Of one generation of the row queue."""
    return nnz * 8 * (order + 1 + (order - 1) * rank)


def choose(order: int, rank: int, nnz: int, extents: tuple[int | None, ...], memory_bytes: int, partition_bytes: int = 256 << 20, most_partitions: int = 50_000, hottest: tuple[int, ...] = ()) -> Plan:
    """auto if all factors but one can be broadcast, as then an MTTKRP has one exchange; coo, which keeps no state, if two generations of the
    queue do not fit in memory; else the method that moves the least. A fused queue in which one index would hold more than half of
    a task's share spreads such indices: hottest gives the cells of the hottest index of each mode, else the extents tell.
    """
    small = tuple(m for m, e in enumerate(extents) if factor_bytes(e, rank) <= BROADCAST_BYTES)
    held = queue_bytes(order, rank, nnz)
    parts = max(1, min(most_partitions, -(-held // partition_bytes)))
    if len(small) >= order - 1:
        return Plan("auto", parts, held, "all factors but one at most are small enough to broadcast", small)
    if 2 * held > memory_bytes:
        return Plan("coo", parts, held, "two generations of the queue do not fit in memory", small)
    known = tuple(e or nnz for e in extents)
    hot = hottest or tuple(-(-nnz // e) for e in known)
    moved = {m: sum(shuffle_bytes_model(m, order, rank, nnz, known, n, nnz) for n in range(order)) for m in ("coo", "queue", "fused")}
    best = min(moved, key=moved.get)
    return Plan(best, parts, held, f"moves the least: {moved[best] / 1e9:.3g} GB a sweep", small, best == "fused" and 2 * max(hot) > nnz // parts)


def plan_for(st: SparseTensor, rank: int, memory_bytes: int | None = None, partition_bytes: int = 256 << 20) -> Plan:
    """The plan of an array, from its cells, extents and hottest indices, which it counts. memory_bytes: of all executors together; where it is
    not given, as many as the session names, and a part for each of its default partitions at least."""
    spark = st.df.sparkSession
    if memory_bytes is None:
        jsc = spark.sparkContext._jsc.sc()
        memory_bytes = sum(x._1() for x in _values(jsc.getExecutorMemoryStatus()))
    row = st.df.agg(F.count("*").alias("n"), *[(F.max(c) + 1).alias(c) for c in st.index_cols]).first()
    extents = tuple(m.extent if m.extent is not None else row[f"i{k}"] for k, m in enumerate(st.spec.modes))
    hottest = tuple(st.degrees(m).agg(F.max("degree")).first()[0] or 0 for m in range(st.order))
    plan = choose(st.order, rank, row["n"], extents, memory_bytes, partition_bytes)
    least = spark.sparkContext.defaultParallelism
    if plan.partitions < least:
        partition_bytes = max(1, plan.queue_bytes // least)
    return choose(st.order, rank, row["n"], extents, memory_bytes, partition_bytes, hottest=hottest)


def _values(scala_map) -> list:
    it, out = scala_map.valuesIterator(), []
    while it.hasNext():
        out.append(it.next())
    return out
