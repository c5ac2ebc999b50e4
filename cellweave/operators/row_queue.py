"""MTTKRP with a row queue: every nonzero carries the factor rows it needs, and from mode to mode only one of them changes."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from cellweave.functions.kernels import as_array, fold_queue, product, rank_of, sum_rows
from cellweave.operators.mttkrp import attach
from cellweave.storage import new_path, remove, settle
from cellweave.tensor import SparseTensor

SALT = "_salt"


def predecessor(n: int, order: int) -> int:
    """The mode that is updated before mode n in a sweep, across sweeps."""
    return (n - 1) % order


@dataclass(frozen=True)
class QueueState:
    """The nonzeros with their queue. slots: the modes whose rows are held, oldest first; the rows are columns q<mode>_<r> in the
    wide layout, and an array q of array rows in the other. partitions: where given, the state is fused, that is hash-partitioned by
    the index of `key` in so many parts; hot: by mode, the parts (idx, parts) that the cells of a hot index are dealt to, so that it is no hot task."""

    df: DataFrame
    order: int
    rank: int
    slots: tuple[int, ...]
    key: int
    layout: str = "wide"
    partitions: int | None = None
    hot: tuple[DataFrame, ...] | None = None
    table: tuple[str, str] | None = None

    @property
    def index_cols(self) -> list[str]:
        return [f"i{m}" for m in range(self.order)]

    def row(self, mode: int) -> list[str]:
        return [f"q{mode}_{r}" for r in range(self.rank)]

    @property
    def columns(self) -> list[str]:
        held = [c for m in self.slots for c in self.row(m)] if self.layout == "wide" else ["q"]
        return [*self.index_cols, "x", *held]

    def swap(self, old: QueueState | None = None) -> QueueState:
        """Persists and fills this generation, then lets the old one go, so two at most are held."""
        self.df.persist(StorageLevel.MEMORY_AND_DISK_DESER)
        self.df.count()
        if old is not None:
            old.release()
        return self

    def release(self) -> None:
        """Lets the cached rows or the files go; the name of a table stays in the catalog, as dropping it would also drop what is cached from it."""
        self.df.unpersist()
        if self.table is not None:
            remove(self.df.sparkSession, self.table[1])

    def cut(self) -> QueueState:
        """The same state read from files in the shared folder, and this one let go: plans and lineage begin anew there, so plans do not grow
        with the sweeps and a lost executor costs no more than the advances since.

        A fused state is written as a table bucketed by its key, one file a part, so the next join still needs no shuffle of it.
        """
        spark = self.df.sparkSession
        if self.partitions:
            name, path = f"cellweave_queue_{uuid.uuid4().hex}", new_path(spark, "queue")
            self.df.write.bucketBy(self.partitions, *self.dealt_by).option("path", path).saveAsTable(name)
            df = spark.table(name)
        else:
            name = ""
            df, path = settle(self.df, "queue")
        new = replace(self, df=df, table=(name, path))
        self.release()
        return new

    @property
    def dealt_by(self) -> list[str]:
        return [f"i{self.key}", *([SALT] if self.hot else [])]

    def dealt(self, df: DataFrame) -> DataFrame:
        """df with this state's columns, in its partitioning."""
        if not self.partitions:
            return df.select(*self.columns)
        if self.hot:
            own, others = f"i{self.key}", [c for c in self.index_cols if c != f"i{self.key}"]
            df = df.join(F.broadcast(self.hot[self.key].withColumnRenamed("idx", own)), own, "left").withColumn(SALT, F.when(F.col("parts").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(*others), F.col("parts"))).cast("int"))
        return df.select(*self.columns, *self.dealt_by[1:]).repartition(self.partitions, *self.dealt_by)


def hot_indices(st: SparseTensor, partitions: int) -> tuple[DataFrame, ...]:
    """By mode: idx and parts of the indices that hold more than half of a task's share of the cells; 2 * partitions rows at most, so they may be broadcast."""
    share = max(1.0, st.df.count() / partitions)
    return tuple(st.degrees(m).where(F.col("degree") > share / 2).select("idx", F.ceil(4 * F.col("degree") / share).cast("int").alias("parts")).persist() for m in range(st.order))


def queue_init(st: SparseTensor, factors: list[DataFrame], first: int = 0, layout: str = "wide", partitions: int | None = None, hot: tuple[DataFrame, ...] | None = None) -> QueueState:
    """The queue as mode `first` needs it: rows of all other modes, in the order in which they will leave. N - 1 joins, once.

    The first mode's own initial factor is never read. With partitions, the state is dealt by the index of `first`, and
    with hot (of hot_indices) the cells of hot indices to several tasks each.
    """
    order = st.order
    if hot and (not partitions or layout != "wide"):
        raise ValueError("only a fused queue in the wide layout spreads hot indices")
    slots = tuple((first + k) % order for k in range(1, order))
    rank = rank_of(factors[slots[0]])
    df = st.df
    for m in slots:
        if layout == "wide":
            df = attach(df, factors[m], m, f"q{m}_")
        else:
            df = df.join(as_array(factors[m], f"v{m}").withColumnRenamed("idx", f"i{m}").hint("merge"), f"i{m}")
    if layout == "array":
        df = df.withColumn("q", F.array(*[f"v{m}" for m in slots]))
    state = QueueState(df, order, rank, slots, first, layout, partitions, hot)
    return replace(state, df=state.dealt(df))


def queue_advance(state: QueueState, factor: DataFrame, n: int) -> QueueState:
    """The queue for mode n, from that of its predecessor p: the oldest row, which is n's, leaves before the join, so it is not shuffled, and p's new row comes in.

    In a fused state the join on p needs no shuffle of the nonzeros; dealing them anew by n's index is the only one.
    """
    p = predecessor(n, state.order)
    if state.key != p or state.slots[0] != n:
        raise ValueError(f"a queue keyed on mode {state.key} with slots {state.slots} cannot advance to mode {n}")
    slots = (*state.slots[1:], p)
    new = replace(state, slots=slots, key=n, table=None)
    if state.layout == "wide":
        kept = state.df.select(*state.index_cols, *state.dealt_by[1:], "x", *[c for m in state.slots[1:] for c in state.row(m)])
        if state.hot:  # each part of an index meets a copy of its row
            parts = F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)).alias(SALT)
            copies = factor.join(F.broadcast(state.hot[p]), "idx", "left").select(F.col("idx").alias(f"i{p}"), parts, *[F.col(f"a{r}").alias(f"q{p}_{r}") for r in range(state.rank)])
            df = kept.join(copies.hint("shuffle_hash"), [f"i{p}", SALT]).drop(SALT)
        else:
            df = attach(kept, factor, p, f"q{p}_", how="shuffle_hash" if state.partitions else "merge")
    else:
        kept = state.df.withColumn("q", F.slice("q", 2, state.order - 2))
        side = as_array(factor, "_v").withColumnRenamed("idx", f"i{p}")
        df = kept.join(side.hint("shuffle_hash" if state.partitions else "merge"), f"i{p}").withColumn("q", F.concat("q", F.array("_v")))
    return replace(new, df=new.dealt(df))


def queue_reduce(state: QueueState) -> DataFrame:
    """The MTTKRP of the state's mode: the queue multiplied out, times the value, summed by index. No shuffle in a fused state, but of one row for each part of an index where hot ones are spread."""
    idx = F.col(f"i{state.key}").alias("idx")
    if state.hot:
        terms = [F.sum(product([F.col("x"), *[F.col(f"q{m}_{r}") for m in state.slots]])).alias(f"p{r}") for r in range(state.rank)]
        parts = state.df.groupBy(*state.dealt_by).agg(*terms)
        return parts.groupBy(idx).agg(*[F.sum(f"p{r}").alias(f"m{r}") for r in range(state.rank)])
    if state.layout == "wide":
        terms = [product([F.col("x"), *[F.col(f"q{m}_{r}") for m in state.slots]]) for r in range(state.rank)]
        return state.df.select(idx, *[t.alias(f"p{r}") for r, t in enumerate(terms)]).groupBy("idx").agg(*[F.sum(f"p{r}").alias(f"m{r}") for r in range(state.rank)])
    return state.df.select(idx, fold_queue(F.col("q"), F.col("x"), state.rank).alias("p")).groupBy("idx").agg(*sum_rows(state.rank))


def mttkrp_queue(state: QueueState, factor: DataFrame, n: int) -> tuple[DataFrame, QueueState]:
    """The MTTKRP of mode n and the state for the next: one join and one sum."""
    new = queue_advance(state, factor, n)
    return queue_reduce(new), new
