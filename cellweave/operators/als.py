"""CP decomposition by alternating least squares, over any of the kernels."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from cellweave.operators.linalg import GramPrefixSuffix, GramQueue, gram, pinv, solve_rows
from cellweave.operators.model import CPModel
from cellweave.operators.mttkrp import mttkrp_coo, mttkrp_naive, mttkrp_unfold
from cellweave.operators.row_queue import QueueState, hot_indices, queue_advance, queue_init, queue_reduce
from cellweave.storage import remove, settle
from cellweave.tensor import SparseTensor

ILL_CONDITIONED = 1e6
METHODS = ("coo", "broadcast", "auto", "queue", "fused", "unfold", "naive", "plan")


def modular(mode: int, r: int, idx: Column | None = None) -> Column:
    """Small whole numbers by place, exact in doubles and easily written in SQL."""
    idx = F.col("idx") if idx is None else idx
    return (F.pmod(idx * F.lit(2 * r + 3) + F.lit(7 * (mode + 1)), F.lit(11)) + 1).cast("double")


def hashed(mode: int, r: int, seed: int) -> Column:
    """In (0, 1], from the place alone, so partitions do not matter."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(mode), "idx", F.lit(r)), 11)
    return (bits.cast("double") + 1) * F.lit(2.0**-53)


def initial_factor(st: SparseTensor, mode: int, rank: int, init: str = "modular", seed: int = 0, domain: DataFrame | None = None) -> DataFrame:
    """Over the indices that the array has, or over a domain (idx)."""
    idx = st.df.select(F.col(f"i{mode}").alias("idx")).distinct() if domain is None else domain.select("idx")
    make = (lambda r: modular(mode, r)) if init == "modular" else (lambda r: hashed(mode, r, seed))
    return idx.select("idx", *[make(r).alias(f"a{r}") for r in range(rank)])


def initial_factors(st: SparseTensor, rank: int, init: str = "modular", seed: int = 0) -> list[DataFrame]:
    return [initial_factor(st, m, rank, init, seed) for m in range(st.order)]


def should_stop(history: list[dict], tol: float | None, max_iter: int) -> bool:
    """At the cap of sweeps, or when the fit moves by less than tol."""
    if len(history) >= max_iter:
        return True
    return tol is not None and len(history) > 1 and abs(history[-1]["fit"] - history[-2]["fit"]) < tol


@dataclass
class Update:
    """What one mode's update gives: the factor with unit columns, their norms, its Gram matrix and the inner product of the array and the model."""

    factor: DataFrame
    lam: np.ndarray
    gram: np.ndarray
    inner: float
    v: np.ndarray


def update_mode(m: DataFrame, v: np.ndarray, norm: str = "2") -> Update:
    """From an MTTKRP result (persisted by the caller) and the product of the other Grams.

    One aggregate over m, its R x R Gram matrix, gives all small numbers: with W the pseudo-inverse, A = M W has Gram
    W'M'MW, the norms are its diagonal's roots, and the inner product of array and model is the trace of M'MW. Where W is
    so large that these products would lose their digits, the rows of A are summed instead, in a second pass over m.
    """
    w = pinv(v)
    if np.linalg.norm(w, 2) * np.linalg.norm(v, 2) < ILL_CONDITIONED:
        mm = gram(m, "m")
        g, inner = w.T @ mm @ w, float(np.trace(mm @ w))
    else:
        rows = solve_rows(m, w)
        g = gram(rows)
        n = len(w)
        inner = m.join(rows, "idx").agg(*[F.sum(F.col(f"m{r}") * F.col(f"a{r}")).alias(f"s{r}") for r in range(n)]).first()
        inner = float(sum(x or 0.0 for x in inner))
    lam = np.sqrt(np.maximum(np.diag(g), 0.0))
    if norm == "max":
        row = solve_rows(m, w).agg(*[F.max(F.abs(f"a{r}")).alias(f"a{r}") for r in range(len(lam))]).first()
        lam = np.array([max(1.0, x or 0.0) for x in row])
    by = np.where(lam > 0, lam, 1.0)
    return Update(solve_rows(m, w / by), lam, g / np.outer(by, by), inner, v)


def fit_of(norm2: float, inner: float, lam: np.ndarray, grams: list[np.ndarray]) -> float:
    """1 - |X - model| / |X|, from numbers that the sweep has at hand."""
    model = float(lam @ np.multiply.reduce(grams) @ lam)
    return 1.0 - float(np.sqrt(max(norm2 - 2 * inner + model, 0.0)) / np.sqrt(norm2)) if norm2 > 0 else 1.0


@dataclass
class Sweeper:
    """The state between mode updates: factors, Grams, what is persisted, and the queue where there is one."""

    st: SparseTensor
    factors: list[DataFrame]
    method: str
    partitions: int | None = None
    layout: str = "wide"
    strategy: str = "shuffle"
    norm: str = "2"
    spread: bool = False
    queue: QueueState | None = None
    paths: dict[int, str] = field(default_factory=dict)
    retired: list[str] = field(default_factory=list)
    tables: list[str] = field(default_factory=list)

    @property
    def queued(self) -> bool:
        return self.method in ("queue", "fused")

    def start(self) -> None:
        """Grams of the start and, where there is a queue, its N - 1 joins: the only ones that it ever needs beside one for each update."""
        self.grams = [gram(f) for f in self.factors]
        if self.queued:
            parts = (self.partitions or int(self.st.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))) if self.method == "fused" else None
            hot = hot_indices(self.st, parts) if parts and self.spread else None
            self.queue = queue_init(self.st, self.factors, 0, self.layout, parts, hot).swap()

    def cut(self) -> None:
        """Writes the queue, so that its lineage begins at files."""
        if self.queue is not None:
            self.queue = self.queue.cut()
            self.tables.append(self.queue.table[0])
            self.clear()

    def clear(self) -> None:
        """Removes the files of factors that nothing needs any more."""
        while self.retired:
            remove(self.st.df.sparkSession, self.retired.pop())

    def kernel(self, n: int) -> DataFrame:
        if self.queued:
            if self.queue.key != n:
                self.queue = queue_advance(self.queue, self.factors[self.queue.key], n).swap(self.queue)
            return queue_reduce(self.queue)
        if self.method == "unfold":
            return mttkrp_unfold(self.st, self.factors, n, self.partitions)
        if self.method == "naive":
            return mttkrp_naive(self.st, self.factors, n)
        return mttkrp_coo(self.st, self.factors, n, {"coo": self.strategy}.get(self.method, self.method), self.layout)

    def step(self, n: int, v: np.ndarray) -> Update:
        """One mode: the MTTKRP is computed once and held for its Gram matrix and the new rows, which are then written, so plans do not grow."""
        m = self.kernel(n).persist(StorageLevel.MEMORY_AND_DISK_DESER)
        up = update_mode(m, v, self.norm)
        up.factor, path = settle(up.factor, f"factor{n}")
        m.unpersist()
        if n in self.paths:
            self.retired.append(self.paths[n])
        self.factors[n], self.grams[n], self.paths[n] = up.factor, up.gram, path
        if self.queue is None:
            self.clear()
        return up

    def release(self) -> None:
        self.clear()
        if self.queue is not None:
            self.queue.release()
            for f in self.queue.hot or ():
                f.unpersist()
        while self.tables:
            if name := self.tables.pop():
                self.st.df.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")


def cp_als(
    st: SparseTensor,
    rank: int,
    max_iter: int = 20,
    tol: float | None = None,
    method: str = "coo",
    init: str = "modular",
    seed: int = 0,
    factors: list[DataFrame] | None = None,
    norm: str = "2",
    cache: str = "raw",
    layout: str = "wide",
    partitions: int | None = None,
    cut_every: int = 1,
    spread: bool = False,
    on_sweep=None,
) -> CPModel:
    """A rank-R model of an array of any order (3 for the unfolding baseline), by sweeps over its modes.

    method: coo (shuffled joins), broadcast, auto (broadcast what is small), queue, fused (queue with one exchange a mode), unfold, naive, or
    plan (the planner's choice from the array's size, extents and hottest indices). spread: a fused queue deals the cells of hot indices to several tasks.
    factors: a start, else init 'modular' or 'hash'. Updated factors are written to the shared folder, so plans and lineage stay
    short and a lost executor costs no more than the current update. A queue lives over all sweeps; every cut_every sweeps it is
    written there too, a fused one as a table bucketed by its key. The returned factors are read from those files.
    The first sweep's seconds, and those of its first mode, include the start of the queue (`startup`).
    """
    if method not in METHODS:
        raise ValueError(f"method {method!r} is none of {METHODS}")
    if rank < 1:
        raise ValueError("the rank is 1 at least")
    if method == "unfold" and st.order != 3:
        raise ValueError(f"the unfolding baseline is for arrays of order 3, not {st.order}")
    spark = st.df.sparkSession
    st.cache(cache)
    norm2, n_cells = st.df.agg(F.coalesce(F.sum(F.col("x") * F.col("x")), F.lit(0.0)), F.count("*")).first()
    if not n_cells:
        raise ValueError("the array has no nonzeros")
    if method == "plan":
        from cellweave.plans.planner import plan_for

        chosen = plan_for(st, rank)
        method, partitions, spread = chosen.method, partitions or chosen.partitions, spread or chosen.spread
    run = Sweeper(st, list(factors) if factors else initial_factors(st, rank, init, seed), method, partitions, layout, norm=norm, spread=spread)
    run.factors = [f.persist() for f in run.factors]
    starts = list(run.factors)
    history: list[dict] = []
    began = time.time()
    run.start()
    startup = time.time() - began
    shared = GramQueue(run.grams[1:]) if run.queued else None
    while True:
        if history:
            began = time.time()
            if len(history) % cut_every == 0:
                run.cut()
        if not run.queued:
            shared = GramPrefixSuffix(run.grams)
        seconds = []
        for n in range(st.order):
            at = time.time()
            up = run.step(n, shared.product(n))
            shared.updated(up.gram)
            seconds.append(time.time() - at)
        if not history:
            seconds[0] += startup
        history.append({"sweep": len(history) + 1, "startup": 0.0 if history else startup, "fit": fit_of(norm2, up.inner, up.lam, run.grams), "lam": up.lam.tolist(), "seconds": time.time() - began, "by_mode": seconds})
        for f in starts:
            f.unpersist()
        starts = []
        if on_sweep is not None:
            on_sweep(history[-1])
        if should_stop(history, tol, max_iter):
            break
    run.release()
    return CPModel(st.spec, np.array(history[-1]["lam"]), run.factors, history)
