"""Every query of the library by name, with its DuckDB equivalent where SQL can express it."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave import oracles as O
from cellweave.functions import encode, kernels
from cellweave.functions.udfs import dot_udf, elements, partition_sums
from cellweave.operators import linalg, mttkrp, row_queue, unfolding
from cellweave.operators.als import cp_als, initial_factor, initial_factors, modular
from cellweave.operators.model import CPModel, smooth_factor
from cellweave.plans import cost, sqlapi
from cellweave.sources import tensor_io
from cellweave.sources import workloads as wl
from cellweave.sources.tables import events, load_table
from cellweave.streaming import tensor_stream as ts
from cellweave.storage import new_path as own_folder
from cellweave.tensor import SparseTensor, TensorSpec

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def r6(c):
    return F.round(c, 6) + F.lit(0.0)


def wide(st: SparseTensor) -> DataFrame:
    return st.df.select(*st.index_cols, "x")


# ---- the arrays ----

for _name, _build in wl.BUILDERS.items():
    QUERIES[f"tensor_{_name}"] = lambda spark, d, b=_build: wide(b(spark, d))
    SQL[f"tensor_{_name}"] = f"{O.tensor(_name)} SELECT * FROM t"


# ---- MTTKRP by every method, mode by mode ----


def _mttkrp(method: str, name: str, mode: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        st = wl.BUILDERS[name](spark, d)
        st.df = st.df.persist()
        f = initial_factors(st, 2)
        if method == "coo":
            return mttkrp.mttkrp_coo(st, f, mode)
        if method == "coo_array":
            return mttkrp.mttkrp_coo(st, f, mode, layout="array")
        if method == "coo_salted":
            return mttkrp.mttkrp_coo(st, f, mode, salt=4)
        if method == "broadcast":
            return mttkrp.mttkrp_coo(st, f, mode, strategy="broadcast")
        if method == "auto":
            return mttkrp.mttkrp_coo(st, f, mode, strategy="auto")
        if method == "queue":
            return row_queue.queue_reduce(row_queue.queue_init(st, f, mode))
        if method == "queue_array":
            return row_queue.queue_reduce(row_queue.queue_init(st, f, mode, layout="array"))
        if method == "queue_advanced":  # by way of the predecessor's queue
            before = row_queue.queue_init(st, f, row_queue.predecessor(mode, st.order))
            return row_queue.mttkrp_queue(before, f[before.key], mode)[0]
        if method == "fused":
            before = row_queue.queue_init(st, f, row_queue.predecessor(mode, st.order), partitions=8)
            return row_queue.mttkrp_queue(before, f[before.key], mode)[0]
        if method == "unfold":
            return mttkrp.mttkrp_unfold(st, f, mode)
        if method == "unfold_columns":
            return mttkrp.mttkrp_unfold_by_column(st, f, mode)
        if method == "sql":
            return sqlapi.sql_mttkrp(spark, st, f, mode, f"{name}_")
        return mttkrp.mttkrp_naive(st, f, mode)

    return run


_RUNS = [
    *[(k, t, m) for k in ("coo", "queue_advanced", "fused", "unfold") for t in ("purchase3", "synth3") for m in range(3)],
    *[(k, "trigram3", m) for k in ("coo", "queue_advanced", "fused") for m in range(3)],
    ("unfold", "trigram3", 0),
    *[(k, t, m) for k in ("coo", "queue_advanced", "fused") for t in ("purchase4", "events4") for m in range(4)],
    *[(k, "star5", m) for k in ("coo", "queue_advanced", "fused") for m in (0, 2, 4)],
    *[(k, "purchase3", 0) for k in ("coo_array", "coo_salted", "broadcast", "auto", "queue", "queue_array", "unfold_columns", "sql")],
    *[(k, "events4", 1) for k in ("coo_array", "coo_salted", "broadcast", "auto", "queue", "queue_array", "sql")],
    *[("naive", "brand3", m) for m in range(3)],
    *[("coo", t, 0) for t in ("brand3", "token3", "dialog3", "page3")],
    ("auto", "token3", 2),
]
for _k, _t, _m in _RUNS:
    QUERIES[f"mttkrp_{_k}_{_t}_m{_m}"] = _mttkrp(_k, _t, _m)
    SQL[f"mttkrp_{_k}_{_t}_m{_m}"] = O.mttkrp(_t, _m)


@query("mttkrp_coo_embed3_m1", f"SELECT idx, {O.r6('m0')} AS m0, {O.r6('m1')} AS m1 FROM ({O.mttkrp('embed3', 1)})")
def _(spark, d):
    st = wl.embed3(spark, d)
    return mttkrp.mttkrp_coo(st, initial_factors(st, 2), 1, "auto").select("idx", r6(F.col("m0")).alias("m0"), r6(F.col("m1")).alias("m1"))


@query("mttkrp_rank5_purchase3_m0", O.mttkrp("purchase3", 0, 5))
def _(spark, d):
    st = wl.purchase3(spark, d)
    return mttkrp.mttkrp_coo(st, initial_factors(st, 5), 0)


# ---- the queue ----


def _queue_after(mode: int):
    def run(spark, d):
        st = wl.purchase3(spark, d)
        f = initial_factors(st, 2)
        state = row_queue.queue_init(st, f, 0)
        for n in range(1, mode + 1):
            state = row_queue.queue_advance(state, f[n - 1], n)
        rows = [F.col(f"q{m}_{r}").alias(f"slot{k}_{r}") for k, m in enumerate(state.slots) for r in range(2)]
        return state.df.select(*st.index_cols, "x", *rows)

    return run


for _m in range(3):
    _slots = [(_m + k) % 3 for k in (1, 2)]
    QUERIES[f"queue_after_advance_purchase3_m{_m}"] = _queue_after(_m)
    SQL[f"queue_after_advance_purchase3_m{_m}"] = f"{O.tensor('purchase3')} SELECT i0, i1, i2, x, " + ", ".join(f"{O.number(s, r, f'i{s}')} AS slot{k}_{r}" for k, s in enumerate(_slots) for r in range(2)) + " FROM t"


# ---- unfolding and the explicit products ----

_EXT3 = "(SELECT max(c_custkey) + 1 AS e0 FROM customer) a, (SELECT max(p_partkey) + 1 AS e1 FROM part) b, (SELECT max(s_suppkey) + 1 AS e2 FROM supplier) c"
for _m, _z in enumerate(("i1 + e1 * i2", "i0 + e0 * i2", "i0 + e0 * i1")):
    QUERIES[f"unfold_purchase3_m{_m}"] = lambda spark, d, m=_m: unfolding.unfold(wl.purchase3(spark, d), m)
    SQL[f"unfold_purchase3_m{_m}"] = f"{O.tensor('purchase3')} SELECT i{_m} AS row, {_z} AS z, x FROM t, {_EXT3}"
    QUERIES[f"fold_purchase3_m{_m}"] = lambda spark, d, m=_m: wide(unfolding.fold(unfolding.unfold(st := wl.purchase3(spark, d), m), st.spec, m))
    SQL[f"fold_purchase3_m{_m}"] = f"{O.tensor('purchase3')} SELECT * FROM t"


@query("fold_struct_purchase4_m3", f"{O.tensor('purchase4')} SELECT * FROM t")
def _(spark, d):
    st = wl.purchase4(spark, d)
    return wide(unfolding.fold(unfolding.unfold(st, 3, "struct"), st.spec, 3))


@query("fibers_brand3_m1", f"{O.tensor('brand3')} SELECT i0, i2, count(*) AS length, sum(x) AS total, first(i1 ORDER BY i1) AS first_idx, last(x ORDER BY i1) AS last_x FROM t GROUP BY 1, 2")
def _(spark, d):
    f = unfolding.fibers(wl.brand3(spark, d), 1)
    return f.select("i0", "i2", "length", "total", F.element_at("fiber", 1)["idx"].alias("first_idx"), F.element_at("fiber", -1)["x"].alias("last_x"))


@query("binarize_purchase3", f"{O.tensor('purchase3')} SELECT i0, i1, i2, CAST(1 AS DOUBLE) AS x FROM t")
def _(spark, d):
    return wide(unfolding.binarize(wl.purchase3(spark, d)))


_P = lambda m: f"SELECT i{m} AS idx, sum(x) % 11 + 1 AS a0, max(x) % 11 + 1 AS a1 FROM t GROUP BY 1"
_B3 = O.tensor("brand3")


def _small_factors(spark, d, *modes):
    """Small whole numbers by index of the purchases by nation, brand and priority, from their sums and maxima."""
    cells = wl.brand3(spark, d).df.persist()
    small = lambda c: F.pmod(c, F.lit(11.0)) + 1
    return [cells.groupBy(F.col(f"i{m}").alias("idx")).agg(small(F.sum("x")).alias("a0"), small(F.max("x")).alias("a1")) for m in modes]


@query("khatri_rao_brand3", f"{_B3} SELECT c.idx * 25 + b.idx AS idx, c.a0 * b.a0 AS a0, c.a1 * b.a1 AS a1 FROM ({_P(2)}) c, ({_P(1)}) b")
def _(spark, d):
    return unfolding.khatri_rao(*_small_factors(spark, d, 2, 1), 25)


@query("kronecker_brand3", f"{_B3} SELECT c.idx * 25 + b.idx AS idx, c.a0 * b.a0 AS a0, c.a0 * b.a1 AS a1, c.a1 * b.a0 AS a2, c.a1 * b.a1 AS a3 FROM ({_P(2)}) c, ({_P(1)}) b")
def _(spark, d):
    return unfolding.kronecker(*_small_factors(spark, d, 2, 1), 25)


@query("hadamard_rows", f"{_B3} SELECT b.idx, b.a0 * c.a0 AS h0, b.a1 * c.a1 AS h1 FROM ({_P(0)}) b JOIN ({_P(1)}) c USING (idx)")
def _(spark, d):
    b, c = _small_factors(spark, d, 0, 1)
    b, c = kernels.as_array(b, "v"), kernels.as_array(c, "w")
    h = b.join(c, "idx").select("idx", kernels.hadamard(F.col("v"), F.col("w")).alias("h"))
    return h.select("idx", F.col("h")[0].alias("h0"), F.col("h")[1].alias("h1"))


# ---- Gram matrices, solves, norms ----

_FACTOR = {m: f"SELECT idx, {O.number(m, 0, 'idx')} AS a0, {O.number(m, 1, 'idx')} AS a1 FROM (SELECT DISTINCT i{m} AS idx FROM t)" for m in range(5)}
for _t, _m in (("purchase3", 0), ("purchase3", 1), ("purchase3", 2), ("events4", 3), ("brand3", 1)):
    QUERIES[f"gram_{_t}_m{_m}"] = lambda spark, d, t=_t, m=_m: linalg.gram_frame(initial_factor(wl.BUILDERS[t](spark, d), m, 2))
    SQL[f"gram_{_t}_m{_m}"] = f"{O.tensor(_t)} SELECT sum(a0 * a0) AS g0_0, sum(a0 * a1) AS g0_1, sum(a1 * a1) AS g1_1 FROM ({_FACTOR[_m]})"


@query("gram_arrow_purchase3_m0", f"{O.tensor('purchase3')}, f AS ({_FACTOR[0]}) SELECT 0 AS r, 0 AS s, sum(a0 * a0) AS g FROM f UNION ALL SELECT 0, 1, sum(a0 * a1) FROM f UNION ALL SELECT 1, 0, sum(a0 * a1) FROM f UNION ALL SELECT 1, 1, sum(a1 * a1) FROM f")
def _(spark, d):
    g = linalg.gram_arrow(initial_factor(wl.purchase3(spark, d), 0, 2))
    return spark.createDataFrame([(r, s, float(g[r, s])) for r in range(2) for s in range(2)], "r int, s int, g double")


@query("normalize_purchase3_m1", f"{O.tensor('purchase3')}, f AS ({_FACTOR[1]}) SELECT idx, {O.r6('a0 / l0')} AS a0, {O.r6('a1 / l1')} AS a1 FROM f, (SELECT sqrt(sum(a0 * a0)) AS l0, sqrt(sum(a1 * a1)) AS l1 FROM f)")
def _(spark, d):
    a, _ = linalg.normalize(initial_factor(wl.purchase3(spark, d), 1, 2))
    return a.select("idx", r6(F.col("a0")).alias("a0"), r6(F.col("a1")).alias("a1"))


@query("normalize_max_purchase3_m1", f"{O.tensor('purchase3')}, f AS ({_FACTOR[1]}) SELECT idx, {O.r6('a0 / l0')} AS a0, {O.r6('a1 / l1')} AS a1 FROM f, (SELECT greatest(1, max(abs(a0))) AS l0, greatest(1, max(abs(a1))) AS l1 FROM f)")
def _(spark, d):
    a, _ = linalg.normalize(initial_factor(wl.purchase3(spark, d), 1, 2), "max")
    return a.select("idx", r6(F.col("a0")).alias("a0"), r6(F.col("a1")).alias("a1"))


@query("solve_rows_brand3_m0", f"SELECT idx, 2 * m0 - m1 AS a0, 0.5 * m0 + 3 * m1 AS a1 FROM ({O.mttkrp('brand3', 0)})")
def _(spark, d):
    import numpy as np

    st = wl.brand3(spark, d)
    return linalg.solve_rows(mttkrp.mttkrp_coo(st, initial_factors(st, 2), 0, "auto"), np.array([[2.0, 0.5], [-1.0, 3.0]]))


# ---- ALS ----


def _als(method: str, name: str, sweeps: int = 1):
    def run(spark, d):
        model = cp_als(wl.BUILDERS[name](spark, d), 2, max_iter=sweeps, method=method, partitions=8 if method == "fused" else None)
        row = (float(model.lam[0]), float(model.lam[1]), float(model.fit))
        return spark.createDataFrame([row], "lambda0 double, lambda1 double, fit double").select(*[r6(F.col(c)).alias(c) for c in ("lambda0", "lambda1", "fit")])

    return run


for _t, _ks in {"purchase3": ("coo", "queue", "fused", "unfold", "broadcast"), "brand3": ("coo", "queue", "fused", "unfold", "naive", "auto"), "events4": ("coo", "queue", "fused", "auto"), "star5": ("coo", "queue", "fused"), "purchase4": ("coo", "queue", "fused"), "synth3": ("coo", "queue", "fused", "unfold")}.items():
    for _k in _ks:
        QUERIES[f"als_sweep_{_k}_{_t}"] = _als(_k, _t)
        SQL[f"als_sweep_{_k}_{_t}"] = O.sweep(_t)


@query("als_factors_brand3", O.sweep("brand3", "factors"))
def _(spark, d):
    model = cp_als(wl.brand3(spark, d), 2, max_iter=1, method="fused", partitions=8)
    rows = [f.select(F.lit(m).alias("mode"), "idx", r6(F.col("a0")).alias("a0"), r6(F.col("a1")).alias("a1")) for m, f in enumerate(model.factors)]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@query("als_history_brand3", f"SELECT sweep, round(lambda0, 3) + 0.0 AS lambda0, round(lambda1, 3) + 0.0 AS lambda1, round(fit, 5) + 0.0 AS fit FROM ({O.sweep('brand3', 'history', 5)})")
def _(spark, d):
    """Fit and norms sweep by sweep."""
    model = cp_als(wl.brand3(spark, d), 2, max_iter=5, method="auto")
    return spark.createDataFrame([(h["sweep"], round(h["lam"][0], 3), round(h["lam"][1], 3), round(h["fit"], 5)) for h in model.history], "sweep int, lambda0 double, lambda1 double, fit double")


for _k, _t in (("queue", "brand3"), ("fused", "brand3"), ("spread", "events4"), ("plan", "purchase3")):

    @query(f"als_two_sweeps_{_k}_{_t}", f"SELECT round(lambda0, 3) + 0.0 AS lambda0, round(lambda1, 3) + 0.0 AS lambda1, round(fit, 5) + 0.0 AS fit FROM ({O.sweep(_t, sweeps=2)})")
    def _(spark, d, k=_k, t=_t):
        """A queue that lives on into the second sweep and is cut to files between them; hot indices spread; the planner's choice."""
        model = cp_als(wl.BUILDERS[t](spark, d), 2, max_iter=2, method="fused" if k == "spread" else k, partitions=8 if k in ("fused", "spread") else None, cut_every=1, spread=k == "spread")
        return spark.createDataFrame([(round(float(model.lam[0]), 3), round(float(model.lam[1]), 3), round(float(model.fit), 5))], "lambda0 double, lambda1 double, fit double")


for _k in ("coo", "queue", "fused", "unfold", "auto"):

    @query(f"als_planted_recovery_{_k}", f"SELECT sweep, round(fit, 5) + 0.0 AS fit FROM ({O.sweep('planted', 'history', 6)})")
    def _(spark, d, k=_k):
        """Fit of a planted array of rank 2, sweep by sweep."""
        model = cp_als(wl.planted(spark), 2, max_iter=6, method=k, partitions=8 if k == "fused" else None)
        return spark.createDataFrame([(h["sweep"], round(h["fit"], 5)) for h in model.history], "sweep int, fit double")


# The model after the start, lambda = 1: what reconstruct and residual say of the modular factors.
_START = f"{O.tensor('brand3')}, e AS (SELECT *, " + " + ".join(" * ".join(O.number(m, r, f"i{m}") for m in range(3)) for r in range(2)) + " AS estimate FROM t)"


def _start_model(spark, d):
    import numpy as np

    st = wl.brand3(spark, d)
    return st, CPModel(st.spec, np.ones(2), initial_factors(st, 2))


@query("reconstruct_brand3", f"{_START} SELECT i0, i1, i2, x, estimate FROM e")
def _(spark, d):
    st, model = _start_model(spark, d)
    return model.reconstruct(st.df)


_ALL = f"{O.tensor('brand3')}, e AS (SELECT coalesce(x, 0) AS x, " + " + ".join(" * ".join(O.number(m, r, f"i{m}") for m in range(3)) for r in range(2)) + " AS estimate FROM (SELECT * FROM (SELECT DISTINCT i0 FROM t), (SELECT DISTINCT i1 FROM t), (SELECT DISTINCT i2 FROM t)) LEFT JOIN t USING (i0, i1, i2))"


@query("residual_brand3", f"{_ALL} SELECT {O.r6('sqrt(sum((x - estimate) * (x - estimate)))')} AS residual, {O.r6('1 - sqrt(sum((x - estimate) * (x - estimate))) / sqrt(sum(x * x))')} AS fit FROM e")
def _(spark, d):
    from cellweave.operators.model import fit

    st, model = _start_model(spark, d)
    return spark.createDataFrame([(model.residual_norm(st), fit(st, model))], "residual double, fit double").select(r6(F.col("residual")).alias("residual"), r6(F.col("fit")).alias("fit"))


_LONG = "SELECT mode, r, idx, a FROM (" + " UNION ALL ".join(f"SELECT {m} AS mode, {r} AS r, idx, a{r} AS a FROM ({_FACTOR[m]})" for m in range(3) for r in range(2)) + ")"


@query("top_rows_purchase3", f"{O.tensor('purchase3')}, l AS ({_LONG}) SELECT mode, r, CAST(place AS INTEGER) AS place, idx, a FROM (SELECT *, row_number() OVER (PARTITION BY mode, r ORDER BY abs(a) DESC, idx) AS place FROM l) WHERE place <= 5")
def _(spark, d):
    import numpy as np

    st = wl.purchase3(spark, d)
    return CPModel(st.spec, np.ones(2), initial_factors(st, 2)).top_k_per_component(5)


@query("rank_windows_purchase3_m2", f"{O.tensor('purchase3')}, f AS ({_FACTOR[2]}) SELECT idx, a0, rank() OVER (ORDER BY a0 DESC) AS rank, dense_rank() OVER (ORDER BY a0 DESC) AS dense, ntile(4) OVER (ORDER BY a0 DESC, idx) AS quarter FROM f")
def _(spark, d):
    f = initial_factor(wl.purchase3(spark, d), 2, 2)
    w = W.orderBy(F.desc("a0"))
    return f.select("idx", "a0", F.rank().over(w).cast("bigint").alias("rank"), F.dense_rank().over(w).cast("bigint").alias("dense"), F.ntile(4).over(W.orderBy(F.desc("a0"), "idx")).cast("bigint").alias("quarter"))


# ---- measures ----

for _t in ("purchase3", "purchase4", "star5", "brand3", "events4", "trigram3", "token3", "synth3"):
    _n = O.ORDER[_t]
    QUERIES[f"tensor_stats_{_t}"] = lambda spark, d, t=_t: wl.BUILDERS[t](spark, d).stats()
    SQL[f"tensor_stats_{_t}"] = f"{O.tensor(_t)} SELECT count(*) AS nnz, sum(x * x) AS norm2, " + ", ".join(f"max(i{k}) + 1 AS extent{k}, count(DISTINCT i{k}) AS seen{k}" for k in range(_n)) + ", count(*) / (" + " * ".join(f"CAST(max(i{k}) + 1 AS DOUBLE)" for k in range(_n)) + ") AS density FROM t"
    QUERIES[f"skew_{_t}_m0"] = lambda spark, d, t=_t: wl.BUILDERS[t](spark, d).skew_report(0)
    SQL[f"skew_{_t}_m0"] = f"{O.tensor(_t)} SELECT count(*) AS indices, avg(g) AS mean_degree, CAST(quantile_cont(g, 0.5) AS DOUBLE) AS median_degree, CAST(quantile_cont(g, 0.99) AS DOUBLE) AS p99_degree, max(g) AS max_degree, max(g) / sum(g) AS hot_share FROM (SELECT i0, count(*) AS g FROM t GROUP BY 1)"



@query("approximate_extents_purchase3", "SELECT true AS near0, true AS near1, true AS near2")
def _(spark, d):
    """Whether each approximate count of indices is within four standard errors of the exact one."""
    st = wl.purchase3(spark, d)
    exact = st.stats().select(*[F.col(f"seen{k}").alias(f"exact{k}") for k in range(3)])
    both = st.approximate_extents(0.02).join(F.broadcast(exact))  # one row each
    return both.select(*[(F.abs(F.col(f"seen{k}") - F.col(f"exact{k}")) <= 0.08 * F.col(f"exact{k}") + 1).alias(f"near{k}") for k in range(3)])


QUERIES["degrees_purchase3_m2"] = lambda spark, d: wl.purchase3(spark, d).degrees("supplier")
SQL["degrees_purchase3_m2"] = f"{O.tensor('purchase3')} SELECT i2 AS idx, count(*) AS degree, sum(x) AS total FROM t GROUP BY 1"
QUERIES["marginals_brand3"] = lambda spark, d: wl.brand3(spark, d).marginals((0,), (1,), (2,), (0, 2), ())
SQL["marginals_brand3"] = f"{O.tensor('brand3')} SELECT i0, i1, i2, sum(x) AS total, count(*) AS cells FROM t GROUP BY GROUPING SETS ((i0), (i1), (i2), (i0, i2), ())"
QUERIES["cube_events4"] = lambda spark, d: wl.events4(spark, d).df.cube("i1", "i2").agg(F.sum("x").alias("total"), F.count("*").alias("cells"))
SQL["cube_events4"] = f"{O.tensor('events4')} SELECT i1, i2, sum(x) AS total, count(*) AS cells FROM t GROUP BY CUBE (i1, i2)"
QUERIES["rollup_star5"] = lambda spark, d: wl.star5(spark, d).df.rollup("i0", "i4").agg(F.sum("x").alias("total"), F.count("*").alias("cells"))
SQL["rollup_star5"] = f"{O.tensor('star5')} SELECT i0, i4, sum(x) AS total, count(*) AS cells FROM t GROUP BY ROLLUP (i0, i4)"


@query("cost_table", f"{O.tensor('purchase3')}, s AS (SELECT count(*) AS n FROM t) SELECT 'unfold' AS method, n * 10 AS flops, (SELECT max(greatest(p.e, q.e)) FROM (SELECT max(p_partkey) + 1 AS e FROM part) p, (SELECT max(s_suppkey) + 1 AS e FROM supplier) q) + n AS intermediate, CAST(4 AS BIGINT) AS shuffles FROM s UNION ALL SELECT 'coo', n * 6, n * 2, 3 FROM s UNION ALL SELECT 'queue', n * 6, n * 4, 2 FROM s")
def _(spark, d):
    st = wl.purchase3(spark, d)
    return cost.cost_table(spark, st.df.count(), 2, tuple(st.spec.extents))


def _cost_sql(name: str) -> str:
    n = O.ORDER[name]
    return f"SELECT '{name}' AS array, method, c * {n * 2} AS flops, c * f AS intermediate, s AS shuffles FROM ({O.tensor(name)} SELECT count(*) AS c FROM t), (VALUES ('coo', 2, CAST({n} AS BIGINT)), ('queue', {2 * (n - 1)}, 2), ('fused', {2 * (n - 1)}, 1)) v(method, f, s)"


@query("cost_by_order", " UNION ALL ".join(_cost_sql(t) for t in ("purchase3", "purchase4", "star5", "events4")))
def _(spark, d):
    """The formulas of one MTTKRP at rank 2 for arrays of order 3, 4 and 5."""
    rows = []
    for t in ("purchase3", "purchase4", "star5", "events4"):
        st = wl.BUILDERS[t](spark, d)
        n = st.df.count()
        rows += [(t, k, c.flops, c.intermediate, c.shuffles) for k in ("coo", "queue", "fused") for c in [cost.paper_cost(k, st.order, n, 2, tuple(st.spec.extents))]]
    return spark.createDataFrame(rows, "array string, method string, flops bigint, intermediate bigint, shuffles bigint")


@query("sweep_cost", f"{O.tensor('purchase4')}, s AS (SELECT count(*) AS n FROM t) SELECT 'coo' AS method, CAST(16 AS BIGINT) AS shuffles, CAST(0 AS BIGINT) AS startup, n * 32 AS communication FROM s UNION ALL SELECT 'queue', 8, 4, n * 24 FROM s UNION ALL SELECT 'fused', 4, 4, n * 24 FROM s")
def _(spark, d):
    n = wl.purchase4(spark, d).df.count()
    rows = [(k, c.shuffles, c.startup_shuffles, c.communication) for k in ("coo", "queue", "fused") for c in [cost.sweep_cost(k, 4, n, 2)]]
    return spark.createDataFrame(rows, "method string, shuffles bigint, startup bigint, communication bigint")


_BY_ORDER = {3: "purchase3", 4: "purchase4", 5: "star5"}
_CELLS = " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS n, ({O.tensor(t)} SELECT count(*) FROM t) AS cells" for n, t in _BY_ORDER.items())


def _cells_by_order(spark, d) -> DataFrame:
    """modes, cells: of the purchases as arrays of three, four and five modes."""
    parts = [wl.BUILDERS[t](spark, d).df.agg(F.count("*").alias("cells")).select(F.lit(n).alias("modes"), "cells") for n, t in _BY_ORDER.items()]
    return parts[0].union(parts[1]).union(parts[2])


@query("predicted_saving", f"SELECT n AS modes, cells, n * n * cells * 2 AS coo, n * (n - 1) * cells * 2 AS queue, {O.r6('1.0 / n')} AS saving FROM ({_CELLS})")
def _(spark, d):
    """Numbers that a sweep of rank 2 ships, by joins and by the queue, and the share that is saved."""
    saving = F.create_map(*[F.lit(x) for n in _BY_ORDER for x in (n, cost.predicted_saving(n))])
    sweep = lambda k: F.create_map(*[F.lit(x) for n in _BY_ORDER for x in (n, cost.sweep_cost(k, n, 1, 2).communication)])
    n, cells = F.col("modes"), F.col("cells")
    return _cells_by_order(spark, d).select("modes", "cells", (sweep("coo")[n] * cells).alias("coo"), (sweep("queue")[n] * cells).alias("queue"), r6(saving[n]).alias("saving"))


@query("word_model", f"SELECT n AS modes, r AS rank, cells, (n * (n + 1) // 2 + 1 + (n - 1) * r) * cells AS coo, (n + 2 + (n - 1) * r) * cells AS queue, (n + 1 + (n - 1) * r) * cells AS fused FROM ({_CELLS}), (VALUES (2), (4), (8), (16)) b(r)")
def _(spark, d):
    """8-byte words of array rows that one MTTKRP of the purchases ships."""
    words = lambda k, r: F.create_map(*[F.lit(x) for n in _BY_ORDER for x in (n, cost.words_per_nonzero(k, n, r))])[F.col("modes")]
    of = lambda r: F.struct(F.lit(r).alias("rank"), *[(words(k, r) * F.col("cells")).alias(k) for k in ("coo", "queue", "fused")])
    each = _cells_by_order(spark, d).select("modes", "cells", F.explode(F.array(*[of(r) for r in (2, 4, 8, 16)])).alias("m"))
    return each.select("modes", "m.rank", "cells", "m.coo", "m.queue", "m.fused")


@query("exchanges_by_method", "SELECT * FROM (VALUES ('broadcast', 1), ('coo', 3), ('fused', 1), ('queue', 2), ('unfold', 4)) v(method, shuffles)")
def _(spark, d):
    """Tensor-sized exchanges of one steady-state MTTKRP of order 3, counted in the plans."""
    from cellweave.plans.metrics import tensor_exchanges

    st = wl.synth3(spark, d)
    st.df = st.df.persist()
    f = [x.persist() for x in initial_factors(st, 2)]
    q = row_queue.queue_init(st, f, 0).swap()
    fq = row_queue.queue_init(st, f, 0, partitions=8).swap()
    plans = {"coo": mttkrp.mttkrp_coo(st, f, 0), "queue": row_queue.mttkrp_queue(q, f[0], 1)[0], "fused": row_queue.mttkrp_queue(fq, f[0], 1)[0], "broadcast": mttkrp.mttkrp_coo(st, f, 0, "broadcast")}
    plans["unfold"] = mttkrp.mttkrp_unfold(st, f, 0)
    return spark.createDataFrame(sorted((k, tensor_exchanges(p)) for k, p in plans.items()), "method string, shuffles int")


# ---- parts, shapes, joins of arrays ----

T3, T4, D3 = O.tensor("purchase3"), O.tensor("purchase4"), O.tensor("brand3")
QUERIES["slice_purchase3"] = lambda spark, d: wide(wl.purchase3(spark, d).slice_(supplier=3))
SQL["slice_purchase3"] = f"{T3} SELECT * FROM t WHERE i2 = 3"
QUERIES["range_purchase4"] = lambda spark, d: wide(wl.purchase4(spark, d).within("day", 100, 200))
SQL["range_purchase4"] = f"{T4} SELECT * FROM t WHERE i3 >= 100 AND i3 < 200"
QUERIES["where_purchase3"] = lambda spark, d: wide(wl.purchase3(spark, d).where("x >= 40"))
SQL["where_purchase3"] = f"{T3} SELECT * FROM t WHERE x >= 40"
QUERIES["drop_mode_purchase4"] = lambda spark, d: wide(wl.purchase4(spark, d).drop_mode("day"))
SQL["drop_mode_purchase4"] = f"{T3} SELECT * FROM t"
QUERIES["drop_mode_keep_purchase4"] = lambda spark, d: wl.purchase4(spark, d).drop_mode("day", "keep").df.agg(F.count("*").alias("n"), F.sum("x").alias("total"))
SQL["drop_mode_keep_purchase4"] = f"{T4} SELECT count(*) AS n, sum(x) AS total FROM t"
QUERIES["permute_purchase3"] = lambda spark, d: wide(wl.purchase3(spark, d).permuted([2, 0, 1]))
SQL["permute_purchase3"] = f"{T3} SELECT i2 AS i0, i0 AS i1, i1 AS i2, x FROM t"
QUERIES["semi_restrict_purchase3"] = lambda spark, d: wide(wl.purchase3(spark, d).restrict("part", load_table(spark, d, "part", ["p_partkey"], "p_size < 10").select(F.col("p_partkey").alias("idx"))))
SQL["semi_restrict_purchase3"] = f"{T3} SELECT * FROM t WHERE i1 IN (SELECT p_partkey FROM part WHERE p_size < 10)"
QUERIES["empty_slices_purchase4_day"] = lambda spark, d: wl.purchase4(spark, d).empty_slices("day", spark.range(wl.DAYS).withColumnRenamed("id", "idx"))
SQL["empty_slices_purchase4_day"] = f"{T4} SELECT range AS idx FROM range(2405) WHERE range NOT IN (SELECT i3 FROM t)"
QUERIES["densify_purchase4_m3"] = lambda spark, d: mttkrp.densify(mttkrp.mttkrp_coo(st := wl.purchase4(spark, d), initial_factors(st, 2), 3, "auto"), spark.range(wl.DAYS).withColumnRenamed("id", "idx"))
SQL["densify_purchase4_m3"] = f"SELECT range AS idx, coalesce(m0, 0) AS m0, coalesce(m1, 0) AS m1 FROM range(2405) LEFT JOIN ({O.mttkrp('purchase4', 3)}) m ON range = m.idx"


def _two(spark, d):
    st = wl.brand3(spark, d)
    return st.where("i2 < 3"), st.where("i2 >= 2")


_A, _B = "(SELECT * FROM t WHERE i2 < 3)", "(SELECT * FROM t WHERE i2 >= 2)"
_FULL = f"{D3} SELECT i0, i1, i2, coalesce(a.x, 0) {{}} coalesce(b.x, 0) AS x FROM {_A} a FULL JOIN {_B} b USING (i0, i1, i2) WHERE coalesce(a.x, 0) {{}} coalesce(b.x, 0) <> 0"
QUERIES["t_add_brand3"] = lambda spark, d: wide((ab := _two(spark, d))[0].add(ab[1]))
SQL["t_add_brand3"] = _FULL.format("+", "+")
QUERIES["t_subtract_brand3"] = lambda spark, d: wide((ab := _two(spark, d))[0].subtract(ab[1]))
SQL["t_subtract_brand3"] = _FULL.format("-", "-")
QUERIES["t_hadamard_brand3"] = lambda spark, d: wide((ab := _two(spark, d))[0].hadamard(ab[1]))
SQL["t_hadamard_brand3"] = f"{D3} SELECT i0, i1, i2, a.x * b.x AS x FROM {_A} a JOIN {_B} b USING (i0, i1, i2)"
QUERIES["t_inner_brand3"] = lambda spark, d: (ab := _two(spark, d))[0].inner(ab[1])
SQL["t_inner_brand3"] = f"{D3} SELECT sum(a.x * b.x) AS inner_product FROM {_A} a JOIN {_B} b USING (i0, i1, i2)"


def _years(spark, d):
    st = wl.purchase4(spark, d)
    return st.within("day", 0, 365), st.within("day", 365, 730)


QUERIES["append_purchase4"] = lambda spark, d: wide((ab := _years(spark, d))[0].append(ab[1]))
SQL["append_purchase4"] = f"{T4} SELECT * FROM t WHERE i3 < 730"
QUERIES["support_diff_purchase4"] = lambda spark, d: (ab := _years(spark, d))[0].support_difference(ab[1], "customer")
SQL["support_diff_purchase4"] = f"{T4} SELECT i0 AS idx FROM t WHERE i3 < 365 EXCEPT SELECT i0 FROM t WHERE i3 >= 365 AND i3 < 730"
QUERIES["support_common_purchase4"] = lambda spark, d: (ab := _years(spark, d))[0].support_common(ab[1], "customer")
SQL["support_common_purchase4"] = f"{T4} SELECT i0 AS idx FROM t WHERE i3 < 365 INTERSECT SELECT i0 FROM t WHERE i3 >= 365 AND i3 < 730"
QUERIES["top_entries_purchase3"] = lambda spark, d: wl.purchase3(spark, d).top_entries(100)
SQL["top_entries_purchase3"] = f"{T3} SELECT * FROM t ORDER BY x DESC, i0, i1, i2 LIMIT 100"
QUERIES["sorted_purchase3"] = lambda spark, d: wide(wl.purchase3(spark, d)).orderBy(F.desc("x"), "i0", "i1", "i2")
SQL["sorted_purchase3"] = f"{T3} SELECT * FROM t ORDER BY x DESC, i0, i1, i2"
QUERIES["faults_purchase3"] = lambda spark, d: SparseTensor.build(wl.purchases(spark, d), {"customer": F.nullif(F.col("o_custkey"), F.lit(7)), "part": F.col("l_partkey") - 5, "supplier": F.col("l_suppkey")}, F.col("l_quantity"), "keep").faults().groupBy("reason").agg(F.count("*").alias("n"))
SQL["faults_purchase3"] = f"SELECT CASE WHEN o_custkey = 7 THEN 'i0 null' ELSE 'i1 negative' END AS reason, count(*) AS n FROM {O.BUY} WHERE o_custkey = 7 OR l_partkey < 5 GROUP BY 1"


@query("coalesce_duplicates", f"SELECT o_custkey AS i0, l_partkey AS i1, sum(l_quantity - 25) AS x FROM {O.BUY} GROUP BY 1, 2 HAVING sum(l_quantity - 25) <> 0")
def _(spark, d):
    return wide(SparseTensor.build(wl.purchases(spark, d), {"customer": F.col("o_custkey"), "part": F.col("l_partkey")}, F.col("l_quantity") - 25))


@query("decimal_values", "SELECT l_suppkey AS i0, CAST(sum(CAST(l_extendedprice AS DECIMAL(38,6))) AS DOUBLE) AS x FROM lineitem GROUP BY 1")
def _(spark, d):
    st = SparseTensor.build(load_table(spark, d, "lineitem", ["l_suppkey", "l_extendedprice"]), {"supplier": F.col("l_suppkey")}, F.col("l_extendedprice"), value_type="decimal(38,6)")
    return st.df.select("i0", F.col("x").cast("double").alias("x"))


# ---- scans, encoders, functions ----

QUERIES["scan_lineitem"] = lambda spark, d: load_table(spark, d, "lineitem", ["l_orderkey", "l_quantity"], "l_quantity > 45")
SQL["scan_lineitem"] = "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45"
QUERIES["encode_words"] = lambda spark, d: wl.word_dictionary(spark, d)
SQL["encode_words"] = "SELECT row_number() OVER (ORDER BY value) - 1 AS idx, value FROM (SELECT DISTINCT unnest(string_split(text, ' ')) AS value FROM documents)"
QUERIES["encode_brands"] = lambda spark, d: encode.dictionary(load_table(spark, d, "part", ["p_brand"]), "p_brand", 4)
SQL["encode_brands"] = "SELECT row_number() OVER (ORDER BY value) - 1 AS idx, value FROM (SELECT DISTINCT p_brand AS value FROM part)"
QUERIES["encode_dates"] = lambda spark, d: encode.dictionary(load_table(spark, d, "orders").select(F.unix_date(F.to_date("o_orderdate")).cast("bigint").alias("day")), "day", 16)
SQL["encode_dates"] = "SELECT row_number() OVER (ORDER BY value) - 1 AS idx, value FROM (SELECT DISTINCT CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS value FROM orders)"
QUERIES["decode_tokens"] = lambda spark, d: encode.decode(wl.token3(spark, d).degrees("token"), encode.dictionary(wl.tokens(spark, d), "token"))
SQL["decode_tokens"] = f"WITH {O.BEFORE['token3']} n AS (SELECT source, lang, token, CAST(count(*) AS DOUBLE) AS c FROM tok GROUP BY ALL) SELECT dense_rank() OVER (ORDER BY token) - 1 AS idx, count(*) AS degree, sum(c) AS total, token AS value FROM n GROUP BY token"
QUERIES["consecutive_words"] = lambda spark, d: wl.words_in_order(spark, d).groupBy("w1", "w2", "w3").agg(F.count("*").alias("n"))
SQL["consecutive_words"] = "SELECT w1, w2, w3, count(*) AS n FROM (SELECT word AS w1, lead(word, 1) OVER (PARTITION BY doc_id ORDER BY pos) AS w2, lead(word, 2) OVER (PARTITION BY doc_id ORDER BY pos) AS w3 FROM (SELECT doc_id, unnest(string_split(text, ' ')) AS word, generate_subscripts(string_split(text, ' '), 1) AS pos FROM documents)) WHERE w3 IS NOT NULL GROUP BY ALL"


@query("range_bin_orders", "SELECT idx, count(*) AS n FROM orders JOIN (SELECT range AS idx, DATE '1995-01-01' + CAST(range * 100 AS INTEGER) AS low, DATE '1995-01-01' + CAST(range * 100 + 100 AS INTEGER) AS high FROM range(25)) ON o_orderdate >= low AND o_orderdate < high GROUP BY 1")
def _(spark, d):
    start = F.lit("1995-01-01").cast("date")
    edges = spark.range(25).select(F.col("id").alias("idx"), F.date_add(start, (F.col("id") * 100).cast("int")).cast("timestamp_ntz").alias("low"), F.date_add(start, (F.col("id") * 100 + 100).cast("int")).cast("timestamp_ntz").alias("high"))
    return encode.bin_time(load_table(spark, d, "orders", ["o_orderdate"]), "o_orderdate", edges).groupBy("idx").agg(F.count("*").alias("n"))


@query("asof_events", "WITH p AS (SELECT user_id, ts, value AS price FROM events WHERE event_type = 'purchase'), e AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'click') SELECT e.event_id, p.price FROM e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts")
def _(spark, d):
    ev = load_table(spark, d, "events")
    clicks = ev.where("event_type = 'click'").select("event_id", "user_id", "ts")
    prices = ev.where("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("price"))
    return encode.as_of(clicks, prices, "user_id", "ts", "price").select("event_id", "price")


@query("smooth_month_factor", "WITH f AS (SELECT CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS idx, CAST(count(*) AS DOUBLE) AS a0 FROM orders GROUP BY 1) SELECT idx, avg(a0) OVER (ORDER BY idx ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS avg0, sum(a0) OVER (ORDER BY idx) AS run0 FROM f")
def _(spark, d):
    months = load_table(spark, d, "orders", ["o_orderdate"]).groupBy(encode.month_index(F.col("o_orderdate")).alias("idx")).agg(F.count("*").cast("double").alias("a0"))
    return smooth_factor(months)


QUERIES["attach_shuffle_purchase3"] = lambda spark, d: mttkrp.attach((st := wl.purchase3(spark, d)).df, initial_factor(st, 1, 2), 1, "b").select("i0", "i1", "i2", "x", "b0", "b1")
QUERIES["attach_hash_purchase3"] = lambda spark, d: mttkrp.attach((st := wl.purchase3(spark, d)).df, initial_factor(st, 1, 2), 1, "b", how="shuffle_hash").select("i0", "i1", "i2", "x", "b0", "b1")
QUERIES["attach_broadcast_purchase3"] = lambda spark, d: mttkrp.attach((st := wl.purchase3(spark, d)).df, initial_factor(st, 1, 2), 1, "b", True).select("i0", "i1", "i2", "x", "b0", "b1")
QUERIES["attach_salted_purchase3"] = lambda spark, d: mttkrp.salted((st := wl.purchase3(spark, d)).df, initial_factor(st, 1, 2), 1, 4, "b").select("i0", "i1", "i2", "x", "b0", "b1")
for _k in ("shuffle", "hash", "broadcast", "salted"):
    SQL[f"attach_{_k}_purchase3"] = f"{T3} SELECT i0, i1, i2, x, {O.number(1, 0, 'i1')} AS b0, {O.number(1, 1, 'i1')} AS b1 FROM t"


@query("factor_as_map", f"{_B3} SELECT idx, (CASE WHEN a0 > 5 THEN 1 ELSE 0 END) + (CASE WHEN a1 > 5 THEN 1 ELSE 0 END) AS n, CASE WHEN a0 > 5 THEN a0 END AS first FROM ({_P(0)})")
def _(spark, d):
    m = kernels.factor_as_map(*_small_factors(spark, d, 0), 5.0)
    return m.select("idx", F.size(F.map_keys("row")).alias("n"), F.try_element_at("row", F.lit(0)).alias("first"))


@query("string_functions", "SELECT p_partkey, lower(p_type) AS kind, CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS BIGINT) AS brand, replace(p_name, ' ', '_') AS name, substring(p_type, 1, 3) AS head, length(p_name) AS n FROM part")
def _(spark, d):
    return load_table(spark, d, "part").select("p_partkey", F.lower("p_type").alias("kind"), F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("bigint").alias("brand"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("name"), F.substring("p_type", 1, 3).alias("head"), F.char_length("p_name").cast("bigint").alias("n"))


@query("date_functions", f"SELECT o_orderkey, CAST({O.DAY} AS BIGINT) AS day, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS month, CAST(date_trunc('month', o_orderdate) AS DATE) AS first FROM orders")
def _(spark, d):
    o = F.col("o_orderdate")
    return load_table(spark, d, "orders").select("o_orderkey", encode.day_index(o).alias("day"), encode.month_index(o).alias("month"), F.trunc(o.cast("date"), "month").alias("first"))


@query("math_functions", f"{T3} SELECT i0, i1, i2, {O.r6('sqrt(x)')} AS root, abs(x - 25) AS off, i0 % 7 AS part, {O.r6('x / nullif(i2, 0)')} AS ratio, pow(x, 2) AS square FROM t")
def _(spark, d):
    return wl.purchase3(spark, d).df.select("i0", "i1", "i2", r6(F.sqrt("x")).alias("root"), F.abs(F.col("x") - 25).alias("off"), F.pmod("i0", F.lit(7)).alias("part"), r6(F.try_divide(F.col("x"), F.col("i2"))).alias("ratio"), F.pow("x", F.lit(2)).alias("square"))


@query("array_functions", "SELECT vec_id, list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE))) AS head, len(embedding) AS n, CAST(embedding[-1] AS DOUBLE) AS last FROM embeddings")
def _(spark, d):
    e = load_table(spark, d, "embeddings")
    return e.select("vec_id", F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda a, x: a + x.cast("double")).alias("head"), F.size("embedding").cast("bigint").alias("n"), F.element_at("embedding", -1).cast("double").alias("last"))


@query("json_functions", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    return load_table(spark, d, "events", ["props"]).select(F.from_json("props", "k bigint")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n"))


# ---- Python functions ----


@query("udf_dot", f"{_B3} SELECT b.idx, b.a0 * c.a0 + b.a1 * c.a1 AS dot FROM ({_P(0)}) b JOIN ({_P(1)}) c USING (idx)")
def _(spark, d):
    b, c = _small_factors(spark, d, 0, 1)
    b, c = kernels.as_array(b, "v"), kernels.as_array(c, "w")
    return b.join(c, "idx").select("idx", dot_udf("v", "w").alias("dot"))


@query("udtf_elements", f"{_B3} SELECT idx, 0 AS r, a0 AS a FROM ({_P(0)}) UNION ALL SELECT idx, 1, a1 FROM ({_P(0)})")
def _(spark, d):
    return elements(kernels.as_array(*_small_factors(spark, d, 0)))


@query("udaf_sums_purchase3", f"{T3} SELECT i2, sum(x) AS x FROM t GROUP BY 1")
def _(spark, d):
    return partition_sums(wl.purchase3(spark, d).df, "i2", "x")


@query("vector_sums_embeddings", "SELECT CAST(label AS BIGINT) AS label, round(sum(CAST(embedding[1] AS DOUBLE)), 6) + 0.0 AS m0, round(sum(CAST(embedding[2] AS DOUBLE)), 6) + 0.0 AS m1 FROM embeddings GROUP BY 1")
def _(spark, d):
    e = load_table(spark, d, "embeddings").select(F.col("label").cast("bigint").alias("label"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    return linalg.sum_vectors(e, "label", "v", 2).select("label", r6(F.col("m0")).alias("m0"), r6(F.col("m1")).alias("m1"))


# ---- files ----


def _round_trip(fmt: str):
    def run(spark, d):
        st = wl.brand3(spark, d)
        path = own_folder(spark, fmt)
        if fmt == "tns":
            tensor_io.write_tns(st, path)
            return wide(tensor_io.read_tns(spark, path, st.spec))
        tensor_io.save(st, path, fmt, cluster_by=0)
        return wide(tensor_io.load(spark, path, st.spec, fmt))

    return run


for _f in ("tns", *tensor_io.FORMATS):
    QUERIES[f"round_trip_{_f}"] = _round_trip(_f)
    SQL[f"round_trip_{_f}"] = f"{D3} SELECT * FROM t"


@query("round_trip_bucketed", f"{D3} SELECT i0 AS idx, sum(x) AS total FROM t GROUP BY 1")
def _(spark, d):
    name = f"cells_{uuid.uuid4().hex}"
    return tensor_io.save_bucketed(wl.brand3(spark, d), 0, 4, name).groupBy(F.col("i0").alias("idx")).agg(F.sum("x").alias("total"))


@query("round_trip_model", f"{D3} SELECT 0 AS mode, idx, a0, a1 FROM ({_FACTOR[0]}) UNION ALL SELECT 1, idx, a0, a1 FROM ({_FACTOR[1]}) UNION ALL SELECT 2, idx, a0, a1 FROM ({_FACTOR[2]})")
def _(spark, d):
    _, model = _start_model(spark, d)
    path = own_folder(spark, "model")
    model.save(path)
    rows = [f.select(F.lit(m).alias("mode"), "idx", "a0", "a1") for m, f in enumerate(CPModel.load(spark, path).factors)]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


# ---- streams ----

_DAYCELLS = "SELECT user_id AS i0, e.rank AS i1, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS i2, CAST(count(*) AS DOUBLE) AS x FROM events JOIN (SELECT event_type AS t, row_number() OVER (ORDER BY event_type) - 1 AS rank FROM (SELECT DISTINCT event_type FROM events)) e ON event_type = e.t GROUP BY ALL"


def _event_files(spark, d, by: str = "event_id % 5") -> str:
    """The events in five files, each out of order against the others."""
    path = own_folder(spark, "events")
    load_table(spark, d, "events").repartition(5, F.expr(by)).write.parquet(path)
    return path


@query("stream_tensor_events", _DAYCELLS)
def _(spark, d):
    types = wl.event_types(load_table(spark, d, "events"))
    stream = ts.cells_of(ts.event_stream(spark, _event_files(spark, d)), types)
    return ts.run_to_table(stream, own_folder(spark, "cells"), own_folder(spark, "stream"))


@query("stream_mttkrp_events", f"WITH t AS ({_DAYCELLS}) SELECT i0 AS idx, sum(x * {O.number(1, 0, 'i1')} * {O.number(2, 0, 'i2')}) AS m0, sum(x * {O.number(1, 1, 'i1')} * {O.number(2, 1, 'i2')}) AS m1 FROM t GROUP BY 1")
def _(spark, d):
    types = wl.event_types(load_table(spark, d, "events"))
    f = [spark.range(n).select(F.col("id").alias("idx"), modular(m, 0, F.col("id")).alias("a0"), modular(m, 1, F.col("id")).alias("a1")) for m, n in enumerate((1, len(types), 31))]
    stream = ts.stream_mttkrp(ts.event_stream(spark, _event_files(spark, d)), f, types)
    return ts.run_to_table(stream, own_folder(spark, "running"), own_folder(spark, "stream"))


@query("windowed_tensor_day", "SELECT user_id, event_type, time_bucket(INTERVAL 1 DAY, ts) AS start, CAST(count(*) AS DOUBLE) AS x, round(sum(value), 4) + 0.0 AS total FROM events GROUP BY ALL")
def _(spark, d):
    w = ts.window_tensor(events(spark, d), watermark=None)
    return w.select("user_id", "event_type", F.col("start").cast("timestamp_ntz").alias("start"), "x", (F.round("total", 4) + F.lit(0.0)).alias("total"))


@query("windowed_tensor_sliding", "SELECT event_type, CAST(start AS TIMESTAMP) AS start, CAST(count(*) AS DOUBLE) AS x FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start FROM events) GROUP BY ALL")
def _(spark, d):
    w = ts.window_tensor(events(spark, d), "1 day", "12 hours", None)
    return w.groupBy("event_type", F.col("start").cast("timestamp_ntz").alias("start")).agg(F.sum("x").alias("x"))


@query("session_tensor_events", "SELECT user_id, CAST(min(ts) AS TIMESTAMP) AS start, CAST(count(*) AS DOUBLE) AS x FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, d):
    s = ts.session_tensor(events(spark, d), "6 hours")
    return s.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "x")


@query("stream_watermark_late")
def _(spark, d):
    """Closed daily windows of a stream whose last file is all late: its rows are dropped once the watermark has passed."""
    stream = ts.window_tensor(ts.event_stream(spark, _event_files(spark, d, "cast(ts as date) < '2024-01-05'")), watermark="1 hour")
    return ts.run_to_parquet(stream, own_folder(spark, "closed"), own_folder(spark, "stream"))


@query("stream_warm_start_als")
def _(spark, d):
    """Fit after each micro-batch of a decomposition that starts from the one before."""
    types = wl.event_types(load_table(spark, d, "events"))
    raw = ts.event_stream(spark, _event_files(spark, d), files_per_batch=3)
    cells = raw.select(F.col("user_id").alias("i0"), encode.code(F.col("event_type"), types).cast("bigint").alias("i1"), encode.day_index(F.col("ts"), "2024-01-01").alias("i2"), F.lit(1.0).alias("x"))
    als = ts.warm_start(cells, ts.WarmStartALS(TensorSpec.of("user", "type", "day"), 2, sweeps=1), own_folder(spark, "stream"))
    return spark.createDataFrame(list(enumerate(als.fits)), "batch int, fit double")
