"""Kernels, queue, ALS and tensor operators against hand numbers, numpy and each other."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

import reference_cp as ref
from cellweave.functions import encode, kernels
from cellweave.operators import linalg, mttkrp, row_queue, unfolding
from cellweave.operators.als import Sweeper, cp_als, initial_factors, should_stop
from cellweave.operators.model import CPModel, congruence, fit
from cellweave.plans import cost, planner, sqlapi
from cellweave.plans.metrics import count_exchanges, tensor_exchanges
from cellweave.sources import tensor_io
from cellweave.sources import workloads as wl
from cellweave.storage import new_path
from cellweave.tensor import SparseTensor, TensorSpec, empty_tensor

# Fixed values of the worked example: cells, factors and all three results.
CELLS = [(0, 0, 0, 1.0), (0, 1, 1, 2.0), (1, 0, 1, 3.0), (2, 1, 0, 4.0)]
FACTORS = [[[1, 1], [2, 3], [1, 4]], [[1, 2], [3, 4]], [[5, 6], [7, 8]]]
RESULTS = [[[47, 76], [21, 48], [60, 96]], [[47, 78], [34, 112]], [[13, 66], [12, 26]]]
METHODS = ["coo", "coo_array", "salted", "broadcast", "auto", "queue", "queue_array", "advanced", "advanced_array", "fused", "unfold", "unfold_columns", "naive", "sql"]


def cells(spark, rows, order=3, extents=None):
    cols = [f"i{m} bigint" for m in range(order)] + ["x double"]
    return SparseTensor(spark.createDataFrame(rows, ", ".join(cols)), TensorSpec.of(*[f"m{m}" for m in range(order)], extents=extents))


def factor(spark, rows):
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rows)], "idx bigint, " + ", ".join(f"a{r} double" for r in range(len(rows[0]))))


def by(method, spark, st, f, mode):
    if method == "coo_array":
        return mttkrp.mttkrp_coo(st, f, mode, layout="array")
    if method == "salted":
        return mttkrp.mttkrp_coo(st, f, mode, salt=3)
    if method in ("coo", "broadcast", "auto"):
        return mttkrp.mttkrp_coo(st, f, mode, strategy={"coo": "shuffle"}.get(method, method))
    if method.startswith("queue"):
        return row_queue.queue_reduce(row_queue.queue_init(st, f, mode, "array" if method.endswith("array") else "wide"))
    if method.startswith("advanced") or method == "fused":
        q = row_queue.queue_init(st, f, row_queue.predecessor(mode, st.order), "array" if method.endswith("array") else "wide", 3 if method == "fused" else None)
        return row_queue.mttkrp_queue(q, f[q.key], mode)[0]
    if method == "unfold_columns":
        return mttkrp.mttkrp_unfold_by_column(st, f, mode)
    if method == "sql":
        return sqlapi.sql_mttkrp(spark, st, f, mode)
    return {"unfold": mttkrp.mttkrp_unfold, "naive": mttkrp.mttkrp_naive}[method](st, f, mode)


def rows(df):
    return {r["idx"]: [r[c] for c in df.columns if c != "idx"] for r in df.collect()}


@pytest.mark.parametrize("method", METHODS)
def test_worked_example(spark, method):
    st = cells(spark, CELLS, extents=(3, 2, 2))
    f = [factor(spark, x) for x in FACTORS]
    for mode in range(3):
        assert rows(by(method, spark, st, f, mode)) == {i: list(map(float, r)) for i, r in enumerate(RESULTS[mode])}


@pytest.mark.parametrize("order", [2, 4, 5])
def test_orders_against_numpy(spark, order):
    extents = (4, 3, 5, 2, 3)[:order]
    st = wl.synthetic(spark, extents, 40)
    x = np.zeros(extents)
    for r in st.df.collect():
        x[tuple(r[f"i{m}"] for m in range(order))] = r["x"]
    f = initial_factors(st, 3)
    dense = [ref.modular(m, e, 3) for m, e in enumerate(extents)]
    for mode in {0, order - 1}:
        truth = ref.mttkrp(x, dense, mode)
        for method in ("coo", "advanced", "fused", "naive"):
            for i, r in rows(by(method, spark, st, f, mode)).items():
                assert np.array_equal(truth[i], r)


def test_queue_holds_newest_rows_oldest_first(spark):
    st = cells(spark, CELLS, extents=(3, 2, 2))
    f = [factor(spark, x) for x in FACTORS]
    q = row_queue.queue_init(st, f, 0)
    assert q.slots == (1, 2)
    new = factor(spark, [[10, 10], [20, 20], [30, 30]])
    q = row_queue.queue_advance(q, new, 1)
    assert q.slots == (2, 0) and q.key == 1
    for r in q.df.collect():
        assert [r["q0_0"], r["q2_0"]] == [10.0 * (r["i0"] + 1), FACTORS[2][r["i2"]][0]]
    with pytest.raises(ValueError):
        row_queue.queue_advance(q, new, 0)


def test_exchanges(spark):
    st = wl.synthetic(spark, (500, 400, 300), 2000)
    st.df = st.df.persist()
    st.df.count()
    f = [x.persist() for x in initial_factors(st, 2)]
    assert tensor_exchanges(mttkrp.mttkrp_coo(st, f, 0)) == 3
    assert tensor_exchanges(mttkrp.mttkrp_coo(st, f, 0, "broadcast")) == 1
    q = row_queue.queue_init(st, f, 0).swap()
    assert tensor_exchanges(row_queue.mttkrp_queue(q, f[0], 1)[0]) == 2
    fused = row_queue.queue_init(st, f, 0, partitions=4).swap()
    assert count_exchanges(row_queue.queue_reduce(fused)) == 0
    assert tensor_exchanges(row_queue.mttkrp_queue(fused, f[0], 1)[0]) == 1
    for n in range(3):  # under the session's own settings, from the kernel that cp_als calls
        assert tensor_exchanges(Sweeper(st, f, "unfold").kernel(n)) == 4


def test_queue_lives_over_sweeps(spark, monkeypatch):
    """One start for all sweeps, and plans that stay as long however many sweeps there were; none of the files that the queue is cut to is left."""
    from cellweave.operators import als

    st = wl.planted(spark, (6, 5, 4))
    truth = [h["fit"] for h in cp_als(st, 2, max_iter=5, method="coo").history]
    starts, sizes = [], []
    init, reduce = als.queue_init, als.queue_reduce
    monkeypatch.setattr(als, "queue_init", lambda *a: starts.append(1) or init(*a))
    monkeypatch.setattr(als, "queue_reduce", lambda q: sizes.append(len(q.df._jdf.queryExecution().optimizedPlan().toString())) or reduce(q))
    for method in ("queue", "fused"):
        starts.clear(), sizes.clear()
        assert [h["fit"] for h in cp_als(st, 2, max_iter=5, method=method, partitions=3).history] == pytest.approx(truth, abs=1e-8)
        assert len(starts) == 1 and max(sizes[-3:]) < 1.2 * max(sizes[3:6]), sizes
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("cellweave_queue")]


def test_hot_indices_are_spread(spark):
    """An index with half of all cells, and a mode of two indices: no task of a fused queue gets more than about twice its share, and results stay."""
    rows_ = [(0 if k % 2 else k, k % 997, k % 2, float(k % 7 + 1)) for k in range(4000)]
    st = cells(spark, rows_, extents=(4000, 997, 2))
    f = initial_factors(st, 2)
    hot = row_queue.hot_indices(st, 8)
    q = row_queue.queue_init(st, f, 0, partitions=8, hot=hot)
    for n in (0, 1, 2):
        if n:
            q = row_queue.queue_advance(q, f[n - 1], n)
        sizes = [r["count"] for r in q.df.groupBy(F.spark_partition_id().alias("p")).count().collect()]
        assert max(sizes) <= 2.2 * len(rows_) / 8, (n, sizes)
        want = rows(mttkrp.mttkrp_coo(st, f, n))
        got = rows(row_queue.queue_reduce(q))
        assert got.keys() == want.keys() and all(np.allclose(got[k], want[k]) for k in want)
    truth = [h["fit"] for h in cp_als(st, 2, max_iter=2, method="coo").history]
    assert [h["fit"] for h in cp_als(st, 2, max_iter=2, method="fused", partitions=4, spread=True, cut_every=1).history] == pytest.approx(truth, abs=1e-8)
    assert [h["fit"] for h in cp_als(st, 2, max_iter=2, method="plan").history] == pytest.approx(truth, abs=1e-8)


@pytest.mark.parametrize("method", ["coo", "auto", "queue", "fused", "unfold"])
def test_als_is_the_reference(spark, method):
    st = wl.planted(spark, (6, 5, 4))
    x = np.zeros((6, 5, 4))
    for r in st.df.collect():
        x[r["i0"], r["i1"], r["i2"]] = r["x"]
    factors, history = ref.als(x, 2, 3)
    model = cp_als(st, 2, max_iter=3, method=method, partitions=3, cut_every=2)
    assert np.allclose(model.lam, history[-1][0], rtol=1e-8)
    assert [h["fit"] for h in model.history] == pytest.approx([h[1] for h in history], abs=1e-8)
    for m, f in enumerate(model.factors):
        got = rows(f)
        assert np.allclose([got[i] for i in range(x.shape[m])], factors[m], atol=1e-8)
    assert fit(st, model) == pytest.approx(model.fit, abs=1e-7)


def test_planted_fit_rises_and_recovers(spark):
    model = cp_als(wl.planted(spark), 2, max_iter=20, method="auto")
    fits = [h["fit"] for h in model.history]
    assert fits[0] == pytest.approx(0.872796, abs=1e-5) and fits[4] == pytest.approx(0.974149, abs=1e-5) and fits[19] == pytest.approx(0.996147, abs=1e-5)
    assert all(b > a - 1e-10 for a, b in itertools.pairwise(fits))
    assert congruence(model, model) == pytest.approx(1.0)
    path = new_path(spark, "model")
    model.save(path)
    again = CPModel.load(spark, path)
    assert again.fit == model.fit and rows(again.factors[1]) == rows(model.factors[1])
    assert all(abs(v - 1) < 1e-9 for v in linalg.column_norms(model.factors[0]))


def test_singular_and_oversized_ranks(spark):
    st = cells(spark, CELLS, extents=(3, 2, 2))
    model = cp_als(st, 6, max_iter=2, method="coo")
    assert 0 <= model.fit <= 1 + 1e-9
    same = [factor(spark, [[1, 1]] * n) for n in (3, 2, 2)]
    assert np.isfinite(cp_als(st, 2, max_iter=2, method="queue", factors=same).fit)


def test_stop():
    h = [{"fit": 0.5}, {"fit": 0.5000001}]
    assert should_stop(h, 1e-3, 10) and not should_stop(h, None, 10) and should_stop(h, None, 2)


def test_refusals(spark):
    st4 = wl.synthetic(spark, (3, 3, 3, 3), 10)
    with pytest.raises(ValueError):
        mttkrp.mttkrp_unfold(st4, initial_factors(st4, 2), 0)
    with pytest.raises(ValueError):
        cp_als(st4, 2, method="unfold")
    with pytest.raises(ValueError):
        cp_als(st4, 0)
    with pytest.raises(ValueError):
        cp_als(empty_tensor(spark, TensorSpec.of("a", "b", "c")), 2)
    with pytest.raises(ValueError):
        cost.paper_cost("unfold", 4, 1, 1, (1, 1, 1, 1))
    big = cells(spark, CELLS, extents=(3 * 10**7,) * 3)
    assert dict(unfolding.unfold(cells(spark, [(0, 0, 0, 0, 1.0)], 4, (3 * 10**7,) * 4), 0).dtypes)["z"].startswith("struct")
    with pytest.raises(OverflowError):
        unfolding.unfold(cells(spark, [(0, 0, 0, 0, 1.0)], 4, (3 * 10**7,) * 4), 0, "bigint")
    assert dict(unfolding.unfold(big, 0).dtypes)["z"] == "bigint"


def test_faults_and_duplicates(spark):
    rows_ = [(0, 0, 0, 1.0), (0, 0, 0, 2.0), (None, 0, 0, 1.0), (-1, 0, 0, 1.0), (0, 9, 0, 1.0), (0, 0, 1, float("nan")), (0, 1, 1, 0.0), (2**40, 0, 0, 5.0)]
    st = cells(spark, rows_, extents=(2**41, 2, 2))
    assert sorted(r["reason"] for r in st.faults().collect()) == ["i0 negative", "i0 null", "i1 past extent", "x not finite"]
    with pytest.raises(ValueError):
        st.validated()
    clean = st.validated("drop").coalesced()
    assert sorted(map(tuple, clean.df.collect())) == [(0, 0, 0, 3.0), (2**40, 0, 0, 5.0)]
    assert clean.stats().first()["nnz"] == 2


def test_shapes(spark):
    st = wl.synthetic(spark, (4, 3, 5), 30)
    for m in range(3):
        for key in ("bigint", "struct"):
            assert sorted(map(tuple, unfolding.fold(unfolding.unfold(st, m, key), st.spec, m).df.collect())) == sorted(map(tuple, st.df.select("i0", "i1", "i2", "x").collect()))
    one = unfolding.binarize(st)
    assert sorted(map(tuple, unfolding.binarize(one).df.collect())) == sorted(map(tuple, one.df.collect()))
    back = st.permuted([2, 0, 1]).permuted([1, 2, 0])
    assert sorted(map(tuple, back.df.collect())) == sorted(map(tuple, st.df.select("i0", "i1", "i2", "x").collect()))
    assert st.subtract(st).df.count() == 0
    total = sum(r["length"] for r in unfolding.fibers(st, 1).collect())
    assert total == st.df.count()


def test_linearity_and_partitions(spark):
    a, b = wl.synthetic(spark, (5, 4, 3), 20, seed=1), wl.synthetic(spark, (5, 4, 3), 20, seed=2)
    f = [factor(spark, ref.modular(m, e, 2).tolist()) for m, e in enumerate((5, 4, 3))]
    both = rows(mttkrp.mttkrp_coo(a.add(b), f, 0))
    ra, rb = rows(mttkrp.mttkrp_coo(a, f, 0)), rows(mttkrp.mttkrp_coo(b, f, 0))
    for i, v in both.items():
        assert v == [x + y for x, y in zip(ra.get(i, [0, 0]), rb.get(i, [0, 0]))]
    for p in (1, 7):
        assert rows(mttkrp.mttkrp_coo(a.like(a.df.repartition(p)), f, 0)) == ra


def test_grams(spark):
    f = factor(spark, ref.modular(0, 9, 3).tolist())
    g = linalg.gram(f)
    x = ref.modular(0, 9, 3)
    assert np.array_equal(g, x.T @ x) and np.array_equal(linalg.gram_arrow(f), g)
    gs = [g + k for k in range(4)]
    q = linalg.GramQueue(gs[1:])
    assert np.array_equal(q.product(), gs[1] * gs[2] * gs[3])
    q.updated(g * 2)
    assert np.array_equal(q.product(), gs[2] * gs[3] * (g * 2))
    s = linalg.GramPrefixSuffix(gs)
    assert np.array_equal(s.product(0), gs[1] * gs[2] * gs[3])
    s.updated(g * 5)
    assert np.array_equal(s.product(1), g * 5 * gs[2] * gs[3])
    v = np.array([[1.0, 1.0], [1.0, 1.0]])
    w = linalg.pinv(v)
    assert np.allclose(v @ w @ v, v) and np.allclose(w @ v @ w, w)


def test_dictionary_keeps_order(spark):
    words = ["b", "a", "ä", "", "zz", "z", "日本", "a", None, "aa"]
    df = spark.createDataFrame([(w,) for w in words], "w string")
    got = [(r["idx"], r["value"]) for r in encode.dictionary(df, "w", 3).orderBy("idx").collect()]
    want = sorted({w for w in words if w is not None}, key=lambda w: w.encode())
    assert got == list(enumerate(want))


def test_files(spark, tmp_path):
    st = wl.synthetic(spark, (4, 3, 5), 30)
    want = sorted(map(tuple, st.df.select("i0", "i1", "i2", "x").collect()))
    tensor_io.write_tns(st, str(tmp_path / "t"))
    assert sorted(map(tuple, tensor_io.read_tns(spark, str(tmp_path / "t"), st.spec).df.collect())) == want
    (tmp_path / "bad.tns").write_text("# a comment\n\n1 1 1 2.5\n")
    assert tensor_io.read_tns(spark, str(tmp_path / "bad.tns"), st.spec).df.count() == 1
    (tmp_path / "worse.tns").write_text("1 1 2.5\n")
    with pytest.raises(Exception, match="not a cell"):
        tensor_io.read_tns(spark, str(tmp_path / "worse.tns"), st.spec).df.collect()


def test_costs_and_plans():
    assert [cost.paper_cost(m, 3, 100, 2, (5, 7, 9)).flops for m in ("unfold", "coo", "queue")] == [1000, 600, 600]
    assert cost.paper_cost("unfold", 3, 100, 2, (5, 7, 9)).intermediate == 109
    assert [cost.sweep_cost(m, 4, 100, 2).communication for m in ("coo", "queue")] == [3200, 2400]
    # Bytes by nonzero that a probe wrote, for three methods; extents of 100,000 and 200,000 nonzeros.
    probe = {(3, 2): (155.9, 109.9, 76.0), (3, 16): (478.9, 377.0, 300.0), (4, 2): (233.9, 133.9, 100.0)}
    for (n, r), seen in probe.items():
        for m, v in zip(("coo", "queue", "fused"), seen):
            got = cost.shuffle_bytes_model(m, n, r, 200_000, (100_000,) * n, 0, 177_084) / 200_000
            assert got == pytest.approx(v, rel=0.02)
    assert planner.choose(3, 2, 10**9, (1000, 1000, 1000), 1 << 40).method == "auto"
    assert planner.choose(3, 2, 10**9, (10**8,) * 3, 1 << 40).method == "fused"
    assert planner.choose(3, 2, 10**12, (10**8,) * 3, 1 << 40).method == "coo"
    few = planner.choose(4, 2, 10**9, (10**8, 5, 10**8, 10**8), 1 << 40)
    assert few.method == "fused" and few.spread and not planner.choose(3, 2, 10**9, (10**8,) * 3, 1 << 40).spread


def test_layouts(spark):
    f = factor(spark, ref.modular(0, 4, 3).tolist())
    assert rows(kernels.as_wide(kernels.as_array(f), 3)) == rows(f)
    assert kernels.as_long(f).count() == 12


def test_stream_equals_batch(spark, tmp_path):
    from cellweave.streaming import tensor_stream as ts

    ev = wl.events(spark, "/root/testdata/sf0.001")
    types = wl.event_types(ev)
    spark.read.parquet("/root/testdata/sf0.001/events.parquet").repartition(3, F.expr("event_id % 5")).write.parquet(str(tmp_path / "e"))
    live = ts.run_to_table(ts.cells_of(ts.event_stream(spark, str(tmp_path / "e")), types), str(tmp_path / "live"), str(tmp_path / "c"))
    assert sorted(map(tuple, live.collect())) == sorted(map(tuple, ts.cells_of(ev, types).collect()))


def test_bytes_of_a_sweep_on_a_cluster():
    """On executors of their own, a steady sweep moves less with a queue, plain or fused, than without. (Which of the two moves less hangs on how far partial sums shrink the last shuffle.)"""
    from cellweave.plans import experiments as ex

    got = ex.in_own_process({"kind": "bytes", "folder": "/root/testdata/sf0.001", "runs": [["purchase3", m, 2] for m in ("coo", "queue", "fused")]}, timeout=400)
    assert "error" not in got, got
    moved = {k.split()[1]: v["remote"] + v["local"] for k, v in got.items()}
    assert 0 < moved["queue"] < moved["coo"] and 0 < moved["fused"] < moved["coo"]
    assert set(ex.saving_by_order(got)) == {"purchase3"}


def test_warm_start_goes_on(spark, tmp_path):
    """A second driver's object finds what the first one left, a batch that runs again replaces itself, and the result is that of one array."""
    from cellweave.streaming import tensor_stream as ts

    st = wl.planted(spark, (6, 5, 4))
    parts = [st.df.where("(i0 + i1) % 2 = 0"), st.df.where("(i0 + i1) % 2 = 1")]
    folder = f"file://{tmp_path}/warm"
    one = ts.WarmStartALS(st.spec, 2, sweeps=2, folder=folder)
    one(parts[0], 0)
    two = ts.WarmStartALS(st.spec, 2, sweeps=2, folder=folder)
    two(parts[1], 1)
    two(parts[1], 1)
    assert len(two.fits) == 2 and two.seen.df.count() == st.df.count()
    assert fit(st, two.model) == pytest.approx(two.fits[-1], abs=1e-7)


def test_entry_without_text_operators(tmp_path):
    """With the text operators and the pipeline gone, the entry module and the other queries are there; a fault inside them is not hidden."""
    import os
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    for d in ("cellweave", "__spark_entry__.py"):
        (shutil.copytree if (root / d).is_dir() else shutil.copy)(root / d, tmp_path / d)
    shutil.rmtree(tmp_path / "cellweave" / "llm", ignore_errors=True)
    env = os.environ | {"PYTHONPATH": str(tmp_path)}
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); print(len(q), 'pipeline' in q, set(e.oracle_sql()) <= set(q))"], cwd=tmp_path, env=env, capture_output=True, text=True)
    n, pipeline, known = done.stdout.split()
    assert int(n) > 240 and pipeline == "False" and known == "True"
    (tmp_path / "cellweave" / "llm").mkdir()
    (tmp_path / "cellweave" / "llm" / "__init__.py").write_text("")
    (tmp_path / "cellweave" / "llm" / "registry.py").write_text("import a_module_that_is_not_there")
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__"], cwd=tmp_path, env=env, capture_output=True, text=True)
    assert done.returncode and "a_module_that_is_not_there" in done.stderr


@pytest.mark.parametrize("name", ["khatri_rao_brand3", "kronecker_brand3", "hadamard_rows", "factor_as_map", "udf_dot", "udtf_elements", "predicted_saving", "word_model", "tensor_synth3", "tensor_stats_synth3"])
def test_queries_read_given_tables(spark, name):
    """Spark scans a given table for them, and they match their SQL."""
    import duckdb

    from cellweave import catalog

    folder = "/root/testdata/sf0.001"
    df = catalog.QUERIES[name](spark, folder)
    assert "FileScan parquet" in df._jdf.queryExecution().toString()
    con = duckdb.connect()
    for t in ("customer", "part", "supplier", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    order = lambda rows: sorted(tuple((v is None, v) for v in r) for r in rows)
    want = con.execute(catalog.SQL[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == sorted(df.columns)
    assert order(map(tuple, df.select(*names).collect())) == order(want.fetchall())
