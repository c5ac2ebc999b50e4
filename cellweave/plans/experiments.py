"""The published experiments on arrays at hand: bytes of a sweep on a small cluster, thread counts, ranks, cache levels.

Sessions that need a master of their own run in a process of their own: `python -m cellweave.plans.experiments JSON`.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
import time
from pathlib import Path

from cellweave.plans.metrics import bench_als, shuffle_bytes


def cluster_home() -> str:
    """A Spark home whose `work` folder, where executors of a local cluster write, is a temporary one."""
    import pyspark

    home = Path(tempfile.mkdtemp(prefix="cellweave-home-"))
    for p in Path(pyspark.__file__).parent.iterdir():
        if p.name != "work":
            (home / p.name).symlink_to(p)
    (home / "work").mkdir()
    return str(home)


def in_own_process(job: dict, timeout: float = 600) -> dict:
    """Runs a job (kind, folder, runs, ...) in a new process and gives its results, or what went wrong as `error`."""
    root = str(Path(__file__).resolve().parents[2])
    env = os.environ | {"PYTHONPATH": f"{root}:{os.environ.get('PYTHONPATH', '')}", "PYSPARK_PYTHON": sys.executable}
    if job["kind"] == "bytes":
        env |= {"SPARK_HOME": cluster_home(), "SPARK_SCALA_VERSION": "2.13", "SPARK_LOCAL_IP": "127.0.0.1"}
    try:
        done = subprocess.run([sys.executable, "-m", "cellweave.plans.experiments", json.dumps(job)], env=env, capture_output=True, text=True, timeout=timeout)
        return json.loads(done.stdout.strip().splitlines()[-1])
    except (subprocess.TimeoutExpired, ValueError, IndexError) as e:
        return {"error": f"{type(e).__name__}: {str(e)[:200]}"}


def array_of(spark, folder: str, name: str):
    from cellweave.sources import workloads as wl

    st = wl.synthetic(spark, (50_000, 40_000, 30_000), 300_000) if name == "synth3" else wl.BUILDERS[name](spark, folder)
    st.df = st.df.persist()
    st.df.count()
    return st


def bytes_of_sweeps(folder: str, runs: list, workers: int = 2, cores: int = 2) -> dict:
    """Remote and local bytes read, and bytes written, in one steady sweep: {"array method rank": {remote, local, written}}."""
    from pyspark.sql import SparkSession

    from cellweave.operators.als import cp_als

    log = tempfile.mkdtemp(prefix="cellweave-log-")
    spark = (
        SparkSession.builder.master(f"local-cluster[{workers},{cores},1536]")
        .config("spark.executor.memory", "1536m")
        .config("spark.driver.host", "127.0.0.1")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(workers * cores))
        .config("spark.sql.adaptive.coalescePartitions.enabled", "false")
        .config("spark.checkpoint.dir", f"file://{log}/shared")
        .config("spark.sql.warehouse.dir", f"{log}/warehouse")
        .config("spark.eventLog.enabled", "true")
        .config("spark.eventLog.dir", f"file://{log}")
        .config("spark.eventLog.compress", "false")
        .config("spark.eventLog.rolling.enabled", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    windows: dict[str, tuple[float, float]] = {}
    names = sorted({r[0] for r in runs})
    for name in names:
        st = array_of(spark, folder, name)
        for _, method, rank in (r for r in runs if r[0] == name):
            at: list[float] = []
            cp_als(st, rank, max_iter=2, method=method, partitions=workers * cores, cache="none", on_sweep=lambda h: at.append(time.time()))
            windows[f"{name} {method} {rank}"] = (at[0], at[1])
        st.df.unpersist()
    spark.stop()
    files = [p for p in Path(log).iterdir() if p.is_file()]
    return {k: shuffle_bytes(str(files[0]), since, until) for k, (since, until) in windows.items()}


def sweeps_by_threads(folder: str, threads: int, runs: list) -> dict:
    """Seconds of a steady sweep on so many threads: {"array method": seconds}."""
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master(f"local[{threads}]").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g").config("spark.sql.shuffle.partitions", "8").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    out = {}
    for name, method in runs:
        st = array_of(spark, folder, name)
        out[f"{name} {method}"] = round(bench_als(st, method, sweeps=1, cache="none", partitions=8)["seconds"], 3)
        st.df.unpersist()
    spark.stop()
    return out


def by_rank(st, ranks=(2, 4, 8, 16), methods=("coo", "queue", "fused"), **options) -> dict:
    """Seconds of a steady sweep by rank and method."""
    return {f"{m} {r}": round(bench_als(st, m, rank=r, sweeps=1, cache="none", **options)["seconds"], 3) for r in ranks for m in methods}


def by_cache(build, levels=("raw", "serialized", "disk", "none"), method: str = "coo", **options) -> dict:
    """Seconds of a steady sweep by how the nonzeros are kept; build: gives the array anew, not persisted."""
    out = {}
    for level in levels:
        st = build()
        out[level] = round(bench_als(st, method, sweeps=1, cache=level, **options)["seconds"], 3)
        st.df.unpersist()
    return out


def saving_by_order(measured: dict, rank: int = 2) -> dict:
    """The share of coo's bytes that the queue saves, beside 1/N: {array: [measured, predicted]}."""
    from cellweave.oracles import ORDER

    out = {}
    for key, b in measured.items():
        name, method, r = key.split()
        if method == "queue" and int(r) == rank and (c := measured.get(f"{name} coo {rank}")):
            out[name] = [round(1 - (b["remote"] + b["local"]) / max(1, c["remote"] + c["local"]), 3), round(1 / ORDER[name], 3)]
    return out


def main(job: dict) -> dict:
    if job["kind"] == "bytes":
        return bytes_of_sweeps(job["folder"], job["runs"])
    return sweeps_by_threads(job["folder"], job["threads"], job["runs"])


if __name__ == "__main__":
    print(json.dumps(main(json.loads(sys.argv[1]))))
