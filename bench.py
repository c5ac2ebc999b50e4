"""Seconds of a CP-ALS sweep by method and array, with the experiments beside it, as one JSON line.

BENCH_SF_DIR: tables; BENCH_CPUS: threads; BENCH_SWEEPS: sweeps that count, after a first one; BENCH_ARRAYS: arrays, comma-joined;
BENCH_BUDGET: seconds after which no further array or experiment begins (those left out are listed under `skipped`).
"""

from __future__ import annotations

import json
import os
import sys
import time

ORDER3 = ("unfold", "coo", "queue", "fused", "auto")
RUNS = {"purchase3": ORDER3, "synth3": ("unfold", "coo", "queue", "fused"), "trigram3": ("unfold", "coo", "queue"), "purchase4": ("coo", "queue", "fused"), "events4": ("coo", "queue", "fused", "auto")}
BYTES = [[a, m, 2] for a in ("purchase3", "events4", "star5") for m in ("coo", "queue", "fused")]


def main() -> None:
    from pyspark.sql import SparkSession

    from cellweave.operators.als import initial_factors
    from cellweave.operators.mttkrp import mttkrp_coo
    from cellweave.plans import experiments as ex
    from cellweave.plans.metrics import bench_als
    from cellweave.sources import workloads as wl

    began = time.time()
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4))
    sweeps = int(os.environ.get("BENCH_SWEEPS", "1"))
    budget = float(os.environ.get("BENCH_BUDGET", "420"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    more: dict = {"sweeps": sweeps, "first_sweep": {}, "queue_start": {}, "by_mode": {}, "ratios": {}, "first_mode_queue_over_coo": {}, "nnz": {}, "skipped": []}
    for name in os.environ.get("BENCH_ARRAYS", ",".join(RUNS)).split(","):
        methods = RUNS[name]
        if time.time() - began > budget:
            more["skipped"].append(name)
            continue
        st = ex.array_of(spark, folder, name)
        more["nnz"][name] = st.df.count()
        at = time.time()
        mttkrp_coo(st, initial_factors(st, 2), 0).write.format("noop").mode("overwrite").save()
        seconds[f"mttkrp_coo_{name}_m0"] = time.time() - at
        first_mode = {}
        for m in methods:
            r = bench_als(st, m, sweeps=sweeps, cache="none", partitions=cpus)
            seconds[f"als_sweep_{m}_{name}"] = r["seconds"]
            more["first_sweep"][f"{m}_{name}"] = round(r["first"], 3)
            more["by_mode"][f"{m}_{name}"] = [round(x, 3) for x in r["by_mode"]]
            first_mode[m] = r["by_mode"][0] + r["startup"]
            if m in ("queue", "fused"):
                more["queue_start"][f"{m}_{name}"] = round(r["startup"], 3)
        more["first_mode_queue_over_coo"][name] = round(first_mode["queue"] / first_mode["coo"], 2)
        sweep = lambda m: seconds[f"als_sweep_{m}_{name}"]  # noqa: E731, B023
        for m in methods:
            if "unfold" in methods and m != "unfold":
                more["ratios"][f"unfold/{m}_{name}"] = round(sweep("unfold") / sweep(m), 2)
            if m in ("queue", "fused"):
                more["ratios"][f"coo/{m}_{name}"] = round(sweep("coo") / sweep(m), 2)
        st.df.unpersist()

    def experiment(key: str, run) -> None:
        if time.time() - began > budget:
            more["skipped"].append(key)
        else:
            more[key] = run()

    experiment("bytes_of_a_sweep", lambda: ex.in_own_process({"kind": "bytes", "folder": folder, "runs": BYTES}, timeout=300))
    if "error" not in more.get("bytes_of_a_sweep", {"error": ""}):
        more["saving_measured_and_predicted"] = ex.saving_by_order(more["bytes_of_a_sweep"])
    experiment("seconds_by_cache_events4", lambda: ex.by_cache(lambda: wl.events4(spark, folder), partitions=cpus))
    experiment("seconds_by_rank_events4", lambda: ex.by_rank(ex.array_of(spark, folder, "events4"), methods=("coo", "fused"), partitions=cpus))
    spark.stop()
    for n in (1, 2, 4):
        experiment(f"seconds_on_{n}_threads", lambda n=n: ex.in_own_process({"kind": "threads", "folder": folder, "threads": n, "runs": [["events4", "coo"], ["events4", "fused"]]}, timeout=300))
    value = sum(s for k, s in seconds.items() if k.startswith("als_sweep_"))
    print(json.dumps({"metric": "cp_als_sweep_seconds_over_all_methods", "value": round(value, 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in seconds.items()}, "sf": folder.rstrip("/").rpartition("sf")[2], **more}))


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    main()
