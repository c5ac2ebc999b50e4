"""What a plan or a run did: exchanges by walking the executed plan, bytes from the event log, seconds from the clock."""

from __future__ import annotations

import json
import time
from pathlib import Path

from pyspark.sql import DataFrame

from cellweave.operators.als import Sweeper, initial_factors
from cellweave.tensor import SparseTensor


def _children(node) -> list:
    seq = node.children()
    return [seq.apply(i) for i in range(seq.size())]


def exchanges(df: DataFrame) -> list[str]:
    """The shuffle exchanges of a plan, each once even if it is reused; what is cached is not entered."""
    found, seen = [], set()
    stack = [df._jdf.queryExecution().executedPlan()]
    while stack:
        node = stack.pop()
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            stack.append(node.initialPlan())
            continue
        if name.startswith("InMemoryTableScan") or name == "ReusedExchange":
            continue
        if name == "Exchange":
            text = node.canonicalized().toString()
            if text not in seen:
                seen.add(text)
                found.append(node.outputPartitioning().toString())
        stack += _children(node)
    return found


def count_exchanges(df: DataFrame) -> int:
    return len(exchanges(df))


def tensor_exchanges(df: DataFrame, st: SparseTensor | None = None, least_fields: int = 0) -> int:
    """Exchanges whose rows come from the nonzeros: those with an array scan below and no factor side alone. A factor side has the
    columns of one index and one row, so an exchange counts if its output has another index, a value or more than one mode's row,
    or if it is the last sum."""
    total = 0
    stack = [(df._jdf.queryExecution().executedPlan(), False)]
    seen = set()
    while stack:
        node, _ = stack.pop()
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            stack.append((node.initialPlan(), False))
            continue
        if name.startswith("InMemoryTableScan") or name == "ReusedExchange":
            continue
        if name == "Exchange":
            out = [node.output().apply(i).name() for i in range(node.output().size())]
            text = node.canonicalized().toString()
            cells = "x" in out or sum(c.startswith("i") and c[1:].isdigit() for c in out) > 1 or any(c.startswith("p") for c in out) or "z" in out or any(c.startswith("sum") for c in out)
            if cells and text not in seen:
                total += 1
                seen.add(text)
        stack += [(c, False) for c in _children(node)]
    return total


def shuffle_bytes(log_dir: str, since: float = 0.0, until: float = float("inf")) -> dict[str, int]:
    """Remote and local bytes read, and bytes written, over all tasks of an uncompressed JSON event log (a file or a folder of parts) that began from `since` to `until` (seconds of the clock)."""
    total = {"remote": 0, "local": 0, "written": 0}
    top = Path(log_dir)
    for path in [top] if top.is_file() else sorted(p for p in top.rglob("*") if p.is_file() and not p.name.startswith(("appstatus", "."))):
        for line in path.open(errors="replace"):
            if '"SparkListenerTaskEnd"' not in line:
                continue
            event = json.loads(line)
            m = event.get("Task Metrics") or {}
            if not since <= event["Task Info"]["Launch Time"] / 1000 < until:
                continue
            read = m.get("Shuffle Read Metrics", {})
            total["remote"] += read.get("Remote Bytes Read", 0)
            total["local"] += read.get("Local Bytes Read", 0)
            total["written"] += m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    return total


def bench_als(st: SparseTensor, method: str, rank: int = 2, sweeps: int = 3, **options) -> dict:
    """Mean seconds of the sweeps after the first; of the first one, which includes the start of the queue; of that start; and by mode."""
    from cellweave.operators.als import cp_als

    history = cp_als(st, rank, max_iter=sweeps + 1, method=method, **options).history
    later = history[1:]
    return {"method": method, "seconds": sum(h["seconds"] for h in later) / len(later), "first": history[0]["seconds"], "startup": history[0]["startup"], "by_mode": [sum(h["by_mode"][n] for h in later) / len(later) for n in range(st.order)], "fit": history[-1]["fit"]}


def bench_modes(st: SparseTensor, method: str, rank: int = 2, include_init: bool = True, partitions: int | None = None) -> list[float]:
    """Seconds of the MTTKRP of each mode by itself; the first includes the queue's start if asked."""
    factors = [f.persist() for f in initial_factors(st, rank)]
    for f in factors:
        f.count()
    st.cache()
    st.df.count()
    run = Sweeper(st, factors, method, partitions)
    seconds, began = [], time.time()
    run.start()
    start = time.time() - began
    for n in range(st.order):
        began = time.time()
        run.kernel(n).write.format("noop").mode("overwrite").save()
        seconds.append(time.time() - began)
    if include_init:
        seconds[0] += start
    run.release()
    for f in factors:
        f.unpersist()
    return seconds


def speedup(slow: float, fast: float) -> float:
    return slow / fast
