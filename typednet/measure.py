"""Timing of methods over workloads: repeats, timeout, counters, and the order of method groups."""

from __future__ import annotations

import time
from threading import Timer

from pyspark.sql import DataFrame

from .methods.search import METHODS, role_network, run
from .network import RoleNetwork, TypedNetwork
from .pattern import RolePattern

#: Methods by the speed group that the published comparison puts them in.
GROUPS = {"slow": ("leapfrog", "kernel_shell", "failset"), "middle": ("spectral", "ordered", "degeneracy"), "fast": ("edge_guard", "star_guard")}


def cached(rn: RoleNetwork) -> RoleNetwork:
    """Inputs in memory, so that clocks do not see loading."""
    lists = {p: df.persist() for p, df in rn.lists.items()}
    for df in lists.values():
        df.count()
    return rn.replace_lists(lists)


def cpu_seconds(sc, tag: str) -> float:
    """CPU seconds that executors' JVM threads spent on the jobs of a tag (Python workers are not in it)."""
    jsc = sc._jsc.sc()
    jsc.listenerBus().waitUntilEmpty()
    tracker, store = jsc.statusTracker(), jsc.statusStore()
    stages = {s for j in tracker.getJobIdsForTag(tag) for s in tracker.getJobInfo(j).get().stageIds()}
    return sum(store.lastStageAttempt(s).executorCpuTime() for s in stages) / 1e9


def timed(rn: RoleNetwork, method: str, order=None, executor: str = "levelwise", timeout_s: float = 4 * 3600, repeats: int | None = None) -> dict:
    """Wall and CPU seconds of counting all matches: at least 10 runs if short of two hours in all, else 3."""
    sc = rn.spark.sparkContext
    times, cpu, status, matches = [], [], "ok", None
    want = repeats
    while want is None or len(times) < want:
        tag = f"timed-{time.time_ns()}"
        sc.addJobTag(tag)
        clock = Timer(timeout_s, lambda tag=tag: sc.cancelJobsWithTag(tag))
        clock.start()
        begin = time.perf_counter()
        try:
            matches = run(rn, method, order, executor=executor).count()
        except Exception:
            if time.perf_counter() - begin < timeout_s:
                raise
            status = "timeout"
        finally:
            clock.cancel()
            sc.removeJobTag(tag)
        times.append(time.perf_counter() - begin)
        cpu.append(cpu_seconds(sc, tag))
        if status != "ok":
            break
        if want is None:
            want = 10 if times[0] < 7200 else 3
    return {"method": method, "executor": executor, "status": status, "matches": matches, "runs": len(times), "mean_s": sum(times) / len(times), "min_s": min(times), "max_s": max(times), "mean_cpu_s": sum(cpu) / len(cpu)}


def compare(net: TypedNetwork, pattern: RolePattern, methods=METHODS, order=None, repeats: int = 3, timeout_s: float = 600) -> DataFrame:
    rn = cached(role_network(net, pattern))
    rows = []
    for m in methods:
        try:
            rows.append(timed(rn, m, order, repeats=repeats, timeout_s=timeout_s))
        except ValueError:
            continue  # the method does not take this pattern
    return rn.spark.createDataFrame(rows)
