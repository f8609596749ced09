"""Cost and shape measures of runs, and comparisons between them."""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass
from statistics import median

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import PASS_LOG
from .lookahead import MiningResult


@dataclass
class Run:
    workload: str
    method: str
    minsup: str
    seconds: float
    result: MiningResult

    @property
    def patterns(self) -> int:
        return len(self.result.sets)


def time_run(workload: str, method: str, minsup, f: Callable[[], MiningResult], repeats: int = 1) -> Run:
    """Median wall seconds; the last result."""
    seconds, result = [], None
    for _ in range(repeats):
        began = time.time()
        result = f()
        seconds.append(time.time() - began)
    return Run(workload, method, str(minsup), median(seconds), result)


def per_mfi_time(run: Run) -> float:
    return run.seconds / max(1, run.patterns)


def nodes_per_mfi(run: Run, with_roots: bool = True) -> float:
    rows = [r for r in run.result.log.rows if with_roots or r["pass"] > 2]
    return sum(r["nodes_counted"] for r in rows) / max(1, run.patterns)


def passes_within_bound(run: Run) -> bool:
    return run.result.passes <= run.result.longest + 1


def itemsets_counted(run: Run, deep_only: bool = True) -> int:
    """Counted candidate sets, those of one and two items left out by default."""
    return sum(r["itemsets_counted"] for r in run.result.log.rows if r["method"] != "finish" and (r["pass"] > 2 or not deep_only))


def pattern_shape(run: Run) -> dict:
    sizes = Counter(map(len, run.result.sets))
    return {"patterns": run.patterns, "longest": max(sizes, default=0), "longest_count": sizes[max(sizes, default=0)], "histogram": dict(sorted(sizes.items()))}


def peak_state(run: Run) -> int:
    """Most rows of frontier and known sets after any pass."""
    return max((r["frontier_rows"] + r["known_rows"] for r in run.result.log.rows), default=0)


def skipped_scans(run: Run) -> int:
    return sum(r["physical_scans"] == 0 for r in run.result.log.rows if r["frequent_found"])


def bounded_hits(run: Run) -> int:
    return run.result.log.total("bounded_hits")


def bound_tightness(run: Run) -> float | None:
    """Mean of lower bound / exact support over the sets first proven by a bound; None if there were none."""
    rows = [(k.lower, k.support) for k in run.result.sets.values() if k.proof == "bounded" and k.support]
    return sum(a / b for a, b in rows) / len(rows) if rows else None


def ablation_table(base: Run, others: list[Run]) -> list[dict]:
    """Slowdown and node growth of variants against the base run; results must be equal."""
    out = []
    for r in others:
        same = {frozenset(x) for x, _ in r.result.label_sets()} == {frozenset(x) for x, _ in base.result.label_sets()}
        out.append({"workload": base.workload, "method": r.method, "minsup": base.minsup, "slowdown": r.seconds / base.seconds, "node_growth": max(1, r.result.nodes_counted) / max(1, base.result.nodes_counted), "same_result": same})
    return out


def measures(run: Run) -> dict:
    shape = pattern_shape(run)
    return {
        "workload": run.workload, "method": run.method, "minsup": run.minsup, "seconds": run.seconds, "patterns": run.patterns, "longest": shape["longest"], "longest_count": shape["longest_count"], "passes": run.result.passes,
        "nodes": run.result.nodes_counted, "nodes_per_pattern": nodes_per_mfi(run), "deep_itemsets": itemsets_counted(run), "bounded_hits": bounded_hits(run), "skipped_scans": skipped_scans(run), "peak_state": peak_state(run), "seconds_per_pattern": per_mfi_time(run),
    }


def pass_log_frame(spark: SparkSession, result: MiningResult) -> DataFrame:
    """The pass table of a run (explain_run)."""
    return spark.createDataFrame([tuple(r[n] for n in PASS_LOG.fieldNames()) for r in result.log.rows], PASS_LOG)


explain_run = pass_log_frame


def pass_trends(log: DataFrame) -> DataFrame:
    """The pass table with nodes so far and the change from the pass before; a table has a row per pass."""
    w = Window.partitionBy("method").orderBy("pass")
    so_far = F.sum("nodes_counted").over(w.rowsBetween(Window.unboundedPreceding, 0))
    return log.select("method", "pass", "nodes_counted", so_far.alias("nodes_so_far"), (F.col("nodes_counted") - F.lag("nodes_counted").over(w)).alias("change"))


def spark_cost(spark: SparkSession, f: Callable[[], MiningResult]) -> dict:
    """Jobs, stages and tasks that a run took, from the status tracker."""
    sc = spark.sparkContext
    group = f"cost-{time.time_ns()}"
    sc.setJobGroup(group, "measured run")
    try:
        f()
        tracker = sc.statusTracker()
        jobs = tracker.getJobIdsForGroup(group)
        stages = [s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds]
        infos = [i for s in stages if (i := tracker.getStageInfo(s))]
        return {"jobs": len(jobs), "stages": len(infos), "tasks": sum(i.numTasks for i in infos)}
    finally:
        sc.setJobGroup("", "")
