"""Cost, accuracy and speed measures."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternengine.plans.plan import Plan, communication_cost, computation_cost, plan_cost

__all__ = ["communication_cost", "computation_cost", "plan_cost"]


def intermediate_size(plan: Plan, est, only: bool = False) -> float:
    """Mappings of all sub-patterns of a plan; ``only`` leaves out the target and the single vertices."""
    return sum(est.freq(m) for m in plan.masks if not only or m != plan.pattern.full and m.bit_count() > 1)


def edge_plan_size(prefixes, local) -> float:
    """Mappings of all prefixes of a plan that joins edges."""
    return sum(local.count(p) or 0 for p in prefixes)


def slowdown_rate(t_prime: float, t: float) -> float:
    """100 means as good as the best plan."""
    return 100.0 * t_prime / t


def pct_slower(ours: list[float], theirs: list[float]) -> float:
    return statistics.mean(100.0 * (b / a - 1) for a, b in zip(ours, theirs, strict=True))


def speedup(ours: list[float], theirs: list[float]) -> dict[str, float]:
    r = [b / a for a, b in zip(ours, theirs, strict=True)]
    return {"mean": statistics.mean(r), "geometric": statistics.geometric_mean(r), "most": max(r)}


def q_error(estimate: float, true: float) -> float:
    if estimate <= 0 or true <= 0:
        return 1.0 if estimate == true else float("inf")
    return max(estimate / true, true / estimate)


def latency(fn: Callable[[dict], object], params: list[dict]) -> dict[str, float]:
    """Mean seconds over runs with different parameters."""
    each = []
    for p in params:
        t = time.perf_counter()
        fn(p)
        each.append(time.perf_counter() - t)
    return {"mean": statistics.mean(each), "least": min(each), "most": max(each)}


def compile_ms(fn: Callable[[], object], runs: int = 5) -> float:
    fn()
    t = time.perf_counter()
    for _ in range(runs):
        fn()
    return 1000 * (time.perf_counter() - t) / runs


def sparsifying_rate(kept: dict[str, int], sizes: dict[str, int]) -> float:
    return sum(kept.values()) / max(1, sum(sizes.values()))


def estimator_bias(estimates: list[float], true: float) -> dict[str, float]:
    return {"mean": statistics.mean(estimates), "bias": statistics.mean(estimates) - true, "variance": statistics.pvariance(estimates), "zeros": sum(x == 0 for x in estimates) / len(estimates)}


def downgrade_rate(curve: dict[float, float], threshold: float = 110.0) -> float:
    """The least rate from which on all larger rates keep plans within ``threshold`` percent of the best."""
    ok = None
    for rate in sorted(curve, reverse=True):
        if curve[rate] > threshold:
            break
        ok = rate
    return ok if ok is not None else max(curve)


def growth_factor(seconds: dict[str, float]) -> float:
    v = list(seconds.values())
    return v[-1] / v[0]


def scaling_curve(seconds_by_threads: dict[int, float]) -> dict[int, float]:
    one = seconds_by_threads[min(seconds_by_threads)]
    return {k: one / v for k, v in seconds_by_threads.items()}


def skew(df: DataFrame, column: str) -> float:
    """Largest group over the mean group."""
    r = df.groupBy(column).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("m"), F.avg("n").alias("a")).first()
    return float(r["m"]) / float(r["a"]) if r["m"] else 1.0


def peak_memory_mb(spark) -> float:
    """Peak execution memory over the finished stages of the session, where the status store keeps it."""
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None)
    return max([0.0, *(stages.apply(i).peakExecutionMemory() / 1e6 for i in range(stages.size()))])
