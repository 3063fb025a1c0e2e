"""The experiments, re-expressed on the given tables. ``python -m patternengine.experiments r7 /path/to/sf0.01``.

Every experiment returns rows (dicts). Counts and costs do not depend on the machine; seconds do.
"""

from __future__ import annotations

import json
import statistics
import sys
import time

from pyspark.sql import SparkSession

from patternengine import measures
from patternengine import workloads as W
from patternengine.plans import baselines as X
from patternengine.plans.catalogue import build_catalogue
from patternengine.plans.estimate import Estimator, ExactEstimator, edge_independence
from patternengine.plans.flow import run_plan
from patternengine.plans.plan import plan_cost
from patternengine.plans.planner import optimize
from patternengine.plans.sparsify import estimate_on_sparse, local_graph
from patternengine.sources.graphs import activity_graph, trade_graph

NAMES = [f"w{k}" for k in range(1, 11)]
#: Patterns whose sub-patterns can all be counted on the driver at any given scale.
COUNTED = ["w1", "w2", "w3", "w5", "w7", "w10", "e3", "closure_cop", "closure_ops"]


def _seconds(df) -> float:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def _graph(spark, sf_dir, name):
    return (activity_graph if name in ("e1", "e2") else trade_graph)(spark, sf_dir)


def r1(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Hybrid plans against a planner with low-order statistics and plain joins."""
    g = trade_graph(spark, sf_dir)
    local, rows = local_graph(g, 0.05), []
    for n in NAMES:
        p = W.pattern(n)
        ours, theirs = _seconds(W.run(g, n)), _seconds(X.run_edge_plan(g, X.plan_low_order(p, local)))
        rows.append({"workload": n, "hybrid_s": ours, "low_order_s": theirs, "speedup": theirs / ours})
    total = measures.speedup([r["hybrid_s"] for r in rows], [r["low_order_s"] for r in rows])
    return [*rows, {"workload": "all", **total}]


def r2(spark, sf_dir) -> list[dict]:
    """Hybrid plans against the order of the clauses, and against the same plan given by hand."""
    g, rows = trade_graph(spark, sf_dir), []
    for n in NAMES:
        ours, clause = _seconds(W.run(g, n)), _seconds(run_plan(g, X.plan_clause_order(W.pattern(n))))
        rows.append({"workload": n, "hybrid_s": ours, "clause_order_s": clause, "slower_pct": 100 * (clause / ours - 1)})
    return rows


def r3(spark, sf_dir) -> list[dict]:
    """Stand-in for adding servers: how even the work is over 1 to 16 partitions."""
    from pyspark.sql import functions as F

    g, rows = trade_graph(spark, sf_dir), []
    for k in (1, 2, 4, 8, 16):
        for n, tag in (("w2", "p"), ("w3", "n"), ("w8", "o"), ("w10", "p")):
            df = W.run(g, n).withColumn("part", F.pmod(F.hash(tag), F.lit(k)))
            s = measures.skew(df, "part")
            rows.append({"workload": n, "partitions": k, "skew": s, "best_gain": k / s})
    return rows


def r4(spark, sf_dir) -> list[dict]:
    """Seconds in this session; start it with local[1], local[2] and so on and compare."""
    g = trade_graph(spark, sf_dir)
    return [{"workload": n, "threads": spark.sparkContext.defaultParallelism, "seconds": _seconds(W.run(g, n))} for n in NAMES]


def r5(spark, sf_dir) -> list[dict]:
    """Growth of seconds and of mappings over the scales beside ``sf_dir``."""
    root, rows = sf_dir.rstrip("/").rpartition("/")[0], []
    for n in NAMES:
        for sf in ("sf0.001", "sf0.01", "sf0.1"):
            df = W.run(trade_graph(spark, f"{root}/{sf}"), n)
            t = time.perf_counter()
            rows.append({"workload": n, "sf": sf, "mappings": df.count(), "seconds": time.perf_counter() - t})
    return rows


def r6(spark, sf_dir) -> list[dict]:
    """The bow-tie with and without its join: seconds and costs with true frequencies."""
    g, p = trade_graph(spark, sf_dir), W.pattern("w10")
    est = ExactEstimator(p, local_graph(g))
    out = []
    for name, ops in (("hybrid", frozenset({"expand", "join"})), ("expand_only", frozenset({"expand"}))):
        plan = optimize(p, est, ops)
        out.append({"plan": name, "cost": plan_cost(plan, est), "intermediate": measures.intermediate_size(plan, est, only=True), "seconds": _seconds(run_plan(g, plan)), "steps": plan.describe()})
    return out


def r7(spark, sf_dir) -> list[dict]:
    """Catalogue levels 2 to 4 without sparsification: size, time, estimate errors, and plans re-costed with the truth."""
    local = local_graph(trade_graph(spark, sf_dir))
    out = []
    truth = {n: ExactEstimator(W.pattern(n).without_predicates(), local) for n in COUNTED}
    for level in (2, 3, 4):
        cat = build_catalogue(local, level)
        row = {"level": level, **cat.report()}
        for n, true in truth.items():
            p = true.p
            est = Estimator(p, cat, local)
            best = plan_cost(optimize(p, true), true)
            row[n] = {"slowdown": measures.slowdown_rate(plan_cost(optimize(p, est), true), best), "q_error": measures.q_error(est.freq(p.full), true.freq(p.full))}
        out.append(row)
    return out


def r8(spark, sf_dir, rates=(1.0, 0.3, 0.1, 0.03, 0.01, 0.003), seeds: int = 5) -> list[dict]:
    """Uniform against stratified sparsification: plan slow-down and estimate error by rate. Rare labels gain; patterns of frequent labels only (the last two) lose."""
    g = trade_graph(spark, sf_dir)
    full, out = local_graph(g), []
    truth = {n: ExactEstimator(W.pattern(n).without_predicates(), full) for n in ("w1", "w2", "w3", "w10", "e3", "closure_ops")}
    best = {n: plan_cost(optimize(t.p, t), t) for n, t in truth.items()}
    for scheme, rule in (("uniform", "closed_form"), ("stratified", "closed_form"), ("stratified", "waterfill")):
        for rate in rates:
            slow, err, zero = [], [], 0
            for seed in range(seeds):
                local = local_graph(g, rate, scheme, seed, rule)
                cat = build_catalogue(local, 3)
                for n, t in truth.items():
                    slow.append(measures.slowdown_rate(plan_cost(optimize(t.p, Estimator(t.p, cat, local)), t), best[n]))
                for n in ("w1", "w3", "closure_ops"):
                    e = estimate_on_sparse(local, truth[n].p)
                    zero += e == 0
                    err.append(measures.q_error(max(e, 0.5), truth[n].freq(truth[n].p.full)))
            out.append({"scheme": scheme, "rule": rule, "rate": rate, "slowdown": statistics.mean(slow), "worst": max(slow), "q_error": statistics.geometric_mean(err), "zeros": zero / (3 * seeds)})
    return out


def r9(spark, sf_dir) -> list[dict]:
    """The least rate at which plans stay good, by graph size."""
    root, out = sf_dir.rstrip("/").rpartition("/")[0], []
    for sf in ("sf0.001", "sf0.01", "sf0.1"):
        curve = {r["rate"]: r["slowdown"] for r in r8(spark, f"{root}/{sf}", seeds=3) if r["scheme"] == "stratified" and r["rule"] == "closed_form"}
        out.append({"sf": sf, "downgrade_rate": measures.downgrade_rate(curve), "curve": curve})
    return out


def r10(spark, sf_dir) -> list[dict]:
    """Intermediate sizes of the hybrid plan and of the low-order plan of one pattern."""
    g, out = trade_graph(spark, sf_dir), []
    local = local_graph(g)
    for n in ("w2", "w3", "w5", "e3"):
        p = W.pattern(n).without_predicates()
        est = ExactEstimator(p, local)
        plan, other = optimize(p, est), X.plan_low_order(p, local)
        out.append({"workload": n, "hybrid": {",".join(p.members(m)): est.freq(m) for m in sorted(plan.masks) if m.bit_count() > 1}, "low_order": {",".join(q.tags) + f"/{len(q.edges)}": local.count(q) for q in other.prefixes()}})
    return out


def r11(spark, sf_dir) -> list[dict]:
    """The same engine fed with edge-at-a-time plans, and with binary join trees."""
    g, out = trade_graph(spark, sf_dir), []
    local = local_graph(g, 0.05)
    for n in ("w1", "w2", "w3", "w5", "w7", "w10"):
        p = W.pattern(n)
        tree, _ = X.plan_binary_join(p, lambda q: edge_independence(q, local))
        out.append({"workload": n, "hybrid_s": _seconds(W.run(g, n)), "edge_join_s": _seconds(X.run_edge_plan(g, X.plan_edge_join(p))), "join_tree_s": _seconds(X.run_join_tree(g, p, tree)), "native_sql_s": _seconds(W.spark_sql(g, p)), "tree": tree.describe()})
    return out


ALL = {f.__name__: f for f in (r1, r2, r3, r4, r5, r6, r7, r8, r9, r10, r11)}


def main() -> None:
    name, sf_dir = sys.argv[1], sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01"
    spark = SparkSession.builder.config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for row in ALL[name](spark, sf_dir):
        print(json.dumps(row))


if __name__ == "__main__":
    main()
