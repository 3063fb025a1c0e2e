"""Registered queries of the pattern engine and the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine import workloads as W
from patternengine.model import PropertyGraph
from patternengine.operators import relational
from patternengine.pattern import Pattern
from patternengine.plans.baselines import plan_binary_join, plan_clause_order, plan_edge_join, plan_low_order, run_edge_plan, run_join_tree
from patternengine.plans.estimate import edge_independence
from patternengine.plans.flow import run_plan
from patternengine.plans.planner import plan_given
from patternengine.plans.sparsify import LocalGraph, local_graph
from patternengine.session import Session
from patternengine.plans.statistics_queries import ORACLES as STAT_ORACLES
from patternengine.plans.statistics_queries import QUERIES as STAT_QUERIES
from patternengine.sources.graphs import activity_graph, trade_graph

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _graph(name: str) -> Callable[[SparkSession, str], PropertyGraph]:
    return activity_graph if name in ("e1", "e2") else trade_graph


def _match(name: str, method: str = "auto") -> Callable:
    return lambda s, d: W.run(_graph(name)(s, d), name, method=method)


def _count(name: str) -> Callable:
    return lambda s, d: W.run(_graph(name)(s, d), name).agg(F.count(F.lit(1)).alias("n"))


def _sample(g: PropertyGraph) -> LocalGraph:
    """Label sizes and a small sample on the driver, all that low-order planners look at."""
    return local_graph(g, 0.02)


def _own(p: Callable[[], Pattern], make: Callable[[PropertyGraph, Pattern], DataFrame]) -> Callable:
    return lambda s, d: make(trade_graph(s, d), p())


COUNT = "count(*)::BIGINT AS n"
for _n in W.TEXT:
    if _n not in ("w4",):
        _key = {"e1": "e1_cycle", "e2": "e2_transitive"}.get(_n, f"{_n}_match")
        QUERIES[_key] = _match(_n)
        ORACLES[_key] = W.pattern_sql(W.pattern(_n))
    QUERIES[f"{_n}_count"] = _count(_n)
    ORACLES[f"{_n}_count"] = W.pattern_sql(W.pattern(_n), COUNT)

#: One fixed draw of parameters for the predicate forms.
FIXED = {
    "w2": {"x": 5000, "part": "blue widget"}, "w4": {"brand": "Brand#11", "brand2": "Brand#12"}, "w5": {"segment": "BUILDING"}, "w6": {"region": "EUROPE", "size": 7},
    "w7": {"x": 5000}, "w8": {"date": "1998-01-01", "priority": "1-URGENT"}, "w9": {"region": "ASIA", "type": "PROMO"}, "w10": {"size": 10},
}
for _n, _params in FIXED.items():
    QUERIES[f"{_n}_predicated"] = lambda s, d, n=_n, v=_params: W.run(trade_graph(s, d), n, params=v)
    ORACLES[f"{_n}_predicated"] = W.pattern_sql(W.pattern(_n, _params))

for _method in ("intersect", "probe", "min_degree", "arrow"):
    QUERIES[f"w2_{_method}"] = _match("w2", _method)
    ORACLES[f"w2_{_method}"] = ORACLES["w2_match"]
QUERIES["w7_intersect"], ORACLES["w7_intersect"] = _match("w7", "intersect"), ORACLES["w7_match"]

QUERIES["w2_expand_only"] = _own(lambda: W.pattern("w2"), lambda g, p: run_plan(g, plan_given(p, ["a", "b", "p"])))
QUERIES["w2_clause_order"] = _own(lambda: W.pattern("w2"), lambda g, p: run_plan(g, plan_clause_order(p)))
QUERIES["w2_edge_join"] = _own(lambda: W.pattern("w2"), lambda g, p: run_edge_plan(g, plan_edge_join(p)))
QUERIES["w2_native_sql"] = _own(lambda: W.pattern("w2"), W.spark_sql)
QUERIES["w2_binary_join"] = _own(lambda: W.pattern("w2"), lambda g, p: run_join_tree(g, p, plan_binary_join(p, lambda q, x=_sample(g): edge_independence(q, x))[0]))
QUERIES["w7_binary_join"] = _own(lambda: W.pattern("w7"), lambda g, p: run_join_tree(g, p, plan_binary_join(p, lambda q, x=_sample(g): edge_independence(q, x))[0]))
QUERIES["w9_low_order"] = _own(lambda: W.pattern("w9"), lambda g, p: run_edge_plan(g, plan_low_order(p, _sample(g))))
ORACLES["w7_binary_join"], ORACLES["w9_low_order"] = ORACLES["w7_match"], ORACLES["w9_match"]
for _k in ("w2_binary_join", "w2_expand_only", "w2_clause_order", "w2_edge_join", "w2_native_sql"):
    ORACLES[_k] = ORACLES["w2_match"]
QUERIES["w10_expand_only"] = _own(lambda: W.pattern("w10"), lambda g, p: run_plan(g, plan_given(p, ["b", "a", "p", "c", "d"])))
QUERIES["w10_join_plan"] = QUERIES["w10_match"]
for _k, _o in (("w10_expand_only", "w10_match"), ("w10_join_plan", "w10_match")):
    ORACLES[_k] = ORACLES[_o]

#: The default run: parse, statistics, catalogue, search and flow, with nothing fixed by hand.
for _n in (*(f"w{k}" for k in range(1, 11)), "e3"):
    QUERIES[f"{_n}_planned"] = lambda s, d, n=_n: Session(trade_graph(s, d)).submit(W.query_text(n)).then(lambda df: df.agg(F.count(F.lit(1)).alias("n"))).df
    ORACLES[f"{_n}_planned"] = ORACLES[f"{_n}_count"]

QUERIES |= STAT_QUERIES
ORACLES |= STAT_ORACLES
QUERIES |= relational.QUERIES
ORACLES |= relational.ORACLES
