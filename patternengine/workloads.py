"""The workload patterns on the given tables, and SQL that must give the same mappings."""

from __future__ import annotations

import random
from collections.abc import Callable

from pyspark.sql import DataFrame

from patternengine.dsl import parse_pattern
from patternengine.model import PropertyGraph
from patternengine.pattern import Pattern, resolve_labels
from patternengine.plans.flow import run_plan
from patternengine.plans.plan import Plan
from patternengine.plans.planner import bushy, plan_given
from patternengine.sources.graphs import TRADE, read

TEXT = {
    "w1": "a:Customer -KNOWS-> b:Customer; b -KNOWS-> c:Customer; a -KNOWS-> c",
    "w2": "a:Customer -KNOWS-> b:Customer; a -PURCHASED-> p:Part; b -PURCHASED-> p",
    "w3": "c:Customer -BUYS_FROM-> s:Supplier; c -LIVES_IN-> n:Nation; s -BASED_IN-> n",
    "w4": "a:Customer -PURCHASED-> p:Part; a -PURCHASED-> q:Part; b:Customer -PURCHASED-> p; b -PURCHASED-> q",
    "w5": "a:Customer -KNOWS-> b:Customer; a -PURCHASED-> p:Part; b -PURCHASED-> p; a -PURCHASED-> q:Part; b -PURCHASED-> q",
    "w6": "n:Nation -IN_REGION-> r:Region; s:Supplier -BASED_IN-> n; s -SUPPLIES-> p:Part; o:Order -FULFILLED_BY-> s; o -CONTAINS-> p",
    "w7": "a:Customer -KNOWS-> b:Customer; a -KNOWS-> c:Customer; a -KNOWS-> d:Customer; b -KNOWS-> c; b -KNOWS-> d; c -KNOWS-> d",
    "w8": "c:Customer -PLACED-> o:Order; o -CONTAINS-> p:Part; s:Supplier -SUPPLIES-> p; s -BASED_IN-> n:Nation; c -LIVES_IN-> n",
    "w9": "a:Customer -KNOWS-> b:Customer; a -PURCHASED-> p:Part; b -PURCHASED-> p; a -PURCHASED-> q:Part; s:Supplier -SUPPLIES-> p; s -SUPPLIES-> q; s -BASED_IN-> n:Nation; a -LIVES_IN-> n; n -IN_REGION-> r:Region",
    "w10": "a:Customer -KNOWS-> b:Customer; a -PURCHASED-> p:Part; b -PURCHASED-> p; c:Customer -KNOWS-> d:Customer; c -PURCHASED-> p; d -PURCHASED-> p",
    "e1": "x:User -FOLLOWS-> y:User; y -FOLLOWS-> z:User; z -FOLLOWS-> x",
    "e2": "x:User -FOLLOWS-> y:User; y -FOLLOWS-> z:User; x -FOLLOWS-> z",
    "e3": "o:Order -CONTAINS-> p:Part; o -FULFILLED_BY-> s:Supplier; s -SUPPLIES-> p; c:Customer -PLACED-> o; c -PURCHASED-> p; s -BASED_IN-> n:Nation; c -LIVES_IN-> n",
    "closure_cop": "c:Customer -PLACED-> o:Order; o -CONTAINS-> p:Part; c -PURCHASED-> p",
    "closure_ops": "o:Order -CONTAINS-> p:Part; o -FULFILLED_BY-> s:Supplier; s -SUPPLIES-> p",
}
ALWAYS = {"w6": "where r.r_name = 'ASIA' and p.p_size = 11"}
#: The predicate forms, with a placeholder for each random parameter.
PREDICATED = {
    "w2": "where a.c_acctbal < {x} and b.c_acctbal < {x} and p.p_name = '{part}'",
    "w4": "where p.p_brand = '{brand}' and q.p_brand = '{brand2}'",
    "w5": "where a.c_mktsegment = '{segment}'",
    "w6": "where r.r_name = '{region}' and p.p_size = {size}",
    "w7": "where a.c_acctbal < {x}",
    "w8": "where o.o_orderdate >= timestamp'{date} 00:00:00' and o.o_orderpriority = '{priority}'",
    "w9": "where r.r_name = '{region}' and p.p_type = '{type}'",
    "w10": "where p.p_size between {size} and {size} + 10",
}


def query_text(name: str, params: dict | None = None) -> str:
    text = TEXT[name]
    if params:
        return text + "; " + PREDICATED[name].format(**params)
    return text + ("; " + ALWAYS[name] if name in ALWAYS else "")


def pattern(name: str, params: dict | None = None) -> Pattern:
    return parse_pattern(query_text(name, params))


def draw_params(g: PropertyGraph, name: str, runs: int = 5, seed: int = 42) -> list[dict]:
    """Random parameters of the predicate form, drawn from values that the tables have."""
    rng = random.Random(f"{name}{seed}")

    def values(label: str, column: str, most: int = 200) -> list:
        return sorted(r[0] for r in g.vertices[label].select(column).distinct().limit(most).collect())

    need = {w for w in ("x", "part", "brand", "brand2", "segment", "region", "size", "date", "priority", "type") if "{" + w + "}" in PREDICATED.get(name, "")}
    pools: dict[str, list] = {"x": [1000, 2500, 5000, 7500], "size": list(range(1, 41)), "date": ["1996-01-01", "1998-01-01", "2000-01-01"]}
    for key, label, column in (("part", "Part", "p_name"), ("brand", "Part", "p_brand"), ("segment", "Customer", "c_mktsegment"), ("region", "Region", "r_name"), ("priority", "Order", "o_orderpriority"), ("type", "Part", "p_type")):
        if key in need or key == "brand" and "brand2" in need:
            pools[key] = values(label, column)
    pools["brand2"] = pools.get("brand", [])
    return [{k: rng.choice(pools[k]) for k in sorted(need)} for _ in range(runs)]


#: The optima found with exact statistics (see tests): orders of expansion, or two orders that are joined.
ORDERS: dict[str, list[str] | tuple[list[str], list[str]]] = {
    "w1": ["c", "b", "a"],
    "w2": ["b", "a", "p"],
    "w3": ["n", "s", "c"],
    "w4": (["p", "a", "b"], ["q", "a", "b"]),  # two wedges on (a, b): a join costs far less here than on the published cluster
    "w5": ["b", "a", "q", "p"],
    "w6": ["p", "o", "s", "n", "r"],
    "w7": ["d", "c", "b", "a"],
    "w8": ["n", "c", "o", "p", "s"],
    "w9": ["b", "a", "p", "n", "r", "s", "q"],  # suppliers by part, never by nation: customers and suppliers of a nation are a product
    "w10": (["b", "a", "p"], ["d", "c", "p"]),
    "e1": ["x", "y", "z"],
    "e2": ["x", "y", "z"],
    "e3": ["o", "s", "c", "n", "p"],
    "closure_cop": ["o", "c", "p"],
    "closure_ops": ["o", "s", "p"],
}


def settled_plan(name: str, p: Pattern | None = None) -> Plan:
    """The optimum as a plan, for runs that should not pay for statistics."""
    p, order = p or pattern(name), ORDERS[name]
    return bushy(p, *order) if isinstance(order, tuple) else plan_given(p, order)


def run(g: PropertyGraph, name: str, planner: str | Callable[[Pattern], Plan] = "settled", method: str = "auto", params: dict | None = None) -> DataFrame:
    """Mappings of a workload pattern, one BIGINT column per tag."""
    p = pattern(name, params)
    plan = settled_plan(name, p) if planner == "settled" else planner(resolve_labels(p, g.schema)[0])
    return run_plan(g, plan, method)


#: DuckDB definitions of the edges.
EDGE_SQL = {
    "IN_REGION": "SELECT DISTINCT n_nationkey::BIGINT AS src, n_regionkey::BIGINT AS dst FROM nation",
    "LIVES_IN": "SELECT DISTINCT c_custkey::BIGINT AS src, c_nationkey::BIGINT AS dst FROM customer",
    "BASED_IN": "SELECT DISTINCT s_suppkey::BIGINT AS src, s_nationkey::BIGINT AS dst FROM supplier",
    "PLACED": "SELECT DISTINCT o_custkey AS src, o_orderkey AS dst FROM orders",
    "CONTAINS": "SELECT DISTINCT l_orderkey AS src, l_partkey AS dst FROM lineitem",
    "FULFILLED_BY": "SELECT DISTINCT l_orderkey AS src, l_suppkey AS dst FROM lineitem",
    "SUPPLIES": "SELECT DISTINCT l_suppkey AS src, l_partkey AS dst FROM lineitem",
    "PURCHASED": "SELECT DISTINCT o_custkey AS src, l_partkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "BUYS_FROM": "SELECT DISTINCT o_custkey AS src, l_suppkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "KNOWS": "SELECT a.k AS src, b.k AS dst FROM (SELECT c_custkey AS k, c_nationkey AS n, c_mktsegment AS s, row_number() OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_custkey) AS i FROM customer) a JOIN (SELECT c_custkey AS k, c_nationkey AS n, c_mktsegment AS s, row_number() OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_custkey) AS i FROM customer) b ON a.n = b.n AND a.s = b.s AND b.i - a.i BETWEEN 1 AND 3",
    "FOLLOWS": "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE src <> dst",
}
VERTEX_SQL = {"Region": ("region", "r_regionkey"), "Nation": ("nation", "n_nationkey"), "Customer": ("customer", "c_custkey"), "Supplier": ("supplier", "s_suppkey"), "Part": ("part", "p_partkey"), "Order": ("orders", "o_orderkey"), "User": ("events", "user_id")}


def pattern_sql(p: Pattern, select: str | None = None) -> str:
    """The pattern as one DuckDB query over the base tables: an equi-join of its edges with inequalities."""
    labels = sorted({e.label for e in p.edges})
    withs = ", ".join(f"{label.lower()}_e AS MATERIALIZED ({EDGE_SQL[label]})" for label in labels)
    place: dict[str, str] = {}
    froms, tests = [], []
    for i, e in enumerate(p.edges):
        froms.append(f"{e.label.lower()}_e e{i}")
        for tag, end in ((e.src, "src"), (e.dst, "dst")):
            if tag in place:
                tests.append(f"e{i}.{end} = {place[tag]}")
            else:
                place[tag] = f"e{i}.{end}"
    for i, a in enumerate(p.tags):
        tests += [f"{place[a]} <> {place[b]}" for b in p.tags[:i] if p.labels[a] == p.labels[b]]
    used = {t for x in p.predicates for t in x.tags}
    for t in sorted(used):
        name, key = VERTEX_SQL[p.labels[t]]
        froms.append(f"{name} {t}")
        tests.append(f"{t}.{key} = {place[t]}")
    tests += [f"({x.sql})" for x in p.predicates]
    what = select or ", ".join(f"{place[t]}::BIGINT AS {t}" for t in p.tags if t not in p.hidden)
    return f"WITH {withs} SELECT {what} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(tests)}" if tests else "")


def spark_sql(g: PropertyGraph, p: Pattern) -> DataFrame:
    """The native baseline: the pattern as one multi-way join whose order is left to Catalyst."""
    place: dict[str, str] = {}
    froms, tests = [], []
    for i, e in enumerate(p.edges):
        g.directed(e.label, "both" if e.both else "out").createOrReplaceTempView(f"native_{e.label.lower()}")
        froms.append(f"native_{e.label.lower()} e{i}")
        for tag, end in ((e.src, "vid"), (e.dst, "nbr")):
            if tag in place:
                tests.append(f"e{i}.{end} = {place[tag]}")
            else:
                place[tag] = f"e{i}.{end}"
    for i, a in enumerate(p.tags):
        tests += [f"{place[a]} <> {place[b]}" for b in p.tags[:i] if p.labels[a] == p.labels[b]]
    for t in sorted({t for x in p.predicates for t in x.tags}):
        g.vertices[p.labels[t]].createOrReplaceTempView(f"native_v_{p.labels[t].lower()}")
        froms.append(f"native_v_{p.labels[t].lower()} {t}")
        tests.append(f"{t}.id = {place[t]}")
    tests += [f"({x.sql})" for x in p.predicates]
    what = ", ".join(f"{place[t]} AS {t}" for t in p.tags if t not in p.hidden)
    return g.spark.sql(f"SELECT {what} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(tests)}" if tests else ""))


SCHEMA = TRADE
__all__ = ["ALWAYS", "ORDERS", "PREDICATED", "SCHEMA", "TEXT", "draw_params", "pattern", "pattern_sql", "read", "run", "settled_plan", "spark_sql"]
