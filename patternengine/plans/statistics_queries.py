"""Queries over the statistics: label sizes, ratios, motif frequencies, expansion factors, plan sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine import workloads as W
from patternengine.model import GraphSchema, PropertyGraph
from patternengine.operators import steps
from patternengine.pattern import Edge, Pattern
from patternengine.plans.baselines import plan_join_only
from patternengine.plans.catalogue import build_catalogue, enumerate_motifs
from patternengine.plans.estimate import Estimator, ExactEstimator
from patternengine.plans.flow import run_plan
from patternengine.plans.plan import plan_cost
from patternengine.plans.planner import optimize
from patternengine.plans.sparsify import estimate_on_sparse, local_graph, stratified_ratios
from patternengine.sources.graphs import TRADE, trade_graph


def edge_counts(s: SparkSession, d: str) -> DataFrame:
    g = trade_graph(s, d)
    out = None
    for label, e in g.edges.items():
        part = e.agg(F.count(F.lit(1)).alias("n")).select(F.lit(label).alias("label"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def vertex_counts(s: SparkSession, d: str) -> DataFrame:
    g = trade_graph(s, d)
    out = None
    for label, v in g.vertices.items():
        part = v.agg(F.count(F.lit(1)).alias("n")).select(F.lit(label).alias("label"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def _ratios(rule: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        sizes = {r["label"]: r["n"] for r in edge_counts(s, d).collect()}
        r = stratified_ratios(sizes, 0.1 * sum(sizes.values()), rule)
        return s.createDataFrame([(k, sizes[k], round(v, 6)) for k, v in r.items()], "label string, n long, rho double")

    return run


def wedge_counts(g: PropertyGraph) -> DataFrame:
    """Frequencies of all two-edge motifs that share one vertex, by degrees and never by pairs.

    For two edges at a middle vertex the mappings are the products of its two degrees; where both ends are of one
    label, the mappings with equal ends are taken off by counting common neighbours on the edge lists.
    """
    sides = [(t.label, way, t.src if way == "out" else t.dst, t.dst if way == "out" else t.src) for t in g.schema.edge_types for way in ("out", "in")]
    parts = []
    for i, (la, wa, mid, enda) in enumerate(sides):
        for lb, wb, mid2, endb in sides[i:]:
            if mid2 != mid:
                continue
            a = g.degrees(la, wa).withColumnRenamed("deg", "da")
            b = g.degrees(lb, wb).withColumnRenamed("deg", "db")
            whole = a.join(b, "vid").agg(F.sum(F.col("da") * F.col("db")).alias("n"))
            if enda == endb:
                same = g.directed(la, wa).join(g.directed(lb, wb), ["vid", "nbr"]).agg(F.count(F.lit(1)).alias("m"))
                whole = whole.withColumn("k", F.lit(0)).join(same.withColumn("k", F.lit(0)), "k").select((F.coalesce("n", F.lit(0)) - F.col("m")).alias("n"))
            parts.append(whole.select(F.lit(f"{mid}: {la} {wa}, {lb} {wb}").alias("motif"), F.coalesce("n", F.lit(0)).cast("long").alias("n")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


#: Motifs whose exact frequency is registered: one of each kind of level 2 and the telling triangles of level 3.
LEVEL3 = {"knows_triangle": "w1", "co_purchase": "w2", "local_trade": "w3", "closure_cop": "closure_cop", "closure_ops": "closure_ops"}


def motif_frequencies_l3(s: SparkSession, d: str) -> DataFrame:
    g, out = trade_graph(s, d), None
    for name, w in LEVEL3.items():
        part = run_plan(g, W.settled_plan(w)).agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("motif"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def expansion_factors(s: SparkSession, d: str) -> DataFrame:
    """Mean neighbours of a label's vertices along each edge label and direction, vertices without edges included."""
    g, out = trade_graph(s, d), None
    for t in g.schema.edge_types:
        for way, label in (("out", t.src), ("in", t.dst)):
            e = g.edges[t.label].agg(F.count(F.lit(1)).alias("e")).withColumn("k", F.lit(0))
            v = g.vertices[label].agg(F.count(F.lit(1)).alias("v")).withColumn("k", F.lit(0))
            part = e.join(v, "k").select(F.lit(t.label).alias("label"), F.lit(way).alias("dir"), F.round(F.col("e") / F.col("v"), 6).alias("sigma"))
            out = part if out is None else out.unionByName(part)
    return out


def plan_intermediates(s: SparkSession, d: str) -> DataFrame:
    """Mappings of each sub-pattern along the settled plan of the bow-tie pattern."""
    g, plan, out = trade_graph(s, d), W.settled_plan("w10"), None
    p = plan.pattern
    for step in plan.ordered():
        tags = p.members(step.target)
        q = p.induced(step.target)
        sub = W.settled_plan("w2", W.pattern("w2")) if len(tags) == 3 else None
        if len(tags) == 1:
            df = steps.scan(g, p, tags[0])
        elif len(tags) == 2:
            df = steps.edge_scan(g, p, q.edges[0])
        elif sub is not None:
            df = run_plan(g, sub)
        else:
            df = run_plan(g, plan)
        part = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(",".join(tags)).alias("tags"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def overlap_estimate(s: SparkSession, d: str) -> DataFrame:
    """A path of three edges estimated from its two overlapping wedges, beside the truth."""
    p = Pattern((("c", "Customer"), ("o", "Order"), ("p", "Part"), ("s", "Supplier")), (Edge("c", "PLACED", "o"), Edge("o", "CONTAINS", "p"), Edge("s", "SUPPLIES", "p")))
    local = local_graph(trade_graph(s, d).only({e.label for e in p.edges}))
    est = Estimator(p, build_catalogue(local, 3), local)
    row = ("customer-order-part-supplier", round(est.freq(p.full), 3), local.count(p))
    local.close()
    return s.createDataFrame([row], "motif string, estimate double, exact long")


def estimates_on_sparse(s: SparkSession, d: str) -> DataFrame:
    g = trade_graph(s, d)
    rows = []
    for scheme in ("stratified", "uniform"):
        local = local_graph(g, 0.3, scheme)
        rows += [(scheme, w, float(estimate_on_sparse(local, W.pattern(w).without_predicates()))) for w in ("w1", "w2", "w3")]
    return s.createDataFrame(rows, "scheme string, workload string, estimate double")


def catalogue_edges(s: SparkSession, d: str) -> DataFrame:
    local = local_graph(trade_graph(s, d), 0.2)
    cat = build_catalogue(local, 3)
    rows = []
    for code, p in cat.motifs.items():
        if len(p.vertices) == 3:
            rows += [(x["left_code"], x["dst_code"], x["right_code"], float(x["right_freq"])) for x in cat.join_edges(code)]
    local.close()
    return s.createDataFrame(rows, "left_code string, dst_code string, right_code string, right_freq double")


def present_schema(g: PropertyGraph) -> GraphSchema:
    """The part of the schema that the tables have rows of."""
    edges, vertices = g.edge_counts(), g.vertex_counts()
    return GraphSchema(tuple(t for t in g.schema.edge_types if edges[t.label] and vertices[t.src] and vertices[t.dst]), tuple(v for v in g.schema.vertex_labels if vertices[v]))


def motif_counts(s: SparkSession, d: str) -> DataFrame:
    """Motifs by level over the labels that the tables have; a label without rows makes none."""
    schema = present_schema(trade_graph(s, d))
    rows = []
    for k in (2, 3, 4):
        for two in (False, True):
            rows.append((k, two, sum(len(p.vertices) <= k for p in enumerate_motifs(schema, k, two).values())))
    return s.createDataFrame(rows, "level int, two_way boolean, motifs int")


def planned(s: SparkSession, d: str) -> DataFrame:
    """Costs of the hybrid, expansion-only and join-only optima with exact statistics, for the smaller patterns."""
    names = ("w1", "w2", "w3", "w5", "w7", "w10")
    local = local_graph(trade_graph(s, d).only({e.label for w in names for e in W.pattern(w).edges}))
    rows = []
    for w in names:
        p = W.pattern(w).without_predicates()
        est = ExactEstimator(p, local)
        hybrid, expand = optimize(p, est), optimize(p, est, frozenset({"expand"}))
        _, join = plan_join_only(p, est)
        rows.append((w, round(plan_cost(hybrid, est), 3), round(plan_cost(expand, est), 3), round(join, 3), "; ".join(hybrid.describe())))
    local.close()
    return s.createDataFrame(rows, "workload string, hybrid double, expand_only double, join_only double, steps string")


QUERIES = {
    "graph_edge_counts": edge_counts,
    "graph_vertex_counts": vertex_counts,
    "sparsify_ratios": _ratios("closed_form"),
    "sparse_ratios_closed": _ratios("closed_form"),
    "sparse_ratios_waterfill": _ratios("waterfill"),
    "motif_frequencies_l2": lambda s, d: wedge_counts(trade_graph(s, d)),
    "motif_frequencies_l3": motif_frequencies_l3,
    "expansion_factors": expansion_factors,
    "plan_intermediates": plan_intermediates,
    "overlap_estimate": overlap_estimate,
    "estimate_on_sparse": estimates_on_sparse,
    "catalogue_edges": catalogue_edges,
    "motif_counts": motif_counts,
    "planned_costs": planned,
}
_E = W.EDGE_SQL
_COUNTS = " UNION ALL ".join(f"SELECT '{k}' AS label, count(*)::BIGINT AS n FROM ({q})" for k, q in _E.items() if k != "FOLLOWS")
_V = {k: v for k, v in W.VERTEX_SQL.items() if k != "User"}
_SPENT = "WITH c AS (" + _COUNTS + "), m AS (SELECT 0.1::DOUBLE * sum(n) AS budget, count(*) AS l FROM c) "
_NAMES = {"knows_triangle": "w1", "co_purchase": "w2", "local_trade": "w3", "closure_cop": "closure_cop", "closure_ops": "closure_ops"}


def _wedge_sql() -> str:
    sides = [(t.label, way, t.src if way == "out" else t.dst, t.dst if way == "out" else t.src) for t in TRADE.edge_types for way in ("out", "in")]
    withs = ", ".join(f"{k.lower()}_e AS MATERIALIZED ({q})" for k, q in _E.items() if k != "FOLLOWS")
    parts = []
    for i, (la, wa, mid, enda) in enumerate(sides):
        for lb, wb, mid2, endb in sides[i:]:
            if mid2 == mid:
                ka, na = ("src", "dst") if wa == "out" else ("dst", "src")
                kb, nb = ("src", "dst") if wb == "out" else ("dst", "src")
                degrees = f"SELECT sum(x.d * y.d) FROM (SELECT {ka} AS k, count(*) AS d FROM {la.lower()}_e GROUP BY 1) x JOIN (SELECT {kb} AS k, count(*) AS d FROM {lb.lower()}_e GROUP BY 1) y ON x.k = y.k"
                less = f" - (SELECT count(*) FROM {la.lower()}_e x JOIN {lb.lower()}_e y ON x.{ka} = y.{kb} AND x.{na} = y.{nb})" if enda == endb else ""
                parts.append(f"SELECT '{mid}: {la} {wa}, {lb} {wb}' AS motif, (coalesce(({degrees}), 0){less})::BIGINT AS n")
    return f"WITH {withs} " + " UNION ALL ".join(parts)


ORACLES = {
    "graph_edge_counts": _COUNTS,
    "graph_vertex_counts": " UNION ALL ".join(f"SELECT '{k}' AS label, count(*)::BIGINT AS n FROM {t}" for k, (t, _) in _V.items()),
    "sparsify_ratios": _SPENT + "SELECT label, n, round(least(1.0, budget / (l * n)), 6) AS rho FROM c, m",
    "sparse_ratios_closed": _SPENT + "SELECT label, n, round(least(1.0, budget / (l * n)), 6) AS rho FROM c, m",
    # the level is what is left after the labels smaller than it, shared by the rest
    "sparse_ratios_waterfill": _SPENT
    + ", r AS (SELECT label, n, (budget - coalesce(sum(n) OVER (ORDER BY n, label ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / (l - row_number() OVER (ORDER BY n, label) + 1) AS level FROM c, m), "
    "t AS (SELECT level AS tau FROM r WHERE level <= n ORDER BY n, label LIMIT 1) SELECT label, n, round(least(1.0, coalesce(tau, n) / n), 6) AS rho FROM r, t",
    "motif_frequencies_l2": _wedge_sql(),
    "motif_frequencies_l3": " UNION ALL ".join(f"SELECT '{k}' AS motif, n FROM ({W.pattern_sql(W.pattern(w), 'count(*)::BIGINT AS n')})" for k, w in _NAMES.items()),
    "expansion_factors": " UNION ALL ".join(
        f"SELECT '{t.label}' AS label, '{way}' AS dir, round((SELECT count(*) FROM ({_E[t.label]}))::DOUBLE / (SELECT count(*) FROM {_V[v][0]}), 6) AS sigma" for t in TRADE.edge_types for way, v in (("out", t.src), ("in", t.dst))
    ),
}
_bow = {"b": "SELECT count(*) FROM customer", "a,b": f"SELECT count(*) FROM ({_E['KNOWS']})", "a,b,p": W.pattern_sql(W.pattern("w2"), "count(*)"), "d": "SELECT count(*) FROM customer", "c,d": f"SELECT count(*) FROM ({_E['KNOWS']})", "p,c,d": W.pattern_sql(W.pattern("w2"), "count(*)"), "a,b,p,c,d": W.pattern_sql(W.pattern("w10"), "count(*)")}
ORACLES["plan_intermediates"] = " UNION ALL ".join(f"SELECT '{k}' AS tags, ({q})::BIGINT AS n" for k, q in _bow.items())
