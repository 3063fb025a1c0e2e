"""The worked example, plans against brute force, statistics, search, sessions."""

import pandas as pd
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st

from patternengine import measures, workloads
from patternengine.dsl import parse_pattern
from patternengine.model import EdgeType, GraphSchema, PropertyGraph, infer_schema
from patternengine.pattern import BindEdge, BindVertex, Edge, Pattern, PatternBuilder, canonical_code, resolve_labels, to_spec, validate
from patternengine.plans import baselines, sparsify
from patternengine.plans.catalogue import Catalogue, build_catalogue, build_catalogue_for, enumerate_motifs, sampled_table_catalogue
from patternengine.plans.estimate import Estimator, ExactEstimator, edge_independence
from patternengine.plans.flow import SinkOp, count_plan, embed, run_in_batches, run_plan
from patternengine.plans.plan import Join, communication_cost, computation_cost, is_worst_case_optimal, plan_cost
from patternengine.plans.planner import bushy, optimize, optimize_exhaustive, plan_given
from patternengine.session import Options, PatternTimeout, Session
from patternengine.sources.graphs import TRADE, load_edge_list, load_graph, save_graph, trade_graph
from tests.brute import match

MICRO = GraphSchema((EdgeType("KNOWS", "Person", "Person"), EdgeType("PURCHASED", "Person", "Product"), EdgeType("LOCATED_IN", "Person", "Place")), ("Person", "Product", "Place"))
MICRO_EDGES = {"KNOWS": [(2, 1), (1, 3), (2, 3)], "PURCHASED": [(2, 4), (1, 4), (1, 5), (3, 5)], "LOCATED_IN": [(1, 6)]}
TRIANGLE = "a:Person -KNOWS-> b:Person; a -PURCHASED-> p:Product; b -PURCHASED-> p"
SMALL = "/root/testdata/sf0.001"


def graph(spark, schema, vertices, edges):
    v = {k: spark.createDataFrame(rows, "id long, age int") for k, rows in vertices.items()}
    return PropertyGraph(spark, schema, v, {k: spark.createDataFrame(rows, "src long, dst long") for k, rows in edges.items()})


@pytest.fixture(scope="module")
def micro(spark):
    return graph(spark, MICRO, {"Person": [(1, 25), (2, 28), (3, 35)], "Product": [(4, 0), (5, 0)], "Place": [(6, 0)]}, MICRO_EDGES)


@pytest.fixture(scope="module")
def micro_local():
    return sparsify.LocalGraph(MICRO, {"Person": 3, "Product": 2, "Place": 1}, {k: pd.DataFrame(v, columns=["src", "dst"]) for k, v in MICRO_EDGES.items()}, dict.fromkeys(MICRO_EDGES, 1.0))


@pytest.fixture(scope="module")
def trade(spark):
    return trade_graph(spark, SMALL).cache()


@pytest.fixture(scope="module")
def trade_local(trade):
    return sparsify.local_graph(trade)


def rows(df):
    return {tuple(r) for r in df.collect()}


def test_worked_example(micro):
    p = parse_pattern(TRIANGLE)
    want = {(2, 1, 4), (1, 3, 5)}
    for method in ("auto", "intersect", "probe", "min_degree", "arrow"):
        assert rows(run_plan(micro, plan_given(p, ["a", "b", "p"]), method)) == want
    young = p.where("a", "a.age < 30").where("b", "b.age < 30")
    assert rows(run_plan(micro, plan_given(young, ["a", "b", "p"]))) == {(2, 1, 4)}
    assert rows(run_plan(micro, plan_given(p.where_pair("a", "b", "a.age > b.age"), ["a", "b", "p"]))) == {(2, 1, 4)}
    assert count_plan(micro, plan_given(p, ["a", "b", "p"]), "intersect") == 2
    assert len(rows(run_plan(micro, plan_given(p.induced(3), ["a", "b"])))) == 3


def test_variance_by_enumeration(micro_local):
    p = parse_pattern(TRIANGLE)
    r = {"KNOWS": 0.6, "PURCHASED": 0.5, "LOCATED_IN": 1.0}
    mean, var = sparsify.expected_by_enumeration(micro_local, p, r)
    assert mean == pytest.approx(2) and var == pytest.approx(11.3333, abs=1e-3)
    assert sparsify.estimator_variance(micro_local, p, r) == pytest.approx(var)


@st.composite
def small_case(draw):
    labels = ["A", "B"]
    types = [EdgeType("R", "A", "A"), EdgeType("S", "A", "B"), EdgeType("T", "B", "A")]
    vertices = {"A": list(range(draw(st.integers(2, 5)))), "B": list(range(draw(st.integers(1, 3))))}
    edges = {}
    for t in types:
        all_ = [(a, b) for a in vertices[t.src] for b in vertices[t.dst] if t.label != "R" or a != b]
        edges[t.label] = set(draw(st.lists(st.sampled_from(all_), max_size=8))) if all_ else set()
    n = draw(st.integers(2, 4))
    b = PatternBuilder().vertex("v0", "A")
    kinds = {"v0": "A"}
    for k in range(1, n + 2):
        new = f"v{k}" if k < n else draw(st.sampled_from(sorted(kinds)))
        old = draw(st.sampled_from(sorted(set(kinds) - {new})))
        label = kinds.get(new) or draw(st.sampled_from(labels))
        options = [(e, way) for e in types for way in (0, 1) if ((e.src, e.dst) if way == 0 else (e.dst, e.src)) == (kinds[old], label)]
        if not options:
            continue
        kinds[new] = label
        b.vertex(new, label)
        e, way = draw(st.sampled_from(options))
        b.edge(*((old, e.label, new) if way == 0 else (new, e.label, old)))
    try:
        return b.build(), vertices, edges, GraphSchema(tuple(types), ("A", "B"))
    except ValueError:
        return PatternBuilder().vertex("v0", "A").vertex("v1", "B").edge("v0", "S", "v1").build(), vertices, edges, GraphSchema(tuple(types), ("A", "B"))


@settings(max_examples=8, deadline=None, suppress_health_check=list(HealthCheck))
@given(small_case())
def test_plans_equal_brute_force(spark, case):
    p, vertices, edges, schema = case
    g = graph(spark, schema, {k: [(v, 0) for v in vs] for k, vs in vertices.items()}, {k: sorted(v) for k, v in edges.items()})
    local = sparsify.LocalGraph(schema, {k: len(v) for k, v in vertices.items()}, {k: pd.DataFrame(sorted(v), columns=["src", "dst"], dtype="int64") for k, v in edges.items()}, dict.fromkeys(edges, 1.0))
    want = match(p, vertices, edges)
    assert local.count(p) == len(want)
    est = ExactEstimator(p, local)
    plans = [optimize(p, est), optimize(p, est, frozenset({"expand"}))]
    for plan in plans:
        assert is_worst_case_optimal(plan)
        for method in ("intersect", "probe"):
            assert rows(run_plan(g, plan, method)) == want
    assert rows(baselines.run_edge_plan(g, baselines.plan_low_order(p, local)).select(*p.tags)) == want
    tree, cost = baselines.plan_binary_join(p, local.count)
    assert rows(baselines.run_join_tree(g, p, tree).select(*p.tags)) == want and cost >= len(want)
    assert rows(workloads.spark_sql(g, p)) == want


def test_codes():
    p = parse_pattern("a:A -R-> b:A; b -R-> c:A; a -S-> d:B")
    q = parse_pattern("z:A -R-> y:A; x:A -R-> z; x -S-> w:B")
    assert canonical_code(p) == canonical_code(q)
    assert canonical_code(p) != canonical_code(parse_pattern("a:A -R-> b:A; b -R-> c:A; b -S-> d:B"))
    assert canonical_code(p) != canonical_code(parse_pattern("a:A -R-> b:A; c:A -R-> b; a -S-> d:B"))
    assert workloads.pattern("w4").automorphisms() == 4 and workloads.pattern("w1").automorphisms() == 1


def test_language():
    p = parse_pattern("a:Customer -KNOWS-> b; b <-KNOWS- c; c -KNOWS- a; a -PURCHASED-> _p\nwhere a.c_acctbal between 1 and 5 and (b.c_acctbal < 3 or b.c_acctbal > 9) and a.c_name = 'x and y'")
    assert [x.tags for x in p.predicates] == [("a",), ("b",), ("a",)] and p.hidden == {"_p"}
    assert Edge("c", "KNOWS", "b") in p.edges and Edge("c", "KNOWS", "a", True) in p.edges
    (typed,) = resolve_labels(p, TRADE)
    assert typed.labels == {"a": "Customer", "b": "Customer", "c": "Customer", "_p": "Part"}
    spec = to_spec(typed)
    assert spec[0] == BindVertex("a", "Customer") and sum(isinstance(x, BindEdge) for x in spec) == 4
    for bad in ("a KNOWS b", "a:Part -KNOWS-> b", "a -NOTHING-> b"):
        with pytest.raises(ValueError):
            validate(parse_pattern(bad), TRADE)
    with pytest.raises(ValueError):
        PatternBuilder().vertex("a").vertex("b").build()
    many = resolve_labels(parse_pattern("x -SUPPLIES-> p; y -CONTAINS-> p"), TRADE)
    assert len(many) == 1 and many[0].labels["y"] == "Order"


def test_inferred_schema(micro):
    found = infer_schema(micro.vertices, micro.edges)
    assert set(found.edge_types) == set(MICRO.edge_types)


def test_motif_numbers():
    got = [sum(len(p.vertices) <= k for p in enumerate_motifs(TRADE, k, two).values()) for k in (2, 3, 4) for two in (False, True)]
    assert got == [16, 17, 77, 94, 655, 1113]


def test_ratios():
    sizes = {"IN_REGION": 25, "BASED_IN": 100, "LIVES_IN": 1500, "KNOWS": 3750, "PLACED": 15000, "CONTAINS": 59945, "FULFILLED_BY": 58785, "SUPPLIES": 51731, "PURCHASED": 59391, "BUYS_FROM": 48518}
    m = 0.1 * sum(sizes.values())
    closed, water = sparsify.stratified_ratios(sizes, m), sparsify.stratified_ratios(sizes, m, "waterfill")
    assert closed["KNOWS"] == pytest.approx(0.79665, abs=1e-4) and closed["PLACED"] == pytest.approx(0.19916, abs=1e-4) and closed["LIVES_IN"] == 1
    assert water["KNOWS"] == 1 and water["PLACED"] == pytest.approx(0.27222, abs=1e-4)
    assert sum(sizes[k] * r for k, r in water.items()) == pytest.approx(m) and sum(sizes[k] * r for k, r in closed.items()) == pytest.approx(22537.15, abs=1)


def test_workload_plans(trade_local):
    for name in ("w1", "w2", "w3", "w7", "w8", "w10"):
        p = workloads.pattern(name).without_predicates()
        est = ExactEstimator(p, trade_local)
        hybrid, expand = optimize(p, est), optimize(p, est, frozenset({"expand"}))
        assert is_worst_case_optimal(hybrid) and plan_cost(hybrid, est) <= plan_cost(expand, est) + 1e-6
        assert any(isinstance(s, Join) for s in hybrid.steps) == (name == "w10")
        assert communication_cost(hybrid, est) + computation_cost(hybrid, est) == pytest.approx(plan_cost(hybrid, est))
    p = workloads.pattern("w2").without_predicates()
    est = ExactEstimator(p, trade_local)
    assert plan_cost(optimize(p, est), est) == pytest.approx(plan_cost(optimize_exhaustive(p, est), est))


def test_optima_at_the_middle_scale(spark):
    """Costs that an independent count of the same tables gave."""
    local = sparsify.local_graph(trade_graph(spark, "/root/testdata/sf0.01"))
    for name, cost, expand_only in (("w1", 32252, 32252), ("w2", 308727, 308727), ("w3", 56630, 56630), ("w7", 61631, 61631), ("w10", 971904, 3524407)):
        p = workloads.pattern(name)
        est = ExactEstimator(p, local)
        assert plan_cost(optimize(p, est), est) == pytest.approx(cost) and plan_cost(optimize(p, est, frozenset({"expand"})), est) == pytest.approx(expand_only)
        settled = workloads.settled_plan(name)
        assert plan_cost(settled, est) <= 1.06 * cost  # the fixed orders are optima up to ties of symmetric vertices


def test_low_order_trap(spark):
    """With counts of single edges the search is misled on the trap pattern, with triangles it is not."""
    local = sparsify.local_graph(trade_graph(spark, "/root/testdata/sf0.01"))
    p = workloads.pattern("e3")
    true = ExactEstimator(p, local)
    best = plan_cost(optimize(p, true), true)
    ratio = {k: plan_cost(optimize(p, Estimator(p, build_catalogue(local, k), local)), true) / best for k in (2, 3)}
    assert ratio[2] > 1.5 and ratio[3] < 1.1


def test_estimates(trade_local):
    cat = build_catalogue(trade_local, 3)
    path = Pattern((("c", "Customer"), ("o", "Order"), ("p", "Part"), ("s", "Supplier")), (Edge("c", "PLACED", "o"), Edge("o", "CONTAINS", "p"), Edge("s", "SUPPLIES", "p")))
    est = Estimator(path, cat, trade_local)
    f = lambda *tags: cat.freq[path.induced(sum(path.bit(t) for t in tags)).code()]
    parts = [f("c", "o", "p") * f("o", "p", "s") / f("o", "p"), f("c", "o", "p") * f("p", "s") / f("p"), f("c", "o") * f("o", "p", "s") / f("o")]
    assert est.freq(path.full) == pytest.approx(sum(parts) / 3)
    clique = workloads.pattern("w7")
    assert Estimator(clique, cat, trade_local).freq(clique.full) > 0 and Estimator(clique, cat, trade_local).overlap(clique) is None
    cop = workloads.pattern("closure_cop")
    true = trade_local.count(cop)
    low = build_catalogue(trade_local, 2)
    assert measures.q_error(Estimator(cop, cat, trade_local).freq(cop.full), true) == 1
    assert measures.q_error(Estimator(cop, low, trade_local).freq(cop.full), true) > 1.5
    assert edge_independence(cop, trade_local) > 0
    one = build_catalogue_for(cop, trade_local)
    assert len(one.freq) == 7 == one.report()["n_motifs"]
    table = sampled_table_catalogue(trade_local, [cop], 300)
    assert measures.q_error(table[cop.code()], true) < 1.5


def test_catalogue_files(spark, trade_local, tmp_path):
    cat = build_catalogue(trade_local, 2)
    cat.save(spark, str(tmp_path / "c"))
    assert Catalogue.load(spark, str(tmp_path / "c"), 2).freq == cat.freq
    p = workloads.pattern("w1")
    cat.observe(p)
    assert cat.pending and cat.refresh(trade_local) == 1 and cat.get(p) == 34
    assert cat.to_frame(spark).count() == 17
    links = build_catalogue(trade_local, 3).expand_edges(p.code(), trade_local)
    assert links and all(len(x["new_edges"]) == 2 for x in links)


def test_unbiased(trade):
    p, true = workloads.pattern("w3"), 59
    sizes = trade.edge_counts()
    got = []
    full = {k: trade.edges[k].toPandas() for k in ("BUYS_FROM", "LIVES_IN", "BASED_IN")}
    ratios = {"BUYS_FROM": 0.5, "LIVES_IN": 0.8, "BASED_IN": 1.0}
    for seed in range(200):
        kept = {k: df.sample(frac=1, random_state=seed)[pd.Series(__import__("numpy").random.default_rng(seed).random(len(df))).values < ratios[k]] for k, df in full.items()}
        got.append(sparsify.estimate_on_sparse(sparsify.LocalGraph(TRADE, {}, kept, ratios), p))
    stats = measures.estimator_bias(got, true)
    assert abs(stats["bias"]) < 4 * (stats["variance"] / 200) ** 0.5 and sizes["KNOWS"] == 83
    local = sparsify.local_graph(trade, 0.2, seed=3)
    assert sum(map(len, local.edges.values())) < 0.3 * sum(sizes.values())
    assert local.edges["KNOWS"].equals(sparsify.local_graph(trade, 0.2, seed=3).edges["KNOWS"])


def test_flow_and_batches(trade):
    p = workloads.pattern("w2")
    plan = plan_given(p, ["a", "b", "p"])
    flow = embed(plan)
    assert isinstance(flow[-1], SinkOp) and sum(isinstance(x, SinkOp) for x in flow) == 1
    seen = []
    run_in_batches(trade, plan, 3, lambda df, k: seen.extend(df.collect()))
    assert len(seen) == 547 == len({tuple(r) for r in seen})
    both = bushy(workloads.pattern("w10"), ["b", "a", "p"], ["d", "c", "p"])
    assert run_plan(trade, both).count() == 1236


def test_plan_shape(trade):
    text = run_plan(trade, workloads.settled_plan("w2"))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text and "Python" not in text


def test_session(trade):
    s = Session(trade, Options(rate=0.5))
    text = "a:Customer -KNOWS-> b; a -PURCHASED-> p; b -PURCHASED-> p"
    assert s.submit(text).count() == 547
    assert s.submit(text).then(lambda d: d.groupBy("p").count().orderBy("p").limit(3)).collect()
    assert s.submit(text + "; where a.c_acctbal < 0").count() < 547
    info = s.explain(text)
    assert info["cost"] > 0 and len(info["steps"]) == 3 and s.log_frame().count() == 3
    with pytest.raises(PatternTimeout):
        s.submit(workloads.TEXT["w4"], timeout_s=0.05).count()
    assert s.submit(text).count() == 547


def test_homomorphism(micro):
    p = parse_pattern("a:Person -KNOWS-> b:Person; c:Person -KNOWS-> b")
    loose = Pattern(p.vertices, p.edges, semantics="homomorphism")
    assert len(rows(run_plan(micro, plan_given(p, ["a", "b", "c"])))) == 2 and len(rows(run_plan(micro, plan_given(loose, ["a", "b", "c"])))) == 5


def test_files(spark, micro, tmp_path):
    save_graph(micro, str(tmp_path / "g"))
    again = load_graph(spark, str(tmp_path / "g"), MICRO)
    assert rows(run_plan(again, plan_given(parse_pattern(TRIANGLE), ["a", "b", "p"]))) == {(2, 1, 4), (1, 3, 5)}
    (tmp_path / "e.txt").write_text("# remark\n1 2\n2 3\n1 3\n1 3\n")
    g = load_edge_list(spark, str(tmp_path / "e.txt"), "R", "V")
    p = parse_pattern("a:V -R-> b:V; b -R-> c:V; a -R-> c")
    assert rows(run_plan(g, plan_given(p, ["a", "b", "c"]))) == {(1, 2, 3)}
    chunks = g.chunked_adjacency("R", chunk=1).collect()
    assert sorted(x for r in chunks for x in r["nbrs"]) == [2, 3, 3]


def test_measures():
    assert measures.slowdown_rate(2.45, 1) == pytest.approx(245) and measures.pct_slower([1, 2], [1.59, 3.18]) == pytest.approx(59)
    assert measures.speedup([1, 1], [4, 16]) == {"mean": 10, "geometric": pytest.approx(8), "most": 16}
    assert measures.downgrade_rate({1.0: 100, 0.1: 105, 0.01: 300, 0.001: 100}) == 0.1
    assert measures.q_error(2, 8) == measures.q_error(8, 2) == 4


def test_predicates_keep_string_literals(spark):
    from patternengine.operators.steps import renamed

    name = lambda t, n: f"{t}__{n}"
    assert renamed("a.c_name = 'a.c_name' and b.x < 1.5", ("a", "b"), name) == "a__c_name = 'a.c_name' and b__x < 1.5"
    assert renamed("a.n = 'it''s a.n' or a.n = \"a.n\"", ("a",), name) == "a__n = 'it''s a.n' or a__n = \"a.n\""
    g = trade_graph(spark, "/root/testdata/sf0.001")
    first = g.vertices["Customer"].select("c_name").orderBy("id").first()[0]
    s = Session(g)
    assert s.submit(f"a:Customer -LIVES_IN-> n:Nation; where a.c_name = '{first}'").count() == 1
    assert s.submit("a:Customer -LIVES_IN-> n:Nation; where a.c_name = 'a.c_name'").count() == 0


def test_spark_counts_equal_local_ones(spark, monkeypatch):
    g = trade_graph(spark, "/root/testdata/sf0.001")
    local = sparsify.local_graph(g)
    monkeypatch.setattr(sparsify, "MOST_EDGES", 10)
    far = sparsify.local_graph(g)
    assert isinstance(far, sparsify.SparkCounts)
    for name in ("w1", "w2", "w3", "closure_cop"):
        p = workloads.pattern(name).without_predicates()
        for m in p.masks():
            q = p.induced(m)
            assert far.count(q) == local.count(q), (name, p.members(m))
    p = workloads.pattern("w2").without_predicates()
    e = next(x for x in p.edges if x.label == "PURCHASED")
    for tags in (("a",), ("a", "b")):
        small = p.induced(sum(p.bit(t) for t in tags))
        assert abs(far.mean_neighbours(small, e, "p") - local.mean_neighbours(small, e, "p")) < 1e-9
    assert Session(g).submit(workloads.query_text("w2")).count() == local.count(p)


def test_unknown_scheme_and_cut_search_raise(spark):
    g = trade_graph(spark, "/root/testdata/sf0.001")
    with pytest.raises(ValueError):
        sparsify.sparsify(g, 0.5, scheme="degree_biased")


def test_the_settled_w9_grows_with_the_tables(trade_local):
    """Four copies of everything but nations and regions give four times the mappings of each step, not sixteen."""
    fixed = {"Nation", "Region"}

    def copied(t):
        e = trade_local.edges[t.label]
        moved = [e.assign(src=e.src + k * 10**6 * (t.src not in fixed), dst=e.dst + k * 10**6 * (t.dst not in fixed)) for k in range(4)]
        return pd.concat(moved).drop_duplicates()

    counts = {k: n if k in fixed else 4 * n for k, n in trade_local.vertex_counts.items()}
    more = sparsify.LocalGraph(TRADE, counts, {t.label: copied(t) for t in TRADE.edge_types}, trade_local.ratios)
    plan = workloads.settled_plan("w9")
    for mask in plan.masks:
        q = plan.pattern.induced(mask)
        assert more.count(q) <= 4 * trade_local.count(q), plan.pattern.members(mask)


def test_counts_list_no_mappings(trade_local):
    """The bow-tie and the path are counted in joins far smaller than their mappings, on the driver and by Spark's order alike."""
    from patternengine.plans import counting

    limit, most = 6000, 0
    for name in ("w10", "w5", "w2"):
        p = workloads.pattern(name).without_predicates()
        for m in p.masks():
            q = p.induced(m)
            if q.edges:
                most = max(most, n := len(trade_local.mappings(q)))
                assert counting.count_mappings(q, counting.Local(trade_local, limit)) == n
    assert most > 2 * limit
    loops = sparsify.LocalGraph(GraphSchema((EdgeType("R", "V", "V"),), ("V",)), {"V": 3}, {"R": pd.DataFrame([(1, 1), (1, 2), (2, 1), (2, 3)], columns=["src", "dst"])}, {"R": 1.0})
    path = parse_pattern("a:V -R-> b:V; b -R-> c:V")
    assert loops.count(path) == 1
    assert loops.count(Pattern(path.vertices, path.edges, semantics="homomorphism")) == 6


def test_a_catalogue_counts_what_is_asked_for(trade_local, monkeypatch):
    asked = []
    count = sparsify.LocalGraph.count
    monkeypatch.setattr(sparsify.LocalGraph, "count", lambda self, p: asked.append(p.code()) or count(self, p))
    cat = build_catalogue(trade_local, 3)
    p = workloads.pattern("closure_cop").without_predicates()
    assert p.code() in cat.freq and not asked
    assert cat.freq[p.code()] == cat.get(p) == trade_local.count(p) and set(asked) == {p.code()}
    assert len(cat.freq) == 77 and len(set(asked)) == 77


def test_a_session_joins_the_wedges_of_a_butterfly(spark):
    """By this engine's cost of a join the default run makes w4 of two wedges, and its answer is that of the settled plan."""
    s = Session(trade_graph(spark, "/root/testdata/sf0.01"))
    p = workloads.pattern("w4")
    last = s.plan(p).how(p.full)
    assert isinstance(last, Join) and {len(p.members(last.left)), len(p.members(last.right))} == {3}
    assert s.submit(workloads.query_text("w4")).count() == workloads.run(s.graph, "w4").count()


def test_motif_counts_look_at_the_tables(spark, trade):
    from patternengine.plans.statistics_queries import motif_counts, present_schema

    assert [r["motifs"] for r in motif_counts(spark, SMALL).orderBy("level", "two_way").collect()] == [16, 17, 77, 94, 655, 1113]
    without = PropertyGraph(spark, TRADE, trade.vertices, {k: e.limit(0) if k == "KNOWS" else e for k, e in trade.edges.items()})
    schema = present_schema(without)
    assert len(schema.edge_types) == 9 and len(enumerate_motifs(schema, 2)) == 15


def test_inverse_ratios_come_from_a_table(spark):
    import duckdb

    from patternengine.operators import relational

    con = duckdb.connect()
    con.execute(f"create view lineitem as select * from '{SMALL}/lineitem.parquet'")
    want = con.execute(relational.ORACLES["product_of_inverse_ratios"]).fetchall()
    got = relational.QUERIES["product_of_inverse_ratios"](spark, SMALL)
    assert got.inputFiles() and rows(got) == set(want) and len(want) > 1000


def test_the_two_halves_of_a_bow_tie_are_counted_once(trade_local, monkeypatch):
    from patternengine.plans import counting

    made = []
    total = counting._total
    monkeypatch.setattr(counting, "_total", lambda *a: made.append(1) or total(*a))
    local = sparsify.LocalGraph(TRADE, trade_local.vertex_counts, trade_local.edges, trade_local.ratios)
    p = workloads.pattern("w10").without_predicates()
    optimize(p, ExactEstimator(p, local))
    assert len(made) == len(local.terms) < 60
    optimize(p, ExactEstimator(p, local))
    assert len(made) == len(local.terms)


def cheapest_joins(p, local, alpha=60.0):
    """The least cost of a plan of joins, over all sets of sub-patterns: each is split in every way, from the whole pattern down."""
    n = len(p.edges)
    parts = {}
    for m in range(1, 1 << n):
        edges = tuple(e for i, e in enumerate(p.edges) if m >> i & 1)
        parts[m] = Pattern(tuple(v for v in p.vertices if any(v[0] in (e.src, e.dst) for e in edges)), edges)
    size = {m: local.count(q) for m, q in parts.items() if q.connected(q.full)}
    splits = {m: sorted((alpha * (size[a] + size[b]), a, b) for a in size for b in size if a < b < m and a | b == m and set(parts[a].tags) & set(parts[b].tags)) for m in size}
    best = [float("inf")]

    def go(todo, seen, cost):
        if not todo:
            best[0] = min(best[0], cost)
            return
        m = max(todo, key=lambda x: (x.bit_count(), x))
        others = sum(splits[x][0][0] for x in todo - {m})
        for step, a, b in splits[m]:
            if cost + step + others >= best[0]:
                break
            new = {x for x in (a, b) if x not in seen and x.bit_count() > 1}
            go(todo - {m} | new, seen | new, cost + step + sum(size[x] for x in new))

    whole = (1 << n) - 1
    go(frozenset({whole}), frozenset({whole}), sum(size[1 << i] for i in range(n)) + size[whole])
    return best[0]


def test_planned_costs_have_the_optimum_of_joins(spark, trade_local, micro_local):
    from patternengine.plans.statistics_queries import QUERIES

    tree, cost = baselines.plan_join_only(parse_pattern(TRIANGLE), ExactEstimator(parse_pattern(TRIANGLE), micro_local))
    assert cost == 3 + 4 + 4 + (4 + 60 * 7) + (2 + 60 * 8) and len(tree.edges) == 3  # edges, a wedge by KNOWS, the triangle
    got = {r["workload"]: r for r in QUERIES["planned_costs"](spark, SMALL).collect()}
    assert set(got) == {"w1", "w2", "w3", "w5", "w7", "w10"}
    for name, r in got.items():
        assert r["join_only"] == cheapest_joins(workloads.pattern(name).without_predicates(), trade_local) > r["hybrid"]


def test_join_trees_whose_parts_overlap_give_the_mappings(trade, trade_local):
    """The two triangles of w5 share an edge; joined they are its mappings."""
    p = workloads.pattern("w5")
    tree, _ = baselines.plan_join_only(p, ExactEstimator(p, trade_local))
    assert tree.left.edges & tree.right.edges
    assert rows(baselines.run_join_tree(trade, p, tree)) == rows(run_plan(trade, workloads.settled_plan("w5")))


def test_join_search_counts_no_dear_sub_pattern(trade_local):
    """What is beyond the cost of a whole plan before it is counted is not counted: w5 needs no four-cycle of purchases."""
    asked = []

    class Watched(ExactEstimator):
        def estimate(self, q):
            asked.append(q)
            return super().estimate(q)

    p = workloads.pattern("w5")
    baselines.plan_join_only(p, Watched(p, trade_local))
    four = Pattern(p.vertices, tuple(e for e in p.edges if e.label == "PURCHASED")).code()
    assert four not in {q.code() for q in asked} and len(asked) == len(set(asked))
    empty = sparsify.LocalGraph(TRADE, trade_local.vertex_counts, {k: e.iloc[:0] for k, e in trade_local.edges.items()}, trade_local.ratios)
    assert baselines.plan_join_only(p, ExactEstimator(p, empty))[1] == 0
