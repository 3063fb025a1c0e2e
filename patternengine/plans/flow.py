"""Dataflows: a plan embedded into five kinds of operators, and lowered to one lazy DataFrame."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternengine.model import PropertyGraph
from patternengine.operators import steps
from patternengine.pattern import Edge, Pattern
from patternengine.plans.plan import EdgeScan, Expand, Join, Plan, Scan


@dataclass(frozen=True)
class SourceOp:
    out: int
    tag: str = ""
    edge: Edge | None = None


@dataclass(frozen=True)
class FlatMapOp:
    """Bind the neighbours along one edge: no, one or many rows for each row."""

    out: int
    source: int
    new: str
    edge: Edge


@dataclass(frozen=True)
class MapOp:
    """Attach a pending set or intersect it with another: one row for each row."""

    out: int
    source: int
    new: str
    edges: tuple[Edge, ...]
    method: str


@dataclass(frozen=True)
class JoinOp:
    out: int
    left: int
    right: int
    hint: str | None = None


@dataclass(frozen=True)
class RepartitionOp:
    """Deal the rows by a bound tag, where its neighbours lie; joins do this by themselves."""

    source: int
    tag: str
    partitions: int


@dataclass(frozen=True)
class SinkOp:
    source: int
    tags: tuple[str, ...]


def embed(plan: Plan, method: str = "auto", hint: str | None = None) -> list:
    """Operators in an order that binds before it uses; exactly one sink, at the end."""
    p, out = plan.pattern, []
    for s in plan.ordered():
        if isinstance(s, Scan):
            out.append(SourceOp(s.target, tag=p.members(s.target)[0]))
        elif isinstance(s, EdgeScan):
            first, *rest = p.edges_in(s.target)
            out.append(SourceOp(s.target, edge=first))
            out += [MapOp(s.target, s.target, e.dst, (e,), "test") for e in rest]
        elif isinstance(s, Expand):
            kind = "probe" if method == "auto" else method
            out.append(FlatMapOp(s.target, s.source, s.new, s.edges[0]) if len(s.edges) == 1 else MapOp(s.target, s.source, s.new, s.edges, kind))
        elif isinstance(s, Join):
            out.append(JoinOp(s.target, s.left, s.right, hint))
    out.append(SinkOp(p.full, tuple(t for t in p.tags if t not in p.hidden)))
    return out


def isomorphism(p: Pattern, left: int, right: int) -> dict[str, str] | None:
    """Tags of one sub-pattern to those of another that differs in names only; shared tags keep their place."""
    mine, other = p.members(left), p.members(right)
    shared = set(p.members(left & right))
    if len(mine) != len(other) or any(set(x.tags) & {*mine, *other} for x in p.predicates):
        return None
    edges = {(e.src, e.label, e.dst, e.both) for e in p.edges_in(right)}
    if len(edges) != len(p.edges_in(left)):
        return None
    for order in permutations(other):
        to = dict(zip(mine, order, strict=True))
        if all(p.labels[a] == p.labels[b] and (a == b or a not in shared) for a, b in to.items()) and all((to[e.src], e.label, to[e.dst], e.both) in edges for e in p.edges_in(left)):
            return to
    return None


def flow_to_df(g: PropertyGraph, p: Pattern, flow: list, sources: dict[int, DataFrame] | None = None, reuse: bool = True) -> DataFrame:
    """The flow as one logical plan; nothing runs yet. ``sources`` may stand in for scans.

    ``reuse`` makes isomorphic halves of a join once; without it AQE may split a skewed join of the two.
    """
    made: dict[int, DataFrame] = {}
    for op in flow:
        if isinstance(op, SourceOp):
            df = (sources or {}).get(op.out)
            if df is None:
                df = steps.scan(g, p, op.tag) if op.edge is None else steps.edge_scan(g, p, op.edge)
            made[op.out] = steps.apply_predicates(g, p, df, df.columns)
        elif isinstance(op, FlatMapOp):
            made[op.out] = steps.apply_predicates(g, p, steps.expand(g, p, made[op.source], op.new, (op.edge,)), [op.new])
        elif isinstance(op, MapOp) and op.method == "test":
            e = op.edges[0]
            pairs = g.directed(e.label, "both" if e.both else "out").select(F.col("vid").alias(e.src), F.col("nbr").alias(e.dst))
            made[op.out] = made[op.source].join(pairs, [e.src, e.dst], "left_semi")
        elif isinstance(op, MapOp):
            made[op.out] = steps.apply_predicates(g, p, steps.expand(g, p, made[op.source], op.new, op.edges, op.method), [op.new])
        elif isinstance(op, JoinOp):
            left, right = made[op.left], made[op.right]
            same = isomorphism(p, op.left, op.right)
            if same and reuse:  # the halves differ in names only: one is made, and its exchange serves both
                left = left.repartition(*[t for t in p.members(op.left & op.right)])
                right = left.select(*[F.col(a).alias(b) for a, b in same.items()])
            df = steps.join(p, left, right, op.hint)
            late = [x for x in p.predicates if set(x.tags) <= set(df.columns) and not (set(x.tags) <= set(left.columns) or set(x.tags) <= set(right.columns))]
            made[op.out] = steps.apply_predicates(g, Pattern(p.vertices, p.edges, tuple(late), p.hidden, p.semantics), df, df.columns) if late else df
        elif isinstance(op, RepartitionOp):
            made[op.source] = made[op.source].repartition(op.partitions, op.tag)
        elif isinstance(op, SinkOp):
            return made[op.source].select(*op.tags)
    raise ValueError("a flow ends in a sink")


def run_plan(g: PropertyGraph, plan: Plan, method: str = "auto", hint: str | None = None, reuse: bool = True) -> DataFrame:
    return flow_to_df(g, plan.pattern, embed(plan, method, hint), reuse=reuse)


def count_plan(g: PropertyGraph, plan: Plan, method: str = "auto") -> int:
    """The number of mappings. A last expansion by sets is summed by their sizes and never unwrapped."""
    p, last = plan.pattern, plan.how(plan.pattern.full)
    late = [x for x in p.predicates if isinstance(last, Expand) and last.new in x.tags]
    if not isinstance(last, Expand) or method != "intersect" or len(last.edges) < 2 or late:
        return run_plan(g, plan, method).count()
    flow = [op for op in embed(plan, method)[:-2]]
    below = flow_to_df(g, p, [*flow, SinkOp(last.source, tuple(p.members(last.source)))])
    df = steps.attach(g, below, last.edges[0], last.new)
    for e in last.edges[1:]:
        df = steps.intersect(g, df, e, last.new)
    pending = F.col(f"{last.new}__set")
    same = [F.col(t) for t in p.members(last.source) if p.labels[t] == p.labels[last.new]]
    size = F.size(F.array_except(pending, F.array(*same)) if same and p.semantics == "injective" else pending)
    return df.agg(F.sum(size.cast("long")).alias("n")).first()["n"] or 0


def run_in_batches(g: PropertyGraph, plan: Plan, batches: int, sink, method: str = "auto") -> None:
    """Run the plan once for each part of its source's vertices; ``sink`` takes the part's rows and its number.

    The same work in total, with a fraction of the intermediate rows alive at a time; a failed part can be run again.
    """
    p, flow = plan.pattern, embed(plan, method)
    first = next((op for op in flow if isinstance(op, SourceOp) and op.tag), None)
    if first is None:
        raise ValueError("the plan has no vertex source to split")
    for k in range(batches):
        part = steps.scan(g, p, first.tag).where(F.pmod(F.xxhash64(first.tag), F.lit(batches)) == k)
        sink(flow_to_df(g, p, flow, {first.out: part}), k)
