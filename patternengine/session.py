"""Interactive sessions: submit a succession of patterns against one graph."""

from __future__ import annotations

import threading
import time
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from patternengine.dsl import parse_pattern
from patternengine.model import PropertyGraph
from patternengine.pattern import Pattern, resolve_labels
from patternengine.plans.catalogue import Catalogue, build_catalogue
from patternengine.plans.estimate import Estimator
from patternengine.plans.flow import embed, flow_to_df
from patternengine.plans.plan import ALPHA_EXPAND, Plan, communication_cost, plan_cost
from patternengine.plans.planner import optimize
from patternengine.plans.sparsify import LocalGraph, local_graph


#: Edges that a session samples for its statistics unless it is given a rate.
SAMPLE_EDGES = 500_000
#: Cost of a row that goes into a join against one that an expansion makes, here: ``calibrate`` gave 15.5 on the purchases
#: of sf0.1 (8 cores). The published 60 belongs to another cluster; by it w4 lists every third part of every wedge.
JOIN_ON_SPARK = 15.0


class PatternTimeout(Exception):
    """A query ran longer than it was given."""


@dataclass
class Options:
    """``rate`` is the share of edges that statistics look at; by default as many edges as ``SAMPLE_EDGES``, or all."""

    level: int = 3
    rate: float | None = None
    scheme: str = "stratified"
    budget_rule: str = "closed_form"
    alpha_join: float = JOIN_ON_SPARK
    alpha_expand: float = ALPHA_EXPAND
    ops: frozenset[str] = frozenset({"expand", "join"})
    method: str = "auto"
    timeout_s: float | None = None
    seed: int = 42


@dataclass
class Result:
    """A lazy answer; the relational tail is built on ``df`` and the action may be timed out."""

    df: DataFrame
    timeout_s: float | None = None

    def collect(self) -> list[Row]:
        return _timed(self.df, self.timeout_s, lambda d: d.collect())

    def count(self) -> int:
        return _timed(self.df, self.timeout_s, lambda d: d.count())

    def then(self, f) -> Result:
        return Result(f(self.df), self.timeout_s)


def _timed(df: DataFrame, seconds: float | None, action):
    if seconds is None:
        return action(df)
    sc, tag = df.sparkSession.sparkContext, f"pattern-{uuid.uuid4()}"
    late, done = threading.Event(), threading.Event()

    def watch() -> None:
        if not done.wait(seconds):
            late.set()
            while not done.wait(0.1):  # a job may start after the first call
                sc.cancelJobsWithTag(tag)

    sc.addJobTag(tag)
    threading.Thread(target=watch, daemon=True).start()
    try:
        return action(df)
    except Exception as e:
        if late.is_set():
            raise PatternTimeout(f"more than {seconds} s") from e
        raise
    finally:
        done.set()
        sc.removeJobTag(tag)


@dataclass
class Session:
    graph: PropertyGraph
    options: Options = field(default_factory=Options)
    log: list[dict] = field(default_factory=list)
    _local: LocalGraph | None = None
    _catalogue: Catalogue | None = None
    _plans: dict[str, list[tuple[Pattern, Plan]]] = field(default_factory=dict)

    @property
    def local(self) -> LocalGraph:
        if self._local is None:
            o = self.options
            self._local = local_graph(self.graph, o.rate, o.scheme, o.seed, o.budget_rule, SAMPLE_EDGES if o.rate is None else None)
        return self._local

    @property
    def catalogue(self) -> Catalogue:
        if self._catalogue is None:
            self._catalogue = build_catalogue(self.local, self.options.level)
        return self._catalogue

    def plan(self, p: Pattern) -> Plan:
        """The plan of a typed pattern; the search is skipped for a pattern searched before."""
        code = p.without_predicates().code()
        for q, plan in self._plans.get(code, []):
            if q.vertices == p.vertices and q.edges == p.edges:
                return Plan(p, plan.masks, plan.steps)
        o = self.options
        plan = optimize(p, Estimator(p, self.catalogue, self.local), o.ops, o.alpha_join, o.alpha_expand)
        self._plans.setdefault(code, []).append((p.without_predicates(), plan))
        return plan

    def submit(self, query: str | Pattern, timeout_s: float | None = None) -> Result:
        """Answer a pattern. Labels left out are completed; several typings give the union of their answers."""
        begun = time.perf_counter()
        p = parse_pattern(query) if isinstance(query, str) else query
        out = None
        for typed in resolve_labels(p, self.graph.schema):
            if not typed.predicates:
                self.catalogue.observe(typed)
            df = flow_to_df(self.graph, typed, embed(self.plan(typed), self.options.method))
            out = df if out is None else out.unionByName(df)
        self.log.append({"submitted": time.time(), "code": p.code(), "has_predicates": bool(p.predicates), "seconds": time.perf_counter() - begun})
        return Result(out, timeout_s if timeout_s is not None else self.options.timeout_s)

    def explain(self, query: str | Pattern) -> dict:
        p = parse_pattern(query) if isinstance(query, str) else query
        typed = resolve_labels(p, self.graph.schema)[0]
        plan, est = self.plan(typed), Estimator(typed, self.catalogue, self.local)
        o = self.options
        return {
            "steps": plan.describe(),
            "frequencies": {",".join(typed.members(m)): est.freq(m) for m in sorted(plan.masks)},
            "communication": communication_cost(plan, est),
            "cost": plan_cost(plan, est, o.alpha_join, o.alpha_expand),
            "flow": [repr(x) for x in embed(plan, o.method)],
        }

    def log_frame(self) -> DataFrame:
        rows = [(x["submitted"], x["code"], x["has_predicates"], x["seconds"]) for x in self.log]
        df = self.graph.spark.createDataFrame(rows, "at double, code string, has_predicates boolean, seconds double")
        return df.withColumn("submitted", F.timestamp_seconds("at")).drop("at")


def calibrate(graph: PropertyGraph, edge: str = "PURCHASED") -> tuple[float, float]:
    """Cost constants of this machine: seconds of a join over rows in, against an expansion over rows out."""
    g, e = graph, graph.edges[edge]

    def seconds(df: DataFrame) -> float:
        t = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        return time.perf_counter() - t

    n = e.count()
    a, b = e.select(F.col("src").alias("x"), F.col("dst").alias("y")), e.select(F.col("src").alias("x"), F.col("dst").alias("z"))
    out = a.join(b, "x").count()
    join = seconds(a.hint("shuffle_hash").join(b.groupBy("x").count(), "x")) / max(1, 2 * n)
    expand = seconds(a.join(g.adjacency(edge).select(F.col("vid").alias("x"), F.explode("nbrs").alias("z")), "x")) / max(1, out)
    return max(1.0, join / expand), 1.0
