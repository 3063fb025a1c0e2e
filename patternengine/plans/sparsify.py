"""Sparsified graphs: an edge subset of bounded size, drawn per label, on which small patterns are counted.

A coin is a hash of (label, source, target, seed), so both stored directions of an edge agree and a draw can be
repeated. Counts scale by the product of the inverse ratios of the pattern's edges, which is unbiased because the
coins are independent and a mapping uses distinct edges.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternengine.model import GraphSchema, PropertyGraph
from patternengine.pattern import Edge, Pattern
from patternengine.plans.counting import WEIGHT, Local, OnSpark, Relation, TooMany, count_mappings


def stratified_ratios(sizes: dict[str, int], budget: float, budget_rule: str = "closed_form") -> dict[str, float]:
    """Keep-probability per label that minimises the variance of a pattern with one edge of each label.

    ``closed_form`` gives every label an equal share of the budget and caps at 1; ``waterfill`` spends what capped
    labels leave over on the others.
    """
    labels = len(sizes)
    if budget_rule == "closed_form":
        return {k: min(1.0, budget / (labels * s)) if s else 1.0 for k, s in sizes.items()}
    if budget_rule != "waterfill":
        raise ValueError(budget_rule)
    left, share, open_ = float(budget), {}, sorted((s, k) for k, s in sizes.items())
    for i, (s, k) in enumerate(open_):
        level = left / (labels - i)
        share[k] = min(1.0, level / s) if s else 1.0
        left -= min(s, level)
    return {k: share[k] for k in sizes}


def uniform_ratios(sizes: dict[str, int], rate: float) -> dict[str, float]:
    return dict.fromkeys(sizes, min(1.0, rate))


@dataclass
class LocalGraph:
    """An edge set of bounded size on the driver, with the ratio each label was kept at."""

    schema: GraphSchema
    vertex_counts: dict[str, int]
    edges: dict[str, pd.DataFrame]
    ratios: dict[str, float]
    terms: dict[str, int] = field(default_factory=dict)
    _counts: dict[str, int | None] = field(default_factory=dict)

    def pairs(self, label: str, both: bool = False) -> pd.DataFrame:
        e = self.edges[label]
        if both:
            e = pd.concat([e, e.rename(columns={"src": "dst", "dst": "src"})[["src", "dst"]]]).drop_duplicates()
        return e

    def mappings(self, p: Pattern, limit: int = 30_000_000) -> pd.DataFrame | None:
        """All mappings of a pattern with edges; None if an intermediate outgrows ``limit``."""
        left = list(p.edges)
        out, bound = None, set()

        def grown(e) -> int:
            """Rows after joining an open edge to what is there."""
            tag, end = (e.src, "src") if e.src in bound else (e.dst, "dst")
            return int(out[tag].map(self.pairs(e.label, e.both)[end].value_counts()).fillna(0).sum())

        while left:
            closing = [e for e in left if e.src in bound and e.dst in bound]
            if out is None:
                e = min(left, key=lambda x: len(self.edges[x.label]))
            elif closing:
                e = closing[0]
            else:
                size, k = min((grown(x), i) for i, x in enumerate(left) if x.src in bound or x.dst in bound)
                if size > limit:
                    return None
                e = left[k]
            left.remove(e)
            df = self.pairs(e.label, e.both).rename(columns={"src": e.src, "dst": e.dst})
            out = df if out is None else out.merge(df, on=[t for t in (e.src, e.dst) if t in bound])
            fresh = {e.src, e.dst} - bound
            bound |= {e.src, e.dst}
            if p.semantics == "injective":
                for a in fresh:
                    for b in bound - {a}:
                        if p.labels[a] == p.labels[b] and (b not in fresh or a < b):
                            out = out[out[a] != out[b]]
        return out

    def count(self, p: Pattern) -> int | None:
        """Mappings of a pattern; None if they cannot be counted with joins of a bounded size."""
        if not p.edges:
            return self.vertex_counts[p.vertices[0][1]]
        code = f"{p.semantics} {p.code()}"
        if code not in self._counts:
            try:
                self._counts[code] = count_mappings(p, Local(self))
            except TooMany:
                self._counts[code] = None
        return self._counts[code]

    def size(self, label: str, both: bool = False) -> int:
        return len(self.pairs(label, both))

    def mean_neighbours(self, small: Pattern, e: Edge, new: str) -> float | None:
        """Mean over the mappings of ``small`` of its neighbours along ``e``, not scaled; None if they are too many."""
        anchor = e.dst if e.src == new else e.src
        degree = self.pairs(e.label, e.both).groupby("dst" if e.src == new else "src").size()
        if not small.edges:
            n = self.vertex_counts[small.vertices[0][1]]
            return float(degree.sum()) / n if n else 0.0
        n = self.count(small)
        try:
            weight = degree.rename(WEIGHT).rename_axis(anchor).reset_index()
            return n and count_mappings(small, Local(self), (anchor, Relation((anchor,), len(weight), weight), f"{e.label} {'both' if e.both else 'in' if e.src == new else 'out'}")) / n
        except TooMany:
            return None

    def close(self) -> None:
        """Nothing is held outside the driver."""

    def scale(self, p: Pattern) -> float:
        return _scale(self.ratios, p)


def _scale(ratios: dict[str, float], p: Pattern) -> float:
    f = 1.0
    for e in p.edges:
        f /= ratios[e.label]
    return f


@dataclass
class SparkCounts:
    """The same answers as ``LocalGraph`` for edge sets beyond the driver: counts are Spark jobs, asked for once."""

    graph: PropertyGraph
    vertex_counts: dict[str, int]
    ratios: dict[str, float]
    _sizes: dict[tuple, int] = field(default_factory=dict)
    terms: dict[str, int] = field(default_factory=dict)
    _counts: dict[str, int] = field(default_factory=dict)
    _held: dict[str, DataFrame] = field(default_factory=dict)
    _loops: dict[str, bool] = field(default_factory=dict)

    @property
    def schema(self) -> GraphSchema:
        return self.graph.schema

    def size(self, label: str, both: bool = False) -> int:
        if (label, both) not in self._sizes:
            self._sizes[label, both] = self.graph.directed(label, "both" if both else "out").count()
        return self._sizes[label, both]

    def kept(self, label: str) -> PropertyGraph:
        """The graph, with the edges of a label persisted, since several counts will read them."""
        if label not in self._held:
            self._held[label] = self.graph.edges[label] = self.graph.edges[label].persist()
        return self.graph

    def close(self) -> None:
        for df in self._held.values():
            df.unpersist()
        self._held.clear()

    def loops(self, label: str) -> bool:
        if label not in self._loops:
            self._loops[label] = bool(self.kept(label).edges[label].where("src = dst").limit(1).count())
        return self._loops[label]

    def count(self, p: Pattern) -> int:
        if not p.edges:
            return self.vertex_counts[p.vertices[0][1]]
        if len(p.edges) == 1 and p.labels[p.edges[0].src] != p.labels[p.edges[0].dst]:
            return self.size(p.edges[0].label, p.edges[0].both)
        code = f"{p.semantics} {p.code()}"
        if code not in self._counts:
            self._counts[code] = count_mappings(p, OnSpark(self))
        return self._counts[code]

    def mean_neighbours(self, small: Pattern, e: Edge, new: str) -> float:
        anchor = e.dst if e.src == new else e.src
        if not small.edges:
            n = self.vertex_counts[small.vertices[0][1]]
            return self.size(e.label, e.both) / n if n else 0.0
        n = self.count(small)
        if not n:
            return 0.0
        way = "both" if e.both else "in" if e.src == new else "out"
        weight = self.kept(e.label).degrees(e.label, way).select(F.col("vid").alias(anchor), F.col("deg").alias(WEIGHT))
        return count_mappings(small, OnSpark(self), (anchor, Relation((anchor,), self.vertex_counts[small.labels[anchor]], weight), f"{e.label} {way}")) / n

    def scale(self, p: Pattern) -> float:
        return _scale(self.ratios, p)


def sparsify(g: PropertyGraph, rate: float | None = None, scheme: str = "stratified", seed: int = 42, budget: float | None = None, ratios: dict[str, float] | None = None, budget_rule: str = "closed_form", sizes: dict[str, int] | None = None) -> tuple[dict[str, DataFrame], dict[str, float]]:
    """Kept edges per label, one narrow filter each, and the ratios."""
    if ratios is None and budget is None and (rate is None or rate >= 1):
        ratios = dict.fromkeys(g.edges, 1.0)
    if ratios is None:
        sizes = sizes or g.edge_counts()
        budget = budget if budget is not None else (1.0 if rate is None else rate) * sum(sizes.values())
        if scheme not in ("stratified", "uniform"):
            raise ValueError(scheme)
        ratios = stratified_ratios(sizes, budget, budget_rule) if scheme == "stratified" else uniform_ratios(sizes, budget / max(1, sum(sizes.values())))
    cells = 1 << 31
    kept = {}
    for label, r in ratios.items():
        coin = F.pmod(F.xxhash64(F.lit(label), "src", "dst", F.lit(seed)), F.lit(cells))
        kept[label] = g.edges[label] if r >= 1 else g.edges[label].where(coin < int(r * cells))
    return kept, ratios


#: Most edges that are gathered on the driver: two numbers each, so 128 MB.
MOST_EDGES = 8_000_000


def gather(g: PropertyGraph, kept: dict[str, DataFrame], ratios: dict[str, float]) -> LocalGraph | SparkCounts:
    """The sparse graph on the driver if it fits, which is checked before anything is moved; else counts by Spark jobs."""
    sparse = PropertyGraph(g.spark, g.schema, g.vertices, kept)
    counts = sparse.edge_counts()
    if sum(counts.values()) > MOST_EDGES:
        return SparkCounts(sparse, g.vertex_counts(), ratios, {(k, False): n for k, n in counts.items()})
    return LocalGraph(g.schema, g.vertex_counts(), {k: df.toArrow().to_pandas() for k, df in kept.items()}, ratios)


def local_graph(g: PropertyGraph, rate: float = 1.0, scheme: str = "stratified", seed: int = 42, budget_rule: str = "closed_form", budget: float | None = None) -> LocalGraph | SparkCounts:
    kept, ratios = sparsify(g, rate, scheme, seed, budget, budget_rule=budget_rule)
    return gather(g, kept, ratios)


def save_sparse(kept: dict[str, DataFrame], path: str) -> None:
    for label, df in kept.items():
        df.write.mode("overwrite").parquet(f"{path}/{label}")


def load_sparse(g: PropertyGraph, path: str, ratios: dict[str, float]) -> LocalGraph | SparkCounts:
    return gather(g, {k: g.spark.read.parquet(f"{path}/{k}") for k in ratios}, ratios)


def estimate_on_sparse(local: LocalGraph, p: Pattern) -> float:
    """Unbiased estimate of the frequency."""
    n = local.count(p)
    return float("nan") if n is None else n * local.scale(p)


def estimator_variance(local: LocalGraph, p: Pattern, ratios: dict[str, float]) -> float:
    """Exact variance on a full graph: over ordered pairs of mappings, product of inverse ratios of shared edges, less 1."""
    m = local.mappings(p)
    used = [frozenset((e.label, r[e.src], r[e.dst]) for e in p.edges) for r in m.to_dict("records")]
    total = 0.0
    for a, b in product(used, used):
        f = 1.0
        for e in a & b:
            f /= ratios[e[0]]
        total += f - 1
    return total


def expected_by_enumeration(local: LocalGraph, p: Pattern, ratios: dict[str, float]) -> tuple[float, float]:
    """Mean and variance over all subsets of the edges; for graphs of a few edges."""
    flat = [(label, int(r.src), int(r.dst)) for label, df in local.edges.items() for r in df.itertuples()]
    mean = square = 0.0
    for keep in product((0, 1), repeat=len(flat)):
        chance = 1.0
        chosen: dict[str, list] = {k: [] for k in local.edges}
        for k, (label, s, d) in zip(keep, flat, strict=True):
            chance *= ratios[label] if k else 1 - ratios[label]
            if k:
                chosen[label].append((s, d))
        if chance:
            sub = LocalGraph(local.schema, local.vertex_counts, {k: pd.DataFrame(v, columns=["src", "dst"], dtype="int64") for k, v in chosen.items()}, ratios)
            x = estimate_on_sparse(sub, p)
            mean += chance * x
            square += chance * x * x
    return mean, square - mean * mean
