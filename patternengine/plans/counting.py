"""Counts of mappings that list no more of them than they must.

An injective count is a signed sum of plain ones over all ways to let tags of one label coincide. A plain count is a sum
of products, taken tag by tag: the relations that name a tag are joined, with every relation that fits inside as a filter,
and what no other relation names is summed away. So paths and stars cost their edges, and two triangles at a vertex cost
one triangle each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product
from math import factorial, prod
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternengine.pattern import Edge, Pattern

WEIGHT = "_w"


class TooMany(Exception):
    """A join would hold more rows than allowed."""


@dataclass
class Relation:
    """Distinct bindings of some tags, each with a weight if ``frame`` has one; ``rows`` may be an estimate."""

    tags: tuple[str, ...]
    rows: float
    frame: Any


def partitions(items: list[str]) -> Iterator[list[list[str]]]:
    if not items:
        yield []
        return
    first, *rest = items
    for part in partitions(rest):
        yield [[first], *part]
        for i, block in enumerate(part):
            yield [*part[:i], [first, *block], *part[i + 1 :]]


def coincidences(p: Pattern) -> Iterator[tuple[int, dict[str, str]]]:
    """Signs and the tag that stands for each tag."""
    if p.semantics != "injective":
        yield 1, {t: t for t in p.tags}
        return
    groups: dict[str, list[str]] = {}
    for t, label in p.vertices:
        groups.setdefault(str(label), []).append(t)
    for choice in product(*(list(partitions(g)) for g in groups.values())):
        blocks = [b for part in choice for b in part]
        sign = prod((-1) ** (len(b) - 1) * factorial(len(b) - 1) for b in blocks)
        yield sign, {t: min(b) for b in blocks for t in b}


def count_mappings(p: Pattern, tool, weight: tuple[str, Relation, str] | None = None) -> int:
    """Mappings of a pattern with edges; with ``weight`` the sum of a number known for each vertex of one tag, and its name.

    ``tool`` has the edges as relations, joins, sums, and says which labels have loops. Its graph keeps the plain counts,
    since patterns of different names often come down to the same ones.
    """
    total = 0
    for sign, stand in coincidences(p):
        if any(stand[e.src] == stand[e.dst] and not tool.loops(e.label) for e in p.edges):
            continue
        edges = {(e.label, e.both, *(sorted((stand[e.src], stand[e.dst])) if e.both else (stand[e.src], stand[e.dst]))) for e in p.edges}
        labels = {stand[t]: label for t, label in p.vertices}
        plain = [Edge(a, label, b, both) for label, both, a, b in sorted(edges)]
        if weight is not None:
            labels["*"] = "*"
            plain.append(Edge(stand[weight[0]], weight[2], "*"))
        code = Pattern(tuple(labels.items()), tuple(plain)).code()
        if code not in tool.graph.terms:
            relations = [tool.edge(*e) for e in sorted(edges)]
            if weight is not None:
                relations.append(tool.renamed(weight[1], stand[weight[0]]))
            sizes = {t: max(1, tool.vertices(label)) for t, label in labels.items() if t != "*"}
            tool.graph.terms[code] = _total(relations, sizes, tool)
        total += sign * tool.graph.terms[code]
    return total


def _order(start: list[Relation], sizes: dict[str, int]) -> tuple[float, list[Relation]]:
    """A left-deep order of connected relations from the smallest, and the most rows that it is thought to hold."""
    left = sorted(start, key=lambda r: (r.rows, r.tags))
    order, most = [left.pop(0)], 0.0
    rows, bound = order[0].rows, set(order[0].tags)
    while left:
        grown = [(rows * r.rows / prod(sizes[t] for t in r.tags if t in bound), not set(r.tags) <= bound, i) for i, r in enumerate(left) if set(r.tags) & bound]
        rows, _, i = min(grown, key=lambda x: (x[1], x[0], x[2]))
        order.append(left.pop(i))
        bound |= set(order[-1].tags)
        most = max(most, rows)
    return max(most, order[0].rows), order


def _total(relations: list[Relation], sizes: dict[str, int], tool) -> int:
    while True:
        options = []
        for t in sorted({t for r in relations for t in r.tags}):
            inside = {u for r in relations if t in r.tags for u in r.tags}
            chosen = [r for r in relations if set(r.tags) <= inside]
            rest = [r for r in relations if not set(r.tags) <= inside]
            options.append((*_order(chosen, sizes), rest))
        _, order, rest = min(options, key=lambda x: (x[0], -len(x[2])))
        made = order[0]
        for r in order[1:]:
            thought = made.rows * r.rows / prod(sizes[t] for t in r.tags if t in made.tags)
            made = tool.join(made, r, thought)
        if not rest:
            return tool.total(made)
        keep = tuple(t for t in made.tags if any(t in r.tags for r in rest))
        rows = min(prod(sizes[t] for t in keep), max(1.0, made.rows))
        relations = [*rest, Relation(keep, rows, tool.summed(made, keep))]


@dataclass
class Local:
    """Relations as pandas frames; ``graph`` is a local graph."""

    graph: Any
    limit: int = 30_000_000

    def vertices(self, label: str) -> int:
        return self.graph.vertex_counts.get(label, 1)

    def loops(self, label: str) -> bool:
        e = self.graph.edges[label]
        return bool((e["src"] == e["dst"]).any())

    def edge(self, label: str, both: bool, a: str, b: str) -> Relation:
        e = self.graph.pairs(label, both)
        if a == b:
            e = e.loc[e["src"] == e["dst"], ["src"]].rename(columns={"src": a})
            return Relation((a,), len(e), e)
        return Relation((a, b), len(e), e.rename(columns={"src": a, "dst": b})[[a, b]])

    def renamed(self, r: Relation, tag: str) -> Relation:
        return Relation((tag,), r.rows, r.frame.rename(columns={r.tags[0]: tag}))

    def join(self, x: Relation, y: Relation, thought: float) -> Relation:
        on = [t for t in y.tags if t in x.tags]
        left, right = x.frame, y.frame
        if len(on) < len(y.tags):
            grown = left[on[0]].map(right[on[0]].value_counts()).fillna(0).sum() if len(on) == 1 else len(left) * len(right)
            if grown > self.limit:
                raise TooMany(f"{int(grown)} rows")
        out = self._met(left, right, on) if len(on) == len(y.tags) else left.merge(right, on=on, suffixes=("", "_y"))
        if WEIGHT + "_y" in out:
            out = out.assign(**{WEIGHT: out[WEIGHT] * out[WEIGHT + "_y"]}).drop(columns=WEIGHT + "_y")
        return Relation((*x.tags, *(t for t in y.tags if t not in x.tags)), len(out), out)

    @staticmethod
    def _met(left: pd.DataFrame, right: pd.DataFrame, on: list[str]) -> pd.DataFrame:
        """A join with a relation of bound tags only: one place or none for each row."""
        if not len(left) or not len(right):
            return left.iloc[:0].assign(**{WEIGHT: pd.Series(dtype="int64")})
        ends = [(min(d[t].min() for d in (left, right)), max(d[t].max() for d in (left, right))) for t in on]
        if prod(int(b) - int(a) + 1 for a, b in ends) >= 1 << 62:
            return left.merge(right, on=on, suffixes=("", "_y"))

        def key(d: pd.DataFrame) -> pd.Series:
            out = d[on[0]] - ends[0][0]
            for t, (a, b) in zip(on[1:], ends[1:], strict=True):
                out = out * (int(b) - int(a) + 1) + (d[t] - a)
            return out

        at = pd.Index(key(right)).get_indexer(key(left))
        out = left[at >= 0]
        if WEIGHT in right:
            w = right[WEIGHT].to_numpy()[at[at >= 0]]
            out = out.assign(**{WEIGHT: out[WEIGHT] * w if WEIGHT in out else w})
        return out

    def summed(self, x: Relation, keep: tuple[str, ...]) -> pd.DataFrame:
        by = x.frame.groupby(list(keep), sort=False)
        out = by[WEIGHT].sum() if WEIGHT in x.frame else by.size()
        return out.rename(WEIGHT).reset_index()

    def total(self, x: Relation) -> int:
        return int(x.frame[WEIGHT].sum()) if WEIGHT in x.frame else len(x.frame)


@dataclass
class OnSpark:
    """Relations as lazy Spark frames; every total is one job."""

    graph: Any

    def vertices(self, label: str) -> int:
        return self.graph.vertex_counts.get(label, 1)

    def loops(self, label: str) -> bool:
        return self.graph.loops(label)

    def edge(self, label: str, both: bool, a: str, b: str) -> Relation:
        e = self.graph.kept(label).directed(label, "both" if both else "out")
        if a == b:
            return Relation((a,), self.vertices_of(label), e.where("vid = nbr").select(F.col("vid").alias(a)))
        return Relation((a, b), self.graph.size(label, both), e.select(F.col("vid").alias(a), F.col("nbr").alias(b)))

    def vertices_of(self, label: str) -> int:
        return self.vertices(self.graph.schema.types(label)[0].src)

    def renamed(self, r: Relation, tag: str) -> Relation:
        return Relation((tag,), r.rows, r.frame.withColumnRenamed(r.tags[0], tag))

    def join(self, x: Relation, y: Relation, thought: float) -> Relation:
        on = [t for t in y.tags if t in x.tags]
        left, right = x.frame, y.frame
        if len(on) == len(y.tags) and WEIGHT not in right.columns:
            out = left.join(right, on, "left_semi")
        else:
            both = WEIGHT in left.columns and WEIGHT in right.columns
            out = left.join(right.withColumnRenamed(WEIGHT, "_y") if both else right, on)
            out = out.withColumn(WEIGHT, F.col(WEIGHT) * F.col("_y")).drop("_y") if both else out
        return Relation((*x.tags, *(t for t in y.tags if t not in x.tags)), thought, out)

    def summed(self, x: Relation, keep: tuple[str, ...]) -> DataFrame:
        weight = F.sum(WEIGHT) if WEIGHT in x.frame.columns else F.count(F.lit(1))
        return x.frame.groupBy(*keep).agg(weight.alias(WEIGHT))

    def total(self, x: Relation) -> int:
        weight = F.sum(WEIGHT) if WEIGHT in x.frame.columns else F.count(F.lit(1))
        return x.frame.agg(weight).first()[0] or 0
