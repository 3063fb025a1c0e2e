"""Steps on mappings: a mapping is a row with one BIGINT column per bound tag.

An expansion by one edge is a join with the flat pairs. An expansion by several edges has equal-valued methods:
``intersect`` attaches the first neighbour set, intersects it with the others and unwraps what is left; ``probe``
expands by one edge and tests the others; ``min_degree`` lets each row start from its own shortest list, which bounds
the work of a row by the least degree; ``arrow`` intersects sorted lists in Python batches.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from patternengine.model import PropertyGraph
from patternengine.pattern import Edge, Pattern


def anchor_of(e: Edge, new: str) -> tuple[str, str]:
    """The bound end of an edge towards ``new``, and the direction seen from it."""
    anchor = e.dst if e.src == new else e.src
    return anchor, "both" if e.both else "in" if e.src == new else "out"


def distinct_from(p: Pattern, new: str, bound: list[str]) -> Column | None:
    """``new`` differs from every bound tag of its label; other labels cannot collide."""
    if p.semantics != "injective":
        return None
    tests = [F.col(new) != F.col(t) for t in bound if p.labels[t] == p.labels[new]]
    return reduce(lambda a, b: a & b, tests) if tests else None


def scan(g: PropertyGraph, p: Pattern, tag: str) -> DataFrame:
    return g.vertices[p.labels[tag]].select(F.col("id").alias(tag))


def edge_scan(g: PropertyGraph, p: Pattern, e: Edge) -> DataFrame:
    df = g.directed(e.label, "both" if e.both else "out").select(F.col("vid").alias(e.src), F.col("nbr").alias(e.dst))
    test = distinct_from(p, e.dst, [e.src])
    return df if test is None else df.where(test)


def _pairs(g: PropertyGraph, e: Edge, new: str) -> DataFrame:
    anchor, direction = anchor_of(e, new)
    return g.directed(e.label, direction).select(F.col("vid").alias(anchor), F.col("nbr").alias(new))


def attach(g: PropertyGraph, df: DataFrame, e: Edge, new: str) -> DataFrame:
    """Add the neighbour set along ``e`` as a pending column."""
    anchor, direction = anchor_of(e, new)
    return df.join(g.adjacency(e.label, direction).select(F.col("vid").alias(anchor), F.col("nbrs").alias(f"{new}__set")), anchor)


def intersect(g: PropertyGraph, df: DataFrame, e: Edge, new: str) -> DataFrame:
    """Shrink the pending set by the neighbours along ``e``; rows whose set runs empty go at once."""
    anchor, direction = anchor_of(e, new)
    other = g.adjacency(e.label, direction).select(F.col("vid").alias(anchor), F.col("nbrs").alias("_more"))
    met = F.array_intersect(f"{new}__set", "_more")
    return df.join(other, anchor).withColumn(f"{new}__set", met).drop("_more").where(F.size(f"{new}__set") > 0)


def unwrap(df: DataFrame, new: str) -> DataFrame:
    return df.withColumn(new, F.explode(f"{new}__set")).drop(f"{new}__set")


def expand(g: PropertyGraph, p: Pattern, df: DataFrame, new: str, edges: tuple[Edge, ...], method: str = "auto", hub: int | None = None) -> DataFrame:
    """Bind ``new`` by all ``edges`` to tags bound already."""
    bound = [t for t in p.tags if t in df.columns]
    if method == "auto":
        method = "probe" if len(edges) > 1 else "flat"
    if len(edges) == 1:
        out = df.join(_pairs(g, edges[0], new), anchor_of(edges[0], new)[0])
    elif method == "intersect":
        out = unwrap(reduce(lambda d, e: intersect(g, d, e, new), edges[1:], attach(g, df, edges[0], new)), new)
    elif method == "probe":
        out = df.join(_pairs(g, edges[0], new), anchor_of(edges[0], new)[0])
        for e in edges[1:]:
            out = out.join(_pairs(g, e, new), [anchor_of(e, new)[0], new], "left_semi")
    elif method == "min_degree":
        out = _from_shortest(g, df, new, edges)
    elif method == "arrow":
        out = _by_arrow(g, df, new, edges)
    else:
        raise ValueError(f"unknown method {method}")
    test = distinct_from(p, new, bound)
    out = out if test is None else out.where(test)
    return out.select(*bound, new)


def _from_shortest(g: PropertyGraph, df: DataFrame, new: str, edges: tuple[Edge, ...]) -> DataFrame:
    columns = df.columns
    for i, e in enumerate(edges):
        anchor, direction = anchor_of(e, new)
        df = df.join(g.degrees(e.label, direction).select(F.col("vid").alias(anchor), F.col("deg").alias(f"_d{i}")), anchor)
    least = F.least(*[F.col(f"_d{i}") for i in range(len(edges))])
    first = F.coalesce(*[F.when(F.col(f"_d{i}") == least, F.lit(i)) for i in range(len(edges))])
    df = df.withColumn("_first", first)
    parts = []
    for i, e in enumerate(edges):
        part = df.where(F.col("_first") == i).select(*columns).join(_pairs(g, e, new), anchor_of(e, new)[0])
        for other in (x for k, x in enumerate(edges) if k != i):
            part = part.join(_pairs(g, other, new), [anchor_of(other, new)[0], new], "left_semi")
        parts.append(part.select(*columns, new))
    return reduce(DataFrame.unionByName, parts)


def _by_arrow(g: PropertyGraph, df: DataFrame, new: str, edges: tuple[Edge, ...]) -> DataFrame:
    columns = df.columns
    for i, e in enumerate(edges):
        anchor, direction = anchor_of(e, new)
        df = df.join(g.adjacency(e.label, direction).select(F.col("vid").alias(anchor), F.col("nbrs").alias(f"_n{i}")), anchor)
    sets = [f"_n{i}" for i in range(len(edges))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            rows = {n: batch.column(batch.schema.get_field_index(n)) for n in batch.schema.names}
            found = []
            for k in range(batch.num_rows):
                lists = sorted((rows[s][k].values.to_numpy(zero_copy_only=False) for s in sets), key=len)
                met = lists[0]
                for other in lists[1:]:
                    at = np.minimum(np.searchsorted(other, met), len(other) - 1)
                    met = met[other[at] == met]
                found.append(met)
            counts = np.array([len(x) for x in found], np.int64)
            take = pa.array(np.repeat(np.arange(batch.num_rows), counts))
            out = [rows[c].take(take) for c in columns]
            yield pa.RecordBatch.from_arrays([*out, pa.array(np.concatenate(found) if found else np.zeros(0, np.int64), pa.int64())], [*columns, new])

    return df.mapInArrow(run, T.StructType([*[T.StructField(c, T.LongType()) for c in columns], T.StructField(new, T.LongType())]))


def join(p: Pattern, left: DataFrame, right: DataFrame, hint: str | None = None) -> DataFrame:
    """Join two sub-patterns on their shared tags; private tags of one label must differ across the sides."""
    shared = [t for t in p.tags if t in left.columns and t in right.columns]
    mine = [t for t in left.columns if t not in shared]
    other = [t for t in right.columns if t not in shared]
    right = right.hint(hint) if hint else right
    out = left.join(right, shared)
    if p.semantics == "injective":
        for a in mine:
            for b in other:
                if p.labels[a] == p.labels[b]:
                    out = out.where(F.col(a) != F.col(b))
    return out.select(*[t for t in p.tags if t in out.columns])


def with_properties(g: PropertyGraph, p: Pattern, df: DataFrame, tags: tuple[str, ...], names: dict[str, set[str]]) -> DataFrame:
    for t in tags:
        cols = [F.col(n).alias(f"{t}__{n}") for n in sorted(names.get(t, ()))]
        df = df.join(g.vertices[p.labels[t]].select(F.col("id").alias(t), *cols), t)
    return df


_LITERAL_OR_NAME = re.compile(r"'(?:[^'\\]|\\.|'')*'|\"(?:[^\"\\]|\\.)*\"|\b(\w+)\.(\w+)")


def renamed(sql: str, tags: tuple[str, ...], name: Callable[[str, str], str]) -> str:
    """A predicate with ``name(tag, property)`` in place of tag.property; string literals stay as they are."""
    return _LITERAL_OR_NAME.sub(lambda m: name(m[1], m[2]) if m[1] in tags else m[0], sql)


def apply_predicates(g: PropertyGraph, p: Pattern, df: DataFrame, new: list[str]) -> DataFrame:
    """Apply the predicates that became complete when ``new`` tags were bound."""
    bound = set(df.columns) & set(p.tags)
    for pred in p.predicates:
        if set(pred.tags) <= bound and set(pred.tags) & set(new):
            names: dict[str, set[str]] = {}

            def noted(t: str, n: str) -> str:
                names.setdefault(t, set()).add(n)
                return f"{t}__{n}"

            sql = renamed(pred.sql, pred.tags, noted)
            keep = df.columns
            if len(pred.tags) == 1:  # a filter below the semi-join reaches the scan
                t = pred.tags[0]
                plain = renamed(pred.sql, pred.tags, lambda _, n: n)
                df = df.join(g.vertices[p.labels[t]].where(plain).select(F.col("id").alias(t)), t, "left_semi")
            else:
                df = with_properties(g, p, df, pred.tags, names).where(sql).select(*keep)
    return df
