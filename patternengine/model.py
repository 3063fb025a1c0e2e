"""The data model: a property graph as one narrow DataFrame per label.

Vertices of a label are a DataFrame with ``id`` and its properties; edges of a label are a DataFrame of distinct
(``src``, ``dst``). Nothing is cached unless asked for, so a query reads only the labels and columns that it names.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class EdgeType:
    """An edge label and the vertex labels that it connects."""

    label: str
    src: str
    dst: str


@dataclass(frozen=True)
class GraphSchema:
    """Admissible connections between vertex labels."""

    edge_types: tuple[EdgeType, ...]
    vertex_labels: tuple[str, ...]

    def types(self, label: str) -> list[EdgeType]:
        return [t for t in self.edge_types if t.label == label]


@dataclass
class PropertyGraph:
    spark: SparkSession
    schema: GraphSchema
    vertices: dict[str, DataFrame]
    edges: dict[str, DataFrame]
    _adjacent: dict[tuple, DataFrame] = field(default_factory=dict)

    def only(self, labels) -> PropertyGraph:
        """The same graph with the edges of some labels."""
        return PropertyGraph(self.spark, self.schema, self.vertices, {k: e for k, e in self.edges.items() if k in labels})

    def directed(self, label: str, direction: str) -> DataFrame:
        """(vid, nbr) pairs; ``both`` joins the two directions without repeats."""
        e = self.edges[label]
        out = e.select(F.col("src").alias("vid"), F.col("dst").alias("nbr"))
        back = e.select(F.col("dst").alias("vid"), F.col("src").alias("nbr"))
        return {"out": out, "in": back, "both": out.unionByName(back).distinct()}[direction]

    def adjacency(self, label: str, direction: str = "out") -> DataFrame:
        """(vid, nbrs, deg) with sorted neighbour sets."""
        key = label, direction
        if key not in self._adjacent:
            sets = self.directed(label, direction).groupBy("vid").agg(F.sort_array(F.collect_set("nbr")).alias("nbrs"))
            self._adjacent[key] = sets.withColumn("deg", F.size("nbrs"))
        return self._adjacent[key]

    def chunked_adjacency(self, label: str, direction: str = "out", chunk: int = 4096) -> DataFrame:
        """(vid, chunk, nbrs): a hub's set in pieces of bounded size, for vertices of unbounded degree."""
        pairs = self.directed(label, direction)
        pieces = pairs.groupBy("vid").agg(F.ceil(F.count(F.lit(1)) / chunk).alias("n"))
        dealt = pairs.join(pieces, "vid").withColumn("chunk", F.pmod(F.xxhash64("nbr"), F.col("n")))
        return dealt.groupBy("vid", "chunk").agg(F.sort_array(F.collect_list("nbr")).alias("nbrs"))

    def degrees(self, label: str, direction: str = "out") -> DataFrame:
        return self.directed(label, direction).groupBy("vid").agg(F.count(F.lit(1)).alias("deg"))

    def cache(self) -> PropertyGraph:
        for df in (*self.vertices.values(), *self.edges.values()):
            df.persist()
        return self

    def edge_counts(self) -> dict[str, int]:
        """Edges per label, in one job."""
        parts = [e.agg(F.count(F.lit(1)).alias("n")).select(F.lit(k).alias("label"), "n") for k, e in self.edges.items()]
        return {r["label"]: r["n"] for r in _union(parts).collect()}

    def vertex_counts(self) -> dict[str, int]:
        parts = [v.agg(F.count(F.lit(1)).alias("n")).select(F.lit(k).alias("label"), "n") for k, v in self.vertices.items()]
        return {r["label"]: r["n"] for r in _union(parts).collect()}


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def infer_schema(vertices: dict[str, DataFrame], edges: dict[str, DataFrame]) -> GraphSchema:
    """Find the vertex labels that each edge label connects, by semi-joins on both ends."""
    found = []
    for label, e in edges.items():
        for src, vs in vertices.items():
            left = e.join(vs.select(F.col("id").alias("src")), "src", "left_semi")
            for dst, vd in vertices.items():
                if left.join(vd.select(F.col("id").alias("dst")), "dst", "left_semi").limit(1).count():
                    found.append(EdgeType(label, src, dst))
    return GraphSchema(tuple(found), tuple(vertices))
