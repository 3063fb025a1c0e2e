"""Connected components of an undirected edge list by alternating large-star and small-star rounds.

Each round hangs every node on the least node it sees; the rounds needed grow with the logarithm of the longest path.
Minima are pre-aggregated by Spark before they are shuffled, and a node of very many edges meets one row of minima, so
its side of the join can be split at run time.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternengine.llm.common import cut, release


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return r[0], r[1]


def settled(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and roots of edges in memory: every root takes the least root across its edges until none changes."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        if (x == y).all():
            return nodes, nodes[root]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]


def components(edges: DataFrame, limit: int = 60, few: int = 0) -> DataFrame:
    """(node, root) for every node of ``edges`` (u, v); root is the least node of the component. Raises if ``limit`` rounds are too few.

    Up to ``few`` edges are settled on the driver without rounds.
    """
    pairs = edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    if few and pairs.count() <= few:
        held = pairs.toArrow()
        release(edges.sparkSession)
        nodes, roots = settled(*(held.column(k).to_numpy() for k in (0, 1)))
        return edges.sparkSession.createDataFrame(pa.table({"node": pa.array(nodes, pa.int64()), "root": pa.array(roots, pa.int64())}))
    forest = cut(pairs)
    state = _state(forest)
    done = not state[0]
    for _ in range(limit):
        if done:
            break
        both = forest.unionByName(forest.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.unionByName(least.where("m < u").select("u", F.col("m").alias("v"))).distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        forest = cut(small.unionByName(down.select("u", F.col("m").alias("v"))).distinct())
        del both, least, large, down, small
        release(forest.sparkSession)
        after = _state(forest)
        done, state = after == state, after
    if not done:
        raise RuntimeError(f"components are not final after {limit} rounds")
    roots = forest.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return roots.unionByName(forest.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
