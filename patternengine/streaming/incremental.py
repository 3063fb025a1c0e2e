"""Matching over streams of edges, and windowed and stateful steps over events.

New mappings of a batch are found edge by edge: pattern edge i takes a new graph edge, edges before it take old ones,
edges after it take old or new ones. So a mapping with several new edges is found once, and the sums of all batches
equal the static answer.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine.pattern import Pattern


def delta_mappings(p: Pattern, old: dict[str, DataFrame], new: dict[str, DataFrame]) -> DataFrame:
    """Mappings that use at least one new edge. ``new`` must not repeat ``old``.

    Predicates need vertex tables that a stream of edges lacks, and an edge of both directions could be new one way and
    old the other, so patterns with either are refused.
    """
    if p.predicates or any(e.both for e in p.edges):
        raise ValueError("a pattern over a stream has directed edges and no predicates")
    out = None
    for i, first in enumerate(p.edges):
        df, bound = None, []
        order = [first]
        left = [e for e in p.edges if e is not first]
        seen = {first.src, first.dst}
        while left:
            e = next(x for x in left if x.src in seen or x.dst in seen)
            left.remove(e)
            order.append(e)
            seen |= {e.src, e.dst}
        for e in order:
            k = p.edges.index(e)
            source = new[e.label] if k == i else old[e.label] if k < i else old[e.label].unionByName(new[e.label])
            pairs = source.select(F.col("src").alias(e.src), F.col("dst").alias(e.dst))
            on = [t for t in (e.src, e.dst) if t in bound]
            df = pairs if df is None else df.join(pairs, on)
            for t in {e.src, e.dst} - set(bound):
                for b in bound:
                    if p.semantics == "injective" and p.labels[t] == p.labels[b]:
                        df = df.where(F.col(t) != F.col(b))
                bound.append(t)
        df = df.select(*p.tags)
        out = df if out is None else out.unionByName(df)
    return out


def match_stream(spark: SparkSession, p: Pattern, label: str, edges: DataFrame, path: str, sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Start a query that keeps the edges seen so far under ``path`` and gives each batch's new mappings to ``sink``.

    A batch is written under its number before it is matched, so a batch that is run again replaces its own part.
    """

    def step(batch: DataFrame, number: int) -> None:
        session = batch.sparkSession
        schema = "src long, dst long, lot long"
        known = session.read.schema(schema).option("recursiveFileLookup", "true").parquet(path) if _exists(session, path) else session.createDataFrame([], schema)
        old = known.where(F.col("lot") < number).select("src", "dst")
        fresh = batch.select("src", "dst").where("src <> dst").distinct().join(old, ["src", "dst"], "left_anti")
        fresh.withColumn("lot", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{path}/lot-{number}")
        added = session.read.schema(schema).parquet(f"{path}/lot-{number}").select("src", "dst")
        sink(delta_mappings(p, {label: old}, {label: added}), number)

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _exists(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def windowed_counts(events: DataFrame, late: str = "1 hour", window: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Events per window and type; rows later than the watermark are dropped."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def within(left: DataFrame, right: DataFrame, span: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Pairs of events of a user of which the second follows the first within ``span``; both sides are streams."""
    a = left.withWatermark("ts", late).select(F.col("event_id").alias("first"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"))
    b = right.withWatermark("ts", late).select(F.col("event_id").alias("second"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    return a.join(b, F.expr(f"u1 = u2 and t2 > t1 and t2 <= t1 + interval {span}")).select("first", "second", F.col("u1").alias("user_id"))


def running_totals(events: DataFrame) -> DataFrame:
    """Per user the events and value so far, kept in state; one row for each user in each batch."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames, state: GroupState):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    return events.select("user_id", "value").groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def refresh_on_log(log: DataFrame, observe: Callable[[list[str]], None], checkpoint: str):
    """Feed a stream of submitted pattern texts to the catalogue's buffer, batch by batch."""

    def step(batch: DataFrame, _: int) -> None:
        observe([r["text"] for r in batch.groupBy("text").count().orderBy(F.desc("count")).limit(1000).collect()])

    return log.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
