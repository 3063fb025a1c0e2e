"""Sharding by balanced label propagation, in DataFrame operations only.

Documents are linked when they share a group (here: equal texts). The state is how many documents of a group lie in
each shard, at most one row per group and shard however large the group is. In each round a group is drawn to the
shard that holds most of it. The flows wanted between shards form a small square table; opposite flows are exchanged,
and what is left goes into free capacity, so no shard grows beyond its quota. Then documents get their place: the
linked ones by their rank within the group, the others fill what is left, and row counts differ by at most one.

Ranks within a key of any size come from counts by (key, salt) and a row number inside each salt.

Defined cases: a null text counts as empty and groups with other empty texts; repeated rows are rows of their own and
each takes a slot; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from patternengine.llm.common import cut, table

SHARDS, ROUNDS = 16, 8
#: Rows of one key that share a salt, about.
PER_SALT = 20_000
GROUP = ["g_hash", "g_crc", "g_size"]


def nodes(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    raw = F.coalesce(docs[text], F.lit(""))
    size = (F.octet_length(raw).cast("long") + 1).alias("size")
    return docs.select(docs[doc_id].alias("doc_id"), size, F.crc32(raw.cast("binary")).alias("text_crc32"), F.xxhash64(raw).alias("g_hash"))


def ranked(df: DataFrame, keys: list[str], salts: Column, out: str) -> DataFrame:
    """Number the rows of each key from 0. ``salts`` says over how many salts a key is spread."""
    dealt = df.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), salts))
    counts = dealt.groupBy(*keys, "_salt").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*keys).orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*keys, "_salt", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = F.row_number().over(Window.partitionBy(*keys, "_salt").orderBy("doc_id", "size", "text_crc32")) - 1
    return dealt.withColumn("_inside", inside).join(offsets, [*keys, "_salt"]).withColumn(out, F.col("_before") + F.col("_inside")).drop("_salt", "_before", "_inside")


def allowed_flows(wanted: list[list[float]], load: list[float], capacity: list[float]) -> list[list[float]]:
    """Share of each wanted flow that may move: exchanges first, then what fits into free capacity."""
    n = len(load)
    flow = [[min(wanted[s][t], wanted[t][s]) if s != t else 0 for t in range(n)] for s in range(n)]
    for t in range(n):
        rest = sum(wanted[s][t] - flow[s][t] for s in range(n) if s != t)
        room = max(0.0, capacity[t] - load[t])
        if rest > 0 and room > 0:
            for s in range(n):
                if s != t:
                    flow[s][t] += (wanted[s][t] - flow[s][t]) * min(1.0, room / rest)
    return [[flow[s][t] / wanted[s][t] if wanted[s][t] else 0.0 for t in range(n)] for s in range(n)]


def propagate(state: DataFrame, capacity: list[float], rounds: int = ROUNDS) -> DataFrame:
    """Rows (group, shard, n) after moving groups together under the capacities."""
    spark, shards = state.sparkSession, len(capacity)
    state = cut(state)
    for k in range(rounds):
        by_group = Window.partitionBy(*GROUP)
        most = F.max(F.struct("n", F.xxhash64("shard", *GROUP).alias("tie"), "shard")).over(by_group)
        drawn = state.withColumn("to", most["shard"])
        table_ = drawn.groupBy("shard", "to").agg(F.sum("n").alias("n")).collect()  # at most shards ** 2 rows
        wanted, load = [[0.0] * shards for _ in range(shards)], [0.0] * shards
        for r in table_:
            load[r["shard"]] += r["n"]
            if r["shard"] != r["to"]:
                wanted[r["shard"]][r["to"]] += r["n"]
        share = allowed_flows(wanted, load, capacity)
        if sum(share[s][t] * wanted[s][t] for s in range(shards) for t in range(shards)) < 0.5:
            break
        local = spark.createDataFrame([(s, t, share[s][t]) for s in range(shards) for t in range(shards)], "shard int, to int, share double")
        chance = F.pmod(F.xxhash64(F.lit(k), "shard", *GROUP), F.lit(1 << 20)) / float(1 << 20)
        moved = F.when(F.col("shard") == F.col("to"), 0).otherwise(F.least("n", F.floor(F.col("n") * F.col("share") + chance))).cast("long")
        moves = drawn.join(F.broadcast(local), ["shard", "to"]).withColumn("moved", moved)  # shards ** 2 rows
        parts = F.explode(F.array(F.struct("shard", (F.col("n") - F.col("moved")).alias("n")), F.struct(F.col("to").alias("shard"), F.col("moved").alias("n"))))
        state = cut(moves.select(*GROUP, parts.alias("p")).select(*GROUP, "p.shard", "p.n").where("n > 0").groupBy(*GROUP, "shard").agg(F.sum("n").alias("n")))
    return state


def shard_rows(docs: DataFrame, shards: int = SHARDS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Every document with its shard and slot; shard sizes in rows differ by at most one."""
    base = cut(nodes(docs, doc_id, text).withColumn("g_crc", F.col("text_crc32")).withColumn("g_size", F.col("size")))
    total = base.count()
    sizes = cut(base.groupBy(*GROUP).agg(F.count(F.lit(1)).alias("members")).where("members > 1"))
    marked = base.join(sizes, GROUP, "left")
    first = F.pmod(F.xxhash64("doc_id", "size"), F.lit(shards)).cast("int").alias("shard")
    state = marked.where("members is not null").groupBy(*GROUP, first).agg(F.count(F.lit(1)).alias("n"))
    quota = [total // shards + (s < total % shards) for s in range(shards)]
    state = propagate(state, [float(q) for q in quota])
    upto = F.sum("n").over(Window.partitionBy(*GROUP).orderBy("shard"))
    ladder = state.withColumn("upto", upto).groupBy(*GROUP).agg(F.array_sort(F.collect_list(F.struct("upto", "shard"))).alias("ladder"))
    salts = F.ceil(F.col("members") / F.lit(PER_SALT))
    linked = ranked(marked.where("members is not null"), GROUP, salts, "place").join(ladder, GROUP)
    step = F.element_at(F.filter("ladder", lambda x: x["upto"] > F.col("place")), 1)
    linked = linked.withColumn("shard", step["shard"]).drop("ladder", "place")
    per_shard = F.lit(max(16, math.ceil(total / shards / PER_SALT)))
    linked = cut(ranked(linked, ["shard"], per_shard, "slot"))
    load = {r["shard"]: r["n"] for r in linked.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).collect()}
    cap = F.element_at(F.array(*[F.lit(q).cast("long") for q in quota]), F.col("shard") + 1)
    placed = linked.where(F.col("slot") < cap)
    loose = linked.where(F.col("slot") >= cap).select("doc_id", "size", "text_crc32")
    loose = loose.unionByName(marked.where("members is null").select("doc_id", "size", "text_crc32")).withColumn("_all", F.lit(0))
    held = [min(load.get(s, 0), quota[s]) for s in range(shards)]
    edges, at = [], 0
    for s in range(shards):
        edges.append((at, at + quota[s] - held[s], s, held[s]))
        at += quota[s] - held[s]
    bins = F.array(*[F.struct(F.lit(a).cast("long").alias("a"), F.lit(b).cast("long").alias("b"), F.lit(s).alias("s"), F.lit(h).cast("long").alias("h")) for a, b, s, h in edges])
    filled = ranked(loose, ["_all"], F.lit(max(16, math.ceil(total / PER_SALT))), "r")
    own = F.element_at(F.filter(bins, lambda x: F.col("r") < x["b"]), 1)
    filled = filled.withColumn("bin", own).select("doc_id", "size", "text_crc32", F.col("bin.s").alias("shard"), (F.col("bin.h") + F.col("r") - F.col("bin.a")).alias("slot"))
    return placed.select("doc_id", "size", "text_crc32", "shard", "slot").unionByName(filled)


def cut_links(assigned: DataFrame) -> DataFrame:
    """One row: links (pairs of equal documents, counted by their size and checksum) and how many are cut."""
    pairs = lambda n: F.col(n).cast("double") * (F.col(n) - 1) / 2
    inside = assigned.groupBy("text_crc32", "size", "shard").agg(F.count(F.lit(1)).alias("n"))
    group = inside.groupBy("text_crc32", "size").agg(F.sum("n").alias("n"), F.sum(pairs("n")).alias("kept"))
    return group.agg(F.sum(pairs("n")).alias("links"), F.sum(pairs("n") - F.col("kept")).alias("cut"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = shard_rows(table(spark, sf_dir, "documents"))
    return done.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.col("shard").cast("int"), F.col("slot").cast("long"), F.lit(None).cast("int").alias("grown_shard"))
