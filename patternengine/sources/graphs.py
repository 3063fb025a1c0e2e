"""Property graphs derived from the given tables, and plain edge lists.

Edges come from foreign keys; where the same pair can occur more than once they are made distinct, since a mapping
binds vertices. Only the tables behind the labels a query names are read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from patternengine.model import EdgeType, GraphSchema, PropertyGraph

TRADE = GraphSchema(
    (
        EdgeType("IN_REGION", "Nation", "Region"),
        EdgeType("LIVES_IN", "Customer", "Nation"),
        EdgeType("BASED_IN", "Supplier", "Nation"),
        EdgeType("PLACED", "Customer", "Order"),
        EdgeType("CONTAINS", "Order", "Part"),
        EdgeType("FULFILLED_BY", "Order", "Supplier"),
        EdgeType("SUPPLIES", "Supplier", "Part"),
        EdgeType("PURCHASED", "Customer", "Part"),
        EdgeType("BUYS_FROM", "Customer", "Supplier"),
        EdgeType("KNOWS", "Customer", "Customer"),
    ),
    ("Region", "Nation", "Customer", "Supplier", "Part", "Order"),
)
ACTIVITY = GraphSchema((EdgeType("FOLLOWS", "User", "User"),), ("User",))
_KEYS = {"Region": ("region", "r_regionkey"), "Nation": ("nation", "n_nationkey"), "Customer": ("customer", "c_custkey"), "Supplier": ("supplier", "s_suppkey"), "Part": ("part", "p_partkey"), "Order": ("orders", "o_orderkey")}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pair(df: DataFrame, src: str, dst: str) -> DataFrame:
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst")).where("src is not null and dst is not null")


def trade_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    t = {n: read(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    vertices = {label: t[name].withColumn("id", F.col(key).cast("long")) for label, (name, key) in _KEYS.items()}
    line = t["lineitem"]
    sold = t["orders"].select("o_orderkey", "o_custkey").join(line.select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    place = F.row_number().over(Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("c_custkey"))
    placed = t["customer"].select("c_custkey", "c_nationkey", "c_mktsegment", place.alias("n"))
    ahead = placed.withColumn("m", F.explode(F.sequence(F.col("n") + 1, F.col("n") + 3)))
    peers = placed.select("c_nationkey", "c_mktsegment", F.col("n").alias("m"), F.col("c_custkey").alias("peer"))
    edges = {
        "IN_REGION": _pair(t["nation"], "n_nationkey", "n_regionkey").distinct(),
        "LIVES_IN": _pair(t["customer"], "c_custkey", "c_nationkey").distinct(),
        "BASED_IN": _pair(t["supplier"], "s_suppkey", "s_nationkey").distinct(),
        "PLACED": _pair(t["orders"], "o_custkey", "o_orderkey").distinct(),
        "CONTAINS": _pair(line, "l_orderkey", "l_partkey").distinct(),
        "FULFILLED_BY": _pair(line, "l_orderkey", "l_suppkey").distinct(),
        "SUPPLIES": _pair(line, "l_suppkey", "l_partkey").distinct(),
        "PURCHASED": _pair(sold, "o_custkey", "l_partkey").distinct(),
        "BUYS_FROM": _pair(sold, "o_custkey", "l_suppkey").distinct(),
        "KNOWS": _pair(ahead.join(peers, ["c_nationkey", "c_mktsegment", "m"]), "c_custkey", "peer"),
    }
    return PropertyGraph(spark, TRADE, vertices, edges)


def follows(events: DataFrame) -> DataFrame:
    """User of each event to the user of the next one, distinct, without loops.

    The next event over all users needs a total order. Days are ordered in parallel; the first event of the next
    day that has one closes the gap.
    """
    day = events.select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    inside = Window.partitionBy("day").orderBy("ts", "event_id")
    led = day.withColumn("next", F.lead("user_id").over(inside))
    firsts = day.groupBy("day").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("f"))
    firsts = firsts.select("day", F.col("f.user_id").alias("first"))  # one row a day
    after = firsts.select("day", F.lead("first").over(Window.orderBy("day")).alias("first_after"))
    full = led.join(after, "day").select(F.col("user_id").alias("src"), F.coalesce("next", "first_after").alias("dst"))
    return full.where("dst is not null and src <> dst").distinct()


def activity_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    events = read(spark, sf_dir, "events")
    users = events.select(F.col("user_id").alias("id")).distinct()
    return PropertyGraph(spark, ACTIVITY, {"User": users}, {"FOLLOWS": follows(events)})


def dialogue_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Turns, their conversations, and the turn after each turn."""
    turns = read(spark, sf_dir, "conversations").withColumn("id", F.col("conv_id") * 100_000 + F.col("turn"))
    nxt = F.lead("id").over(Window.partitionBy("conv_id").orderBy("turn"))
    edges = {"NEXT_TURN": _pair(turns.withColumn("n", nxt), "id", "n"), "PART_OF": _pair(turns, "id", "conv_id").distinct()}
    schema = GraphSchema((EdgeType("NEXT_TURN", "Turn", "Turn"), EdgeType("PART_OF", "Turn", "Conversation")), ("Turn", "Conversation"))
    return PropertyGraph(spark, schema, {"Turn": turns, "Conversation": turns.select(F.col("conv_id").alias("id")).distinct()}, edges)


def document_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Documents with their source and language; labels become properties where a document has them."""
    docs = read(spark, sf_dir, "documents").drop("text").join(read(spark, sf_dir, "labels"), "doc_id", "left").withColumn("id", F.col("doc_id"))
    number = lambda c: F.xxhash64(c)
    vertices = {"Doc": docs, "Source": docs.select(number("source").alias("id"), "source").distinct(), "Lang": docs.select(number("lang").alias("id"), "lang").distinct()}
    edges = {"FROM_SOURCE": docs.select(F.col("id").alias("src"), number("source").alias("dst")).distinct(), "IN_LANG": docs.select(F.col("id").alias("src"), number("lang").alias("dst")).distinct()}
    schema = GraphSchema((EdgeType("FROM_SOURCE", "Doc", "Source"), EdgeType("IN_LANG", "Doc", "Lang")), ("Doc", "Source", "Lang"))
    return PropertyGraph(spark, schema, vertices, edges)


def web_graph(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Pages with their host, and the paths they link to."""
    pages = read(spark, sf_dir, "pages").withColumn("id", F.col("page_id"))
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    links = pages.select("id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("path"))
    vertices = {"Page": pages.select("id", "url"), "Host": pages.select(F.xxhash64(host).alias("id"), host.alias("host")).distinct(), "Path": links.select(F.xxhash64("path").alias("id"), "path").distinct()}
    edges = {"HOSTED_ON": pages.select(F.col("id").alias("src"), F.xxhash64(host).alias("dst")).distinct(), "LINKS_TO": links.select(F.col("id").alias("src"), F.xxhash64("path").alias("dst")).distinct()}
    schema = GraphSchema((EdgeType("HOSTED_ON", "Page", "Host"), EdgeType("LINKS_TO", "Page", "Path")), ("Page", "Host", "Path"))
    return PropertyGraph(spark, schema, vertices, edges)


def load_edge_list(spark: SparkSession, path: str, label: str, vertex: str, separator: str = r"\s+") -> PropertyGraph:
    """One label of edges from lines of two numbers; lines that start with # are remarks."""
    cells = F.split(F.trim("value"), separator)
    lines = spark.read.text(path).where(~F.col("value").startswith("#") & (F.size(cells) >= 2))
    e = lines.select(F.get(cells, F.lit(0)).cast("long").alias("src"), F.get(cells, F.lit(1)).cast("long").alias("dst")).distinct()
    v = e.select(F.col("src").alias("id")).union(e.select("dst")).distinct()
    return PropertyGraph(spark, GraphSchema((EdgeType(label, vertex, vertex),), (vertex,)), {vertex: v}, {label: e})


def save_graph(g: PropertyGraph, path: str) -> None:
    for label, df in g.edges.items():
        df.write.mode("overwrite").parquet(f"{path}/edges/{label}")
    for label, df in g.vertices.items():
        df.write.mode("overwrite").parquet(f"{path}/vertices/{label}")


def load_graph(spark: SparkSession, path: str, schema: GraphSchema) -> PropertyGraph:
    edges = {t.label: spark.read.parquet(f"{path}/edges/{t.label}") for t in schema.edge_types}
    return PropertyGraph(spark, schema, {v: spark.read.parquet(f"{path}/vertices/{v}") for v in schema.vertex_labels}, edges)


def save_bucketed(g: PropertyGraph, prefix: str, buckets: int = 8) -> None:
    """Edge tables bucketed by each end, so that later expansions from either side need no exchange of them."""
    for label, df in g.edges.items():
        for key in ("src", "dst"):
            df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{prefix}_{label.lower()}_{key}")
