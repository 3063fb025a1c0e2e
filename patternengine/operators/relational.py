"""Relational operators around matching, each as a registered query with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from patternengine import workloads as W
from patternengine.sources.graphs import activity_graph, follows, read, trade_graph

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

E = W.EDGE_SQL
W2 = W.pattern_sql(W.pattern("w2"))
KNOWS, PURCHASED = E["KNOWS"], E["PURCHASED"]
#: Most rows of a side that is broadcast by hint; a larger one is joined the ordinary way.
BROADCAST_ROWS = 1_000_000


def query(sql: str, name: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if it has at most ``rows`` rows."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


@query("SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 10 AND 20 AND p_brand = 'Brand#12'")
def scan_part_filter(s, d):
    return read(s, d, "part").where("p_size between 10 and 20 and p_brand = 'Brand#12'").select("p_partkey", "p_name")


@query(f"SELECT a.c_name AS buyer, b.c_name AS friend, p_name AS part FROM ({W2}) m JOIN customer a ON a.c_custkey = m.a JOIN customer b ON b.c_custkey = m.b JOIN part ON p_partkey = m.p")
def w2_projected(s, d):
    c, m = read(s, d, "customer"), W.run(trade_graph(s, d), "w2")
    m = m.join(c.select(F.col("c_custkey").alias("a"), F.col("c_name").alias("buyer")), "a")
    m = m.join(c.select(F.col("c_custkey").alias("b"), F.col("c_name").alias("friend")), "b")
    return m.join(read(s, d, "part").select(F.col("p_partkey").alias("p"), F.col("p_name").alias("part")), "p").select("buyer", "friend", "part")


@query("SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def join_broadcast_nation(s, d):
    return read(s, d, "customer").join(small(read(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@query("SELECT o_orderkey, count(*)::BIGINT AS items, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_merge_orders_lineitem(s, d):
    o, x = read(s, d, "orders").select("o_orderkey"), read(s, d, "lineitem").select("l_orderkey", "l_quantity")
    j = o.hint("merge").join(x, F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("items"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT a.s_suppkey AS richer, b.s_suppkey AS poorer FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal > b.s_acctbal")
def theta_supplier_balance(s, d):
    x = read(s, d, "supplier")
    a = x.select(F.col("s_suppkey").alias("richer"), "s_nationkey", F.col("s_acctbal").alias("x"))
    b = x.select(F.col("s_suppkey").alias("poorer"), "s_nationkey", F.col("s_acctbal").alias("y"))
    return a.join(b, "s_nationkey").where("x > y").select("richer", "poorer")


@query("SELECT o_orderkey FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey WHERE l_orderkey IS NULL")
def orders_without_items(s, d):
    x = read(s, d, "lineitem").select("l_orderkey").distinct()
    return read(s, d, "orders").join(x, F.col("o_orderkey") == F.col("l_orderkey"), "left").where("l_orderkey is null").select("o_orderkey")


@query(f"WITH k AS MATERIALIZED ({KNOWS}), b AS MATERIALIZED ({PURCHASED}) SELECT DISTINCT k.dst AS customer, b.dst AS part FROM k JOIN b ON b.src = k.src WHERE NOT EXISTS (SELECT 1 FROM b x WHERE x.src = k.dst AND x.dst = b.dst)")
def recommend_anti(s, d):
    g = trade_graph(s, d)
    offered = g.edges["KNOWS"].select("src", F.col("dst").alias("customer")).join(g.edges["PURCHASED"].select("src", F.col("dst").alias("part")), "src")
    owned = g.edges["PURCHASED"].select(F.col("src").alias("customer"), F.col("dst").alias("part"))
    return offered.select("customer", "part").distinct().join(owned, ["customer", "part"], "left_anti")


@query("SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def events_within_hour(s, d):
    """Range join by buckets of an hour: a row meets its own and the next bucket only."""
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000)
    e = read(s, d, "events").select("event_id", "user_id", "ts", hour.alias("h"))
    a = e.select(F.col("event_id").alias("first"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(F.col("h"), F.col("h") + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("second"), "user_id", F.col("ts").alias("t2"), "h")
    return a.join(b, ["user_id", "h"]).where("t2 > t1 and t2 <= t1 + interval 1 hour").select("first", "second")


@query("SELECT event_id, coalesce(last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS last_purchase FROM events")
def events_asof(s, d):
    """As-of join by a window: the last purchase of the user before each event, -1 where there is none."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return read(s, d, "events").select("event_id", F.coalesce(F.last(bought, ignorenulls=True).over(w), F.lit(-1)).alias("last_purchase"))


@query(f"WITH k AS MATERIALIZED ({KNOWS}) SELECT DISTINCT x.src AS a, y.dst AS c FROM k x JOIN k y ON x.dst = y.src WHERE x.src <> y.dst")
def two_hop(s, d):
    k = trade_graph(s, d).edges["KNOWS"]
    return k.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(k.select(F.col("src").alias("b"), F.col("dst").alias("c")), "b").where("a <> c").select("a", "c").distinct()


@query(f"SELECT c_nationkey AS nation, count(*)::BIGINT AS n, count(DISTINCT m.p)::BIGINT AS parts FROM ({W2}) m JOIN customer ON c_custkey = m.a GROUP BY 1")
def pattern_group_nation(s, d):
    m = W.run(trade_graph(s, d), "w2").join(read(s, d, "customer").select(F.col("c_custkey").alias("a"), F.col("c_nationkey").alias("nation")), "a")
    return m.groupBy("nation").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("p").alias("parts"))


@query(f"SELECT src AS vid, count(*)::BIGINT AS deg, min(dst) AS low, max(dst) AS high FROM ({PURCHASED}) GROUP BY 1")
def adjacency_sizes(s, d):
    a = trade_graph(s, d).adjacency("PURCHASED")
    return a.select("vid", F.col("deg").cast("long").alias("deg"), F.element_at("nbrs", 1).alias("low"), F.element_at("nbrs", -1).alias("high"))


@query("SELECT o_custkey AS customer, count(DISTINCT l_partkey)::BIGINT AS parts FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def distinct_parts_per_customer(s, d):
    j = read(s, d, "orders").join(read(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy(F.col("o_custkey").alias("customer")).agg(F.count_distinct("l_partkey").alias("parts"))


_CN = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _customers(s, d):
    c, n, r = (read(s, d, t) for t in ("customer", "nation", "region"))
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)  # nations and regions are fixed


@query(f"SELECT r_name, n_name, count(*)::BIGINT AS n, grouping(r_name)::INT * 2 + grouping(n_name)::INT AS level FROM {_CN} GROUP BY ROLLUP (r_name, n_name)")
def rollup_region_nation(s, d):
    return _customers(s, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("level"))


@query("SELECT c_mktsegment AS segment, o_orderpriority AS priority, count(*)::BIGINT AS n, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY CUBE (c_mktsegment, o_orderpriority)")
def cube_seg_priority(s, d):
    j = read(s, d, "customer").join(read(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"))
    return j.select(F.col("c_mktsegment").alias("segment"), F.col("o_orderpriority").alias("priority"), "o_totalprice").cube("segment", "priority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(f"SELECT r_name, c_mktsegment, count(*)::BIGINT AS n FROM {_CN} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def grouping_sets_edges(s, d):
    _customers(s, d).createOrReplaceTempView("customers_by_place")
    return s.sql("SELECT r_name, c_mktsegment, count(*) AS n FROM customers_by_place GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")


TYPES = ("click", "purchase", "view", "signup", "error")


@query("SELECT user_id, " + ", ".join(f"(count(*) FILTER (event_type = '{t}'))::BIGINT AS {t}" for t in TYPES) + " FROM events GROUP BY 1")
def pivot_event_type(s, d):
    return read(s, d, "events").groupBy("user_id").pivot("event_type", list(TYPES)).agg(F.count(F.lit(1))).na.fill(0, list(TYPES))


@query("SELECT s_suppkey, 'balance' AS what, s_acctbal AS value FROM supplier UNION ALL SELECT s_suppkey, 'nation', s_nationkey::DOUBLE FROM supplier")
def unpivot_supplier(s, d):
    x = read(s, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("balance"), F.col("s_nationkey").cast("double").alias("nation"))
    return x.unpivot("s_suppkey", ["balance", "nation"], "what", "value")


@query(f"SELECT round(quantile_cont(deg, 0.5), 4) AS p50, round(quantile_cont(deg, 0.9), 4) AS p90, max(deg)::BIGINT AS most FROM (SELECT src, count(*) AS deg FROM ({PURCHASED}) GROUP BY 1)")
def degree_percentiles(s, d):
    x = trade_graph(s, d).degrees("PURCHASED")
    return x.agg(F.round(F.percentile("deg", F.lit(0.5)), 4).alias("p50"), F.round(F.percentile("deg", F.lit(0.9)), 4).alias("p90"), F.max("deg").alias("most"))


@query("SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC)")
def rank_buyers(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"))
    t = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read(s, d, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(t).cast("long").alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query(E["FOLLOWS"])
def follows_edges(s, d):
    return follows(read(s, d, "events"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS three, coalesce(lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS before FROM events")
def running_value(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(s, d, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 6).alias("three"), F.coalesce(F.lag("event_id").over(w), F.lit(-1)).alias("before"))


@query(f"SELECT p, count(*)::BIGINT AS n FROM ({W2}) GROUP BY 1 ORDER BY n DESC, p LIMIT 10")
def top_parts_by_copurchase(s, d):
    return W.run(trade_graph(s, d), "w2").groupBy("p").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "p").limit(10)


@query("SELECT c_nationkey, c_custkey, c_acctbal FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS i FROM customer) WHERE i <= 3")
def top_customers_per_nation(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read(s, d, "customer").withColumn("i", F.row_number().over(w)).where("i <= 3").select("c_nationkey", "c_custkey", "c_acctbal")


@query("SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '1-URGENT' INTERSECT SELECT o_custkey FROM orders WHERE o_orderpriority = '5-LOW'")
def set_intersect_customers(s, d):
    o = read(s, d, "orders").select(F.col("o_custkey").alias("k"), "o_orderpriority")
    return o.where("o_orderpriority = '1-URGENT'").select("k").intersect(o.where("o_orderpriority = '5-LOW'").select("k"))


@query("SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem")
def set_except_parts(s, d):
    return read(s, d, "part").select(F.col("p_partkey").alias("k")).subtract(read(s, d, "lineitem").select("l_partkey"))


@query("SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def set_union_nations(s, d):
    return read(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(read(s, d, "supplier").select("s_nationkey")).distinct()


@query("SELECT l_partkey AS k FROM lineitem EXCEPT ALL SELECT p_partkey FROM part")
def set_except_all(s, d):
    return read(s, d, "lineitem").select(F.col("l_partkey").alias("k")).exceptAll(read(s, d, "part").select("p_partkey"))


@query("SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*)::BIGINT AS pages FROM pages GROUP BY 1")
def page_hosts(s, d):
    return read(s, d, "pages").groupBy(F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("pages"))


@query("SELECT p_partkey, upper(p_name) AS up, length(p_name)::INT AS len, string_split(p_name, ' ')[1] AS head, substr(p_brand, 7, 2) AS digits, instr(p_type, 'O')::INT AS at, translate(p_brand, '#', '-') AS dashed FROM part")
def part_name_tokens(s, d):
    return read(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").alias("len"), F.split("p_name", " ")[0].alias("head"), F.substring("p_brand", 7, 2).alias("digits"), F.instr("p_type", "O").alias("at"), F.translate("p_brand", "#", "-").alias("dashed"))


@query("SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*)::BIGINT AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1, 2")
def orders_by_month(s, d):
    return read(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT l_orderkey, max(date_diff('day', o_orderdate::DATE, l_shipdate::DATE))::INT AS days FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def shipping_days(s, d):
    j = read(s, d, "orders").join(read(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("l_orderkey").agg(F.max(F.datediff("l_shipdate", "o_orderdate")).alias("days"))


@query("SELECT l_orderkey AS label, round(product(1.0 / (1.0 - l_discount)), 4) AS weight FROM lineitem WHERE l_discount < 1 GROUP BY 1")
def product_of_inverse_ratios(s, d):
    """The weight of each order: the product of the inverse shares of the price that its lines keep."""
    kept = read(s, d, "lineitem").where("l_discount < 1").select(F.col("l_orderkey").alias("label"), (1 - F.col("l_discount")).alias("rho"))
    return kept.groupBy("label").agg(F.round(F.product(1 / F.col("rho")), 4).alias("weight"))


@query(f"WITH b AS MATERIALIZED ({PURCHASED}), k AS ({KNOWS}) SELECT k.src AS a, k.dst AS b, count(*)::BIGINT AS common FROM k JOIN b x ON x.src = k.src JOIN b y ON y.src = k.dst AND y.dst = x.dst GROUP BY 1, 2")
def common_neighbours(s, d):
    g = trade_graph(s, d)
    adj = g.adjacency("PURCHASED")
    k = g.edges["KNOWS"].select(F.col("src").alias("a"), F.col("dst").alias("b"))
    j = k.join(adj.select(F.col("vid").alias("a"), F.col("nbrs").alias("x")), "a").join(adj.select(F.col("vid").alias("b"), F.col("nbrs").alias("y")), "b")
    return j.select("a", "b", F.size(F.array_intersect("x", "y")).cast("long").alias("common")).where("common > 0")


@query("SELECT a || ',' || b || ',' || p AS mapping FROM (" + W2 + ")")
def mapping_as_map(s, d):
    m = W.run(trade_graph(s, d), "w2")
    tags = F.create_map(*[x for t in ("a", "b", "p") for x in (F.lit(t), F.col(t))])
    return m.select(F.concat_ws(",", F.transform(F.map_values(tags), lambda v: v.cast("string"))).alias("mapping"))


@query("SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def events_json_k(s, d):
    return read(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


def _cosine(a, b):
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x))
    return dot / (norm(a) * norm(b))


@query("SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS c FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1 AND b.label = a.label")
def similar_pairs(s, d):
    v = read(s, d, "embeddings")
    a = v.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x"), "label", (F.col("vec_id") + 1).alias("b"))
    b = v.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"), "label")
    return a.join(b, ["b", "label"]).select("a", "b", F.round(_cosine(F.col("x"), F.col("y")), 4).alias("c"))


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def tumbling_event_counts(s, d):
    w = F.window("ts", "1 hour")
    return read(s, d, "events").groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


@query(
    "SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE > ts THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k"
)
def session_batch(s, d):
    w = F.session_window("ts", "30 minutes")
    return read(s, d, "events").groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


@query("WITH f AS MATERIALIZED (" + E["FOLLOWS"] + ") SELECT count(*)::BIGINT AS n FROM f x JOIN f y ON x.dst = y.src JOIN f z ON y.dst = z.dst AND z.src = x.src WHERE x.src <> y.dst")
def stream_pattern_delta(s, d):
    """The transitive triangle counted as the stream would: the edges in three lots, each by its own new mappings."""
    from patternengine.streaming.incremental import delta_mappings

    edges = activity_graph(s, d).edges["FOLLOWS"].withColumn("lot", F.pmod(F.xxhash64("src", "dst"), F.lit(3)))
    total = None
    for k in range(3):
        lot = delta_mappings(W.pattern("e2"), {"FOLLOWS": edges.where(F.col("lot") < k).select("src", "dst")}, {"FOLLOWS": edges.where(F.col("lot") == k).select("src", "dst")})
        part = lot.agg(F.count(F.lit(1)).alias("n"))
        total = part if total is None else total.unionByName(part)
    return total.agg(F.sum("n").alias("n"))
