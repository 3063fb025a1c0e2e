import datetime as dt

from patternengine import workloads
from patternengine.functions import udfs
from patternengine.pattern import Pattern
from patternengine.plans.flow import run_plan
from patternengine.plans.planner import plan_given
from patternengine.sources.graphs import activity_graph
from patternengine.streaming import incremental as inc

SMALL = "/root/testdata/sf0.001"
SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"


def test_deltas_sum_to_the_answer(spark, tmp_path):
    g = activity_graph(spark, SMALL)
    edges = g.edges["FOLLOWS"].limit(60).cache()
    p = workloads.pattern("e2")
    g.edges["FOLLOWS"] = edges
    want = {tuple(r) for r in run_plan(g, plan_given(p, ["x", "y", "z"])).collect()}
    rows = [tuple(r) for r in edges.collect()]
    for k in range(3):
        spark.createDataFrame(rows[k::3] + rows[:2], "src long, dst long").coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))
    got = []
    stream = spark.readStream.schema("src long, dst long").option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = inc.match_stream(spark, p, "FOLLOWS", stream, str(tmp_path / "seen"), lambda df, k: got.extend(map(tuple, df.collect())), str(tmp_path / "cp"))
    q.awaitTermination(120)
    assert len(got) == len(set(got)) and set(got) == want


def test_delta_of_nothing(spark):
    none = spark.createDataFrame([], "src long, dst long")
    p = Pattern((("a", "U"), ("b", "U")), (workloads.pattern("e1").edges[0].__class__("a", "F", "b"),))
    assert inc.delta_mappings(p, {"F": none}, {"F": none}).count() == 0


def test_windows_states_and_late_rows(spark, tmp_path):
    t = dt.datetime(2024, 1, 1)
    first = [(1, t, 1, "view", 1.0), (2, t + dt.timedelta(minutes=5), 1, "click", 2.0), (2, t + dt.timedelta(minutes=5), 1, "click", 2.0), (3, t + dt.timedelta(hours=5), 2, "view", 1.0)]
    middle = [(6, t + dt.timedelta(hours=6), 2, "view", 0.0)]
    late = [(4, t + dt.timedelta(minutes=1), 1, "view", 1.0), (5, t + dt.timedelta(hours=9), 2, "view", 4.0)]
    for k, rows in enumerate((first, middle, late)):
        spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))

    def run(make, name, mode):
        s = spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
        q = make(s).writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination(120)
        return spark.table(name).collect()

    counts = {(r["start"], r["event_type"]): r["n"] for r in run(inc.windowed_counts, "w", "append")}
    assert counts[t, "view"] == 1 and counts[t, "click"] == 2  # the late row came after the watermark
    assert sorted(r["event_id"] for r in run(inc.without_repeats, "d", "append")) == [1, 2, 3, 5, 6]
    totals = {r["user_id"]: (r["n"], r["total"]) for r in sorted(run(inc.running_totals, "s", "update"), key=lambda r: r["n"])}
    assert totals == {1: (4, 6.0), 2: (3, 5.0)}
    pairs = run(lambda s: inc.within(s, spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))), "p", "append")
    assert (1, 2) in {(r["first"], r["second"]) for r in pairs}


def test_functions(spark, tmp_path):
    udfs.register(spark)
    df = spark.createDataFrame([("a:A -R-> b:A",), ("y:A -R-> x:A",), ("nothing",)], "t string")
    codes = [r[0] for r in df.select(udfs.pattern_code("t")).collect()]
    assert codes[0] == codes[1] and codes[2] is None
    assert spark.sql("select * from sub_patterns('a:A -R-> b:A; b -R-> c:A')").count() == 6
    ratios = spark.createDataFrame([(1, 0.5), (1, 0.25)], "g int, rho double").groupBy("g")
    assert ratios.agg(udfs.estimate_product("rho").alias("x")).first()["x"] == ratios.agg(udfs.native_product("rho").alias("x")).first()["x"] == 8.0
    seen = []
    log = str(tmp_path / "log")
    spark.createDataFrame([("a:A -R-> b:A",)] * 3, "text string").write.parquet(log)
    inc.refresh_on_log(spark.readStream.schema("text string").parquet(log), seen.extend, str(tmp_path / "cp")).awaitTermination(60)
    assert seen == ["a:A -R-> b:A"]
