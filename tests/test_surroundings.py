import re

import pytest
from pyspark.sql import functions as F

from pairweave import queries
from pairweave.functions import sqlfns
from pairweave.functions.measure import stage_times
from pairweave.sources import catalog
from pairweave.streaming import cycles

SCHEMA = "event_id long, user_id long, ts timestamp, event_type string"


def events(spark, rows):
    return spark.createDataFrame(rows, "event_id long, user_id long, at string, event_type string").select("event_id", "user_id", F.to_timestamp("at").alias("ts"), "event_type")


def test_sql_functions(spark):
    sqlfns.register_all(spark)
    r, s, _, _ = catalog.fixture(spark, "spill_once")
    t = r.select("k", "a", "b", F.col("id").cast("long").alias("id"), F.lit(0).alias("side")).unionByName(s.select("k", "a", "b", F.col("id").cast("long").alias("id"), F.lit(1).alias("side")))
    t.createOrReplaceTempView("tagged")
    got = spark.sql("SELECT rid, sid FROM sweep_match(TABLE(tagged) PARTITION BY k ORDER BY (a, side DESC))").collect()
    assert len(got) == 2
    spark.createDataFrame([(1, 10, 2, 1, 0), (1, 11, 2, 3, 0)], "u long, v long, size_u long, size_v long, comp int").createOrReplaceTempView("edges")
    assert spark.sql("SELECT sum(flow) f FROM flow_match(TABLE(edges) PARTITION BY comp)").first()["f"] == 2
    assert spark.sql("SELECT match_size(u, v) n FROM edges").first()["n"] == 1


def test_sources_and_sinks(spark, tmp_path):
    df = spark.createDataFrame([(1, "x"), (2, "y")], "id int, k string")
    for fmt in ("parquet", "orc", "csv", "json"):
        catalog.save(df, str(tmp_path / fmt), ["k"] if fmt == "parquet" else [], fmt)
        back = catalog.load_any(spark, str(tmp_path / fmt), fmt, "id int, k string")
        assert back.count() == 2
    with pytest.raises(ValueError, match="schema"):
        catalog.load_any(spark, str(tmp_path / "csv"), "csv")


def test_stage_times(spark):
    r, s, on, size = catalog.fixture(spark, "grouping_example")
    t = stage_times(r, s, on, "id", "id")
    assert t["pairs"] == size and {"group", "join", "flow", "expand"} <= set(t)


def test_cycles_keep_free_rows(spark, tmp_path):
    src, out = str(tmp_path / "src"), str(tmp_path / "out")
    on = "r.user_id = s.user_id AND r.ts < s.ts"
    batches = [
        [(1, 1, "2024-01-01 00:00:00", "view"), (2, 1, "2024-01-01 00:05:00", "view"), (3, 2, "2024-01-01 00:00:00", "view")],
        [(4, 1, "2024-01-01 01:00:00", "purchase"), (5, 2, "2024-01-01 00:00:00", "purchase")],
        [(6, 1, "2024-01-01 02:00:00", "purchase"), (7, 2, "2024-01-01 03:00:00", "purchase")],
    ]
    for rows in batches:
        events(spark, rows).write.mode("append").parquet(src)
        stream = spark.readStream.schema(SCHEMA).parquet(src)
        cycles.cycle_match(stream, "event_type = 'view'", "event_type = 'purchase'", on, "event_id", "event_id", out).awaitTermination()
    assert sorted(x["rid"] for x in cycles.pairs(spark, out).collect()) == [1, 2, 3]


def test_online_matching_and_windows(spark, tmp_path):
    rows = [(1, 1, "2024-01-01 00:00:00", "view"), (2, 1, "2024-01-01 00:10:00", "purchase"), (3, 1, "2024-01-01 00:20:00", "purchase"), (4, 2, "2024-01-01 00:00:00", "view"), (5, 3, "2024-01-01 09:00:00", "view")]
    src = str(tmp_path / "src")
    events(spark, rows).coalesce(1).write.parquet(src)
    stream = cycles.event_stream(spark, src, SCHEMA).withColumn("side", F.when(F.col("event_type") == "view", 0).otherwise(1))
    q = cycles.online_greedy(stream, "user_id", "ts", "event_id", "side").writeStream.format("memory").queryName("online").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(x["rid"], x["sid"]) for x in spark.table("online").collect()}
    assert (1, 2) in got and not any(x[1] == 3 for x in got)
    m = cycles.windowed_match(events(spark, rows), "event_type = 'view'", "event_type = 'purchase'", "r.user_id = s.user_id AND r.ts < s.ts", "event_id", "event_id", "ts", "15 minutes")
    assert [(x["rid"], x["sid"]) for x in m.collect()] == [(1, 2)]


def test_bucketed_tables_join_without_a_shuffle(spark, tmp_path):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        for name in ("bucketed_r", "bucketed_s"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")
            catalog.save_bucketed(spark.range(300).select("id", (F.col("id") % 20).alias("k")), name, ["k"], 4)
        joined = spark.table("bucketed_r").alias("r").join(spark.table("bucketed_s").hint("merge").alias("s"), F.expr("r.k = s.k"))
        assert joined.count() == 20 * 15 * 15
        assert "Exchange hash" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
        for name in ("bucketed_r", "bucketed_s"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_sessions_are_one_more_equality(spark):
    rows = [(1, 1, "2024-01-01 00:00:00", "view"), (2, 1, "2024-01-01 00:09:00", "purchase"), (3, 1, "2024-01-01 01:00:00", "view"), (4, 1, "2024-01-01 01:30:00", "purchase"), (5, 1, "2024-01-01 00:18:00", "purchase"), (6, 2, "2024-01-01 00:00:00", "view"), (7, 2, "2024-01-01 00:10:00", "purchase")]
    m = cycles.windowed_match(events(spark, rows), "event_type = 'view'", "event_type = 'purchase'", "r.user_id = s.user_id AND r.ts < s.ts", "event_id", "event_id", "ts", "10 minutes", session_key="user_id")
    assert sorted((x["rid"], x["sid"]) for x in m.collect()) in ([(1, 2)], [(1, 5)])
    sliding = cycles.windowed_match(events(spark, rows), "event_type = 'view'", "event_type = 'purchase'", "r.user_id = s.user_id AND r.ts < s.ts", "event_id", "event_id", "ts", "20 minutes", "10 minutes")
    assert {x["rid"] for x in sliding.collect()} == {1, 6}


def test_waiting_rows_expire_and_late_rows_are_counted(spark, tmp_path):
    src, state = str(tmp_path / "src"), str(tmp_path / "state")
    first = [(1, 1, "2024-01-01 00:00:00", "view"), (2, 1, "2024-01-01 03:00:00", "purchase"), (3, 1, "2024-01-01 04:00:00", "view"), (4, 2, "2024-01-02 00:00:00", "view")]
    second = [(5, 1, "2024-01-01 04:30:00", "purchase"), (5, 1, "2024-01-01 04:30:00", "purchase"), (6, 9, "2024-01-01 00:30:00", "view"), (7, 2, "2024-01-02 00:30:00", "purchase"), (7, 2, "2024-01-02 00:30:00", "purchase")]
    late, out = 0, []
    old = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    cycles.keep_state_on_disk(spark)
    try:
        for k, rows in enumerate((first, second)):
            events(spark, rows).coalesce(1).write.mode("append").parquet(src)
            stream = cycles.once(cycles.event_stream(spark, src, SCHEMA, lateness="2 hours"), ["event_id"]).withColumn("side", F.when(F.col("event_type") == "view", 0).otherwise(1))
            q = cycles.online_greedy(stream, "user_id", "ts", "event_id", "side", horizon_seconds=3600).writeStream.foreachBatch(lambda df, n: out.extend(tuple(x) for x in df.collect())).option("checkpointLocation", state).trigger(availableNow=True).start()
            q.awaitTermination()
            late += cycles.late_rows(q)
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", old)
    assert (1, 1, None) in out and (2, 4, 7) in out and not any(x[1] == 6 for x in out)
    assert late >= 2 and sum(x[2] == 7 for x in out) == 1


def test_interval_join_of_streams(spark, tmp_path):
    rows = [(1, 1, "2024-01-01 00:00:00", "view"), (2, 1, "2024-01-01 00:10:00", "purchase"), (3, 1, "2024-01-01 00:20:00", "purchase"), (4, 1, "2024-01-01 02:00:00", "purchase")]
    events(spark, rows).coalesce(1).write.parquet(str(tmp_path / "src"))
    stream = cycles.event_stream(spark, str(tmp_path / "src"), SCHEMA)
    q = cycles.interval_stream_join(stream.filter("event_type = 'view'"), stream.filter("event_type = 'purchase'"), "user_id", "ts", 3600).writeStream.format("memory").queryName("intervals").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((x["r_event_id"], x["s_event_id"]) for x in spark.table("intervals").collect()) == [(1, 2), (1, 3)]


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    from pairweave.plans import inputs

    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()
        conf = {}

    with pytest.raises(ValueError, match="share"):
        inputs.shared_folder(Session())
    Session.sparkContext.master = "local[2]"
    assert inputs.shared_folder(Session())


def test_shapes_read_given_tables(spark):
    from pairweave import queries
    from pairweave.operators import fulljoin
    from pairweave.sources import workloads

    d = "/root/testdata/sf0.01"
    for w in (*(workloads.all_or_none(spark, d, g, 0.5) for g in (8, 100)), workloads.ten_draws(spark, d, 0.1), queries._path(spark, d)):
        assert all(any(f.endswith(".parquet") for f in x.inputFiles()) for x in w[:2])
    r, s, on, a, b = workloads.all_or_none(spark, d, 100, 0.25)
    edges = fulljoin.theta_join(r, s, on, a, b)
    assert edges.count() == r.filter("c_custkey DIV 100 % 20 < 5").count() * s.count()


def test_group_size_query_has_every_published_size():
    from pairweave import experiments

    asked = set(re.findall(r"'(\d+ \w+)' \"case\"", queries.ORACLES["g7_group_sizes"]))
    assert asked == {f"{g} {how}" for g in experiments.GROUP_SIZES for how in ("flow", "merge", "greedy")}
