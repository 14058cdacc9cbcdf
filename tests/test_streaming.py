import numpy as np
from pyspark.sql import functions as F

from cubemix.operators import relational
from cubemix.operators.mixture import fit_mixture
from cubemix.plans.workloads import WORKLOADS
from cubemix.sources.tables import load
from cubemix.streaming import windows
from cubemix.streaming.incremental import Growing, run_stream


def test_streamed_model_is_near_the_batch_fit(spark, sf, tmp_path):
    facts = WORKLOADS["conv"].facts(spark, sf).withColumn("part", F.abs(F.hash("role", "turn", "len")) % 3)
    facts.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(facts.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    growing = Growing(("role", "turn", "len"), [[], [], []])
    run_stream(stream, growing, checkpoint=str(tmp_path / "ck")).awaitTermination()
    assert growing.versions >= 2 and growing.mass == facts.count()
    cube = WORKLOADS["conv"].cube(spark, sf)
    full = fit_mixture(cube, 2, n_starts=5, init="random", max_iter=300)
    codes, n = cube.local()
    order = [[growing.members[d].index(str(m)) for m in cube.members(d)] for d in range(3)]
    mapped = np.column_stack([np.array(order[d])[codes[:, d]] for d in range(3)])
    ll = float((n * np.log(np.maximum(growing.model.at(mapped), 1e-12))).sum())
    assert ll > full.info["loglik"] - 0.25 * abs(full.info["loglik"])


def test_new_members_join_behind(spark):
    growing = Growing(("a",), [[]])
    growing.absorb(spark.createDataFrame([("x",), ("y",)], "a string"), m=1)
    growing.absorb(spark.createDataFrame([("z",), ("a",)], "a string"), m=1)
    assert growing.members == [["x", "y", "a", "z"]] and growing.mass == 4


def test_windowed_stream_drops_late_rows_only(spark, sf, tmp_path):
    events = load(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    made = windows.windowed_cells(windows.deduplicated(stream, "event_id"), ["event_type"], late=None)
    q = made.writeStream.format("memory").queryName("win").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(r.start, r.event_type): r.n for r in spark.table("win").collect()}
    want = {(r.start, r.event_type): r.n for r in windows.windowed_cells(events, ["event_type"]).collect()}
    assert got and all(want[k] == n for k, n in got.items())


def test_stateful_counts(spark, sf, tmp_path):
    events = load(spark, sf, "events").select("event_type")
    events.repartition(2).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = windows.running_cells(stream, "event_type").writeStream.format("memory").queryName("run").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {}
    for r in spark.table("run").collect():
        got[r.event_type] = max(got.get(r.event_type, 0), r.n)
    assert got == {r.event_type: r["count"] for r in events.groupBy("event_type").count().collect()}


def test_asof_and_islands(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, t int")
    right = spark.createDataFrame([(1, 2, "a"), (1, 5, "b"), (2, 10, "c")], "k int, s int, v string")
    got = {(r.k, r.t): r.v for r in relational.asof_join(left, right, by=["k"], left_time="t", right_time="s", columns=["v"]).collect()}
    assert got == {(1, 5): "b", (1, 1): None, (2, 9): None}
    rows = spark.createDataFrame([(1, c) for c in (1, 2, 3, 7, 8)], "k int, c int")
    assert {(r["first"], r["last"]) for r in relational.islands(rows, by=["k"], code="c").collect()} == {(1, 3), (7, 8)}


def test_a_row_exactly_one_gap_behind_starts_a_session(spark, tmp_path):
    import duckdb

    import __spark_entry__ as entry

    at = ["00:00:00", "06:00:00", "11:59:59", "17:59:59.9", "23:59:58"]
    events = spark.createDataFrame([(1, f"2024-01-01 {t}") for t in at], "user_id long, t string").select("user_id", F.col("t").cast("timestamp_ntz").alias("ts"))
    events.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    got = sorted(tuple(r) for r in entry.queries()["op_session_window"](spark, str(tmp_path)).select("user_id", "start", "n").collect())
    duck = duckdb.connect()
    duck.execute(f"create view events as select * from read_parquet('{tmp_path}/events.parquet/*.parquet')")
    assert got == sorted(duck.execute(entry.oracle_sql()["op_session_window"]).fetchall()) and len(got) == 3
    made = windows.sessions(events.withColumn("ts", F.col("ts").cast("timestamp")), ["user_id"], gap="6 hours").collect()
    assert max(r.end for r in made).isoformat(" ") == "2024-01-02 05:59:58"
