import datetime
import json
import os

from pyspark.sql import functions as F

from hashadvice.operators import layouts
from hashadvice.operators.graph import JoinGraph
from hashadvice.sources import capture, workload
from hashadvice.streaming import stream


def facts(spark, sf, tmp_path, copies=1):
    events = workload.read(spark, sf, "events")
    for i in range(copies):
        events.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    log = workload.events_as_log(stream.source(spark, f"{tmp_path}/in", events.schema))
    return stream.facts(log, workload.weighed(spark, sf, workload.MIX_B))


def test_stateful_advisor(spark, sf, tmp_path):
    df = stream.advisor(facts(spark, sf, tmp_path).withColumn("cluster", F.lit(1).cast("long")))
    rows = stream.run_to_memory(df, "advice_test", "update", f"{tmp_path}/cp").collect()
    assert rows and {r["cluster"] for r in rows} == {1} and all(r["weight"] > 0 for r in rows)


def test_duplicates_count_once(spark, sf, tmp_path):
    df = stream.once(facts(spark, sf, tmp_path, copies=2), "60 days")
    got = stream.run_to_memory(df, "once_test", "append", f"{tmp_path}/cp")
    assert got.count() == workload.facts(spark, sf, workload.MIX_B).count()


def test_runs_meet_their_scans(spark, sf, tmp_path):
    runs = facts(spark, sf, tmp_path)
    scans = runs.select("query_id", (F.col("ts") + F.expr("INTERVAL 5 MINUTES")).alias("scan_ts"), F.col("b1").alias("scanned"))
    got = stream.run_to_memory(stream.with_scans(runs, scans), "scan_test", "append", f"{tmp_path}/cp")
    assert got.count() == workload.facts(spark, sf, workload.MIX_B).count()


def test_event_log(spark, tmp_path):
    plan = "*(5) SortMergeJoin [l_orderkey#1L], [o_orderkey#2L], Inner\n:- Scan\n"
    rows = [{"Event": "org.apache.spark.sql.execution.ui.SparkListenerSQLExecutionStart", "executionId": 7, "time": 1000, "physicalPlanDescription": plan}, {"Event": "SparkListenerJobStart"}]
    (tmp_path / "log").write_text("\n".join(map(json.dumps, rows)))
    got = capture.from_event_log(spark, str(tmp_path / "log")).collect()
    assert [(r["query_id"], r["left_col"], r["right_col"]) for r in got] == [(7, "l_orderkey", "o_orderkey")]


def test_fading_and_history(spark, sf):
    f = workload.facts(spark, sf, workload.MIX_B)
    whole = JoinGraph.from_facts(f).edges.agg(F.sum("weight")).first()[0]
    faded = JoinGraph.from_facts(f.where("false")).merge(f, 7, "2024-03-01 00:00:00").edges.agg(F.sum("weight")).first()[0]
    assert 0 < faded < whole
    hist = layouts.history(spark, layouts.all_even(["orders"]), layouts.from_keys(["orders"], {"orders": "o_custkey"}), "2024-01-15 00:00:00")
    at = layouts.as_of(f.where("t1 = 'orders'"), hist).groupBy("s1").count().collect()
    assert {r["s1"] for r in at} == {"even", "hashed"}
    assert layouts.ddl({"orders": "o_custkey"}, ["orders", "part"], 8) == ["orders: CLUSTERED BY (o_custkey) INTO 8 BUCKETS", "part: EVEN"]


def test_files_of_a_stream_are_read_in_turn(spark, sf, tmp_path, monkeypatch):
    """Tasks finish in any order: files written backwards must lose nothing behind the watermark, and
    results go to files, not through the driver."""
    from hashadvice import queries as library

    turn = stream.in_turn

    def backwards(spark, path):
        for k, f in enumerate(sorted(tmp_path.joinpath(path.removeprefix("file:")).glob("part-*"), reverse=True)):
            os.utime(f, (k, k))
        turn(spark, path)

    monkeypatch.setattr(stream, "in_turn", backwards)
    monkeypatch.setattr(stream, "run_to_memory", None)
    assert library.QUERIES["stream_dedup"](spark, sf).first()["n"] == workload.read(spark, sf, "events").count()
    rows = library.QUERIES["stream_sessions"](spark, sf).collect()
    log = workload.facts(spark, sf)
    whole = log.groupBy("cluster", F.session_window("ts", "6 hours").alias("s")).agg(F.count("*").alias("runs")).select("cluster", F.col("s.end").cast("timestamp_ntz").alias("end"), "runs")
    whole = {(r["cluster"], r["end"], r["runs"]) for r in whole.collect()}
    # sessions that end in the last day may still be open when the stream ends
    closed = {x for x in whole if x[1] < max(x[1] for x in whole) - datetime.timedelta(days=1)}
    assert closed <= {(r["cluster"], r["end"], r["runs"]) for r in rows} <= whole
