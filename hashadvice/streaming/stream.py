"""The graph and the cost series from a stream of query runs; each equals its batch form at the end."""

from __future__ import annotations

import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import ENDS, JoinGraph, canonical
from ..solvers.local import LocalGraph
from ..solvers.portfolio import solve


def source(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def in_turn(spark: SparkSession, path: str) -> None:
    """Give the files below path modification times in the order of their names, a second apart.

    A file source reads by these times, and what comes behind the watermark is dropped; files that
    tasks finish in any order must not be read in it."""
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    names = sorted(x.getPath().toString() for x in fs.listStatus(folder) if x.getPath().getName().startswith("part-"))
    first = int(time.time()) - len(names)
    for k, name in enumerate(names):
        at = jvm.org.apache.hadoop.fs.Path(name)
        fs.setTimes(at, (first + k) * 1000, -1)
        if fs.getFileStatus(at).getModificationTime() != (first + k) * 1000:
            raise ValueError(f"{path} keeps no modification times, so its files have no order")


def facts(log: DataFrame, weighed: DataFrame) -> DataFrame:
    """Stream-static join of the log with the weighed templates (a small, fixed list)."""
    hit = log.withColumn("ts", F.col("ts").cast("timestamp")).join(F.broadcast(weighed), F.col("k").between(F.col("k_lo"), F.col("k_hi")))
    return canonical(hit.select("cluster", F.col("event_id").alias("query_id"), "ts", *ENDS, "b1", "b2", "w"))


def once(df: DataFrame, late: str = "2 hours") -> DataFrame:
    """Repeated runs of one query dropped within the watermark; the state holds no more than that."""
    return df.withWatermark("ts", late).dropDuplicatesWithinWatermark(["query_id"])


def edges(df: DataFrame) -> DataFrame:
    """Running sums by edge (update or complete mode)."""
    return df.groupBy(*ENDS).agg(F.sum("w").cast("decimal(38,0)").alias("weight"), F.count("*").alias("runs"))


def upsert(path: str):
    """A foreachBatch sink: each batch's partial edges in a folder named by the batch, so that a batch
    written again replaces itself and nothing counts twice. Read it with ``current``."""

    def write(batch: DataFrame, batch_id: int) -> None:
        part = canonical(batch).groupBy(*ENDS).agg(F.sum("w").cast("decimal(38,0)").alias("weight"), F.count("*").alias("runs"))
        part.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def current(spark: SparkSession, path: str) -> JoinGraph:
    """The graph of all batches so far."""
    parts = spark.read.parquet(path)
    return JoinGraph(parts.groupBy(*ENDS).agg(F.sum("weight").cast("decimal(38,0)").alias("weight"), F.sum("runs").alias("runs")))


def hourly(df: DataFrame, late: str = "2 hours") -> DataFrame:
    """Tumbling hours: network bytes (all weights) and runs."""
    w = df.withWatermark("ts", late).groupBy(F.window("ts", "1 hour")).agg(F.sum("w").alias("network_bytes"), F.count("*").alias("runs"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("hour"), "network_bytes", "runs")


def sliding(df: DataFrame, late: str = "1 day", length: str = "7 days", hop: str = "1 day") -> DataFrame:
    """The graph of each observation window."""
    w = df.withWatermark("ts", late).groupBy(F.window("ts", length, hop), *ENDS).agg(F.sum("w").alias("weight"), F.count("*").alias("runs"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), *ENDS, "weight", "runs")


def sessions(df: DataFrame, gap: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """Stretches of activity of each cluster."""
    w = df.withWatermark("ts", late).groupBy("cluster", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("runs"))
    return w.select("cluster", F.col("s.start").cast("timestamp_ntz").alias("start"), F.col("s.end").cast("timestamp_ntz").alias("end"), "runs")


def with_scans(runs: DataFrame, scans: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: the scans (query_id, scan_ts, scanned) of each run soon after it."""
    r = runs.withWatermark("ts", "2 hours")
    s = scans.withWatermark("scan_ts", "2 hours").withColumnRenamed("query_id", "scan_query")
    return r.join(s, F.expr(f"query_id = scan_query AND scan_ts >= ts AND scan_ts <= ts + INTERVAL {within}"))


def advisor(df: DataFrame, growth: float = 0.2, method: str = "portfolio") -> DataFrame:
    """cluster, tbl, col, weight: advice of a cluster, sent anew when its weight has grown enough.

    The state is the cluster's distinct edges, not its runs."""

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held, solved = ({}, 0) if not state.exists else (dict(zip(state.get[0], state.get[1], strict=True)), state.get[2])
        for b in batches:
            for *ends, w in zip(*(b[c] for c in ENDS), b["w"], strict=True):
                name = "\t".join(ends)
                held[name] = held.get(name, 0) + int(w)
        total = sum(held.values())
        send = total > solved * (1 + growth)
        state.update((list(held), list(held.values()), total if send else solved))
        if send:
            a = solve(LocalGraph((*n.split("\t"), w) for n, w in held.items()), method, budget_s=10)
            yield pd.DataFrame([(key[0], t, c, a.weight) for t, c in sorted(a.keys.items())], columns=["cluster", "tbl", "col", "weight"])

    return (
        df.select("cluster", *ENDS, F.col("w").cast("long").alias("w"))
        .groupBy("cluster")
        .applyInPandasWithState(step, "cluster long, tbl string, col string, weight long", "names array<string>, weights array<long>, solved long", "update", "NoTimeout")
    )


def run_to_memory(df: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Process all that is there, then return the table of results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def run_to_files(df: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """As run_to_memory in append mode, for results that grow with the stream: they never meet on the driver."""
    q = df.writeStream.format("parquet").option("path", path).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run_to_edges(df: DataFrame, path: str, checkpoint: str) -> JoinGraph:
    q = df.writeStream.foreachBatch(upsert(path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return current(df.sparkSession, path)
