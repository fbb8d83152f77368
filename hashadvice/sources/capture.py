"""Join facts from queries as Spark plans them, and from event logs of applications."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.planread import joins

FOUND = "t1 string, a1 string, t2 string, a2 string, b1 bigint, b2 bigint, unsupported int"


def joins_of(df: DataFrame, with_rejects: bool = False) -> DataFrame:
    """One row for each equal column pair a query joins on, with the planner's sizes of both inputs.

    with_rejects: joins on other conditions come too, without names and with unsupported = 1."""
    rows = []
    for j in joins(df):
        rows += [(*p, j.left_bytes, j.right_bytes, 0) for p in j.pairs]
        if with_rejects and j.rejected:
            rows.append((None, None, None, None, j.left_bytes, j.right_bytes, 1))
    big = 2**62
    rows = [(*r[:4], min(r[4], big), min(r[5], big), r[6]) for r in rows]
    return df.sparkSession.createDataFrame(rows, FOUND)


def needs_statistics(df: DataFrame) -> bool:
    """Are there joins above joins whose sizes the planner only guesses, for want of column statistics?"""
    return len(joins(df)) > 1 and df.sparkSession.conf.get("spark.sql.cbo.enabled", "false") != "true"


#: Explicit, as it must not be inferred over a log of any size.
EVENT = "Event string, executionId bigint, time bigint, physicalPlanDescription string"


def from_event_log(spark: SparkSession, path: str) -> DataFrame:
    """query_id, ts, left_col, right_col: equal column pairs of the joins in logged physical plans."""
    log = spark.read.schema(EVENT).json(path).where(F.col("Event").endswith("SparkListenerSQLExecutionStart"))
    pattern = r"(?:SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin)[^\n]*?\[([^\]]+)\],\s*\[([^\]]+)\]"
    details = r"Left keys \[\d+\]: \[([^\]]+)\]\nRight keys \[\d+\]: \[([^\]]+)\]"
    either = lambda n: F.concat(F.regexp_extract_all("physicalPlanDescription", F.lit(pattern), F.lit(n)), F.regexp_extract_all("physicalPlanDescription", F.lit(details), F.lit(n)))
    cut = lambda c: F.transform(F.split(c, ", "), lambda x: F.regexp_replace(x, r"#\d+L?$", ""))
    pairs = log.select(F.col("executionId").alias("query_id"), F.timestamp_millis("time").alias("ts"), F.explode(F.arrays_zip(either(1).alias("l"), either(2).alias("r"))).alias("p"))
    return pairs.select("query_id", "ts", F.explode(F.arrays_zip(cut(F.col("p.l")).alias("l"), cut(F.col("p.r")).alias("r"))).alias("c")).select("query_id", "ts", F.col("c.l").alias("left_col"), F.col("c.r").alias("right_col"))


def edge_list(spark: SparkSession, path: str, form: str = "csv") -> DataFrame:
    """t1, a1, t2, a2, weight, runs from a CSV (with header) or JSON file."""
    reader = spark.read.schema("t1 string, a1 string, t2 string, a2 string, weight decimal(38,0), runs bigint")
    return reader.option("header", True).csv(path) if form == "csv" else reader.json(path)
