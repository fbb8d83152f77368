"""What an assignment captures, how two compare, and whether moving to one pays."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import ENDS, JoinGraph


def assignment(spark: SparkSession, keys: dict[str, str]) -> DataFrame:
    return spark.createDataFrame(sorted(keys.items()), "tbl string, col string")


def captured_edges(g: JoinGraph, keys: DataFrame) -> DataFrame:
    """Edges whose both ends are keyed; an assignment has a row for each table."""
    e = g.edges
    for n in (1, 2):
        e = e.join(F.broadcast(keys.select(F.col("tbl").alias(f"t{n}"), F.col("col").alias(f"a{n}"))), [f"t{n}", f"a{n}"], "left_semi")
    return e


def captured(g: JoinGraph, keys: DataFrame) -> DataFrame:
    """One row: captured, total, share."""
    got = captured_edges(g, keys).agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("captured"))
    total = g.edges.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("total"))
    return got.crossJoin(total).withColumn("share", F.col("captured").cast("double") / F.nullif(F.col("total"), F.lit(0)).cast("double"))


def is_collocated(keys: dict[str, str]) -> Column:
    """Of a fact: are both its tables hashed on the columns it joins?"""
    key = F.create_map(*(F.lit(x) for pair in keys.items() for x in pair)) if keys else F.create_map().cast("map<string,string>")
    return F.coalesce((key[F.col("t1")] == F.col("a1")) & (key[F.col("t2")] == F.col("a2")), F.lit(False))


def compare(g: JoinGraph, old: DataFrame, new: DataFrame) -> DataFrame:
    """Edges that either captures, with what changes: kept, gained or lost."""
    a = captured_edges(g, old).select(*ENDS, F.col("weight").alias("old_weight"))
    b = captured_edges(g, new).select(*ENDS, F.col("weight").alias("new_weight"))
    both = a.join(b, ENDS, "full_outer")
    change = F.when(F.col("old_weight").isNull(), "gained").when(F.col("new_weight").isNull(), "lost").otherwise("kept")
    return both.select(*ENDS, F.coalesce("old_weight", "new_weight").alias("weight"), change.alias("change"))


def gains(g: JoinGraph, old: DataFrame, new: DataFrame) -> DataFrame:
    """tbl, gain: captured weight at the table under the new keys less that under the old."""
    change = compare(g, old, new).withColumn("d", F.when(F.col("change") == "gained", F.col("weight")).when(F.col("change") == "lost", -F.col("weight")).otherwise(F.lit(0)))
    ends = change.select(F.explode(F.array_distinct(F.array("t1", "t2"))).alias("tbl"), "d")
    return ends.groupBy("tbl").agg(F.sum("d").alias("gain"))


def worth_moving(g: JoinGraph, old: DataFrame, new: DataFrame, table_bytes: DataFrame, threshold: float = 1.0) -> DataFrame:
    """Tables whose key changes: gain, bytes, and move if the gain is over threshold x bytes."""
    keys = new.withColumnRenamed("col", "new_col").join(old.withColumnRenamed("col", "old_col"), "tbl", "left")
    moved = keys.where(~F.col("new_col").eqNullSafe(F.col("old_col")))
    out = moved.join(gains(g, old, new), "tbl", "left").join(table_bytes, "tbl").withColumn("gain", F.coalesce("gain", F.lit(0)))
    return out.withColumn("move", (F.col("gain").cast("double") > threshold * F.col("bytes").cast("double")).cast("int"))


def rent_or_buy(costs: DataFrame, move_cost: int, by: str | None = None) -> DataFrame:
    """hour, avoidable, paid (so far), buy: 1 from the first hour in which what has been paid for
    movement that new keys would avoid reaches the cost of moving. costs: hour, avoidable."""
    w = (Window.partitionBy(by) if by else Window.partitionBy(F.lit(0))).orderBy("hour").rowsBetween(Window.unboundedPreceding, 0)
    return costs.withColumn("paid", F.sum("avoidable").over(w)).withColumn("buy", (F.col("paid") >= F.lit(move_cost)).cast("int"))
