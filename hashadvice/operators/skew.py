"""Columns that would leave nodes idle: the filter before solving, and the balance of a layout."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import node_of
from .graph import JoinGraph

THETA_ROWS, THETA_NODES = 0.01, 10.0


def column_stats(tables: Callable[[str], DataFrame], wanted: dict[str, list[str]], exact: bool = False, rsd: float = 0.02) -> DataFrame:
    """tbl, col, n_rows, distinct_values: one pruned pass over each table for all its columns."""
    out = None
    for name, cols in sorted(wanted.items()):
        count = (lambda c: F.countDistinct(c)) if exact else (lambda c: F.approx_count_distinct(c, rsd))
        one = tables(name).select(*cols).agg(F.count("*").alias("n_rows"), *(count(c).alias(c) for c in cols))
        rows = one.select("n_rows", F.explode(F.array(*(F.struct(F.lit(name).alias("tbl"), F.lit(c).alias("col"), F.col(c).alias("distinct_values")) for c in cols))).alias("s")).select("s.tbl", "s.col", "n_rows", "s.distinct_values")
        out = rows if out is None else out.unionByName(rows)
    return out


def judged(stats: DataFrame, nodes: int, theta_rows: float = THETA_ROWS, theta_nodes: float = THETA_NODES) -> DataFrame:
    """Adds safe: enough distinct values, for the rows and for the nodes."""
    d = F.col("distinct_values")
    return stats.withColumn("safe", ((d > theta_rows * F.col("n_rows")) & (d > theta_nodes * nodes)).cast("int"))


def filtered(g: JoinGraph, stats: DataFrame) -> JoinGraph:
    """Without the edges at unsafe columns."""
    safe = stats.where("safe = 1").select("tbl", "col")
    e = g.edges
    for n in (1, 2):
        e = e.join(safe.select(F.col("tbl").alias(f"t{n}"), F.col("col").alias(f"a{n}")), [f"t{n}", f"a{n}"], "left_semi")
    return JoinGraph(e)


def penalised(g: JoinGraph, balance: DataFrame) -> JoinGraph:
    """Weights times mean/max rows per node of the worse end, instead of removal (tbl, col, balance)."""
    e = g.edges
    for n in (1, 2):
        e = e.join(balance.select(F.col("tbl").alias(f"t{n}"), F.col("col").alias(f"a{n}"), F.col("balance").alias(f"_b{n}")), [f"t{n}", f"a{n}"], "left")
    worse = F.greatest(F.coalesce("_b1", F.lit(1.0)), F.coalesce("_b2", F.lit(1.0)))
    return JoinGraph(e.withColumn("weight", F.floor(F.col("weight").cast("double") / worse).cast("decimal(38,0)")).drop("_b1", "_b2"))


def balance(df: DataFrame, column: str, nodes: int) -> DataFrame:
    """One row: max_rows, mean_rows, balance (max/mean), empty_nodes, if hashed on the column.

    Values are counted first, so a frequent one is one row when nodes are."""
    per_value = df.groupBy(F.col(column).alias("v")).agg(F.count("*").alias("n"))
    per_node = per_value.groupBy(node_of(F.col("v"), nodes).alias("node")).agg(F.sum("n").alias("n"))
    mean = F.sum("n") / F.lit(nodes)
    return per_node.agg(F.max("n").alias("max_rows"), mean.alias("mean_rows"), F.round(F.max("n") / mean, 3).alias("balance"), (F.lit(nodes) - F.count("*")).alias("empty_nodes"))
