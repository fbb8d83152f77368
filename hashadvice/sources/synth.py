"""Generated graphs; chance is md5, so SQL makes the same ones."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..solvers.local import LocalGraph


def _chance(seed: int, i: int, role: str, mod: int) -> int:
    return int(hashlib.md5(f"{seed}|{i}|{role}".encode()).hexdigest()[:8], 16) % mod


def random_edges(spark: SparkSession, tables: int, edges: int, max_cols: int, seed: int = 0) -> DataFrame:
    """Edges between random columns of random tables, weights 0 to 10,000."""
    part = lambda role, mod: F.pmod(F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("id"), F.lit(role)).cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(mod))
    rows = spark.range(edges).select("id", part("t1", tables).alias("x"), part("t2", tables).alias("y"), part("a1", max_cols).alias("a1"), part("a2", max_cols).alias("a2"), part("w", 10_001).alias("weight"))
    rows = rows.withColumn("y", F.when(F.col("x") == F.col("y"), (F.col("y") + 1) % tables).otherwise(F.col("y")))
    name = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string"))
    return rows.select("id", name("t", "x").alias("t1"), name("c", "a1").alias("a1"), name("t", "y").alias("t2"), name("c", "a2").alias("a2"), "weight")


def random_graph(tables: int, edges: int, max_cols: int, seed: int = 0) -> LocalGraph:
    rows = []
    for i in range(edges):
        x, y = _chance(seed, i, "t1", tables), _chance(seed, i, "t2", tables)
        y = (y + 1) % tables if x == y else y
        rows.append((f"t{x}", f"c{_chance(seed, i, 'a1', max_cols)}", f"t{y}", f"c{_chance(seed, i, 'a2', max_cols)}", _chance(seed, i, "w", 10_001)))
    return LocalGraph(rows)


def real_like(tables: int = 1162, edges: int = 2356, max_cols: int = 4, core: int = 40, seed: int = 0) -> LocalGraph:
    """Mostly a tree of preferential attachment, plus edges among a dense core and a few elsewhere."""
    rows, ends = [], [0]
    for i in range(1, tables):
        x = ends[_chance(seed, i, "parent", len(ends))]
        ends += [x, i]
        rows.append((x, i, i))
    for i in range(tables, edges + 1):
        inner = _chance(seed, i, "where", 10) < 4
        x = _chance(seed, i, "t1", core if inner else tables)
        y = ends[_chance(seed, i, "t2", len(ends))] if not inner else _chance(seed, i, "t2", core)
        rows.append((x, (y + 1) % tables if x == y else y, i))
    col = lambda i, role, t: f"c{_chance(seed, i, role, 1 + _chance(seed, t, 'cols', max_cols))}"
    return LocalGraph((f"t{x}", col(i, "a1", x), f"t{y}", col(i, "a2", y), 1 + _chance(seed, i, "w", 10_000) ** 2) for x, y, i in rows)
