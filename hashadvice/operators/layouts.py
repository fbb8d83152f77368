"""Layouts of tables: virtual placement on nodes, and real bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.cost import node_of

Layout = str | tuple[str, str | None]


def place(df: DataFrame, layout: Layout, nodes: int, order: list[str] | None = None) -> DataFrame:
    """Adds node: ``even``, ``replicated`` (a row for each node) or ``('hashed', column)``.

    An even layout deals rows by a hash of the whole row; with ``order``, in turn (small tables)."""
    style, column = (layout, None) if isinstance(layout, str) else layout
    if style == "replicated":
        return df.withColumn("node", F.explode(F.sequence(F.lit(0), F.lit(nodes - 1))))
    if style == "hashed":
        return df.withColumn("node", node_of(F.col(column), nodes))
    if order:
        return df.withColumn("node", F.pmod(F.row_number().over(Window.orderBy(*order)) - 1, F.lit(nodes)).cast("int"))
    return df.withColumn("node", F.pmod(F.xxhash64(*(F.col(c).cast("string") for c in df.columns)), F.lit(nodes)).cast("int"))


def all_even(tables: list[str]) -> dict[str, Layout]:
    return {t: "even" for t in tables}


def all_replicated(tables: list[str]) -> dict[str, Layout]:
    return {t: "replicated" for t in tables}


def from_keys(tables: list[str], keys: dict[str, str]) -> dict[str, Layout]:
    return {t: ("hashed", keys[t]) if t in keys else "even" for t in tables}


def apply(spark: SparkSession, keys: dict[str, str], tables: dict[str, DataFrame], buckets: int, prefix: str, wider: dict[str, str] | None = None) -> dict[str, str]:
    """Write each table as a catalog table, bucketed on its key if it has one; their names.

    wider: key columns to cast (name -> type), as only equal types of both ends meet in a bucket."""
    names = {}
    for t, df in tables.items():
        col = keys.get(t)
        if col and wider and col in wider:
            df = df.withColumn(col, F.col(col).cast(wider[col]))
        names[t] = f"{prefix}_{t}"
        spark.sql(f"DROP TABLE IF EXISTS {names[t]}")
        if col:
            df.repartition(buckets, col).write.bucketBy(buckets, col).mode("overwrite").saveAsTable(names[t])
        else:
            df.repartition(buckets).write.mode("overwrite").saveAsTable(names[t])
    return names


def ddl(keys: dict[str, str], tables: list[str], buckets: int) -> list[str]:
    """The advice as clauses of table definitions."""
    return [f"{t}: CLUSTERED BY ({keys[t]}) INTO {buckets} BUCKETS" if t in keys else f"{t}: EVEN" for t in tables]


def history(spark: SparkSession, before: dict[str, Layout], after: dict[str, Layout], cutover: str) -> DataFrame:
    """tbl, style, col, valid_from, valid_to: the layouts on both sides of a cut-over."""
    rows = []
    for start, end, layouts in (("1970-01-01", cutover, before), (cutover, "9999-01-01", after)):
        for t, x in sorted(layouts.items()):
            style, col = (x, None) if isinstance(x, str) else x
            rows.append((t, style, col, start, end))
    df = spark.createDataFrame(rows, "tbl string, style string, col string, valid_from string, valid_to string")
    return df.withColumns({c: F.to_timestamp(c) for c in ("valid_from", "valid_to")})


def as_of(facts: DataFrame, hist: DataFrame) -> DataFrame:
    """Facts with the layouts that held at their time: s1, c1, s2, c2 (a small history is broadcast)."""
    out = facts
    for n in (1, 2):
        h = F.broadcast(hist.select(F.col("tbl").alias(f"t{n}"), F.col("style").alias(f"s{n}"), F.col("col").alias(f"c{n}"), F.col("valid_from").alias(f"_f{n}"), F.col("valid_to").alias(f"_t{n}")))
        out = out.join(h, (out[f"t{n}"] == h[f"t{n}"]) & (out["ts"] >= h[f"_f{n}"]) & (out["ts"] < h[f"_t{n}"]), "left").drop(h[f"t{n}"]).drop(f"_f{n}", f"_t{n}")
    return out
