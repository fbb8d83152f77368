"""Network and scanned bytes: modelled from facts, simulated on rows, measured from plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cost import node_of, width
from ..sources.workload import Template, read
from .layouts import Layout, as_of, place
from .score import is_collocated


def modelled(facts: DataFrame, keys: dict[str, str]) -> DataFrame:
    """One row: network_bytes, the weight of all runs whose join is not collocated."""
    return facts.agg(F.coalesce(F.sum(F.when(~is_collocated(keys), F.col("w"))), F.lit(0)).alias("network_bytes"))


def _moved(df: DataFrame, layout: Layout, key: str, bytes_: Column, nodes: int) -> DataFrame:
    """One row: bytes of rows that are not yet on the node of their join key."""
    if layout == "replicated":
        return df.agg(F.lit(0).cast("long").alias("b"))
    at = place(df, layout, nodes)
    return at.agg(F.coalesce(F.sum(F.when(F.col("node") != node_of(F.col(key), nodes), bytes_)), F.lit(0)).cast("long").alias("b"))


def simulated(spark: SparkSession, sf_dir: str, template: Template, layouts: dict[str, Layout], nodes: int, one_sided: bool = False, order: dict[str, list[str]] | None = None) -> DataFrame:
    """One row: id, rehash_bytes, broadcast_bytes, network_bytes of one run, row by row.

    Rows are counted where they are, no row moves. Collocated joins move nothing. Unless
    one_sided, an input keyed already moves too if the other is not."""
    sides = []
    for t, key, payload, keep in template.sides:
        df = read(spark, sf_dir, t)
        b = width(df, key) + width(df, payload)
        df = df.where(keep)
        layout = layouts.get(t, "even")
        hashed = layout == ("hashed", key) or layout == "replicated"
        now = layout if one_sided or not hashed else layout
        full = df.agg(F.coalesce(F.sum(b), F.lit(0)).cast("long").alias("b"))
        if order and layout == "even":
            df = place(df, "even", nodes, order[t])
            moved = df.agg(F.coalesce(F.sum(F.when(F.col("node") != node_of(F.col(key), nodes), b)), F.lit(0)).cast("long").alias("b"))
        else:
            moved = _moved(df, now, key, b, nodes)
        sides.append((hashed, moved, full))
    (h1, m1, f1), (h2, m2, f2) = sides
    one = m1.select(F.col("b").alias("m1")).crossJoin(m2.select(F.col("b").alias("m2"))).crossJoin(f1.select(F.col("b").alias("f1"))).crossJoin(f2.select(F.col("b").alias("f2")))
    if h1 and h2:
        rehash = F.lit(0).cast("long")
    elif one_sided or not (h1 or h2):
        rehash = F.col("m1") + F.col("m2")
    else:
        spread = lambda hashed, moved, full: (F.col(full) * (nodes - 1) / nodes).cast("long") if hashed else F.col(moved)
        rehash = spread(h1, "m1", "f1") + spread(h2, "m2", "f2")
    sent = F.least("f1", "f2") * (nodes - 1)
    return one.select(F.lit(template.id).alias("id"), rehash.alias("rehash_bytes"), sent.cast("long").alias("broadcast_bytes"), F.least(rehash, sent).cast("long").alias("network_bytes"))


def relayout_bytes(df: DataFrame, old: Layout, new: Layout, nodes: int, order: list[str] | None = None) -> DataFrame:
    """One row: rows, moved_rows, moved_bytes of a change of layout (neither replicated)."""
    b = sum((width(df, c) for c in df.columns), F.lit(0).cast("long"))
    sized = df.withColumn("_b", b)
    a = place(sized, old, nodes, order).withColumnRenamed("node", "_old")
    z = place(a, new, nodes, order)
    moved = F.col("_old") != F.col("node")
    return z.agg(F.count("*").alias("n_rows"), F.sum(moved.cast("long")).alias("moved_rows"), F.sum(F.when(moved, F.col("_b")).otherwise(0)).alias("moved_bytes"))


def hourly(facts: DataFrame, hist: DataFrame, settings: int = 4) -> DataFrame:
    """setting, hour, network_bytes, scanned_bytes, runs under the layouts of each time."""
    at = as_of(facts, hist)
    together = ((F.col("s1") == "hashed") & (F.col("s2") == "hashed") & (F.col("c1") == F.col("a1")) & (F.col("c2") == F.col("a2"))) | (F.col("s1") == "replicated") | (F.col("s2") == "replicated")
    together = F.coalesce(together, F.lit(False))
    return at.groupBy(F.pmod("cluster", F.lit(settings)).cast("int").alias("setting"), F.date_trunc("hour", "ts").alias("hour")).agg(
        F.sum(F.when(together, F.lit(0)).otherwise(F.col("w"))).alias("network_bytes"), F.sum(F.col("b1") + F.col("b2")).alias("scanned_bytes"), F.count("*").alias("runs")
    )


def reduction(series: DataFrame, cutover: str) -> DataFrame:
    """setting, before, after (mean bytes an hour), factor (null if nothing is left), scan_factor."""
    early = F.col("hour") < F.lit(cutover).cast("timestamp")
    mean = lambda c, when: F.avg(F.when(when, F.col(c).cast("double")))
    out = series.groupBy("setting").agg(
        mean("network_bytes", early).alias("before"), mean("network_bytes", ~early).alias("after"), mean("scanned_bytes", early).alias("_sb"), mean("scanned_bytes", ~early).alias("_sa")
    )
    return out.select("setting", "before", "after", (F.col("before") / F.nullif(F.col("after"), F.lit(0.0))).alias("factor"), (F.col("_sa") / F.nullif(F.col("_sb"), F.lit(0.0))).alias("scan_factor"))


def percent_of_peak(series: DataFrame, column: str = "network_bytes") -> DataFrame:
    peak = series.groupBy("setting").agg(F.max(column).alias("_peak"))
    return series.join(peak, "setting").withColumn("percent", 100.0 * F.col(column).cast("double") / F.nullif(F.col("_peak").cast("double"), F.lit(0.0))).drop("_peak")
