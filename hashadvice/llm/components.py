"""Connected components of a table of links, by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _pair(u, v):
    return F.struct(u.alias("u"), v.alias("v"))


def _large_star(links: DataFrame) -> DataFrame:
    """Hang the larger neighbours of each node to the smallest of its neighbours and itself."""
    u, v = F.col("u"), F.col("v")
    near = links.select(F.inline(F.array(_pair(u, v), _pair(v, u))))
    least = near.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return near.where("v > u").join(least, "u").select(v.alias("u"), F.col("m").alias("v")).distinct()


def _small_star(links: DataFrame) -> DataFrame:
    """Hang each node and its smaller neighbours to the smallest of them."""
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    u, v, m = F.col("u"), F.col("v"), F.col("m")
    return links.join(least, "u").select(F.inline(F.array(_pair(u, m), _pair(v, m)))).where("u != v").distinct()


def _is_forest(links: DataFrame) -> bool:
    """Does every node hang to one other at most, and none to a node that hangs itself?"""
    one, none = F.lit(1), F.lit(0)
    ends = links.select(F.inline(F.array(F.struct(F.col("u").alias("x"), one.alias("hangs"), none.alias("holds")), F.struct(F.col("v").alias("x"), none.alias("hangs"), one.alias("holds")))))
    return ends.groupBy("x").agg(F.sum("hangs").alias("n"), F.max("holds").alias("holds")).where("n > 1 or n = 1 and holds = 1").isEmpty()


def components(links: DataFrame) -> DataFrame:
    """(id, component): for every node of a link (u, v) the smallest node it reaches.

    Each half of a round is written to the shared folder, as the driver keeps the plans of all that
    it has run. Links lead to smaller nodes; once all are stars, their centres are the components."""
    links = links.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    while True:
        links = written(_large_star(links), "stars-large")
        links = written(_small_star(links), "stars")
        if _is_forest(links):
            break
    u, v = F.col("u"), F.col("v")
    return written(links.select(F.inline(F.array(_pair(u, v), _pair(v, v)))).distinct().toDF("id", "component"), "components")
