"""The advisor in SQL: a table function by cluster, and scalar functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="cluster bigint, tbl string, col string, weight bigint")
class AdviseEdges:
    """advise_edges(TABLE(edges) PARTITION BY cluster): edges have cluster, t1, a1, t2, a2, weight."""

    def __init__(self):
        self.cluster, self.edges = None, []

    def eval(self, row):
        self.cluster = row["cluster"]
        self.edges.append((row["t1"], row["a1"], row["t2"], row["a2"], int(row["weight"])))

    def terminate(self):
        from hashadvice.solvers.local import LocalGraph
        from hashadvice.solvers.portfolio import solve

        a = solve(LocalGraph(self.edges), budget_s=60)
        for t, c in sorted(a.keys.items()):
            yield self.cluster, t, c, a.weight


def register(spark: SparkSession) -> None:
    spark.udtf.register("advise_edges", AdviseEdges)
