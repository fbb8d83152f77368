"""Solvers on Spark: many graphs or seeds in parallel, and rounds of joins for huge graphs."""

from __future__ import annotations

import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.graph import ENDS, JoinGraph
from ..plans.shared import ensure_checkpoints
from ..schema import ANSWER
from .local import LocalGraph
from .portfolio import solve


def run_all(spark: SparkSession, g: LocalGraph, methods: list[str], seeds: int = 100) -> DataFrame:
    """method, seed, weight, seconds of every method and seed; one task holds one graph of bounded size."""
    edges = spark.sparkContext.broadcast(g.all)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from .portfolio import SOLVERS

        graph = LocalGraph(edges.value)
        for b in batches:
            rows = []
            for method, seed in zip(b["method"], b["seed"], strict=True):
                at = time.perf_counter()
                weight = graph.captured(SOLVERS[method](graph, seed))
                rows.append((method, seed, weight, time.perf_counter() - at))
            yield pd.DataFrame(rows, columns=["method", "seed", "weight", "seconds"])

    todo = spark.range(seeds).select(F.explode(F.array(*map(F.lit, methods))).alias("method"), F.col("id").cast("int").alias("seed"))
    return todo.repartition(min(64, seeds * len(methods))).mapInPandas(run, "method string, seed int, weight long, seconds double")


def box(results: DataFrame, optimum: int, near: float = 0.01) -> DataFrame:
    """By method: median, the middle half and 95 % of weights as shares of the optimum, how often it
    comes within ``near`` of that, and the mean seconds."""
    r = F.col("weight") / F.lit(float(optimum))
    q = lambda p, name: F.percentile(r, F.lit(p)).alias(name)
    return results.groupBy("method").agg(
        q(0.025, "low"), q(0.25, "q1"), q(0.5, "median"), q(0.75, "q3"), q(0.975, "high"), F.avg((r >= 1 - near).cast("int")).alias("near_optimal"), F.avg("seconds").alias("seconds")
    )


#: Edges of a cluster that one task solves; larger ones are solved by rounds of joins, all together.
TASK_EDGES = 200_000


def advise_fleet(g: JoinGraph, method: str = "portfolio", budget_s: float = 60.0, limit: int = TASK_EDGES) -> DataFrame:
    """ANSWER rows: keys for every cluster's graph, each solved by one task.

    Clusters of more than ``limit`` edges go through dominant_match and extend_rounds instead."""

    def one(group: pd.DataFrame) -> pd.DataFrame:
        cluster = int(group["cluster"].iloc[0])
        a = solve(LocalGraph(zip(*(group[c] for c in ENDS), group["weight"], strict=True)), method, budget_s=budget_s)
        rows = [(cluster, a.method, 0, t, c, a.weight, a.proved_optimal, a.seconds) for t, c in sorted(a.keys.items())]
        out = pd.DataFrame(rows, columns=["cluster", "method", "seed", "tbl", "col", "weight", "proved", "seconds"])
        out["weight"] = [__import__("decimal").Decimal(int(w)) for w in out["weight"]]
        return out

    edges = g.edges.select("cluster", *ENDS, "weight")
    sizes = edges.groupBy("cluster").count().where(F.col("count") > limit).select("cluster")
    if sizes.isEmpty():
        return edges.groupBy("cluster").applyInPandas(one, ANSWER)
    ensure_checkpoints(edges.sparkSession)
    sizes = sizes.checkpoint()
    small = edges.join(sizes, "cluster", "left_anti").groupBy("cluster").applyInPandas(one, ANSWER)
    return small.unionByName(advise_large(edges.join(sizes, "cluster", "left_semi")))


def advise_large(edges: DataFrame) -> DataFrame:
    """ANSWER rows of clusters of any size: their tables are told apart by the cluster, so all graphs
    are parts of one."""
    name = lambda c: F.concat(F.col("cluster").cast("string"), F.lit(":"), F.col(c))
    one = JoinGraph(edges.select("cluster", name("t1").alias("t1"), "a1", name("t2").alias("t2"), "a2", "weight")).edges
    g = JoinGraph(one.drop("cluster"))
    keys = extend_rounds(g, dominant_match(g)).checkpoint()
    end = lambda n: keys.select(F.col("tbl").alias(f"t{n}"), F.col("col").alias(f"a{n}"))
    got = one.join(end(1), ["t1", "a1"]).join(end(2), ["t2", "a2"]).groupBy("cluster").agg(F.sum("weight").cast("decimal(38,0)").alias("weight"))
    at = F.instr("tbl", ":")
    rows = keys.withColumn("cluster", F.expr("cast(substring(tbl, 1, instr(tbl, ':') - 1) as bigint)")).withColumn("tbl", F.col("tbl").substr(at + 1, F.length("tbl")))
    rows = rows.join(got, "cluster", "left")
    values = {"method": F.lit("dominant_match"), "seed": F.lit(0), "weight": F.coalesce("weight", F.lit(0)), "proved": F.lit(False), "seconds": F.lit(0.0)}
    rows = rows.withColumns(values)
    return rows.select(*(F.col(c.split()[0]).cast(c.split()[1]).alias(c.split()[0]) for c in ANSWER.split(", ")))


def dominant_match(g: JoinGraph) -> DataFrame:
    """tbl, col of a matching of at least half the largest weight, by rounds on Spark.

    Each round keeps the edges that are the heaviest of both their tables and drops these tables,
    until no edge is left; the heaviest edge of all always goes, so every round takes some."""
    edges = JoinGraph(g.edges.where("t1 != t2 and weight > 0")).edges.select(*ENDS, "weight")
    spark = edges.sparkSession
    ensure_checkpoints(spark)
    edges = edges.checkpoint()
    kept = None
    order = [F.desc("weight"), *map(F.col, ENDS)]
    while edges.limit(1).count():
        both = edges.withColumn("tbl", F.explode(F.array("t1", "t2")))
        top = both.withColumn("n", F.row_number().over(Window.partitionBy("tbl").orderBy(*order))).where("n = 1")
        mutual = top.groupBy(*ENDS, "weight").agg(F.count("*").alias("n")).where("n = 2").drop("n").checkpoint()
        kept = mutual if kept is None else kept.unionByName(mutual)
        taken = mutual.select(F.explode(F.array("t1", "t2")).alias("tbl"))
        for n in (1, 2):
            edges = edges.join(taken.withColumnRenamed("tbl", f"t{n}"), f"t{n}", "left_anti")
        edges = edges.select(*ENDS, "weight").checkpoint()
    if kept is None:
        return spark.createDataFrame([], "tbl string, col string")
    return kept.select(F.inline(F.array(F.struct(F.col("t1").alias("tbl"), F.col("a1").alias("col")), F.struct(F.col("t2").alias("tbl"), F.col("a2").alias("col")))))


def best_replies(g: JoinGraph, keys: DataFrame) -> DataFrame:
    """tbl, col, gain: for every table without a key the column that captures most with the keyed ones."""
    e = g.edges.where("t1 != t2")
    ways = e.select(F.col("t1").alias("tbl"), F.col("a1").alias("col"), F.col("t2").alias("o"), F.col("a2").alias("oc"), "weight").unionByName(
        e.select(F.col("t2").alias("tbl"), F.col("a2").alias("col"), F.col("t1").alias("o"), F.col("a1").alias("oc"), "weight")
    )
    keyed = keys.select(F.col("tbl").alias("o"), F.col("col").alias("oc"))
    gain = ways.join(keyed, ["o", "oc"]).join(keys.select("tbl"), "tbl", "left_anti").groupBy("tbl", "col").agg(F.sum("weight").alias("gain"))
    best = Window.partitionBy("tbl").orderBy(F.desc("gain"), "col")
    return gain.withColumn("n", F.row_number().over(best)).where("n = 1").select("tbl", "col", "gain")


def extend_rounds(g: JoinGraph, keys: DataFrame) -> DataFrame:
    """Extension on Spark: each round keys every table by its heaviest edge into the keyed part (ties:
    the smaller names), until no table is reached."""
    ensure_checkpoints(g.edges.sparkSession)
    e = g.edges.where("t1 != t2 and weight > 0")
    ways = e.select(F.col("t1").alias("tbl"), F.col("a1").alias("col"), F.col("t2").alias("o"), F.col("a2").alias("oc"), "weight").unionByName(
        e.select(F.col("t2").alias("tbl"), F.col("a2").alias("col"), F.col("t1").alias("o"), F.col("a1").alias("oc"), "weight")
    )
    keys = keys.select("tbl", "col")
    while True:
        near = ways.join(keys.select(F.col("tbl").alias("o"), F.col("col").alias("oc")), ["o", "oc"]).join(keys.select("tbl"), "tbl", "left_anti")
        new = near.groupBy("tbl").agg(F.min_by("col", F.struct(-F.col("weight"), "col", "o", "oc")).alias("col")).checkpoint()
        if not new.limit(1).count():
            break
        keys = keys.unionByName(new)
    return keys


def random_half_replies(g: JoinGraph, seed: int, first: bool = True) -> DataFrame:
    """tbl, col: one way round of random bisection as a plan of aggregations and joins."""
    cols = g.ends().select("tbl", "col").distinct()
    tables = cols.select("tbl").distinct()
    rank = Window.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), "tbl")))
    ranked = tables.withColumn("n", F.row_number().over(rank))  # one row a table: graph-sized
    half = ranked.crossJoin(tables.agg(F.ceil(F.count("*") / 2).alias("cut")))
    given = half.where(F.col("n") <= F.col("cut") if first else F.col("n") > F.col("cut")).select("tbl")
    pick = cols.join(given, "tbl").groupBy("tbl").agg(F.min_by("col", F.md5(F.concat_ws("|", F.lit(str(seed)), "tbl", "col"))).alias("col"))
    return pick.unionByName(best_replies(g, pick).select("tbl", "col"))


def program(spark: SparkSession, g: LocalGraph) -> DataFrame:
    from .exact import program_rows

    return spark.createDataFrame(program_rows(g), "kind string, row string, variable string, coefficient double")


def weight_class(g: JoinGraph) -> DataFrame:
    """Edges with the power of two their weight rounds down to, very light ones left out."""
    top = g.edges.where("weight > 0").agg(F.max("weight").alias("_top"))
    n = g.ends().agg(F.countDistinct("tbl").alias("_n"))
    e = g.edges.where("weight > 0").crossJoin(top).crossJoin(n).where(F.col("weight").cast("double") * F.pow("_n", F.lit(3)) >= F.col("_top").cast("double"))
    low = e.agg(F.min("weight").alias("_low"))
    return e.crossJoin(low).withColumn("class", F.floor(F.log2(F.col("weight").cast("double") / F.col("_low").cast("double"))).cast("int")).drop("_top", "_n", "_low")
