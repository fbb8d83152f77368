"""The workload's join graph as a table of edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shared import ensure_checkpoints
from ..solvers.local import LocalGraph

ENDS = ["t1", "a1", "t2", "a2"]
#: Edges that one process may hold; beyond it the distributed solvers take over.
LOCAL_EDGES = 1_000_000


def canonical(df: DataFrame) -> DataFrame:
    """The smaller end first."""
    swap = (F.col("t2") < F.col("t1")) | ((F.col("t2") == F.col("t1")) & (F.col("a2") < F.col("a1")))
    pick = lambda a, b: F.when(swap, F.col(b)).otherwise(F.col(a))
    return df.withColumns({"t1": pick("t1", "t2"), "a1": pick("a1", "a2"), "t2": pick("t2", "t1"), "a2": pick("a2", "a1")})


class JoinGraph:
    """Edges t1, a1, t2, a2, weight, runs (and cluster, if kept apart by it)."""

    def __init__(self, edges: DataFrame):
        self.edges = edges

    @property
    def by(self) -> list[str]:
        return ["cluster"] if "cluster" in self.edges.columns else []

    @classmethod
    def from_facts(cls, facts: DataFrame, by_cluster: bool = False) -> JoinGraph:
        """One shuffle of partial sums."""
        keys = (["cluster"] if by_cluster else []) + ENDS
        return cls(canonical(facts).groupBy(*keys).agg(F.sum("w").cast("decimal(38,0)").alias("weight"), F.count("*").alias("runs")))

    @classmethod
    def from_rows(cls, spark, rows) -> JoinGraph:
        data = [(*r[:4], int(r[4]), 1, r[5] if len(r) > 5 else None) for r in rows]
        df = spark.createDataFrame(data, "t1 string, a1 string, t2 string, a2 string, weight bigint, runs bigint, rank int")
        return cls(canonical(df.withColumn("weight", F.col("weight").cast("decimal(38,0)"))))

    def merge(self, facts: DataFrame, half_life_days: float | None = None, now=None) -> JoinGraph:
        """With the facts of more queries; weights may fade by half in each half-life before ``now``."""
        return self.plus(JoinGraph.from_facts(faded(facts, half_life_days, now), bool(self.by)))

    def plus(self, other: JoinGraph) -> JoinGraph:
        cols = [*self.by, *ENDS, "weight", "runs"]
        both = self.edges.select(*cols).unionByName(other.edges.select(*cols))
        return JoinGraph(both.groupBy(*self.by, *ENDS).agg(F.sum("weight").cast("decimal(38,0)").alias("weight"), F.sum("runs").alias("runs")))

    def with_unary(self, aggregations: DataFrame) -> JoinGraph:
        """Add what grouping a table by a column would save (t, a, w), as self-loops."""
        loops = aggregations.select(F.col("t").alias("t1"), F.col("a").alias("a1"), F.col("t").alias("t2"), F.col("a").alias("a2"), "w")
        return self.plus(JoinGraph.from_facts(loops))

    def ends(self) -> DataFrame:
        """Both ends of every edge: tbl, col, weight."""
        one = lambda n: self.edges.select(*self.by, F.col(f"t{n}").alias("tbl"), F.col(f"a{n}").alias("col"), "weight")
        return one(1).unionByName(one(2))

    def attributes(self) -> DataFrame:
        """tbl, degree (parallel edges counted), columns, heaviest edge."""
        return self.ends().groupBy(*self.by, "tbl").agg(F.count("*").alias("degree"), F.array_join(F.array_sort(F.collect_set("col")), ",").alias("columns"), F.countDistinct("col").alias("n_columns"), F.max("weight").alias("heaviest"))

    def stats(self) -> DataFrame:
        """n_tables, n_edges, density, max_columns, total."""
        e = self.edges.agg(F.count("*").alias("n_edges"), F.sum("weight").alias("total"))
        t = self.attributes().agg(F.count("*").alias("n_tables"), F.max("n_columns").alias("max_columns"))
        return t.crossJoin(e).withColumn("density", F.col("n_edges") / F.col("n_tables"))  # one row each

    def parallel(self) -> DataFrame:
        """Table pairs joined on several column pairs."""
        return self.edges.groupBy("t1", "t2").agg(F.count("*").alias("pairs"), F.sum("weight").alias("weight")).where("pairs > 1")

    def rollup(self) -> DataFrame:
        return self.edges.rollup("t1", "t2").agg(F.sum("weight").alias("weight"), F.count("*").alias("n"))

    def matching_case(self) -> DataFrame:
        """One row: has every table as many columns as edge ends?"""
        return self.attributes().agg(F.min((F.col("degree") == F.col("n_columns")).cast("int")).alias("matching_case"))

    def local(self) -> LocalGraph:
        """The graph on the driver: a few thousand edges, checked."""
        cols = [*ENDS, "weight"] + (["rank"] if "rank" in self.edges.columns else [])
        rows = self.edges.select(*cols).limit(LOCAL_EDGES + 1).collect()
        if len(rows) > LOCAL_EDGES:
            raise ValueError(f"over {LOCAL_EDGES} edges; use dominant_match")
        return LocalGraph(tuple(r) for r in rows)


def faded(facts: DataFrame, half_life_days: float | None, now) -> DataFrame:
    if half_life_days is None:
        return facts
    age = (F.unix_timestamp(F.lit(now)) - F.unix_timestamp("ts")) / 86_400.0
    return facts.withColumn("w", F.round(F.col("w") * F.exp(-F.log(F.lit(2.0)) * age / half_life_days)).cast("decimal(38,0)"))


def min_labels(links: DataFrame) -> DataFrame:
    """node, label of links (u, v): the smallest node reached, by labels that jump along labels until none moves."""
    ensure_checkpoints(links.sparkSession)
    both = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct().checkpoint()
    labels = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("label")).checkpoint()
    while True:
        near = both.join(labels.select(F.col("u").alias("v"), F.col("label").alias("l2")), "v").groupBy("u").agg(F.min("l2").alias("l2"))
        moved = labels.join(near, "u", "left").select("u", F.least("label", F.coalesce("l2", "label")).alias("next"), "label")
        jump = moved.select(F.col("u").alias("next"), F.col("next").alias("far"))
        moved = moved.join(jump, "next", "left").select("u", F.least("next", F.coalesce("far", "next")).alias("next"), "label").checkpoint()
        changed = moved.where("next != label").limit(1).count()
        labels = moved.select("u", F.col("next").alias("label"))
        if not changed:
            break
    return labels.select(F.col("u").alias("node"), "label")


def components(g: JoinGraph) -> DataFrame:
    """tbl, component: connected tables by their smallest name."""
    return min_labels(g.edges.select(F.col("t1").alias("u"), F.col("t2").alias("v"))).select(F.col("node").alias("tbl"), F.col("label").alias("component"))


def column_labels(g: JoinGraph) -> DataFrame:
    """col, label, clash: columns that joins tie together; clash if a table has two of them."""
    end = lambda n: F.concat_ws(".", f"t{n}", f"a{n}")
    labels = min_labels(g.edges.select(end(1).alias("u"), end(2).alias("v")))
    labels = labels.withColumn("tbl", F.substring_index("node", ".", 1))
    twice = labels.groupBy("tbl", "label").agg((F.count("*") > 1).cast("int").alias("clash"))
    return labels.join(twice, ["tbl", "label"]).select(F.col("node").alias("col"), "label", "clash")
