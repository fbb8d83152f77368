"""The workload: join templates over the given tables, and the event table as their query log."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.cost import WEIGHTS, width

NODES = 4


@dataclass(frozen=True)
class Template:
    """One join: on each side a table, its column, a payload column and a filter."""

    id: str
    t1: str
    a1: str
    p1: str
    t2: str
    a2: str
    p2: str
    k_lo: int
    k_hi: int
    f1: str = "true"
    f2: str = "true"

    @property
    def sides(self):
        return (self.t1, self.a1, self.p1, self.f1), (self.t2, self.a2, self.p2, self.f2)


#: The joins of the stand-in workload and the shares of the log that run them.
MIX_A = [
    Template("W01", "lineitem", "l_orderkey", "l_extendedprice", "orders", "o_orderkey", "o_orderdate", 0, 19),
    Template("W02", "orders", "o_custkey", "o_totalprice", "customer", "c_custkey", "c_mktsegment", 20, 31),
    Template("W03", "lineitem", "l_partkey", "l_extendedprice", "part", "p_partkey", "p_brand", 32, 41, "l_quantity > 25"),
    Template("W04", "lineitem", "l_suppkey", "l_extendedprice", "supplier", "s_suppkey", "s_name", 42, 49),
    Template("W05", "customer", "c_nationkey", "c_acctbal", "nation", "n_nationkey", "n_name", 50, 54),
    Template("W06", "supplier", "s_nationkey", "s_acctbal", "nation", "n_nationkey", "n_name", 55, 58),
    Template("W07", "nation", "n_regionkey", "n_name", "region", "r_regionkey", "r_name", 59, 61),
    Template("W08", "customer", "c_nationkey", "c_custkey", "supplier", "s_nationkey", "s_suppkey", 62, 65),
    Template("W09", "events", "user_id", "value", "customer", "c_custkey", "c_mktsegment", 66, 71, "event_type = 'purchase'"),
    Template("W10", "events", "user_id", "value", "orders", "o_custkey", "o_totalprice", 72, 75),
    Template("W11", "lineitem", "l_shipdate", "l_quantity", "orders", "o_orderdate", "o_totalprice", 76, 78),
    Template("W12", "documents", "doc_id", "text", "labels", "doc_id", "quality", 79, 83),
    Template("W13", "embeddings", "vec_id", "embedding", "documents", "doc_id", "lang", 84, 87),
    Template("W14", "documents", "text", "doc_id", "benchmark", "text", "item_id", 88, 89),
    Template("W15", "pages", "page_id", "url", "documents", "doc_id", "source", 90, 92),
    Template("W16", "conversations", "conv_id", "text", "labels", "doc_id", "toxic", 93, 95),
    Template("W17", "embeddings", "label", "vec_id", "nation", "n_nationkey", "n_name", 96, 97),
    Template("W18", "lineitem", "l_orderkey", "l_shipdate", "lineitem", "l_orderkey", "l_linenumber", 98, 99),
]


def _part(of: str, lo: int, hi: int) -> Template:
    t = next(t for t in MIX_A if t.id == of)
    return Template(t.id, t.t1, t.a1, t.p1, t.t2, t.a2, t.p2, lo, hi, t.f1, t.f2)


#: Shares under which the heaviest edge is a trap.
MIX_B = [_part("W01", 0, 14), _part("W10", 15, 44), _part("W03", 45, 89), _part("W02", 90, 99)]
MIXES = {"a": MIX_A, "b": MIX_B}
#: What mix A runs over six of its tables.
SIX = {"lineitem", "orders", "customer", "supplier", "part", "events"}
MIX_SIX = [t for t in MIX_A if {t.t1, t.t2} <= SIX]

#: The example of six tables (t1, a1, t2, a2, weight, rank).
EXAMPLE = [
    ("C", "c", "F", "c", 2, 1),
    ("F", "b", "B", "b", 2, 2),
    ("B", "b1", "D", "d1", 2, 3),
    ("E", "c", "C", "c", 2, 4),
    ("F", "a", "A", "a", 1, 5),
    ("B", "b", "D", "d", 1, 6),
    ("E", "e", "B", "b", 1, 7),
]
RED = {"B": "b1", "C": "c", "D": "d1", "E": "c", "F": "c"}
GREEN = {"A": "a", "B": "b", "C": "c", "D": "d", "E": "e", "F": "a"}

#: Primary keys, the layout a person would choose.
MANUAL = {
    "lineitem": "l_orderkey", "orders": "o_orderkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey",
    "nation": "n_nationkey", "region": "r_regionkey", "events": "event_id", "documents": "doc_id", "labels": "doc_id",
    "embeddings": "vec_id", "pages": "page_id", "conversations": "conv_id", "benchmark": "item_id",
}
TABLES = list(MANUAL)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def query_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts, cluster, k: every event is a run of the template whose range holds k."""
    return events_as_log(read(spark, sf_dir, "events"))


def events_as_log(events: DataFrame) -> DataFrame:
    k = F.from_json("props", "k int")["k"]
    return events.select("event_id", "ts", F.col("user_id").alias("cluster"), k.alias("k"))


def template_rows(spark: SparkSession, mix: list[Template]) -> DataFrame:
    rows = [(t.id, t.t1, t.a1, t.t2, t.a2, t.k_lo, t.k_hi) for t in mix]
    return spark.createDataFrame(rows, "id string, t1 string, a1 string, t2 string, a2 string, k_lo int, k_hi int")


def runs(log: DataFrame, templates: DataFrame) -> DataFrame:
    """The log with each run's template; the templates are a fixed, small list."""
    return log.join(F.broadcast(templates), F.col("k").between(F.col("k_lo"), F.col("k_hi")))


def input_bytes(spark: SparkSession, sf_dir: str, mix: list[Template]) -> DataFrame:
    """id, b1, b2: bytes of both inputs after filters and pruning; one pruned scan of each table."""
    wanted: dict[str, dict[str, str]] = {}
    for t in mix:
        for side, (name, key, payload, keep) in enumerate(t.sides, 1):
            wanted.setdefault(name, {})[f"{t.id}:{side}"] = f"{key}|{payload}|{keep}"
    out = None
    for name, sides in wanted.items():
        df = read(spark, sf_dir, name)
        sums = []
        for label, spec in sides.items():
            key, payload, keep = spec.split("|")
            sums.append(F.sum(F.when(F.expr(keep), width(df, key) + width(df, payload))).alias(label))
        one = df.agg(*sums)
        stacked = one.select(F.explode(F.array(*(F.struct(F.lit(x.split(":")[0]).alias("id"), F.lit(int(x[-1])).alias("side"), F.coalesce(F.col(f"`{x}`"), F.lit(0)).alias("b")) for x in sides))).alias("s")).select("s.*")
        out = stacked if out is None else out.unionByName(stacked)
    return out.groupBy("id").agg(F.sum(F.when(F.col("side") == 1, F.col("b"))).alias("b1"), F.sum(F.when(F.col("side") == 2, F.col("b"))).alias("b2"))


def weighed(spark: SparkSession, sf_dir: str, mix: list[Template], nodes: int = NODES, weight: str = "move_cost") -> DataFrame:
    """Templates with bytes and the weight of one run: a row for each, however large the tables."""
    b = input_bytes(spark, sf_dir, mix)
    return template_rows(spark, mix).join(b, "id").withColumn("w", WEIGHTS[weight](F.col("b1"), F.col("b2"), nodes).cast("decimal(38,0)"))


def facts(spark: SparkSession, sf_dir: str, mix: list[Template] = MIX_A, nodes: int = NODES, weight: str = "move_cost", log: DataFrame | None = None) -> DataFrame:
    """One join fact for each run in the log."""
    log = query_log(spark, sf_dir) if log is None else log
    return runs(log, weighed(spark, sf_dir, mix, nodes, weight)).select("cluster", F.col("event_id").alias("query_id"), "ts", "t1", "a1", "t2", "a2", "b1", "b2", "w")
