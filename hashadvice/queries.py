"""All queries of the library over the given tables, each with an oracle in DuckDB SQL where SQL can say it."""

from __future__ import annotations

import hashlib
import time
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import sqlapi
from .operators import graph, layouts, netcost, score, skew, theory
from .operators.graph import ENDS, JoinGraph
from .plans import planread
from .plans.shared import shared_base
from .solvers import distributed, heuristics
from .solvers import exact as exact_mod
from .solvers.local import LocalGraph
from .solvers.portfolio import SOLVERS, solve
from .sources import synth, workload
from .sources.workload import EXAMPLE, MANUAL, MIX_A, MIX_B, MIX_SIX, MIXES, NODES, SIX, TABLES
from .streaming import stream

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
CUTOVER = "2024-01-15 00:00:00"
LONG = {"weight", "w", "b1", "b2", "network_bytes", "scanned_bytes", "captured", "total", "gain", "bytes", "old_weight", "new_weight", "avoidable", "paid", "heaviest", "moved_bytes"}


def query(name: str, oracle: str | None = None):
    def add(f):
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            df = f(spark, sf_dir)
            return df.select(*(F.col(c).cast("bigint").alias(c) if c in LONG and k.startswith("decimal") else F.col(c) for c, k in df.dtypes))

        run.__name__ = name
        QUERIES[name] = run
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


# ---- SQL of the workload, for the oracles

STRINGS = {"c_mktsegment", "p_brand", "s_name", "n_name", "r_name", "text", "lang", "source", "url", "event_type"}
INTS = {"c_nationkey", "s_nationkey", "n_nationkey", "n_regionkey", "r_regionkey", "label", "l_linenumber", "quality", "toxic"}


def width_sql(c: str) -> str:
    return f"coalesce(strlen({c}), 0)" if c in STRINGS else "4 * len(embedding)" if c == "embedding" else "4" if c in INTS else "8"


def side_sql(side) -> str:
    t, key, payload, keep = side
    return f"(SELECT coalesce(sum({width_sql(key)} + {width_sql(payload)}), 0) FROM {t} WHERE {keep})"


def with_sql(mix: list, more: str = "", recursive: bool = True) -> str:
    """Common tables: log, tpl, facts, edges of a mix."""
    rows = " UNION ALL ".join(f"SELECT '{t.id}' id, '{t.t1}' t1, '{t.a1}' a1, '{t.t2}' t2, '{t.a2}' a2, {t.k_lo} k_lo, {t.k_hi} k_hi, {side_sql(t.sides[0])} b1, {side_sql(t.sides[1])} b2" for t in mix)
    swap = "(t2 < t1 OR (t2 = t1 AND a2 < a1))"
    ends = ", ".join(f"CASE WHEN {swap} THEN {b} ELSE {a} END AS {a}" for a, b in (("t1", "t2"), ("a1", "a2"), ("t2", "t1"), ("a2", "a1")))
    return f"""WITH RECURSIVE
        log AS (SELECT event_id, ts, user_id AS cluster, CAST(regexp_extract(props, '[0-9]+') AS INTEGER) AS k FROM events),
        tpl AS (SELECT *, least(b1 + b2, least(b1, b2) * {NODES}) AS w FROM ({rows})),
        facts AS (SELECT id, cluster, event_id AS query_id, ts, t1, a1, t2, a2, b1, b2, w FROM log JOIN tpl ON k BETWEEN k_lo AND k_hi),
        edges AS (SELECT t1, a1, t2, a2, CAST(sum(w) AS BIGINT) AS weight, count(*) AS runs
                  FROM (SELECT {ends}, w FROM facts) GROUP BY ALL),
        ends AS (SELECT t1 AS tbl, a1 AS col, weight FROM edges UNION ALL SELECT t2, a2, weight FROM edges){", " + more if more else ""}
    """


#: Ends of facts, the smaller one first.
FACT_SWAP = "(t2 < t1 OR (t2 = t1 AND a2 < a1))"
FACT_ENDS = ", ".join(f"CASE WHEN {FACT_SWAP} THEN {b} ELSE {a} END AS {a}" for a, b in (("t1", "t2"), ("a1", "a2"), ("t2", "t1"), ("a2", "a1")))


def keys_sql(name: str, keys: dict[str, str]) -> str:
    return f"{name}(tbl, col) AS (VALUES {', '.join(f"('{t}', '{c}')" for t, c in sorted(keys.items()))})"


def edges_sql(rows) -> str:
    return "WITH RECURSIVE edges(t1, a1, t2, a2, weight) AS (VALUES " + ", ".join(f"('{e[0]}', '{e[1]}', '{e[2]}', '{e[3]}', {e[4]})" for e in LocalGraph(tuple(r[:5]) for r in rows).all) + "), ends AS (SELECT t1 AS tbl, a1 AS col, weight FROM edges UNION ALL SELECT t2, a2, weight FROM edges)"


#: All combinations of columns of tables with a choice, then the most that any captures.
BRUTE = """
    cols AS (SELECT DISTINCT tbl, col FROM ends),
    tabs AS (SELECT tbl, row_number() OVER (ORDER BY tbl) AS i FROM (SELECT DISTINCT tbl FROM cols)),
    combos(i, m) AS (
        SELECT CAST(0 AS BIGINT), MAP {'': ''}
        UNION ALL
        SELECT tabs.i, map_concat(m, MAP([cols.tbl], [cols.col])) FROM combos JOIN tabs ON tabs.i = combos.i + 1 JOIN cols ON cols.tbl = tabs.tbl
    ),
    full_ AS (SELECT m, row_number() OVER () AS n FROM combos WHERE i = (SELECT count(*) FROM tabs)),
    best AS (
        SELECT coalesce(max(s), 0) AS weight FROM
            (SELECT n, sum(weight) AS s FROM full_ JOIN edges ON m[t1] = a1 AND m[t2] = a2 GROUP BY n)
    )
"""
#: The heaviest live edge first, as a fold over edges in that order.
GREEDY = """
    ordered AS (SELECT *, row_number() OVER (ORDER BY weight DESC, t1, a1, t2, a2) AS i FROM edges WHERE weight > 0),
    fold(i, m) AS (
        SELECT CAST(0 AS BIGINT), MAP {'': ''}
        UNION ALL
        SELECT o.i, CASE WHEN coalesce(m[t1], a1) = a1 AND coalesce(m[t2], a2) = a2 AND (t1 <> t2 OR a1 = a2)
                         THEN map_concat(m, MAP([t1], [a1]), MAP([t2], [a2])) ELSE m END
        FROM fold JOIN ordered o ON o.i = fold.i + 1
    ),
    final AS (SELECT m FROM fold ORDER BY i DESC LIMIT 1),
    best AS (SELECT coalesce(sum(weight), 0) AS weight FROM edges, final WHERE m[t1] = a1 AND m[t2] = a2)
"""


def bisect_sql(seed: int) -> str:
    """Random bisection both ways round."""
    way = lambda n, test: f"""
        given{n} AS (SELECT tbl FROM half WHERE {test}),
        pick{n} AS (SELECT tbl, min_by(col, md5('{seed}|' || tbl || '|' || col)) AS col FROM (SELECT DISTINCT tbl, col FROM ends) JOIN given{n} USING (tbl) GROUP BY tbl),
        gain{n} AS (SELECT x.tbl, x.col, sum(x.weight) AS g FROM ways x JOIN pick{n} p ON p.tbl = x.o AND p.col = x.oc WHERE x.tbl NOT IN (SELECT tbl FROM given{n}) GROUP BY ALL),
        reply{n} AS (SELECT tbl, col FROM (SELECT *, row_number() OVER (PARTITION BY tbl ORDER BY g DESC, col) AS r FROM gain{n}) WHERE r = 1),
        all{n} AS (SELECT * FROM pick{n} UNION ALL SELECT * FROM reply{n}
                   UNION ALL SELECT tbl, min(col) FROM ends WHERE tbl NOT IN (SELECT tbl FROM pick{n}) AND tbl NOT IN (SELECT tbl FROM reply{n}) GROUP BY tbl),
        got{n} AS (SELECT coalesce(sum(weight), 0) AS weight FROM edges e JOIN all{n} p ON p.tbl = t1 AND p.col = a1 JOIN all{n} q ON q.tbl = t2 AND q.col = a2)"""  # noqa: E731
    return f"""
        ways AS (SELECT t1 AS tbl, a1 AS col, t2 AS o, a2 AS oc, weight FROM edges WHERE t1 <> t2
                 UNION ALL SELECT t2, a2, t1, a1, weight FROM edges WHERE t1 <> t2),
        half AS (SELECT tbl, row_number() OVER (ORDER BY md5('{seed}|' || tbl)) AS n, count(*) OVER () AS k FROM (SELECT DISTINCT tbl FROM ends)),
        {way(1, "n <= (k + 1) // 2")}, {way(2, "n > (k + 1) // 2")}"""


# ---- graphs of the mixes

def mix_graph(spark, sf_dir, mix) -> JoinGraph:
    return JoinGraph.from_facts(workload.facts(spark, sf_dir, mix))


def local(spark, sf_dir, mix) -> LocalGraph:
    return mix_graph(spark, sf_dir, mix).local()


def answer(spark, weight: int, **more) -> DataFrame:
    cols = {"weight": int(weight)} | more
    return spark.createDataFrame([tuple(cols.values())], ", ".join(f"{k} {'bigint' if isinstance(v, int) and not isinstance(v, bool) else 'double' if isinstance(v, float) else 'string'}" for k, v in cols.items()))


def stats_of(spark, sf_dir, exact=True) -> DataFrame:
    wanted: dict[str, set] = {}
    for t in MIX_A:
        for name, key, *_ in t.sides:
            wanted.setdefault(name, set()).add(key)
    return skew.judged(skew.column_stats(lambda n: workload.read(spark, sf_dir, n), {t: sorted(c) for t, c in wanted.items()}, exact), NODES)


def filtered_graph(spark, sf_dir) -> JoinGraph:
    return skew.filtered(mix_graph(spark, sf_dir, MIX_A), stats_of(spark, sf_dir))


A = with_sql(MIX_A)

# ---- log, facts, weights, graph


@query("log_runs", A + "SELECT id, count(*) AS runs FROM facts GROUP BY id")
def _(spark, sf):
    return workload.runs(workload.query_log(spark, sf), workload.template_rows(spark, MIX_A)).groupBy("id").agg(F.count("*").alias("runs"))


@query("join_facts", A + "SELECT cluster, query_id, t1, a1, t2, a2, CAST(b1 AS BIGINT) AS b1, CAST(b2 AS BIGINT) AS b2, CAST(w AS BIGINT) AS w FROM facts")
def _(spark, sf):
    return workload.facts(spark, sf).drop("ts")


@query("input_bytes", A + "SELECT id, CAST(b1 AS BIGINT) AS b1, CAST(b2 AS BIGINT) AS b2 FROM tpl")
def _(spark, sf):
    return workload.input_bytes(spark, sf, MIX_A)


@query("join_weight", A + "SELECT id, CAST(w AS BIGINT) AS w, CAST(b1 + b2 AS BIGINT) AS sum_bytes FROM tpl")
def _(spark, sf):
    return workload.weighed(spark, sf, MIX_A).select("id", "w", (F.col("b1") + F.col("b2")).alias("sum_bytes"))


for _m, _mix in MIXES.items():
    query(f"graph_edges_{_m}", with_sql(_mix) + "SELECT * FROM edges")(lambda spark, sf, mix=_mix: mix_graph(spark, sf, mix).edges)


@query("graph_edges_merged", A + "SELECT * FROM edges")
def _(spark, sf):
    f = workload.facts(spark, sf)
    return JoinGraph.from_facts(f.where("query_id % 3 = 0")).merge(f.where("query_id % 3 <> 0")).edges


@query("graph_edges_faded", A + f"""SELECT t1, a1, t2, a2, CAST(sum(round(CAST(w AS DOUBLE) * exp(-ln(2.0) * ((epoch(TIMESTAMP '2024-02-01 00:00:00') - floor(epoch(ts))) / 86400.0) / 7))) AS BIGINT) AS weight, count(*) AS runs
    FROM (SELECT {FACT_ENDS}, w, ts FROM facts) GROUP BY ALL""")
def _(spark, sf):
    f = workload.facts(spark, sf)
    return JoinGraph.from_facts(graph.faded(f, 7, "2024-02-01 00:00:00")).edges


@query("graph_stats", A + """SELECT (SELECT count(DISTINCT tbl) FROM ends) AS n_tables, (SELECT max(n) FROM (SELECT count(DISTINCT col) AS n FROM ends GROUP BY tbl)) AS max_columns,
    count(*) AS n_edges, CAST(sum(weight) AS BIGINT) AS total, count(*) / (SELECT count(DISTINCT tbl) FROM ends) AS density FROM edges""")
def _(spark, sf):
    return mix_graph(spark, sf, MIX_A).stats()


@query("attr_sets", A + "SELECT tbl, count(*) AS degree, string_agg(DISTINCT col, ',' ORDER BY col) AS columns, count(DISTINCT col) AS n_columns, max(weight) AS heaviest FROM ends GROUP BY tbl")
def _(spark, sf):
    return mix_graph(spark, sf, MIX_A).attributes()


@query("parallel_edges", A + "SELECT t1, t2, count(*) AS pairs, CAST(sum(weight) AS BIGINT) AS weight FROM edges GROUP BY t1, t2 HAVING count(*) > 1")
def _(spark, sf):
    return mix_graph(spark, sf, MIX_A).parallel()


@query("graph_rollup", A + "SELECT t1, t2, CAST(sum(weight) AS BIGINT) AS weight, count(*) AS n FROM edges GROUP BY ROLLUP (t1, t2)")
def _(spark, sf):
    return mix_graph(spark, sf, MIX_A).rollup()


@query("graph_with_unary", A + """SELECT t1, a1, t2, a2, CAST(sum(weight) AS BIGINT) AS weight, CAST(sum(runs) AS BIGINT) AS runs FROM (SELECT * FROM edges UNION ALL
    SELECT 'orders', 'o_custkey', 'orders', 'o_custkey', (SELECT CAST(8 * count(*) AS BIGINT) FROM orders), 1) GROUP BY ALL""")
def _(spark, sf):
    w = workload.read(spark, sf, "orders").agg((F.lit(8) * F.count("*")).cast("decimal(38,0)").alias("w"))
    return mix_graph(spark, sf, MIX_A).with_unary(w.select(F.lit("orders").alias("t"), F.lit("o_custkey").alias("a"), "w")).edges


FLEET = A + "SELECT cluster, t1, a1, t2, a2, CAST(sum(w) AS BIGINT) AS weight, count(*) AS runs FROM (SELECT f.cluster, e.t1, e.a1, e.t2, e.a2, w FROM facts f JOIN edges e ON (e.t1 = f.t1 AND e.a1 = f.a1 AND e.t2 = f.t2 AND e.a2 = f.a2) OR (e.t1 = f.t2 AND e.a1 = f.a2 AND e.t2 = f.t1 AND e.a2 = f.a1 AND (e.t1 <> e.t2 OR e.a1 <> e.a2))) GROUP BY ALL"


def fleet(spark, sf) -> JoinGraph:
    return JoinGraph.from_facts(workload.facts(spark, sf), by_cluster=True)


query("fleet_edges", FLEET)(lambda spark, sf: fleet(spark, sf).edges)


def fleet_sizes(spark, sf) -> DataFrame:
    per = fleet(spark, sf).edges.groupBy("cluster").agg(F.count("*").alias("size"))
    return per.groupBy("size").agg(F.count("*").alias("graphs"))


query("fleet_sizes", f"SELECT size, count(*) AS graphs FROM (SELECT cluster, count(*) AS size FROM ({FLEET}) GROUP BY cluster) GROUP BY size")(fleet_sizes)


@query("fleet_slope", f"SELECT round(regr_slope(ln(graphs), ln(size)), 6) AS slope, CAST(sum(CASE WHEN size < 1000 THEN graphs END) AS DOUBLE) / sum(graphs) AS share_small FROM (SELECT size, count(*) AS graphs FROM (SELECT cluster, count(*) AS size FROM ({FLEET}) GROUP BY cluster) GROUP BY size)")
def _(spark, sf):
    small = F.sum(F.when(F.col("size") < 1000, F.col("graphs"))).cast("double") / F.sum("graphs")
    return fleet_sizes(spark, sf).agg(F.round(F.regr_slope(F.ln("graphs"), F.ln("size")), 6).alias("slope"), small.alias("share_small"))


# ---- skew, components, labels

STATS = "stats AS (" + " UNION ALL ".join(
    f"SELECT '{t}' AS tbl, '{c}' AS col, count(*) AS n_rows, count(DISTINCT {c}) AS distinct_values FROM {t}" for t, c in sorted({(s[0], s[1]) for t in MIX_A for s in t.sides})
) + f"), judged AS (SELECT *, CAST(distinct_values > {skew.THETA_ROWS} * n_rows AND distinct_values > {skew.THETA_NODES * NODES} AS INTEGER) AS safe FROM stats)"
SAFE = "EXISTS (SELECT 1 FROM judged j WHERE j.tbl = t1 AND j.col = a1 AND safe = 1) AND EXISTS (SELECT 1 FROM judged j WHERE j.tbl = t2 AND j.col = a2 AND safe = 1)"


query("skew_stats", f"WITH {STATS} SELECT tbl, col, n_rows, distinct_values FROM stats")(lambda spark, sf: stats_of(spark, sf).drop("safe"))
query("skew_safe", f"WITH {STATS} SELECT tbl, col, safe FROM judged")(lambda spark, sf: stats_of(spark, sf).select("tbl", "col", "safe"))
query("skew_approx")(lambda spark, sf: stats_of(spark, sf, exact=False))
query("graph_filtered", with_sql(MIX_A, STATS) + f"SELECT * FROM edges WHERE {SAFE}")(lambda spark, sf: filtered_graph(spark, sf).edges)

BALANCED = [("lineitem", "l_orderkey"), ("lineitem", "l_suppkey"), ("orders", "o_custkey"), ("customer", "c_nationkey"), ("events", "event_type"), ("documents", "lang"), ("labels", "quality")]
NODE = lambda c: f"(('0x' || substr(md5(coalesce(CAST({c} AS VARCHAR), '')), 1, 8))::BIGINT % {NODES})"


@query("node_balance", " UNION ALL ".join(f"SELECT '{t}' AS tbl, '{c}' AS col, max(n) AS max_rows, sum(n) / {NODES} AS mean_rows, round(max(n) / (sum(n) / {NODES}), 3) AS balance, {NODES} - count(*) AS empty_nodes FROM (SELECT {NODE(c)} AS node, count(*) AS n FROM {t} GROUP BY 1)" for t, c in BALANCED))
def _(spark, sf):
    parts = [skew.balance(workload.read(spark, sf, t), c, NODES).select(F.lit(t).alias("tbl"), F.lit(c).alias("col"), "*") for t, c in BALANCED]
    return reduce(DataFrame.unionByName, parts)


@query("graph_penalised", with_sql(MIX_A, "bal(tbl, col, b) AS (" + " UNION ALL ".join(f"SELECT '{t}', '{c}', round(max(n) / (sum(n) / {NODES}), 3) FROM (SELECT {NODE(c)} AS node, count(*) AS n FROM {t} GROUP BY 1)" for t, c in BALANCED) + ")") + """
    SELECT t1, a1, t2, a2, runs, CAST(floor(weight / greatest(coalesce(x.b, 1.0), coalesce(y.b, 1.0))) AS BIGINT) AS weight
    FROM edges LEFT JOIN bal x ON x.tbl = t1 AND x.col = a1 LEFT JOIN bal y ON y.tbl = t2 AND y.col = a2""")
def _(spark, sf):
    parts = [skew.balance(workload.read(spark, sf, t), c, NODES).select(F.lit(t).alias("tbl"), F.lit(c).alias("col"), "balance") for t, c in BALANCED]
    return skew.penalised(mix_graph(spark, sf, MIX_A), reduce(DataFrame.unionByName, parts)).edges


REACH = "reach(u, v) AS (SELECT u, v FROM links UNION SELECT r.u, l.v FROM reach r JOIN links l ON r.v = l.u)"
query("components", with_sql(MIX_A, f"links(u, v) AS (SELECT t1, t2 FROM edges UNION SELECT t2, t1 FROM edges UNION SELECT t1, t1 FROM edges UNION SELECT t2, t2 FROM edges), {REACH}") + "SELECT u AS tbl, min(v) AS component FROM reach GROUP BY u")(
    lambda spark, sf: graph.components(mix_graph(spark, sf, MIX_A))
)
query("column_labels", with_sql(MIX_A, f"links(u, v) AS (SELECT t1 || '.' || a1, t2 || '.' || a2 FROM edges UNION SELECT t2 || '.' || a2, t1 || '.' || a1 FROM edges UNION SELECT tbl || '.' || col, tbl || '.' || col FROM ends), {REACH}, lab AS (SELECT u AS col, min(v) AS label FROM reach GROUP BY u)") +
      "SELECT col, label, CAST(count(*) OVER (PARTITION BY split_part(col, '.', 1), label) > 1 AS INTEGER) AS clash FROM lab")(lambda spark, sf: graph.column_labels(mix_graph(spark, sf, MIX_A)))
query("matching_case", A + "SELECT min(CAST(d = c AS INTEGER)) AS matching_case FROM (SELECT count(*) AS d, count(DISTINCT col) AS c FROM ends GROUP BY tbl)")(lambda spark, sf: mix_graph(spark, sf, MIX_A).matching_case())

# ---- scores and gates

ADVISED = {
    "lineitem": "l_orderkey", "orders": "o_orderkey", "customer": "c_custkey", "events": "user_id", "documents": "doc_id", "embeddings": "vec_id", "labels": "doc_id",
    "pages": "page_id", "conversations": "conv_id", "benchmark": "text", "nation": "n_nationkey", "supplier": "s_nationkey", "part": "p_partkey", "region": "r_regionkey",
}
KEYS = f"{keys_sql('old', MANUAL)}, {keys_sql('new', ADVISED)}"
GOT = lambda k: f"(SELECT e.* FROM edges e JOIN {k} p ON p.tbl = t1 AND p.col = a1 JOIN {k} q ON q.tbl = t2 AND q.col = a2)"
S = with_sql(MIX_A, KEYS + f", co AS {GOT('old')}, cn AS {GOT('new')}, cmp AS (SELECT coalesce(o.t1, n.t1) AS t1, coalesce(o.a1, n.a1) AS a1, coalesce(o.t2, n.t2) AS t2, coalesce(o.a2, n.a2) AS a2, coalesce(o.weight, n.weight) AS weight, CASE WHEN o.t1 IS NULL THEN 'gained' WHEN n.t1 IS NULL THEN 'lost' ELSE 'kept' END AS change FROM co o FULL JOIN cn n ON o.t1 = n.t1 AND o.a1 = n.a1 AND o.t2 = n.t2 AND o.a2 = n.a2)")

for _n, _k, _s in (("score_manual", MANUAL, "co"), ("score_advised", ADVISED, "cn")):
    query(_n, S + f"SELECT CAST(coalesce(sum(weight), 0) AS BIGINT) AS captured, (SELECT CAST(sum(weight) AS BIGINT) FROM edges) AS total, coalesce(sum(weight), 0) / (SELECT sum(weight) FROM edges) AS share FROM {_s}")(
        lambda spark, sf, k=_k: score.captured(mix_graph(spark, sf, MIX_A), score.assignment(spark, k))
    )
query("score_compare", S + "SELECT * FROM cmp")(lambda spark, sf: score.compare(mix_graph(spark, sf, MIX_A), score.assignment(spark, MANUAL), score.assignment(spark, ADVISED)))
query("collocated_runs", S + "SELECT CAST(p.tbl IS NOT NULL AND q.tbl IS NOT NULL AS INTEGER) AS collocated, count(*) AS runs FROM facts LEFT JOIN new p ON p.tbl = t1 AND p.col = a1 LEFT JOIN new q ON q.tbl = t2 AND q.col = a2 GROUP BY 1")(
    lambda spark, sf: workload.facts(spark, sf).groupBy(score.is_collocated(ADVISED).cast("int").alias("collocated")).agg(F.count("*").alias("runs"))
)


def table_bytes(spark, sf) -> DataFrame:
    parts = []
    for t in TABLES:
        df = workload.read(spark, sf, t)
        parts.append(df.agg((F.count("*") * 8 * len(df.columns)).alias("bytes")).select(F.lit(t).alias("tbl"), "bytes"))
    return reduce(DataFrame.unionByName, parts)


BYTES = "tb(tbl, bytes) AS (" + " UNION ALL ".join(f"SELECT '{t}', 8 * (SELECT count(*) FROM {t}) * (SELECT count(*) FROM information_schema.columns WHERE table_name = '{t}')" for t in TABLES) + ")"
query("gate_moves", S.rstrip() + f", {BYTES}, gains AS (SELECT tbl, sum(d) AS gain FROM (SELECT unnest(list_distinct([t1, t2])) AS tbl, CASE change WHEN 'gained' THEN weight WHEN 'lost' THEN -weight ELSE 0 END AS d FROM cmp) GROUP BY tbl) SELECT n.tbl, n.col AS new_col, o.col AS old_col, CAST(coalesce(gain, 0) AS BIGINT) AS gain, bytes, CAST(coalesce(gain, 0) > bytes AS INTEGER) AS move FROM new n LEFT JOIN old o ON o.tbl = n.tbl LEFT JOIN gains g ON g.tbl = n.tbl JOIN tb ON tb.tbl = n.tbl WHERE n.col IS DISTINCT FROM o.col")(
    lambda spark, sf: score.worth_moving(mix_graph(spark, sf, MIX_A), score.assignment(spark, MANUAL), score.assignment(spark, ADVISED), table_bytes(spark, sf))
)

RENT = 10**8


@query("rent_or_buy", S.rstrip() + f", h AS (SELECT date_trunc('hour', ts) AS hour, CAST(sum(w) AS BIGINT) AS avoidable FROM facts JOIN new p ON p.tbl = t1 AND p.col = a1 JOIN new q ON q.tbl = t2 AND q.col = a2 GROUP BY 1) SELECT *, CAST(sum(avoidable) OVER (ORDER BY hour) AS BIGINT) AS paid, CAST(sum(avoidable) OVER (ORDER BY hour) >= {RENT} AS INTEGER) AS buy FROM h")
def _(spark, sf):
    h = workload.facts(spark, sf).where(score.is_collocated(ADVISED)).groupBy(F.date_trunc("hour", "ts").alias("hour")).agg(F.sum("w").alias("avoidable"))
    return score.rent_or_buy(h, RENT)


# ---- solvers

EX = edges_sql(EXAMPLE)
example = lambda: LocalGraph(e[:5] for e in EXAMPLE)
GRAPHS = {"mix_a": (lambda spark, sf: local(spark, sf, MIX_A), A), "mix_b": (lambda spark, sf: local(spark, sf, MIX_B), with_sql(MIX_B)), "example": (lambda spark, sf: example(), EX)}
#: These examples run on the part of the log over six tables, the others on the fixed graph.
ON_LOG = (lambda spark, sf: local(spark, sf, MIX_SIX), with_sql(MIX_SIX))
for _n, (_fixed, _fixed_sql) in GRAPHS.items():
    _g, _sql = ON_LOG if _n == "example" else (_fixed, _fixed_sql)
    _best = _sql.rstrip() + f", {BRUTE} SELECT CAST(weight AS BIGINT) AS weight FROM best"
    query(f"exact_{_n}", _best)(lambda spark, sf, g=_g: answer(spark, solve(g(spark, sf), "exact").weight))
    query(f"brute_force_{_n}", _best)(lambda spark, sf, g=_g: answer(spark, solve(g(spark, sf), "brute_force").weight))
    query(f"portfolio_{_n}", _fixed_sql.rstrip() + f", {BRUTE} SELECT CAST(weight AS BIGINT) AS weight FROM best")(lambda spark, sf, g=_fixed: answer(spark, solve(g(spark, sf)).weight))
    query(f"greedy_{_n}", _sql.rstrip() + f", {GREEDY} SELECT CAST(weight AS BIGINT) AS weight FROM best")(lambda spark, sf, g=_g: answer(spark, solve(g(spark, sf), "heaviest_edge_greedy", seed=None).weight))
    for _s in (0, 7):
        query(f"bisection_{_n}_{_s}", _sql.rstrip() + f", {bisect_sql(_s)} SELECT CAST(greatest(got1.weight, got2.weight) AS BIGINT) AS weight FROM got1, got2")(
            lambda spark, sf, g=_g, s=_s: answer(spark, solve(g(spark, sf), "random_bisection", seed=s).weight)
        )
    for _short, _method in (("alternating", "alternating_match"), ("table_order", "table_order_match"), ("seeds", "seed_propagation"), ("extension", "extension_only")):
        query(f"{_short}_{_n}")(lambda spark, sf, g=_fixed if _short in ("table_order", "seeds") else _g, m=_method: answer(spark, solve(g(spark, sf), m).weight))
    query(f"dominant_{_n}")(
        lambda spark, sf, g=_g: (lambda x: answer(spark, x.captured({r["tbl"]: r["col"] for r in distributed.dominant_match(JoinGraph.from_rows(spark, x.all)).collect()})))(g(spark, sf))
    )
    query(f"weight_class_{_n}", _fixed_sql.rstrip() + """, big AS (SELECT * FROM edges WHERE weight > 0 AND weight * pow((SELECT count(DISTINCT tbl) FROM ends), 3) >= (SELECT max(weight) FROM edges))
        SELECT t1, a1, t2, a2, weight, CAST(floor(log2(weight / (SELECT min(weight) FROM big))) AS INTEGER) AS class FROM big""")(
        lambda spark, sf, g=_fixed: distributed.weight_class(JoinGraph.from_rows(spark, g(spark, sf).all)).select(*ENDS, "weight", "class")
    )
    query(f"program_{_n}", _fixed_sql + """SELECT kind, count(*) AS n, CAST(sum(coefficient) AS DOUBLE) AS s FROM (SELECT 'objective' AS kind, weight AS coefficient FROM edges WHERE weight > 0
        UNION ALL SELECT DISTINCT ON (tbl, col) 'at_most_one', 1 FROM ends UNION ALL SELECT 'needs', unnest([1, -1, 1, -1]) FROM edges WHERE weight > 0) GROUP BY kind""")(
        lambda spark, sf, g=_fixed: distributed.program(spark, g(spark, sf)).groupBy("kind").agg(F.count("*").alias("n"), F.sum("coefficient").alias("s"))
    )

def density(spark, edges: int, tables: int = 100, budget_s: float = 5.0) -> DataFrame:
    """Weights and seconds of exact search (with its bound) and alternating match by columns a table."""
    rows = []
    for cols in (1, 10, 100):
        g = synth.random_graph(tables, edges, cols)
        for method in ("exact", "alternating_match"):
            a = solve(g, method, budget_s=budget_s)
            rows.append((cols, method, a.weight, float(a.bound or 0), a.proved_optimal, a.seconds))
    return spark.createDataFrame(rows, "max_columns int, method string, weight bigint, bound double, proved boolean, seconds double")


query("seeds_variants_example", "SELECT * FROM (VALUES ('none', 4), ('per_seed', 6), ('after_best', 4)) v(variant, weight)")(
    lambda spark, sf: spark.createDataFrame([(c, example().captured(heuristics.seed_propagation(example(), complete=c))) for c in ("none", "per_seed", "after_best")], "variant string, weight int")
)
#: Of an edge of the list ``every``: does it lead from the keys in m to a table without one?
LEADS = "e.t1 <> e.t2 AND ((coalesce(m[e.t1] = e.a1, false) AND m[e.t2] IS NULL) OR (coalesce(m[e.t2] = e.a2, false) AND m[e.t1] IS NULL))"
CAPTURED = lambda m: f"(SELECT CAST(coalesce(sum(weight), 0) AS BIGINT) FROM edges, {m} WHERE m[t1] = a1 AND m[t2] = a2)"
#: Walks from customer whose edges go to two candidates in turn, then extension of the heavier one.
TRACE = f"""
    near AS (SELECT t, list({{'own': own, 'other': o, 'col': oc}} ORDER BY weight DESC, t1, a1, t2, a2) AS hops
             FROM (SELECT *, t1 AS t, a1 AS own, t2 AS o, a2 AS oc FROM edges UNION ALL SELECT *, t2, a2, t1, a1 FROM edges) WHERE t1 <> t2 AND weight > 0 GROUP BY t),
    turns AS (SELECT list(t ORDER BY t <> 'customer', md5('0|' || t)) AS ts FROM near),
    walk(i, place, t, gone, turn, m0, m1) AS (
        SELECT 0, 1, ts[1], CAST([] AS VARCHAR[]), 0, MAP {{'': ''}}, MAP {{'': ''}} FROM turns
        UNION ALL
        SELECT i + 1, CASE WHEN hop IS NULL THEN place + 1 ELSE place END, CASE WHEN hop IS NULL THEN ts[place + 1] ELSE hop.other END,
               CASE WHEN hop IS NULL THEN gone ELSE list_append(gone, t) END, CASE WHEN hop IS NULL THEN turn ELSE 1 - turn END,
               CASE WHEN hop IS NULL OR turn = 1 THEN m0 ELSE map_concat(m0, MAP([t], [hop.own]), MAP([hop.other], [hop.col])) END,
               CASE WHEN hop IS NULL OR turn = 0 THEN m1 ELSE map_concat(m1, MAP([t], [hop.own]), MAP([hop.other], [hop.col])) END
        FROM (SELECT w.*, ts, CASE WHEN list_contains(gone, w.t) THEN NULL ELSE list_filter(hops, lambda x: NOT list_contains(gone, x.other))[1] END AS hop
              FROM walk w JOIN near ON near.t = w.t, turns WHERE place <= len(ts))
    ),
    done AS (SELECT m0, m1 FROM walk ORDER BY i DESC LIMIT 1),
    one AS (SELECT m0 AS m FROM done), two AS (SELECT m1 AS m FROM done),
    got AS (SELECT {CAPTURED("one")} AS first, {CAPTURED("two")} AS second),
    every AS (SELECT list({{'t1': t1, 'a1': a1, 't2': t2, 'a2': a2}} ORDER BY weight DESC, t1, a1, t2, a2) AS es FROM edges WHERE weight > 0),
    grown(i, m) AS (
        SELECT 0, CASE WHEN second > first THEN m1 ELSE m0 END FROM done, got
        UNION ALL
        SELECT i + 1, map_concat(m, MAP([e.t1], [e.a1]), MAP([e.t2], [e.a2])) FROM (SELECT i, m, list_filter(es, lambda e: {LEADS})[1] AS e FROM grown, every) WHERE e IS NOT NULL
    ),
    final AS (SELECT m FROM grown ORDER BY i DESC LIMIT 1),
    manual AS (SELECT MAP {{{", ".join(f"'{t}': '{c}'" for t, c in MANUAL.items() if t in SIX)}}} AS m), advised AS (SELECT MAP {{{", ".join(f"'{t}': '{c}'" for t, c in ADVISED.items() if t in SIX)}}} AS m)
    SELECT first, second, {CAPTURED("final")} AS final, {CAPTURED("manual")} AS manual, {CAPTURED("advised")} AS advised FROM got"""


@query("alternating_trace_example", with_sql(MIX_SIX).rstrip() + "," + TRACE)
def _(spark, sf):
    g = local(spark, sf, MIX_SIX)
    first, second = (g.captured(c) for c in heuristics.walks(g, start="customer"))
    return answer(spark, first, second=second, final=g.captured(heuristics.alternating_match(g, start="customer")), manual=g.captured(MANUAL), advised=g.captured(ADVISED)).withColumnRenamed("weight", "first")


query("exact_mix_a_keys")(lambda spark, sf: score.assignment(spark, solve(local(spark, sf, MIX_A), "exact").keys))
query("exact_filtered", with_sql(MIX_A).replace("WITH RECURSIVE", f"WITH RECURSIVE {STATS},").replace("ends AS (SELECT t1", f"kept AS (SELECT * FROM edges WHERE {SAFE}), ends AS (SELECT t1").replace("weight FROM edges UNION ALL SELECT t2, a2, weight FROM edges)", "weight FROM kept UNION ALL SELECT t2, a2, weight FROM kept)").rstrip() + f", {BRUTE.replace('JOIN edges', 'JOIN kept')} SELECT CAST(weight AS BIGINT) AS weight FROM best")(
    lambda spark, sf: answer(spark, solve(filtered_graph(spark, sf).local(), "exact").weight)
)
query("exact_fleet")(lambda spark, sf: distributed.advise_fleet(fleet(spark, sf)).drop("seconds"))
query("fixed_tables", A.rstrip() + f", {BRUTE.replace('WHERE i = (SELECT count(*) FROM tabs)', "WHERE i = (SELECT count(*) FROM tabs) AND m['orders'] = 'o_custkey'")} SELECT CAST(weight AS BIGINT) AS weight FROM best")(lambda spark, sf: answer(spark, solve(local(spark, sf, MIX_A), "exact", fixed={"orders": "o_custkey"}).weight))
query("relaxed_bounds")(lambda spark, sf: (lambda g: answer(spark, solve(g, "exact").weight, loose=float(exact_mod.relaxed_bound(g)), tight=float(exact_mod.relaxed_bound(g, True))))(local(spark, sf, MIX_A)))
query("solver_runs_mix_b")(lambda spark, sf: distributed.run_all(spark, local(spark, sf, MIX_B), sorted(SOLVERS), 100).drop("seconds"))
for _m in MIXES:
    query(f"solver_never_above_optimum_{_m}", with_sql(MIXES[_m]).rstrip() + f", {BRUTE} SELECT x.method, CAST(100 AS BIGINT) AS runs, CAST(weight AS BIGINT) AS weight, CAST(0 AS BIGINT) AS above FROM best, (SELECT unnest([{', '.join(repr(x) for x in sorted(SOLVERS))}]) AS method) x")(
        lambda spark, sf, m=_m: (lambda g: (lambda best: distributed.run_all(spark, g, sorted(SOLVERS), 100).groupBy("method").agg(F.count("*").alias("runs"), F.lit(best).cast("bigint").alias("weight"), F.sum((F.col("weight") > best).cast("bigint")).alias("above")))(solve(g, "exact").weight))(local(spark, sf, MIXES[m]))
    )
query("solver_runs_real_like")(lambda spark, sf: (lambda g: distributed.run_all(spark, g, ["alternating_match", "table_order_match", "random_bisection", "seed_propagation", "heaviest_edge_greedy"], 100))(synth.real_like(300, 600)))
for _m in (100, 1000, 5000, 10_000):
    query(f"solver_density_{_m}")(lambda spark, sf, m=_m: density(spark, m))
query("solver_box_mix_b")(lambda spark, sf: (lambda g: distributed.box(distributed.run_all(spark, g, sorted(SOLVERS), 100), solve(g, "exact").weight))(local(spark, sf, MIX_B)))
query("bisection_spark_mix_a", A.rstrip() + f", {bisect_sql(3)} SELECT tbl, col FROM pick1 UNION ALL SELECT tbl, col FROM reply1")(lambda spark, sf: distributed.random_half_replies(mix_graph(spark, sf, MIX_A), 3))


# ---- theory

HAPPY = (["a", "b", "c", "d", "e"], [("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("e", "a"), ("a", "c")], ["red", "green", "blue"], {"a": "red", "d": "green", "e": "blue"})
REP = ({"u1": "U", "u2": "U", "v1": "V", "v2": "V", "x1": "X", "x2": "X"}, [("u1", "x1"), ("u1", "v1"), ("v1", "x2"), ("u2", "x2"), ("v2", "x2"), ("u2", "v2")])
MATCH = [("a", "b", 5), ("b", "c", 6), ("c", "d", 5), ("d", "a", 1), ("b", "d", 3), ("d", "e", 4)]
query("reduce_happy_edges", "WITH v(x) AS (VALUES " + ", ".join(f"('{x}')" for x in HAPPY[0]) + "), c(k) AS (VALUES ('red'), ('green'), ('blue')), g(x, k) AS (VALUES " + ", ".join(f"('{x}', '{k}')" for x, k in HAPPY[3].items()) + "), a AS (SELECT v.x, c.k FROM v, c WHERE v.x NOT IN (SELECT x FROM g) UNION ALL SELECT * FROM g) SELECT max(h) AS weight FROM (SELECT " + " + ".join(f"CAST({x}.k = {y}.k AS INTEGER)" for x, y in HAPPY[1]) + " AS h FROM " + ", ".join(f"(SELECT k FROM a WHERE x = '{x}') {x}" for x in HAPPY[0]) + ")")(
    lambda spark, sf: answer(spark, solve(theory.from_happy_edges(*HAPPY), "exact").weight).select(F.col("weight").cast("int").alias("weight"))
)
query("reduce_max_rep", "WITH m(e, g) AS (VALUES " + ", ".join(f"('{e}', '{g}')" for e, g in REP[0].items()) + ") SELECT max(h) AS weight FROM (SELECT " + " + ".join(f"CAST({REP[0][x]}.e = '{x}' AND {REP[0][y]}.e = '{y}' AS INTEGER)" for x, y in REP[1]) + " AS h FROM " + ", ".join(f"(SELECT e FROM m WHERE g = '{g}') {g}" for g in "UVX") + ")")(
    lambda spark, sf: answer(spark, solve(theory.from_max_rep(*REP), "exact").weight).select(F.col("weight").cast("int").alias("weight"))
)
query("reduce_matching", "SELECT max(" + " + ".join(f"{w} * b{i}" for i, (_, _, w) in enumerate(MATCH)) + ") AS weight FROM " + ", ".join(f"(VALUES (0), (1)) x{i}(b{i})" for i in range(len(MATCH))) + " WHERE " + " AND ".join("(" + " + ".join(f"b{i}" for i, e in enumerate(MATCH) if v in e[:2]) + ") <= 1" for v in "abcde"))(
    lambda spark, sf: answer(spark, theory.from_matching(MATCH).captured(theory.solve_by_matching(theory.from_matching(MATCH)))).select(F.col("weight").cast("int").alias("weight"))
)

# ---- placement and network

query("place_even", f"SELECT (row_number() OVER (ORDER BY c_custkey) - 1) % {NODES} AS node, c_custkey FROM customer")(lambda spark, sf: layouts.place(workload.read(spark, sf, "customer").select("c_custkey"), "even", NODES, ["c_custkey"]).select(F.col("node").cast("bigint").alias("node"), "c_custkey"))
query("place_replicated", f"SELECT node, count(*) AS n FROM customer, range({NODES}) r(node) GROUP BY node")(lambda spark, sf: layouts.place(workload.read(spark, sf, "customer").select("c_custkey"), "replicated", NODES).groupBy(F.col("node").cast("bigint").alias("node")).agg(F.count("*").alias("n")))
query("place_hashed", f"SELECT {NODE('c_custkey')} AS node, c_custkey FROM customer")(lambda spark, sf: layouts.place(workload.read(spark, sf, "customer").select("c_custkey"), ("hashed", "c_custkey"), NODES).select(F.col("node").cast("bigint").alias("node"), "c_custkey"))
query("relayout_bytes", f"WITH x AS (SELECT {NODE('o_orderkey')} <> {NODE('o_custkey')} AS m FROM orders) SELECT count(*) AS n_rows, sum(CAST(m AS BIGINT)) AS moved_rows, sum(CASE WHEN m THEN 16 ELSE 0 END) AS moved_bytes FROM x")(
    lambda spark, sf: netcost.relayout_bytes(workload.read(spark, sf, "orders").select("o_orderkey", "o_custkey"), ("hashed", "o_orderkey"), ("hashed", "o_custkey"), NODES)
)
query("net_modelled", S + "SELECT CAST(coalesce(sum(CASE WHEN p.tbl IS NULL OR q.tbl IS NULL THEN w END), 0) AS BIGINT) AS network_bytes FROM facts LEFT JOIN new p ON p.tbl = t1 AND p.col = a1 LEFT JOIN new q ON q.tbl = t2 AND q.col = a2")(lambda spark, sf: netcost.modelled(workload.facts(spark, sf), ADVISED))

W08 = next(t for t in MIX_A if t.id == "W08")
query("net_simulated", f"""WITH c AS (SELECT (row_number() OVER (ORDER BY c_custkey) - 1) % {NODES} AS n, {NODE('c_nationkey')} AS h FROM customer), s AS (SELECT (row_number() OVER (ORDER BY s_suppkey) - 1) % {NODES} AS n, {NODE('s_nationkey')} AS h FROM supplier),
    x AS (SELECT (SELECT 12 * count(*) FROM c WHERE n <> h) + (SELECT 12 * count(*) FROM s WHERE n <> h) AS r, least((SELECT count(*) FROM c), (SELECT count(*) FROM s)) * 12 * {NODES - 1} AS b)
    SELECT 'W08' AS id, r AS rehash_bytes, b AS broadcast_bytes, least(r, b) AS network_bytes FROM x""")(
    lambda spark, sf: netcost.simulated(spark, sf, W08, {}, NODES, order={"customer": ["c_custkey"], "supplier": ["s_suppkey"]})
)
query("net_even_vs_advised", f"SELECT 0 AS hashed_bytes, least((SELECT count(*) FROM customer), (SELECT count(*) FROM supplier)) * 12 * {NODES - 1} > 0 AS even_moves")(
    lambda spark, sf: netcost.simulated(spark, sf, W08, {"customer": ("hashed", "c_nationkey"), "supplier": ("hashed", "s_nationkey")}, NODES).select(F.col("rehash_bytes").cast("int").alias("hashed_bytes"), (F.col("broadcast_bytes") > 0).alias("even_moves"))
)


def series(spark, sf) -> DataFrame:
    """Hourly cost in four settings; two of them run everything twice after the cut-over."""
    f = workload.facts(spark, sf)
    again = f.where((F.pmod("cluster", F.lit(4)) >= 2) & (F.col("ts") >= F.lit(CUTOVER).cast("timestamp")))
    hist = layouts.history(spark, layouts.all_even(TABLES), layouts.from_keys(TABLES, ADVISED), CUTOVER)
    return netcost.hourly(f.unionByName(again), hist)


HOURS = S.rstrip() + f""", f2 AS (SELECT * FROM facts UNION ALL SELECT * FROM facts WHERE cluster % 4 >= 2 AND ts >= TIMESTAMP '{CUTOVER}'),
    hours AS (SELECT CAST(cluster % 4 AS INTEGER) AS setting, date_trunc('hour', ts) AS hour,
        CAST(sum(CASE WHEN ts >= TIMESTAMP '{CUTOVER}' AND p.tbl IS NOT NULL AND q.tbl IS NOT NULL THEN 0 ELSE w END) AS BIGINT) AS network_bytes, CAST(sum(b1 + b2) AS BIGINT) AS scanned_bytes, count(*) AS runs
        FROM f2 LEFT JOIN new p ON p.tbl = t1 AND p.col = a1 LEFT JOIN new q ON q.tbl = t2 AND q.col = a2 GROUP BY 1, 2)"""
query("net_hourly", HOURS + " SELECT * FROM hours")(series)
MEAN = lambda c, op: f"avg(CASE WHEN hour {op} TIMESTAMP '{CUTOVER}' THEN CAST({c} AS DOUBLE) END)"
query("net_reduction", HOURS + f" SELECT setting, {MEAN('network_bytes', '<')} AS before, {MEAN('network_bytes', '>=')} AS after, {MEAN('network_bytes', '<')} / nullif({MEAN('network_bytes', '>=')}, 0) AS factor, {MEAN('scanned_bytes', '>=')} / nullif({MEAN('scanned_bytes', '<')}, 0) AS scan_factor FROM hours GROUP BY setting")(lambda spark, sf: netcost.reduction(series(spark, sf), CUTOVER))
query("net_percent_of_peak", HOURS + " SELECT *, 100.0 * CAST(network_bytes AS DOUBLE) / nullif(CAST(max(network_bytes) OVER (PARTITION BY setting) AS DOUBLE), 0) AS percent FROM hours")(lambda spark, sf: netcost.percent_of_peak(series(spark, sf)))
query("cutover_spike", f"SELECT 'lineitem' AS tbl, 16 * sum(CASE WHEN {NODE('l_partkey')} <> {NODE('l_orderkey')} THEN 1 ELSE 0 END) AS moved_bytes FROM lineitem")(
    lambda spark, sf: netcost.relayout_bytes(workload.read(spark, sf, "lineitem").select("l_orderkey", "l_partkey"), ("hashed", "l_partkey"), ("hashed", "l_orderkey"), NODES).select(F.lit("lineitem").alias("tbl"), "moved_bytes")
)

# ---- the workload's joins on bucketed copies: the layout must not change results

ALL = [*MIX_A]


def bucketed(spark, sf, tables: list[str], buckets: int = 8, keys: dict[str, str] = ADVISED) -> dict[str, str]:
    """Names of bucketed copies, written once in a catalog for each state of a table's files and key.

    A new copy gets a name of its own: the warehouse may hold folders of other sessions, which this
    catalog does not know and must neither take for its own nor delete."""
    names = {}
    for t in tables:
        files = workload.read(spark, sf, t).select("_metadata.file_path", "_metadata.file_modification_time").agg(F.max("file_modification_time"), F.count("*")).first()
        tag = "ha_" + hashlib.md5(repr((sf, t, keys.get(t), buckets, *files)).encode()).hexdigest()[:12]
        known = sorted(x.name for x in spark.catalog.listTables(pattern=f"{tag}_*_{t}") if not x.isTemporary)
        if known:
            names[t] = known[0]
        else:
            names |= layouts.apply(spark, keys, {t: workload.read(spark, sf, t)}, buckets, f"{tag}_{uuid.uuid4().hex[:12]}")
    return names


def join_on(spark, sf, t, advised: bool = True, names: dict[str, str] | None = None) -> DataFrame:
    names = bucketed(spark, sf, sorted({t.t1, t.t2})) if advised and not names else names
    side = lambda s: (spark.table(names[s[0]]) if names else workload.read(spark, sf, s[0])).where(s[3]).select(F.col(s[1]).alias("k"), F.col(s[2]).alias("p"))
    a, b = (side(s) for s in t.sides)
    return a.withColumnRenamed("p", "p1").join(b.withColumnRenamed("p", "p2"), "k")


@query("layout_seconds")
def _(spark, sf):
    """Seconds of each of the workload's joins on evenly dealt and on advised tables, the first run of
    each left out; ratio (over 1: the advised layout is faster) and its rank."""
    rows = []
    used = sorted({x for t in ALL for x in (t.t1, t.t2)})
    layouts_ = {"even": bucketed(spark, sf, used, keys={}), "advised": bucketed(spark, sf, used)}
    for t in ALL:
        took = {}
        for kind, names in layouts_.items():
            for _ in range(2):  # the second run counts
                at = time.perf_counter()
                n = join_on(spark, sf, t, names=names).agg(F.count("*"), F.count("p1"), F.count("p2")).first()[0]
                took[kind] = time.perf_counter() - at
        rows.append((t.id, n, took["even"], took["advised"], took["even"] / took["advised"]))
    rows.sort(key=lambda r: -r[-1])
    return spark.createDataFrame([(k + 1, *r) for k, r in enumerate(rows)], "rank int, id string, n bigint, even_seconds double, advised_seconds double, ratio double")


for _t in ALL:
    query(_t.id.lower(), f"SELECT count(*) AS n, count(p1) AS n1, count(p2) AS n2 FROM (SELECT {_t.a1} AS k, {_t.p1} AS p1 FROM {_t.t1} WHERE {_t.f1}) a JOIN (SELECT {_t.a2} AS k, {_t.p2} AS p2 FROM {_t.t2} WHERE {_t.f2}) b ON a.k = b.k")(
        lambda spark, sf, t=_t: join_on(spark, sf, t).agg(F.count("*").alias("n"), F.count("p1").alias("n1"), F.count("p2").alias("n2"))
    )


@query("w19", "SELECT c_mktsegment, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(spark, sf):
    n = bucketed(spark, sf, ["lineitem", "orders", "customer"])
    l, o, c = (spark.table(n[t]) for t in ("lineitem", "orders", "customer"))
    return l.join(o, l.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query("w20", "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate = o_orderdate")
def _(spark, sf):
    n = bucketed(spark, sf, ["lineitem", "orders"])
    l, o = spark.table(n["lineitem"]), spark.table(n["orders"])
    return l.join(o, (l.l_orderkey == o.o_orderkey) & (l.l_shipdate == o.o_orderdate)).agg(F.count("*").alias("n"))


@query("measured_exchange")
def _(spark, sf):
    """Exchanges and bytes of W01 on raw and on bucketed tables."""
    t, rows = MIX_A[0], []
    for kind in ("even", "advised"):
        m = planread.measured(join_on(spark, sf, t, kind == "advised").hint("merge").groupBy().count())
        rows.append((kind, *(m[k] for k in ("exchanges", "broadcasts", "shuffle_data", "broadcast_data"))))
    return spark.createDataFrame(rows, "layout string, exchanges int, broadcasts int, shuffle_data bigint, broadcast_data bigint")


# ---- streams


#: Events of one file of a stream; two files are a batch.
FILE_ROWS = 500_000


def streamed(spark, sf) -> tuple[DataFrame, str]:
    """Facts of the events as a stream of files in the order of their time; the templates' weights, a
    row for each, are written first, as every batch would compute them anew over all tables."""
    events = workload.read(spark, sf, "events")
    work = f"{shared_base(spark)}/stream-{uuid.uuid4().hex[:10]}"
    parts = max(6, events.count() // FILE_ROWS + 1)
    events.repartitionByRange(parts, "ts").sortWithinPartitions("ts").write.parquet(f"{work}/in")
    stream.in_turn(spark, f"{work}/in")
    weighed = workload.weighed(spark, sf, MIX_A)
    weighed.coalesce(1).write.parquet(f"{work}/weights")
    log = workload.events_as_log(stream.source(spark, f"{work}/in", events.schema, 2))
    return stream.facts(log, spark.read.schema(weighed.schema).parquet(f"{work}/weights")), work


def to_memory(spark, sf, make, mode) -> DataFrame:
    f, work = streamed(spark, sf)
    return stream.run_to_memory(make(f), "s_" + uuid.uuid4().hex[:10], mode, f"{work}/cp")


def to_files(spark, sf, make) -> DataFrame:
    f, work = streamed(spark, sf)
    return stream.run_to_files(make(f), f"{work}/out", f"{work}/cp")


query("stream_edges", A + "SELECT * FROM edges")(lambda spark, sf: (lambda f, work: stream.run_to_edges(f, f"{work}/out", f"{work}/cp").edges)(*streamed(spark, sf)))
query("stream_hourly", A + "SELECT date_trunc('hour', ts) AS hour, CAST(sum(w) AS BIGINT) AS network_bytes, count(*) AS runs FROM facts GROUP BY 1")(lambda spark, sf: to_memory(spark, sf, stream.hourly, "complete"))
query("stream_sliding", A + f"""SELECT date_trunc('day', ts) - n * INTERVAL 1 DAY AS start, t1, a1, t2, a2, CAST(sum(w) AS BIGINT) AS weight, count(*) AS runs
    FROM (SELECT {FACT_ENDS}, w, ts FROM facts), range(7) r(n) GROUP BY ALL""")(lambda spark, sf: to_memory(spark, sf, stream.sliding, "complete"))
query("stream_dedup", A + "SELECT CAST(count(DISTINCT query_id) AS BIGINT) AS n, CAST(sum(w) AS BIGINT) AS w FROM facts")(lambda spark, sf: to_files(spark, sf, lambda f: stream.once(f.select("query_id", "ts", "w")).select("w")).agg(F.count("*").alias("n"), F.sum("w").alias("w")))
query("stream_sessions")(lambda spark, sf: to_files(spark, sf, stream.sessions))

# ---- generated graphs

CHANCE = lambda role, mod: f"(('0x' || substr(md5('0|' || i || '|{role}'), 1, 8))::BIGINT % {mod})"
for _m in (100, 1000):
    query(f"synth_graph_{_m}", f"SELECT i AS id, 't' || x AS t1, 'c' || {CHANCE('a1', 10)} AS a1, 't' || CASE WHEN x = y THEN (y + 1) % 100 ELSE y END AS t2, 'c' || {CHANCE('a2', 10)} AS a2, {CHANCE('w', 10001)} AS weight FROM (SELECT i, {CHANCE('t1', 100)} AS x, {CHANCE('t2', 100)} AS y FROM range({_m}) r(i))")(
        lambda spark, sf, m=_m: synth.random_edges(spark, 100, m, 10)
    )


@query("advise_udtf")
def _(spark, sf):
    sqlapi.register(spark)
    fleet(spark, sf).edges.withColumn("weight", F.col("weight").cast("bigint")).createOrReplaceTempView("ha_edges")
    return spark.sql("SELECT * FROM advise_edges(TABLE(ha_edges) PARTITION BY cluster)")


@query("captured_plan_joins", A + "SELECT t1, a1, t2, a2, 0 AS unsupported, count(*) AS runs FROM facts GROUP BY ALL")
def _(spark, sf):
    """The joins that the planner finds in each of the log's templates, with how often the log runs it."""
    from .sources.capture import joins_of

    log = workload.runs(workload.query_log(spark, sf), workload.template_rows(spark, MIX_A)).groupBy("id").agg(F.count("*").alias("n"))
    runs = {r["id"]: r["n"] for r in log.collect()}  # a row for each template
    found = [joins_of(join_on(spark, sf, t, advised=False)).select(*ENDS, "unsupported", F.lit(runs[t.id]).cast("bigint").alias("runs")) for t in MIX_A if t.id in runs]
    return reduce(DataFrame.unionByName, found)


def advise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: log to graph to skew filter to portfolio, as rows of advice."""
    a = solve(filtered_graph(spark, sf_dir).local())
    return spark.createDataFrame([(t, c, a.weight, a.proved_optimal) for t, c in sorted(a.keys.items())], "tbl string, col string, weight bigint, proved boolean")


query("advise")(advise)
