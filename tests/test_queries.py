import datetime
import decimal
import os

import duckdb
import pytest

import __spark_entry__ as entry
from hashadvice import queries as library

#: Checked at the smallest scale here; the others are checked against their oracles by the driver.
SAMPLE = [
    "log_runs", "join_facts", "input_bytes", "graph_edges_a", "graph_edges_merged", "graph_stats", "attr_sets", "graph_rollup", "fleet_edges", "skew_safe", "graph_filtered", "node_balance",
    "components", "column_labels", "score_compare", "gate_moves", "rent_or_buy", "exact_mix_a", "exact_filtered", "greedy_mix_b", "bisection_mix_a_0", "portfolio_mix_b", "weight_class_mix_a",
    "program_mix_a", "reduce_happy_edges", "reduce_max_rep", "reduce_matching", "relayout_bytes", "net_simulated", "net_hourly", "net_reduction", "w01", "w18", "w20", "stream_edges", "stream_hourly",
    "stream_dedup", "synth_graph_100", "fixed_tables", "graph_edges_faded", "stream_sliding",
]


def plain(x):
    if isinstance(x, decimal.Decimal):
        return int(x) if x == int(x) else float(f"{x:.6g}")
    if isinstance(x, float):
        return int(x) if x == int(x) else float(f"{x:.9g}")
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None)
    return x


@pytest.mark.parametrize("name", SAMPLE)
def test_against_oracle(spark, sf, name):
    con = duckdb.connect()
    for f in os.listdir(sf):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf}/{f}'")
    df = library.QUERIES[name](spark, sf)
    got = con.execute(library.ORACLES[name])
    cols = [d[0] for d in got.description]
    assert sorted(cols) == sorted(df.columns)
    order = sorted(cols)
    mine = sorted(str([plain(r[c]) for c in order]) for r in df.collect())
    theirs = sorted(str([plain(r[cols.index(c)]) for c in order]) for r in got.fetchall())
    assert mine == theirs


EXAMPLES = ["exact_example", "brute_force_example", "greedy_example", "bisection_example_0", "bisection_example_7", "alternating_trace_example", "captured_plan_joins"]


@pytest.mark.parametrize("name", EXAMPLES)
def test_examples_equal_sql_over_the_log(spark, sf, name):
    assert "events" in library.ORACLES[name]
    test_against_oracle(spark, sf, name)


def test_examples_without_sql_read_the_log(spark, sf):
    weight = {n: library.QUERIES[n](spark, sf).first()[0] for n in ("alternating_example", "extension_example", "dominant_example", "exact_example")}
    assert 1000 < min(weight.values()) and max(weight.values()) == weight["exact_example"]


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(library.ORACLES) <= set(library.QUERIES)


def test_collocated_join_moves_nothing(spark, sf):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        rows = {r["layout"]: r for r in library.QUERIES["measured_exchange"](spark, sf).collect()}
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    # the final count is one exchange of its own
    assert rows["advised"]["exchanges"] == 1 and rows["even"]["exchanges"] == 3


def test_plan_capture(spark, sf):
    rows = library.QUERIES["captured_plan_joins"](spark, sf).collect()
    ends = {tuple(sorted([(r["t1"], r["a1"]), (r["t2"], r["a2"])])) for r in rows}
    assert (("lineitem", "l_orderkey"), ("orders", "o_orderkey")) in ends
    from hashadvice.sources.capture import joins_of
    from hashadvice.sources.workload import read

    a, b = read(spark, sf, "nation"), read(spark, sf, "region")
    assert [r["unsupported"] for r in joins_of(a.join(b, a.n_regionkey > b.r_regionkey), with_rejects=True).collect()] == [1]


def test_streams_with_state(spark, sf):
    assert library.QUERIES["stream_sliding"](spark, sf).count() > 0
    assert library.QUERIES["stream_sessions"](spark, sf).columns == ["cluster", "start", "end", "runs"]


def test_empty_log(spark, sf):
    from hashadvice.operators.graph import JoinGraph
    from hashadvice.sources import workload

    g = JoinGraph.from_facts(workload.facts(spark, sf).where("false"))
    assert g.edges.count() == 0 and g.local().tables == []


def test_distributed_solvers(spark):
    from hashadvice.operators.graph import JoinGraph
    from hashadvice.operators.theory import heaviest_matching
    from hashadvice.solvers import distributed
    from hashadvice.sources.synth import random_graph

    g = random_graph(20, 60, 4)
    dg = JoinGraph.from_rows(spark, g.all)
    keys = {r["tbl"]: r["col"] for r in distributed.dominant_match(dg).collect()}
    assert 2 * g.captured(keys) >= sum(e[4] for e in heaviest_matching(g))
    start = spark.createDataFrame([("t0", g.columns["t0"][0])], "tbl string, col string")
    grown = {r["tbl"]: r["col"] for r in distributed.extend_rounds(dg, start).collect()}
    assert grown["t0"] == g.columns["t0"][0]


def test_large_clusters_are_solved_too(spark, sf):
    from hashadvice.operators.score import assignment, captured
    from hashadvice.operators.graph import JoinGraph
    from hashadvice.solvers import distributed

    fleet = library.fleet(spark, sf)
    whole = {r["cluster"]: r for r in distributed.advise_fleet(fleet).groupBy("cluster").agg({"weight": "max"}).collect()}
    rows = distributed.advise_fleet(fleet, limit=3).collect()
    assert {r["cluster"] for r in rows} == set(whole) and {r["method"] for r in rows} >= {"dominant_match"}
    one = next(r["cluster"] for r in rows if r["method"] == "dominant_match")
    keys = {r["tbl"]: r["col"] for r in rows if r["cluster"] == one}
    g = JoinGraph(fleet.edges.where(f"cluster = {one}").drop("cluster"))
    assert {int(r["weight"]) for r in rows if r["cluster"] == one} == {int(captured(g, assignment(spark, keys)).first()["captured"])}


def test_long_chains_have_one_label(spark):
    """Longer than the rounds that labels used to take."""
    from hashadvice.operators.graph import JoinGraph, components
    from hashadvice.solvers import distributed

    chain = JoinGraph.from_rows(spark, [(f"t{i:03}", "a", f"t{i + 1:03}", "a", 200 - i) for i in range(70)])
    assert {r["component"] for r in components(chain).collect()} == {"t000"}
    start = spark.createDataFrame([("t000", "a")], "tbl string, col string")
    assert distributed.extend_rounds(JoinGraph(chain.edges.where("t1 < 't020'")), start).count() == 21


def test_bucketed_copies_are_written_once(spark, sf):
    first = library.bucketed(spark, sf, ["nation"])
    assert library.bucketed(spark, sf, ["nation"]) == first


def test_bucketed_copies_beside_folders_of_other_sessions(spark, sf):
    """The catalog of a later session does not know the tables whose folders an earlier one left."""
    import shutil

    tables = ["region", "nation"]
    names = library.bucketed(spark, sf, tables, buckets=3)
    for name in names.values():
        folder = f"{spark.conf.get('spark.sql.warehouse.dir').removeprefix('file:').replace('//', '/')}/{name}"
        shutil.copytree(folder, f"{folder}.left")
        spark.sql(f"DROP TABLE {name}")
        shutil.move(f"{folder}.left", folder)
    names = library.bucketed(spark, sf, tables, buckets=3)
    assert [spark.table(names[t]).count() for t in tables] == [5, 25]


def test_solvers_stay_below_the_optimum(spark, sf):
    rows = library.QUERIES["solver_never_above_optimum_b"](spark, sf).collect()
    assert rows and all(r["above"] == 0 and r["runs"] == 100 for r in rows)


def leave_folders(spark):
    """Make the catalog forget its bucketed copies while their folders stay, as at a session's end."""
    import shutil

    for t in spark.catalog.listTables(pattern="ha_*"):
        if t.isTemporary:
            continue
        folder = f"{spark.conf.get('spark.sql.warehouse.dir').removeprefix('file:').replace('//', '/')}/{t.name.lower()}"
        shutil.copytree(folder, f"{folder}.left")
        spark.sql(f"DROP TABLE {t.name}")
        shutil.move(f"{folder}.left", folder)


#: By finding: F5 to F14 failed in every session after a warehouse's first.
AGAIN = ["w01", "w03", "w06", "w07", "w08", "w09", "w10", "w11", "w12", "w13"]


@pytest.mark.parametrize("name", AGAIN)
def test_joins_in_a_later_session(spark, sf, name):
    library.QUERIES[name](spark, sf).count()
    leave_folders(spark)
    test_against_oracle(spark, sf, name)


#: By finding: F17 to F24 took their graph from no table.
READS = ["alternating_trace_example", "bisection_example_0", "bisection_example_7", "brute_force_example", "captured_plan_joins", "dominant_example", "exact_example", "extension_example"]


@pytest.mark.parametrize("name", READS)
def test_examples_read_every_event(spark, sf, name):
    store, none = spark.sparkContext._jsc.sc().statusStore(), spark._jvm.java.util.ArrayList()

    def records():
        stages = store.stageList(none, False, False, getattr(store, "stageList$default$4")(), none)
        return sum(stages.apply(i).inputRecords() for i in range(stages.size()))

    before = records()
    library.QUERIES[name](spark, sf).collect()
    assert records() - before >= spark.read.parquet(f"{sf}/events.parquet").count()
