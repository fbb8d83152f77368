"""Nearest neighbours by inner product: a neighbour graph built by NN-descent, searched greedily.

Equal vectors are one node of the graph. First neighbours come from a few random projections: the
rows are ordered by the signs of some projections and the value of one more, cut into blocks of
equal size, and compared within them. Then, in rounds, every node brings its neighbours and those
it is a neighbour of together, and any two of them that are nearer than what they had adopt each
other; the joins of a round are Spark joins. A query starts from its own node and, step by step,
asks the neighbours of the nearest nodes found so far, keeping the ``beam`` nearest. Scores are
inner products of the original vectors in double precision.

The result is approximate, as the method is; every row is in the graph. ``exact`` compares the
queries with all rows in blocks instead, and ``recall`` measures one against the other.

Vectors that are null, zero, not finite somewhere or hold nulls take no part, nor do those of
another dimension than the most frequent (the smaller of two). Of rows repeated with one vec_id
the largest vector counts. Ties go to the smaller vec_id. Other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import LARGE, spread_join, tidy, written

K, REVERSE, EACH, ROUNDS, BEAM, HOPS = 32, 24, 8, 4, 160, 4
TABLES, BLOCK = 16, 512
F16, F32, F64 = np.dtype("<f2"), np.dtype("<f4"), np.dtype("<f8")


def vectors(rows: DataFrame) -> DataFrame:
    """vec_id, v (doubles) of the rows that take part."""
    v = F.col("embedding").cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf")))
    usable = rows.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where(
        "vec_id is not null and v is not null and size(v) > 0"
    )
    usable = usable.where(~F.exists("v", bad) & F.exists("v", lambda x: x != 0))
    usable = usable.groupBy("vec_id").agg(F.max("v").alias("v"))
    common = usable.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return usable.where(F.size("v") == (common["d"] if common else 0))


def stack(column: pa.Array, kind: np.dtype) -> np.ndarray:
    """A matrix of a column of equally long binary rows."""
    buffers = [np.frombuffer(x.as_buffer(), kind) for x in column]
    return np.stack(buffers) if buffers else np.zeros((0, 0), kind)


def short(v: np.ndarray) -> bytes:
    """A vector for the search: its largest component, and half-precision shares of that.

    Vectors come with the table's largest component between 1 and 2, so that nothing overflows in
    single precision; what vanishes there is smaller than it by 38 digits."""
    scale = np.abs(v).max() or 1.0
    return np.array([scale], F64).tobytes() + (v / scale).astype(F16).tobytes()


def unshort(column: pa.Array) -> np.ndarray:
    raw = stack(column, np.dtype("u1"))
    if not raw.size:
        return np.zeros((0, 0), F32)
    return np.ascontiguousarray(raw[:, 8:]).view(F16).astype(F32) * np.ascontiguousarray(raw[:, :8]).view(F64).astype(F32)


def as_binary(df: DataFrame) -> DataFrame:
    """id, v (bytes of doubles), vec (short form) of id, v."""
    largest = df.agg(F.max(F.array_max(F.transform("v", F.abs)))).first()[0] or 1.0
    down = 1 - math.frexp(largest)[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            m = [np.array(x.values, F64) for x in b.column("v")]
            yield pa.RecordBatch.from_pydict({"id": b.column("id"), "v": pa.array([x.tobytes() for x in m], pa.binary()), "vec": pa.array([short(np.ldexp(x, down)) for x in m], pa.binary())})

    return df.mapInArrow(run, "id long, v binary, vec binary")


def top(edges: DataFrame, k: int) -> DataFrame:
    """The k nearest b of each a; what each task holds is cut before it moves."""
    best = Window.partitionBy("a").orderBy(F.desc("sim"), "b")
    return edges.withColumn("_n", F.row_number().over(best)).where(F.col("_n") <= k).drop("_n")


def first_edges(nodes: DataFrame, k: int, tables: int = TABLES, planes: int | None = None, block: int = BLOCK) -> DataFrame:
    """a, b, sim of near nodes within blocks of similar projections; as many signs as give about one block each."""
    planes = max(2, min(16, round(math.log2(max(1, nodes.count()) / block)))) if planes is None else planes

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            m = unshort(b.column("vec"))
            m = m / np.linalg.norm(m, axis=1, keepdims=True)
            for t in range(tables):
                p = m @ np.random.default_rng(t).standard_normal((m.shape[1], planes + 1), dtype=F32)
                key = ((p[:, :planes] > 0) << np.arange(planes)).sum(axis=1)
                cols = {"t": pa.array(np.full(len(m), t), pa.int32()), "key": pa.array(key, pa.int32()), "p": pa.array(p[:, planes].astype(F64)), "id": b.column("id"), "vec": b.column("vec")}
                yield pa.RecordBatch.from_pydict(cols)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def near(part: pa.Table) -> pa.RecordBatch:
            ids, m = part.column("id").to_numpy(), unshort(part.column("vec").combine_chunks())
            s = m @ m.T
            s[ids[:, None] == ids] = -np.inf  # a block may hold the end of one table and the start of the next
            n = min(k, len(ids) - 1)
            at = np.argpartition(-s, n - 1, axis=1)[:, :n].ravel() if n else np.zeros(0, np.int64)
            rows = np.repeat(np.arange(len(ids)), n)
            good = np.isfinite(s[rows, at])
            rows, at = rows[good], at[good]
            return pa.RecordBatch.from_pydict({"a": pa.array(ids[rows]), "b": pa.array(ids[at]), "sim": pa.array(s[rows, at], pa.float32())})

        for b in batches:
            held.append(b)
            while sum(x.num_rows for x in held) >= 2 * block:
                all_ = pa.Table.from_batches(held)
                yield near(all_.slice(0, block))
                held = all_.slice(block).to_batches()
        if held and sum(x.num_rows for x in held):
            yield near(pa.Table.from_batches(held))

    dealt = nodes.select("id", "vec").mapInArrow(project, "t int, key int, p double, id long, vec binary")
    ordered = dealt.repartitionByRange("t", "key", "p").sortWithinPartitions("t", "key", "p", "id")
    return top(ordered.mapInArrow(compare, "a long, b long, sim float").dropDuplicates(["a", "b"]), k)


def descend(nodes: DataFrame, edges: DataFrame, k: int, reverse: int, each: int = EACH) -> DataFrame:
    """One round: the edges after all neighbours of a node have met each other."""
    back = top(edges.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim"), reverse)
    worst = edges.groupBy("a").agg(F.min("sim").alias("worst"), F.count("*").alias("n"))
    worst = worst.select(F.col("a").alias("id"), F.when(F.col("n") < k, F.lit(float("-inf"))).otherwise(F.col("worst")).cast("float").alias("worst"))
    guests = nodes.select("id", "vec").join(worst, "id", "left").withColumn("worst", F.coalesce("worst", F.lit(float("-inf")).cast("float")))
    around = edges.select("a", "b").unionByName(back.select("a", "b")).distinct()
    met = around.join(guests.withColumnRenamed("id", "b"), "b").groupBy("a").agg(F.collect_list(F.struct("b", "vec", "worst")).alias("guests"))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                lists = b.column("guests").slice(at, 256)
                sizes = np.diff(lists.offsets.to_numpy())
                flat = lists.flatten()
                if not len(flat):
                    continue
                ids, worst = flat.field("b").to_numpy(), flat.field("worst").to_numpy(zero_copy_only=False)
                m = unshort(flat.field("vec"))
                wide = int(sizes.max())
                row, col = np.repeat(np.arange(len(sizes)), sizes), np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
                cube = np.zeros((len(sizes), wide, m.shape[1]), F32)
                cube[row, col] = m
                who = np.full((len(sizes), wide), -1, np.int64)
                who[row, col] = ids
                bar = np.full((len(sizes), wide), np.inf, F32)
                bar[row, col] = worst
                s = cube @ cube.transpose(0, 2, 1)
                s[:, np.arange(wide), np.arange(wide)] = -np.inf
                s = np.where(who[:, None, :] < 0, -np.inf, s)
                n = min(each, wide)
                pick = np.argpartition(-s, n - 1, axis=2)[:, :, :n]
                got = np.take_along_axis(s, pick, axis=2)
                ok = (got > bar[:, :, None]) & np.isfinite(got)
                r, a, _ = np.nonzero(ok)
                yield pa.RecordBatch.from_pydict({"a": pa.array(who[r, a]), "b": pa.array(who[r, pick[ok]]), "sim": pa.array(got[ok], pa.float32())})

    offers = met.select("guests").mapInArrow(meet, "a long, b long, sim float")
    return top(edges.unionByName(offers).dropDuplicates(["a", "b"]), k)


def build(nodes: DataFrame, k: int = K, reverse: int = REVERSE, rounds: int = ROUNDS) -> DataFrame:
    """The neighbour graph of nodes (id, v, vec) as written edges a, b, sim."""
    edges = written(first_edges(nodes, k), "nn-edges")
    for _ in range(rounds):
        edges = written(descend(nodes, edges, k, reverse), "nn-edges")
        tidy(edges.sparkSession)
    return edges


def scored(pairs: DataFrame, queries: DataFrame, nodes: DataFrame, vec: str = "vec") -> DataFrame:
    """q, c, sim: inner products of pairs (q, c) of nodes, of their short forms or, with ``v``, exact."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (lambda x: stack(x, F64)) if vec == "v" else unshort
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                sims = np.einsum("ij,ij->i", rows(part.column("qv")), rows(part.column("cv"))).astype(F64)
                yield pa.RecordBatch.from_pydict({"q": part.column("q"), "c": part.column("c"), "sim": pa.array(sims)})

    with_c = pairs.join(nodes.select(F.col("id").alias("c"), F.col(vec).alias("cv")), "c")
    return with_c.join(queries.select(F.col("id").alias("q"), F.col(vec).alias("qv")), "q").select("q", "c", "qv", "cv").mapInArrow(run, "q long, c long, sim double")


def search(queries: DataFrame, nodes: DataFrame, edges: DataFrame, beam: int = BEAM, hops: int = HOPS) -> DataFrame:
    """q, c, sim: the beam nearest nodes that a greedy search from each query's own node finds."""
    own = queries.select(F.col("id").alias("q"), F.col("id").alias("c"))
    start = own.unionByName(queries.select(F.col("id").alias("a")).join(edges, "a").select(F.col("a").alias("q"), F.col("b").alias("c")))
    found = written(scored(start, queries, nodes).withColumn("asked", F.col("q") == F.col("c")), "nn-found")
    order = Window.partitionBy("q").orderBy(F.desc("sim"), "c")
    for _ in range(hops):
        ask = found.where(~F.col("asked")).select("q", F.col("c").alias("a"))
        new = ask.join(edges.select("a", "b"), "a").select("q", F.col("b").alias("c")).distinct().join(found.select("q", "c"), ["q", "c"], "left_anti")
        new = scored(new, queries, nodes).withColumn("asked", F.lit(False))
        found = found.withColumn("asked", F.lit(True)).unionByName(new).withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= beam).drop("_n")
        found = written(found, "nn-found")
        tidy(found.sparkSession)
    return scored(found.select("q", "c"), queries, nodes, "v")


def ranked(found: DataFrame, members: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score: nodes unfolded to rows, the query's own row left out.

    members: node, vec_id; queries: q (node), query_id. The first k + 1 nodes of a query's node hold
    its first k + 1 rows, and these are all that its queries meet."""
    nearest_ = Window.partitionBy("q").orderBy(F.desc("sim"), "c")
    found = found.withColumn("_n", F.row_number().over(nearest_)).where(F.col("_n") <= k + 1).drop("_n")
    few = Window.partitionBy("node").orderBy("vec_id")
    few = members.withColumn("_n", F.row_number().over(few)).where(F.col("_n") <= k + 1).select(F.col("node").alias("c"), "vec_id")
    first = Window.partitionBy("q").orderBy(F.desc("sim"), "vec_id")
    rows = found.join(few, "c").withColumn("_n", F.row_number().over(first)).where(F.col("_n") <= k + 1).select("q", "vec_id", "sim")
    large = queries.groupBy("q").count().where(F.col("count") >= LARGE).select("q")
    rows = spread_join(queries, rows, ["q"], large, "query_id").where("vec_id != query_id")
    order = Window.partitionBy("query_id").orderBy(F.desc("sim"), "vec_id")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", F.col("sim").alias("score"))


def prepare(rows: DataFrame, every: int) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """nodes (id, v, vec), members (node, vec_id), queries (q, query_id), query nodes."""
    members = written(vectors(rows), "nn-vectors")
    nodes = members.groupBy("v").agg(F.min("vec_id").alias("id"), F.count("*").alias("n"))
    nodes = written(nodes, "nn-nodes")
    folded = nodes.where("n > 1").select("v", F.col("id").alias("node"))
    members = written(members.join(folded, "v", "left").select(F.coalesce("node", "vec_id").alias("node"), "vec_id"), "nn-members")
    nodes = written(as_binary(nodes.select("id", "v")), "nn-binary")
    queries = members.where(F.col("vec_id") % every == 0).select(F.col("node").alias("q"), F.col("vec_id").alias("query_id"))
    return nodes, members, queries, nodes.join(queries.select(F.col("q").alias("id")).distinct(), "id", "left_semi")


def nearest(rows: DataFrame, k: int = 20, every: int = 20) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest rows found for each row whose vec_id ``every`` divides."""
    nodes, members, queries, asked = prepare(rows, every)
    edges = build(nodes, max(K, k + 2))
    return ranked(search(asked, nodes, edges, max(BEAM, 2 * k)), members, queries, k)


def exact(rows: DataFrame, k: int = 20, every: int = 20, block: int = 4096) -> DataFrame:
    """As ``nearest``, by comparing the queries with all nodes: a block of queries at a time is
    broadcast, and every task keeps the nearest of its nodes."""
    nodes, members, queries, asked = prepare(rows, every)
    spark, best = rows.sparkSession, None

    def compare(batch: list) -> DataFrame:
        held = spark.sparkContext.broadcast((np.array([r["id"] for r in batch]), np.stack([np.frombuffer(bytes(r["v"]), F64) for r in batch])))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, q = held.value
            sims, who = np.zeros((len(ids), 0)), np.zeros((len(ids), 0), np.int64)
            for b in batches:
                for at in range(0, b.num_rows, 1024):
                    part = b.slice(at, 1024)
                    c = part.column("id").to_numpy()
                    sims = np.concatenate([sims, q @ stack(part.column("v"), F64).T], axis=1)
                    who = np.concatenate([who, np.broadcast_to(c, (len(ids), len(c)))], axis=1)
                    order = np.lexsort((who, -sims), axis=1)[:, : 2 * k]
                    sims, who = np.take_along_axis(sims, order, 1), np.take_along_axis(who, order, 1)
            if who.size:
                yield pa.RecordBatch.from_pydict({"a": pa.array(np.repeat(ids, who.shape[1])), "b": pa.array(who.ravel()), "sim": pa.array(sims.ravel())})

        return written(top(nodes.select("id", "v").mapInArrow(run, "a long, b long, sim double"), 2 * k), "nn-exact")

    batch: list = []
    for r in asked.select("id", "v").toLocalIterator():
        batch.append(r)
        if len(batch) == block:
            best, batch = compare(batch) if best is None else best.unionByName(compare(batch)), []
    if batch or best is None:
        last = compare(batch) if batch else spark.createDataFrame([], "a long, b long, sim double")
        best = last if best is None else best.unionByName(last)
    pairs = best.select(F.col("a").alias("q"), F.col("b").alias("c"))
    return ranked(scored(pairs, asked, nodes, "v"), members, queries, k)


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: the share of the true neighbours that were found."""
    return truth.select("query_id", "vec_id").join(found.select("query_id", "vec_id", F.lit(1).alias("hit")), ["query_id", "vec_id"], "left").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
