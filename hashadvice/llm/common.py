"""What the operators share: shared folders, written cuts of lineage, bounded key filters."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
import zlib
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

REPO = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package, wherever the driver was started."""
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if REPO not in paths:
        env["PYTHONPATH"] = os.pathsep.join([*paths, REPO])


def lasting_dir(spark: SparkSession, name: str) -> str:
    """A folder below spark.checkpoint.dir that later runs find again; a temporary one on a local
    master where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = f"file://{tempfile.gettempdir()}/hashadvice-shared"
    return f"{base.rstrip('/')}/hashadvice/{name}"


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new folder below spark.checkpoint.dir."""
    return lasting_dir(spark, f"{name}-{uuid.uuid4().hex[:12]}")


def written(df: DataFrame, name: str, by: tuple[str, ...] = ()) -> DataFrame:
    """Write ``df`` to the shared folder and read it again, which cuts its lineage."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    out = df.write
    (out.partitionBy(*by) if by else out).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete a table of ``written`` that later written tables have replaced."""
    jvm = df.sparkSession._jvm
    conf = df.sparkSession._jsc.hadoopConfiguration()
    for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(jvm.java.net.URI(folder))
        path.getFileSystem(conf).delete(path, True)


def tidy(spark: SparkSession) -> None:
    """Let go of shuffle files of plans that a written table has replaced."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", size: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """The rows in parts of about ``size`` bytes of one column, so that little is held at a time."""
    for b in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False))
        at = 0
        while at < b.num_rows:
            before = int(ends[at - 1]) if at else 0
            end = max(at + 1, int(np.searchsorted(ends, before + size, "right")))
            yield b.slice(at, end - at)
            at = end


#: Rows of one Arrow batch where rows hold whole texts, on both sides of the pipe to a worker.
BATCH_ROWS = 1000


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """What is planned meanwhile sends its rows to Python BATCH_ROWS at a time, or fewer if so set."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(min(int(before), BATCH_ROWS) if int(before) > 0 else BATCH_ROWS))
    try:
        yield
    finally:
        spark.conf.set(key, before)


#: What operators keep in this worker process from task to task, by the name of what it is for.
_kept: dict[str, dict] = {}


def kept(name: str) -> dict:
    """A dict that lasts in a worker process until a lean task for something else starts there."""
    return _kept.setdefault(name, {})


def give_back() -> None:
    """Return free memory to the system; the allocators would hold it for later tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError, TypeError):  # another C library
        pass


def only_keep(name: str) -> None:
    """What is kept in this process for anything but ``name`` goes."""
    others = [held for other, held in _kept.items() if other != name and held]
    for held in others:
        held.clear()
    if others:
        gc.collect()
        give_back()


def lean(name: str, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """``run`` in a worker process that other operators use in turn: what they keep goes before it,
    and memory that it has freed goes back to the system after it."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only_keep(name)
        yield from run(batches)
        give_back()

    return task


def lean_group(name: str, run: Callable[[pd.DataFrame], pd.DataFrame]):
    """The same for a function of groups."""

    def task(group: pd.DataFrame) -> pd.DataFrame:
        only_keep(name)
        out = run(group)
        give_back()
        return out

    return task


def whole_text(text: str = "text") -> Column:
    return F.coalesce(F.col(text), F.lit(""))


#: Bits of a key filter: eight for each key, within these bounds. The most is 16 MB, whatever the data;
#: beyond 2^24 keys more rows pass than must, which costs a shuffle of them and changes no result.
LEAST_BITS, MOST_BITS = 15, 27


class KeyFilter:
    """A broadcast bitmap of hashed keys: what it rejects is surely not among them."""

    def __init__(self, keys: DataFrame, *cols: str):
        self.cols = cols
        self.bits = min(MOST_BITS, max(LEAST_BITS, (8 * keys.count()).bit_length()))
        slot = self._slot()
        self.table = written(
            keys.groupBy(F.bitmap_bucket_number(slot).alias("_word")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(slot)).alias("_bits")), "key-filter"
        )

    def _slot(self) -> Column:
        return F.pmod(F.xxhash64(*self.cols), F.lit(1 << self.bits))

    def _hit(self, df: DataFrame) -> DataFrame:
        slot = self._slot()
        at = df.withColumn("_word", F.bitmap_bucket_number(slot)).withColumn("_at", F.bitmap_bit_position(slot))
        byte = F.conv(F.hex(F.substring(F.col("_bits"), (F.col("_at") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
        bit = F.call_function("shiftright", byte, F.pmod("_at", F.lit(8)).cast("int")).bitwiseAND(1)
        return at.join(F.broadcast(self.table), "_word", "left").withColumn("_hit", F.coalesce(bit == 1, F.lit(False)))

    def may(self, df: DataFrame) -> DataFrame:
        """Rows whose key may be among the keys: none is missed, some may be too many."""
        return self._hit(df).where("_hit").select(*df.columns)

    def never(self, df: DataFrame) -> DataFrame:
        """The other rows: they never reach a shuffle."""
        return self._hit(df).where("not _hit").select(*df.columns)


def key_filter(keys: DataFrame, key: str) -> KeyFilter:
    return KeyFilter(keys, key)


def maybe_in(df: DataFrame, key: str, keys: KeyFilter) -> DataFrame:
    """Rows of ``df`` whose key may be in the filter."""
    return keys.may(df)


#: Rows of a key from which its entry is laid out SALTS times.
LARGE, SALTS = 4096, 32


def spread_join(rows: DataFrame, entries: DataFrame, on: list[str], large: DataFrame, by: str) -> DataFrame:
    """Left join on ``on`` in which entries of the keys in ``large`` (its one column is among ``on``)
    are laid out SALTS times and their rows dealt over them by the hash of column ``by``."""
    if large.isEmpty():
        return rows.join(entries, on, "left")
    f = KeyFilter(large.distinct(), *large.columns)
    zero = F.lit(0)
    rows = f.may(rows).withColumn("_salt", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int")).unionByName(f.never(rows).withColumn("_salt", zero))
    entries = f.may(entries).withColumn("_salt", F.explode(F.sequence(zero, F.lit(SALTS - 1)))).unionByName(f.never(entries).withColumn("_salt", zero))
    return rows.join(entries, [*on, "_salt"], "left").drop("_salt")


def text_sha(text: str = "text") -> Column:
    return F.sha2(whole_text(text), 256)


def without_rows(docs: DataFrame, lost: DataFrame, again: DataFrame) -> DataFrame:
    """The documents less the rows of ``lost``; of rows repeated in ``again`` one stays.

    Both name rows by (doc_id, text_sha256), null doc_ids included. Of rows that differ in other
    columns only, the one whose columns have the smallest hash stays. Rows that neither table can
    name stay where they are."""
    cols = docs.columns
    name = lambda df: df.select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha")).distinct()
    rows = docs.select(F.struct(*cols).alias("_row"), F.col("doc_id").alias("_id"), text_sha().alias("_sha"))
    same = lambda a, b: a["_id"].eqNullSafe(b["_id"]) & (a["_sha"] == b["_sha"])
    lost, again = name(lost), name(again)
    if not lost.isEmpty():
        f = KeyFilter(lost, "_id", "_sha")
        near = f.may(rows)
        rows = f.never(rows).unionByName(near.join(lost, same(near, lost), "left_anti"))
    if not again.isEmpty():
        f = KeyFilter(again, "_id", "_sha")
        one = f.may(rows).groupBy("_id", "_sha", F.sha2(F.to_json("_row"), 256).alias("_h")).agg(F.first("_row").alias("_row"), F.count("*").alias("_n"))
        first = one.groupBy("_id", "_sha").agg(F.min("_h").alias("_h")).withColumnsRenamed({"_id": "_i", "_sha": "_s"})
        named = again.withColumnsRenamed({"_id": "_i2", "_sha": "_s2"}).withColumn("_again", F.lit(True))
        one = one.join(first, one["_id"].eqNullSafe(first["_i"]) & (one["_sha"] == first["_s"]) & (one["_h"] == first["_h"]), "left").withColumn("_first", F.col("_s").isNotNull())
        one = one.select(one["_id"], one["_sha"], "_row", "_n", "_first").join(named, F.col("_id").eqNullSafe(F.col("_i2")) & (F.col("_sha") == F.col("_s2")), "left")
        times = F.when(F.col("_again"), F.col("_first").cast("int")).otherwise(F.col("_n").cast("int"))
        one = one.where(times > 0).select(F.explode(F.array_repeat("_row", times)).alias("_row"))
        rows = f.never(rows).select("_row").unionByName(one)
    return rows.select(*(F.col("_row")[c].alias(c) for c in cols))


#: Counters in one row of a table that tasks fill together.
ROW = 1 << 14


def _packed(part: np.ndarray) -> bytes:
    """Compressed in the smallest type that holds all of them, which the first byte names."""
    kind = np.dtype(np.int64) if part.min() < 0 or part.max() >> 32 else np.min_scalar_type(part.max())
    return kind.char.encode() + zlib.compress(part.astype(kind).tobytes(), 1)


def _unpacked(counts: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(memoryview(counts)[1:]), chr(counts[0]))


def counter_rows(counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    """A task's counters, as (row, counts) for ``counter_table``."""
    counts = counts.astype(np.int64)
    for i in range(0, len(counts), ROW):
        part = counts[i : i + ROW]
        if part.any():
            yield pa.RecordBatch.from_pydict({"row": pa.array([i // ROW], pa.int32()), "counts": pa.array([_packed(part)], pa.binary())})


COUNTER_ROWS = "row int, counts binary"


def counter_table(parts: DataFrame, size: int) -> np.ndarray:
    """The sum of all tasks' counters: ``size`` numbers, whatever the data, on the driver.

    Tasks' rows are added in two levels, so none meets more than a share of them."""

    def total(group: pd.DataFrame) -> pd.DataFrame:
        parts = map(_unpacked, group["counts"])
        out = next(parts).astype(np.int64)
        for part in parts:
            out += part
        return pd.DataFrame({"row": group["row"].iloc[:1], "counts": [_packed(out)]})

    parts = parts.withColumn("part", F.pmod(F.spark_partition_id(), F.lit(64)))
    parts = parts.groupBy("row", "part").applyInPandas(total, COUNTER_ROWS)
    out = np.zeros(size, np.int64)
    for r in parts.groupBy("row").applyInPandas(total, COUNTER_ROWS).toLocalIterator():
        got = _unpacked(bytes(r["counts"]))
        out[r["row"] * ROW : r["row"] * ROW + len(got)] = got
    return out
