"""Exact duplicates by an extendible-hash index, with DataFrame functions alone.

Every text has a 64-bit key. A directory of 2^D slots maps the key's leading D bits to a bucket.
It doubles until no slot is overfull; a bucket's depth is the least number of leading bits at
which it holds no more keys than its capacity, so that many slots may share one. Owner tasks take
ranges of whole buckets; there, texts under a key that occurs more than once are compared byte by
byte: equal ones are one entry, unequal ones follow each other in the key's chain. The entries
are written to files in the shared folder, in order of buckets and keys.

A row finds its entry through slot, bucket, key and place in the chain. Only rows whose key may be
repeated look it up: a bitmap of bounded size keeps the others where they are. Copies fold on the
map side first; entries of large groups are laid out several times, so that no task looks up more
than a share of a text that a third of all rows hold.

Null texts count as empty, so all of them and the empty ones form one group. Rows are judged one
by one: rows repeated with the same doc_id and text have equal answers (``drop_copies`` keeps one
of them). A null doc_id loses against any other. Empty tables give no rows; other columns are not
read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import LARGE, KeyFilter, spread_join, whole_text, without_rows, written

#: Keys of a bucket; slots of a directory that is broadcast (24 bytes each), a larger one is joined.
CAPACITY, BROADCAST_SLOTS = 100_000, 1 << 18


def _prefix(key: Column, depth: int) -> Column:
    return F.shiftrightunsigned(key, 64 - depth) if depth else F.lit(0).cast("long")


def slots(keys: DataFrame, capacity: int) -> tuple[DataFrame, int]:
    """(slot, n) of the non-empty slots, n keys each, and D: doubled until none is overfull."""
    depth = (keys.count() // capacity).bit_length()
    while True:
        found = keys.groupBy(_prefix(F.col("key"), depth).alias("slot")).agg(F.count("*").alias("n"))
        if depth == 63 or (found.agg(F.max("n")).first()[0] or 0) <= capacity:
            return found, depth
        depth += 1


def directory(keys: DataFrame, capacity: int = CAPACITY) -> tuple[DataFrame, int]:
    """Entries (slot, depth, bucket, entries) and D, of distinct keys (column key); written.

    Keys under each number of leading bits are summed from the slots; a bucket is a prefix that
    fits while the one that is shorter by a bit does not."""
    found, most = slots(keys, capacity)
    levels = found.withColumn("depth", F.explode(F.sequence(F.lit(0), F.lit(most)))).withColumn("bucket", F.expr(f"shiftright(slot, {most} - depth)"))
    levels = written(levels.groupBy("depth", "bucket").agg(F.sum("n").alias("entries")), "exact-levels")
    over = levels.where(F.col("entries") > capacity).select((F.col("depth") + 1).alias("depth"), "bucket")
    halves = over.withColumn("bucket", F.explode(F.array(F.col("bucket") * 2, F.col("bucket") * 2 + 1)))
    leaves = levels.where((F.col("entries") <= capacity) | (F.col("depth") == most))
    leaves = leaves.where("depth = 0").unionByName(leaves.join(halves, ["depth", "bucket"], "left_semi").select(*leaves.columns))
    first = F.expr(f"shiftleft(bucket, {most} - depth)")
    slot = F.explode(F.sequence(first, first + F.expr(f"shiftleft(1L, {most} - depth)") - 1)).alias("slot")
    return written(leaves.select(slot, "depth", "bucket", "entries"), "exact-directory"), most


class Index:
    """The written index of a table's texts."""

    def __init__(self, docs: DataFrame, capacity: int = CAPACITY):
        rows = self.rows(docs, "doc_id", "text")
        keys = written(rows.groupBy("key").agg(F.count("*").alias("n"), F.max("doc_id").alias("doc_id")), "exact-keys")
        self.slots, self.depth = directory(keys.select("key"), capacity)
        self.broadcast = self.depth < 63 and 1 << self.depth <= BROADCAST_SLOTS
        self.repeated = KeyFilter(keys.where("n > 1").select("key"), "key")
        entries = (
            self.repeated.may(rows)
            .groupBy("key", "text")
            .agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
            .select("key", F.sha2("text", 256).alias("text_sha256"), "keep_id", "group_size")
        )
        # the filter lets some keys through that occur once; those are listed below
        entries = entries.join(keys.where("n > 1").select("key"), "key", "left_semi")
        none = F.lit(None).cast("string").alias("text_sha256")
        single = keys.where("n = 1").select("key", none, F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"))
        chain = Window.partitionBy("key").orderBy("text_sha256")
        entries = entries.withColumn("place", F.row_number().over(chain) - 1).unionByName(single.withColumn("place", F.lit(0)))
        start = F.expr("CASE WHEN depth = 0 THEN 0L ELSE shiftleft(bucket, 64 - depth) END")
        owned = self.placed(entries).withColumn("start", start).repartitionByRange("start", "bucket").sortWithinPartitions("start", "key", "place")
        self.entries = written(owned.select("depth", "bucket", "key", "place", "text_sha256", "keep_id", "group_size"), "exact-index")

    @staticmethod
    def rows(docs: DataFrame, *cols: str) -> DataFrame:
        rows = docs.select("doc_id", whole_text().alias("text"))
        return rows.select(*cols, F.xxhash64("text").alias("key"))

    def placed(self, rows: DataFrame) -> DataFrame:
        """Adds depth and bucket, looked up in the directory by the slot of ``key``."""
        found = self.slots.select(F.col("slot").alias("_slot"), "depth", "bucket")
        return rows.withColumn("_slot", _prefix(F.col("key"), self.depth)).join(F.broadcast(found) if self.broadcast else found, "_slot").drop("_slot")

    def look_up(self, docs: DataFrame) -> DataFrame:
        """doc_id, text_sha256, keep_id, group_size (null where no other row has the text)."""
        rows = self.rows(docs, "doc_id", "text")
        alone = self.repeated.never(rows).select("doc_id", F.sha2("text", 256).alias("text_sha256"))
        rows = self.placed(self.repeated.may(rows)).select("doc_id", "depth", "bucket", "key", F.sha2("text", 256).alias("text_sha256"))
        entries = self.entries.where("group_size > 1").select("depth", "bucket", "key", "text_sha256", "keep_id", "group_size")
        large = entries.where(F.col("group_size") >= LARGE).select("key")
        found = spread_join(rows, entries, ["depth", "bucket", "key", "text_sha256"], large, "doc_id").select("doc_id", "text_sha256", "keep_id", "group_size")
        return found.unionByName(alone, allowMissingColumns=True)


def build_index(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One entry for each different text: depth, bucket, key, place (in the key's chain),
    text_sha256 (null under a key that occurs once), keep_id, group_size."""
    return Index(docs, capacity).entries


def group_copies(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    found = Index(docs, capacity).look_up(docs)
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return found.select(
        "doc_id",
        keep.alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        F.col("doc_id").eqNullSafe(keep).alias("kept"),
        "text_sha256",
    )


def drop_copies(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Of equal texts one row, that of the largest doc_id, with all its columns.

    Rows are named by doc_id and text together, so different texts under one doc_id are judged
    apart; of rows repeated with both, one stays."""
    fates = written(group_copies(docs, capacity).where("group_size > 1").select("doc_id", "text_sha256", "kept"), "exact-fates")
    again = fates.where("kept").groupBy("doc_id", "text_sha256").count().where("count > 1")
    return without_rows(docs, fates.where("not kept"), again)
