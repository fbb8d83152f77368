"""Packing documents into sequences by deficit round-robin over source queues.

A queue is a source; its documents follow each other as read, each with its end id, cut into
units of at most ``length`` tokens. In every round (a window of ``window`` tokens) a queue adds
its share of the window to its deficit and sends units from its head for as long as the deficit
covers them; what is left is carried to the next round, whichever task that is in. So a unit that
ends at token E of its queue leaves in the first round whose credits, shares of a window each,
reach E: a closed form in exact integers, which tasks work out for themselves given the tokens of
their queue before theirs. Only sums by round and queue are put in order to find where a round
begins. A queue is never ahead of its target, and behind it by less than a unit.

Rounds make one stream, which is cut into sequences of ``length``; the last, short one is cut at
powers of two, which need no padding, so no place of any sequence is empty.

Targets are whole weights of sources; a source without one has the weight ``other``. Without
targets a source's weight is its tokens to the power ``temper`` (1: as they are, 0: all alike, so
that 0.5 gives rare sources more). A queue that has ended leaves its room to the others. There is
no bound on the number of sources; one whose share of a window is less than a token waits for as
many rounds as its next unit asks for.

Null texts count as empty and have the end id alone; a null source is a queue of its own. Rows
repeated are packed each. An empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import slices, whole_text, written
from .fast_bpe import encoder

LENGTH, WINDOW, END_ID = 4096, 65_536, 2
IDS = np.dtype("<u4")
ENCODED = "part int, queue string, before long, n long, ids binary"
#: Rows of a table of sums that is broadcast at most; beyond them a shuffled join takes its place.
BROADCAST_ROWS = 100_000
#: The sum that tempered weights are scaled to; rounds of a group whose sums are added at once.
SCALE, GROUP = 1 << 30, 4096


def encode(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Written rows (doc_id and ENCODED): ids, and the tokens of the row's queue before it in its task."""
    queue = F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("")).alias("queue")
    rows = docs.select("doc_id", queue, whole_text().alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part, sent = encoder(tokenizer), TaskContext.get().partitionId(), defaultdict(int)
        end = np.array([end_id], IDS).tobytes()
        for b in slices(batches):
            before, sizes, ids = [], [], []
            for queue, found in zip(b.column("queue").to_pylist(), enc.encode_all(b.column("text").to_pylist()), strict=True):
                before.append(sent[queue])
                ids.append(found + end)
                sizes.append(len(ids[-1]) // 4)
                sent[queue] += sizes[-1]
            arrays = [b.column("doc_id"), pa.array([part] * len(ids), pa.int32()), b.column("queue"), pa.array(before, pa.int64()), pa.array(sizes, pa.int64()), pa.array(ids, pa.binary())]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "part", "queue", "before", "n", "ids"])

    id_type = rows.schema["doc_id"].dataType.simpleString()
    return written(rows.mapInArrow(run, f"doc_id {id_type}, {ENCODED}"), "packing-ids")


def weigh(totals: DataFrame, targets: dict[str | None, int] | None, other: int, temper: float) -> DataFrame:
    """queue, weight (whole, at least 1) of queue, n."""
    if targets is not None:
        weight = F.lit(max(1, other))
        for source, w in targets.items():
            weight = F.when(F.col("queue") == ("" if source is None else f"={source}"), max(1, int(w))).otherwise(weight)
        return totals.select("queue", weight.cast("long").alias("weight"))
    share = F.pow(F.col("n").cast("double"), F.lit(float(temper)))
    all_ = totals.agg(F.sum(share)).first()[0] or 1.0
    return totals.select("queue", F.greatest(F.lit(1).cast("long"), F.round(share / F.lit(all_) * F.lit(float(SCALE))).cast("long")).alias("weight"))


def small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def with_rounds(rows: DataFrame, window: int, length: int, weights: int) -> DataFrame:
    """A row for each unit: start and take (in its document), begin (in its queue) and round."""
    rows = rows.withColumn("start", F.explode(F.expr(f"sequence(0L, n - 1, {length}L)"))).withColumn("take", F.least(F.col("n") - F.col("start"), F.lit(length).cast("long")))
    rows = rows.withColumn("begin", F.col("base") + F.col("before") + F.col("start"))
    big = f"cast(weight as decimal(20,0)) * {window}"
    return rows.withColumn("round", F.expr(f"(cast(begin + take as decimal(20,0)) * {weights} + {big} - 1) div ({big}) - 1"))


def begins(sums: DataFrame) -> DataFrame:
    """round, queue, first, at: where in the stream the queue's units of a round begin.

    Sums of groups of rounds are added first: a row for GROUP windows of tokens."""
    groups = sums.groupBy((F.expr(f"round div {GROUP}")).alias("g")).agg(F.sum("n").alias("n"))
    groups = groups.select("g", (F.sum("n").over(Window.orderBy("g")) - F.col("n")).alias("before_group"))
    inner = Window.partitionBy("g").orderBy("round", "queue").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = sums.withColumn("g", F.expr(f"round div {GROUP}")).withColumn("upto", F.sum("n").over(inner))
    return rows.join(groups, "g").select("round", "queue", "first", (F.col("before_group") + F.col("upto") - F.col("n")).alias("at"))


def cuts(total: int, length: int) -> list[int]:
    """Where sequences begin from the last whole one's end on: the rest is cut at powers of two."""
    at, rest = total // length * length, total % length
    out = [at]
    for bit in reversed(range(length.bit_length())):
        if rest >> bit & 1:
            at += 1 << bit
            out.append(at)
    return out


def in_sequences(units: DataFrame, total: int, length: int) -> DataFrame:
    """Cuts units (start, take, place in the stream) into pieces: start, length, sequence_id, offset."""
    tail = cuts(total, length)
    edges = F.array(*(F.lit(c).cast("long") for c in tail))
    end = F.col("place") + F.col("take")
    next_ = F.expr(f"(place div {length} + 1) * {length}L")
    inner = F.filter(F.concat(F.array(F.when(next_ < tail[0], next_)), edges), lambda c: c.isNotNull() & (c > F.col("place")) & (c < end))
    bounds = F.concat(F.array("place"), inner, F.array(end))
    pieces = F.transform(F.sequence(F.lit(1), F.size(bounds) - 1), lambda i: F.struct(F.element_at(bounds, i).alias("a"), F.element_at(bounds, i + 1).alias("b")))
    rows = units.withColumn("p", F.explode(pieces))
    a = F.col("p.a")
    in_tail = F.size(F.filter(edges, lambda c: c <= a)) - 1  # number of the short sequence
    whole = a < tail[0]
    sequence = F.when(whole, F.expr(f"p.a div {length}")).otherwise(F.lit(tail[0] // length) + in_tail)
    offset = F.when(whole, a % length).otherwise(a - F.element_at(edges, F.greatest(in_tail + 1, F.lit(1))))
    return rows.select("*", (F.col("start") + a - F.col("place")).alias("from"), (F.col("p.b") - a).alias("length"), sequence.cast("long").alias("sequence_id"), offset.cast("long").alias("offset"))


def pack(
    docs: DataFrame,
    tokenizer: str = "word_bpe_49k.json",
    length: int = LENGTH,
    window: int = WINDOW,
    targets: dict[str | None, int] | None = None,
    other: int = 1,
    temper: float = 0.5,
    end_id: int = END_ID,
) -> DataFrame:
    """One row per piece: doc_id, start, length, ids, doc_tokens, sequence_id, offset, source, round."""
    coded = encode(docs, tokenizer, end_id)
    sums = coded.groupBy("part", "queue").agg(F.sum("n").alias("n"))
    base = written(sums.withColumn("base", F.sum("n").over(Window.partitionBy("queue").orderBy("part")) - F.col("n")), "packing-base")
    totals = base.groupBy("queue").agg(F.sum("n").alias("n"))
    weight = written(weigh(totals, targets, other, temper), "packing-weights")
    weights, total = weight.agg(F.sum("weight")).first()[0] or 1, totals.agg(F.sum("n")).first()[0] or 0
    base = small(base.join(weight, "queue").select("part", "queue", "base", "weight"))

    def units(*cols: str) -> DataFrame:
        return with_rounds(coded.select("doc_id", "part", "queue", "before", "n", *cols).join(base, ["part", "queue"]), window, length, weights)

    by_round = units().groupBy("round", "queue").agg(F.sum("take").alias("n"), F.min("begin").alias("first"))
    at = small(written(begins(by_round), "packing-rounds"))
    placed = units("ids").join(at, ["round", "queue"]).withColumn("place", F.col("at") + F.col("begin") - F.col("first"))
    ids = F.expr("substring(ids, cast(4 * from + 1 as int), cast(4 * length as int))")
    return in_sequences(placed, total, length).select(
        "doc_id", F.col("from").alias("start"), "length", ids.alias("ids"), F.col("n").alias("doc_tokens"), "sequence_id", "offset", source_of(F.col("queue")).alias("source"), "round"
    )


def source_of(queue: Column) -> Column:
    return F.when(queue != "", F.expr("substring(queue, 2)"))
