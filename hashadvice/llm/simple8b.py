"""Token files: Simple-8b words in blocks, written in document order and read back.

A block holds the ids of consecutive documents, about BLOCK_IDS of them: 64-bit words of a 4-bit
selector and 60 bits for as many ids of equal width as fit, the escapes (ids of over ESCAPE_BITS
bits, kept aside with their places; 0 stands in the words), and for every document its length, so
that a reader decodes a block in a few array steps and cuts it. Blocks carry their place within
their part; parts are ranges of doc_id in ascending order. The container is Parquet, so that any
store Spark can write takes it and lost tasks are written again whole.

Null texts count as empty and have the end id alone. Documents with equal doc_id follow each
other in the order of their text; a null doc_id comes first. An empty table gives no blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import shared_dir, slices, whole_text
from .fast_bpe import encoder

#: Fixed values of the coding: ids in a word and bits of each, by selector.
COUNTS = np.array([240, 120, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1])
WIDTHS = np.array([0, 0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60])
ESCAPE_BITS = 20
BLOCK_IDS = 65_536
END_ID = 1


def pack(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words, places of escapes, escaped values) of unsigned 64-bit values."""
    v = np.asarray(values, dtype=np.uint64)
    n = len(v)
    at = np.flatnonzero(v >> np.uint64(ESCAPE_BITS))
    high = v[at]
    v = v.copy()
    v[at] = 0
    if not n:
        return np.zeros(0, np.uint64), at.astype(np.uint32), high
    # ids of up to ESCAPE_BITS bits are exact in float32, whose exponent is their number of bits
    bits = ((v.astype(np.float32).view(np.int32) >> 23) - 126).clip(0).astype(np.uint8)
    most, reach = np.r_[bits, np.zeros(COUNTS[0], np.uint8)], 1  # widest of the next ids, ``reach`` of them; zeros follow the last
    best = np.full(n, len(COUNTS) - 1)
    for s in range(len(COUNTS) - 2, -1, -1):
        while reach < COUNTS[s]:
            more = min(reach, int(COUNTS[s]) - reach)
            most = np.maximum(most[:-more], most[more:])
            reach += more
        best[most[:n] <= WIDTHS[s]] = s
    step, starts, i = COUNTS[best].tolist(), [], 0
    while i < n:
        starts.append(i)
        i += step[i]
    starts = np.array(starts)
    picked = best[starts]
    v = np.r_[v, np.zeros(COUNTS[0], np.uint64)]
    words = picked.astype(np.uint64) << np.uint64(60)
    for s in np.unique(picked):
        if WIDTHS[s]:
            rows = np.flatnonzero(picked == s)
            first, part = starts[rows], words[rows]
            for k in range(COUNTS[s]):
                part |= v[first + k] << np.uint64(k * WIDTHS[s])
            words[rows] = part
    return words, at.astype(np.uint32), high


def unpack(words: np.ndarray, n: int, at: np.ndarray, high: np.ndarray) -> np.ndarray:
    """The n values again."""
    sel = (words >> np.uint64(60)).astype(np.int64)
    ends = np.cumsum(COUNTS[sel])
    out = np.zeros((int(ends[-1]) if len(ends) else 0) + COUNTS[0], np.uint64)
    for s in np.unique(sel):
        if WIDTHS[s]:
            rows = np.flatnonzero(sel == s)
            part = (words[rows][:, None] >> (np.arange(COUNTS[s]) * WIDTHS[s]).astype(np.uint64)) & np.uint64((1 << int(WIDTHS[s])) - 1)
            out[(ends[rows] - COUNTS[s])[:, None] + np.arange(COUNTS[s])] = part
    out = out[:n]
    out[at] = high
    return out


BLOCK = "part int, block int, before long, n_ids long, doc_ids array<long>, lengths array<long>, words binary, escape_at binary, escaped binary"


def write(docs: DataFrame, path: str, tokenizer: str = "word_bpe_49k.json", end_id: int = END_ID, part_mb: int = 64) -> None:
    """Encode all texts and write their blocks below path, in parts of about part_mb of text."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(8, size // (part_mb << 20) + 1)

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part = encoder(tokenizer), TaskContext.get().partitionId()
        before = block = 0
        ids, names, held = [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal before, block, ids, names, held
            words, at, high = pack(np.concatenate(ids))
            row = [part, block, before, held, names, [len(i) for i in ids], words.astype("<u8").tobytes(), at.astype("<u4").tobytes(), high.astype("<u8").tobytes()]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary(), pa.binary(), pa.binary()]
            out = pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(row, kinds, strict=True)], [c.split()[0] for c in BLOCK.split(", ")])
            before, block, ids, names, held = before + held, block + 1, [], [], 0
            return out

        for b in slices(batches):
            for name, found in zip(b.column("doc_id").to_pylist(), enc.encode_all(b.column("text").to_pylist()), strict=True):
                ids.append(np.append(np.frombuffer(found, "<u4"), np.uint32(end_id)))
                names.append(name)
                held += len(ids[-1])
                if held >= BLOCK_IDS:
                    yield flush()
        if ids:
            yield flush()

    ordered = rows.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text")
    ordered.mapInArrow(blocks, BLOCK).write.parquet(path)


def read(spark, path: str) -> DataFrame:
    """doc_id, start (ids of all documents before), ids (little-endian unsigned 32-bit)."""
    rows = spark.read.schema(BLOCK).parquet(path)
    parts = rows.groupBy("part").agg(F.sum("n_ids").alias("n"))
    # one row a part: their number is the input's size over part_mb
    base = parts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("base"))

    def documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "words"):
            for r in b.to_pylist():
                values = unpack(np.frombuffer(r["words"], "<u8"), r["n_ids"], np.frombuffer(r["escape_at"], "<u4"), np.frombuffer(r["escaped"], "<u8")).astype("<u4")
                lengths = np.array(r["lengths"], dtype=np.int64)
                ends = np.cumsum(lengths)
                starts = ends - lengths
                arrays = [
                    pa.array(r["doc_ids"], pa.int64()),
                    pa.array(starts + r["before"] + r["base"], pa.int64()),
                    pa.array([values[s:e].tobytes() for s, e in zip(starts.tolist(), ends.tolist(), strict=True)], pa.binary()),
                ]
                yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "start", "ids"])

    return rows.join(base.hint("broadcast") if parts.count() < 200_000 else base, "part").mapInArrow(documents, "doc_id long, start long, ids binary")


def round_trip(docs: DataFrame, tokenizer: str = "word_bpe_49k.json", end_id: int = END_ID, path: str | None = None) -> DataFrame:
    path = path or shared_dir(docs.sparkSession, "token-file")
    write(docs, path, tokenizer, end_id)
    return read(docs.sparkSession, path)
