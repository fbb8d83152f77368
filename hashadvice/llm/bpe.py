"""Byte-pair encoding and decoding of whole texts, long ones as trees.

Short texts are encoded in place. A text over ``leaf_chars`` is cut into leaves at fixed places;
leaves are encoded by tasks of their own, then the leaves of a text are joined in pairs, level by
level: around each cut a window is encoded anew, from the last settled pre-token border on its
left, growing to the right until one of its borders is a border of the right side too. From there
on both agree exactly, since a pre-token depends only on the text from its border on. A single
pre-token that is itself long is encoded as a tree of halves in the same way on token borders
(see fast_bpe).

Null texts count as empty and have no ids. Rows repeated give as many equal rows. Special-token
strings in a text become their ids, as the library does. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, whole_text
from .fast_bpe import IDS, Encoder, encoder

LEAF_CHARS = 65_536
#: No pre-token border depends on more than so many characters after it.
GUARD = 32


@dataclass
class Span:
    """ids of text[start:end] read alone; marks: pre-token borders, first: their token index."""

    start: int
    end: int
    ids: np.ndarray
    marks: np.ndarray
    first: np.ndarray


def span_of(enc: Encoder, text: str, start: int, end: int) -> Span:
    part = text[start:end]
    words = enc.split(part)
    if words is None:
        e = enc.tokenizer.encode(part, add_special_tokens=False)
        ids = np.array(e.ids, dtype=IDS)
        word = np.array([-1 if w is None else w for w in e.word_ids], dtype=np.int64)
        at = np.array([o[0] for o in e.offsets], dtype=np.int64)
        first = np.flatnonzero(np.r_[True, (word[1:] != word[:-1]) | (word[1:] < 0)]) if len(ids) else np.zeros(0, np.int64)
        return Span(start, end, ids, start + at[first], first)
    found = [enc.known[w] for w in words]
    enc.known.forget()
    sizes = np.fromiter(map(len, found), dtype=np.int64, count=len(found)) // 4
    chars = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ids = np.frombuffer(b"".join(found), dtype=IDS)
    return Span(start, end, ids, start + np.cumsum(chars) - chars, np.cumsum(sizes) - sizes)


def join_spans(enc: Encoder, text: str, left: Span, right: Span, window: int = 64) -> Span:
    i = max(0, int(np.searchsorted(left.marks, left.end - GUARD, "right")) - 1)
    a, kept = (int(left.marks[i]), int(left.first[i])) if len(left.marks) else (left.start, 0)
    while True:
        b = min(right.end, left.end + window)
        mid = span_of(enc, text, a, b)
        if b == right.end:
            tail, cut_mid = None, len(mid.marks)
        else:
            ok = mid.marks[(mid.marks > left.end) & (mid.marks <= b - GUARD)]
            common = ok[np.isin(ok, right.marks)]
            if not len(common):
                window *= 2
                continue
            tail = int(np.searchsorted(right.marks, common[0]))
            cut_mid = int(np.searchsorted(mid.marks, common[0]))
        mid_ids = mid.ids if tail is None else mid.ids[: int(mid.first[cut_mid])]
        parts = [(left.ids[:kept], left.marks[:i], left.first[:i]), (mid_ids, mid.marks[:cut_mid], mid.first[:cut_mid] + kept)]
        if tail is not None:
            lost = int(right.first[tail])
            parts.append((right.ids[lost:], right.marks[tail:], right.first[tail:] - lost + kept + len(mid_ids)))
        return Span(left.start, right.end, *(np.concatenate([p[k] for p in parts]) for k in range(3)))


def join_tree(enc: Encoder, text: str, spans: list[Span]) -> np.ndarray:
    while len(spans) > 1:
        pairs = [join_spans(enc, text, *spans[k : k + 2]) if k + 1 < len(spans) else spans[k] for k in range(0, len(spans), 2)]
        spans = pairs
    return spans[0].ids if spans else np.zeros(0, IDS)


def encode(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", leaf_chars: int = LEAF_CHARS, decoded: bool = False) -> DataFrame:
    """doc_id, ids: the ids of each whole text as little-endian unsigned 32-bit integers.

    decoded: adds ``text``, decoded from the ids by the same worker, as ``decode`` would."""
    rows = docs.select("doc_id", whole_text().alias("text"))
    more = ", text string" if decoded else ""

    def plain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer)
        for b in slices(batches):
            ids = enc.encode_all(b.column("text").to_pylist())
            arrays = {"doc_id": b.column("doc_id"), "ids": pa.array(ids, pa.binary())}
            if decoded:
                arrays["text"] = pa.array(map(enc.decode, ids), pa.string())
            yield pa.RecordBatch.from_pydict(arrays)

    def leaves(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = encoder(tokenizer)
        for b in batches:
            spans = [span_of(enc, t, 0, len(t)) for t in b["leaf"]]
            as_bytes = lambda of, kind: [np.asarray(of(s)).astype(kind).tobytes() for s in spans]
            yield b.assign(ids=as_bytes(lambda s: s.ids, IDS), marks=as_bytes(lambda s: s.marks, "<i8"), first=as_bytes(lambda s: s.first, "<i8"))

    def joined(group: pd.DataFrame) -> pd.DataFrame:
        enc = encoder(tokenizer)
        group = group.sort_values("no")
        spans, at = [], 0
        for r in group.itertuples():
            spans.append(Span(at, at + len(r.leaf), np.frombuffer(r.ids, IDS), at + np.frombuffer(r.marks, "<i8"), np.frombuffer(r.first, "<i8")))
            at += len(r.leaf)
        ids = join_tree(enc, "".join(group["leaf"]), spans).astype(IDS).tobytes()
        out = {"doc_id": [group["doc_id"].iloc[0]] * int(group["copies"].iloc[0]), "ids": ids}
        return pd.DataFrame(out | ({"text": enc.decode(ids)} if decoded else {})).astype({"doc_id": "Int64"})

    id_type = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}"
    short = rows.where(F.char_length("text") <= leaf_chars).mapInArrow(plain, f"{id_type}, ids binary{more}")
    long = (
        rows.where(F.char_length("text") > leaf_chars)
        .groupBy("doc_id", "text")
        .agg(F.count("*").alias("copies"))
        .withColumn("whole", F.sha2("text", 256))
        .withColumn("no", F.explode(F.sequence(F.lit(0), F.expr(f"cast((char_length(text) - 1) div {leaf_chars} as int)"))))
        .withColumn("leaf", F.expr(f"substring(text, no * {leaf_chars} + 1, {leaf_chars})"))
        .drop("text")
        .repartition("whole", "no")
        .mapInPandas(leaves, f"{id_type}, copies long, whole string, no int, leaf string, ids binary, marks binary, first binary")
        .groupBy("doc_id", "whole")
        .applyInPandas(joined, f"{id_type}, ids binary{more}")
    )
    return short.unionByName(long)


def decode(encoded: DataFrame, tokenizer: str = "byte_bpe_50k.json", ids: str = "ids") -> DataFrame:
    """Adds text to rows with ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer)
        for b in slices(batches, ids):
            text = pa.array(map(enc.decode, b.column(ids).to_pylist()), pa.string())
            yield pa.RecordBatch.from_arrays([*b.columns, text], [*b.schema.names, "text"])

    return encoded.mapInArrow(run, f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in encoded.schema)}, text string")
