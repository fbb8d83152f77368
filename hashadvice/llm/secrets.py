"""Secret scans by an incremental ledger of blobs.

Every text is a blob named by its SHA-256. The ledger, a folder that outlives runs, holds for each
blob and version of the rules what was found. A run looks up which blobs have no entry for its
version, scans one copy of each, appends the findings, and joins the ledger back to all documents
(paths). Copies, and texts of earlier runs, are never scanned again; a change of rules changes the
version. A run's entries appear as a whole or, if it fails, not at all; runs that race may both
append an entry for a blob: they are equal, and reading takes one.

Texts that are new and occur once are scanned where they are. Only texts with copies move, folded
to one for each blob on the map side first. Only documents of blobs with findings meet the ledger.
A fast linear-time test of a whole batch finds the few texts on which the rules run one by one;
the rules too take time in proportion to a text's length.

Null texts count as empty; they and empty ones have no findings. Rows repeated have equal
findings. Places are code points, ends exclusive. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import itertools
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LARGE, KeyFilter, lasting_dir, slices, spread_join, text_sha, whole_text, written

#: Fixed values: (kind, pattern, letters in either case, group whose length counts, least length).
RULES = (
    ("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", True, 2, 6),
    ("access", r"AKIA[A-Z0-9]+", False, 0, 20),
    ("hex", r"[0-9a-f]+", False, 0, 24),
    ("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", False, 0, 1),
    # three parts of 8 or more characters, the first two after eyJ: _tokens looks for them in whole runs
    ("jwt", r"[A-Za-z0-9_.-]+", False, 0, 1),
    ("forge", r"gh[pousr]_[A-Za-z0-9]{36,}", False, 0, 1),
    ("chat", r"xox[abprs]-[A-Za-z0-9-]{20,}", False, 0, 1),
)
BASE = ("assign", "access", "hex")
#: Linear-time test that no text with a finding fails; it may pass others.
HINT = (
    r"""(?i:(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]{6})"""
    r"|AKIA[A-Z0-9]{16}|[0-9a-f]{24}|-----BEGIN |eyJ[A-Za-z0-9_-]{8}|gh[pousr]_[A-Za-z0-9]{36}|xox[abprs]-"
)
SPAN = "struct<kind:string,start:int,end:int>"
ENTRY = f"blob string, rules string, spans array<{SPAN}>, cover array<{SPAN}>"


@dataclass(frozen=True)
class RuleSet:
    rules: tuple = RULES

    @property
    def version(self) -> str:
        return hashlib.sha256(repr(self.rules).encode()).hexdigest()[:16]

    def compiled(self) -> list[tuple[str, re.Pattern, int, int]]:
        out = []
        for kind, pattern, either, group, least in self.rules:
            if kind == "hex":  # runs of the class: those that are long enough start at once
                pattern = f"[0-9a-f]{{{least},}}"
            out.append((kind, re.compile(pattern, re.ASCII | re.IGNORECASE if either else re.ASCII), group, least))
        return out


def _tokens(chain: str, at: int) -> Iterator[tuple[int, int]]:
    """(start, end) of web tokens in a chain of dotted parts that starts at ``at``, left to right."""
    parts = chain.split(".")
    ends = list(itertools.accumulate(len(p) + 1 for p in parts))
    i = 0
    while i + 2 < len(parts):
        head = parts[i].find("eyJ")
        if 0 <= head <= len(parts[i]) - 11 and parts[i + 1].startswith("eyJ") and len(parts[i + 1]) >= 11 and len(parts[i + 2]) >= 8:
            yield at + ends[i] - 1 - len(parts[i]) + head, at + ends[i + 2] - 1
            i += 3
        else:
            i += 1


def find(text: str, compiled: list[tuple[str, re.Pattern, int, int]]) -> list[tuple[str, int, int]]:
    """All spans, by start, then in the rules' order."""
    found = []
    for order, (kind, pattern, group, least) in enumerate(compiled):
        if kind == "jwt":
            found += [(start, order, kind, end) for m in pattern.finditer(text) for start, end in _tokens(m[0], m.start())]
        else:
            found += [(m.start(), order, kind, m.end()) for m in pattern.finditer(text) if len(m[group]) >= least]
    return [(kind, start, end) for start, _, kind, end in sorted(found)]


def merged(spans: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans that overlap or touch, as one."""
    out: list[tuple[str, int, int]] = []
    for kind, start, end in spans:
        if out and start <= out[-1][2]:
            out[-1] = (out[-1][0], out[-1][1], max(end, out[-1][2]))
        else:
            out.append((kind, start, end))
    return out


def _scan(texts: DataFrame, rules: RuleSet) -> DataFrame:
    version, kind = rules.version, pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))
    hint = HINT if rules.rules == RULES else ""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        compiled = rules.compiled()
        for b in slices(batches, size=8 << 20):
            spans = [()] * b.num_rows
            for i in pc.indices_nonzero(pc.match_substring_regex(b.column("text"), hint)).to_pylist():
                spans[i] = find(b.column("text")[i].as_py(), compiled)
            as_rows = lambda of: pa.array([[dict(zip(("kind", "start", "end"), s, strict=True)) for s in of(x)] for x in spans], kind)
            arrays = [b.column("blob"), pa.array([version] * b.num_rows), as_rows(lambda x: x), as_rows(merged)]
            yield pa.RecordBatch.from_arrays(arrays, ["blob", "rules", "spans", "cover"])

    return texts.mapInArrow(run, ENTRY)


class Ledger:
    """Findings by blob, for one version of the rules, below a folder."""

    def __init__(self, spark: SparkSession, folder: str | None = None, rules: RuleSet = RuleSet()):
        self.spark, self.rules = spark, rules
        self.path = folder or lasting_dir(spark, "secret-ledger")

    def entries(self) -> DataFrame:
        """The entries of these rules; a blob may have several, which are equal."""
        try:
            return self.spark.read.schema(ENTRY).parquet(self.path).where(F.col("rules") == self.rules.version)
        except AnalysisException as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return self.spark.createDataFrame([], ENTRY)

    def update(self, docs: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Scan what has no entry; (blob, n) of all blobs of the documents, and their entries with findings."""
        rows = docs.select(whole_text().alias("text")).withColumn("blob", F.sha2("text", 256))
        blobs = written(rows.groupBy("blob").agg(F.count("*").alias("n")), "secret-blobs")
        known = self.entries().select("blob")
        seen = written(blobs.join(known, "blob", "left_semi").select("blob"), "secret-seen")
        todo = blobs.join(seen, "blob", "left_anti")
        # a text stays where it is if its blob is surely not known and not among those that have to move:
        # new ones with copies, and new ones that the filter of known ones cannot tell from them
        known = KeyFilter(seen, "blob")
        move = KeyFilter(written(todo.where("n > 1").select("blob").unionByName(known.may(todo).select("blob")).distinct(), "secret-move"), "blob")
        copies = move.may(rows).groupBy("blob").agg(F.first("text").alias("text")).join(todo.select("blob"), "blob", "left_semi")
        new = move.never(known.never(rows)).select("blob", "text").unionByName(copies.select("blob", "text"))
        _scan(new, self.rules).write.mode("append").parquet(self.path)
        found = self.entries().where("size(spans) > 0").join(blobs, "blob", "left_semi").dropDuplicates(["blob"])
        return blobs, written(found, "secret-found")


def on_paths(docs: DataFrame, blobs: DataFrame, found: DataFrame, *cols: str) -> tuple[DataFrame, DataFrame]:
    """(rows of documents whose blob has findings, with columns of those; the other rows), each with blob."""
    rows = docs.withColumn("blob", text_sha())
    f = KeyFilter(found, "blob")
    hit = found.select("blob", *cols)
    large = found.join(blobs.where(F.col("n") >= LARGE), "blob").select("blob")
    # the filter lets some rows through that have no findings
    return spread_join(f.may(rows), hit, ["blob"], large, "doc_id"), f.never(rows)


def scan(docs: DataFrame, ledger: str | None = None, rules: RuleSet = RuleSet()) -> DataFrame:
    """One row per document: doc_id, blob, spans, cover (spans merged where they overlap)."""
    blobs, found = Ledger(docs.sparkSession, ledger, rules).update(docs)
    hits, clean = on_paths(docs.select("doc_id", "text"), blobs, found, "spans", "cover")
    none = F.array().cast(f"array<{SPAN}>")
    hits = hits.select("doc_id", "blob", F.coalesce("spans", none).alias("spans"), F.coalesce("cover", none).alias("cover"))
    return hits.unionByName(clean.select("doc_id", "blob", none.alias("spans"), none.alias("cover")))


def joined(spans: Column) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s.kind, s.start, s.end)))


def redact(docs: DataFrame, ledger: str | None = None, mark: str = "[SECRET]", rules: RuleSet = RuleSet()) -> DataFrame:
    """The documents with every finding replaced by ``mark`` (and n_chars, if there, set anew)."""
    blobs, found = Ledger(docs.sparkSession, ledger, rules).update(docs)
    whole = docs.select(F.struct(*docs.columns).alias("row"), "doc_id", "text")
    hits, clean = on_paths(whole, blobs, found, "cover")

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices([whole]):
                out = []
                for text, cover in zip(b.column("text").to_pylist(), b.column("cover").to_pylist(), strict=True):
                    parts, at = [], 0
                    for s in cover:
                        parts += [text[at : s["start"]], mark]
                        at = s["end"]
                    out.append("".join([*parts, text[at:]]))
                yield pa.RecordBatch.from_arrays([b.column("row"), pa.array(out, pa.string())], ["row", "text"])

    row = docs.schema.simpleString()
    new = hits.where("cover is not null").select("row", "text", "cover").mapInArrow(put, f"row {row}, text string")
    length = F.char_length("text")
    value = lambda c: F.col("text") if c == "text" else length.cast(docs.schema[c].dataType) if c == "n_chars" else F.col("row")[c]
    old = hits.where("cover is null").select("row").unionByName(clean.select("row"))
    return new.select(*(value(c).alias(c) for c in docs.columns)).unionByName(old.select(*(F.col("row")[c].alias(c) for c in docs.columns)))
