"""Documents whose word n-gram sets overlap: blocked sparse product with size bounds.

The document by n-gram incidence is cut into blocks of columns (ranges of n-gram hashes). In a
block the documents of each column meet, so every non-zero of the product shows. Size bounds keep
most entries out before that: a pair can only reach the threshold if the smaller set is at least
that share of the larger, and if the two share an n-gram among the first few of either set in one
common order; only those few enter the blocks. The order puts frequent n-grams last (by counts of
hashed n-grams over all documents, a table of bounded size, so that boilerplate stays out) and is
else by hash; any order gives the same result. Overlaps of the surviving pairs are then counted
on the whole sets, made anew from their texts. Words are named by 64 bits of a cryptographic hash.

Equal sets fold to one representative before. In a column all documents are first compared with
one leader, those not linked then with a few more; what ends in one component needs no further
pairs. Only documents of a column that are still in different components are compared with each
other, if their leading parts share enough for the overlap that their sizes ask for. So groups of near copies cost in
proportion to their size, and no link between different sets is lost. A column that is frequent
within one task is spread over several groups, each with a leader, and leaders meet.

Words are runs of other characters than ASCII white space, with A-Z lower-cased. A text of fewer
than ``n`` words has its whole sequence as its one n-gram; one without words, or null, has none
and is linked with nothing. Rows repeated with the same doc_id are listed each; different texts
under one doc_id are documents of their own. A row with a null doc_id is listed with the class of
equal sets under other doc_ids, else with null, and makes no links. Other columns are not read; an
empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import COUNTER_ROWS, KeyFilter, counter_rows, counter_table, discard, lean, lean_group, slices, small_batches, text_sha, whole_text, without_rows, written
from .components import components

WORDS = 5
#: The threshold is PART / WHOLE.
PART, WHOLE = 4, 5
#: Counters of the common order: one for each document within these powers of two.
LEAST_SKETCH, MOST_SKETCH = 12, 22
#: Words whose hashes a worker remembers at most.
WORDS_HELD = 200_000
POSTINGS_PER_BLOCK, HOT_COLUMN = 1 << 20, 4096
#: Parts of a block that are sorted one after another, and pairs of postings that are counted at once.
SHARES, PAIRS_AT_ONCE = 8, 1 << 18
#: Entries of rows in a block of the last comparison, and of documents that they meet there.
PRODUCT_ENTRIES = 1 << 19
#: Added to the size of an entry that stands for its column's entries in another group.
SPREAD = 1 << 30
#: Rounds in which columns of several components get another leader, before all pairs that are left.
LEADERS = 2
U = np.uint64


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers whose bits look random."""
    h = (h ^ (h >> U(33))) * U(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> U(33))) * U(0xC4CEB9FE1A85EC53)
    return h ^ (h >> U(33))


class Codes(dict):
    """word -> 64 bits of a cryptographic hash, remembered for the words met last."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORDS_HELD:
            self.clear()
        code = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        if len(word) <= 64:
            self[word] = code
        return code


class Shingler:
    """n-gram sets of many texts at once, as sorted arrays of 64-bit hashes."""

    def __init__(self, n: int = WORDS):
        self.n = n
        self.codes = Codes()
        self.factor = mix(np.arange(1, n + 1, dtype=U) * U(0x9E3779B97F4A7C15)) | U(1)

    def sets(self, texts: list[bytes]) -> list[np.ndarray]:
        words, counts = [], []
        for t in texts:
            w = t.lower().split()
            words += w
            counts.append(len(w))
        codes = np.fromiter(map(self.codes.__getitem__, words), U, len(words))
        grams = np.zeros(max(0, len(codes) - self.n + 1), U)
        for k in range(self.n):
            grams += codes[k : k + len(grams)] * self.factor[k]
        grams = mix(grams)
        out, f = [], 0
        for c in counts:
            if c >= self.n:
                out.append(np.unique(grams[f : f + c - self.n + 1]))
            elif c:
                out.append(mix((codes[f : f + c] * self.factor[:c]).sum(keepdims=True) + U(c)))
            else:
                out.append(np.zeros(0, U))
            f += c
        return out


def text_bytes(column: pa.Array) -> list[bytes]:
    return column.cast(pa.binary()).to_pylist()


def frequencies(rows: DataFrame, n: int) -> np.ndarray:
    """How many n-grams of all documents fall to each place, in 256 steps of a logarithm."""
    size = 1 << min(MOST_SKETCH, max(LEAST_SKETCH, rows.count().bit_length()))

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, counts, held = Shingler(n), np.zeros(size, np.int64), []

        def add() -> None:
            nonlocal counts
            counts += np.bincount((np.concatenate(held) & U(size - 1)).astype(np.int64), minlength=size)
            held.clear()

        for b in slices(batches):
            held += shingler.sets(text_bytes(b.column("text")))
            if sum(map(len, held)) > size:
                add()
        if held:
            add()
        yield from counter_rows(counts)

    counts = counter_table(rows.select("text").mapInArrow(lean("ngram", partial), COUNTER_ROWS), size)
    return np.minimum(255, 8 * np.log2(counts + 1.0)).astype(np.uint8)


def leading(grams: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The first n-grams in the common order, as many as can decide: rare ones first, then by hash."""
    n = len(grams)
    keep = n - (PART * n + WHOLE - 1) // WHOLE + 1
    order = np.lexsort((grams, counts[(grams & U(len(counts) - 1)).astype(np.int64)]))
    return grams[order[:keep]]


def set_rows(rows: DataFrame, counts, n: int) -> DataFrame:
    """doc_id, size, print (of the whole set), lead (its leading n-grams)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(n)
        for b in slices(batches):
            sets = shingler.sets(text_bytes(b.column("text")))
            yield pa.RecordBatch.from_pydict(
                {
                    "doc_id": b.column("doc_id"),
                    "size": pa.array([len(s) for s in sets], pa.int32()),
                    "print": pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()),
                    "lead": pa.array([leading(s, counts.value).tobytes() if len(s) else None for s in sets], pa.binary()),
                }
            )

    return rows.mapInArrow(lean("ngram", run), "doc_id long, size int, print binary, lead binary")


ENTRY = "gram long, id long, size int, early boolean, leader long, leader_size int, leader_early boolean"
ENTRY_COLUMNS = [c.split()[0] for c in ENTRY.split(", ")]


def column_entries(gram: np.ndarray, doc: np.ndarray, size: np.ndarray, salted: bool) -> list[np.ndarray]:
    """The columns of ENTRY for all postings of some n-grams."""
    spread = np.isin(gram, gram[np.abs(size) >= SPREAD]) | salted
    size = np.where(np.abs(size) >= SPREAD, size - np.sign(size) * SPREAD, size)
    order = np.lexsort((doc, np.abs(size), gram))
    gram, doc, size, spread = gram[order], doc[order], size[order], spread[order]
    same = gram[1:] == gram[:-1]
    near = same & (WHOLE * np.abs(size[:-1]).astype(np.int64) >= PART * np.abs(size[1:]).astype(np.int64))
    stay = np.r_[near, False] | np.r_[False, near] | spread
    gram, doc, size = gram[stay], doc[stay], size[stay]
    begin = np.flatnonzero(np.r_[True, gram[1:] != gram[:-1]]) if len(gram) else np.zeros(0, np.int64)
    first = np.repeat(np.lexsort((doc, gram))[begin], np.diff(np.r_[begin, len(gram)]))
    return [gram.view(np.int64), doc, np.abs(size), size > 0, doc[first], np.abs(size[first]), size[first] > 0]


def columns(group: pd.DataFrame) -> pd.DataFrame:
    """ENTRY rows of a block, share by share of its n-grams, so that little is held beside the rows."""
    whole = [np.concatenate([np.frombuffer(x, kind) for x in group[c]]) for c, kind in (("grams", U), ("ids", np.int64), ("sizes", np.int32))]
    share = (whole[0] & U(SHARES - 1)).astype(np.uint8)
    parts = [column_entries(*(x[share == k] for x in whole), bool(group["salt"].iloc[0] > 0)) for k in range(SHARES)]
    del whole
    return pd.DataFrame({c: np.concatenate([p.pop(0) for p in parts]) for c in ENTRY_COLUMNS}, copy=False)


def meet(reps: DataFrame, blocks: int) -> DataFrame:
    """ENTRY rows: documents that meet in a column, with the column's leader."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get().partitionId() + 1
        held, room = [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            gram, doc, size = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            order = np.argsort(gram, kind="stable")
            ranked = gram[order]
            begin = np.flatnonzero(np.r_[True, ranked[1:] != ranked[:-1]])
            del ranked
            many = np.diff(np.r_[begin, len(gram)])
            salt = np.zeros(len(gram), np.int32)
            for k, n in zip(begin[many > HOT_COLUMN], many[many > HOT_COLUMN], strict=True):
                mine = order[k : k + n]
                salt[mine] = task
                at = mine[doc[mine].argmin()]  # one of them also meets the others
                gram, doc, size, salt = np.append(gram, gram[at]), np.append(doc, doc[at]), np.append(size, size[at] + np.sign(size[at]) * SPREAD), np.append(salt, 0)
            # entries of a document stay together, so that its id and size compress
            block = ((gram >> U(32)) * U(blocks) >> U(32)).astype(np.int32)
            order = np.lexsort((block, salt))
            cut = np.flatnonzero(np.r_[True, (block[order][1:] != block[order][:-1]) | (salt[order][1:] != salt[order][:-1]), True])
            rows = [order[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]
            yield pa.RecordBatch.from_pydict(
                {
                    "block": pa.array([int(block[r[0]]) for r in rows], pa.int32()),
                    "salt": pa.array([int(salt[r[0]]) for r in rows], pa.int32()),
                    "grams": pa.array([gram[r].tobytes() for r in rows], pa.binary()),
                    "ids": pa.array([doc[r].tobytes() for r in rows], pa.binary()),
                    "sizes": pa.array([size[r].tobytes() for r in rows], pa.binary()),
                }
            )

        for b in slices(batches, "lead"):
            for doc, size, lead in zip(b.column("id").to_pylist(), b.column("size").to_pylist(), b.column("lead").to_pylist(), strict=True):
                gram = np.frombuffer(lead, U)
                early = np.arange(len(gram)) < size - (2 * PART * size + PART + WHOLE - 1) // (PART + WHOLE) + 1
                held.append((gram, np.full(len(gram), doc, np.int64), np.where(early, size, -size).astype(np.int32)))
                room += len(gram)
            if room >= POSTINGS_PER_BLOCK:
                yield from flush()
                held, room = [], 0
        if held:
            yield from flush()

    dealt = reps.select("id", "size", "lead").mapInArrow(lean("ngram", deal), "block int, salt int, grams binary, ids binary, sizes binary")
    return dealt.groupBy("block", "salt").applyInPandas(lean_group("ngram", columns), ENTRY)


def possible(other: str):
    """Of an entry and another one of its column: sizes close enough, and the n-gram early in the smaller set."""
    size, early = F.col(f"{other}size"), F.col(f"{other}early")
    close = F.least("size", size) * WHOLE >= F.greatest("size", size) * PART
    return close & F.when(F.col("size") < size, F.col("early")).when(F.col("size") > size, early).otherwise(F.col("early") | early)


def linked(pairs: DataFrame, rows: DataFrame, n: int) -> DataFrame:
    """The pairs (u, v) whose sets overlap enough; their texts are read and cut into n-grams again."""

    def side(end: str, name: str) -> DataFrame:
        return KeyFilter(pairs.select(F.col(end).alias("doc_id")).distinct(), "doc_id").may(rows).select(F.col("doc_id").alias(end), F.col("text").alias(name))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, last = Shingler(n), (None, None, None)
        for whole in batches:
            for batch in slices([whole], "b"):
                keep = []
                others = shingler.sets(text_bytes(batch.column("b")))
                for i, (u, b) in enumerate(zip(batch.column("u").to_pylist(), others, strict=True)):
                    text = batch.column("a")[i].as_buffer()
                    if last[0] != u or not last[1].equals(text):
                        last = (u, text, shingler.sets([text.to_pybytes()])[0])
                    both = np.concatenate([last[2], b])
                    both.sort(kind="stable")
                    common = int((both[1:] == both[:-1]).sum())
                    if common * (PART + WHOLE) >= PART * len(both):
                        keep.append(i)
                out = batch.select(["u", "v"]).take(pa.array(keep, pa.int64()))
                yield pa.RecordBatch.from_pydict({"u": out.column("u"), "v": out.column("v")})

    return pairs.join(side("v", "b"), "v").join(side("u", "a"), "u").select("u", "v", "a", "b").mapInArrow(lean("ngram", run), "u long, v long")


def apart(rest: DataFrame, labels: DataFrame) -> DataFrame:
    """Entries of columns that hold several components, with their component, the column's largest
    and its documents. Components only grow, so the next call needs no other entries than these."""
    rest = rest.select("gram", "id", "size", "early").join(labels, "id", "left").withColumn("component", F.coalesce("component", "id"))
    held = rest.groupBy("gram", "component").agg(F.count("*").alias("held"))
    mixed = held.groupBy("gram").agg(F.max_by("component", F.struct("held", "component")).alias("main"), F.count("*").alias("kinds"), F.sum("held").alias("all"))
    return written(rest.join(mixed.where("kinds > 1").select("gram", "main", "all"), "gram"), "gram-apart")


def next_pairs(mixed: DataFrame, turn: int) -> DataFrame:
    """(u, v): whoever is not in a column's largest component, with another member of that."""
    # the two documents of a smaller column have met; their other columns count in the last comparison
    mixed = mixed.where("all > 2")
    of_main = mixed.where(F.col("component") == F.col("main"))
    leader = of_main.groupBy("gram").agg(F.min_by(F.struct("id", "size", "early"), F.xxhash64("id", F.lit(turn))).alias("l"))
    leader = leader.select("gram", F.col("l.id").alias("odd_id"), F.col("l.size").alias("odd_size"), F.col("l.early").alias("odd_early"))
    met = mixed.where(F.col("component") != F.col("main")).join(leader, "gram").where(possible("odd_"))
    return met.select(F.least("id", "odd_id").alias("u"), F.greatest("id", "odd_id").alias("v")).distinct()


def all_pairs(mixed: DataFrame) -> DataFrame:
    """(u, v) of different components that meet often enough, by a blocked product of leading parts.

    A row of the product is a document outside the largest component of some column of over two
    documents. Rows that share such columns go to one block; what outgrows a block is cut by rows
    (a row has all its columns in its block) and by members (a pair has all its columns in one
    part), so that a task holds a bounded share and each pair's whole count. Counts never leave
    the block. Beyond the shorter reach of the two leading parts at most ceil(4/5 size) - 1
    n-grams can be common, so leading parts must share what is missing to the overlap that the
    sizes ask for; other pairs are discarded there."""
    rows = mixed.where("all > 2 and component != main").select("id").distinct()
    held = mixed.join(rows, "id").select("gram", "main", "id", "size", "early", "component")
    home = held.groupBy("id", "main").count().groupBy("id").agg(F.max_by("main", F.struct("count", "main")).alias("home"), F.sum("count").alias("held"))
    home = written(home, "gram-homes")
    entries = home.agg(F.sum("held")).first()[0] or 0
    cuts = home.groupBy("home").agg(F.ceil(F.sum("held") / PRODUCT_ENTRIES).alias("cuts"))
    block = F.pmod(F.xxhash64("home", F.pmod(F.xxhash64("id"), "cuts")), F.lit(entries // PRODUCT_ENTRIES + 16))
    home = home.join(cuts, "home").select("id", block.alias("block"))

    def listed(name: str, *cols: str) -> list:
        return [F.col(f"{name}.{c}").alias(f"{name}_{c}") for c in cols]

    mine = held.join(home, "id").groupBy("block", "gram").agg(F.collect_list(F.struct("id", "size", "early", "component")).alias("row"))
    mine = written(mine, "gram-rows")
    load = mine.select("block", "gram").join(mixed.groupBy("gram").count(), "gram").groupBy("block").agg(F.sum("count").alias("load"))
    parts = (load.agg(F.max("load")).first()[0] or 0) // PRODUCT_ENTRIES + 1
    member = mixed.join(rows.withColumn("also", F.lit(True)), "id", "left").withColumn("part", F.pmod(F.xxhash64("id"), F.lit(parts)))
    member = member.groupBy("gram", "part").agg(F.collect_list(F.struct("id", "size", "early", "component", F.coalesce("also", F.lit(False)).alias("also"))).alias("other"))
    met = mine.join(member, "gram").select("block", "part", *listed("row", "id", "size", "early", "component"), *listed("other", "id", "size", "early", "component", "also"))

    def product(group: pd.DataFrame) -> pd.DataFrame:
        column = np.repeat(np.arange(len(group)), group["row_id"].map(len))
        reach = group["other_id"].map(len).to_numpy()
        begin = np.cumsum(reach) - reach
        doc, size, early, part_of = (np.concatenate(group[f"row_{c}"].to_list()) for c in ("id", "size", "early", "component"))
        order = np.argsort(doc, kind="stable")
        doc, size, early, part_of, column = doc[order], size[order].astype(np.int64), early[order], part_of[order], column[order]
        o_doc, o_size, o_early, o_part_of, also = (np.concatenate(group[f"other_{c}"].to_list()) for c in ("id", "size", "early", "component", "also"))
        o_size = o_size.astype(np.int64)
        ends, out = np.flatnonzero(np.r_[doc[1:] != doc[:-1], True]) + 1, []
        total = np.cumsum(reach[column])
        at = 0
        while at < len(doc):  # whole rows, as many as fit
            k = max(np.searchsorted(ends, at, "right"), np.searchsorted(total[ends - 1], (total[at - 1] if at else 0) + PAIRS_AT_ONCE, "right") - 1)
            end = int(ends[k])
            many = reach[column[at:end]]
            left = np.repeat(np.arange(at, end), many)
            right = np.repeat(begin[column[at:end]] - np.cumsum(many) + many, many) + np.arange(len(left))
            at = end
            a, b = size[left], o_size[right]
            keep = (part_of[left] != o_part_of[right]) & (WHOLE * np.minimum(a, b) >= PART * np.maximum(a, b)) & (~also[right] | (o_doc[right] < doc[left]))
            left, right = left[keep], right[keep]
            if not len(left):
                continue
            order = np.lexsort((o_doc[right], doc[left]))
            left, right = left[order], right[order]
            first = np.flatnonzero(np.r_[True, (doc[left][1:] != doc[left][:-1]) | (o_doc[right][1:] != o_doc[right][:-1])])
            shared = np.diff(np.r_[first, len(left)])
            a, b = size[left], o_size[right]
            fits = np.where(a < b, early[left], np.where(a > b, o_early[right], early[left] | o_early[right]))
            fits = np.logical_or.reduceat(fits, first)
            a, b = a[first], b[first]
            most = shared + (np.maximum(a, b) * PART + WHOLE - 1) // WHOLE - 1
            keep = fits & (most * (PART + WHOLE) >= (a + b) * PART)
            out.append(np.stack([doc[left[first[keep]]], o_doc[right[first[keep]]]]))
        pairs = np.concatenate(out, axis=1) if out else np.zeros((2, 0), np.int64)
        return pd.DataFrame({"u": pairs.min(axis=0), "v": pairs.max(axis=0)})

    return met.groupBy("block", "part").applyInPandas(lean_group("ngram", product), "u long, v long")


def representatives(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(print, id, copies) of each set, and the rows of ``found`` that stand for their set.

    Only rows that may have to go meet the list of those that do; leading n-grams do not move."""
    named = found.where("size > 0").select("print", "doc_id")
    sets = written(named.groupBy("print").agg(F.min("doc_id").alias("id"), F.count("*").alias("copies")), "gram-classes")
    extra = named.join(sets.where("copies > 1"), "print").where("doc_id != id").select("print", "doc_id").distinct()
    extra = written(extra, "gram-copies")
    rows = found.where("size > 0 and doc_id is not null")
    f = KeyFilter(extra, "print", "doc_id")
    rows = f.never(rows).unionByName(f.may(rows).join(extra, ["print", "doc_id"], "left_anti").select(*rows.columns))
    return sets, rows.select(F.col("doc_id").alias("id"), "size", "lead")


def members(docs: DataFrame, n: int = WORDS) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, ``class`` (equal within a component only)
    and, for documents that share a doc_id with other texts, text_sha256."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    trace = F.struct(F.xxhash64("text"), F.crc32("text"), F.octet_length("text"))
    shared = rows.where("doc_id is not null").groupBy("doc_id").agg(F.min(trace).alias("a"), F.max(trace).alias("b")).where("a != b")
    shared = written(shared.select("doc_id"), "gram-shared")
    if shared.isEmpty():
        return _classes(rows, n).withColumns({"class": F.col("component_id"), "text_sha256": F.lit(None).cast("string")})
    # such documents get numbers of their own below all others
    least = rows.agg(F.min("doc_id")).first()[0]
    f = KeyFilter(shared, "doc_id")
    some = f.may(rows).withColumn("text_sha256", text_sha())
    names = some.select("doc_id", "text_sha256").distinct().join(shared, "doc_id", "left_semi")
    names = written(names.withColumn("node", F.lit(least - 1) - F.monotonically_increasing_id()), "gram-numbers")
    some = some.join(names, ["doc_id", "text_sha256"], "left").select(F.coalesce("node", "doc_id").alias("doc_id"), "text")
    found = written(_classes(f.never(rows).unionByName(some), n), "gram-found").withColumnRenamed("doc_id", "node")
    found = found.join(names, "node", "left").withColumn("doc_id", F.coalesce("doc_id", "node"))
    smallest = found.groupBy("component_id").agg(F.min("doc_id").alias("smallest"))
    return found.join(smallest, "component_id", "left").select("doc_id", "n_shingles", F.col("smallest").alias("component_id"), F.col("component_id").alias("class"), "text_sha256")


def classes(docs: DataFrame, n: int = WORDS) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id."""
    return members(docs, n).select("doc_id", "n_shingles", "component_id")


def _classes(rows: DataFrame, n: int) -> DataFrame:
    with small_batches(rows.sparkSession):
        return _joined(rows, n)


def _joined(rows: DataFrame, n: int) -> DataFrame:
    counts = rows.sparkSession.sparkContext.broadcast(frequencies(rows, n))
    found = written(set_rows(rows, counts, n), "gram-sets")
    sets, reps = representatives(found)
    postings = found.agg(F.sum(F.octet_length("lead")) / 8).first()[0] or 0
    entries = written(meet(reps, int(postings) // POSTINGS_PER_BLOCK + 16), "gram-meets")
    # leading n-grams have done their part; they are most of this table
    names = written(found.drop("lead"), "gram-names")
    discard(found)

    stars = entries.where(F.col("id") != F.col("leader")).where(possible("leader_"))
    stars = written(stars.select(F.col("leader").alias("u"), F.col("id").alias("v")).distinct(), "gram-stars")
    links = written(linked(stars, rows, n).distinct(), "gram-links")
    labels = components(links)

    # columns of several components: others are compared with further leaders, then each with each
    rest = entries.dropDuplicates(["gram", "id"])
    seen = stars.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"))
    for turn in range(LEADERS + 1):
        mixed = apart(rest, labels)
        if turn:
            discard(rest)
        rest = mixed
        pairs = next_pairs(mixed, turn) if turn < LEADERS else all_pairs(mixed)
        pairs = written(pairs.join(seen, ["u", "v"], "left_anti"), "gram-pairs")
        if pairs.isEmpty():
            continue
        more = written(linked(pairs, rows, n).distinct(), "gram-more")
        seen = seen.unionByName(pairs)
        if not more.isEmpty():
            links = links.unionByName(more)
            labels = components(links)
    discard(rest)
    named = sets.join(labels, "id", "left").where("copies > 1 or component is not null")
    named = named.select("print", F.coalesce("component", "id").alias("component_id"))
    return (
        names.select("doc_id", F.col("size").cast("long").alias("n_shingles"), "print")
        .join(named, "print", "left")
        .select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    )


def drop_near_copies(docs: DataFrame, n: int = WORDS) -> DataFrame:
    """The documents that stay: of each class of near copies one row, that of the smallest doc_id.

    Of rows of a class that share that doc_id, the one with the smallest SHA-256 of its text stays, of
    rows repeated with that text too one. Documents without words have no class: they all stay."""
    found = members(docs, n).where("n_shingles > 0")
    big = found.groupBy("class").agg(F.count("*").alias("rows")).where("rows > 1")
    member = found.join(big.select("class"), "class").select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_of"), "component_id", "class").distinct()
    member = written(member, "gram-members")
    named = docs.select(F.col("doc_id").cast("long").alias("_id"), "doc_id", "text")
    rows = KeyFilter(member, "_id").may(named).where(whole_text().rlike(r"[^ \t-\r]"))
    rows = rows.select("_id", "doc_id", text_sha().alias("text_sha256")).join(member, "_id").where("_of is null or _of = text_sha256")
    rows = written(rows.drop("_of"), "gram-rows")
    kept = rows.where("_id = component_id").groupBy("class").agg(F.min("text_sha256").alias("kept"))
    rows = rows.join(kept, "class").withColumn("stays", (F.col("_id") == F.col("component_id")) & (F.col("text_sha256") == F.col("kept")))
    rows = written(rows, "gram-fates")
    again = rows.where("stays").groupBy("doc_id", "text_sha256").count().where("count > 1")
    return without_rows(docs, rows.where("not stays"), again)
