"""Language of a text by cross-parsing against a suffix automaton of each language.

The text is read left to right in phrases, each the longest that occurs in the labelled text of a
language; the language that needs the fewest, each weighed by the bits that name a place in its
labelled text, wins; a symbol that a language lacks ends a phrase and belongs to none. Letters are lower-cased; the DIRECT most frequent ones of the labelled text
are symbols, any other is spelled by the digits of its code point, so that no two letters of any
script are alike; runs of anything else are one space. Automata become dense tables, through which
all texts of a batch step together, in blocks of BLOCK symbols that each start anew.

The labelled text is the only sample: at most TRAIN_CHARS symbols for a language and ALL_CHARS in
all, in equal parts, taken in the order of a hash of doc_id from rows that are not held out. Every
label is a language, however many there are. Every document is judged over its whole text.

A text that is null or has no letter is ``und`` with score 0, as is everything if there is
nothing to learn from. Equal phrase counts go to the smaller name. The score is the share by
which the winner needs fewer bits than the next; with a single language it is 1. Rows repeated
are judged alike; other columns are not read.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, kept, lean, slices, small_batches, without_rows, written
from .common import text_sha as sha_of

TRAIN_CHARS, ALL_CHARS = 40_000, 200_000
#: Most languages whose row counts are broadcast; more are joined.
SMALL = 100_000
#: Symbols: space, the direct letters, the digits of others, and a filler.
DIRECT, DIGITS = 30, 5
DIGIT, PAD = 1 + DIRECT, 17 + DIRECT
SYMBOLS, BLOCK, GROUP_BYTES = PAD + 1, 512, 4 << 20
#: Languages that step together; more take turns.
TOGETHER = 32


def suffix_automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the automaton of all substrings; state 0 is the empty one."""
    step, link, length = [{}], [-1], [0]
    last = 0
    for c in symbols:
        cur = len(step)
        step.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = cur
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if length[q] == length[p] + 1:
                link[cur] = q
            else:
                twin = len(step)
                step.append(dict(step[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = twin
                    p = link[p]
                link[q] = link[cur] = twin
        last = cur
    return step


@lru_cache(1)
def letters() -> np.ndarray:
    """Of each code point the lower-case letter it stands for, 0 if it is none."""
    out = np.zeros(0x110000, np.uint32)
    for cp in range(0x110000):
        c = chr(cp)
        if c.isalpha():
            out[cp] = ord(c.lower()[0])
    return out


class Model:
    """Automata of all languages in tables: row + symbol gives 2 * next row + phrase ended."""

    def __init__(self, labelled: dict[str, str], most: int = TRAIN_CHARS):
        self.langs = sorted(labelled)
        seen = Counter(c for t in labelled.values() for c in t.lower() if c.isalpha())
        top = [c for c, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:DIRECT]]
        code = np.zeros(0x110000, np.uint8)
        code[[ord(c) for c in top]] = np.arange(1, len(top) + 1)
        self.of = np.where(letters() > 0, np.where(code[letters()] > 0, code[letters()], DIGIT), 0).astype(np.uint8)
        most = max(1, min(most, ALL_CHARS // max(1, len(self.langs))))
        self.groups, self.bits = [], []
        for at in range(0, len(self.langs), TOGETHER):
            self.groups.append(self._table([self.symbols(labelled[x])[:most] for x in self.langs[at : at + TOGETHER]]))
        self.bits = np.array(self.bits)

    def _table(self, parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        rows, starts, at = [], [], 0
        for symbols in parts:
            step = suffix_automaton(symbols.tolist())
            table = np.full((len(step), SYMBOLS), -1, np.int32)
            for s, d in enumerate(step):
                table[s, list(d)] = list(d.values())
            step = None
            missing = table < 0
            np.copyto(table, np.where(missing[0], 0, table[0]), where=missing)
            table += np.int32(at)
            table *= np.int32(2 * SYMBOLS)
            table += missing
            table[:, PAD] = 2 * (np.arange(len(table)) + at) * SYMBOLS
            rows.append(table)
            starts.append(at * SYMBOLS)
            self.bits.append(math.log2(len(symbols) + 2))
            at += len(table)
        # each table goes once it has been copied, so that they are held about once
        whole, at = np.empty((at, SYMBOLS), np.int32), 0
        rows.reverse()
        table = missing = None
        while rows:
            table = rows.pop()
            whole[at : at + len(table)] = table
            at += len(table)
        return whole.ravel(), np.array(starts, np.int32)

    def symbols(self, text: str) -> np.ndarray:
        """Symbols of a text, runs of non-letters as one."""
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        s = self.of[points]
        keep = np.ones(len(s), bool)
        keep[1:] = (s[1:] > 0) | (s[:-1] > 0)
        s, points = s[keep], points[keep]
        spelled = s == DIGIT
        if not spelled.any():
            return s
        times = np.where(spelled, DIGITS, 1)
        ends = np.cumsum(times)
        out = np.repeat(s, times)
        low = letters()[points[spelled]]
        for k in range(DIGITS):
            out[(ends - DIGITS)[spelled] + k] = DIGIT + (low >> np.uint32(4 * (DIGITS - 1 - k)) & np.uint32(15))
        return out

    def phrases(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(phrases by language and text, symbols of each text, has it a letter)."""
        parts = [self.symbols(t) for t in texts]
        sizes = np.array([len(p) for p in parts])
        lanes = -(-sizes // BLOCK)
        ends = np.cumsum(lanes)
        grid = np.full((int(ends[-1]) if len(ends) else 0, BLOCK), PAD, np.uint8)
        flat = grid.ravel()
        for p, e, n in zip(parts, ends.tolist(), lanes.tolist(), strict=True):
            flat[(e - n) * BLOCK : (e - n) * BLOCK + len(p)] = p
        steps = np.ascontiguousarray(grid.T)
        owner = np.repeat(np.arange(len(texts)), lanes)
        total = []
        for table, starts in self.groups:
            state = np.repeat(starts[:, None], len(grid), axis=1)
            count = np.zeros(state.shape, np.int32)
            for c in steps:
                t = table[state + c]
                count += t & 1
                state = t >> 1
            total += [np.bincount(owner, c, len(texts)) for c in count]
        total = np.array(total, np.int64).reshape(len(self.langs), len(texts))
        return total + lanes, sizes, np.array([bool((p > 0).any()) for p in parts], bool)

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        total, sizes, letters = self.phrases(texts)
        cost = total * self.bits[:, None]
        best = cost.argmin(axis=0) if len(self.langs) else np.zeros(len(texts), int)
        low = np.sort(cost, axis=0)
        score = np.ones(len(texts)) if len(self.langs) < 2 else 1 - low[0] / np.maximum(low[1], 1e-9)
        return [self.langs[k] if ok else "und" for k, ok in zip(best, letters, strict=True)], np.where(letters, score, 0.0).clip(0, 1).tolist()


_models: dict[tuple, Model] = kept("lang_id")


def model(labelled: dict[str, str]) -> Model:
    """One model for a worker process."""
    key = tuple(sorted(labelled.items()))
    if key not in _models:
        _models.clear()
        _models[key] = Model(labelled)
        give_back()
    return _models[key]


def held_out():
    """crc32 of doc_id as text, mod 3, is 1."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def learn(docs: DataFrame, train_chars: int = TRAIN_CHARS) -> dict[str, str]:
    """Labelled text by language: the bounded sample described above."""
    rows = docs.where(F.col("lang").isNotNull() & ~held_out()).select("doc_id", "lang", "text")
    counts = rows.groupBy("lang").agg(F.count("*").alias("n"))
    langs = counts.count()
    if not langs:
        return {}
    each = max(1, min(train_chars, ALL_CHARS // langs))
    want = max(64, each // 100)  # rows drawn for a language in expectation
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    # a few languages hold most rows, so the rows stay where they are and the counts travel
    counts = F.broadcast(counts) if langs <= SMALL else counts
    drawn = rows.where(F.char_length("text") > 0).select("lang", F.substring("text", 1, each).alias("text"), place.alias("place"), "doc_id").join(counts, "lang")
    drawn = drawn.where(F.col("place") < F.least(F.lit(1.0), F.lit(float(want)) / F.col("n")) * (1 << 30) + 1).drop("n")
    texts: dict[str, list[str]] = {}
    for r in drawn.orderBy("lang", "place", "doc_id", "text").toLocalIterator():
        if sum(map(len, texts.setdefault(r["lang"], []))) < each:
            texts[r["lang"]].append(r["text"])
    return {lang: " ".join(t)[:each] for lang, t in texts.items()}


def identify(docs: DataFrame, labelled: dict[str, str] | None = None, text_sha: bool = False) -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score and, if asked for, text_sha256."""
    known = docs.sparkSession.sparkContext.broadcast(learn(docs) if labelled is None else labelled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(known.value) if known.value else None
        for b in slices(batches, size=GROUP_BYTES):
            texts = [t or "" for t in b.column("text").to_pylist()]
            langs, scores = m.predict(texts) if m else (["und"] * len(texts), [0.0] * len(texts))
            arrays = {c: b.column(c) for c in b.schema.names if c != "text"}
            yield pa.RecordBatch.from_pydict(arrays | {"lang_pred": pa.array(langs, pa.string()), "score": pa.array(scores, pa.float64())})

    id_type = docs.schema["doc_id"].dataType.simpleString()
    more = [sha_of().alias("text_sha256")] if text_sha else []
    schema = f"doc_id {id_type}, held_out boolean{', text_sha256 string' if text_sha else ''}, lang_pred string, score double"
    return docs.select("doc_id", held_out().alias("held_out"), *more, "text").mapInArrow(lean("lang_id", run), schema)


def keep_known(docs: DataFrame, wanted: Iterable[str] | None = None) -> DataFrame:
    """The documents predicted to be in a wanted language (None: in any learned one).

    Those of ``und`` go, and those of other languages. Rows are judged by doc_id and text, each
    repeated row as often as it occurs; other columns stay as they are."""
    found = identify(docs.select("doc_id", "lang", "text"), text_sha=True)
    bad = F.col("lang_pred") == "und"
    if wanted is not None:
        bad = bad | ~F.col("lang_pred").isin(*wanted)
    with small_batches(docs.sparkSession):
        lost = written(found.where(bad).select("doc_id", "text_sha256").distinct(), "lang-lost")
    return without_rows(docs, lost, lost.where("false"))
