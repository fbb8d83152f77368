"""The registered queries and the pipeline over the smallest tables, against plain Python."""

import collections
import hashlib
import re
import zlib

import duckdb
import numpy as np
import pytest

pytest.importorskip("hashadvice.llm")

import corpus_pipeline  # noqa: E402
from hashadvice.llm import queries, secrets  # noqa: E402
from hashadvice.llm.fast_bpe import encoder  # noqa: E402

from test_operators import classes_by_force, shingles  # noqa: E402


@pytest.fixture(scope="module")
def docs(sf):
    return duckdb.sql(f"SELECT doc_id, coalesce(text, ''), lang, source FROM '{sf}/documents.parquet' ORDER BY doc_id").fetchall()


def spans_of(text):
    kinds = [
        ("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A), 2, 6),
        ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20),
        ("hex", re.compile("[0-9a-f]+"), 0, 24),
    ]
    found = [(m.start(), o, k, m.end()) for o, (k, p, g, least) in enumerate(kinds) for m in p.finditer(text) if len(m[g]) >= least]
    return [(k, a, b) for a, _, k, b in sorted(found)]


def test_secret_query(spark, sf, docs):
    got = {r["doc_id"]: r for r in queries.queries()["op1_secret_scan"](spark, sf).collect()}
    for i, text, *_ in docs:
        spans = spans_of(text)
        assert got[i]["base_sha256"] == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
        assert [got[i][f"n_{k}"] for k in ("assign", "access", "hex")] == [sum(s[0] == k for s in spans) for k in ("assign", "access", "hex")]
        assert {f"{k}:{a}:{b}" for k, a, b in spans} <= set(got[i]["spans"].split(","))


def test_token_queries(spark, sf, docs):
    byte, word = encoder("byte_bpe_50k.json").tokenizer, encoder("word_bpe_49k.json").tokenizer
    bpe = {r["doc_id"]: r for r in queries.queries()["op3_bpe"](spark, sf).collect()}
    files = {r["doc_id"]: r for r in queries.queries()["op9_token_file"](spark, sf).collect()}
    pieces = collections.defaultdict(list)
    for r in queries.queries()["op10_packing"](spark, sf).collect():
        pieces[r["doc_id"]].append(r)
    at = 0
    for i, text, *_ in docs:
        ids = byte.encode(text, add_special_tokens=False).ids
        want = (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(byte.decode(ids, skip_special_tokens=False).encode()).hexdigest())
        assert (bpe[i]["n_tokens"], bpe[i]["ids_sha256"], bpe[i]["decoded_sha256"]) == want
        ids = word.encode(text, add_special_tokens=False).ids
        assert (files[i]["start"], files[i]["n_tokens"], files[i]["ids_crc32"]) == (at, len(ids) + 1, zlib.crc32(np.array([*ids, 1], "<u4").tobytes()))
        at += len(ids) + 1
        end = 0
        for r in sorted(pieces[i], key=lambda r: r["start"]):
            assert r["start"] == end and r["doc_tokens"] == len(ids) + 1
            end += r["length"]
            assert r["ids_crc32"] == zlib.crc32(np.array([*ids, 2][r["start"] : end], "<u4").tobytes())
        assert end == len(ids) + 1


def test_pipeline(spark, sf, docs):
    """Every stage in plain Python; all languages of the tables are wanted."""
    rows = [d for d in docs if any(c.isalpha() for c in d[1])]
    last = {}
    for i, text, *_ in rows:
        last[text] = max(i, last.get(text, i))
    rows = [d for d in rows if last[d[1]] == d[0]]
    found = classes_by_force([(d[0], d[1]) for d in rows])
    rows = [d for d in rows if found[d[0]][1] == d[0] or not shingles(d[1])]
    compiled, tokenizer, want = secrets.RuleSet().compiled(), encoder("word_bpe_49k.json").tokenizer, {}
    for i, text, *_ in rows:
        for _, a, b in reversed(secrets.merged(secrets.find(text, compiled))):
            text = text[:a] + "[SECRET]" + text[b:]
        want[i] = np.array([*tokenizer.encode(text, add_special_tokens=False).ids, 2], "<u4").tobytes()
    got, places = collections.defaultdict(list), collections.defaultdict(list)
    for r in corpus_pipeline.run(spark, sf).collect():
        got[r["doc_id"]].append((r["start"], bytes(r["ids"])))
        places[r["sequence_id"]].append((r["offset"], r["length"]))
    assert {i: b"".join(x for _, x in sorted(p)) for i, p in got.items()} == want
    sizes = sorted(sum(n for _, n in p) for p in places.values())
    assert all(n == 4096 or n & (n - 1) == 0 for n in sizes) and sizes[-1] <= 4096


def test_near_copies_against_sql(spark, sf):
    import duckdb

    from hashadvice.llm import queries as registered

    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    theirs = con.execute(registered.oracle_sql()["op2_ngram_join"]).fetchall()
    mine = registered.queries()["op2_ngram_join"](spark, sf).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, mine)) == sorted(theirs)
