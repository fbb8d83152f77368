"""The queries of the training-data operators and, where SQL can say it, their oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import bpe, context_mixing, exact_dedup, lang_id, ngram_join, nn_descent, packing, secrets, simple8b, url_filter
from .common import ship, table


def op1_secret_scan(spark, sf_dir):
    found = secrets.scan(table(spark, sf_dir, "documents", "doc_id", "text"))
    base = F.filter("spans", lambda s: s.kind.isin(*secrets.BASE))
    n = lambda kind: F.size(F.filter("spans", lambda s: s.kind == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(n, secrets.BASE), F.sha2(secrets.joined(base), 256).alias("base_sha256"), secrets.joined(F.col("spans")).alias("spans"))


def op2_ngram_join(spark, sf_dir):
    return ngram_join.classes(table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_bpe(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return bpe.encode(docs, decoded=True).select(
        "doc_id",
        (F.octet_length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("text", 256).alias("decoded_sha256"),
    )


def op4_exact_dedup(spark, sf_dir):
    return exact_dedup.group_copies(table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_url_filter(spark, sf_dir):
    return url_filter.judge(table(spark, sf_dir, "pages", "page_id", "url"))


def op6_language_id(spark, sf_dir):
    return lang_id.identify(table(spark, sf_dir, "documents", "doc_id", "lang", "text"))


def op7_context_mixing(spark, sf_dir):
    return context_mixing.score(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_nn_descent(spark, sf_dir):
    return nn_descent.nearest(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), k=20, every=20)


def op9_token_file(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return simple8b.round_trip(docs).select(
        "doc_id", "start", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.crc32("ids").alias("ids_crc32")
    )


def op10_packing(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "source", "text")
    return packing.pack(docs).select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "source", "round")


QUERIES = {
    "op1_secret_scan": op1_secret_scan,
    "op2_ngram_join": op2_ngram_join,
    "op3_bpe": op3_bpe,
    "op5_url_filter": op5_url_filter,
    "op6_language_id": op6_language_id,
    "op7_context_mixing": op7_context_mixing,
    "op8_nn_descent": op8_nn_descent,
    "op9_token_file": op9_token_file,
    "op10_packing": op10_packing,
    "op4_exact_dedup": op4_exact_dedup,
}

ORACLES = {
    "op2_ngram_join": r"""
        WITH RECURSIVE words AS (
            SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
            FROM documents),
        shingles AS (
            SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
                                                WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS shingle
            FROM words),
        sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
        shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM shingles a JOIN shingles b USING (shingle) WHERE a.doc_id < b.doc_id GROUP BY ALL),
        links AS (SELECT x, y FROM shared JOIN sizes s ON s.doc_id = x JOIN sizes t ON t.doc_id = y WHERE 100 * c >= 80 * (s.n + t.n - c)),
        ways AS (SELECT x AS u, y AS v FROM links UNION SELECT y, x FROM links),
        reach(u, v) AS (SELECT u, v FROM ways UNION SELECT r.u, w.v FROM reach r JOIN ways w ON w.u = r.v)
        SELECT d.doc_id, coalesce(any_value(n), 0) AS n_shingles, least(d.doc_id, coalesce(min(v), d.doc_id)) AS component_id
        FROM documents d LEFT JOIN sizes USING (doc_id) LEFT JOIN reach ON u = d.doc_id GROUP BY d.doc_id
    """,
    "op4_exact_dedup": """
        SELECT doc_id,
               max(doc_id) OVER same AS keep_id,
               count(*) OVER same AS group_size,
               doc_id = max(doc_id) OVER same AS kept,
               sha256(coalesce(text, '')) AS text_sha256
        FROM documents
        WINDOW same AS (PARTITION BY coalesce(text, ''))
    """,
}


def shipped(query):
    def run(spark, sf_dir):
        ship(spark)
        return query(spark, sf_dir)

    run.__name__ = query.__name__
    run.__doc__ = query.__doc__
    return run


def queries():
    return {name: shipped(query) for name, query in QUERIES.items()}


def oracle_sql():
    return dict(ORACLES)
