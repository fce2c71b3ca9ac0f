"""One query for each operator, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from nested_boxes import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, language, licenses, minhash, packing, pseudonyms, quality, suffix_dedup, token_counts, topk
from .textcore import table

#: The pseudonym key of queries and tests; a real run passes its own secret.
DEMO_KEY = b"nested boxes demonstration key 01"


def op1_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "class_id", "class_size", "n_links", "is_kept")


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents"))


def op3_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pseudonyms.digest(pseudonyms.hide_private(docs, DEMO_KEY))


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    profiles = language.learn(docs.where(~language.held_out()))
    found = language.identify(docs.select("doc_id", "text"), profiles)
    return found.select("doc_id", language.held_out().alias("held_out"), F.col("__lang").alias("lang_pred"), F.col("__score").alias("score"))


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digest(suffix_dedup.remove_repeats(table(spark, sf_dir, "documents")))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    phrases = decontaminate.phrase_sets(table(spark, sf_dir, "benchmark"))
    return decontaminate.digest(decontaminate.find_leaks(table(spark, sf_dir, "documents"), phrases))


def op8_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.col("source").alias("host"), F.concat_ws("/", "source", "lang").alias("path"))
    return quality.classify(docs, table(spark, sf_dir, "labels"))


def license_base_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of the license scan that follow from the base phrases alone."""
    return op2_license_scan(spark, sf_dir).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_minhash_dedup, op2_license_scan, op3_pseudonyms, op4_language, op5_suffix_dedup, op6_packing, op7_decontaminate, op8_topk, op9_token_counts, op10_quality, license_base_places, pipeline]
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


WORDS_SQL = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"



def _runs(length: int) -> str:
    """(doc_id, a, b): maximal runs of bytes (d.h holds them as hexadecimal digits) in strings of a length that start at another place too."""
    return f"""SELECT doc_id, min(s) AS a, max(s) + {length} AS b FROM (
            SELECT doc_id, s, sum(fresh) OVER (PARTITION BY doc_id ORDER BY s) AS run FROM (
                SELECT doc_id, s, CASE WHEN s <= lag(s) OVER (PARTITION BY doc_id ORDER BY s) + {length} THEN 0 ELSE 1 END AS fresh FROM (
                    SELECT doc_id, s, count(*) OVER (PARTITION BY k) AS times FROM (
                        SELECT doc_id, s, hash(substr(h, 2 * s + 1, {2 * length})) AS k
                        FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - {length - 1})) AS s FROM d WHERE length(h) >= {2 * length}))
                ) WHERE times > 1)) GROUP BY doc_id, run"""


#: Where SQL can say it over whole tables in reasonable time.
ORACLES = {
    "op1_minhash_dedup": f"""
        WITH RECURSIVE d AS (SELECT doc_id, {WORDS_SQL} AS w FROM documents),
        s AS (
            SELECT doc_id, gram, count(*) AS c
            FROM (SELECT doc_id, hash(list_slice(w, i, i + 4)) AS gram FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE len(w) > 0))
            GROUP BY doc_id, gram
        ),
        n AS (SELECT doc_id, sum(c) AS n FROM s GROUP BY doc_id),
        met AS (SELECT a.doc_id AS a, b.doc_id AS b, sum(least(a.c, b.c)) AS shared FROM s a JOIN s b ON a.gram = b.gram AND a.doc_id < b.doc_id GROUP BY ALL),
        l AS (SELECT met.a, met.b FROM met JOIN n x ON x.doc_id = met.a JOIN n y ON y.doc_id = met.b WHERE 10 * shared >= 8 * (x.n + y.n - shared)),
        e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
        reach AS (SELECT doc_id AS a, doc_id AS b FROM d UNION SELECT reach.a, e.b FROM reach JOIN e ON reach.b = e.a),
        root AS (SELECT a AS doc_id, min(b) AS class_id FROM reach GROUP BY a),
        k AS (SELECT class_id, count(*) AS class_size FROM root GROUP BY class_id),
        degree AS (SELECT a AS doc_id, count(*) AS n_links FROM e GROUP BY a)
        SELECT doc_id, class_id, class_size, coalesce(n_links, 0) AS n_links, doc_id = class_id AS is_kept
        FROM root JOIN k USING (class_id) LEFT JOIN degree USING (doc_id)""",
    "license_base_places": f"""
        WITH d AS (SELECT doc_id, {WORDS_SQL} AS w FROM documents),
        p AS (
            SELECT doc_id, i - 1 AS place, CASE WHEN w[i] = 'cc' AND w[i + 1] = 'by' THEN 'cc-by'
                WHEN w[i] = 'general' AND w[i + 1] = 'public' AND w[i + 2] = 'license' THEN 'gpl'
                WHEN w[i] = 'all' AND w[i + 1] = 'rights' AND w[i + 2] = 'reserved' THEN 'reserved' END AS label
            FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM d)
        ),
        f AS (SELECT doc_id, count(*) AS n_base, min(place) AS first_word, max(place) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM p WHERE label IS NOT NULL GROUP BY doc_id)
        SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels
        FROM d LEFT JOIN f USING (doc_id)""",
    "op5_suffix_dedup": f"""
        WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
        gone AS ({_runs(400)}),
        again AS ({_runs(256)}),
        gaps AS (SELECT doc_id, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS x, a AS y FROM gone UNION ALL SELECT doc_id, max(b), 1000000000 FROM gone GROUP BY doc_id),
        kept AS (SELECT doc_id, string_agg(substr(h, 2 * x + 1, 2 * (y - x)), '' ORDER BY x) AS rest FROM gaps JOIN d USING (doc_id) GROUP BY doc_id),
        g AS (SELECT doc_id, CAST(sum(b - a) AS BIGINT) AS n_removed, count(*) AS n_spans FROM gone GROUP BY doc_id),
        r AS (SELECT doc_id, CAST(sum(b - a) AS BIGINT) AS n_repeated FROM again GROUP BY doc_id)
        SELECT doc_id, length(h) // 2 AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans,
            sha256(unhex(coalesce(rest, h))) AS kept_sha256, coalesce(n_repeated, 0) AS n_repeated
        FROM d LEFT JOIN g USING (doc_id) LEFT JOIN kept USING (doc_id) LEFT JOIN r USING (doc_id)""",
    "op7_decontaminate": f"""
        WITH d AS (SELECT doc_id, {WORDS_SQL} AS w FROM documents),
        b AS (SELECT CAST(item_id AS VARCHAR) AS item_id, {WORDS_SQL} AS w FROM benchmark),
        bw AS (
            SELECT DISTINCT item_id, list_slice(w, s, s + least(10, len(w)) - 1) AS win
            FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS s FROM b WHERE len(w) > 0)
        ),
        sizes AS (SELECT DISTINCT len(win) AS n FROM bw),
        dw AS (
            SELECT doc_id, s, n, list_slice(w, s, s + n - 1) AS win
            FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, sizes WHERE len(w) >= n)
        ),
        hits AS (SELECT dw.doc_id, dw.s, dw.n, bw.item_id FROM dw JOIN bw ON dw.win = bw.win),
        words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hits) GROUP BY doc_id),
        items AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS names FROM (SELECT DISTINCT doc_id, item_id FROM hits) GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
            sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id)""",
    "op8_topk": """
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings),
        s AS (
            SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2])) AS score
            FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id
        ),
        r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
        SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, CAST(score AS BIGINT) AS score FROM r WHERE rank <= 20""",
}
