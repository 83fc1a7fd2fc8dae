"""The contract queries of the subpackage: name -> (spark, sf_dir) -> DataFrame, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chroma, exact_dedup, jaccard_join, language, licenses, mixing, packing, pii, secrets, substring_dedup
from .common import table


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring_dedup.remove_repeats(table(spark, sf_dir, "documents"), window=50)
    return found.select("doc_id", "n_words", "n_removed", "kept_sha256")


def op2_chroma_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no sound: each vector is played as a tone row, and every 50th recording is searched in all."""
    prints = chroma.fingerprint(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", chroma.play_notes)
    return chroma.search(prints, F.col("id") % 50 == 0).withColumnRenamed("id", "vec_id")


def op3_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.similar_groups(table(spark, sf_dir, "documents"), width=4, num=85, den=100)


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.dedup(table(spark, sf_dir, "documents")).drop("mark")


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents"))


#: Target totals as multiples of the natural ones: toxic text goes, good text is seen more often.
MIX = {"good": 1.25, "low": 1.0, "toxic": 0.0}


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return mixing.mix(docs, mixing.domain_of(table(spark, sf_dir, "labels")), MIX)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    profiles = language.learn(docs.filter(F.col("doc_id").isNotNull() & ~language.held_out("doc_id")))
    said = language.predict(docs, profiles)
    return said.select("doc_id", language.held_out("doc_id").alias("held_out"), "lang_pred", "score")


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_substring_dedup": op1_substring_dedup,
    "op2_chroma_fingerprints": op2_chroma_fingerprints,
    "op3_ngram_jaccard_join": op3_ngram_jaccard_join,
    "op4_best_fit_packing": op4_best_fit_packing,
    "op5_license_scan": op5_license_scan,
    "op6_exact_dedup": op6_exact_dedup,
    "op7_secret_scan": op7_secret_scan,
    "op8_mixing": op8_mixing,
    "op9_language_id": op9_language_id,
    "op10_pii": op10_pii,
}

ORACLES: dict[str, str] = {
    "op1_substring_dedup": r"""
        WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
             win AS (SELECT doc_id, i, array_to_string(ws[i:i + 49], ' ') AS body
                     FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM w WHERE len(ws) >= 50)),
             lead AS (SELECT body, min(doc_id) AS first_doc FROM win GROUP BY body),
             gone AS (SELECT doc_id, list(DISTINCT i + k) AS places
                      FROM (SELECT doc_id, i FROM win JOIN lead USING (body) WHERE first_doc < doc_id),
                           (SELECT unnest(range(0, 50)) AS k)
                      GROUP BY doc_id),
             kept AS (SELECT doc_id, len(ws) AS n,
                             CASE WHEN places IS NULL THEN ws
                                  ELSE list_transform(list_filter(range(1, len(ws) + 1), lambda j: NOT list_contains(places, j)), lambda j: ws[j]) END AS ks
                      FROM w LEFT JOIN gone USING (doc_id))
        SELECT doc_id, n AS n_words, n - len(ks) AS n_removed, sha256(coalesce(array_to_string(ks, ' '), '')) AS kept_sha256
        FROM kept""",
    "op3_ngram_jaccard_join": r"""
        WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
                             FROM documents),
             s AS (SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN []
                                              WHEN len(ws) < 4 THEN [array_to_string(ws, ' ')]
                                              ELSE list_distinct(list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' '))) END) AS g
                   FROM w),
             n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
             met AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS both_have FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY ALL),
             link AS (SELECT a, b FROM met JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * both_have >= 85 * (p.n + q.n - both_have)),
             reach AS (SELECT doc_id, doc_id AS c FROM documents
                       UNION SELECT link.b, reach.c FROM reach JOIN link ON link.a = reach.doc_id)
        SELECT doc_id, coalesce(max(n.n), 0) AS n_shingles, min(c) AS component_id
        FROM reach LEFT JOIN n USING (doc_id) GROUP BY doc_id""",
    "op6_exact_dedup": r"""
        WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS points,
                          sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256
                   FROM documents)
        SELECT doc_id,
               first_value(doc_id) OVER w AS keep_id,
               count(*) OVER (PARTITION BY text_sha256) AS group_size,
               doc_id = first_value(doc_id) OVER w AS kept,
               text_sha256
        FROM d
        WINDOW w AS (PARTITION BY text_sha256 ORDER BY points DESC, doc_id
                     ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
}
