"""The corpus queries over the given tables, with SQL where SQL can express them."""

from __future__ import annotations

import string

from hdvec import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hdvec.llm import bpe, decontaminate, exact_dedup, langid, license_scan, line_dedup, lm_score, simhash, substring, warc

UP, LOW = string.ascii_uppercase, string.ascii_lowercase
RANKS = "byte_bpe_multi_50k.tiktoken"


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.license_scan(_docs(spark, sf_dir))


def op2_warc_bundles(spark: SparkSession, sf_dir: str) -> DataFrame:
    bundles = warc.write_bundles(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return warc.read_bundles(bundles).drop("url")


def op3_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.lm_scores(_docs(spark, sf_dir)).select(
        "doc_id", "n_words", "n_backoff", F.round("log_score", 3).alias("log_score"), F.round("mean_log", 6).alias("mean_log")
    )


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_dedup(_docs(spark, sf_dir)).select(
        "doc_id", "n_lines", "n_deleted", F.sha2(F.coalesce("kept", F.lit("")).cast("binary"), 256).alias("kept_sha256")
    )


def op5_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.simhash_dedup(_docs(spark, sf_dir))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = decontaminate.decontaminate(_docs(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return pairs.select("doc_id", "item_id", F.round("coverage", 6).alias("coverage"), F.size("tiles").cast("long").alias("n_tiles"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(_docs(spark, sf_dir))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(_docs(spark, sf_dir))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(_docs(spark, sf_dir), _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN, with_ids=False)


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.substring_dedup(_docs(spark, sf_dir), with_text=False)


def queries() -> dict:
    ops = (op1_license_scan, op2_warc_bundles, op3_lm_score, op4_line_dedup, op5_simhash_dedup, op6_decontaminate, op7_language_id, op8_exact_dedup, op9_byte_bpe, op10_substring_dedup)
    return {f.__name__: f for f in ops}


SPLIT = r"list_filter(string_split_regex({0}, '[\x20\x09-\x0D]+'), lambda x: x <> '')"

ORACLES = {
    "op2_warc_bundles": """
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
g AS (SELECT body, max(page_id) AS top FROM p WHERE strlen(body) >= 1000 GROUP BY body)
SELECT p.page_id, CAST(strlen(p.body) AS BIGINT) AS payload_bytes, sha1(p.body) AS payload_digest,
       CASE WHEN top > page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN top > page_id THEN top END AS refers_to
FROM p LEFT JOIN g ON p.body = g.body""",
    "op3_lm_score": f"""
WITH l AS (SELECT doc_id, {SPLIT.format(f"translate(coalesce(text, ''), '{UP}', '{LOW}')")} AS ws FROM documents),
w AS (SELECT doc_id, unnest(range(1, len(ws) + 1)) AS p, unnest(ws) AS w FROM l),
g AS (SELECT doc_id, w, lag(w, 1) OVER d AS a, lag(w, 2) OVER d AS b FROM w WINDOW d AS (PARTITION BY doc_id ORDER BY p)),
c1 AS (SELECT w, count(*) AS n FROM g GROUP BY ALL),
c2 AS (SELECT a, w, count(*) AS n FROM g WHERE a IS NOT NULL GROUP BY ALL),
c3 AS (SELECT b, a, w, count(*) AS n FROM g WHERE b IS NOT NULL GROUP BY ALL),
k AS (SELECT g.doc_id, g.a, g.b, u.n AS n1, p.n AS na, t.n AS n2, q.n AS nba, r.n AS n3, (SELECT count(*) FROM g) AS total
      FROM g JOIN c1 u ON u.w = g.w LEFT JOIN c1 p ON p.w = g.a LEFT JOIN c2 t ON t.a = g.a AND t.w = g.w
      LEFT JOIN c2 q ON q.a = g.b AND q.w = g.a LEFT JOIN c3 r ON r.b = g.b AND r.a = g.a AND r.w = g.w),
s AS (SELECT doc_id,
        CASE WHEN n3 >= 2 THEN n3 / nba
             WHEN n2 >= 2 THEN (CASE WHEN b IS NULL THEN 1 ELSE 0.4 END) * n2 / na
             ELSE (CASE WHEN a IS NULL THEN 1 WHEN b IS NULL THEN 0.4 ELSE 0.4 * 0.4 END) * n1 / total END AS score,
        CASE WHEN b IS NOT NULL THEN n3 < 2 WHEN a IS NOT NULL THEN n2 < 2 ELSE false END AS lower_order
      FROM k),
d AS (SELECT doc_id, count(*) AS n_words, CAST(sum(CAST(lower_order AS INT)) AS BIGINT) AS n_backoff, sum(ln(CAST(score AS DOUBLE))) AS log_score FROM s GROUP BY doc_id)
SELECT doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_backoff, 0) AS n_backoff,
       round(coalesce(log_score, 0), 3) AS log_score, round(log_score / n_words, 6) AS mean_log
FROM documents LEFT JOIN d USING (doc_id)""",
    "op4_line_dedup": """
WITH l AS (SELECT doc_id, CASE WHEN coalesce(text, '') = '' THEN [] ELSE string_split(text, chr(10)) END AS ls FROM documents),
e AS (SELECT doc_id, unnest(range(1, len(ls) + 1)) AS i, unnest(ls) AS line FROM l),
f AS (SELECT doc_id, i, rtrim(line, ' ' || chr(9) || chr(13)) AS t, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS p FROM e WHERE rtrim(line, ' ' || chr(9) || chr(13)) <> ''),
r AS (SELECT doc_id, p, t, lead(t) OVER (PARTITION BY doc_id ORDER BY p) AS u FROM f),
h AS (SELECT doc_id, p, row_number() OVER (PARTITION BY t, u ORDER BY doc_id, p) AS nth FROM r WHERE u IS NOT NULL),
x AS (SELECT DISTINCT doc_id, p + k AS p FROM h, (VALUES (0), (1)) AS v(k) WHERE nth > 1),
g AS (SELECT f.doc_id, f.i FROM x JOIN f USING (doc_id, p)),
o AS (SELECT e.doc_id, string_agg(line, chr(10) ORDER BY e.i) FILTER (g.i IS NULL) AS kept, count(g.i) AS n_deleted, count(*) AS n_lines
      FROM e LEFT JOIN g ON g.doc_id = e.doc_id AND g.i = e.i GROUP BY e.doc_id)
SELECT doc_id, coalesce(n_lines, 0) AS n_lines, coalesce(n_deleted, 0) AS n_deleted, sha256(coalesce(kept, '')) AS kept_sha256
FROM documents LEFT JOIN o USING (doc_id)""",
    "op8_exact_dedup": f"""
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), '{UP}', '{LOW}') AS t FROM documents),
g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM n GROUP BY t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(n.t) AS text_sha256 FROM n JOIN g ON n.t = g.t""",
    "op10_substring_dedup": f"""
WITH l AS (SELECT doc_id, {SPLIT.format("coalesce(text, '')")} AS ws FROM documents),
s AS (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS p FROM l WHERE len(ws) >= 50),
v AS (SELECT doc_id, p, array_to_string(ws[p:p + 49], ' ') AS win FROM s),
m AS (SELECT win, min(doc_id) AS first_doc FROM v GROUP BY win HAVING min(doc_id) < max(doc_id)),
h AS (SELECT doc_id, p, true AS hit FROM v JOIN m USING (win) WHERE doc_id > first_doc),
w AS (SELECT doc_id, unnest(range(1, len(ws) + 1)) AS p, unnest(ws) AS w FROM l),
c AS (SELECT w.doc_id, w.p, w.w, coalesce(bool_or(hit) OVER (PARTITION BY w.doc_id ORDER BY w.p ROWS BETWEEN 49 PRECEDING AND CURRENT ROW), false) AS gone
      FROM w LEFT JOIN h ON h.doc_id = w.doc_id AND h.p = w.p),
o AS (SELECT doc_id, count(*) AS n_words, count(*) FILTER (gone) AS n_removed, string_agg(w, ' ' ORDER BY p) FILTER (NOT gone) AS kept FROM c GROUP BY doc_id)
SELECT doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM documents LEFT JOIN o USING (doc_id)""",
}
