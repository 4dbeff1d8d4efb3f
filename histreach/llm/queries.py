"""The registered queries of the corpus operators, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import block_repeats, byte_repeats, decontaminate, fixity, jaccard_join, packing, pii, quality, token_files, wrappers
from .common import documents


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(documents(spark, sf_dir))


def op2_word_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = block_repeats.find_and_remove(documents(spark, sf_dir))
    return found.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.counts(documents(spark, sf_dir))


def op4_fixity_audit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixity.drill(spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "state")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op6_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wrappers.extract(spark.read.parquet(f"{sf_dir}/pages.parquet")).withColumn("n_chars", F.length("text").cast("long"))


def op7_byte_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = byte_repeats.find_and_remove(documents(spark, sf_dir))
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.classes(documents(spark, sf_dir))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score(documents(spark, sf_dir))


QUERIES = {f.__name__: f for f in (op1_personal_data, op2_word_repeats, op3_token_counts, op4_fixity_audit, op5_decontamination, op6_main_text, op7_byte_repeats, op8_packing, op9_jaccard_join, op10_quality_rules)}
_WORDS = "list_filter(string_split_regex({0}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')"
_SMALL = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
ORACLE_SQL: dict[str, str] = {
    "op2_word_repeats": f"""
        WITH w AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS ws FROM documents),
        win AS (SELECT doc_id, i, md5(array_to_string(ws[i:i + 49], ' ')) AS s FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM w WHERE len(ws) >= 50)),
        least AS (SELECT s, min(doc_id) AS m FROM win GROUP BY s),
        gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS k FROM win JOIN least USING (s) WHERE m < doc_id),
        each AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS k FROM w),
        kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY k) AS t FROM each ANTI JOIN gone USING (doc_id, k) GROUP BY 1)
        SELECT w.doc_id, CAST(len(ws) AS BIGINT) AS n_words, (SELECT count(*) FROM gone g WHERE g.doc_id = w.doc_id) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
        FROM w LEFT JOIN kept USING (doc_id)""",
    "op4_fixity_audit": "SELECT page_id, CASE WHEN page_id % 193 = 2 THEN 'missing' ELSE 'damaged' END AS state FROM pages WHERE page_id % 193 = 2 OR page_id % 97 = 1 AND length(html) > 0",
    "op9_jaccard_join": f"""
        WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format(_SMALL)} AS ws FROM documents),
        g AS (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')] ELSE list_distinct(list_transform(range(1, len(ws) - 1), lambda i: array_to_string(ws[i:i + 2], ' '))) END AS g FROM w),
        e AS (SELECT doc_id, len(g) AS n, unnest(g) AS t FROM g),
        link AS (SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.t = b.t AND a.doc_id <> b.doc_id AND 100 * least(a.n, b.n) >= 90 * greatest(a.n, b.n) GROUP BY 1, 2, a.n, b.n HAVING 100 * count(*) >= 90 * (a.n + b.n - count(*))),
        walk(a, b) AS (SELECT doc_id, doc_id FROM g UNION SELECT walk.a, link.b FROM walk JOIN link ON walk.b = link.a)
        SELECT g.doc_id, CAST(len(g.g) AS BIGINT) AS n_shingles, min(walk.b) AS component_id FROM g JOIN walk ON walk.a = g.doc_id GROUP BY g.doc_id, g.g""",
}
