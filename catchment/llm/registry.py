"""Queries of this subpackage, each over its whole table, and their DuckDB oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontamination, language_id, language_model, nearest_vectors, packing, quality, shared, simhash, site_style, token_counts, warc


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text", "lang")
    held_out = shared.crc_mod(F.col("doc_id"), 5) == 0
    found = language_id.identify(docs, language_id.fit(docs, ~held_out))
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "margin", "rejected")


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text")
    found = simhash.near_duplicates(docs, shared.Scratch(spark, "op8"))
    return found.select("doc_id", simhash.hexadecimal(F.col("fp")).alias("fingerprint"), F.col("component").alias("component_id"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text", "source")
    return packing.pack(docs, shared.Scratch(spark, "op9"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text")
    items = shared.pinned(spark, f"{sf_dir}/benchmark.parquet", "item_id", "text")
    return decontamination.contaminated(docs, items).drop("spans")


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text")
    labels = shared.pinned(spark, f"{sf_dir}/labels.parquet", "doc_id", "quality")
    held_out = shared.crc_mod(F.col("doc_id"), 3) == 1
    model = quality.fit(docs, labels, ~held_out, shared.Scratch(spark, "op7"))
    return quality.score(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = shared.pinned(spark, f"{sf_dir}/pages.parquet", "page_id", "url", "html")
    return warc.read_archives(warc.write_archives(pages, shared.Scratch(spark, "op5"))).drop("url")


def op6_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.pinned(spark, f"{sf_dir}/documents.parquet", "doc_id", "text")
    held_out = shared.crc_mod(F.col("doc_id"), 5) == 1
    found = language_model.score(docs, ~held_out, shared.Scratch(spark, "op6"))
    return found.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op1_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    table = shared.pinned(spark, f"{sf_dir}/embeddings.parquet", "vec_id", "embedding")
    return nearest_vectors.search(table, F.col("vec_id") % 20 == 0, shared.Scratch(spark, "op1"))


def op2_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = shared.pinned(spark, f"{sf_dir}/pages.parquet", "page_id", "url", "html")
    return site_style.extract(pages, shared.Scratch(spark, "op2"))


QUERIES = {f.__name__: f for f in (op1_nearest_vectors, op2_main_text, op3_token_counts, op4_language_id, op5_warc, op6_language_model, op7_quality, op8_simhash, op9_packing, op10_decontamination)}
_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
ORACLES: dict[str, str] = {
    "op10_decontamination": f"""
        WITH d AS (SELECT doc_id, {_WORDS} AS ws FROM documents), b AS (SELECT item_id, {_WORDS} AS ws FROM benchmark),
        win AS (SELECT DISTINCT item_id, n, array_to_string(ws[i:i + n - 1], ' ') AS g FROM (SELECT item_id, ws, least(10, len(ws)) AS n, unnest(range(1, len(ws) - least(10, len(ws)) + 2)) AS i FROM b WHERE len(ws) > 0)),
        here AS (SELECT doc_id, n, i, array_to_string(ws[i:i + n - 1], ' ') AS g FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM win))),
        occ AS (SELECT doc_id, i, n, item_id FROM here JOIN win USING (g, n)),
        hit AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM occ) GROUP BY doc_id),
        its AS (SELECT doc_id, count(DISTINCT item_id) AS n, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM occ GROUP BY doc_id)
        SELECT d.doc_id, len(ws) AS n_words, coalesce(hit.n, 0) AS n_hit, coalesce(its.n, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(hit.n, 0) > 0 AS contaminated
        FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)""",
    "op5_warc": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS hex FROM pages),
        f AS (SELECT hex, max(page_id) AS response FROM p GROUP BY hex)
        SELECT p.page_id, octet_length(encode(body)) AS payload_bytes,
          array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
            CAST(1 + ((CAST('0x' || substr(p.hex, 1 + 5 * (i // 4), 5) AS BIGINT) >> (15 - 5 * (i % 4))) & 31) AS BIGINT), 1)), '') AS payload_digest,
          CASE WHEN p.page_id = response THEN 'response' ELSE 'revisit' END AS record_type,
          CASE WHEN p.page_id <> response THEN response END AS refers_to
        FROM p JOIN f USING (hex)""",
}
