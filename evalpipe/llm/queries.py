"""The registered queries of the operators, over whole tables with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evalpipe.llm import language_id, near_dup, packing, quality, substring_dedup, token_store, warc
from evalpipe.llm.decontaminate import contamination
from evalpipe.llm.exact_dedup import exact_classes
from evalpipe.llm.frames import Scratch
from evalpipe.llm.licenses import license_scan
from evalpipe.llm.sampling import is_training


def _table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*cols)


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = contamination(_table(spark, sf_dir, "documents", "doc_id", "text"), _table(spark, sf_dir, "benchmark", "item_id", "text"))
    ids = F.array_sort(F.transform("hit_items", lambda x: x.cast("string")))
    return out.select("doc_id", "n_words", "n_hit", F.size("hit_items").cast("long").alias("n_items"), F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), "contaminated")


def op2_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = license_scan(_table(spark, sf_dir, "documents", "doc_id", "text"))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    out = language_id.identify(docs.drop("lang"), language_id.fit_from(docs))
    return out.select("doc_id", (~is_training()).alias("held_out"), "lang_pred", "score", "rejected")


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.classes(_table(spark, sf_dir, "documents", "doc_id", "text"), Scratch(spark))


def _vocabulary() -> str:
    from evalpipe import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = Scratch(spark).path("tokens")
    token_store.write_tokens(_table(spark, sf_dir, "documents", "doc_id", "text"), path, _vocabulary(), end_id=2)
    return token_store.digests(spark, path)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents", "doc_id", "text")
    out = quality.score(docs, quality.fit_from(docs, _table(spark, sf_dir, "labels", "doc_id", "quality")))
    return out.select("doc_id", (~is_training()).alias("held_out"), "score", "predicted")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = packing.pieces(_table(spark, sf_dir, "documents", "doc_id", "text"), _vocabulary(), end_id=0)
    return packing.pack(parts, Scratch(spark))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup.remove_repeats(_table(spark, sf_dir, "documents", "doc_id", "text"), Scratch(spark))
    return out.select("doc_id", "n_words", "n_removed", "kept_sha256")


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_classes(_table(spark, sf_dir, "documents", "doc_id", "text"))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark)
    path = scratch.path("archives")
    warc.write_archives(_table(spark, sf_dir, "pages", "page_id", "url", "html"), path)
    entries = scratch.keep(warc.read_captures(spark, path), "captures")
    return warc.merge_index(entries).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url_key")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k.startswith("op") and k[2].isdigit()}


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = rf"regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


def oracle_sql() -> dict[str, str]:
    return {
        "op1_decontaminate": rf"""
            WITH b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
            bw AS (SELECT DISTINCT item_id, len(g) AS k, array_to_string(g, ' ') AS g
                   FROM (SELECT item_id, w[i : i + least(10, len(w)) - 1] AS g
                         FROM (SELECT item_id, w, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i FROM b WHERE len(w) > 0))),
            ks AS (SELECT DISTINCT k FROM bw),
            d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
            dw AS (SELECT doc_id, k, i, array_to_string(w[i : i + k - 1], ' ') AS g
                   FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, ks WHERE len(w) >= k)),
            hit AS (SELECT doc_id, i, dw.k, item_id FROM dw JOIN bw ON dw.k = bw.k AND dw.g = bw.g),
            hw AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hit) GROUP BY doc_id),
            it AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids
                   FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY doc_id)
            SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
                   CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
            FROM d LEFT JOIN hw USING (doc_id) LEFT JOIN it USING (doc_id)""",
        "op8_substring_dedup": r"""
            WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
            g AS (SELECT doc_id, i, array_to_string(w[i : i + 12], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13)),
            m AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY g) AS first_id FROM g),
            gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 13)) AS p FROM m WHERE first_id < doc_id),
            x AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id)
            SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(ps), 0) AS BIGINT) AS n_removed,
                   sha256(coalesce(array_to_string(list_transform(list_filter(list_zip(w, range(1, len(w) + 1)), lambda z: NOT list_contains(coalesce(ps, []), z[2])), lambda z: z[1]), ' '), '')) AS kept_sha256
            FROM d LEFT JOIN x USING (doc_id)""",
        "op9_exact_dedup": """
            SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept,
                   sha256(coalesce(text, '')) AS text_sha256
            FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))""",
    }
