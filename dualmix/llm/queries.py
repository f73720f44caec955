"""The corpus operators applied to whole tables: one query for each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dualmix.llm import chat, decontaminate, edits, fingerprint, grammar, neardup, packing, quality, secrets, substrings
from dualmix.llm.common import table
from dualmix.llm.tokens import tokenizer_path


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.deduplicate(table(spark, sf_dir, "documents"))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op3_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return chat.digest(chat.format_chats(rows.unionByName(chat.tricky(spark))))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.classes(table(spark, sf_dir, "documents"))


def op5_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(decontaminate.scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def op6_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.compare_edited(table(spark, sf_dir, "documents"))


def op7_edit_aware_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("edits", edits.sample_edits(F.col("text")))
    return edits.recount(docs, tokenizer_path("byte_bpe_50k.json"))


def op8_grammar_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grammar.round_trip(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents"))


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.predict(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_substring_dedup": op1_substring_dedup,
    "op2_best_fit_packing": op2_best_fit_packing,
    "op3_chat_formatting": op3_chat_formatting,
    "op4_near_duplicates": op4_near_duplicates,
    "op5_benchmark_decontamination": op5_benchmark_decontamination,
    "op6_document_fingerprints": op6_document_fingerprints,
    "op7_edit_aware_counts": op7_edit_aware_counts,
    "op8_grammar_ids": op8_grammar_ids,
    "op9_secret_scan": op9_secret_scan,
    "op10_quality_classifier": op10_quality_classifier,
}

ORACLES: dict[str, str] = {
    "op1_substring_dedup": r"""
        WITH split AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce("text", ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
        word AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM split),
        wind AS (SELECT doc_id, p, array_to_string(w[p:p+34], ' ') AS said
            FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 34)) AS p FROM split)),
        twice AS (SELECT doc_id, p FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY said) AS n FROM wind) WHERE n > 1),
        marked AS (SELECT word.doc_id, word.p, word.word, max(CASE WHEN twice.p IS NULL THEN 0 ELSE 1 END)
                OVER (PARTITION BY word.doc_id ORDER BY word.p ROWS BETWEEN 34 PRECEDING AND CURRENT ROW) AS gone
            FROM word LEFT JOIN twice ON word.doc_id = twice.doc_id AND word.p = twice.p),
        kept AS (SELECT doc_id, sum(gone) AS n, string_agg(word, ' ' ORDER BY p) FILTER (WHERE gone = 0) AS said FROM marked GROUP BY doc_id)
        SELECT split.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(kept.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept.said, '')) AS kept_sha256
        FROM split LEFT JOIN kept ON split.doc_id = kept.doc_id""",
    "op5_benchmark_decontamination": r"""
        WITH doc AS (SELECT doc_id, list_filter(regexp_split_to_array(lower_ascii, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w
            FROM (SELECT doc_id, translate(coalesce("text", ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS lower_ascii FROM documents)),
        item AS (SELECT item_id, list_filter(regexp_split_to_array(lower_ascii, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w
            FROM (SELECT item_id, translate(coalesce("text", ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS lower_ascii FROM benchmark)),
        pattern AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[p:p+9], ' ') AS said
            FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - 9))) AS p FROM item WHERE len(w) > 0)),
        sizes AS (SELECT DISTINCT n FROM pattern),
        spot AS (SELECT doc_id, sizes.n, p, array_to_string(w[p:p+sizes.n-1], ' ') AS said
            FROM (SELECT doc_id, w, unnest(generate_series(1, len(w))) AS p FROM doc), sizes WHERE p + sizes.n - 1 <= len(w)),
        hit AS (SELECT spot.doc_id, spot.p, spot.n, pattern.item_id FROM spot JOIN pattern ON spot.n = pattern.n AND spot.said = pattern.said),
        words AS (SELECT doc_id, count(DISTINCT place) AS n_hit FROM (SELECT doc_id, unnest(generate_series(p, p + n - 1)) AS place FROM hit) GROUP BY doc_id),
        items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS listed FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM hit) GROUP BY doc_id)
        SELECT doc.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
            sha256(coalesce(listed, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM doc LEFT JOIN words ON doc.doc_id = words.doc_id LEFT JOIN items ON doc.doc_id = items.doc_id""",
    "op3_chat_formatting": r"""
        WITH rows AS (
            SELECT conv_id, turn, coalesce(role, '') AS role, coalesce("text", '') AS said FROM conversations
            UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
            UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
        marked AS (SELECT *, CASE WHEN role = lag(role) OVER w THEN 0 ELSE 1 END AS begins FROM rows
            WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, said)),
        sized AS (SELECT *, length(said) + length(said) - length(replace(replace(replace(said, '\', ''), '#', ''), '<', '')) AS shown,
            CASE WHEN begins = 1 THEN 4 + length(role) + 2 + 8 ELSE 7 END AS control FROM marked)
        SELECT conv_id, count(*) AS n_turns,
            sha256(string_agg(role || chr(10) || said || chr(10), '' ORDER BY turn, role, said)) AS turns_sha256,
            CAST(coalesce(sum(length(said)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
            sha256(coalesce(string_agg(said, '' ORDER BY turn, role, said) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
            CAST(sum(shown + control) AS BIGINT) AS formatted_chars, CAST(sum(begins) AS BIGINT) AS n_blocks
        FROM sized GROUP BY conv_id""",
}
