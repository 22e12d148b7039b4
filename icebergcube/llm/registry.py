"""Queries of this subpackage and, where SQL can express them, their SQL.

No operator's whole result can be said in SQL, but parts can: the queries named llm_* take those columns of the
operators' results that DuckDB can work out from the tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontamination, jaccard, licenses, packing, pii, sharding, sketches, toxicity, warc

QUERIES = {
    "op1_sharding": sharding.op1_sharding,
    "op2_chat": chat.op2_chat,
    "op3_licenses": licenses.op3_licenses,
    "op4_pii": pii.op4_pii,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_packing": packing.op6_packing,
    "op7_decontamination": decontamination.op7_decontamination,
    "op8_jaccard": jaccard.op8_jaccard,
    "op9_fingerprints": sketches.op9_fingerprints,
    "op10_warc": warc.op10_warc,
}



def warc_payloads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.op10_warc(spark, sf_dir).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def edited_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sketches.op9_fingerprints(spark, sf_dir).select("doc_id", "n_chars", "edited_sha256")


def license_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.op3_licenses(spark, sf_dir).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


QUERIES |= {"llm_warc_payloads": warc_payloads, "llm_edited_texts": edited_texts, "llm_license_phrases": license_phrases}


def _places(phrase: str) -> str:
    """Positions from 0 at which a phrase's words stand one after another in the list w."""
    words = phrase.split()
    return f"list_filter(range(0, len(w) - {len(words) - 1}), lambda i: " + " AND ".join(f"w[i + {k + 1}] = '{x}'" for k, x in enumerate(words)) + ")"


_found = ", ".join(f"{_places(p)} AS p{k}" for k, (p, _) in enumerate(licenses.BASE))
_all = " || ".join(f"p{k}" for k in range(len(licenses.BASE)))
_labels = ", ".join(f"CASE WHEN len(p{k}) > 0 THEN '{label}' END" for k, (_, label) in enumerate(licenses.BASE))
ORACLES: dict[str, str] = {
    "llm_warc_payloads": """
        WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
        b AS (SELECT *, MAX(page_id) OVER (PARTITION BY payload_digest) AS top FROM p)
        SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest,
            CASE WHEN payload_bytes >= 1000 AND page_id < top THEN 'revisit' ELSE 'response' END AS record_type,
            CASE WHEN payload_bytes >= 1000 AND page_id < top THEN top END AS refers_to FROM b""",
    "llm_edited_texts": """
        WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
        d AS (SELECT *, coalesce(LEAD(t) OVER (ORDER BY doc_id DESC), FIRST_VALUE(t) OVER (ORDER BY doc_id DESC)) AS u FROM t)
        SELECT doc_id, length(t) AS n_chars, sha256(left(t, length(t) - length(t) // 2) || left(u, length(t) // 2)) AS edited_sha256 FROM d""",
    "llm_license_phrases": f"""
        WITH t AS (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
        f AS (SELECT doc_id, len(w) AS n_words, {_found} FROM t), g AS (SELECT *, {_all} AS every FROM f)
        SELECT doc_id, n_words, len(every) AS n_base, CAST(list_min(every) AS BIGINT) AS first_word, CAST(list_max(every) AS BIGINT) AS last_word,
            array_to_string(list_sort(list_filter([{_labels}], lambda x: x IS NOT NULL)), ',') AS base_labels FROM g""",
}
