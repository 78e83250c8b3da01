"""Queries and SQL of the text operators, for ``__spark_entry__``."""

from __future__ import annotations

from collections.abc import Callable
from importlib import import_module

from pyspark.sql import DataFrame, SparkSession

#: Query name -> (module, function).
REGISTERED = {
    "op1_substring_dedup": ("substring", "op1_substring_dedup"),
    "op2_language_id": ("language", "op2_language"),
    "op3_near_duplicates": ("neardup", "op3_near_duplicates"),
    "op4_quality_rules": ("quality", "op4_quality"),
    "op5_decontamination": ("decontaminate", "op5_decontamination"),
    "op6_html_extraction": ("htmltext", "op6_html_extraction"),
    "op7_hilbert_sharding": ("hilbert", "op7_hilbert_sharding"),
    "op8_secret_scan": ("secrets", "op8_secret_scan"),
    "op9_bpe": ("bpe", "op9_bpe"),
    "op10_token_file": ("tokenfile", "op10_token_file"),
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """The operators' queries."""
    return {name: getattr(import_module(f"{__package__}.{module}"), function) for name, (module, function) in REGISTERED.items()}


_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
_NORMAL = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_OP5 = f"""
WITH item AS (SELECT item_id, {_NORMAL} AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(10, len(w)) AS k, list_slice(w, i, i + 9) AS g
        FROM (SELECT item_id, w, unnest(range(1, greatest(2, len(w) - 8))) AS i FROM item WHERE len(w) > 0)),
doc AS (SELECT doc_id, {_NORMAL} AS w FROM documents),
sizes AS (SELECT DISTINCT k FROM win),
grams AS (SELECT doc_id, k, i, list_slice(w, i, i + k - 1) AS g
          FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM doc, sizes WHERE len(w) >= k)),
hits AS (SELECT doc_id, i, grams.k, item_id FROM grams JOIN win ON grams.k = win.k AND grams.g = win.g),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids
          FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS id FROM hits) GROUP BY doc_id)
SELECT doc.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM doc LEFT JOIN words ON doc.doc_id = words.doc_id LEFT JOIN items ON doc.doc_id = items.doc_id
"""

_OP1 = f"""
WITH doc AS (SELECT doc_id, {_WORDS} AS w FROM documents),
win AS (SELECT doc_id, i, md5(array_to_string(list_slice(w, i, i + 49), ' ')) AS g
        FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM doc WHERE len(w) >= 50)),
first AS (SELECT g, min(doc_id) AS least FROM win GROUP BY g),
hit AS (SELECT win.doc_id, i FROM win JOIN first ON win.g = first.g WHERE least < win.doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS p FROM hit),
gone_list AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id),
kept AS (SELECT doc.doc_id, w, coalesce(len(ps), 0) AS n_removed, ps FROM doc LEFT JOIN gone_list ON doc.doc_id = gone_list.doc_id),
placed AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM doc),
text AS (SELECT placed.doc_id, string_agg(word, ' ' ORDER BY placed.p) AS t
         FROM placed LEFT JOIN gone ON placed.doc_id = gone.doc_id AND placed.p = gone.p WHERE gone.p IS NULL GROUP BY placed.doc_id)
SELECT kept.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(n_removed AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM kept LEFT JOIN text ON kept.doc_id = text.doc_id
"""


def oracle_sql() -> dict[str, str]:
    """DuckDB SQL of the queries that SQL can express."""
    return {"op1_substring_dedup": _OP1, "op5_decontamination": _OP5}
