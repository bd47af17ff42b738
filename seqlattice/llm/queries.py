"""The operators' queries over the given tables, and SQL for those that it can express."""

from __future__ import annotations

from seqlattice import _tokenizer_assets
from pyspark.sql import functions as F

from . import ann, langid, lm, mixing, quality, secret_scan, simhash, substring_dedup, token_counts, wfst

def tokenizer(name: str) -> str:
    return _tokenizer_assets.path(name)


def _docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def queries() -> dict:
    return {
        "op1_substring_dedup": lambda s, d: substring_dedup.remove_repeated_windows(_docs(s, d)),
        "op2_nearest_neighbours": lambda s, d: ann.search(s.read.parquet(f"{d}/embeddings.parquet"), F.col("vec_id") % 20 == 0),
        "op3_quality_rules": lambda s, d: quality.score_quality(_docs(s, d)),
        "op4_language_id": lambda s, d: langid.identify(_docs(s, d)),
        "op5_sentencepiece": lambda s, d: wfst.encode_documents(_docs(s, d), tokenizer("piece_bpe_32k.model")),
        "op6_secret_scan": lambda s, d: secret_scan.scan_secrets(_docs(s, d)),
        "op7_token_counts": lambda s, d: token_counts.count_tokens(_docs(s, d), tokenizer("byte_bpe_50k.json")),
        "op8_simhash_near_dedup": lambda s, d: simhash.near_duplicates(_docs(s, d)),
        "op9_mixing": lambda s, d: mixing.sample_probabilities(_docs(s, d)),
        "op10_lm_scoring": lambda s, d: lm.score_documents(_docs(s, d)),
    }


OP1_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i AS start, array_to_string(list_slice(w, i, i + 19), ' ') AS s
        FROM (SELECT doc_id, w, unnest(range(1, len(w) - 18)) AS i FROM d WHERE len(w) >= 20)),
firsts AS (SELECT doc_id, start, row_number() OVER (PARTITION BY s ORDER BY doc_id, start) AS r FROM win),
gone AS (SELECT DISTINCT doc_id, unnest(range(start, start + 20)) AS i FROM firsts WHERE r > 1),
words AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS i, unnest(w) AS word FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS t, count(*) AS n FROM words ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed,
       sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""

OP2_SQL = """
WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
           WHERE len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
q AS (SELECT DISTINCT vec_id AS query_id, e AS qe FROM v WHERE vec_id % 20 = 0),
s AS (SELECT query_id, qe, vec_id, list_inner_product(qe, e) AS score FROM q JOIN v ON query_id <> vec_id AND len(qe) = len(e)),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id, qe ORDER BY score DESC, vec_id) AS rank, vec_id, score FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 20
"""


def oracle_sql() -> dict:
    return {"op1_substring_dedup": OP1_SQL, "op2_nearest_neighbours": OP2_SQL}
