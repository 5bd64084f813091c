"""Driver queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_automaton, contain, licenses, neardup, sharding, substring, tokens, topk, toxicity, wavelet
from .runtime import table


def tokenizer_path(name: str) -> str:
    from formsearch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op2_containment(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contain.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_jump_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign_shards(table(spark, sf_dir, "documents"), 40)


def op4_license_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"), licenses.all_licenses(spark))


def op5_pu_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), threshold=0.3)


def op6_minhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), k=3, percent=85, bands=24)


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.substring_dedup(table(spark, sf_dir, "documents"), width=35)


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.token_counts(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op9_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_automaton.encode_digests(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op10_wavelet_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wavelet.read_documents(wavelet.write_shards(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"), end_id=1))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_exact_topk": op1_exact_topk,
    "op2_containment": op2_containment,
    "op3_jump_sharding": op3_jump_sharding,
    "op4_license_digest": op4_license_digest,
    "op5_pu_toxicity": op5_pu_toxicity,
    "op6_minhash_neardup": op6_minhash_neardup,
    "op7_substring_dedup": op7_substring_dedup,
    "op8_token_counts": op8_token_counts,
    "op9_bpe_automaton": op9_bpe_automaton,
    "op10_wavelet_shards": op10_wavelet_shards,
}

_OP1 = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS DOUBLE)) AS q
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id AND len(a.q) = len(b.q)),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5
"""


def _op4() -> str:
    def canon(x: str) -> str:
        out = f"lower({x})"
        out = f"regexp_replace({out}, '(?m)^[^\\p{{L}}\\p{{N}}\\n]*(copyright|\\(c\\)|©)[^\\n]*[0-9]{{4}}[^\\n]*$', ' ', 'g')"
        out = f"regexp_replace({out}, '(?m)^[^\\p{{L}}\\p{{N}}\\n]*all rights reserved[^\\p{{L}}\\p{{N}}\\n]*$', ' ', 'g')"
        for a, b in licenses.SPELLINGS:
            out = f"replace({out}, '{a}', '{b}')"
        return f"trim(regexp_replace({out}, '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'))"

    rows = ", ".join("('" + n + "', '" + t.replace("'", "''") + "')" for n, t in licenses.KNOWN.items())
    return f"""
WITH k AS (SELECT sha256({canon('text')}) AS digest, min(license_id) AS license_id FROM (VALUES {rows}) AS t(license_id, text) GROUP BY 1),
d AS (SELECT doc_id, {canon('text')} AS canon FROM documents),
h AS (SELECT doc_id, CASE WHEN canon <> '' THEN sha256(canon) END AS canon_sha256 FROM d)
SELECT h.doc_id, h.canon_sha256, k.license_id FROM h LEFT JOIN k ON h.canon_sha256 = k.digest
"""


_OP6 = r"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
      ELSE list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) END) AS g
  FROM w WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE 100 * shared >= 85 * (x.n + y.n - shared)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (
  WITH RECURSIVE t(doc_id, seen) AS (
    SELECT doc_id, doc_id FROM documents
    UNION SELECT t.doc_id, e.b FROM t JOIN e ON e.a = t.seen)
  SELECT doc_id, min(seen) AS component_id FROM t GROUP BY doc_id)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, r.component_id, d.doc_id = r.component_id AS kept
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id JOIN r ON r.doc_id = d.doc_id
"""

_OP7 = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT doc_id, unnest(range(1, len(ws) - 33)) AS i, ws FROM w WHERE len(ws) >= 35),
h AS (SELECT doc_id, i, md5(array_to_string(ws[i:i + 34], ' ')) AS g FROM s),
g AS (SELECT g FROM h GROUP BY g HAVING count(*) > 1),
r AS (SELECT doc_id, list(i) AS starts FROM h JOIN g USING (g) GROUP BY doc_id),
c AS (SELECT r.doc_id, list_distinct(flatten(list_transform(starts, lambda i: range(i, i + 35)))) AS gone FROM r),
t AS (SELECT w.doc_id, len(ws) AS n_words, coalesce(len(gone), 0) AS n_removed,
        CASE WHEN gone IS NULL THEN ws ELSE list_transform(list_filter(list_zip(ws, range(1, len(ws) + 1)), lambda x: NOT list_contains(gone, x[2])), lambda x: x[1]) END AS kept
      FROM w LEFT JOIN c ON c.doc_id = w.doc_id)
SELECT doc_id, n_words, n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM t
"""

_OP2 = r"""
WITH d AS (SELECT doc_id AS id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS ws FROM documents),
b AS (SELECT item_id AS id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS ws FROM benchmark),
ds AS (SELECT DISTINCT id, unnest(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) AS g FROM d WHERE len(ws) >= 5),
bs AS (SELECT DISTINCT id, unnest(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) AS g FROM b WHERE len(ws) >= 5),
n AS (SELECT id, count(*) AS n FROM bs GROUP BY id)
SELECT ds.id AS doc_id, bs.id AS item_id, CAST(count(*) AS INTEGER) AS shared, CAST(any_value(n.n) AS INTEGER) AS item_shingles
FROM ds JOIN bs ON ds.g = bs.g JOIN n ON n.id = bs.id
GROUP BY ds.id, bs.id HAVING 100 * count(*) >= 80 * any_value(n.n)
"""

ORACLE_SQL: dict[str, str] = {"op2_containment": _OP2, "op7_substring_dedup": _OP7, "op6_minhash_neardup": _OP6, "op1_exact_topk": _OP1, "op4_license_digest": _op4()}
