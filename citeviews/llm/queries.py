"""The thin ``opN_*`` queries over the given tables, and their SQL where it fits."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from citeviews import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, decontam, embedding_dedup, language_id, line_dedup, lm_score, minhash, token_binary, token_counts, toxicity
from .common import table


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op3_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.link(table(spark, sf_dir, "embeddings"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.summary(table(spark, sf_dir, "documents"))


def op5_token_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_binary.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op6_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.link(table(spark, sf_dir, "documents"), 3, Fraction(85, 100))


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.score(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_token_counts, op2_language_id, op3_embedding_near_dedup, op4_line_dedup, op5_token_binary, op6_minhash_near_dedup, op7_benchmark_decontamination, op8_byte_bpe, op9_toxicity, op10_lm_scoring]
    return {f.__name__: f for f in own}


_LINES = """
WITH d AS (SELECT row_number() OVER () AS row_no, * FROM documents
), l AS (
  SELECT row_no, doc_id, source, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM d
), t AS (SELECT *, trim(raw, ' ' || chr(9) || chr(13)) AS line FROM l
), b AS (
  SELECT line, min(doc_id) AS first FROM t WHERE line <> '' GROUP BY line HAVING count(DISTINCT source) >= 10
), m AS (SELECT t.*, b.line IS NOT NULL AND t.doc_id <> b.first AS gone FROM t LEFT JOIN b USING (line))
SELECT any_value(doc_id) AS doc_id, greatest(1, count(*) FILTER (NOT gone)) AS n_lines_left, count(*) FILTER (gone) AS n_removed,
       md5(coalesce(string_agg(raw, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS text_md5
FROM m GROUP BY row_no
"""

_LINKS = """
WITH v AS (
  SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings
), n AS (SELECT vec_id, e, sqrt(list_inner_product(e, e)) AS s FROM v
), p AS (
  SELECT a.vec_id AS u, b.vec_id AS w FROM n a JOIN n b ON a.vec_id <> b.vec_id
  WHERE list_inner_product(a.e, b.e) / (a.s * b.s) >= 0.95
), c AS (
  WITH RECURSIVE r(vec_id, root) AS (SELECT vec_id, vec_id FROM n UNION SELECT r.vec_id, p.w FROM r JOIN p ON p.u = r.root)
  SELECT vec_id, min(root) AS component_id FROM r GROUP BY vec_id
), k AS (SELECT u, count(*) AS n FROM p GROUP BY u)
SELECT n.vec_id, coalesce(k.n, 0)::BIGINT AS n_links, c.component_id, n.vec_id = c.component_id AS kept
FROM n JOIN c USING (vec_id) LEFT JOIN k ON k.u = n.vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op4_line_dedup": _LINES, "op3_embedding_near_dedup": _LINKS}
