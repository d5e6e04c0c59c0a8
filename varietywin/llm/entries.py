"""Queries over the training-data tables, and their DuckDB texts where SQL can say them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.llm import bit_sliced_topk, byte_substrings, line_join, packing, piece_lattice, quality_rules, simhash, token_store, word_substrings, wrapper_induction
from varietywin.llm.scratch import cut, new_path


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_bpe_path() -> str:
    from varietywin import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_bit_sliced_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    codes = cut(bit_sliced_topk.quantise(_table(spark, sf_dir, "embeddings"), scale=64), "codes")
    return bit_sliced_topk.search(codes, codes.where(F.col("vec_id") % 20 == 0), k=20)


def op2_wrapper_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wrapper_induction.extract_pages(_table(spark, sf_dir, "pages"))


def piece_bpe_path() -> str:
    from varietywin import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op4_n_best_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = piece_lattice.encode_n_best(_table(spark, sf_dir, "documents"), piece_bpe_path(), n=3)
    return found.select("doc_id", "rank", (F.octet_length("ids") / 4).cast("long").alias("n_pieces"), "score", F.crc32("ids").alias("ids_crc32"))


def op6_line_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_join.repeated_lines(_table(spark, sf_dir, "documents"))


def op3_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = new_path(spark, "tokens")
    token_store.write_tokens(_table(spark, sf_dir, "documents"), path, word_bpe_path(), end_id=2)
    return token_store.read_tokens(spark, path)


def op5_best_two_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(_table(spark, sf_dir, "documents"), word_bpe_path(), end_id=1, capacity=4096)


def op7_fixed_block_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_substrings.repeated_words(_table(spark, sf_dir, "documents"), window=13)


def op8_bit_sliced_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.simhash_components(_table(spark, sf_dir, "documents"), radius=2, shingle=3)


def op9_quality_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_report(_table(spark, sf_dir, "documents"))


def op10_bounded_bwt_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_substrings.repeated_bytes(_table(spark, sf_dir, "documents"), window=200)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    operators = (
        op1_bit_sliced_topk,
        op2_wrapper_induction,
        op3_token_store,
        op4_n_best_pieces,
        op5_best_two_fit,
        op6_line_join,
        op7_fixed_block_anchors,
        op8_bit_sliced_simhash,
        op9_quality_cascade,
        op10_bounded_bwt_repeats,
    )
    return {f.__name__: f for f in operators}


_OP1_SQL = """
WITH codes AS (
    SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS c FROM embeddings
    WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
    SELECT q.vec_id AS query_id, v.vec_id, list_inner_product(q.c, v.c)::BIGINT AS score
    FROM codes q JOIN codes v ON q.vec_id <> v.vec_id WHERE q.vec_id % 20 = 0
), ranked AS (
    SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
"""

_OP7_SQL = r"""
WITH words AS (
    SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM documents
), windows AS (
    SELECT doc_id, i, array_to_string(w[i:i+12], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM words)
), earliest AS (
    SELECT doc_id, i FROM windows QUALIFY min(doc_id) OVER (PARTITION BY g) < doc_id
), gone AS (
    SELECT doc_id, list(DISTINCT i + k) AS spots FROM earliest, range(13) r(k) GROUP BY doc_id
), kept AS (
    SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(len(spots), 0)::BIGINT AS n_removed,
        CASE WHEN spots IS NULL THEN w ELSE list_transform(list_filter(range(1, len(w) + 1), lambda i: NOT list_contains(spots, i)), lambda i: w[i]) END AS k
    FROM words d LEFT JOIN gone USING (doc_id)
)
SELECT doc_id, n_words, n_removed, sha256(array_to_string(k, ' ')) AS kept_sha256 FROM kept
"""

_OP9_SQL = r"""
WITH words AS (
    SELECT doc_id, coalesce(text, '') AS text, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w
    FROM documents
), windows AS (
    SELECT doc_id, i, array_to_string(w[i:i+7], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 6)) AS i FROM words)
), repeated AS (
    SELECT doc_id, i FROM windows QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1
), covered AS (
    SELECT doc_id, count(DISTINCT i + k)::BIGINT AS n FROM repeated, range(8) r(k) GROUP BY doc_id
), lines AS (
    SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT line) AS n
    FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM words) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id
), measured AS (
    SELECT d.doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
        length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols, coalesce(l.n, 0)::BIGINT AS n_dup_lines, coalesce(l.n_lines, 0) AS n_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words
    FROM words d LEFT JOIN lines l USING (doc_id) LEFT JOIN covered c USING (doc_id)
), judged AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM measured)
SELECT * EXCLUDE (n_lines), NOT base_failed AND NOT (5 * n_dup_lines > 3 * n_lines) AND NOT (2 * n_symbols > n_words)
    AND NOT (word_chars < 2 * n_words OR word_chars > 20 * n_words) AS kept FROM judged
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_bit_sliced_topk": _OP1_SQL, "op7_fixed_block_anchors": _OP7_SQL, "op9_quality_cascade": _OP9_SQL}
