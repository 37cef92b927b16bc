"""The ``opN_<name>`` queries: each applies its operator, with production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def tokenizer(name: str) -> str:
    from geoaddress import _tokenizer_assets

    return _tokenizer_assets.path(name)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(documents(spark, sf_dir), tokenizer("word_bpe_49k.json"))


def op2_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard_join import jaccard_join

    return jaccard_join(documents(spark, sf_dir))


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import score, train

    docs = documents(spark, sf_dir)
    return score(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op4_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secrets import digest_columns, scan
    from pyspark.sql import functions as F

    return scan(documents(spark, sf_dir)).paths.select("doc_id", *digest_columns(F.col("spans")))


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(documents(spark, sf_dir), tokenizer("byte_bpe_50k.json"))


def op6_flac(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .flac import media

    return media(documents(spark, sf_dir))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .exact_dedup import exact_dedup

    return exact_dedup(documents(spark, sf_dir)).drop("n_points")


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import round_trip

    return round_trip(spark.read.parquet(f"{sf_dir}/pages.parquet"))


#: Gradient updates of the model: on sf 0.1 held-out texts score best after two.
LM_PASSES = 2


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lm import score

    return score(documents(spark, sf_dir), passes=LM_PASSES)


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .bpe import round_trip

    return round_trip(documents(spark, sf_dir), tokenizer("byte_bpe_50k.json")).drop("same_text")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_token_counts, op2_ngram_jaccard_join, op3_quality_classifier, op4_secret_scans, op5_packing, op6_flac, op7_exact_dedup, op8_warc, op9_lm_scoring, op10_bpe)}


def oracle_sql() -> dict[str, str]:
    """DuckDB twins, for those that SQL can express."""
    return {"op4_secret_scans": OP4_SQL, "op7_exact_dedup": OP7_SQL}


OP7_SQL = r"""
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '[ \t-\r]+', '', 'g')) AS text_sha256 FROM documents
)
SELECT doc_id, first_value(doc_id) OVER w AS keep_id, count(*) OVER (PARTITION BY text_sha256) AS group_size,
       doc_id = first_value(doc_id) OVER w AS kept, text_sha256
FROM t WINDOW w AS (PARTITION BY text_sha256 ORDER BY n DESC, doc_id)
"""

#: All matches are found with their gaps by splitting at the same pattern; RE2 and Java agree on these patterns.
_OP4_KIND = """
  SELECT doc_id, {rank} AS rank, unnest(range(1, len(hits) + 1)) AS i, gaps, hits, tested FROM (
    SELECT doc_id, string_split_regex(body, '{pattern}') AS gaps, regexp_extract_all(body, '{pattern}', 0) AS hits,
           regexp_extract_all(body, '{pattern}', {group}) AS tested
    FROM t WHERE regexp_matches(body, '{pattern}'))
"""
_OP4_RULES = (
    ("assign", r"""(?i)(password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"[0-9a-f]+", 0, 24),
    ("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", 0, 1),
    ("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 1),
)
OP4_SQL = (
    "WITH t AS (SELECT doc_id, coalesce(text, '') AS body FROM documents), h AS ("
    + " UNION ALL ".join(_OP4_KIND.format(rank=i, pattern=p, group=g) for i, (_, p, g, _) in enumerate(_OP4_RULES))
    + "), s AS (SELECT doc_id, rank, list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(hits[1:i-1], lambda x: length(x))), 0) AS a, length(hits[i]) AS n FROM h WHERE length(tested[i]) >= CASE rank "
    + " ".join(f"WHEN {i} THEN {n}" for i, (_, _, _, n) in enumerate(_OP4_RULES))
    + " END), k AS (SELECT doc_id, rank, a, CASE rank "
    + " ".join(f"WHEN {i} THEN '{k}'" for i, (k, _, _, _) in enumerate(_OP4_RULES))
    + " END || ':' || CAST(a AS BIGINT) || ':' || CAST(a + n AS BIGINT) AS x FROM s), g AS (SELECT doc_id, count(*) FILTER (rank = 0) AS n_assign, count(*) FILTER (rank = 1) AS n_access, count(*) FILTER (rank = 2) AS n_hex, string_agg(x, ',' ORDER BY a, rank) FILTER (rank < 3) AS base, string_agg(x, ',' ORDER BY a, rank) AS spans FROM k GROUP BY doc_id)"
    " SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM t LEFT JOIN g USING (doc_id)"
)
