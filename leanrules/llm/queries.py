"""The operators' queries: each applies its operator to its whole table and derives the digest columns of its contract."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .extraction import main_texts

    return main_texts(_table(spark, sf_dir, "pages"))


def op2_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix_single_sources

    return mix_single_sources(_table(spark, sf_dir, "documents"))


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard import jaccard_components

    return jaccard_components(_table(spark, sf_dir, "documents"), n=3, num=90, den=100)


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality_scores

    return quality_scores(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"), least=0.7)


def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .fingerprints import fingerprint_documents

    return fingerprint_documents(_table(spark, sf_dir, "documents"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secrets import joined, scan_secrets

    found = scan_secrets(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    of = lambda kind: F.size(F.filter("base_spans", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", of("assign"), of("access"), of("hex"), F.sha2(joined(F.col("base_spans")).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from leanrules import _tokenizer_assets

    from .bpe import encode_documents

    return encode_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, spaces_lead=True)


def op8_one_bit_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neighbours import nearest

    return nearest(_table(spark, sf_dir, "embeddings"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import shard_by_size

    return shard_by_size(_table(spark, sf_dir, "documents"))


def op10_masked_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .masked_lm import masked_scores

    return masked_scores(_table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_page_text, op2_source_mix, op3_ngram_jaccard, op4_quality, op5_fingerprints, op6_secret_scan, op7_byte_bpe, op8_one_bit_neighbours, op9_sharding, op10_masked_lm)
}

#: The mix as SQL: capped targets in closed form, then each source's documents in the order of their seeded hash.
_MIX = r"""WITH d AS (SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END AS size, md5('mix' || chr(1) || CAST(doc_id AS VARCHAR)) AS turn FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS k FROM d GROUP BY source),
w AS (SELECT *, CASE k % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM s),
o AS (SELECT *, row_number() OVER (ORDER BY CAST(2 * source_size AS DOUBLE) / weight, k) AS n, 1.5 * (SELECT sum(source_size) FROM s) AS total FROM w),
r AS (SELECT *, CAST(total AS DOUBLE) - CAST(coalesce(sum(2 * source_size) OVER (ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE) AS free, CAST(sum(weight) OVER (ORDER BY n ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS DOUBLE) AS heavy FROM o),
f AS (SELECT min(n) AS n FROM r WHERE free * weight / heavy <= 2 * source_size),
e AS (SELECT r.free, r.heavy, r.n FROM r JOIN f ON r.n = f.n),
t AS (SELECT r.source, r.source_size, CASE WHEN r.n < coalesce((SELECT n FROM e), 1000000) THEN CAST(2 * r.source_size AS DOUBLE) ELSE (SELECT free FROM e) * r.weight / (SELECT heavy FROM e) END AS target FROM r),
m AS (SELECT doc_id, size, source_size, target, sum(size) OVER (PARTITION BY d.source ORDER BY turn, doc_id, size ROWS UNBOUNDED PRECEDING) - size / 2 AS middle FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target, CAST(size * ((middle < round_even(target, 0))::INT + (source_size + middle < round_even(target, 0))::INT) AS BIGINT) AS taken FROM m"""

ORACLE_SQL: dict[str, str] = {"op2_source_mix": _MIX}
