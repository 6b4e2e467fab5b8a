"""A corpus pipeline of the training-data operators.

Quality, near duplicates, secrets, mixing, coding: each stage works on all that the one before kept. All but the last return the columns of `documents`;
the mix repeats a document as a row for each time that it is taken.
"""

from __future__ import annotations

from leanrules import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from leanrules.llm.bpe import encode_documents
from leanrules.llm.common import spare, stored
from leanrules.llm.jaccard import jaccard_components
from leanrules.llm.mixing import mix_single_sources
from leanrules.llm.quality import quality_scores
from leanrules.llm.secrets import redacted, scan_secrets

#: A document is rejected if it is likelier bad than good.
LEAST_QUALITY = 0.5


#: Most ids that are sent to every task; they are counted first, and more are joined by a shuffle.
MOST_BROADCAST = 1_000_000


def _counted(ids: DataFrame) -> DataFrame:
    """A table of ids or row names, marked for broadcast if it is small enough. Texts then stay where they are."""
    ids = stored(ids, "ids")
    return F.broadcast(ids) if ids.count() <= MOST_BROADCAST else ids


def _row(docs: DataFrame) -> Column:
    """A number that names a row by all that it holds: rows that share it are equal, but for chance (64 bits). Ids may be null or stand on several rows."""
    columns = [F.col(f"`{c}`") for c in docs.columns]
    return F.xxhash64(*columns, *(c.isNull() for c in columns))


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the positive-unlabelled classifier rejects."""
    row, own = spare(docs, "row", "scored_row")
    named = docs.withColumn(row, _row(docs))
    scores = quality_scores(named, spark.read.parquet(f"{sf_dir}/labels.parquet"), least=LEAST_QUALITY, row_col=row)
    rejected = _counted(scores.where("predicted = 0").select(F.col(row).alias(own)).distinct())
    return named.join(rejected, F.col(row) == F.col(own), "left_anti").drop(row)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of those that links of five-word shingles at a similarity of 0.8 connect: the one with the smallest id, null last; of one id the one with the least row name; of equal rows any."""
    row, own, part = spare(docs, "row", "joined_row", "part")
    named = docs.withColumn(row, _row(docs))
    groups = jaccard_components(named, id_col=row, n=5, num=80, den=100)
    groups = stored(groups.select(F.col(row).alias(own), "n_shingles", F.col("component_id").alias(part)).where("n_shingles > 0"), "near-duplicate-groups")
    linked = groups.where(F.col(own) != F.col(part)).select(own, part).distinct()
    linked = stored(linked.unionByName(linked.select(F.col(part).alias(own), part).distinct()), "near-duplicate-rows")
    ids = stored(named.select(row, "doc_id"), "row-ids")
    first = ids.join(linked, F.col(row) == F.col(own)).groupBy(part).agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", own)).alias("least")).select(F.col(f"least.{own}").alias(own))
    extra = _counted(linked.select(own).join(first, own, "left_anti"))
    kept = named.join(extra, F.col(row) == F.col(own), "left_anti")
    again = _counted(groups.groupBy(own).count().where("count > 1").select(own))
    if again.isEmpty():
        return kept.drop(row)
    # of rows that are equal one stays
    once = kept.join(again, F.col(row) == F.col(own), "left_semi").dropDuplicates([row])
    return kept.join(again, F.col(row) == F.col(own), "left_anti").unionByName(once).drop(row)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets; lengths follow."""
    base, spans = spare(docs, "base_spans", "spans")
    found = scan_secrets(docs, base_col=base, spans_col=spans)
    clean = redacted(F.col("text"), F.col(spans))
    hit = F.size(spans) > 0
    return found.withColumn("n_chars", F.when(hit, F.length(clean).cast("long")).otherwise(F.col("n_chars"))).withColumn("text", F.when(hit, clean).otherwise(F.col("text"))).drop(base, spans)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each source near its target: a document comes as many times as the mix takes it."""
    row, own, times, rows = spare(docs, "row", "mixed_row", "times", "rows")
    named = docs.withColumn(row, _row(docs))
    n = F.when(F.col("size") > 0, F.col("taken") / F.col("size")).otherwise(0).cast("int")
    taken = mix_single_sources(named, keep=[row]).select(F.col(row).alias(own), n.alias("n")).groupBy(own).agg(F.sum("n").cast("int").alias(times), F.count("*").alias(rows))
    taken = _counted(taken.where(F.col(times) > 0))
    repeat = lambda df: df.withColumn(times, F.explode(F.sequence(F.lit(1), F.col(times)))).select(docs.columns)
    once = repeat(named.join(taken.where(F.col(rows) == 1), F.col(row) == F.col(own)))
    again = taken.where(F.col(rows) > 1)
    if again.isEmpty():
        return once
    # of equal rows one stands for all, as many times as the mix takes them together
    return once.unionByName(repeat(named.join(again, F.col(row) == F.col(own)).dropDuplicates([row])))


def coded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what the mix takes: doc_id, n_tokens, ids_sha256, decoded_sha256."""
    return encode_documents(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, spaces_lead=True)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixing", mixed), ("byte_bpe", coded)]

#: A classifier is trained in the first stage, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
