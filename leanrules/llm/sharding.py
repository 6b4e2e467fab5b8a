"""Shards of nearly equal bytes by sampled splitters, with DataFrame functions only.

Records are ordered by a hash of their text, then by a hash of their id, so equal texts lie together. A
size-weighted sample of these keys gives quantiles that cut the order into leaves; a key that fills several quantiles gets a leaf
of its own, and leaves that turn out overfull are cut again by the second hash. Exact bytes and rows of each leaf then place the shard
borders, and only within a leaf are rows numbered one by one, so no task holds more than a leaf.

Defined results: a null text has no bytes and counts as the empty text; null ids are allowed; identical rows are interchangeable; an empty table gives no rows.
Groups of equal texts stay in one shard unless they are larger than `keep_whole` of a shard.
"""

from __future__ import annotations

import json
from bisect import bisect_right

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored

CELL_BITS = 12


def _table(spark: SparkSession, rows: list[dict], kind: str) -> DataFrame:
    """A small table from values that the driver holds."""
    return spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{kind}>>")).alias("r")).select("r.*")


def _splitters(sample: list[tuple[int, float]], leaves: int) -> list[int]:
    """Quantiles of the weighted keys; a key that holds a whole quantile or more is fenced in from both sides."""
    total, at, reached, last, out = sum(w for _, w in sample), 0.0, 0, None, set()
    for key, weight in sorted(sample):
        at += weight
        now = int(at * leaves / total) if total else 0
        if now > reached:
            if key == last:
                out |= {key, key + 1}
            else:
                out.add(key)
            reached, last = now, key
    return sorted(k for k in out if k < 1 << 63)


def shard_by_size(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = 24, leaves_per_shard: int = 32, sample_per_leaf: int = 24, keep_whole: float = 0.02, seed: int = 17) -> DataFrame:
    """Returns id_col, size, text_crc32, law ('bytes'), shard, slot, grown_shard (null) for every record.

    The driver holds about shards * leaves_per_shard * sample_per_leaf sampled keys and one row of totals for each leaf, whatever the input's size.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    rows = docs.select(
        F.col(f"`{id_col}`").cast("long").alias("id"),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("crc"),
        F.xxhash64(text).alias("k1"),
        F.xxhash64(F.col(f"`{id_col}`"), F.lit(seed)).alias("k2"),
    )
    rows = stored(rows, "shard-keys")
    total, count = rows.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    leaves = shards * leaves_per_shard
    step = max(total / (leaves * sample_per_leaf), 1e-9)
    chance = (F.xxhash64("id", "k1", F.lit(seed + 1)) / F.lit(2.0**64)) + 0.5
    drawn = rows.where(chance < F.col("size") / step).groupBy("k1").agg(F.sum(F.greatest(F.col("size").cast("double"), F.lit(step))).alias("w"))
    splits = _splitters([(k, w) for k, w in drawn.collect()], leaves)

    low, high = -(1 << (CELL_BITS - 1)), 1 << (CELL_BITS - 1)
    cells = [{"cell": c, "base": bisect_right(splits, (c << (64 - CELL_BITS)) - 1), "splits": splits[bisect_right(splits, (c << (64 - CELL_BITS)) - 1) : bisect_right(splits, ((c + 1) << (64 - CELL_BITS)) - 1)]} for c in range(low, high)]
    cell = F.shiftright("k1", 64 - CELL_BITS).cast("int")
    leafed = (
        rows.withColumn("cell", cell)
        .join(F.broadcast(_table(spark, cells, "cell:int,base:int,splits:array<bigint>")), "cell")
        .withColumn("leaf", F.col("base") + F.size(F.filter("splits", lambda s: s <= F.col("k1"))))
        .drop("cell", "base", "splits")
    )
    full = total / leaves if leaves else 0
    parts = [{"leaf": r.leaf, "parts": -int(-r.size // full)} for r in leafed.groupBy("leaf").agg(F.sum("size").alias("size")).collect() if r.size > 2 * full]
    if parts:
        leafed = leafed.join(F.broadcast(_table(spark, parts, "leaf:int,parts:int")), "leaf", "left")
    else:
        leafed = leafed.withColumn("parts", F.lit(None).cast("int"))
    part = F.floor((F.col("k2") / F.lit(2.0**64) + 0.5) * F.col("parts")).cast("int")
    leafed = leafed.withColumn("part", F.coalesce(F.least(part, F.col("parts") - 1), F.lit(0)))

    at, bins = 0, []
    for r in sorted(leafed.groupBy("leaf", "part").agg(F.sum("size").alias("size")).collect(), key=lambda r: (r.leaf, r.part)):
        bins.append({"leaf": r.leaf, "part": r.part, "bin": len(bins), "before": at})
        at += r.size
    placed = leafed.join(F.broadcast(_table(spark, bins, "leaf:int,part:int,bin:int,before:bigint")), ["leaf", "part"])
    order = Window.partitionBy("bin").orderBy("k1", "k2", "id")
    group = Window.partitionBy("bin", "k1")
    share = total / shards if total else 1
    placed = placed.withColumn("at", F.col("before") + F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size") / 2).withColumn("n", F.row_number().over(order))
    placed = placed.withColumn("whole", F.col("parts").isNull() & (F.sum("size").over(group) <= keep_whole * share)).withColumn("at", F.when(F.col("whole"), F.avg("at").over(group)).otherwise(F.col("at")))
    placed = placed.withColumn("shard", F.least(F.lit(shards - 1), F.floor(F.col("at") / share)).cast("int")).select("id", "size", "crc", "bin", "n", "shard")
    placed = stored(placed, "shard-bins")
    runs = placed.groupBy("bin", "shard").agg(F.min("n").alias("first"), F.count("*").alias("rows"))
    runs = runs.withColumn("slots", F.sum("rows").over(Window.partitionBy("shard").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)))
    out = placed.join(runs, ["bin", "shard"])
    slot = F.coalesce("slots", F.lit(0)) + F.col("n") - F.col("first")
    return out.select(F.col("id").alias(id_col), "size", F.col("crc").cast("long").alias("text_crc32"), F.lit("bytes").alias("law"), "shard", slot.cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
