"""From tables to weighted bit masks: items, bins, catalogue, masks, compaction."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import BITS, words


def itemize(df: DataFrame, tid: str, attrs: Sequence[str], null_item: bool = False) -> DataFrame:
    """(tid, attr, value) for every attribute of every row; a null gives no item unless null_item."""
    pairs = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"`{a}`").cast("string").alias("value")) for a in attrs])
    out = df.select(F.col(f"`{tid}`").alias("tid"), F.explode(pairs).alias("x")).select("tid", "x.attr", "x.value")
    return out.fillna({"value": "∅"}) if null_item else out.where("value is not null")


def bin_column(col: Column, cuts: Sequence[float]) -> Column:
    """Number of the bin between explicit cuts: how many cuts are at or below the value; null stays null."""
    return F.when(col.isNotNull(), sum((F.when(col >= c, 1).otherwise(0) for c in cuts), F.lit(0)))


def equal_width(col: Column, low: float, high: float, k: int) -> Column:
    """0 to k - 1; values outside go to the end bins."""
    at = F.floor((col - low) / ((high - low) / k))
    return F.greatest(F.lit(0), F.least(F.lit(k - 1), at)).cast("int")


def equal_frequency_cuts(df: DataFrame, col: str, k: int, accuracy: int = 10_000) -> list[float]:
    got = df.agg(F.percentile_approx(col, F.array(*[F.lit(i / k) for i in range(1, k)]), F.lit(accuracy))).first()[0]
    return sorted(set(got or []))


def threshold_items(col: Column, name: str, cuts: Sequence[float]) -> Column:
    """Overlapping items 'name<=c', one for each cut that the value does not exceed."""
    return F.filter(F.array(*[F.when(col <= c, F.lit(f"{name}<={c:g}")) for c in cuts]), lambda x: x.isNotNull())


def flag_target(items: Column, target: Sequence[int]) -> Column:
    """Whether a row has all of the target's items."""
    return F.forall(F.array(*[F.lit(i) for i in target]), lambda i: F.array_contains(items, i))


def build_catalog(tx: DataFrame) -> DataFrame:
    """(item_id, attr, value, label, pos, neg) from (tid, attr, value, is_target). Ids follow the order of attribute and value, so reruns agree."""
    got = tx.groupBy("attr", "value").agg(F.count_if("is_target").alias("pos"), F.count_if(~F.col("is_target")).alias("neg"))
    from pyspark.sql import Window

    return got.select((F.row_number().over(Window.orderBy("attr", "value")) - 1).alias("item_id"), "attr", "value", F.concat_ws("=", "attr", "value").alias("label"), "pos", "neg")


def frequent_items(catalog: DataFrame, minsup: int) -> DataFrame:
    return catalog.where(F.col("pos") >= minsup)


def mask_columns(items: Sequence[Column]) -> list[Column]:
    """Mask words of a row from its items given as boolean Columns; null counts as absent."""
    out = []
    for at in range(0, max(1, len(items)), BITS):
        parts = [F.when(c, F.lit(1 << k).cast("bigint")).otherwise(F.lit(0).cast("bigint")) for k, c in enumerate(items[at : at + BITS])]
        total = parts[0] if parts else F.lit(0).cast("bigint")
        for p in parts[1:]:
            total = total.bitwiseOR(p)
        out.append(total)
    return out


def encode_masks(df: DataFrame, items: Sequence[Column], target: Column) -> DataFrame:
    """(w0, w1, ..., is_target); one narrow projection that stays in generated code."""
    cols = mask_columns(items)
    return df.select(*[c.alias(w) for c, w in zip(cols, words("w", len(cols)), strict=True)], F.coalesce(target, F.lit(False)).alias("is_target"))


def encode_item_ids(tx: DataFrame, catalog: DataFrame, keys: Sequence[str] = ("tid", "is_target")) -> DataFrame:
    """The same from (tid, is_target, attr, value) rows and a catalogue: bit_or of each row's items. The catalogue is joined by Spark's own size check."""
    n = catalog.agg(F.max("item_id")).first()[0]
    count = 1 if n is None else n // BITS + 1
    joined = tx.join(catalog.select("attr", "value", "item_id"), ["attr", "value"])
    one = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("item_id", F.lit(BITS)).cast("int"))
    return joined.groupBy(*keys).agg(*[F.coalesce(F.bit_or(F.when(F.floor(F.col("item_id") / BITS) == k, one)), F.lit(0).cast("bigint")).alias(w) for k, w in enumerate(words("w", count))])


def compact(tx: DataFrame) -> DataFrame:
    """Equal masks become one row with its target and other counts; map-side combining does most of it."""
    w = [c for c in tx.columns if c[0] == "w" and c[1:].isdigit()]
    return tx.groupBy(*w).agg(F.count_if("is_target").alias("w_pos"), F.count_if(~F.col("is_target")).alias("w_neg"))


def project_items(wtx: DataFrame, live: Sequence[int]) -> DataFrame:
    """Drops items from the masks and compacts again."""
    w = sorted((c for c in wtx.columns if c[0] == "w" and c[1:].isdigit()), key=lambda c: int(c[1:]))
    keep = [0] * len(w)
    for i in live:
        keep[i // BITS] |= 1 << (i % BITS)
    return wtx.groupBy(*[F.col(c).bitwiseAND(F.lit(k).cast("bigint")).alias(c) for c, k in zip(w, keep, strict=True)]).agg(F.sum("w_pos").alias("w_pos"), F.sum("w_neg").alias("w_neg"))


def density_profile(tx: DataFrame) -> DataFrame:
    """Of (tid, item) rows: rows, items, mean and most items a row, mean and most share of rows that an item has."""
    rows = tx.groupBy("tid").agg(F.count("*").alias("k"))
    per_row = rows.agg(F.count("*").alias("n_rows"), F.avg("k").alias("avg_items"), F.max("k").alias("max_items"))
    per_item = tx.groupBy("item").agg(F.count("*").alias("c")).agg(F.count("*").alias("n_items"), F.max("c").alias("max_count"), F.sum("c").alias("total"))
    return per_row.crossJoin(per_item)


def baskets(df: DataFrame, key: str, item: str) -> DataFrame:
    """(key, items): the distinct items of each key, sorted."""
    return df.where(F.col(item).isNotNull()).groupBy(key).agg(F.array_sort(F.collect_set(item)).alias("items"))
