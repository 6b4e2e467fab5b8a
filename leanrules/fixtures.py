"""Data sets of the experiments as items and a target over the given tables, each with its DuckDB text for the oracle."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .encode import compact, encode_masks, mask_columns
from .model import BITS, stored, words

WORDS = ("trash", "clown", "idiot", "scum", "worthless", "the", "is", "are", "ha", "st", "thes", "and")


@dataclass(frozen=True)
class Fixture:
    """items and target: SQL predicates that both engines read, but for the two forms of regular expressions and array indexes."""

    name: str
    tables: tuple[str, ...]
    items: tuple[str, ...]
    target: str
    labels: tuple[str, ...]
    where: str = "true"
    duck_items: tuple[str, ...] = ()
    duck_target: str = ""
    joins: tuple[tuple[str, str, str], ...] = ()  # (table, left key, right key)

    def rows(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        out = spark.read.parquet(f"{sf_dir}/{self.tables[0]}.parquet")
        for table, left, right in self.joins:
            other = spark.read.parquet(f"{sf_dir}/{table}.parquet")
            other = other.withColumnRenamed(right, f"{table}__{right}") if right in out.columns else other
            out = out.join(other, F.col(left) == F.col(f"{table}__{right}" if right in out.columns else right))
        return out.where(self.where)

    def encoded(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return encode_masks(self.rows(spark, sf_dir), [F.expr(i) for i in self.items], F.expr(self.target))

    def wtx(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return stored(compact(self.encoded(spark, sf_dir)), f"wtx-{self.name}")

    def duck_rows(self) -> str:
        """SELECT of mask and target flag."""
        bits = " + ".join(f"CASE WHEN {p} THEN {1 << k} ELSE 0 END" for k, p in enumerate(self.duck_items or self.items))
        joins = " ".join(f"JOIN {t} ON {self.tables[0]}.{a} = {t}.{b}" for t, a, b in self.joins)
        return f"SELECT CAST({bits} AS BIGINT) AS mask, coalesce({self.duck_target or self.target}, false) AS t FROM {self.tables[0]} {joins} WHERE {self.where}"


LINE12 = Fixture(
    "line12",
    ("lineitem",),
    ("l_quantity <= 10", "l_quantity <= 20", "l_quantity <= 30", "l_extendedprice > 21000", "l_extendedprice > 42000", "l_extendedprice > 63000", "l_extendedprice > 84000", "l_linestatus = 'F'", "l_returnflag = 'R'", "l_discount >= CAST(0.05 AS DOUBLE)", "l_tax >= CAST(0.04 AS DOUBLE)", "l_linenumber <= 4"),
    "l_extendedprice / l_quantity >= 5000",
    ("quantity<=10", "quantity<=20", "quantity<=30", "price>21000", "price>42000", "price>63000", "price>84000", "linestatus=F", "returnflag=R", "discount>=.05", "tax>=.04", "linenumber<=4"),
)
DOC12 = Fixture(
    "doc12",
    ("documents",),
    tuple(f"lower(text) rlike '(^|[^a-z]){w}([^a-z]|$)'" for w in WORDS),
    "toxic = 1",
    WORDS,
    duck_items=tuple(f"regexp_matches(lower(text), '(^|[^a-z]){w}([^a-z]|$)')" for w in WORDS),
    joins=(("labels", "doc_id", "doc_id"),),
)
QUALITY8 = Fixture(
    "quality8",
    ("documents",),
    ("length(text) < 500", "length(text) < 2000", "length(text) - length(replace(text, '!!', '')) >= 10", "length(text) - length(replace(text, '$$$', '')) >= 9", "length(text) - length(replace(text, ' | ', '')) >= 15", "lang = 'en'", "lang = 'de'", "source = 'src0'"),
    "quality = 0",
    ("short", "medium", "shouts", "dollars", "pipes", "lang=en", "lang=de", "source=src0"),
    joins=(("labels", "doc_id", "doc_id"),),
)
EMB12 = Fixture("emb12", ("embeddings",), tuple(f"embedding[{k}] > 0" for k in range(12)), "label = 3", tuple(f"e{k}>0" for k in range(12)), duck_items=tuple(f"embedding[{k + 1}] > 0" for k in range(12)))
MULTI10 = Fixture("multi10", ("lineitem",), (*LINE12.items[:7], *LINE12.items[9:]), "l_linestatus = 'F' and l_returnflag = 'R'", (*LINE12.labels[:7], *LINE12.labels[9:]))

ALL12 = (LINE12, DOC12, EMB12)

GROCERY_ITEMS = ("bread", "butter", "cereal", "eggs")
#: Fixed values: (mask, rows with the target, rows without) of the introduction's invented baskets.
GROCERY = ((3, 40, 10), (4, 179, 1), (12, 19, 1), (0, 612, 138))


def grocery(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(GROCERY, "w0 bigint, w_pos bigint, w_neg bigint")


def star_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order, customer, part, supplier and places: one wide row each."""
    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    place = lambda p: t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias(f"{p}_key"), F.col("r_name").alias(f"{p}_region"))
    out = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    out = out.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return out.join(place("c"), F.col("c_nationkey") == F.col("c_key")).join(place("s"), F.col("s_nationkey") == F.col("s_key"))


#: Attributes of the wide data set: name and expression (of both engines, over the star row).
WIDE_ATTRS = (
    ("qty", "cast(least(5, 1 + floor((l_quantity - 1) / 10)) as int)"), ("price", "cast(least(5, 1 + floor(l_extendedprice / 21000)) as int)"), ("flag", "l_returnflag"), ("status", "l_linestatus"), ("line", "l_linenumber"),
    ("disc", "case when l_discount >= cast(0.05 as double) then 1 else 0 end"), ("tax", "case when l_tax >= cast(0.04 as double) then 1 else 0 end"), ("year", "year(l_shipdate)"), ("ostatus", "o_orderstatus"), ("prio", "o_orderpriority"),
    ("segment", "c_mktsegment"), ("cregion", "c_region"), ("ptype", "p_type"), ("size", "case when p_size > 25 then 1 else 0 end"), ("sbal", "case when s_acctbal > 4500 then 1 else 0 end"), ("sregion", "s_region"),
    ("cbal", "case when c_acctbal > 4500 then 1 else 0 end"), ("late", "case when l_shipdate > o_orderdate then 1 else 0 end"), ("total", "case when o_totalprice > 250000 then 1 else 0 end"),
)
WIDE_TARGET = "l_extendedprice / l_quantity >= 5000"
DUCK_STAR = (
    "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey "
    "JOIN (SELECT n_nationkey AS c_key, r_name AS c_region FROM nation JOIN region ON n_regionkey = r_regionkey) ON c_nationkey = c_key "
    "JOIN (SELECT n_nationkey AS s_key, r_name AS s_region FROM nation JOIN region ON n_regionkey = r_regionkey) ON s_nationkey = s_key"
)


def wide_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return star_rows(spark, sf_dir).select(*[F.expr(f"cast({e} as string)").alias(a) for a, e in WIDE_ATTRS], F.expr(WIDE_TARGET).alias("t"))


def _read_by(expression: str) -> frozenset[str]:
    """The first letters of an expression's columns, which name their tables."""
    return frozenset(re.findall(r"\b([locps])_\w+", expression))


def wide_masks(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, list[str]]:
    """(compacted masks of `wide_rows`, labels): attributes of one table become mask words before the joins, so only keys and words are joined; those of several tables follow on compacted rows.

    An item of a table's value that no joined row has is in no mask. The tables are joined on the keys of `star_rows`.
    """
    from .mine import attribute_items

    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    place = lambda p: t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias(f"{p}_nationkey"), F.col("r_name").alias(f"{p}_region"))
    tables = {"l": t("lineitem"), "o": t("orders"), "c": t("customer").join(place("c"), "c_nationkey"), "p": t("part"), "s": t("supplier").join(place("s"), "s_nationkey")}
    keys = {"l": ("l_orderkey", "l_partkey", "l_suppkey"), "o": ("o_orderkey", "o_custkey"), "c": ("c_custkey",), "p": ("p_partkey",), "s": ("s_suppkey",)}
    apart = [(a, e) for a, e in WIDE_ATTRS if len(_read_by(e)) != 1]
    used = {c for _, e in apart for c in re.findall(r"\b[locps]_\w+", e)}  # what attributes of several tables read
    found: dict[str, dict[str, Column]] = {}
    texts: dict[str, DataFrame] = {}
    for p, df in tables.items():
        own = [(a, e) for a, e in WIDE_ATTRS if _read_by(e) == {p}]
        texts[p] = df.withColumns({a: F.expr(f"cast({e} as string)") for a, e in own})
        found[p] = attribute_items(df.select(*[F.expr(e).alias(a) for a, e in own]).distinct(), [a for a, _ in own]) if own else {}
    labels = [x for items in found.values() for x in items]
    held = {p: {k // BITS for k, x in enumerate(labels) if x in items} for p, items in found.items()}  # the words in which a table has items

    def encoded(p: str) -> DataFrame:
        cols = {k: c for k, c in enumerate(mask_columns([found[p].get(x, F.lit(False)) for x in labels])) if k in held[p]}
        more = [F.coalesce(F.expr(WIDE_TARGET), F.lit(False)).alias("t")] if p == "l" else []
        return texts[p].select(*keys[p], *[c for c in tables[p].columns if c in used and c not in keys[p]], *[c.alias(f"{p}{k}") for k, c in cols.items()], *more)

    known = lambda p: stored(encoded(p), "encoded")  # noqa: E731  written, as Spark takes the join with places for larger than any broadcast
    rows = encoded("l").join(encoded("p"), F.col("l_partkey") == F.col("p_partkey")).join(known("s"), F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.join(encoded("o").join(known("c"), F.col("o_custkey") == F.col("c_custkey")), F.col("l_orderkey") == F.col("o_orderkey"))
    n = len(mask_columns([F.lit(False)] * len(labels)))
    joint = [reduce(lambda a, b: a.bitwiseOR(b), [F.col(f"{p}{k}") for p in tables if k in held[p]], F.lit(0).cast("bigint")).alias(w) for k, w in enumerate(words("w", n))]
    narrow = rows.select(*joint, *[F.expr(f"cast({e} as string)").alias(a) for a, e in apart], "t")
    grouped = stored(narrow.groupBy(*words("w", n), *[a for a, _ in apart]).agg(F.count_if("t").alias("w_pos"), F.count_if(~F.col("t")).alias("w_neg")), "wide")
    if not apart:
        return grouped, labels
    late = attribute_items(grouped, [a for a, _ in apart])
    at, count = len(labels), -(-(len(labels) + len(late)) // BITS)
    added = mask_columns([F.lit(False)] * at + list(late.values()))
    whole = [F.col(w).bitwiseOR(added[k]) if k < n else added[k] for k, w in enumerate(words("w", count))]
    masks = grouped.select(*[c.alias(w) for c, w in zip(whole, words("w", count), strict=True)], "w_pos", "w_neg")
    return stored(masks.groupBy(*words("w", count)).agg(F.sum("w_pos").alias("w_pos"), F.sum("w_neg").alias("w_neg")), "wtx-wide"), [*labels, *late]


def embed_signs(spark: SparkSession, sf_dir: str, dim: int = 64) -> DataFrame:
    """128 items, 64 in every row: the sign of each component and its complement."""
    df = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return encode_masks(df, [c for k in range(dim) for c in (F.col("embedding")[k] > 0, ~(F.col("embedding")[k] > 0))], F.col("label") == 3)


def order_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(o_orderkey, items): the brands and types in each order."""
    line, part = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("lineitem", "part"))
    both = line.join(part, F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", F.explode(F.array(F.concat(F.lit("brand="), "p_brand"), F.concat(F.lit("type="), "p_type"))).alias("item"))
    from .encode import baskets

    return baskets(both, "l_orderkey", "item")


def event_sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, items, is_target): what happened in each session; the target is a purchase."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    item = F.explode(F.array(F.concat(F.lit("type="), "event_type"), F.concat(F.lit("value="), F.when(F.col("value") < 20, "low").when(F.col("value") < 80, "mid").otherwise("high")), F.concat(F.lit("hour="), F.floor(F.hour("ts") / 6).cast("string")), F.concat(F.lit("k="), F.floor(F.get_json_object("props", "$.k").cast("int") / 25).cast("string")))).alias("item")
    got = ev.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.collect_list(F.struct("event_type", "value", "ts", "props")).alias("e"))
    flat = got.select("user_id", F.col("s.start").alias("start"), F.explode("e").alias("x")).select("user_id", "start", "x.*").select("user_id", "start", item)
    out = flat.groupBy("user_id", "start").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return out.select("user_id", "start", F.filter("items", lambda i: i != "type=purchase").alias("items"), F.array_contains("items", "type=purchase").alias("is_target"))
