"""The relational operators around the miner, each as a query with its DuckDB twin, and rules applied to rows."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .fixtures import LINE12, star_rows
from .measures import resolve_minsup, totals
from .mine import mine_masks
from .model import Thresholds, contains, shared_folder, stored, word_count, words
from .oracle import lean, power_set
from .queries import ORACLE, QUERIES, Query, add, power

__all__ = ["ORACLE", "QUERIES"]


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def rule_to_predicate(items: list[int], predicates: tuple[str, ...]) -> Column:
    """An antecedent as a filter that Spark can push to a scan."""
    out = F.lit(True)
    for i in items:
        out = out & F.expr(predicates[i])
    return out


def apply_rules(rows: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds to rows(w0.., ...) how many rules match (n_rules), and the most confident one's mask and confidence; ties go to more pos, then the least mask.

    Spark broadcasts the rules only if its size check allows.
    """
    n = word_count(rows)
    keyed = rows.withColumn("__row", F.monotonically_increasing_id())
    hit = keyed.select("__row", *words("w", n)).join(rules.select(*words("s", n), "pos", "confidence"), contains([F.col(c) for c in words("w", n)], [F.col(c) for c in words("s", n)]))
    best = hit.groupBy("__row").agg(F.count("*").alias("n_rules"), F.max(F.struct("confidence", "pos", *[(-F.col(c)).alias(c) for c in words("s", n)])).alias("b"))
    out = keyed.join(best, "__row", "left").withColumn("n_rules", F.coalesce("n_rules", F.lit(0).cast("bigint")))
    return out.select(*rows.columns, "n_rules", *[(-F.col(f"b.{c}")).alias(f"best_{c}") for c in words("s", n)], F.col("b.confidence").alias("best_confidence"))


def q_score_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    rules = stored(mine_masks(wtx, 12, Thresholds(mincov=0.2, minimp=0.02)).rules.select("s0", "pos", "confidence"), "rules")
    return apply_rules(wtx, rules).select(F.col("w0").alias("mask"), "w_pos", "w_neg", "n_rules", F.col("best_s0").alias("best"), "best_confidence")


_LEAN = lean(LINE12, 0.2, minimp=0.02, columns="s, pos, conf").replace("\nSELECT s, pos, conf", ",\nrl AS (SELECT s, pos, conf", 1) + ")"
add("q_score_rows", q_score_rows, _LEAN + "\nSELECT w.mask, w.w_pos, w.w_neg, count(rl.s) AS n_rules, arg_max(rl.s, (rl.conf, rl.pos, -rl.s)) AS best, max(rl.conf) AS best_confidence FROM w LEFT JOIN rl ON (w.mask & rl.s) = rl.s GROUP BY ALL")
add("q_rule_predicate", lambda spark, d: _t(spark, d, "lineitem").where(rule_to_predicate([1, 6], LINE12.items)).agg(F.count("*").alias("n"), F.count_if(F.expr(LINE12.target)).alias("pos")), f"SELECT count(*) AS n, count(*) FILTER (WHERE {LINE12.target}) AS pos FROM lineitem WHERE {LINE12.items[1]} AND {LINE12.items[6]}")

# --- scans, joins ---------------------------------------------------------------------------------------------------

add("q_scan_filter", lambda spark, d: _t(spark, d, "lineitem").where("l_shipdate >= timestamp'1990-01-01' and l_quantity between 10 and 10.5").select("l_orderkey", "l_linenumber", "l_quantity"), "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1990-01-01' AND l_quantity BETWEEN 10 AND 10.5")


def _join(how: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = _t(spark, sf_dir, "orders").where("o_totalprice > 400000").select("o_orderkey", "o_custkey")
        c = _t(spark, sf_dir, "customer").where("c_acctbal > 0").select("c_custkey", "c_mktsegment")
        got = o.join(c, F.col("o_custkey") == F.col("c_custkey"), how)
        keys = ["o_orderkey"] if how in ("left_semi", "left_anti") else ["o_orderkey", "c_custkey", "c_mktsegment"]
        return got.select(*keys)

    return run


_O, _C = "(SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice > 400000) o", "(SELECT c_custkey, c_mktsegment FROM customer WHERE c_acctbal > 0) c"
for _name, _how, _sql in (("inner", "inner", "JOIN"), ("left", "left", "LEFT JOIN"), ("right", "right", "RIGHT JOIN"), ("full", "full", "FULL JOIN")):
    add(f"q_join_{_name}", _join(_how), f"SELECT o_orderkey, c_custkey, c_mktsegment FROM {_O} {_sql} {_C} ON o_custkey = c_custkey")
add("q_join_semi", _join("left_semi"), f"SELECT o_orderkey FROM {_O} WHERE EXISTS (SELECT 1 FROM {_C} WHERE o_custkey = c_custkey)")
add("q_join_anti", _join("left_anti"), f"SELECT o_orderkey FROM {_O} WHERE NOT EXISTS (SELECT 1 FROM {_C} WHERE o_custkey = c_custkey)")
add("q_join_cross", lambda spark, d: _t(spark, d, "region").crossJoin(_t(spark, d, "nation")).where("r_regionkey < n_regionkey").select("r_name", "n_name"), "SELECT r_name, n_name FROM region, nation WHERE r_regionkey < n_regionkey")
_BINS = ((0, 10), (10, 20), (20, 35), (35, 51))


def q_join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows per interval: the bounded interval table is matched by its lower bound in a bin lookup, not by a loop over pairs."""
    lo = F.array(*[F.lit(float(a)) for a, _ in _BINS])
    bins = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(_BINS)], "k int, lo double, hi double")
    at = F.size(F.filter(lo, lambda x: x <= F.col("l_quantity"))) - 1
    got = _t(spark, sf_dir, "lineitem").withColumn("k", at).join(F.broadcast(bins), "k").where("l_quantity >= lo and l_quantity < hi")
    return got.groupBy("lo", "hi").agg(F.count("*").alias("n"))


add("q_join_range", q_join_range, "SELECT lo, hi, count(*) AS n FROM lineitem JOIN (VALUES " + ", ".join(f"(CAST({a} AS DOUBLE), CAST({b} AS DOUBLE))" for a, b in _BINS) + ") v(lo, hi) ON l_quantity >= lo AND l_quantity < hi GROUP BY ALL")


def q_join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each purchase, the same user's last view before it: one sort per user, no join."""
    ev = _t(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = ev.withColumn("last_view", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "last_view")


add("q_join_asof", q_join_asof, "SELECT event_id, lv AS last_view FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS lv FROM events) WHERE event_type = 'purchase'")
add("q_join_lateral", lambda spark, d: _t(spark, d, "nation").alias("n").lateralJoin(_t(spark, d, "region").where(F.col("r_regionkey") == F.col("n.n_regionkey").outer()).select("r_name")).select("n_name", "r_name"), "SELECT n_name, r_name FROM nation, LATERAL (SELECT r_name FROM region WHERE r_regionkey = n_regionkey)")
add("q_star_join", lambda spark, d: star_rows(spark, d).groupBy("c_region", "s_region").agg(F.count("*").alias("n")), "SELECT cr.r_name AS c_region, sr.r_name AS s_region, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey GROUP BY ALL")

# --- aggregates -----------------------------------------------------------------------------------------------------

_DEC = "CAST(l_extendedprice AS DECIMAL(18,2))"
add("q_agg_basic", lambda spark, d: _t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.expr("cast(sum(cast(l_extendedprice as decimal(18,2))) as string)").alias("price"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count_if(F.col("l_tax") >= 0.04).alias("taxed")), f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(CAST(sum({_DEC}) AS DECIMAL(28,2)) AS VARCHAR) AS price, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) FILTER (WHERE l_tax >= CAST(0.04 AS DOUBLE)) AS taxed FROM lineitem GROUP BY ALL")
add("q_agg_distinct", lambda spark, d: _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
_RULE_AGG = "count(*) AS n, count(*) FILTER (WHERE l_extendedprice / l_quantity >= 5000) AS pos"


def _grouped(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _t(spark, sf_dir, "lineitem").createOrReplaceTempView("lr_lineitem")
        sets = {"rollup": "ROLLUP (l_returnflag, l_linestatus)", "cube": "CUBE (l_returnflag, l_linestatus, l_linenumber)", "grouping_sets": "GROUPING SETS ((l_returnflag), (l_linestatus), ())"}[kind]
        cols = "l_returnflag, l_linestatus" + (", l_linenumber" if kind == "cube" else "")
        return spark.sql(f"SELECT {cols}, {_RULE_AGG} FROM lr_lineitem GROUP BY {sets}")

    return run


add("q_agg_rollup", _grouped("rollup"), f"SELECT l_returnflag, l_linestatus, {_RULE_AGG} FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
add("q_agg_cube", _grouped("cube"), f"SELECT l_returnflag, l_linestatus, l_linenumber, {_RULE_AGG} FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus, l_linenumber)")
add("q_agg_grouping_sets", _grouped("grouping_sets"), f"SELECT l_returnflag, l_linestatus, {_RULE_AGG} FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
add("q_approx_distinct", lambda spark, d: _t(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median")))
add("q_agg_bits", lambda spark, d: LINE12.wtx(spark, d).agg(F.bit_or("w0").alias("any"), F.bit_and("w0").alias("all_of"), F.bit_xor("w0").alias("odd"), F.expr("bool_or(w_pos > 0)").alias("has_pos"), F.max_by("w0", F.struct("w_pos", "w0")).alias("top")), power_set(LINE12) + "\nSELECT bit_or(mask) AS any, bit_and(mask) AS all_of, bit_xor(mask) AS odd, bool_or(w_pos > 0) AS has_pos, arg_max(mask, (w_pos, mask)) AS top FROM w")

# --- windows, order, sets -------------------------------------------------------------------------------------------


def _win(make) -> Query:  # noqa: ANN001
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = _t(spark, sf_dir, "orders").where("o_totalprice > 300000")
        w = Window.partitionBy("o_orderpriority").orderBy("o_orderdate", "o_orderkey")
        return o.select("o_orderkey", *make(w))

    return run


_W = "OVER (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey{})"
_FROM = " FROM orders WHERE o_totalprice > 300000"
add("q_win_rank", _win(lambda w: [F.row_number().over(w).alias("rn"), F.rank().over(Window.partitionBy("o_orderpriority").orderBy("o_orderstatus")).alias("rk"), F.dense_rank().over(Window.partitionBy("o_orderpriority").orderBy("o_orderstatus")).alias("dr")]), f"SELECT o_orderkey, CAST(row_number() {_W.format('')} AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY o_orderpriority ORDER BY o_orderstatus) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY o_orderpriority ORDER BY o_orderstatus) AS INTEGER) AS dr{_FROM}")
add("q_win_ntile", _win(lambda w: [F.ntile(4).over(w).alias("q"), F.cume_dist().over(w).alias("cd")]), f"SELECT o_orderkey, CAST(ntile(4) {_W.format('')} AS INTEGER) AS q, cume_dist() {_W.format('')} AS cd{_FROM}")
add("q_win_lag", _win(lambda w: [F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey", 2).over(w).alias("after")]), f"SELECT o_orderkey, lag(o_orderkey) {_W.format('')} AS before, lead(o_orderkey, 2) {_W.format('')} AS after{_FROM}")
add("q_win_frame_rows", _win(lambda w: [F.max("o_totalprice").over(w.rowsBetween(-2, 2)).alias("m")]), f"SELECT o_orderkey, max(o_totalprice) {_W.format(' ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING')} AS m{_FROM}")
add("q_win_frame_range", _win(lambda w: [F.count("*").over(Window.partitionBy("o_orderpriority").orderBy(F.datediff("o_orderdate", F.lit("1970-01-01"))).rangeBetween(-30, 0)).alias("n")]), f"SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS n{_FROM}")
add("q_win_running_max", _win(lambda w: [F.max("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("m")]), f"SELECT o_orderkey, max(o_totalprice) {_W.format(' ROWS UNBOUNDED PRECEDING')} AS m{_FROM}")
add("q_topk", lambda spark, d: _t(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
add("q_topk_per_group", lambda spark, d: _t(spark, d, "orders").withColumn("rn", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 3").select("o_orderpriority", "o_orderkey", "rn"), "SELECT o_orderpriority, o_orderkey, CAST(rn AS INTEGER) AS rn FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    li = _t(spark, sf_dir, "lineitem")
    return li.where("l_quantity > 45").select("l_partkey"), li.where("l_tax >= cast(0.07 as double)").select("l_partkey")


_SETS = ("SELECT l_partkey FROM lineitem WHERE l_quantity > 45", "SELECT l_partkey FROM lineitem WHERE l_tax >= CAST(0.07 AS DOUBLE)")
add("q_union", lambda spark, d: (lambda a, b: a.union(b).distinct())(*_two(spark, d)), f"{_SETS[0]} UNION {_SETS[1]}")
add("q_intersect", lambda spark, d: (lambda a, b: a.intersect(b))(*_two(spark, d)), f"{_SETS[0]} INTERSECT {_SETS[1]}")
add("q_except", lambda spark, d: (lambda a, b: a.subtract(b))(*_two(spark, d)), f"{_SETS[0]} EXCEPT {_SETS[1]}")
add("q_except_all", lambda spark, d: (lambda a, b: a.exceptAll(b))(*_two(spark, d)), f"{_SETS[0]} EXCEPT ALL {_SETS[1]}")

# --- expressions ----------------------------------------------------------------------------------------------------

add("q_str_tokens", lambda spark, d: _t(spark, d, "benchmark").select(F.explode(F.split("text", " ")).alias("w")).where("w <> ''").groupBy("w").agg(F.count("*").alias("n"), F.max(F.length("w")).alias("size")), "SELECT w, count(*) AS n, CAST(max(length(w)) AS INTEGER) AS size FROM (SELECT unnest(string_split(text, ' ')) AS w FROM benchmark) WHERE w <> '' GROUP BY w")
add("q_str_tags", lambda spark, d: _t(spark, d, "pages").select(F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit("<([a-z0-9]+)"), 1))).alias("tag")).groupBy("tag").agg(F.count("*").alias("pages")), "SELECT tag, count(*) AS pages FROM (SELECT unnest(list_distinct(regexp_extract_all(html, '<([a-z0-9]+)', 1))) AS tag FROM pages) GROUP BY tag")
add("q_date_bins", lambda spark, d: _t(spark, d, "lineitem").join(_t(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).select(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.floor(F.datediff("l_shipdate", "o_orderdate") / 365).alias("delay")).groupBy("y", "q", "delay").agg(F.count("*").alias("n")), "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(floor(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) / 365) AS BIGINT) AS delay, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
add("q_math_bits", lambda spark, d: LINE12.wtx(spark, d).select(F.col("w0").alias("mask"), F.bit_count("w0").alias("bits"), F.col("w0").bitwiseXOR(F.lit(4095).cast("bigint")).alias("rest"), F.shiftright("w0", 3).alias("high"), F.greatest("w_pos", "w_neg").alias("most"), F.ceil(F.sqrt(F.col("w_pos").cast("double"))).alias("root")), power_set(LINE12) + "\nSELECT mask, CAST(bit_count(mask) AS INTEGER) AS bits, xor(mask, 4095) AS rest, mask >> 3 AS high, greatest(w_pos, w_neg) AS most, CAST(ceil(sqrt(w_pos)) AS BIGINT) AS root FROM w")
add("q_array_hof", lambda spark, d: _t(spark, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.exists("embedding", lambda x: x > 2.0).alias("large"), F.forall("embedding", lambda x: x < 10).alias("bounded"), F.array_position(F.transform("embedding", lambda x: x > 0), F.lit(True)).alias("first")), "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, len(list_filter(embedding, lambda x: x > 2.0)) > 0 AS large, len(list_filter(embedding, lambda x: NOT (x < 10))) = 0 AS bounded, CAST(coalesce(list_position(list_transform(embedding, lambda x: x > 0), true), 0) AS BIGINT) AS first FROM embeddings")
add("q_map_json", lambda spark, d: _t(spark, d, "events").select(F.floor(F.from_json("props", "map<string,int>")["k"] / 10).alias("k"), "event_type").groupBy("k", "event_type").agg(F.count("*").alias("n")), "SELECT CAST(floor(CAST(json_extract(props, '$.k') AS INTEGER) / 10) AS BIGINT) AS k, event_type, count(*) AS n FROM events GROUP BY ALL")
add("q_conditional", lambda spark, d: _t(spark, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "some").otherwise("much").alias("band"), F.nullif("c_nationkey", F.lit(3)).alias("other"), F.try_divide("c_acctbal", F.col("c_nationkey")).alias("share")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS band, nullif(c_nationkey, 3) AS other, CASE WHEN c_nationkey <> 0 THEN c_acctbal / c_nationkey END AS share FROM customer")


def q_recursive_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lattice of a rule's subsets by a recursive common table expression."""
    power(spark, sf_dir).select("s", "pos").createOrReplaceTempView("lr_power")
    return spark.sql("WITH RECURSIVE sub(s, i) AS (SELECT CAST(0 AS BIGINT), -1 UNION ALL SELECT sub.s + shiftleft(CAST(1 AS BIGINT), k.i), k.i FROM sub JOIN (SELECT explode(array(1, 3, 6, 8)) AS i) k ON k.i > sub.i) SELECT lr_power.s, pos FROM lr_power JOIN sub ON lr_power.s = sub.s")


add("q_recursive_subsets", q_recursive_subsets, power_set(LINE12) + "\nSELECT s, pos FROM ps WHERE (s & ~330) = 0")


def q_subqueries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scalar and correlated subqueries in SQL over temporary views."""
    for t in ("orders", "customer"):
        _t(spark, sf_dir, t).createOrReplaceTempView(f"lr_{t}")
    return spark.sql("WITH big AS (SELECT * FROM lr_orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM lr_orders)) SELECT c_custkey FROM lr_customer c WHERE EXISTS (SELECT 1 FROM big WHERE o_custkey = c.c_custkey AND o_orderpriority = '1-URGENT')")


add("q_subqueries", q_subqueries, "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND o_custkey = c.c_custkey AND o_orderpriority = '1-URGENT')")


def q_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent sets by size and coverage level."""
    npos = totals(LINE12.wtx(spark, sf_dir))[1]
    ps = power(spark, sf_dir).where("s > 0")
    levels = F.array(*[F.when(F.col("pos") >= resolve_minsup(Thresholds(mincov=c), npos), F.lit(n)) for c, n in ((0.5, "c50"), (0.2, "c20"), (0.05, "c05"))])
    return ps.select(F.bit_count("s").alias("size"), F.explode(levels).alias("level")).where("level is not null").groupBy("size").pivot("level", ["c50", "c20", "c05"]).count().fillna(0)


add("q_pivot", q_pivot, power_set(LINE12) + "\nSELECT CAST(bit_count(s) AS INTEGER) AS size, count(*) FILTER (WHERE pos >= ceil(CAST(0.5 AS DECIMAL(6,3)) * CAST(npos AS DECIMAL(18,0)))) AS c50, count(*) FILTER (WHERE pos >= ceil(CAST(0.2 AS DECIMAL(6,3)) * CAST(npos AS DECIMAL(18,0)))) AS c20, count(*) FILTER (WHERE pos >= ceil(CAST(0.05 AS DECIMAL(6,3)) * CAST(npos AS DECIMAL(18,0)))) AS c05 FROM ps, tot WHERE s > 0 GROUP BY 1 HAVING count(*) FILTER (WHERE pos >= ceil(CAST(0.05 AS DECIMAL(6,3)) * CAST(npos AS DECIMAL(18,0)))) > 0")


def q_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A look at the data for planning: a seeded sample by stratum. Mining itself never samples."""
    return _t(spark, sf_dir, "lineitem").sampleBy("l_returnflag", {"A": 0.1, "N": 0.05, "R": 0.1}, seed=7).groupBy("l_returnflag").agg(F.count("*").alias("n"))


add("q_sample", q_sample)

# --- sources and sinks ----------------------------------------------------------------------------------------------


def _round_trip(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = _t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_totalprice", "o_orderpriority")
        path = f"{shared_folder(spark)}/round-trip-{uuid.uuid4().hex}"
        df.write.partitionBy("o_orderstatus").format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
        back = spark.read.schema("o_orderkey bigint, o_totalprice double, o_orderpriority string, o_orderstatus string").options(**({"header": "true"} if kind == "csv" else {}))
        return back.format(kind).load(path).where("o_orderstatus = 'F'").select("o_orderkey", "o_totalprice", "o_orderpriority")

    return run


for _kind in ("csv", "json", "orc", "parquet"):
    add(f"q_io_roundtrip_{_kind}", _round_trip(_kind), "SELECT o_orderkey, o_totalprice, o_orderpriority FROM orders WHERE o_orderstatus = 'F'")


def save_rules(rules: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite") -> None:
    """Writes a rule set; arrays become comma-separated text for formats without arrays."""
    out = rules if kind in ("parquet", "json", "orc") else rules.select(*[F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c) if t.startswith("array") else F.col(c) for c, t in rules.dtypes])
    out.write.mode(mode).format(kind).save(path)


def save_bucketed(wtx: DataFrame, table: str, buckets: int = 200) -> None:
    """Masks as a table bucketed by mask, so later compactions need no shuffle."""
    wtx.write.mode("overwrite").bucketBy(buckets, "w0").sortBy("w0").saveAsTable(table)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int, **options: str) -> DataFrame:
    """Rows behind a database cursor, in ranges of a column; needs the database's driver on the class path."""
    return spark.read.jdbc(url, table, column=column, lowerBound=low, upperBound=high, numPartitions=parts, properties=options)
