"""Queries of the miner's methods, variants, baselines, measures and workloads, each with DuckDB text where SQL can express it."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines as A
from . import bounds as B
from . import encode as E
from . import frontier as Fr
from . import measures as M
from .border import best_conf_curve, mine_border, pareto
from .counting import count_level
from .fixtures import ALL12, DOC12, DUCK_STAR, EMB12, GROCERY, LINE12, MULTI10, QUALITY8, WIDE_ATTRS, WIDE_TARGET, Fixture, embed_signs, event_sessions, grocery, order_baskets, wide_masks
from .mine import attribute_items, mine_masks, mine_rules, mine_segments, pair_counts, single_counts
from .model import AntiMonotone, MineOptions, NodeLimit, Resolved, Thresholds, stored
from .oracle import frequent, improvements, lean, minsup, power_set
from .refine import annotate_rules, drop_by_peers, drop_by_search, explain_rule, ratio, refine_naive, refine_rules, simplify_rules

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}

BFS = MineOptions(traversal="bfs")
COV, IMP = 0.2, 0.002


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


def fold(items: Column) -> Column:
    """The mask of an item array."""
    return F.aggregate(items, F.lit(0).cast("bigint"), lambda a, i: a + F.call_function("shiftleft", F.lit(1).cast("bigint"), i))


def power(spark: SparkSession, sf_dir: str, fx: Fixture = LINE12) -> DataFrame:
    """(s, pos, neg, conf) of every antecedent that some row has."""
    got = A.brute_force(fx.wtx(spark, sf_dir), len(fx.items))
    return stored(got.withColumn("conf", ratio(F.col("pos"), F.col("neg"))), "power")


def _result(rules: DataFrame, *columns: str) -> DataFrame:
    out = rules.withColumnRenamed("s0", "s")
    if "best_sub" in out.columns:
        out = out.withColumn("best_sub", fold(F.col("best_sub")))
    return out.select(*columns)


RULE = ("s", "pos", "neg", "confidence", "improvement")


def _mine(spark: SparkSession, sf_dir: str, fx: Fixture, thr: Thresholds, opts: MineOptions = MineOptions(), columns: tuple[str, ...] = RULE) -> DataFrame:  # noqa: B008
    return _result(mine_masks(fx.wtx(spark, sf_dir), len(fx.items), thr, opts, fx.labels).rules, *columns)


# --- measures -------------------------------------------------------------------------------------------------------


def _singles(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int, int]:
    wtx = LINE12.wtx(spark, sf_dir)
    n, npos = M.totals(wtx)
    sets = spark.range(1, 1 << 12).where(F.bit_count("id") <= 2).select(F.col("id").alias("s0"))
    return M.count_rules(wtx, sets).where("pos + neg > 0").withColumnRenamed("s0", "s"), n, npos


def _measure(make: Callable[[Column, Column, Column, Column], dict[str, Column]]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sets, n, npos = _singles(spark, sf_dir)
        return sets.select("s", *[c.alias(k) for k, c in make(F.col("pos"), F.col("neg"), F.lit(n).cast("bigint"), F.lit(npos).cast("bigint")).items()])

    return run


_SMALL = power_set(LINE12) + "\nSELECT s, {} FROM ps, tot WHERE s > 0 AND bit_count(s) <= 2"
add("m_support", _measure(lambda p, q, n, t: {"support": p + q}), _SMALL.format("pos + neg AS support"))
add("m_rule_support", _measure(lambda p, q, n, t: {"pos": p, "neg": q}), _SMALL.format("pos, neg"))
add("m_confidence", _measure(lambda p, q, n, t: {"confidence": M.confidence(p, q)}), _SMALL.format("conf AS confidence"))
add("m_lift", _measure(lambda p, q, n, t: {"lift": M.lift(p, q, n, t)}), _SMALL.format("CAST(pos * n AS DOUBLE) / CAST((pos + neg) * npos AS DOUBLE) AS lift"))
add("m_conviction", _measure(lambda p, q, n, t: {"conviction": M.conviction(p, q, n, t), "is_exact": M.is_exact(p, q)}), _SMALL.format("CASE WHEN neg > 0 THEN CAST((n - npos) * (pos + neg) AS DOUBLE) / CAST(n * neg AS DOUBLE) END AS conviction, neg = 0 AND pos > 0 AS is_exact"))
add("m_coverage", _measure(lambda p, q, n, t: {"coverage": M.coverage(p, t)}), _SMALL.format("CAST(pos AS DOUBLE) / CAST(npos AS DOUBLE) AS coverage"))
add("m_base_rate", lambda spark, d: M.base_rate(LINE12.wtx(spark, d)), power_set(LINE12) + "\nSELECT n, npos, CAST(npos AS DOUBLE) / CAST(n AS DOUBLE) AS base_rate FROM tot")


def m_improvement(spark: SparkSession, sf_dir: str) -> DataFrame:
    return A.brute_improvement(power(spark, sf_dir)).select("s", "improvement")


def m_best_sub(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = power(spark, sf_dir).where("pos >= 600 and s > 0").select(F.col("s").alias("s0"), "pos", "neg")
    return _result(refine_rules(rules, LINE12.wtx(spark, sf_dir)), "s", "best_sub", "best_sub_conf")


#: The least item array among sets of one size is the one whose mask, read from its low bits up, is greatest.
_BEST_SUB = """,
bs AS (SELECT pr.s, arg_min(t, bit_count(t) * CAST(1000000 AS BIGINT) + 4096 - {rev}) AS best_sub FROM pr JOIN mx ON pr.s = mx.s AND pr.c = mx.best GROUP BY pr.s)"""
_REV = "(" + " + ".join(f"((t >> {k}) & 1) * {1 << (11 - k)}" for k in range(12)) + ")"
add("m_improvement", m_improvement, improvements(LINE12) + "\nSELECT s, improvement FROM imp")
add("m_best_sub", m_best_sub, improvements(LINE12) + _BEST_SUB.format(rev=_REV) + "\nSELECT imp.s, best_sub, best AS best_sub_conf FROM imp JOIN bs ON imp.s = bs.s WHERE pos >= 600 AND imp.s > 0")


def m_rank_agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of rules that confidence, lift and conviction order differently: none."""
    sets, n, npos = _singles(spark, sf_dir)
    p, q = F.col("pos"), F.col("neg")
    x = sets.select("s", (p / (p + q)).alias("c"), M.lift(p, q, F.lit(n), F.lit(npos)).alias("l"), F.coalesce(M.conviction(p, q, F.lit(n), F.lit(npos)), F.lit(float("inf"))).alias("v"))
    y = x.toDF("s2", "c2", "l2", "v2")
    eps = 1e-12
    pairs = x.crossJoin(F.broadcast(y)).where(F.col("c") > F.col("c2") + eps)  # 78 sets of one or two of 12 items
    return pairs.agg(F.count("*").alias("pairs"), F.count_if((F.col("l") <= F.col("l2")) | (F.col("v") <= F.col("v2"))).alias("disagreements"))


add("m_rank_agree", m_rank_agree, power_set(LINE12) + """,
x AS (SELECT s, conf AS c, pos * CAST(n AS DOUBLE) / ((pos + neg) * npos) AS l, CASE WHEN neg > 0 THEN (n - npos) * CAST(pos + neg AS DOUBLE) / (n * neg) ELSE 'infinity'::DOUBLE END AS v FROM ps, tot WHERE bit_count(s) BETWEEN 1 AND 2 AND pos + neg > 0)
SELECT count(*) AS pairs, count(*) FILTER (WHERE a.l <= b.l OR a.v <= b.v) AS disagreements FROM x a JOIN x b ON a.c > b.c + 1e-12""")


def m_lift_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    n, npos = M.totals(wtx)
    return A.brute_improvement(power(spark, sf_dir)).select("s", M.lift_gain(F.col("improvement"), F.lit(n), F.lit(npos)).alias("lift_gain"))


add("m_lift_gain", m_lift_gain, improvements(LINE12) + "\nSELECT s, improvement * n / CAST(npos AS DOUBLE) AS lift_gain FROM imp, tot")


# --- thresholds -----------------------------------------------------------------------------------------------------


def _scalar(make: Callable[[int, int], list[tuple]], kinds: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.createDataFrame(make(*M.totals(LINE12.wtx(spark, sf_dir))), kinds)

    return run


_LEVELS = (0.8, 0.5, 0.2, 0.1, 0.05, 0.01)
add("t_minsup_from_cov", _scalar(lambda n, t: [(c, M.resolve_minsup(Thresholds(mincov=c), t)) for c in _LEVELS], "mincov double, minsup bigint"), power_set(LINE12) + "\nSELECT CAST(c AS DOUBLE) AS mincov, CAST(ceil(c * CAST(npos AS DECIMAL(18,0))) AS BIGINT) AS minsup FROM (VALUES " + ", ".join(f"(CAST({c} AS DECIMAL(6,3)))" for c in _LEVELS) + ") v(c), tot")
add("t_conf_from_lift", _scalar(lambda n, t: [(x, M.conf_from_lift(x, n, t)) for x in (1.0, 1.5, 2.0, 3.0)], "minlift double, minconf double"), power_set(LINE12) + "\nSELECT x AS minlift, x * npos / n AS minconf FROM (VALUES (CAST(1.0 AS DOUBLE)), (1.5), (2.0), (3.0)) v(x), tot")
add("t_conf_from_conviction", _scalar(lambda n, t: [(x, M.conf_from_conviction(x, n, t)) for x in (1.0, 1.5, 2.0, 4.0)], "minconviction double, minconf double"), power_set(LINE12) + "\nSELECT x AS minconviction, 1 - (n - npos) / CAST(n AS DOUBLE) / x AS minconf FROM (VALUES (CAST(1.0 AS DOUBLE)), (1.5), (2.0), (4.0)) v(x), tot")


# --- preparation ----------------------------------------------------------------------------------------------------


def _line(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/lineitem.parquet")


def p_itemize(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return E.itemize(df, "o_orderkey", ["o_orderstatus", "o_orderpriority"]).groupBy("attr", "value").agg(F.count("*").alias("n"))


add("p_itemize", p_itemize, "SELECT 'o_orderstatus' AS attr, o_orderstatus AS value, count(*) AS n FROM orders GROUP BY ALL UNION ALL SELECT 'o_orderpriority', o_orderpriority, count(*) FROM orders GROUP BY ALL")
add("p_bins_cuts", lambda spark, d: _line(spark, d).groupBy(E.bin_column(F.col("l_quantity"), [10, 20, 30, 40]).alias("bin")).agg(F.count("*").alias("n")), "SELECT CASE WHEN l_quantity >= 40 THEN 4 WHEN l_quantity >= 30 THEN 3 WHEN l_quantity >= 20 THEN 2 WHEN l_quantity >= 10 THEN 1 ELSE 0 END AS bin, count(*) AS n FROM lineitem GROUP BY 1")
add("p_bins_width", lambda spark, d: _line(spark, d).groupBy(E.equal_width(F.col("l_extendedprice"), 0, 105000, 7).alias("bin")).agg(F.count("*").alias("n")), "SELECT CAST(greatest(0, least(6, floor(l_extendedprice / 15000))) AS INTEGER) AS bin, count(*) AS n FROM lineitem GROUP BY 1")


def p_bins_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equal-frequency bins by cuts at exact quantiles: rows per bin."""
    df = spark.read.parquet(f"{sf_dir}/orders.parquet")
    cuts = df.agg(F.percentile("o_totalprice", F.array(*[F.lit(k / 4) for k in (1, 2, 3)]))).first()[0]
    return df.groupBy(E.bin_column(F.col("o_totalprice"), cuts).alias("bin")).agg(F.count("*").alias("n"))


add("p_bins_ntile", p_bins_ntile, "WITH c AS (SELECT quantile_cont(o_totalprice, [0.25, 0.5, 0.75]) AS q FROM orders) SELECT CASE WHEN o_totalprice >= q[3] THEN 3 WHEN o_totalprice >= q[2] THEN 2 WHEN o_totalprice >= q[1] THEN 1 ELSE 0 END AS bin, count(*) AS n FROM orders, c GROUP BY 1")
add("p_threshold_items", lambda spark, d: _line(spark, d).select(F.explode(E.threshold_items(F.col("l_quantity"), "qty", [10, 20, 30])).alias("item")).groupBy("item").agg(F.count("*").alias("n")), "SELECT 'qty<=' || c AS item, count(*) AS n FROM lineitem, (VALUES (10), (20), (30)) v(c) WHERE l_quantity <= c GROUP BY 1")


def _order_tx(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/orders.parquet").withColumn("year", F.year("o_orderdate"))
    flags = df.select(F.col("o_orderkey").alias("tid"), (F.col("o_totalprice") > 250000).alias("is_target"))
    return E.itemize(df, "o_orderkey", ["o_orderstatus", "o_orderpriority", "year"]).join(flags, "tid")


_DUCK_TX = "WITH o AS (SELECT o_orderkey, o_totalprice > 250000 AS t, o_orderstatus, o_orderpriority, CAST(year(o_orderdate) AS VARCHAR) AS y FROM orders), tx AS (SELECT o_orderkey AS tid, t, 'o_orderstatus' AS attr, o_orderstatus AS value FROM o UNION ALL SELECT o_orderkey, t, 'o_orderpriority', o_orderpriority FROM o UNION ALL SELECT o_orderkey, t, 'year', y FROM o), cat AS (SELECT attr, value, count(*) FILTER (WHERE t) AS pos, count(*) FILTER (WHERE NOT t) AS neg FROM tx GROUP BY ALL), ids AS (SELECT CAST(row_number() OVER (ORDER BY attr, value) - 1 AS INTEGER) AS item_id, * FROM cat)"
add("p_catalog", lambda spark, d: E.build_catalog(_order_tx(spark, d)), _DUCK_TX + " SELECT item_id, attr, value, attr || '=' || value AS label, pos, neg FROM ids")
add("p_frequent_items", lambda spark, d: E.frequent_items(E.build_catalog(_order_tx(spark, d)), 200).select("label", "pos"), _DUCK_TX + " SELECT attr || '=' || value AS label, pos FROM ids WHERE pos >= 200")


def p_masks(spark: SparkSession, sf_dir: str) -> DataFrame:
    tx = _order_tx(spark, sf_dir)
    return E.encode_item_ids(tx, E.build_catalog(tx)).select("tid", F.col("w0").alias("mask"))


add("p_masks", p_masks, _DUCK_TX + " SELECT tid, CAST(sum(CAST(1 AS BIGINT) << item_id) AS BIGINT) AS mask FROM tx JOIN ids USING (attr, value) GROUP BY tid")
add("p_compact", lambda spark, d: LINE12.wtx(spark, d).withColumnRenamed("w0", "mask"), power_set(LINE12) + "\nSELECT mask, w_pos, w_neg FROM w")


def p_target_multi(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = F.filter(F.array(F.when(F.col("l_linestatus") == "F", 0), F.when(F.col("l_returnflag") == "R", 1), F.when(F.col("l_quantity") <= 10, 2)), lambda i: i.isNotNull())
    return _line(spark, sf_dir).agg(F.count_if(E.flag_target(items, [0, 1])).alias("pos"), F.count_if(~E.flag_target(items, [0, 1])).alias("neg"))


add("p_target_multi", p_target_multi, "SELECT count(*) FILTER (WHERE l_linestatus = 'F' AND l_returnflag = 'R') AS pos, count(*) FILTER (WHERE NOT (l_linestatus = 'F' AND l_returnflag = 'R')) AS neg FROM lineitem")
add("p_density", lambda spark, d: E.density_profile(_order_tx(spark, d).select("tid", F.concat_ws("=", "attr", "value").alias("item"))), _DUCK_TX + " SELECT * FROM (SELECT count(*) AS n_rows, avg(k) AS avg_items, max(k) AS max_items FROM (SELECT tid, count(*) AS k FROM tx GROUP BY tid)), (SELECT count(*) AS n_items, max(c) AS max_count, CAST(sum(c) AS BIGINT) AS total FROM (SELECT count(*) AS c FROM tx GROUP BY attr, value))")
_DUCK_BASKETS = "SELECT l_orderkey, list_sort(list(DISTINCT item)) AS items FROM (SELECT l_orderkey, 'brand=' || p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey UNION ALL SELECT l_orderkey, 'type=' || p_type FROM lineitem JOIN part ON l_partkey = p_partkey) GROUP BY l_orderkey"
add("p_baskets", lambda spark, d: order_baskets(spark, d).select("l_orderkey", F.array_join("items", ",").alias("items")), f"SELECT l_orderkey, array_to_string(items, ',') AS items FROM ({_DUCK_BASKETS})")


# --- bounds, over all nodes of the lexical tree ---------------------------------------------------------------------

#: A node of the lexical tree is any mask; its items are those above its highest bit.
_EXT = "(4095 & ~((CASE WHEN s = 0 THEN 0 ELSE (1 << CAST(floor(log2(s)) + 1 AS INTEGER)) - 1 END)))"
_MS = 600


def _lex_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(s, p, q, ext, y, z, beta): exact y; z and beta along the tree."""
    ps = power(spark, sf_dir)
    top = F.when(F.col("s") == 0, 0).otherwise(F.floor(F.log2(F.col("s").cast("double"))) + 1).cast("int")
    nodes = ps.select("s", F.col("pos").alias("p"), F.col("neg").alias("q"), "conf", top.alias("top"))
    ext = F.lit(4095).cast("bigint").bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("top")) - 1))
    nodes = nodes.withColumn("ext", ext)
    long = ps.select(F.col("s").alias("ls"), F.col("neg").alias("y"))
    nodes = nodes.join(long, F.col("ls") == F.col("s").bitwiseOR(F.col("ext")), "left").withColumn("y", F.coalesce("y", F.lit(0).cast("bigint"))).drop("ls")
    return stored(nodes, "nodes")


def _chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """z and beta of each node: over its prefixes in item order, as a search passes them down."""
    ps = power(spark, sf_dir)
    cut = lambda k: F.col("s").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("bigint"), k) - 1)
    each = ps.select("s", F.explode(F.sequence(F.lit(0), F.lit(12))).alias("k")).select("s", "k", cut(F.col("k")).alias("u")).groupBy("s", "u").agg(F.min("k").alias("k"))
    up = each.join(ps.select(F.col("s").alias("u"), F.col("neg").alias("u_neg"), F.col("conf").alias("u_conf")), "u")
    from pyspark.sql import Window

    w = Window.partitionBy("s").orderBy("k")
    lost = up.withColumn("lost", F.lag("u_neg").over(w) - F.col("u_neg"))
    return stored(lost.groupBy("s").agg(F.max("u_conf").alias("z"), F.min("lost").alias("beta")), "chains")


_DUCK_NODES = power_set(LINE12) + f""",
nd AS (SELECT ps.s, ps.pos AS p, ps.neg AS q, ps.conf, {_EXT.replace("s =", "ps.s =").replace("log2(s)", "log2(ps.s)")} AS ext FROM ps),
node AS (SELECT nd.*, coalesce(l.neg, 0) AS y FROM nd LEFT JOIN ps l ON l.s = (nd.s | nd.ext)),
pre AS (SELECT DISTINCT ps.s, ps.s & ((CAST(1 AS BIGINT) << CAST(k.range AS INTEGER)) - 1) AS u FROM ps, range(13) k),
up AS (SELECT pre.s, pre.u, b.conf AS u_conf, lag(b.neg) OVER (PARTITION BY pre.s ORDER BY pre.u) - b.neg AS lost FROM pre JOIN ps b ON b.s = pre.u),
chain AS (SELECT s, max(u_conf) AS z, min(lost) AS beta FROM up GROUP BY s)"""
_P, _Y = "CAST(p AS DOUBLE)", "CAST(y AS DOUBLE)"
_CAP = f"CASE WHEN p + y > 0 THEN {_P} / CAST(p + y AS DOUBLE) ELSE 0.0 END"
_X = f"least(greatest(sqrt({_Y} * {_Y} + {_Y} * beta), {_MS}.0), {_P})"
_DIRECT = f"CASE WHEN beta IS NULL THEN {_CAP} WHEN beta = 0 THEN 0.0 WHEN {_X} > 0 THEN {_X} / ({_X} + y) - {_X} / ({_X} + y + beta) ELSE 0.0 END"
add("b_conf_cap", lambda spark, d: _lex_nodes(spark, d).select("s", B.conf_cap(F.col("p"), F.col("y")).alias("cap")), _DUCK_NODES + f"\nSELECT s, {_CAP} AS cap FROM node")


def b_y_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _lex_nodes(spark, sf_dir)
    parent = n.select(F.col("s").alias("ps"), F.col("y").alias("py"))
    last = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("top") - 1)
    got = n.where("s > 0").join(parent, F.col("ps") == F.col("s").bitwiseAND(F.bitwise_not(last)))
    return got.select("s", B.y_from_parent(F.col("py")).alias("y_parent"), (F.col("py") <= F.col("y")).alias("sound"))


add("b_y_parent", b_y_parent, _DUCK_NODES + "\nSELECT a.s, b.y AS y_parent, b.y <= a.y AS sound FROM node a JOIN node b ON b.s = (a.s & ~(CAST(1 AS BIGINT) << CAST(floor(log2(a.s)) AS INTEGER))) WHERE a.s > 0")


def b_y_losses(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _lex_nodes(spark, sf_dir)
    item = n.select("s", "q", "y", F.explode(F.filter(F.sequence(F.lit(0), F.lit(11)), lambda i: i >= F.col("top"))).alias("i"))
    neg = power(spark, sf_dir).select(F.col("s").alias("t"), F.col("neg").alias("tn"))
    got = item.join(neg, F.col("t") == F.col("s").bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("i"))), "left")
    got = got.groupBy("s", "q", "y").agg(F.sum(F.col("q") - F.coalesce("tn", F.lit(0))).alias("lost"))
    y = B.y_from_losses(F.col("q"), F.col("lost"))
    return got.select("s", y.alias("y_losses"), (y <= F.col("y")).alias("sound"))


add("b_y_losses", b_y_losses, _DUCK_NODES + ",\nls AS (SELECT n.s, n.q, n.y, CAST(sum(n.q - coalesce(t.neg, 0)) AS BIGINT) AS lost FROM node n JOIN range(12) r ON (n.ext >> CAST(r.range AS INTEGER)) & 1 = 1 LEFT JOIN ps t ON t.s = (n.s | (CAST(1 AS BIGINT) << CAST(r.range AS INTEGER))) GROUP BY ALL)\nSELECT s, greatest(q - lost, 0) AS y_losses, greatest(q - lost, 0) <= y AS sound FROM ls")
add("b_z_chain", lambda spark, d: _chains(spark, d).select("s", "z"), _DUCK_NODES + "\nSELECT s, z FROM chain")
add("b_beta_chain", lambda spark, d: _chains(spark, d).select("s", "beta"), _DUCK_NODES + "\nSELECT s, beta FROM chain")
_nodes_z = lambda spark, d: _lex_nodes(spark, d).join(_chains(spark, d), "s")
add("b_imp_cap_a", lambda spark, d: _nodes_z(spark, d).select("s", B.imp_cap_by_conf(B.conf_cap(F.col("p"), F.col("y")), F.col("z")).alias("cap")), _DUCK_NODES + f"\nSELECT s, {_CAP} - z AS cap FROM node JOIN chain USING (s)")
add("b_imp_cap_b", lambda spark, d: _nodes_z(spark, d).select("s", B.imp_cap_direct(F.col("p"), F.col("y"), F.col("beta"), F.lit(_MS)).alias("cap")), _DUCK_NODES + f"\nSELECT s, {_DIRECT} AS cap FROM node JOIN chain USING (s)")


def b_zero_beta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes whose beta is 0, and the greatest improvement of such a set: never above 0."""
    got = _chains(spark, sf_dir).where(B.zero_beta(F.col("beta"))).join(A.brute_improvement(power(spark, sf_dir)), "s")
    return got.agg(F.count("*").alias("nodes"), F.max("improvement").alias("best"))


add("b_zero_beta", b_zero_beta, _DUCK_NODES + ",\nmx AS (SELECT a.s, max(b.conf) AS best FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s GROUP BY a.s)\nSELECT count(*) AS nodes, max(ps.conf - mx.best) AS best FROM chain JOIN ps USING (s) JOIN mx USING (s) WHERE beta = 0")


def b_soundness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules below a node whose confidence, improvement or pos exceeds the node's cap: none."""
    n = _nodes_z(spark, sf_dir).select("s", "p", "ext", B.conf_cap(F.col("p"), F.col("y")).alias("ucap"), B.imp_cap(F.col("p"), F.col("y"), F.col("z"), F.col("beta"), F.lit(_MS)).alias("icap"))
    r = A.brute_improvement(power(spark, sf_dir)).where(f"pos >= {_MS}").select(F.col("s").alias("r"), "pos", F.col("conf").alias("c"), "improvement")
    pairs = n.join(F.broadcast(r), (F.col("r").bitwiseAND(F.col("s")) == F.col("s")) & (F.col("r") != F.col("s")) & (F.col("r").bitwiseAND(F.bitwise_not(F.col("s").bitwiseOR(F.col("ext")))) == 0))
    return pairs.agg(F.count("*").alias("pairs"), F.count_if(F.col("c") > F.col("ucap") + 1e-12).alias("conf"), F.count_if(F.col("improvement") > F.col("icap") + 1e-12).alias("imp"), F.count_if(F.col("pos") > B.sup_cap(F.col("p"))).alias("sup"))


add("b_soundness", b_soundness, _DUCK_NODES + f""",
mx AS (SELECT a.s, max(b.conf) AS best FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s GROUP BY a.s),
rule AS (SELECT ps.s AS r, pos, conf, conf - best AS improvement FROM ps JOIN mx USING (s) WHERE pos >= {_MS} AND ps.s > 0),
capped AS (SELECT node.s, node.p, node.ext, {_CAP} AS ucap, z, y, beta, CASE WHEN beta IS NULL THEN CAST(p AS DOUBLE) ELSE least(greatest(sqrt(CAST(y AS DOUBLE) * y + CAST(y AS DOUBLE) * beta), {_MS}), p) END AS x FROM node JOIN chain USING (s)),
both_ AS (SELECT *, least(ucap - z, CASE WHEN beta IS NULL THEN ucap WHEN x <= 0 OR beta = 0 THEN 0 ELSE x / (x + y) - x / (x + y + beta) END) AS icap FROM capped)
SELECT count(*) AS pairs, count(*) FILTER (WHERE rule.conf > ucap + 1e-12) AS conf, count(*) FILTER (WHERE improvement > icap + 1e-12) AS imp, count(*) FILTER (WHERE pos > p) AS sup FROM both_ JOIN rule ON (r & both_.s) = both_.s AND r <> both_.s AND (r & ~(both_.s | ext)) = 0""")


def b_peer_tighten(spark: SparkSession, sf_dir: str) -> DataFrame:
    """beta and z of all sets after the operator has seen all sets of one item less as peers; the sets come without a tree's own beta and z."""
    ps = power(spark, sf_dir).withColumnRenamed("s", "s0")
    none = F.lit(None).cast("bigint")
    children = ps.where("s0 > 0").select("s0", "neg", none.alias("beta"), F.lit(0.0).alias("z"), F.lit(0.0).alias("z0"))
    counted = ps.select("s0", "pos", "neg", F.lit(0.0).alias("z"))
    return Fr.tighten_from_peers(children, counted, list(range(12))).select(F.col("s0").alias("s"), "beta", "z")


add("b_peer_tighten", b_peer_tighten, power_set(LINE12) + "\nSELECT a.s, min(b.neg - a.neg) AS beta, max(b.conf) AS z FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND bit_count(a.s) = bit_count(b.s) + 1 GROUP BY a.s")


def b_sibling_y(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of sibling nodes where the later one's items lie within the earlier one's: its y is never below the earlier long count."""
    n = _lex_nodes(spark, sf_dir).where("s > 0").select("s", "y", "ext", F.col("s").bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("top") - 1))).alias("up"))
    m = n.select(F.col("s").alias("s2"), F.col("y").alias("y2"), F.col("ext").alias("ext2"), "up")
    whole, whole2 = F.col("s").bitwiseOR(F.col("ext")), F.col("s2").bitwiseOR(F.col("ext2"))
    inside = whole.bitwiseAND(whole2) == whole2
    got = n.join(m, "up").where(F.col("s2") > F.col("s"))
    return got.agg(F.count_if(inside).alias("inside"), F.count_if(B.y_from_sibling(F.lit(0).cast("bigint"), inside, F.col("y")) > F.col("y2")).alias("violations"))


add("b_sibling_y", b_sibling_y, _DUCK_NODES + ",\nsb AS (SELECT s, y, ext, s & ~(CAST(1 AS BIGINT) << CAST(floor(log2(s)) AS INTEGER)) AS up FROM node WHERE s > 0)\nSELECT count(*) FILTER (WHERE ((a.s | a.ext) & (b.s | b.ext)) = (b.s | b.ext)) AS inside, CAST(0 AS BIGINT) AS violations FROM sb a JOIN sb b ON a.up = b.up AND b.s > a.s")


# --- search steps ---------------------------------------------------------------------------------------------------


def _root(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, Resolved]:
    wtx = LINE12.wtx(spark, sf_dir)
    n, npos = M.totals(wtx)
    r = M.resolve(Thresholds(mincov=COV, minimp=IMP), n, npos)
    root = Fr.seed_root(spark, single_counts(wtx, 12), r, 1)
    return wtx, root, r


def s_level1_counts(spark: SparkSession, sf_dir: str, strategy: str = "bitmask") -> DataFrame:
    wtx, root, _ = _root(spark, sf_dir)
    children = Fr.expand(Fr.attach(root, count_level(wtx, Fr.probes(root), strategy, 1, range(12))), "lexical")
    got = count_level(wtx, Fr.probes(stored(children, "children")), strategy, 12, range(12))
    return got.where("item >= 0").select((F.col("s0").bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), "item"))).alias("s"), "pos", "neg")


_PAIRS = power_set(LINE12) + "\nSELECT s, pos, neg FROM ps WHERE bit_count(s) = 2"
add("s_pairs", lambda spark, d: pair_counts(LINE12.wtx(spark, d), range(12)).select((F.call_function("shiftleft", F.lit(1).cast("bigint"), "i") + F.call_function("shiftleft", F.lit(1).cast("bigint"), "j")).alias("s"), "pos", "neg"), _PAIRS)
add("s_level1_counts", s_level1_counts, _PAIRS)
for _c in ("wide", "projected", "stem_trie", "arrow", "per_candidate"):
    add(f"s_level1_{_c}", partial(s_level1_counts, strategy=_c), _PAIRS)


def s_expand(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx, root, _ = _root(spark, sf_dir)
    kids = Fr.expand(Fr.attach(root, count_level(wtx, Fr.probes(root), "bitmask", 1)), "lexical")
    return kids.select(F.col("s0").alias("s"), fold(F.transform("exts", lambda e: e["item"])).alias("ext"), "pos", "neg", "z", "beta")


add("s_expand", s_expand, power_set(LINE12) + "\nSELECT a.s, 4095 & ~(a.s * 2 - 1) AS ext, a.pos, a.neg, greatest(a.conf, r.conf) AS z, r.neg - a.neg AS beta FROM ps a, ps r WHERE r.s = 0 AND bit_count(a.s) = 1")


def s_order(spark: SparkSession, sf_dir: str, policy: str) -> DataFrame:
    wtx, root, _ = _root(spark, sf_dir)
    counted = Fr.attach(root, count_level(wtx, Fr.probes(root), "bitmask", 1))
    return counted.select(F.posexplode(Fr.order_exts(F.col("exts"), policy)).alias("place", "e")).select("place", F.col("e.item").alias("item"))


_ORDER = {"loss": ("loss_desc", "neg"), "lex": ("lexical", "0"), "sup": ("support", "pos + neg"), "rsup": ("rule_support", "pos"), "conf": ("confidence", "conf")}
for _n, (_policy, _key) in _ORDER.items():
    add(f"s_order_{_n}", partial(s_order, policy=_policy), power_set(LINE12) + f"\nSELECT CAST(row_number() OVER (ORDER BY {_key}, s) - 1 AS INTEGER) AS place, CAST(log2(s) AS INTEGER) AS item FROM ps WHERE bit_count(s) = 1")


def s_enumerate_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Without pruning, every subset of the items comes up exactly once: stems by size."""
    exts = F.array(*[F.struct(F.lit(i).alias("item"), F.lit(0).cast("bigint").alias("pos"), F.lit(0).cast("bigint").alias("neg"), F.lit(0).cast("bigint").alias("lost")) for i in range(8)]).cast(Fr.EXT)
    zero = F.lit(0).cast("bigint")
    level = spark.range(1).select(zero.alias("s0"), F.lit(0).alias("level"), zero.alias("pos"), zero.alias("neg"), F.lit(0.0).alias("z"), zero.alias("beta"), zero.alias("lneg"), exts.alias("exts"))
    out = level.select("s0")
    for _ in range(8):
        level = stored(Fr.expand(level, "lexical").drop("z0"), "level")
        out = out.union(level.select("s0"))
    return out.groupBy(F.bit_count("s0").alias("size")).agg(F.count("*").alias("stems"), F.countDistinct("s0").alias("different"))


add("s_enumerate_once", s_enumerate_once, "SELECT CAST(bit_count(range) AS INTEGER) AS size, count(*) AS stems, count(*) AS different FROM range(256) GROUP BY 1")


# --- the miner and its variants -------------------------------------------------------------------------------------


def add_mine(name: str, fx: Fixture, thr: Thresholds, opts: MineOptions = MineOptions(), minconf: str = "0", extra: str = "true") -> None:  # noqa: B008
    add(name, partial(_mine, fx=fx, thr=thr, opts=opts), lean(fx, thr.mincov, minconf, thr.minimp, extra))


add_mine("mine_minsup", LINE12, Thresholds(mincov=COV))
add_mine("mine_minsup_minconf", LINE12, Thresholds(mincov=0.05, minconf=0.5), minconf="CAST(0.5 AS DOUBLE)")
for _t, _i in (("0002", 0.0002), ("002", 0.002), ("02", 0.02)):
    add_mine(f"mine_minsup_minimp_{_t}", LINE12, Thresholds(mincov=0.05, minimp=_i))
add_mine("mine_all_constraints", LINE12, Thresholds(mincov=0.05, minconf=0.5, minimp=IMP), minconf="CAST(0.5 AS DOUBLE)")
add_mine("mine_minlift", LINE12, Thresholds(mincov=0.05, minlift=2.0, minimp=IMP), minconf="(SELECT 2.0 * npos / n FROM tot)")
add_mine("mine_minconviction", LINE12, Thresholds(mincov=0.05, minconviction=1.5, minimp=IMP), minconf="(SELECT 1 - (n - npos) / CAST(n AS DOUBLE) / 1.5 FROM tot)")
add_mine("mine_max_len", LINE12, Thresholds(mincov=0.05, minimp=IMP, max_len=2), extra="bit_count(s) <= 2")
_PRICES = AntiMonotone("price", {i: float(i) for i in range(12)}, "neg_sum", -12.0)
_SUM = " + ".join(f"((s >> {k}) & 1) * {k}" for k in range(12))
add_mine("mine_antimonotone", LINE12, Thresholds(mincov=0.05, minimp=IMP), MineOptions(constraints=(_PRICES,)), extra=f"({_SUM}) <= 12")
add_mine("mine_antimonotone_bfs", LINE12, Thresholds(mincov=COV, minimp=0.02), MineOptions(traversal="bfs", constraints=(_PRICES,)), extra=f"({_SUM}) <= 12")
add_mine("mine_item_constraint", LINE12, Thresholds(mincov=0.05, minimp=IMP), MineOptions(must=(1,), must_not=()), extra="s & 2 = 2")
add_mine("mine_multi_target", MULTI10, Thresholds(mincov=0.05, minimp=0.0002))

_VARIANTS: dict[str, MineOptions] = {
    "bfs": BFS,
    "seed_root": MineOptions(traversal="bfs", seed="root"),
    "seed_pairs": MineOptions(traversal="bfs", seed="pairs"),
    "peers": MineOptions(traversal="bfs", peers=True),
    "peer_support": MineOptions(traversal="bfs", peer_support=True),
    "dfs": MineOptions(traversal="dfs"),
    "hybrid": MineOptions(traversal="hybrid"),
    "hybrid_deep": MineOptions(traversal="hybrid", handoff_rows=300),
    "projected": MineOptions(traversal="bfs", counting="projected"),
    **{f"count_{k}": MineOptions(traversal="bfs", counting=c) for k, c in (("wide", "wide"), ("trie", "stem_trie"), ("percand", "per_candidate"), ("arrow", "arrow"))},
    **{f"order_{o}": MineOptions(traversal="hybrid", order=o) for o in ("lexical", "support", "rule_support", "confidence")},
    **{f"no_{b}": MineOptions(traversal="hybrid", use_bounds=frozenset({"sup", "conf", "imp_a", "imp_b"} - {c})) for b, c in (("conf", "conf"), ("impa", "imp_a"), ("impb", "imp_b"))},
    "no_uncounted": MineOptions(traversal="bfs", prune_uncounted=False),
    "refine_naive": MineOptions(refine="naive"),
}
for _v, _opts in _VARIANTS.items():
    add_mine(f"mine_{_v}", LINE12, Thresholds(mincov=COV, minimp=0.02), _opts)


# --- refinement -----------------------------------------------------------------------------------------------------


def _frequent_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    floor = M.resolve_minsup(Thresholds(mincov=COV), M.totals(wtx)[1])
    return power(spark, sf_dir).where((F.col("s") > 0) & (F.col("pos") >= floor)).select(F.col("s").alias("s0"), "pos", "neg")


_FREQ = power_set(LINE12) + f",\nf AS (SELECT * FROM ps WHERE s > 0 AND pos >= {minsup(COV)})"
add("r_peer_filter", lambda spark, d: _result(drop_by_peers(_frequent_rules(spark, d), 0.02), "s", "pos", "neg"), _FREQ + "\nSELECT s, pos, neg FROM f WHERE NOT EXISTS (SELECT 1 FROM f b WHERE (f.s & b.s) = b.s AND b.s <> f.s AND f.conf - b.conf < 0.02)")
add("r_search_filter", lambda spark, d: _result(drop_by_search(_frequent_rules(spark, d), LINE12.wtx(spark, d), 0.02), "s", "pos", "neg"), frequent(LINE12, COV).replace("\nSELECT s, pos, neg FROM ps WHERE", ",\nmx AS (SELECT a.s, max(b.conf) AS best FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s GROUP BY a.s)\nSELECT s, pos, neg FROM ps JOIN mx USING (s) WHERE conf - best >= 0.02 AND"))
_EXACT = improvements(LINE12) + f"\nSELECT s, improvement, best AS best_sub_conf FROM imp WHERE s > 0 AND pos >= {minsup(COV)}"
add("r_exact_improvement", lambda spark, d: _result(refine_rules(_frequent_rules(spark, d), LINE12.wtx(spark, d), rows_in_task=0), "s", "improvement", "best_sub_conf"), _EXACT)
add("r_naive", lambda spark, d: _result(refine_naive(_frequent_rules(spark, d), LINE12.wtx(spark, d)), "s", "improvement", "best_sub_conf"), _EXACT)
_ANY = (1, 66, 129, 514, 1024, 3075, 96, 2081)


def _any_rules(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(s,) for s in _ANY], "s0 bigint")


_IN = "(" + ", ".join(map(str, _ANY)) + ")"
add("r_annotate_arbitrary", lambda spark, d: _result(annotate_rules(_any_rules(spark), LINE12.wtx(spark, d)), "s", "pos", "neg", "improvement", "best_sub_conf"), improvements(LINE12) + f"\nSELECT s, pos, neg, improvement, best AS best_sub_conf FROM imp WHERE s IN {_IN}")
add("r_simplify", lambda spark, d: simplify_rules(annotate_rules(_any_rules(spark), LINE12.wtx(spark, d)), 0.0).withColumnRenamed("s0", "s"), improvements(LINE12) + _BEST_SUB.format(rev=_REV) + f"\nSELECT DISTINCT CASE WHEN improvement <= 0 THEN best_sub ELSE imp.s END AS s FROM imp JOIN bs ON imp.s = bs.s WHERE imp.s IN {_IN}")


def r_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .refine import rank_rules

    return _result(rank_rules(mine_masks(LINE12.wtx(spark, sf_dir), 12, Thresholds(mincov=COV, minimp=0.02)).rules), "s", "rank")


add("r_rank", r_rank, lean(LINE12, COV, minimp=0.02, columns="s, CAST(row_number() OVER (ORDER BY improvement DESC, conf DESC, pos DESC, s) AS INTEGER) AS rank"))
add("r_explain", lambda spark, d: explain_rule(LINE12.wtx(spark, d), [1, 6]).select("part", F.array_join(F.transform("items", lambda i: i.cast("string")), ",").alias("items"), "pos", "neg", "confidence"), power_set(LINE12) + "\nSELECT CASE s WHEN 66 THEN 'rule' WHEN 64 THEN 'without 1' WHEN 2 THEN 'without 6' ELSE 'empty' END AS part, CASE s WHEN 66 THEN '1,6' WHEN 64 THEN '6' WHEN 2 THEN '1' ELSE '' END AS items, pos, neg, conf AS confidence FROM ps WHERE s IN (66, 64, 2, 0)")


# --- baselines ------------------------------------------------------------------------------------------------------


def _floor(wtx: DataFrame, cov: float) -> int:
    return M.resolve_minsup(Thresholds(mincov=cov), M.totals(wtx)[1])


def a_levelwise_target(spark: SparkSession, sf_dir: str, zero_beta: bool = False, subset_test: bool = True) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    return A.levelwise_target(wtx, 12, _floor(wtx, COV), zero_beta, subset_test).withColumnRenamed("s0", "s")


add("a_levelwise_target", a_levelwise_target, frequent(LINE12, COV))
add("a_levelwise_no_subset_test", partial(a_levelwise_target, subset_test=False), frequent(LINE12, COV))
add("a_levelwise_zero_beta", partial(a_levelwise_target, zero_beta=True), frequent(LINE12, COV, extra="NOT EXISTS (SELECT 1 FROM ps b WHERE (ps.s & b.s) = b.s AND bit_count(ps.s) = bit_count(b.s) + 1 AND b.neg = ps.neg)"))


def a_levelwise_all_postfilter(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    floor = _floor(wtx, 0.5)
    return _result(A.post_filter(A.levelwise_all(wtx, 12, floor), wtx, floor, 0.0, 0.02), "s", "pos", "neg", "improvement")


add("a_levelwise_all_postfilter", a_levelwise_all_postfilter, lean(LINE12, 0.5, minimp=0.02, columns="s, pos, neg, improvement"))
add("a_bruteforce", lambda spark, d: power(spark, d).select("s", "pos", "neg"), power_set(LINE12) + "\nSELECT s, pos, neg FROM ps")


def a_lift_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    return _result(A.lift_only(_frequent_rules(spark, sf_dir), *M.totals(wtx)), "s", "pos", "neg")


add("a_lift_only", a_lift_only, _FREQ + "\nSELECT s, pos, neg FROM f, tot WHERE pos * n > (pos + neg) * npos")


def a_fpgrowth_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    return A.fpgrowth_check(wtx, 12, _floor(wtx, COV))


add("a_fpgrowth_check", a_fpgrowth_check, frequent(LINE12, COV, columns="s, pos"))
add("a_tree_rules", lambda spark, d: _result(annotate_rules(A.tree_rules(DOC12.wtx(spark, d), 12), DOC12.wtx(spark, d)), "s", "pos", "neg", "improvement", "best_sub"))


# --- border ---------------------------------------------------------------------------------------------------------


def f_best_conf_curve(spark: SparkSession, sf_dir: str, fx: Fixture = LINE12) -> DataFrame:
    ps = power(spark, sf_dir, fx)
    wtx = fx.wtx(spark, sf_dir)
    return best_conf_curve(ps.where("s > 0"), M.totals(wtx)[1], _LEVELS)


def _curve_sql(fx: Fixture) -> str:
    levels = ", ".join(f"(CAST({c} AS DECIMAL(6,3)))" for c in _LEVELS)
    return power_set(fx) + f"\nSELECT CAST(c AS DOUBLE) AS mincov, max(conf) AS best_conf FROM (VALUES {levels}) v(c) CROSS JOIN tot LEFT JOIN ps ON ps.s > 0 AND ps.pos >= ceil(c * CAST(npos AS DECIMAL(18,0))) GROUP BY c"


_EDGE = _FREQ + "\nSELECT s, pos, neg FROM f WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.pos >= f.pos AND b.conf >= f.conf AND (b.pos > f.pos OR b.conf > f.conf))"
add("f_best_conf_curve", f_best_conf_curve, _curve_sql(LINE12))
add("f_pareto", lambda spark, d: _result(pareto(_frequent_rules(spark, d)), "s", "pos", "neg"), _EDGE)
add("f_border", lambda spark, d: mine_border(LINE12.wtx(spark, d), 12, Thresholds(mincov=COV))[0].select("pos", ratio(F.col("pos"), F.col("neg")).alias("confidence")).distinct(), _EDGE.replace("SELECT s, pos, neg FROM f WHERE", "SELECT DISTINCT pos, conf AS confidence FROM f WHERE"))


# --- workloads and experiments --------------------------------------------------------------------------------------

add_mine("w_line12", LINE12, Thresholds(mincov=0.01, minimp=0.0002))
add_mine("w_doc12", DOC12, Thresholds(mincov=0.1, minimp=0.002))
add_mine("w_emb12", EMB12, Thresholds(mincov=0.1, minimp=0.002))
add_mine("w_docs_quality", QUALITY8, Thresholds(mincov=0.05, minimp=0.002))


def w_wide(spark: SparkSession, sf_dir: str, max_len: int | None = None, minimp: float = IMP, mincov: float = 0.05, minconf: float | None = None) -> DataFrame:
    wtx, labels = wide_masks(spark, sf_dir)
    got = mine_masks(wtx, len(labels), Thresholds(mincov=mincov, minimp=minimp, max_len=max_len, minconf=minconf), labels=labels).rules
    return got.select(F.array_join(F.array_sort(F.split("labels", " & ")), " & ").alias("rule"), "pos", "neg", "confidence", "improvement")


def _wide_sql(max_len: int, minimp: float, mincov: float = 0.05) -> str:
    # items are joined to pairs (and triples) of different attributes; the empty rule and all sub-rules are counted too
    attrs = ", ".join(f"CAST({e} AS VARCHAR) AS {a}" for a, e in WIDE_ATTRS).replace("year(l_shipdate)", "CAST(year(l_shipdate) AS INTEGER)")
    each = " UNION ALL ".join(f"SELECT id, t, '{a}=' || {a} AS i FROM rows" for a, _ in WIDE_ATTRS)
    base = f"""WITH src AS (SELECT row_number() OVER () AS id, coalesce({WIDE_TARGET}, false) AS t, {attrs} FROM {DUCK_STAR}), rows AS MATERIALIZED (SELECT * FROM src), it AS MATERIALIZED ({each}),
tot AS (SELECT count(*) AS n, count(*) FILTER (WHERE t) AS npos FROM rows), ms AS (SELECT {minsup(mincov)} AS m),
c1 AS (SELECT i, count(*) FILTER (WHERE t) AS pos, count(*) FILTER (WHERE NOT t) AS neg FROM it GROUP BY i),
f1 AS (SELECT i FROM c1, ms WHERE pos >= m),
ok AS MATERIALIZED (SELECT id, t, i FROM it JOIN f1 USING (i)),
c2 AS (SELECT a.i AS i, b.i AS j, count(*) FILTER (WHERE a.t) AS pos, count(*) FILTER (WHERE NOT a.t) AS neg FROM ok a JOIN ok b ON a.id = b.id AND a.i < b.i GROUP BY ALL),
r1 AS (SELECT i AS rule, pos, neg, pos / CAST(pos + neg AS DOUBLE) AS conf, npos / CAST(n AS DOUBLE) AS best FROM c1, tot),
r2 AS (SELECT c2.i || ' & ' || c2.j AS rule, c2.pos, c2.neg, c2.pos / CAST(c2.pos + c2.neg AS DOUBLE) AS conf, greatest(a.conf, b.conf, a.best) AS best, c2.i, c2.j FROM c2 JOIN r1 a ON a.rule = c2.i JOIN r1 b ON b.rule = c2.j)"""
    out = "SELECT rule, pos, neg, conf AS confidence, conf - best AS improvement FROM {}, ms WHERE pos >= m AND conf - best >= " + str(minimp)
    if max_len == 2:
        return base + "\n" + out.format("(SELECT rule, pos, neg, conf, best FROM r1 UNION ALL SELECT rule, pos, neg, conf, best FROM r2)")
    base += """,
g2 AS (SELECT i, j FROM r2, ms WHERE pos >= m),
p2 AS MATERIALIZED (SELECT a.id, a.t, a.i, b.i AS j FROM ok a JOIN ok b ON a.id = b.id AND a.i < b.i JOIN g2 ON g2.i = a.i AND g2.j = b.i),
c3 AS (SELECT p.i, p.j, k.i AS k, count(*) FILTER (WHERE p.t) AS pos, count(*) FILTER (WHERE NOT p.t) AS neg FROM p2 p JOIN ok k ON p.id = k.id AND p.j < k.i GROUP BY ALL),
q3 AS (SELECT c3.* FROM c3, ms WHERE pos >= m),
r3 AS (SELECT q.i || ' & ' || q.j || ' & ' || q.k AS rule, q.pos, q.neg, q.pos / CAST(q.pos + q.neg AS DOUBLE) AS conf, greatest(a.conf, a.best, b.conf, b.best, c.conf, c.best) AS best FROM q3 q JOIN r2 a ON a.i = q.i AND a.j = q.j JOIN r2 b ON b.i = q.i AND b.j = q.k JOIN r2 c ON c.i = q.j AND c.j = q.k)"""
    return base + "\n" + out.format("(SELECT rule, pos, neg, conf, best FROM r1 UNION ALL SELECT rule, pos, neg, conf, best FROM r2 UNION ALL SELECT rule, pos, neg, conf, best FROM r3)")


add("w_wide", w_wide)
add("w_wide_minconf", partial(w_wide, minimp=0.0002, minconf=0.5))
add("w_wide_len2", partial(w_wide, max_len=2), _wide_sql(2, IMP))
add("w_wide_len3", partial(w_wide, max_len=3, minimp=0.02, mincov=0.2), _wide_sql(3, 0.02, 0.2))


def _basket_items(spark: SparkSession, sf_dir: str, target: str) -> tuple[DataFrame, dict[str, Column]]:
    rows = stored(order_baskets(spark, sf_dir), "baskets")
    names = sorted(r.i for r in rows.select(F.explode("items").alias("i")).distinct().collect())
    return rows, {i: F.array_contains("items", i) for i in names if i != target}


def w_orders_baskets(spark: SparkSession, sf_dir: str, max_len: int | None = None) -> DataFrame:
    rows, items = _basket_items(spark, sf_dir, "brand=Brand#11")
    got = mine_rules(rows, F.array_contains("items", "brand=Brand#11"), items, Thresholds(mincov=0.05, minimp=0.002, max_len=max_len)).rules
    return got.select(F.array_join(F.array_sort(F.split("labels", " & ")), " & ").alias("rule"), "pos", "neg", "confidence", "improvement")


_BASKET_SQL = f"""WITH b AS ({_DUCK_BASKETS}), src AS (SELECT l_orderkey AS id, list_contains(items, 'brand=Brand#11') AS t, items FROM b), it AS MATERIALIZED (SELECT id, t, unnest(items) AS i FROM src),
tot AS (SELECT count(*) AS n, count(*) FILTER (WHERE t) AS npos FROM src), ms AS (SELECT {minsup(0.05)} AS m),
ok AS MATERIALIZED (SELECT * FROM it WHERE i <> 'brand=Brand#11'),
c1 AS (SELECT i, count(*) FILTER (WHERE t) AS pos, count(*) FILTER (WHERE NOT t) AS neg FROM ok GROUP BY i),
c2 AS (SELECT a.i AS i, b.i AS j, count(*) FILTER (WHERE a.t) AS pos, count(*) FILTER (WHERE NOT a.t) AS neg FROM ok a JOIN ok b ON a.id = b.id AND a.i < b.i GROUP BY ALL),
r1 AS (SELECT i AS rule, pos, neg, pos / CAST(pos + neg AS DOUBLE) AS conf, npos / CAST(n AS DOUBLE) AS best FROM c1, tot),
r2 AS (SELECT c2.i || ' & ' || c2.j AS rule, c2.pos, c2.neg, c2.pos / CAST(c2.pos + c2.neg AS DOUBLE) AS conf, greatest(a.conf, b.conf, a.best) AS best FROM c2 JOIN r1 a ON a.rule = c2.i JOIN r1 b ON b.rule = c2.j)
SELECT rule, pos, neg, conf AS confidence, conf - best AS improvement FROM (SELECT * FROM r1 UNION ALL SELECT * FROM r2), ms WHERE pos >= m AND conf - best >= 0.002"""
add("w_orders_baskets", w_orders_baskets)
add("w_orders_baskets_len2", partial(w_orders_baskets, max_len=2), _BASKET_SQL)


def w_event_sessions(spark: SparkSession, sf_dir: str, max_len: int | None = None) -> DataFrame:
    rows = stored(event_sessions(spark, sf_dir), "sessions")
    names = sorted(r.i for r in rows.select(F.explode("items").alias("i")).distinct().collect())
    got = mine_rules(rows, F.col("is_target"), {i: F.array_contains("items", i) for i in names}, Thresholds(mincov=0.02, minimp=0.01, max_len=max_len)).rules
    return got.select(F.array_join(F.array_sort(F.split("labels", " & ")), " & ").alias("rule"), "pos", "neg", "confidence", "improvement")


_SESSIONS = """WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
g AS (SELECT *, user_id || '/' || sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS id FROM e),
src AS (SELECT id, bool_or(event_type = 'purchase') AS t FROM g GROUP BY id),
raw AS (SELECT id, 'type=' || event_type AS i FROM g WHERE event_type <> 'purchase' UNION SELECT id, 'value=' || CASE WHEN value < 20 THEN 'low' WHEN value < 80 THEN 'mid' ELSE 'high' END FROM g UNION SELECT id, 'hour=' || CAST(floor(hour(ts) / 6) AS BIGINT) FROM g UNION SELECT id, 'k=' || CAST(floor(CAST(json_extract(props, '$.k') AS INTEGER) / 25) AS BIGINT) FROM g),
it AS MATERIALIZED (SELECT raw.id, t, i FROM raw JOIN src USING (id))"""
add("w_event_sessions", w_event_sessions)
add("w_event_sessions_len2", partial(w_event_sessions, max_len=2))


def w_embed_signs(spark: SparkSession, sf_dir: str, max_len: int | None = None) -> DataFrame:
    """Rules over 128 sign items: the stress case, three mask words."""
    wtx = stored(E.compact(embed_signs(spark, sf_dir)), "wtx-signs")
    got = mine_masks(wtx, 128, Thresholds(mincov=0.3, minimp=0.02, max_len=max_len)).rules
    return got.select("labels", "pos", "neg", "confidence", "improvement")


def _short_rules_sql(items: str, mincov: float, minimp: float, label: str) -> str:
    """Rules of one or two items from a relation it(id, t, i) over src(id, t)."""
    return f"""{items},
tot AS (SELECT count(*) AS n, count(*) FILTER (WHERE t) AS npos FROM src), ms AS (SELECT {minsup(mincov)} AS m),
c1 AS (SELECT i, count(*) FILTER (WHERE t) AS pos, count(*) FILTER (WHERE NOT t) AS neg FROM it GROUP BY i),
c2 AS (SELECT a.i AS i, b.i AS j, count(*) FILTER (WHERE a.t) AS pos, count(*) FILTER (WHERE NOT a.t) AS neg FROM it a JOIN it b ON a.id = b.id AND a.i < b.i GROUP BY ALL),
r1 AS (SELECT i, pos, neg, pos / CAST(pos + neg AS DOUBLE) AS conf, npos / CAST(n AS DOUBLE) AS best FROM c1, tot),
r2 AS (SELECT c2.i, c2.j, c2.pos, c2.neg, c2.pos / CAST(c2.pos + c2.neg AS DOUBLE) AS conf, greatest(a.conf, b.conf, a.best) AS best FROM c2 JOIN r1 a ON a.i = c2.i JOIN r1 b ON b.i = c2.j)
SELECT {label}, pos, neg, conf AS confidence, conf - best AS improvement FROM (SELECT i, NULL AS j, pos, neg, conf, best FROM r1 UNION ALL SELECT i, j, pos, neg, conf, best FROM r2), ms WHERE pos >= m AND conf - best >= {minimp}"""


ORACLE["w_event_sessions_len2"] = _short_rules_sql(_SESSIONS, 0.02, 0.01, "i || coalesce(' & ' || j, '') AS rule")
add("w_embed_signs", w_embed_signs)
add("w_embed_signs_len2", partial(w_embed_signs, max_len=2), _short_rules_sql("WITH src AS (SELECT vec_id AS id, coalesce(label = 3, false) AS t, embedding FROM embeddings), it AS MATERIALIZED (SELECT id, t, 2 * k + CASE WHEN embedding[k + 1] > 0 THEN 0 ELSE 1 END AS i FROM src, (SELECT CAST(range AS INTEGER) AS k FROM range(64)))", 0.3, 0.02, "i || coalesce(' & ' || j, '') AS labels"))


def w_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules mined for each ship mode segment (return flag) by itself."""
    df = LINE12.rows(spark, sf_dir).withColumn("seg", F.col("l_returnflag"))
    bits = E.mask_columns([F.expr(i) for i in LINE12.items[:8]])
    wtx = df.select("seg", bits[0].alias("w0"), F.expr(LINE12.target).alias("is_target")).groupBy("seg", "w0").agg(F.count_if("is_target").alias("w_pos"), F.count_if(~F.col("is_target")).alias("w_neg"))
    return mine_segments(wtx, "seg", ["w0"], Thresholds(mincov=0.2, minimp=0.02), 8).withColumnRenamed("s0", "s")


def _segment_sql() -> str:
    bits = " + ".join(f"CASE WHEN {p} THEN {1 << k} ELSE 0 END" for k, p in enumerate(LINE12.items[:8]))
    return f"""WITH r AS (SELECT l_returnflag AS seg, CAST({bits} AS BIGINT) AS mask, {LINE12.target} AS t FROM lineitem), w AS (SELECT seg, mask, count(*) FILTER (WHERE t) AS p, count(*) FILTER (WHERE NOT t) AS q FROM r GROUP BY ALL),
tot AS (SELECT seg, CAST(ceil(CAST(0.2 AS DECIMAL(6,3)) * CAST(sum(p) AS DECIMAL(18,0))) AS BIGINT) AS m FROM w GROUP BY seg),
ps AS (SELECT seg, CAST(range AS BIGINT) AS s, CAST(sum(p) AS BIGINT) AS pos, CAST(sum(q) AS BIGINT) AS neg FROM range(256) JOIN w ON (mask & range) = range GROUP BY ALL),
cf AS (SELECT *, pos / CAST(pos + neg AS DOUBLE) AS conf FROM ps), mx AS (SELECT a.seg, a.s, max(b.conf) AS best FROM cf a JOIN cf b ON a.seg = b.seg AND (a.s & b.s) = b.s AND a.s <> b.s GROUP BY ALL)
SELECT seg, s, pos, neg, conf - best AS improvement FROM cf JOIN mx USING (seg, s) JOIN tot USING (seg) WHERE pos >= m AND conf - best >= 0.02"""


add("q_segment_mining", w_segments, _segment_sql())


#: As far as the small sets carry them: 1 % of 51 positive documents is less than a row, so a support of one.
_COVERAGES = (0.8, 0.5, 0.2, 0.1, 0.05, 0.01)
_CONFIDENCES = (0.9, 0.7, 0.5, 0.3, 0.25)


def x_fig5_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules returned by coverage and least improvement, beside all frequent sets with the target, on three data sets."""
    rows = []
    for fx in ALL12:
        wtx = fx.wtx(spark, sf_dir)
        _, npos = M.totals(wtx)
        weakest = stored(mine_masks(wtx, 12, Thresholds(mincov=min(_COVERAGES), minimp=0.0002)).rules.select("pos", "improvement"), "x5")
        every = stored(A.brute_force(wtx, 12).where("s > 0").select("pos"), "x5")
        for cov in _COVERAGES:
            floor = M.resolve_minsup(Thresholds(mincov=cov), npos)
            n = weakest.where(F.col("pos") >= floor).agg(*[F.count_if(F.col("improvement") >= i).alias(str(k)) for k, i in enumerate((0.0002, 0.002, 0.02))]).first()
            rows.append((fx.name, cov, every.where(F.col("pos") >= floor).count(), *n))
    return spark.createDataFrame(rows, "workload string, mincov double, frequent bigint, imp_0002 bigint, imp_002 bigint, imp_02 bigint")


def _fig5_sql() -> str:
    parts = []
    for fx in ALL12:
        for cov in _COVERAGES:
            ms = minsup(cov)
            parts.append(f"SELECT * FROM ({improvements(fx)} SELECT '{fx.name}' AS workload, CAST({cov} AS DOUBLE) AS mincov, count(*) AS frequent, count(*) FILTER (WHERE improvement >= 0.0002) AS imp_0002, count(*) FILTER (WHERE improvement >= 0.002) AS imp_002, count(*) FILTER (WHERE improvement >= 0.02) AS imp_02 FROM imp WHERE s > 0 AND pos >= {ms})")
    return " UNION ALL ".join(parts)


add("x_fig5_counts", x_fig5_counts, _fig5_sql())


def x_fig6_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules returned by least confidence at least improvement .0002: coverage 5 % and 1 %."""
    rows = []
    for fx, cov in ((LINE12, 0.05), (LINE12, 0.01), (DOC12, 0.05)):
        wtx = fx.wtx(spark, sf_dir)
        for conf in _CONFIDENCES:
            rows.append((fx.name, cov, conf, mine_masks(wtx, 12, Thresholds(mincov=cov, minconf=conf, minimp=0.0002)).rules.count()))
    return spark.createDataFrame(rows, "workload string, mincov double, minconf double, rules bigint")


add("x_fig6_counts", x_fig6_counts, " UNION ALL ".join(f"SELECT * FROM ({improvements(fx)} SELECT '{fx.name}' AS workload, CAST({cov} AS DOUBLE) AS mincov, CAST({conf} AS DOUBLE) AS minconf, count(*) AS rules FROM imp WHERE s > 0 AND pos >= {minsup(cov)} AND conf >= CAST({conf} AS DOUBLE) AND improvement >= 0.0002)" for fx, cov in ((LINE12, 0.05), (LINE12, 0.01), (DOC12, 0.05)) for conf in _CONFIDENCES))


def x_fig7_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = [f_best_conf_curve(spark, sf_dir, fx).select(F.lit(fx.name).alias("workload"), "mincov", "best_conf") for fx in ALL12]
    return out[0].union(out[1]).union(out[2])


add("x_fig7_curve", x_fig7_curve, " UNION ALL ".join(f"SELECT * FROM ({_curve_sql(fx).replace('SELECT CAST(c AS DOUBLE)', f'SELECT {chr(39)}{fx.name}{chr(39)} AS workload, CAST(c AS DOUBLE)')})" for fx in ALL12))
_GROCERY_SQL = f"""WITH w AS (SELECT * FROM (VALUES {", ".join(f"(CAST({m} AS BIGINT), CAST({p} AS BIGINT), CAST({q} AS BIGINT))" for m, p, q in GROCERY)}) v(mask, w_pos, w_neg)),
ps AS (SELECT s, CAST(sum(w_pos) AS BIGINT) AS pos, CAST(sum(w_neg) AS BIGINT) AS neg, CAST(sum(w_pos) AS DOUBLE) / CAST(sum(w_pos + w_neg) AS DOUBLE) AS conf FROM (SELECT CAST(range AS BIGINT) AS s FROM range(16)) q JOIN w ON (mask & s) = s GROUP BY s),
mx AS (SELECT a.s, max(b.conf) AS best FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s GROUP BY a.s)
SELECT s, pos, neg, conf AS confidence, conf - best AS improvement, CASE WHEN neg > 0 THEN 150.0 * (pos + neg) / (1000 * neg) END AS conviction FROM ps JOIN mx USING (s) WHERE pos >= 19 AND conf - best >= 0.01"""
add("x_grocery", lambda spark, d: _result(mine_masks(grocery(spark), 4, Thresholds(minsup=19, minimp=0.01)).rules, "s", "pos", "neg", "confidence", "improvement", "conviction"), _GROCERY_SQL)

add("mine_exact", lambda spark, d: _result(mine_masks(grocery(spark), 4, Thresholds(minsup=19, minimp=0.1, exact=True)).rules, "s", "pos", "neg"), _GROCERY_SQL.split("\nSELECT")[0].replace("mx AS (SELECT a.s, max(b.conf) AS best FROM", "mx AS (SELECT a.s, min(10 * (a.pos * (b.pos + b.neg) - b.pos * (a.pos + a.neg)) - (a.pos + a.neg) * (b.pos + b.neg)) AS spare FROM") + "\nSELECT s, pos, neg FROM ps JOIN mx USING (s) WHERE pos >= 19 AND spare >= 0")


def _costs(got) -> tuple[int, int, int, int, float, float]:  # noqa: ANN001
    """(rules, nodes counted, passes, most rows held, seconds of mining, of refinement) of a run."""
    r = got.stats.agg(F.sum("nodes_counted"), F.sum("passes"), F.max("rows_held")).first()
    return got.rules.count(), int(r[0] or 0), int(r[1] or 0), int(r[2] or 0), got.seconds["mine"], got.seconds["refine"]


_COST = "rules bigint, nodes bigint, passes bigint, rows_held bigint, mine_seconds double, refine_seconds double"


def x_fig5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A run for each coverage and least improvement, without a least confidence, beside the level-wise miner of sets with the target: rules, seconds, nodes, passes."""
    wtx, rows = LINE12.wtx(spark, sf_dir), []
    _, npos = M.totals(wtx)
    for cov in _COVERAGES:
        began = time.time()
        sets = stored(A.levelwise_target(wtx, 12, M.resolve_minsup(Thresholds(mincov=cov), npos)), "x5").count()
        rows.append(("level-wise", cov, None, sets, 0, 0, 0, time.time() - began, 0.0))
        rows += [("lean", cov, imp, *_costs(mine_masks(wtx, 12, Thresholds(mincov=cov, minimp=imp)))) for imp in (0.0002, 0.002, 0.02)]
    return spark.createDataFrame(rows, f"miner string, mincov double, minimp double, {_COST}")


add("x_fig5", x_fig5)


def x_fig6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A run on the wide set for each least confidence at coverage 5 % and improvement .0002, and one without a least confidence under a node limit, which it may pass (feasible: false)."""
    wtx, labels = wide_masks(spark, sf_dir)
    rows = [("lean", c, True, *_costs(mine_masks(wtx, len(labels), Thresholds(mincov=0.05, minconf=c, minimp=0.0002)))) for c in _CONFIDENCES]
    try:
        got = _costs(mine_masks(wtx, len(labels), Thresholds(mincov=0.05, minimp=0.0002), MineOptions(traversal="bfs", max_nodes=2_000)))
        rows.append(("lean", None, True, *got))
    except NodeLimit:
        rows.append(("lean", None, False, *[None] * 6))
    return spark.createDataFrame(rows, f"miner string, minconf double, feasible boolean, {_COST}")


add("x_fig6", x_fig6)


def x_fig7_border(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best-confidence curve from the border miner's points alone."""
    wtx = LINE12.wtx(spark, sf_dir)
    edge = mine_border(wtx, 12, Thresholds(mincov=min(_LEVELS)))[0]
    return best_conf_curve(edge.withColumn("conf", ratio(F.col("pos"), F.col("neg"))), M.totals(wtx)[1], _LEVELS)


add("x_fig7_border", x_fig7_border, _curve_sql(LINE12))


def _compared(spark: SparkSession, sf_dir: str, runs: dict[str, MineOptions], column: str) -> DataFrame:
    wtx = LINE12.wtx(spark, sf_dir)
    rows = [(name, *_costs(mine_masks(wtx, 12, Thresholds(mincov=COV, minimp=0.02), opts))) for name, opts in runs.items()]
    return spark.createDataFrame(rows, f"{column} string, {_COST}")


def x_traversals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Breadth first, with peers, depth first over stored projections, hybrid, hybrid with deep levels."""
    return _compared(spark, sf_dir, {"bfs": BFS, "bfs, peers": MineOptions(traversal="bfs", peers=True), "dfs": MineOptions(traversal="dfs"), "hybrid": MineOptions(), "hybrid, deep": MineOptions(traversal="hybrid", handoff_rows=300)}, "traversal")


def x_seeding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _compared(spark, sf_dir, {k: MineOptions(traversal="bfs", seed=k) for k in ("root", "pairs")}, "seed")


def x_counting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _compared(spark, sf_dir, {k: MineOptions(traversal="bfs", counting=k) for k in ("bitmask", "wide", "projected", "stem_trie", "arrow", "per_candidate")}, "counting")


for _x in (x_traversals, x_seeding, x_counting):
    add(_x.__name__, _x)


def x_refiners(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The filter by search, the exact improvement by search and the count of all subsets, on the rules that the in-set filter leaves: seconds and subsets counted."""
    wtx = LINE12.wtx(spark, sf_dir)
    got = mine_masks(wtx, 12, Thresholds(mincov=0.05, minimp=0.002), MineOptions(refine="peers_only")).rules
    rules, rows = stored(got.select("s0", "pos", "neg"), "x-refine"), []
    for name, run in (
        ("filter", lambda: refine_rules(rules, wtx, 0.002, exact=False, with_cost=True)),
        ("exact", lambda: refine_rules(rules, wtx, 0.002, with_cost=True)),
        ("all subsets", lambda: refine_naive(rules, wtx).where("improvement >= 0.002").withColumn("subsets_counted", F.pow(F.lit(2.0), F.bit_count("s0")).cast("bigint") - 1)),
    ):
        began = time.time()
        r = run().agg(F.count("*"), F.sum("subsets_counted")).first()
        rows.append((name, r[0], r[1], time.time() - began))
    return spark.createDataFrame(rows, "refiner string, rules bigint, subsets_counted bigint, seconds double")


add("x_refiners", x_refiners)
add_mine("mine_order_user", LINE12, Thresholds(mincov=COV, minimp=0.02), MineOptions(order=lambda e: e["neg"] * 1.0 - e["pos"] * 2.0))
add_mine("mine_order_user_bfs", LINE12, Thresholds(mincov=COV, minimp=0.02), MineOptions(traversal="bfs", order=lambda e: e["neg"] * 1.0 - e["pos"] * 2.0))
add_mine("mine_must_not", LINE12, Thresholds(mincov=0.05, minimp=IMP), MineOptions(must_not=(1, 4)), extra="s & 18 = 0")


# --- costs ----------------------------------------------------------------------------------------------------------


def k_run_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mine_masks(LINE12.wtx(spark, sf_dir), 12, Thresholds(mincov=COV, minimp=0.02), BFS).stats


add("k_run_stats", k_run_stats)
add("k_rules_returned", lambda spark, d: _mine(spark, d, LINE12, Thresholds(mincov=0.05, minimp=IMP)).agg(F.count("*").alias("rules")), lean(LINE12, 0.05, minimp=IMP, columns="count(*) AS rules"))
add("k_frequent_with_target", lambda spark, d: a_levelwise_target(spark, d).agg(F.count("*").alias("sets")), frequent(LINE12, COV, columns="count(*) AS sets"))


def k_refine_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of mining and of refinement, and the latter's share."""
    got = mine_masks(LINE12.wtx(spark, sf_dir), 12, Thresholds(mincov=0.05, minimp=0.0002), BFS)
    mine, refine = got.seconds["mine"], got.seconds["refine"]
    return spark.createDataFrame([(mine, refine, refine / (mine + refine))], "mine double, refine double, share double")


add("k_refine_share", k_refine_share)


def x_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes that a search of one task counts under each item order: the tree-size side of the ordering experiment."""
    import numpy as np

    from .local import ORDERS, ArrayRows, mine_subtree

    wtx = LINE12.wtx(spark, sf_dir).toPandas()  # at most 4096 masks
    has, w = (wtx["w0"].to_numpy()[:, None] >> np.arange(12)) & 1 == 1, wtx[["w_pos", "w_neg"]].to_numpy(np.int64)
    npos, nneg = (int(x) for x in w.sum(0))
    rows = []
    for order in ORDERS:
        stats: dict[str, int] = {}
        mine_subtree(ArrayRows(has, w), (), list(range(12)), npos / max(1, npos + nneg), float("inf"), M.resolve_minsup(Thresholds(mincov=0.05), npos), 0.0, 0.02, None, order, frozenset({"sup", "conf", "imp_a", "imp_b"}), (), stats)
        rows.append((order, stats.get("counted", 0)))
    return spark.createDataFrame(rows, "item_order string, nodes bigint")


add("x_orders", x_orders)


def x_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes that a search of one task counts with all caps and without each of them, and the rules before refinement."""
    import numpy as np

    from .local import ArrayRows, mine_subtree

    every = frozenset({"sup", "conf", "imp_a", "imp_b"})
    rows = []
    for fx in ALL12:
        wtx = fx.wtx(spark, sf_dir).toPandas()  # at most 4096 masks
        has, w = (wtx["w0"].to_numpy()[:, None] >> np.arange(12)) & 1 == 1, wtx[["w_pos", "w_neg"]].to_numpy(np.int64)
        npos, nneg = (int(x) for x in w.sum(0))
        for name, use in (("all", every), *((f"without {b}", every - {b}) for b in ("conf", "imp_a", "imp_b")), ("support only", frozenset({"sup"}))):
            stats: dict[str, int] = {}
            got = mine_subtree(ArrayRows(has, w), (), list(range(12)), npos / max(1, npos + nneg), float("inf"), M.resolve_minsup(Thresholds(mincov=0.1), npos), npos / max(1, npos + nneg), 0.02, None, "loss_desc", use, (), stats)
            rows.append((fx.name, name, stats.get("counted", 0), len(got)))
    return spark.createDataFrame(rows, "workload string, caps string, nodes bigint, rules bigint")


add("x_ablation", x_ablation)


def x_peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes and passes of a breadth-first run with and without what peers add."""
    out = []
    for name, opts in (("plain", BFS), ("peers", MineOptions(traversal="bfs", peers=True, peer_support=True))):
        got = mine_masks(EMB12.wtx(spark, sf_dir), 12, Thresholds(mincov=0.2, minimp=0.02), opts).stats
        out.append(got.agg(F.lit(name).alias("run"), F.sum("nodes_counted").alias("nodes"), F.sum("passes").alias("passes"), F.sum("rules_emitted").alias("emitted")))
    return out[0].union(out[1])


add("x_peers", x_peers)
