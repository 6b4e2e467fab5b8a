"""The support/confidence border of rules: best confidence by coverage, non-dominated rules, and a miner for them alone."""

from __future__ import annotations

from collections.abc import Sequence
from decimal import ROUND_CEILING, Decimal

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import frontier as Fr
from .counting import count_level
from .measures import resolve_minsup, totals
from .mine import single_counts
from .model import MineOptions, Resolved, Thresholds, stored, word_count, words
from .refine import ratio


def best_conf_curve(rules: DataFrame, npos: int, levels: Sequence[float]) -> DataFrame:
    """(mincov, best_conf): most confidence of a rule that covers as much of the target; null where none does."""
    spark = rules.sparkSession
    steps = spark.createDataFrame([(float(c), int((Decimal(str(c)) * npos).to_integral_value(ROUND_CEILING))) for c in levels], "mincov double, least bigint")
    points = rules.groupBy("pos").agg(F.max(ratio(F.col("pos"), F.col("neg"))).alias("conf"))
    return steps.join(points, F.col("pos") >= F.col("least"), "left").groupBy("mincov").agg(F.max("conf").alias("best_conf"))


def pareto(rules: DataFrame, ties: bool = True) -> DataFrame:
    """Rules that no rule beats in pos or confidence without losing in the other. A running maximum over distinct points, no self join.

    ties: keep all rules at a border point, else one each (the shortest, then least mask).
    """
    keyed = rules.withColumn("conf", ratio(F.col("pos"), F.col("neg")))
    # per pos only its best confidence can be on the border, so the window sees one row for each distinct count
    points = keyed.groupBy("pos").agg(F.max("conf").alias("conf"))
    before = Window.orderBy(F.desc("pos")).rowsBetween(Window.unboundedPreceding, -1)
    edge = points.withColumn("above", F.max("conf").over(before)).where(F.col("above").isNull() | (F.col("conf") > F.col("above"))).select("pos", "conf")
    out = keyed.join(edge, ["pos", "conf"], "left_semi")
    if ties:
        return out.drop("conf")
    s = words("s", word_count(rules, "s"))
    size = sum((F.bit_count(c) for c in s), F.lit(0))
    return out.withColumn("n", F.row_number().over(Window.partitionBy("pos", "conf").orderBy(size, *s))).where("n = 1").drop("n", "conf")


def mine_border(wtx: DataFrame, m: int, thr: Thresholds, opts: MineOptions = MineOptions()) -> tuple[DataFrame, list[tuple[int, int]]]:  # noqa: B008
    """(border rules, [(level, nodes counted)]). A node dies if a known rule has at least its pos and at least its confidence cap: nothing below can add a point.

    Known border points are as many as there are distinct confidences on the border; they are held by the driver.
    """
    n, npos = totals(wtx)
    r = Resolved(n, npos, resolve_minsup(thr, npos), 0.0, None, thr.max_len)
    spark, k = wtx.sparkSession, word_count(wtx)
    items = [x for x in single_counts(wtx, m) if x[1] >= r.minsup]
    nodes = Fr.seed_root(spark, items, r, k)
    found: DataFrame | None = None
    counted_nodes, level = [], 0
    while True:
        nodes = stored(nodes, "nodes")
        g = nodes.count()
        if not g:
            break
        counted_nodes.append((level, g))
        counts = count_level(wtx, Fr.probes(nodes), opts.counting, g, [i for i, _, _ in items])
        counted = Fr.prune_counted(Fr.attach(nodes, counts), r, opts)
        children = stored(Fr.expand(counted.where("reason is null"), opts.order), "children")
        heads = children.where(F.col("pos") >= r.minsup).select(*words("s", k), "pos", "neg").unionByName(Fr.emit_found(counted).select(*words("s", k), "pos", "neg"))
        found = stored(pareto(heads if found is None else found.unionByName(heads)), "border")
        edge = [(x.pos, x.c) for x in found.select("pos", ratio(F.col("pos"), F.col("neg")).alias("c")).distinct().collect()]
        level += 1
        if r.max_len is not None and level >= r.max_len:
            break
        cap = F.col("pos") / (F.col("pos") + F.greatest(F.col("lneg"), F.lit(0)))
        beaten = F.exists(F.array(*[F.struct(F.lit(p).alias("p"), F.lit(c).alias("c")) for p, c in edge]), lambda e: (e["p"] >= F.col("pos")) & (e["c"] > cap)) if edge else F.lit(False)
        nodes = Fr.prune_uncounted(children, r, opts).where("reason is null and size(exts) > 0").where(~beaten).drop("reason", "z0")
    if found is None:
        found = nodes.select(*words("s", k), "pos", "neg").limit(0)
    return found, counted_nodes
