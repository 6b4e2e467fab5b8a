"""What the miner is compared with: level-wise frequent item sets, the power set, single-cause filters, library learners."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .measures import count_sets
from .mine import single_counts
from .model import BITS, bit, mask_of, stored, with_item, word_count, words
from .refine import ratio, refine_naive


def brute_force(wtx: DataFrame, m: int) -> DataFrame:
    """(s, pos, neg) of every antecedent of at most 20 items that some row has, s being its mask; the ground truth for small m."""
    if m > 20:
        raise ValueError("the power set of more than 20 items is not enumerated")
    sets = wtx.sparkSession.range(1 << m).select(F.col("id").alias("s"))
    hit = wtx.join(F.broadcast(sets), F.col("w0").bitwiseAND(F.col("s")) == F.col("s"))
    return hit.groupBy("s").agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))


def brute_improvement(power: DataFrame) -> DataFrame:
    """Adds improvement, best_sub and best_sub_conf to the power set by joining each set with the sets within it."""
    a = power.select("s", "pos", "neg", ratio(F.col("pos"), F.col("neg")).alias("conf"))
    size = F.bit_count("t")
    b = power.select(F.col("s").alias("t"), ratio(F.col("pos"), F.col("neg")).alias("t_conf"))
    pairs = a.join(F.broadcast(b), (F.col("s").bitwiseAND(F.col("t")) == F.col("t")) & (F.col("s") != F.col("t")))
    best = pairs.groupBy("s", "pos", "neg", "conf").agg(F.min(F.struct((-F.col("t_conf")).alias("c"), size.alias("k"), F.col("t").alias("t"))).alias("best"))
    return best.select("s", "pos", "neg", "conf", (F.col("conf") + F.col("best.c")).alias("improvement"), F.col("best.t").alias("best_sub"), (-F.col("best.c")).alias("best_sub_conf"))


def _join_step(freq: DataFrame, n: int, m: int) -> DataFrame:
    """Candidates of one more item: two frequent sets that differ in their last items only."""
    s = [F.col(c) for c in words("s", n)]
    every = F.array(*[F.lit(i) for i in range(m)]).cast("array<int>")
    keyed = freq.withColumn("last", F.array_max(F.filter(every, lambda i: bit(s, i))))
    rest = keyed.withColumns({f"r{k}": s[k].bitwiseAND(F.bitwise_not(F.when(F.floor(F.col("last") / BITS) == k, F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("last", F.lit(BITS)).cast("int"))).otherwise(F.lit(0).cast("bigint")))) for k in range(n)})
    other = rest.select(*words("r", n), F.col("last").alias("more"))
    both = rest.join(other, words("r", n)).where("more > last")
    return both.select(*[c.alias(f"c{k}") for k, c in enumerate(with_item(s, F.col("more")))]).toDF(*words("s", n))


def _subset_step(cands: DataFrame, freq: DataFrame, n: int, m: int) -> DataFrame:
    """Keeps candidates all of whose subsets of one item less are frequent."""
    s = [F.col(c) for c in words("s", n)]
    every = F.array(*[F.lit(i) for i in range(m)]).cast("array<int>")
    own = F.filter(every, lambda i: bit(s, i))
    each = cands.select(*words("s", n), F.size(own).alias("k"), F.explode(own).alias("u"))
    less = [s[k].bitwiseAND(F.bitwise_not(F.when(F.floor(F.col("u") / BITS) == k, F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("u", F.lit(BITS)).cast("int"))).otherwise(F.lit(0).cast("bigint")))) for k in range(n)]
    each = each.select(*words("s", n), "k", *[c.alias(f"t{k}") for k, c in enumerate(less)])
    found = each.join(freq.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)]), words("t", n), "left_semi")
    return found.groupBy(*words("s", n), "k").count().where(F.col("count") == F.col("k")).select(*words("s", n))


def _levelwise(wtx: DataFrame, m: int, floor: int, weight: str, zero_beta: bool, subset_test: bool) -> DataFrame:
    n = word_count(wtx)
    spark = wtx.sparkSession
    kind = ", ".join([*(f"{c} bigint" for c in words("s", n)), "pos bigint, neg bigint"])
    pick = {"pos": lambda p, q: p, "all": lambda p, q: p + q}[weight]
    totals = wtx.agg(F.coalesce(F.sum("w_neg"), F.lit(0))).first()[0]
    first = [(*mask_of([i], n), p, q) for i, p, q in single_counts(wtx, m) if pick(p, q) >= floor]
    if zero_beta:  # a set that excludes no row beyond a subset's own cannot improve on it, nor can anything above
        first = [r for r in first if r[-1] < totals]
    level = stored(spark.createDataFrame(first, kind), "frequent")
    out = [level]
    data = wtx.where("w_pos > 0") if weight == "pos" and not zero_beta else wtx
    while not level.isEmpty():
        cands = _join_step(level.select(*words("s", n)), n, m)
        if subset_test:
            cands = _subset_step(cands, level, n, m)
        counted = count_sets(data, stored(cands, "frequent-candidates"))
        counted = counted.where((F.col("pos") if weight == "pos" else F.col("pos") + F.col("neg")) >= floor)
        if zero_beta:
            counted = _without_zero_beta(stored(counted, "frequent"), level, n, m)
        level = stored(counted, "frequent")
        out.append(level)
    result = out[0]
    for more in out[1:]:
        result = result.unionByName(more)
    return result


def _without_zero_beta(counted: DataFrame, level: DataFrame, n: int, m: int) -> DataFrame:
    """Drops sets with the same neg count as one of their subsets of one item less."""
    s = [F.col(c) for c in words("s", n)]
    every = F.array(*[F.lit(i) for i in range(m)]).cast("array<int>")
    each = counted.select(*words("s", n), F.col("neg").alias("own"), F.explode(F.filter(every, lambda i: bit(s, i))).alias("u"))
    less = [s[k].bitwiseAND(F.bitwise_not(F.when(F.floor(F.col("u") / BITS) == k, F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("u", F.lit(BITS)).cast("int"))).otherwise(F.lit(0).cast("bigint")))) for k in range(n)]
    each = each.select(*words("s", n), "own", *[c.alias(f"t{k}") for k, c in enumerate(less)])
    same = each.join(level.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)], "neg"), words("t", n)).where("own = neg")
    return counted.join(same.select(*words("s", n)).distinct(), words("s", n), "left_anti")


def levelwise_target(wtx: DataFrame, m: int, minsup: int, zero_beta: bool = False, subset_test: bool = True) -> DataFrame:
    """Every item set with at least minsup target rows (s0.., pos, neg), whatever its confidence: only target rows are counted on the way, neg at the end.

    zero_beta: cuts sets that exclude no non-target row beyond one of their subsets.
    """
    got = _levelwise(wtx, m, minsup, "pos", zero_beta, subset_test)
    n = word_count(wtx)
    return got if zero_beta else count_sets(wtx, got.select(*words("s", n)))


def levelwise_all(wtx: DataFrame, m: int, minsup: int) -> DataFrame:
    """Every item set with at least minsup rows of any kind: the target plays no part until the filter."""
    return _levelwise(wtx, m, minsup, "all", False, True)


def post_filter(sets: DataFrame, wtx: DataFrame, minsup: int, minconf: float = 0.0, minimp: float | None = None) -> DataFrame:
    """Rules from item sets, after the fact: enough target rows, confidence, improvement over all subsets."""
    kept = sets.where((F.col("pos") >= minsup) & (ratio(F.col("pos"), F.col("neg")) >= minconf))
    if minimp is None:
        return kept
    return refine_naive(stored(kept, "filtered"), wtx).where(F.col("improvement") >= minimp)


def lift_only(sets: DataFrame, n: int, npos: int) -> DataFrame:
    """Rules that merely beat the base rate."""
    return sets.where(F.col("pos") * n > (F.col("pos") + F.col("neg")) * npos)


def fpgrowth_check(wtx: DataFrame, m: int, minsup: int) -> DataFrame:
    """(s, pos) of the item sets with at least minsup target rows, by the library's pattern growth over the target's rows."""
    from pyspark.ml.fpm import FPGrowth

    w = [F.col(c) for c in words("w", word_count(wtx))]
    items = F.filter(F.array(*[F.lit(i) for i in range(m)]).cast("array<int>"), lambda i: bit(w, i))
    rows = wtx.where("w_pos > 0").select(items.alias("items"), F.explode(F.array_repeat(F.lit(1), F.col("w_pos").cast("int"))).alias("one")).select("items")
    total = wtx.agg(F.sum("w_pos")).first()[0] or 0
    if not total:
        return wtx.sparkSession.createDataFrame([], "s bigint, pos bigint")
    found = FPGrowth(itemsCol="items", minSupport=(minsup - 0.5) / total).fit(rows).freqItemsets
    return found.select(F.aggregate("items", F.lit(0).cast("bigint"), lambda a, i: a + F.call_function("shiftleft", F.lit(1).cast("bigint"), i)).alias("s"), F.col("freq").alias("pos")).where(F.col("pos") >= minsup)


def tree_rules(wtx: DataFrame, m: int, depth: int = 4) -> DataFrame:
    """(s0..) of the positive conditions on each leaf path of a library decision tree: a greedy rule set to annotate and simplify."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.functions import array_to_vector

    n = word_count(wtx)
    w = [F.col(c) for c in words("w", n)]
    bits = F.transform(F.array(*[F.lit(i) for i in range(m)]), lambda i: bit(w, i).cast("double"))
    rows = wtx.select(array_to_vector(bits).alias("features"), F.explode(F.array(F.struct(F.lit(1.0).alias("label"), F.col("w_pos").cast("double").alias("weight")), F.struct(F.lit(0.0).alias("label"), F.col("w_neg").cast("double").alias("weight")))).alias("x"))
    rows = rows.select("features", "x.label", "x.weight").where("weight > 0")
    tree = DecisionTreeClassifier(maxDepth=depth, weightCol="weight", seed=1).fit(rows)
    paths: list[tuple[int, ...]] = []

    def walk(node, path: tuple[int, ...]) -> None:  # noqa: ANN001
        if node.numDescendants() == 0:
            if path:
                paths.append(path)
            return
        feature = node.split().featureIndex()
        walk(node.leftChild(), path)
        walk(node.rightChild(), (*path, feature))

    walk(tree._call_java("rootNode"), ())
    return wtx.sparkSession.createDataFrame(sorted({tuple(mask_of(p, n)) for p in paths}), ", ".join(f"{c} bigint" for c in words("s", n)))


