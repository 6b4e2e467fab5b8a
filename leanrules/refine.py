"""Exact improvement and best sub-rule of rules, and what follows from them."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .counting import count_blocks, sent_table
from .local import bitmaps_of
from .measures import count_sets
from .model import BITS, SLACK, contains, item_array, mask_of, stored, word_count, words


def ratio(pos: Column, neg: Column) -> Column:
    return F.when(pos + neg > 0, pos / (pos + neg))


def _cols(prefix: str, n: int) -> list[Column]:
    return [F.col(c) for c in words(prefix, n)]


def _every(n: int) -> list[int]:
    return list(range(n * BITS))


def used_items(rules: DataFrame) -> list[int]:
    """Items that some rule has: the union of the masks, a single row."""
    n = word_count(rules, "s")
    got = rules.agg(*[F.bit_or(c) for c in words("s", n)]).first()
    return [k * BITS + b for k, v in enumerate(got) for b in range(BITS) if v and v >> b & 1]


def drop_by_peers(rules: DataFrame, minimp: float) -> DataFrame:
    """Removes a rule whose confidence beats that of some rule within it, of the same set, by less than minimp. No row data is read.

    The smaller rule is looked up by its lowest item, so the join is an equi-join.
    """
    n = word_count(rules, "s")
    items = used_items(rules)
    own = rules.select(*words("s", n), ratio(F.col("pos"), F.col("neg")).alias("conf"), F.explode(item_array(_cols("s", n), items)).alias("key"))
    small = rules.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)], ratio(F.col("pos"), F.col("neg")).alias("t_conf"), F.get(item_array(_cols("s", n), items), F.lit(0)).alias("key"))
    differs = F.lit(False)
    for a, b in zip(words("s", n), words("t", n), strict=True):
        differs = differs | (F.col(a) != F.col(b))
    worse = own.join(small, "key").where(contains(_cols("s", n), _cols("t", n)) & differs & (F.col("conf") - F.col("t_conf") < minimp)).select(*words("s", n)).distinct()
    return rules.join(worse, words("s", n), "left_anti")


def _with_base(rules: DataFrame, wtx: DataFrame) -> DataFrame:
    r = wtx.agg(F.sum("w_pos").alias("p"), F.sum("w_neg").alias("q")).first()
    p, q = int(r.p or 0), int(r.q or 0)
    return rules.withColumn("base", F.lit(p / (p + q) if p + q else None).cast("double"))


def refine_naive(rules: DataFrame, wtx: DataFrame) -> DataFrame:
    """Adds improvement, best_sub, best_sub_conf by counting every proper subset of every rule in one job."""
    n = word_count(rules, "s")
    items = item_array(_cols("s", n), used_items(rules))
    keyed = rules.withColumn("of", items)
    subsets = F.transform(F.sequence(F.lit(0).cast("bigint"), F.call_function("shiftleft", F.lit(1).cast("bigint"), F.size("of")) - 2), lambda j: F.filter("of", lambda i, k: F.call_function("shiftright", j, k).bitwiseAND(F.lit(1).cast("bigint")) == 1))
    pairs = keyed.select(*words("s", n), F.explode(subsets).alias("sub"))
    pairs = pairs.select(*words("s", n), "sub", *[_fold(F.col("sub"), k).alias(f"t{k}") for k in range(n)])
    sets = pairs.select(*[F.col(a).alias(b) for a, b in zip(words("t", n), words("s", n), strict=True)]).distinct()
    counts = count_sets(wtx, sets)
    counts = counts.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)], ratio(F.col("pos"), F.col("neg")).alias("conf"))
    best = pairs.join(counts, words("t", n)).groupBy(*words("s", n)).agg(F.min(F.struct((-F.col("conf")).alias("c"), F.size("sub").alias("size"), F.col("sub").alias("sub"))).alias("best"))
    out = rules.join(best, words("s", n), "left")
    return out.select(*rules.columns, (ratio(F.col("pos"), F.col("neg")) + F.col("best.c")).alias("improvement"), F.col("best.sub").alias("best_sub"), (-F.col("best.c")).alias("best_sub_conf"))


def _fold(items: Column, k: int) -> Column:
    return F.aggregate(items, F.lit(0).cast("bigint"), lambda a, i: F.when(F.floor(i / BITS) == k, a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(i, F.lit(BITS)).cast("int")))).otherwise(a))


def _sets_in_blocks(blocks: DataFrame, sets: DataFrame, ids: Sequence[int]) -> DataFrame:
    """Sets with pos and neg: nodes without items to add."""
    s = words("s", word_count(sets, "s"))
    sets = stored(sets, "sets")
    counts = count_blocks(blocks, sets.withColumn("items", F.array().cast("array<int>")), ids).drop("item")
    return sets.join(counts, s, "left").fillna(0, ["pos", "neg"])


SUBSETS = "subsets_counted"


def refine_rules(rules: DataFrame, wtx: DataFrame, minimp: float | None = None, rows_in_task: int = 1_000_000, exact: bool = True, with_cost: bool = False, blocks: DataFrame | None = None, ids: Sequence[int] = ()) -> DataFrame:
    """Adds improvement, best_sub (shortest, then least, among ties) and best_sub_conf; with minimp, drops rules as soon as they fall below it.

    A search of sub-rules: subsets are visited size by size, each from its prefix in item order. A subset of rule r below prefix t has pos at most that of t and neg at least that of r, so the
    pair (r, t) is followed only while pos(t) / (pos(t) + neg(r)) can change what is asked: exact, the best confidence seen for r; else, whether r beats its sub-rules by minimp, and the improvement returned is only a bound.
    with_cost: adds the number of subsets that were counted for the rule. While the masks are at most rows_in_task, each task searches some of the rules over all masks; beyond that, the
    search goes size by size over all rules, with the rows in tables, or in bitmap blocks of the items `ids` where these are given.
    """
    n = word_count(rules, "s")
    rules = stored(rules, "rules-in")
    extra = [F.lit(None).cast("bigint").alias(SUBSETS)] * with_cost
    if rules.isEmpty():
        return rules.select("*", F.lit(None).cast("double").alias("improvement"), F.lit(None).cast("array<int>").alias("best_sub"), F.lit(None).cast("double").alias("best_sub_conf"), *extra)
    if wtx.count() <= rows_in_task:
        return _refine_in_tasks(rules, wtx, minimp, exact, with_cost)
    margin = -1e300 if minimp is None else minimp - SLACK
    items = used_items(rules)
    state = _with_base(rules, wtx).withColumn("conf", ratio(F.col("pos"), F.col("neg"))).withColumn("best_conf", F.col("base")).withColumn("best_sub", F.array().cast("array<int>")).withColumn(SUBSETS, F.lit(0).cast("bigint"))
    floor = F.coalesce(F.col("z0"), F.lit(0.0)) if "z0" in rules.columns else F.lit(0.0)
    state = stored(state.withColumn("floor", floor).drop("base"), "refine-state")
    of = item_array(_cols("s", n), items)
    pairs = state.where(F.size(of) > 1).select(*words("s", n), of.alias("of"), F.explode(F.sequence(F.lit(0), F.size(of) - 1)).alias("last"))
    pairs = pairs.select(*words("s", n), "of", "last", F.array(F.get("of", F.col("last"))).alias("sub"))
    for _ in range(len(items)):
        level = stored(pairs.select("*", *[_fold(F.col("sub"), k).alias(f"t{k}") for k in range(n)]), "refine-pairs")
        if level.isEmpty():
            break
        sets = level.select(*[F.col(a).alias(b) for a, b in zip(words("t", n), words("s", n), strict=True)]).distinct()
        counts = stored(count_sets(wtx, sets) if blocks is None else _sets_in_blocks(blocks, sets, ids), "refine-counts").select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)], F.col("pos").alias("t_pos"), F.col("neg").alias("t_neg"))
        seen = level.join(counts, words("t", n))
        best = seen.groupBy(*words("s", n)).agg(F.min(F.struct((-ratio(F.col("t_pos"), F.col("t_neg"))).alias("c"), F.col("sub").alias("sub"))).alias("best"), F.count("*").alias("counted"))
        state = state.join(best, words("s", n), "left")
        better = F.coalesce(-F.col("best.c") > F.col("best_conf"), F.lit(False))
        state = state.withColumn("best_sub", F.when(better, F.col("best.sub")).otherwise(F.col("best_sub"))).withColumn("best_conf", F.when(better, -F.col("best.c")).otherwise(F.col("best_conf"))).withColumn(SUBSETS, F.col(SUBSETS) + F.coalesce("counted", F.lit(0))).drop("best", "counted")
        state = stored(state.where(F.col("conf") - F.col("best_conf") >= margin), "refine-state")
        open_ = seen.join(state.select(*words("s", n), "conf", F.col("neg").alias("r_neg"), "best_conf", "floor"), words("s", n))
        cap = F.col("t_pos") / (F.col("t_pos") + F.col("r_neg"))
        useful = (cap > F.col("best_conf")) & (cap >= F.col("floor")) if exact else F.col("conf") - cap < margin + 2 * SLACK
        open_ = open_.where((F.col("t_pos") > 0) & useful & (F.size("sub") + 1 < F.size("of")))
        grown = open_.select(*words("s", n), "of", "sub", F.explode(F.filter(F.sequence(F.lit(0), F.size("of") - 1), lambda j: j > F.col("last"))).alias("last"))
        pairs = grown.select(*words("s", n), "of", "last", F.concat("sub", F.array(F.get("of", F.col("last")))).alias("sub"))
    return state.select(*rules.columns, (F.col("conf") - F.col("best_conf")).alias("improvement"), "best_sub", F.col("best_conf").alias("best_sub_conf"), *[SUBSETS] * with_cost)


def _refine_in_tasks(rules: DataFrame, wtx: DataFrame, minimp: float | None, exact: bool, with_cost: bool) -> DataFrame:
    """The search of sub-rules, some rules in each task, over masks whose number has been checked; subsets that rules of a task share are counted once."""
    n = word_count(rules, "s")
    sent, key = sent_table(wtx)
    margin = -1e300 if minimp is None else minimp - SLACK
    items_used = used_items(rules)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        maps = bitmaps_of(key, sent.value, items_used)
        base_pos, base_neg = (int(c.sum()) for c in sent.value[n:])
        base = base_pos / (base_pos + base_neg) if base_pos + base_neg else float("nan")
        counted: dict[tuple[int, ...], tuple[int, int]] = {}
        for frame in frames:
            keep = []
            for at, row in enumerate(frame[[*words("s", n), "pos", "neg", "z0"]].itertuples(index=False) if "z0" in frame else ((*r, 0.0) for r in frame[[*words("s", n), "pos", "neg"]].itertuples(index=False))):
                items = [k * BITS + b for k in range(n) for b in range(BITS) if row[k] >> b & 1]
                total, r_neg, floor = row[n] + row[n + 1], row[n + 1], 0.0 if row[n + 2] is None else row[n + 2]
                conf = row[n] / total if total else float("nan")
                best, best_sub, cost = base, [], 0
                level = [((i,), k, maps.of(i)) for k, i in enumerate(items)] if len(items) > 1 else []
                while level and not conf - best < margin:
                    below = []
                    for sub, last, rows in level:
                        cost += 1
                        if sub not in counted:
                            if len(counted) >= 1_000_000:
                                counted.clear()
                            counted[sub] = maps.total(rows)
                        p, q = counted[sub]
                        if p + q and p / (p + q) > best:
                            best, best_sub = p / (p + q), list(sub)
                        if p and len(sub) + 1 < len(items):
                            below.append((p / (p + r_neg), sub, last, rows))
                    # caps are held against the best of the whole size, so that what is visited does not depend on the order within it
                    useful = (lambda cap: cap > best and cap >= floor) if exact else (lambda cap: conf - cap < margin + 2 * SLACK)  # noqa: B023
                    level = [((*sub, items[k]), k, rows & maps.of(items[k])) for cap, sub, last, rows in below if useful(cap) for k in range(last + 1, len(items))]
                if not conf - best < margin:
                    keep.append((at, conf - best, best_sub, best, cost))
            out = frame.iloc[[k[0] for k in keep]].copy()
            out["improvement"] = [k[1] for k in keep]
            out["best_sub"] = pd.Series([k[2] for k in keep], out.index, object)  # a batch may keep no rule, and Arrow takes no empty column of numbers for lists
            out["best_sub_conf"] = [k[3] for k in keep]
            if with_cost:
                out[SUBSETS] = [k[4] for k in keep]
            yield out

    kinds = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in rules.schema), "improvement double, best_sub array<int>, best_sub_conf double", *[f"{SUBSETS} bigint"] * with_cost])
    return stored(rules.repartition(*words("s", n)).mapInPandas(run, kinds), "rules-out")


def drop_by_search(rules: DataFrame, wtx: DataFrame, minimp: float) -> DataFrame:
    """Removes every rule whose improvement is below minimp; the counts that prove it come from a search of sub-rules."""
    return refine_rules(drop_by_peers(rules, minimp - SLACK), wtx, minimp, exact=False).select(*rules.columns)


def annotate_rules(rules: DataFrame, wtx: DataFrame) -> DataFrame:
    """Counts, exact improvement and best sub-rule of any rules (s0..), such as a decision tree's; none is removed."""
    n = word_count(rules, "s")
    counted = count_sets(wtx, rules.select(*words("s", n)).distinct())
    return refine_rules(counted, wtx, None)


def simplify_rules(annotated: DataFrame, minimp: float = 0.0) -> DataFrame:
    """Replaces a rule whose improvement is at most minimp (or unknown counts) by its best sub-rule, once; equal results are merged. Returns s0.. ."""
    n = word_count(annotated, "s")
    weak = F.col("improvement") <= minimp
    return annotated.select(*[F.when(weak, _fold(F.col("best_sub"), k)).otherwise(F.col(f"s{k}")).alias(f"s{k}") for k in range(n)]).distinct()


def rank_rules(rules: DataFrame, by: str = "improvement") -> DataFrame:
    """Adds rank by the measure, then confidence, then pos, then mask. Rules are few beside rows; Spark sorts them in one partition here."""
    n = word_count(rules, "s")
    return rules.withColumn("rank", F.row_number().over(Window.orderBy(F.desc_nulls_last(by), F.desc("confidence"), F.desc("pos"), *words("s", n))))


def explain_rule(wtx: DataFrame, items: Sequence[int]) -> DataFrame:
    """The rule, each of its single-item drops and the empty rule, with counts and confidence."""
    n = word_count(wtx)
    sets = [("rule", list(items)), *((f"without {i}", [j for j in items if j != i]) for i in items), ("empty", [])]
    spark = wtx.sparkSession
    rows = spark.createDataFrame([(name, *mask_of(s, n)) for name, s in sets], ", ".join(["part string", *(f"{c} bigint" for c in words("s", n))]))
    out = count_sets(wtx, rows, keep=("part",))
    return out.select("part", item_array(_cols("s", n), list(items)).alias("items"), "pos", "neg", ratio(F.col("pos"), F.col("neg")).alias("confidence"))


