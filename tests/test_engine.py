"""The distributed miner, its variants and measures on small data with known results."""

import pytest
from pyspark.sql import functions as F

from leanrules import measures as M
from leanrules.baselines import brute_force, brute_improvement, levelwise_target
from leanrules.border import pareto
from leanrules.fixtures import grocery
from leanrules.mine import mine_masks, mine_rules
from leanrules.model import MineOptions, NodeLimit, Thresholds
from leanrules.refine import annotate_rules, explain_rule, refine_rules


def rules(result):
    return {tuple(r.antecedent): r for r in result.rules.collect()}


def test_grocery_numbers(spark):
    got = rules(mine_masks(grocery(spark), 4, Thresholds(minsup=19, minimp=0.01)))
    assert set(got) == {(2,), (3,)}
    assert (got[2,].pos, got[2,].neg) == (198, 2)
    assert got[2,].confidence == 0.99 and got[2,].conviction == 15
    assert got[3,].conviction == 3 and abs(got[3,].improvement - 0.1) < 1e-12
    assert got[2,].best_sub == []


def test_annotate_gives_negative_improvement_and_best_sub(spark):
    sets = spark.createDataFrame([(1,), (3,), (12,)], "s0 bigint")
    got = {r.s0: r for r in annotate_rules(sets, grocery(spark)).collect()}
    assert abs(got[1].improvement + 0.05) < 1e-12 and got[1].best_sub == []
    assert abs(got[12].improvement + 0.04) < 1e-12 and got[12].best_sub == [2]
    assert got[3].best_sub == []


def test_explain(spark):
    got = {r.part: (r.pos, r.neg) for r in explain_rule(grocery(spark), [2, 3]).collect()}
    assert got == {"rule": (19, 1), "without 2": (19, 1), "without 3": (198, 2), "empty": (850, 150)}


def test_a_task_may_keep_no_rule(spark):
    wtx = spark.createDataFrame([(3, 40, 10), (1, 10, 10), (2, 10, 10), (0, 5, 50)], "w0 bigint, w_pos bigint, w_neg bigint")
    assert refine_rules(spark.createDataFrame([(3, 40, 10)], "s0 bigint, pos bigint, neg bigint"), wtx, 0.9).collect() == []


def random_masks(spark, m=6, rows=300):
    df = spark.range(rows).select(F.pmod(F.xxhash64("id"), F.lit(1 << m)).alias("w0"), F.pmod(F.xxhash64("id", F.lit(1)), F.lit(3)).alias("k"))
    flag = (F.col("k") == 0) | (F.col("w0").bitwiseAND(F.lit(5).cast("bigint")) == 5)
    return df.groupBy("w0").agg(F.count_if(flag).alias("w_pos"), F.count_if(~flag).alias("w_neg"))


@pytest.mark.parametrize("opts", [MineOptions(), MineOptions(traversal="bfs"), MineOptions(traversal="bfs", seed="root", peers=True, counting="projected", order="support"), MineOptions(traversal="bfs", peer_support=True, counting="wide"), MineOptions(traversal="dfs")], ids=["auto", "bfs", "root-peers", "wide", "dfs"])
def test_variants_agree_with_the_power_set(spark, opts):
    wtx = random_masks(spark).cache()
    truth = brute_improvement(brute_force(wtx, 6)).where("pos >= 12 and improvement >= 0.01 and s > 0")
    want = {(r.s, r.pos, r.neg) for r in truth.collect()}
    got = {(r.s0, r.pos, r.neg) for r in mine_masks(wtx, 6, Thresholds(minsup=12, minimp=0.01), opts).rules.collect()}
    assert got == want


def test_results_shrink_as_thresholds_grow(spark):
    wtx = random_masks(spark).cache()
    sizes = [len(rules(mine_masks(wtx, 6, Thresholds(minsup=s, minimp=i)))) for s, i in ((5, 0.0001), (12, 0.01), (30, 0.05))]
    assert sizes == sorted(sizes, reverse=True)


def test_levelwise_is_all_frequent_sets(spark):
    wtx = random_masks(spark).cache()
    want = {(r.s, r.pos, r.neg) for r in brute_force(wtx, 6).where("s > 0 and pos >= 20").collect()}
    assert {(r.s0, r.pos, r.neg) for r in levelwise_target(wtx, 6, 20).collect()} == want


def test_border_falls_as_support_grows(spark):
    ps = brute_force(random_masks(spark), 6).where("s > 0").withColumnRenamed("s", "s0")
    edge = sorted((r.pos, r.pos / (r.pos + r.neg)) for r in pareto(ps).collect())
    assert all(a[1] >= b[1] for a, b in zip(edge, edge[1:]))


def test_thresholds():
    assert M.resolve_minsup(Thresholds(mincov=0.05), 12177) == 609
    assert M.resolve_minsup(Thresholds(mincov=0.05), 0) == 1
    with pytest.raises(ValueError):
        M.resolve_minsup(Thresholds(), 5)
    r = M.resolve(Thresholds(minsup=1, minconf=0.1, minlift=2.0, minimp=0), 100, 20)
    assert r.minconf == 0.4 and r.minimp is None


@pytest.mark.parametrize("case", ["empty", "never", "always", "too strict", "every row has it"])
def test_edges(spark, case):
    data = {"empty": [], "never": [(1, 0, 5), (3, 0, 4)], "always": [(1, 5, 0), (2, 4, 0)], "too strict": [(1, 5, 1)], "every row has it": [(1, 5, 1), (3, 1, 5)]}[case]
    wtx = spark.createDataFrame(data, "w0 bigint, w_pos bigint, w_neg bigint")
    got = rules(mine_masks(wtx, 2, Thresholds(minsup=100 if case == "too strict" else 1, minimp=0.01)))
    assert got == {}


def test_nulls_are_absent_items_and_labels_come_back(spark):
    df = spark.createDataFrame([(1, "a", True)] * 6 + [(None, "a", False)] * 5 + [(1, None, True), (2, "b", None)], "x int, y string, t boolean")
    got = mine_rules(df, F.col("t"), {"x=1": F.col("x") == 1, "y=a": F.col("y") == "a"}, Thresholds(minsup=2, minimp=0.1))
    assert [(r.labels, r.pos, r.neg) for r in got.rules.collect()] == [("x=1", 7, 0)]


def test_node_limit_says_what_to_do(spark):
    with pytest.raises(NodeLimit, match="raise minsup"):
        mine_masks(random_masks(spark), 6, Thresholds(minsup=1), MineOptions(traversal="bfs", max_nodes=2))


def test_two_mask_words(spark):
    wtx = spark.createDataFrame([(1, 1 << 3, 30, 2), (1, 0, 5, 20), (0, 1 << 3, 5, 20), (0, 0, 10, 30)], "w0 bigint, w1 bigint, w_pos bigint, w_neg bigint")
    for opts in (MineOptions(), MineOptions(traversal="bfs", counting="stem_trie"), MineOptions(traversal="bfs", counting="arrow")):
        got = rules(mine_masks(wtx, 70, Thresholds(minsup=5, minimp=0.1), opts))
        assert {k: (r.pos, r.neg) for k, r in got.items()} == {(0,): (35, 22), (65,): (35, 22), (0, 65): (30, 2)}


def test_exact_comparison_keeps_a_margin_met_exactly(spark):
    plain = rules(mine_masks(grocery(spark), 4, Thresholds(minsup=19, minimp=0.1)))
    exact = rules(mine_masks(grocery(spark), 4, Thresholds(minsup=19, minimp=0.1, exact=True)))
    assert set(plain) == {(2,)} and set(exact) == {(2,), (3,)}


@pytest.mark.parametrize("rows", [3, 40, 10**6])
def test_hybrid_hands_off_at_any_size(spark, rows):
    wtx = random_masks(spark).cache()
    want = {(r.s0, r.pos) for r in mine_masks(wtx, 6, Thresholds(minsup=12, minimp=0.01), MineOptions(traversal="bfs")).rules.collect()}
    assert {(r.s0, r.pos) for r in mine_masks(wtx, 6, Thresholds(minsup=12, minimp=0.01), MineOptions(traversal="hybrid", handoff_rows=rows)).rules.collect()} == want


def test_score_rows_with_ties(spark):
    from leanrules.relational import apply_rules

    rows = spark.createDataFrame([(3,), (0,), (1,)], "w0 bigint")
    found = spark.createDataFrame([(1, 5, 0.5), (2, 5, 0.5), (4, 9, 0.9)], "s0 bigint, pos bigint, confidence double")
    got = {r.w0: (r.n_rules, r.best_s0) for r in apply_rules(rows, found).collect()}
    assert got == {3: (2, 1), 0: (0, None), 1: (1, 1)}


def test_pairs_counted_by_tasks_equal_pairs_by_rows(spark):
    from leanrules.mine import pair_counts, single_counts

    wtx = random_masks(spark).selectExpr("w0 % 32 as w0", "w0 % 7 as w1", "w_pos * 1000000007 as w_pos", "w_neg").cache()
    ids = [0, 2, 3, 4, 62, 63]
    assert sorted(pair_counts(wtx, ids).collect()) == sorted(pair_counts(wtx, ids, most=0).collect())
    for i, p, q in single_counts(wtx, 65):
        rows = [r for r in wtx.collect() if (r.w0, r.w1)[i // 62] >> (i % 62) & 1]
        assert (p, q) == (sum(r.w_pos for r in rows), sum(r.w_neg for r in rows))


def test_wide_masks_made_before_the_joins_equal_those_of_joined_rows(spark):
    import os

    from leanrules.fixtures import WIDE_ATTRS, wide_masks, wide_rows

    sf = "/root/testdata/sf0.001"
    if not os.path.isdir(sf):
        pytest.skip("the driver's tables are not here")
    wtx, labels = wide_masks(spark, sf)
    got = {}
    for r in wtx.collect():
        got[frozenset(x for i, x in enumerate(labels) if r[f"w{i // 62}"] >> (i % 62) & 1)] = (r.w_pos, r.w_neg)
    want = {}
    for r in wide_rows(spark, sf).collect():
        p, q = want.get(key := frozenset(f"{a}={r[a]}" for a, _ in WIDE_ATTRS if r[a] is not None), (0, 0))
        want[key] = (p + bool(r.t), q + (not r.t))
    assert got == want


def test_lines_are_not_shuffled_for_tables_that_can_be_sent(spark, monkeypatch):
    from leanrules import fixtures

    plans, real = {}, fixtures.stored

    def noted(df, tag):
        plans[tag] = df._jdf.queryExecution().executedPlan().toString()
        return real(df, tag)

    monkeypatch.setattr(fixtures, "stored", noted)
    fixtures.wide_masks(spark, "/root/testdata/sf0.001")
    joins = [line for line in plans["wide"].splitlines() if "Join [" in line]
    assert len(joins) == 4 and all("BroadcastHashJoin" in line for line in joins if "suppkey" in line or "custkey" in line)
