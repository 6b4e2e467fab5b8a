"""The bounds and the in-task miner against all subsets, on random tables."""

import itertools
import math

import numpy as np
import pytest

from leanrules.local import ORDERS, ArrayRows, conf_cap, imp_cap_direct, mine_subtree

USE = frozenset({"sup", "conf", "imp_a", "imp_b"})


def table(seed, rows=120, m=7):
    rng = np.random.default_rng(seed)
    has = rng.random((rows, m)) < rng.uniform(0.3, 0.9, m)
    has[:, 1] |= has[:, 0]
    t = (has[:, 2] & has[:, 0]) ^ (rng.random(rows) < 0.2)
    return has, np.stack([t, ~t], 1).astype(np.int64)


def counts(has, w):
    m = has.shape[1]
    return {s: tuple(int(x) for x in w[has[:, list(s)].all(1)].sum(0)) for k in range(m + 1) for s in itertools.combinations(range(m), k)}


def conf(c):
    return c[0] / (c[0] + c[1]) if sum(c) else float("-inf")


def lean(has, w, minsup, minconf, minimp):
    c = counts(has, w)
    out = {}
    for s, (p, q) in c.items():
        if s and p >= minsup and conf((p, q)) >= minconf:
            best = max(conf(c[t]) for k in range(len(s)) for t in itertools.combinations(s, k))
            if conf((p, q)) - best >= minimp:
                out[s] = (p, q)
    return out


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("order", ["loss_desc", "lexical", "confidence"])
def test_no_lean_rule_is_lost(seed, order):
    has, w = table(seed)
    npos, nneg = (int(x) for x in w.sum(0))
    for minsup, minconf, minimp in ((1, 0.0, 0.001), (5, 0.5, 0.02), (10, 0.0, 0.1)):
        got = {s: (p, q) for s, p, q, _ in mine_subtree(ArrayRows(has, w), (), list(range(7)), npos / (npos + nneg), math.inf, minsup, minconf, minimp, None, order, USE)}
        want = lean(has, w, minsup, minconf, minimp)
        assert want.items() <= got.items()


@pytest.mark.parametrize("drop", sorted(USE - {"sup"}))
def test_ablations_lose_nothing(drop):
    has, w = table(11)
    npos, nneg = (int(x) for x in w.sum(0))
    got = {s for s, *_ in mine_subtree(ArrayRows(has, w), (), list(range(7)), npos / (npos + nneg), math.inf, 3, 0.4, 0.01, None, "loss_desc", USE - {drop})}
    assert set(lean(has, w, 3, 0.4, 0.01)) <= got


@pytest.mark.parametrize("seed", range(4))
def test_caps_hold_at_every_node(seed):
    has, w = table(seed, 80, 6)
    c = counts(has, w)
    best = {s: max((conf(c[t]) for k in range(len(s)) for t in itertools.combinations(s, k)), default=-math.inf) for s in c}
    minsup = 4
    for s, (p, q) in c.items():
        rest = range(max(s, default=-1) + 1, 6)
        long = c[tuple(sorted({*s, *rest}))][1]
        below = [r for r in c if set(s) < set(r) and set(r) <= {*s, *rest} and c[r][0] >= minsup]
        chain = [tuple(s[:k]) for k in range(len(s) + 1)]
        z = max(conf(c[t]) for t in chain)
        beta = min((c[a][1] - c[b][1] for a, b in itertools.pairwise(chain)), default=math.inf)
        y = max(0, q - sum(q - c[tuple(sorted({*s, i}))][1] for i in rest))
        assert y <= long
        for r in below:
            assert conf(c[r]) <= conf_cap(p, long) + 1e-12
            assert conf(c[r]) - best[r] <= min(conf_cap(p, long) - z, imp_cap_direct(p, long, beta, minsup)) + 1e-12
            assert beta > 0 or conf(c[r]) - best[r] <= 0


def test_orders_know_all_policies():
    from leanrules.frontier import ORDERS as COLUMNS

    assert set(ORDERS) == set(COLUMNS)


def test_depth_first_tables_agree_with_arrays_and_release_them(spark):
    """The walk over written projections gives the walk's rules over arrays; its tables hold at most height times rows, and are deleted."""
    import glob

    from leanrules.local import ArrayRows, mine_subtree
    from leanrules.mine import depth_first
    from leanrules.model import MineOptions, Resolved, shared_folder

    rng = np.random.default_rng(4)
    masks = rng.integers(0, 64, 40)
    w = rng.integers(0, 9, (40, 2))
    has = (masks[:, None] >> np.arange(6)) & 1 == 1
    npos, nneg = (int(x) for x in w.sum(0))
    wtx = spark.createDataFrame([(int(m), int(p), int(q)) for m, (p, q) in zip(masks, w, strict=True)], "w0 bigint, w_pos bigint, w_neg bigint")
    r = Resolved(npos + nneg, npos, 2, 0.0, 0.01, None)
    want = {s: (p, q) for s, p, q, _ in mine_subtree(ArrayRows(has, w), (), list(range(6)), r.base, math.inf, 2, 0.0, 0.01, None, "loss_desc", USE)}
    rules, stats = depth_first(wtx, [(i, 0, 0) for i in range(6)], r, MineOptions(), flush=3)
    got = {tuple(i for i in range(6) if x.s0 >> i & 1): (x.pos, x.neg) for x in rules.collect()}
    assert got == want and len(want) > 3
    assert stats[0][-2] <= max(1, stats[0][1]) * 40
    assert not glob.glob(shared_folder(spark).removeprefix("file:").replace("//", "/") + "/projection-*")


def test_many_sets_meet_rows_by_an_equi_join(spark):
    from leanrules.counting import beside, highest_item

    rng = np.random.default_rng(5)
    rows = [(int(a), int(b), 1, 1) for a, b in rng.integers(0, 1 << 61, (50, 2))]
    sets = [(0, 0), (1 << 61, 0), (0, 1 << 61), (5, 0), *((int(rows[k][0]) & int(a), int(rows[k][1]) & int(b)) for k, (a, b) in enumerate(rng.integers(0, 1 << 61, (50, 2))))]
    wtx, s = spark.createDataFrame(rows, "w0 bigint, w1 bigint, w_pos bigint, w_neg bigint"), spark.createDataFrame(sets, "s0 bigint, s1 bigint")
    few, many = (sorted(map(tuple, beside(wtx, s, most=m).collect())) for m in (1000, -1))
    assert few == many and len(few) >= 100
    tops = {(x.s0, x.s1): x.top for x in s.withColumn("top", highest_item(2)).collect()}
    assert all(t == (b.bit_length() + 61 if b else a.bit_length() - 1) for (a, b), t in tops.items())


@pytest.mark.parametrize("seed", range(4))
def test_bitmaps_count_as_arrays_do(seed):
    from leanrules.local import Bitmaps, BitRows

    rng = np.random.default_rng(seed)
    m, rows = 70, (0, 1, 777, 6_000)[seed]
    has = rng.random((rows, m)) < rng.uniform(0.01, 0.9, m)
    weights = rng.integers(0, (1, 5, 60, 10**12)[seed] + 1, (rows, 2)) * 60
    w = np.stack([(has[:, k : k + 62] * (np.int64(1) << np.arange(has[:, k : k + 62].shape[1]))).sum(1) for k in (0, 62)], 1).astype(np.int64)
    maps = Bitmaps(w, weights, range(m))
    bits, arrays = BitRows(maps, maps.every()), ArrayRows(has, weights)
    for item in (69, 3, 61, 12):  # a few items deep, where rows become few
        rest = [i for i in range(m) if i != item]
        assert bits.totals() == arrays.totals()
        assert bits.counts(range(m)) == arrays.counts(list(range(m)))
        bits, arrays = bits.having(item, range(m)), arrays.having(item, rest)


def test_the_miner_over_bitmaps_gives_the_same_rules():
    from leanrules.local import Bitmaps, BitRows

    has, w = table(3, rows=400)
    masks = (has * (1 << np.arange(7))).sum(1, keepdims=True).astype(np.int64)
    maps = Bitmaps(masks, w * 7, range(7))
    args = ((), list(range(7)), 0.3, math.inf, 14, 0.0, 0.001, None, "loss_desc", USE)
    want, got = mine_subtree(ArrayRows(has, w * 7), *args), mine_subtree(BitRows(maps, maps.every()), *args)
    assert want and got == want


def test_bitmaps_have_a_bit_a_row_where_weights_are_one():
    from leanrules.local import Bitmaps, BitRows

    rng = np.random.default_rng(5)
    w = np.sort(rng.integers(0, 1 << 12, (20_000, 1)), 0)
    target = rng.random(20_000) < 0.2
    maps = Bitmaps(w, np.stack([target, ~target], 1).astype(np.int64), range(12))
    assert maps.bits.shape[1] <= 20_000 // 64 + 2
    rows = BitRows(maps, maps.every())
    below = rows.having(11, range(11)).having(10, range(10))  # the highest items of sorted masks leave a quarter of the words
    assert below.maps.bits.shape[1] <= maps.bits.shape[1] // 3
    own = (w[:, 0] >> 10 & 3) == 3
    assert below.totals() == (int((own & target).sum()), int((own & ~target).sum()))


def wide_weighted(spark, m=70, rows=600):
    """Masks of two words with weights of several digits."""
    rng = np.random.default_rng(9)
    has = rng.random((rows, m)) < rng.uniform(0.1, 0.8, m)
    w = [(has[:, k : k + 62] * (np.int64(1) << np.arange(has[:, k : k + 62].shape[1]))).sum(1) for k in (0, 62)]
    return spark.createDataFrame([(*map(int, x),) for x in zip(*w, rng.integers(0, 6, rows), rng.integers(0, 40, rows), strict=True)], "w0 bigint, w1 bigint, w_pos bigint, w_neg bigint")


@pytest.mark.parametrize("most", [1000, 3])
def test_blocks_count_as_the_broadcast_of_nodes_does(spark, most):
    from leanrules.counting import bit_blocks, count_bitmask, count_blocks
    from leanrules.model import mask_of

    wtx = wide_weighted(spark).repartition(2).cache()
    ids = [0, 1, 2, 40, 61, 62, 65, 69]
    nodes = [((), ids), ((1,), [2, 40]), ((1, 2), [65]), ((1, 2, 61), [62, 69]), ((65,), [0, 69]), ((0, 1, 2, 40, 61, 62, 65, 69), [])]
    level = spark.createDataFrame([(*mask_of(s, 2), x, *mask_of([*s, *x], 2)) for s, x in nodes], "s0 bigint, s1 bigint, items array<int>, l0 bigint, l1 bigint")
    blocks = bit_blocks(wtx, ids, rows=100)
    assert blocks.count() == 2  # a batch is never cut
    want = sorted(map(tuple, count_bitmask(wtx, level).where("pos + neg > 0").collect()))
    assert sorted(map(tuple, count_blocks(blocks, level, ids, most=most).collect())) == want and len(want) > 15


def test_a_table_beyond_a_task_is_counted_in_blocks(spark, monkeypatch):
    from leanrules import mine
    from leanrules.mine import mine_masks
    from leanrules.model import MineOptions, Thresholds

    wtx = wide_weighted(spark, rows=300).cache()
    thr = Thresholds(mincov=0.3, minimp=0.001)
    found = lambda opts: sorted(map(str, mine_masks(wtx, 70, thr, opts).rules.collect()))
    want = found(MineOptions())
    monkeypatch.setattr(mine._Run, "handed_off", lambda *_: pytest.fail("rows were dealt to nodes"))
    assert found(MineOptions(handoff_rows=100)) == want and len(want) >= 10
    monkeypatch.undo()
    monkeypatch.setattr(mine, "MOST_BROADCAST", 5)  # more nodes than are sent: those that fit in a task go there
    assert found(MineOptions(handoff_rows=200)) == want


def test_sub_rules_are_searched_in_blocks(spark):
    from leanrules.counting import bit_blocks
    from leanrules.mine import mine_masks
    from leanrules.model import MineOptions, Thresholds
    from leanrules.refine import refine_rules

    wtx = wide_weighted(spark, rows=300).cache()
    rules = mine_masks(wtx, 70, Thresholds(mincov=0.3, minimp=0.001), MineOptions(refine="none")).rules.select("s0", "s1", "pos", "neg")
    key = lambda df: sorted(map(str, df.select("s0", "s1", "improvement", "best_sub", "best_sub_conf").collect()))
    want = key(refine_rules(rules, wtx, 0.001))
    assert key(refine_rules(rules, wtx, 0.001, rows_in_task=0, blocks=bit_blocks(wtx, range(70)), ids=range(70))) == want and want


def test_runs_on_one_table_send_or_write_it_once(spark, monkeypatch):
    from leanrules import mine
    from leanrules.mine import mine_masks
    from leanrules.model import MineOptions, Thresholds

    wtx = wide_weighted(spark, rows=300).cache()
    sent, written = [], []
    context, real, blocks = type(spark.sparkContext), type(spark.sparkContext).broadcast, mine.bit_blocks
    monkeypatch.setattr(context, "broadcast", lambda self, value: (sent.append(len(value)), real(self, value))[1])
    monkeypatch.setattr(mine, "bit_blocks", lambda *a: (written.append(a), blocks(*a))[1])
    for conf in (0.3, 0.15):
        thr = Thresholds(mincov=0.05, minconf=conf, minimp=0.001, max_len=2)  # most items are frequent, so the masks are not projected
        small = sorted(map(str, mine_masks(wtx, 70, thr).rules.collect()))
        if conf == 0.15:
            assert sent.count(4) == 1 and small  # four columns, for subtrees and sub-rules of both runs
    monkeypatch.undo()
    monkeypatch.setattr(mine, "bit_blocks", lambda *a: (written.append(a), blocks(*a))[1])
    for conf in (0.3, 0.15):
        got = mine_masks(wtx, 70, Thresholds(mincov=0.05, minconf=conf, minimp=0.001, max_len=2), MineOptions(handoff_rows=100)).rules
    assert len(written) == 1 and sorted(map(str, got.collect())) == small
