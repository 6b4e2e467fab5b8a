"""Search nodes as rows, and what happens to a level of them. All of it is narrow but for `attach` and the peers' joins.

A node: s0.. (stem), level, pos, neg, z, beta, lneg (neg count of stem and all items: its own when counted, its parent's else), exts: the items that may be
added, each with pos and neg of stem and item (of parent's stem and item while uncounted) and lost = the stem's (parent's stem's) neg without the item.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bounds as B
from .counting import LONG
from .model import SLACK, MineOptions, Resolved, item_array, with_item, word_count, words

EXT = "array<struct<item:int,pos:bigint,neg:bigint,lost:bigint>>"


def total_lost(exts: Column) -> Column:
    return F.aggregate(exts, F.lit(0).cast("bigint"), lambda a, e: a + e["lost"])


def ratio(pos: Column, neg: Column) -> Column:
    return F.when(pos + neg > 0, pos / (pos + neg))


def seed_root(spark, items: list[tuple[int, int, int]], r: Resolved, n_words: int) -> DataFrame:  # noqa: ANN001
    """The empty stem with all items, uncounted. items: (item, pos, neg)."""
    exts = F.array(*[F.struct(F.lit(i).alias("item"), F.lit(None).cast("bigint").alias("pos"), F.lit(None).cast("bigint").alias("neg"), F.lit(None).cast("bigint").alias("lost")) for i, _, _ in items]).cast(EXT)
    return spark.range(1).select(*[F.lit(0).cast("bigint").alias(s) for s in words("s", n_words)], F.lit(0).alias("level"), F.lit(r.npos).cast("bigint").alias("pos"), F.lit(r.n - r.npos).cast("bigint").alias("neg"), F.lit(r.base).alias("z"), F.lit(None).cast("bigint").alias("beta"), F.lit(0).cast("bigint").alias("lneg"), exts.alias("exts"))


def probes(nodes: DataFrame) -> DataFrame:
    """What a counting strategy needs to know of the nodes."""
    n = word_count(nodes, "s")
    s = [F.col(c) for c in words("s", n)]
    items = F.transform("exts", lambda e: e["item"])
    one = lambda k: F.aggregate(items, s[k], lambda a, i: F.when(F.floor(i / 62) == k, a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(i, F.lit(62)).cast("int")))).otherwise(a))
    return nodes.select(*words("s", n), items.alias("items"), *[one(k).alias(f"l{k}") for k in range(n)])


def attach(nodes: DataFrame, counts: DataFrame) -> DataFrame:
    """Counts become the nodes' own; probe sets without a row are zeros."""
    n = word_count(nodes, "s")
    s = words("s", n)
    got = counts.groupBy(*s).agg(F.map_from_entries(F.collect_list(F.struct("item", F.struct("pos", "neg")))).alias("found"))
    none = F.struct(F.lit(0).cast("bigint").alias("pos"), F.lit(0).cast("bigint").alias("neg"))
    of = lambda i: F.coalesce(F.try_element_at(F.col("found"), i), none)
    exts = F.transform("exts", lambda e: F.struct(e["item"].alias("item"), of(e["item"])["pos"].alias("pos"), of(e["item"])["neg"].alias("neg"), (F.col("neg") - of(e["item"])["neg"]).alias("lost")))
    return nodes.join(got, s, "left").withColumn("exts", exts.cast(EXT)).withColumn("lneg", of(F.lit(LONG))["neg"]).drop("found")


def _worthy(pos: Column, neg: Column, z: Column, r: Resolved) -> Column:
    """Frequent, confident, and better than all tree ancestors by the margin."""
    return (pos >= r.minsup) & (ratio(pos, neg) >= r.minconf - SLACK) & (ratio(pos, neg) - z >= r.imp - SLACK)


def let(value: Column, body) -> Column:  # noqa: ANN001
    """body(value) with value worked out once: a lambda's argument is not written out again wherever it is used."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


STATE = f"struct<exts:{EXT},found:{EXT},reason:string>"


def _fixpoint(nodes: DataFrame, rounds: int, y_of, dead_of, taken_of, r: Resolved, opts: MineOptions) -> DataFrame:  # noqa: ANN001
    """Tests the node, then drops dead items, for some rounds; all of it is one expression over the node's own row."""
    p, z, beta = F.col("pos"), F.col("z"), F.col("beta")
    start = F.struct(F.col("exts"), F.array().cast(EXT).alias("found"), F.lit(None).cast("string").alias("reason")).cast(STATE)

    def step(acc: Column, _: Column) -> Column:
        def with_sum(v: Column) -> Column:
            def with_y(x: Column) -> Column:
                reason = F.coalesce(acc["reason"], B.dead_reason(p, x["y"], z, beta, r, opts.use_bounds))
                split = F.transform(acc["exts"], lambda e: F.struct(e.alias("ext"), F.coalesce(dead_of(e, x["y"], v["lost"]), F.lit(False)).alias("dead")))
                return let(
                    F.struct(split.alias("split"), reason.alias("reason")),
                    lambda t: F.struct(
                        F.transform(F.filter(t["split"], lambda e: ~e["dead"]), lambda e: e["ext"]).alias("exts"),
                        F.when(t["reason"].isNull(), F.concat(acc["found"], F.transform(F.filter(t["split"], lambda e: e["dead"] & taken_of(e["ext"])), lambda e: e["ext"]))).otherwise(acc["found"]).alias("found"),
                        t["reason"].alias("reason"),
                    ).cast(STATE),
                )

            return let(F.struct(y_of(v["lost"]).alias("y")), with_y)

        changed = let(F.struct(total_lost(acc["exts"]).alias("lost")), with_sum)
        return F.when(acc["reason"].isNotNull(), acc).otherwise(changed)

    end = F.aggregate(F.sequence(F.lit(1), F.lit(max(1, rounds))), start, step)
    out = nodes.withColumn("state", end)
    return out.withColumns({"exts": F.col("state.exts"), "found": F.col("state.found"), "reason": F.col("state.reason")}).drop("state")


def prune_counted(nodes: DataFrame, r: Resolved, opts: MineOptions) -> DataFrame:
    """Adds `reason` (null: alive) and `found` (items whose rules were taken as the items were dropped); drops items of live nodes, for some rounds."""
    q, z, beta = F.col("neg"), F.col("z"), F.col("beta")

    def dead(e: Column, y: Column, lost: Column) -> Column:
        own = F.greatest(y, B.y_from_losses(e["neg"], lost - e["lost"]))
        return B.is_dead(e["pos"], own, B.next_z(z, ratio(e["pos"], e["neg"])), B.next_beta(beta, e["lost"]), r, opts.use_bounds)

    return _fixpoint(nodes, opts.prune_rounds, lambda lost: B.y_counted(q, lost, F.col("lneg")), dead, lambda e: F.coalesce(_worthy(e["pos"], e["neg"], z, r), F.lit(False)), r, opts)


def prune_uncounted(nodes: DataFrame, r: Resolved, opts: MineOptions) -> DataFrame:
    """The same before counting, with what the parents' counts tell. No rule is lost with an item: these bounds cover stem and item too."""
    if not opts.prune_uncounted:
        return nodes.withColumn("reason", F.lit(None).cast("string"))
    p, q, z, beta = F.col("pos"), F.col("neg"), F.col("z"), F.col("beta")
    dead = lambda e, y, lost: B.is_dead(F.least(p, e["pos"]), y, z, beta, r, opts.use_bounds)
    return _fixpoint(nodes, opts.prune_rounds, lambda lost: B.y_uncounted(q, lost, F.col("lneg")), dead, lambda e: F.lit(False), r, opts).drop("found")


ORDERS = {
    "loss_desc": lambda e: (-e["lost"]).cast("double"),
    "lexical": lambda e: F.lit(0.0),
    "support": lambda e: (e["pos"] + e["neg"]).cast("double"),
    "support_desc": lambda e: -(e["pos"] + e["neg"]).cast("double"),
    "rule_support": lambda e: e["pos"].cast("double"),
    "rule_support_desc": lambda e: -e["pos"].cast("double"),
    "confidence": lambda e: F.coalesce(ratio(e["pos"], e["neg"]), F.lit(0.0)),
    "confidence_desc": lambda e: -F.coalesce(ratio(e["pos"], e["neg"]), F.lit(0.0)),
}


def order_exts(exts: Column, policy) -> Column:  # noqa: ANN001
    """Items in the order in which children are made; ties by item. policy: a name, or a function of an item's struct."""
    key = ORDERS[policy] if isinstance(policy, str) else policy
    keyed = F.array_sort(F.transform(exts, lambda e: F.struct(key(e).alias("k"), e["item"].alias("item"), e.alias("e"))))
    return F.transform(keyed, lambda x: x["e"])


def expand(nodes: DataFrame, policy) -> DataFrame:  # noqa: ANN001
    """A child for each item, with the items behind it in the order; z0 is the best confidence among its proper tree ancestors."""
    n = word_count(nodes, "s")
    s = [F.col(c) for c in words("s", n)]
    ordered = nodes.withColumn("exts", order_exts(F.col("exts"), policy))
    one = ordered.select(*words("s", n), "level", "z", "beta", "lneg", "exts", F.posexplode("exts").alias("at", "e"))
    return one.select(
        *[c.alias(f"s{k}") for k, c in enumerate(with_item(s, F.col("e.item")))],
        (F.col("level") + 1).alias("level"),
        F.col("e.pos").alias("pos"),
        F.col("e.neg").alias("neg"),
        B.next_z(F.col("z"), ratio(F.col("e.pos"), F.col("e.neg"))).alias("z"),
        B.next_beta(F.col("beta"), F.col("e.lost")).alias("beta"),
        "lneg",
        F.slice("exts", F.col("at") + 2, F.greatest(F.size("exts"), F.lit(1))).alias("exts"),
        F.col("z").alias("z0"),
    )


def emit_heads(children: DataFrame, r: Resolved) -> DataFrame:
    """Children's stems as rules (s0.., pos, neg, z0): frequent, confident, better than their tree ancestors."""
    n = word_count(children, "s")
    return children.where(_worthy(F.col("pos"), F.col("neg"), F.col("z0"), r)).select(*words("s", n), "pos", "neg", "z0")


def emit_found(pruned: DataFrame) -> DataFrame:
    """Rules of items that were dropped from counted nodes."""
    n = word_count(pruned, "s")
    s = [F.col(c) for c in words("s", n)]
    x = pruned.where("size(found) > 0").select(*words("s", n), "z", F.explode("found").alias("e"))
    return x.select(*[c.alias(f"s{k}") for k, c in enumerate(with_item(s, F.col("e.item")))], F.col("e.pos").alias("pos"), F.col("e.neg").alias("neg"), F.col("z").alias("z0"))


def _leave_one_out(children: DataFrame, n: int, items: list[int]) -> DataFrame:
    s = [F.col(c) for c in words("s", n)]
    each = children.select(*words("s", n), F.explode(item_array(s, items)).alias("u"))
    less = lambda k: F.when(F.floor(F.col("u") / 62) == k, s[k].bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("u", F.lit(62)).cast("int"))))).otherwise(s[k])
    return each.select(*words("s", n), "u", *[less(k).alias(f"t{k}") for k in range(n)])


def tighten_from_peers(children: DataFrame, counted: DataFrame, items: list[int]) -> DataFrame:
    """Smaller beta and larger z from all counted stems that a child's stem contains with one item less; one equi-join on those stems."""
    n = word_count(children, "s")
    t = words("t", n)
    peers = counted.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), t, strict=True)], F.col("neg").alias("peer_neg"), ratio(F.col("pos"), F.col("neg")).alias("peer_conf"), F.col("z").alias("peer_z"))
    own = children.select(*words("s", n), F.col("neg").alias("own_neg"))
    got = _leave_one_out(children, n, items).join(peers, t).join(own, words("s", n))
    best = got.groupBy(*words("s", n)).agg(F.max(F.greatest("peer_conf", "peer_z")).alias("peer_z"), F.min(F.col("peer_neg") - F.col("own_neg")).alias("peer_beta"))
    out = children.join(best, words("s", n), "left")
    return out.withColumn("z", F.greatest("z", "peer_z")).withColumn("z0", F.greatest("z0", "peer_z")).withColumn("beta", F.least("beta", "peer_beta")).drop("peer_z", "peer_beta")


def peer_support_prune(children: DataFrame, counted: DataFrame, items: list[int], r: Resolved) -> DataFrame:
    """Drops an item where some counted stem within the child's stem is infrequent together with it."""
    n = word_count(children, "s")
    t = words("t", n)
    peers = counted.select(*[F.col(a).alias(b) for a, b in zip(words("s", n), t, strict=True)], F.transform(F.filter("exts", lambda e: e["pos"] < r.minsup), lambda e: e["item"]).alias("rare"))
    got = _leave_one_out(children, n, items).join(peers, t).groupBy(*words("s", n)).agg(F.array_distinct(F.flatten(F.collect_list("rare"))).alias("rare"))
    out = children.join(got, words("s", n), "left")
    return out.withColumn("exts", F.when(F.col("rare").isNotNull(), F.filter("exts", lambda e: ~F.array_contains("rare", e["item"]))).otherwise(F.col("exts"))).drop("rare")


