"""Mixing sources to target weights by a minimum-cost flow.

Documents are aggregated by membership pattern (the set of sources they belong to). Each pattern can send its words to
any of its sources, once at no cost and again at a cost that rises with each repetition; each source takes up to its target. The flow
that fills the targets at least cost says how many words of each pattern every source gets. Documents of a pattern are then put in a seeded order and taken along it,
once round for each repetition, until the pattern's words are reached.

Defined results: a null or empty text has size 0 and is never taken; a null source is a source of its own, last in order; repeated rows are documents of their own; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stored, word_count


def capped_targets(sizes: Sequence[int], weights: Sequence[float], total: float, most: float) -> list[float]:
    """Shares of total by weight, none above most times its size; what is cut off goes to the others by weight."""
    out = [0.0] * len(sizes)
    left, order = float(total), sorted(range(len(sizes)), key=lambda i: (most * sizes[i] / weights[i], i))
    weight = float(sum(weights))
    for n, i in enumerate(order):
        if left * weights[i] / weight <= most * sizes[i] and weight > 0:  # so are all that follow
            for j in order[n:]:
                out[j] = left * weights[j] / weight
            break
        out[i] = float(most * sizes[i])
        left -= out[i]
        weight -= weights[i]
    return out


def least_cost_flow(supplies: Sequence[int], members: Sequence[Sequence[int]], targets: Sequence[int], costs: Sequence[float]) -> dict[tuple[int, int], int]:
    """Words from pattern p to source s, by successive shortest paths.

    Pattern p offers supplies[p] words at each of costs, which do not fall; source s takes targets[s].
    """
    n, m = len(supplies), len(targets)
    first, last = n + m, n + m + 1
    to: list[int] = []
    room: list[int] = []
    cost: list[float] = []
    at: list[list[int]] = [[] for _ in range(n + m + 2)]

    def edge(a: int, b: int, c: int, w: float) -> None:
        for x, y, r, k in ((a, b, c, w), (b, a, 0, -w)):
            at[x].append(len(to))
            to.append(y)
            room.append(r)
            cost.append(k)

    for p, s in enumerate(supplies):
        for k in costs:
            edge(first, p, int(s), float(k))
    between = {}
    for p, own in enumerate(members):
        for s in own:
            between[p, s] = len(to)
            edge(p, n + s, int(supplies[p]) * len(costs), 0.0)
    for s, t in enumerate(targets):
        edge(n + s, last, int(t), 0.0)
    price = [0.0] * len(at)
    while True:
        far: list[float] = [float("inf")] * len(at)
        via = [-1] * len(at)
        far[first], todo = 0.0, [(0.0, first)]
        while todo:
            d, x = heapq.heappop(todo)
            if d > far[x]:
                continue
            for e in at[x]:
                y, now = to[e], d + cost[e] + price[x] - price[to[e]]
                if room[e] > 0 and now < far[y] - 1e-12:
                    far[y], via[y] = now, e
                    heapq.heappush(todo, (now, y))
        if via[last] < 0:
            return {k: room[e ^ 1] for k, e in between.items() if room[e ^ 1]}
        price = [p + min(d, far[last]) for p, d in zip(price, far, strict=True)]
        path, x = [], last
        while x != first:
            path.append(via[x])
            x = to[via[x] ^ 1]
        most = min(room[e] for e in path)
        for e in path:
            room[e] -= most
            room[e ^ 1] += most


def mix_sources(
    docs: DataFrame, members: Column, id_col: str = "doc_id", text_col: str = "text", weights: Sequence[float] = (5, 2, 1), share: float = 1.5, repeat_costs: Sequence[float] = (0, 1), words_per_bin: int = 2_000_000, max_patterns: int = 100_000, seed: str = "mix", keep: Sequence[str] = ()
) -> DataFrame:
    """Takes documents so that each source's words come near its target.

    members: array of the sources a document belongs to. Sources in code point order, null last, get the weights in turn. The targets share
    `share` times all words; no document is taken more than len(repeat_costs) times, and no target exceeds as many times its source's words.
    Returns id_col, size, members, sources_of (the source each copy goes to), taken (words), and the columns in keep; sources' figures are in `.targets`, see `mix_targets`.
    Patterns are few (they are checked against max_patterns); all else stays distributed, and a pattern's order is cut into bins by its seeded hash, so no task holds more than a bin.
    """
    return _mix(docs, members, id_col, text_col, weights, share, repeat_costs, words_per_bin, max_patterns, seed, keep)[0]


def _mix(docs, members, id_col, text_col, weights, share, repeat_costs, words_per_bin, max_patterns, seed, keep):  # noqa: ANN001, ANN202
    spark, times = docs.sparkSession, len(repeat_costs)
    size = word_count(F.col(f"`{text_col}`").cast("string"))
    body = F.md5(F.concat_ws("\x01", F.lit(seed), F.col(f"`{id_col}`").cast("string")))
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), size.alias("size"), F.array_sort(F.array_distinct(F.coalesce(members, F.array().cast("array<string>")))).alias("members"), body.alias("turn"), *[F.col(f"`{c}`").alias(f"keep_{k}") for k, c in enumerate(keep)])
    rows = stored(rows, "mix-sizes")
    patterns = rows.groupBy("members").agg(F.sum("size").alias("size")).limit(max_patterns + 1).collect()
    if len(patterns) > max_patterns:
        raise ValueError(f"more than {max_patterns} membership patterns")
    patterns.sort(key=lambda r: [(x is None, x or "") for x in r.members])
    sources = sorted({x for r in patterns for x in r.members}, key=lambda x: (x is None, x or ""))
    where = {x: k for k, x in enumerate(sources)}
    sizes = [0] * len(sources)
    for r in patterns:
        for x in r.members:
            sizes[where[x]] += r.size
    targets = capped_targets(sizes, [weights[k % len(weights)] for k in range(len(sources))], share * sum(r.size for r in patterns), times)
    flow = least_cost_flow([r.size for r in patterns], [[where[x] for x in r.members] for r in patterns], [round(t) for t in targets], repeat_costs)
    plan = []
    for p, r in enumerate(patterns):
        ends, at = [], 0
        for s in (where[x] for x in r.members):
            at += flow.get((p, s), 0)
            ends.append({"source": sources[s], "upto": at})
        plan.append({"pattern": p, "members": list(r.members), "words": r.size, "bins": max(1, -(-r.size // words_per_bin)), "ends": ends})
    kind = "array<struct<pattern:int,members:array<string>,words:bigint,bins:int,ends:array<struct<source:string,upto:bigint>>>>"
    table = spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(plan)), kind)).alias("r")).select("r.pattern", F.col("r.members").alias("of"), "r.words", "r.bins", "r.ends")
    placed = rows.join(F.broadcast(table) if len(plan) <= 10_000 else table, F.expr("members <=> of")).drop("of")
    placed = placed.withColumn("bin", F.floor(F.conv(F.substring("turn", 1, 8), 16, 10).cast("long") * F.col("bins") / F.lit(2**32)).cast("int"))
    bins = placed.groupBy("pattern", "bin").agg(F.sum("size").alias("in_bin"))
    bins = bins.select("pattern", "bin", F.coalesce(F.sum("in_bin").over(Window.partitionBy("pattern").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    along = Window.partitionBy("pattern", "bin").orderBy("turn", "id", "size").rowsBetween(Window.unboundedPreceding, 0)
    placed = placed.join(bins, ["pattern", "bin"]).withColumn("middle", F.col("before") + F.sum("size").over(along) - F.col("size") / 2)
    copies = F.transform(F.sequence(F.lit(0), F.lit(times - 1)), lambda k: F.get(F.filter("ends", lambda e: k * F.col("words") + F.col("middle") < e["upto"]), F.lit(0))["source"])
    taken = F.size(F.filter(F.sequence(F.lit(0), F.lit(times - 1)), lambda k: k * F.col("words") + F.col("middle") < F.coalesce(F.get("ends", F.size("ends") - 1)["upto"], F.lit(0))))
    taken = F.when(F.col("size") == 0, 0).otherwise(taken)
    out = placed.select(F.col("id").alias(id_col), "size", "members", F.slice(copies, F.lit(1), taken).alias("sources_of"), (taken * F.col("size")).cast("long").alias("taken"), *[F.col(f"keep_{k}").alias(c) for k, c in enumerate(keep)])
    return out, [{"source": x, "source_size": sizes[k], "target": targets[k]} for x, k in where.items()]


def mix_single_sources(docs: DataFrame, source_col: str = "source", id_col: str = "doc_id", **options) -> DataFrame:  # noqa: ANN003
    """Where every document has one source: id_col, size, source_size, target, taken, and the columns in options['keep']."""
    names = {"id_col": id_col, "text_col": "text", "weights": (5, 2, 1), "share": 1.5, "repeat_costs": (0, 1), "words_per_bin": 2_000_000, "max_patterns": 100_000, "seed": "mix", "keep": ()} | options
    out, targets = _mix(docs, F.array(F.col(f"`{source_col}`").cast("string")), **names)
    kind = "array<struct<source:string,source_size:bigint,target:double>>"
    table = docs.sparkSession.range(1).select(F.explode(F.from_json(F.lit(json.dumps(targets)), kind)).alias("r")).select(F.col("r.source").alias("of"), "r.source_size", "r.target")
    joined = out.join(F.broadcast(table) if len(targets) <= 10_000 else table, F.expr("members[0] <=> of"))
    return joined.select(id_col, "size", "source_size", "target", "taken", *names["keep"])
