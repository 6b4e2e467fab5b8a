"""Ways to count a level of nodes in one pass over the masks; all give the same counts.

Every strategy takes wtx(w0.., w_pos, w_neg) and nodes(s0.., items array<int>, l0.. = stem and items) and returns
(s0.., item, pos, neg): a row for each item that some row with the stem has, and item -1 for rows that have stem and all items.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .local import Bitmaps, bitmaps_of
from .model import BITS, bit, contains, stored, word_count, words

LONG = -1
#: Most sets that are sent to every task; their number is checked first.
MOST_BROADCAST = 200_000


def _cols(df: DataFrame, prefix: str, n: int) -> list[Column]:
    return [df[c] for c in words(prefix, n)]


def highest_item(n: int, prefix: str = "s") -> Column:
    """Of a set's mask words, -1 for the empty set."""
    top = F.lit(-1)
    for k, c in enumerate(words(prefix, n)):  # the last word that is not zero decides
        top = F.when(F.col(c) != 0, F.length(F.bin(c)) - 1 + k * BITS).otherwise(top)
    return top


def beside(wtx: DataFrame, sets: DataFrame, prefix: str = "s", known: int | None = None, most: int = MOST_BROADCAST) -> DataFrame:
    """Each row beside the sets that it contains. sets: written or cheap, as they are counted here unless their number is known.

    Few sets are broadcast and tested beside every row, in generated code. Beyond `most`, rows are dealt to sets by an equi-join on the set's highest item; adaptive joins split
    items that are in most rows.
    """
    n = word_count(wtx)
    if (sets.count() if known is None else known) <= most:
        return wtx.join(F.broadcast(sets), contains(_cols(wtx, "w", n), _cols(sets, prefix, n)))
    keyed = sets.withColumn("top", highest_item(n, prefix))
    used = keyed.select("top").distinct()  # one row an item at most
    own = F.filter(F.sequence(F.lit(0), F.lit(n * BITS - 1)), lambda i: bit([F.col(c) for c in words("w", n)], i))
    dealt = wtx.withColumn("top", F.explode(F.concat(F.array(F.lit(-1)), own))).join(F.broadcast(used), "top", "left_semi")
    return dealt.join(keyed, "top").where(contains([F.col(c) for c in words("w", n)], [F.col(c) for c in words(prefix, n)])).drop("top")


def count_bitmask(wtx: DataFrame, nodes: DataFrame, known: int | None = None, most: int = MOST_BROADCAST) -> DataFrame:
    """Nodes beside every mask: a nested loop over word tests that stays in generated code, then one row for each item present."""
    n = word_count(wtx)
    hits = beside(wtx, nodes, known=known, most=most)
    w, l = [F.col(c) for c in words("w", n)], [F.col(c) for c in words("l", n)]
    present = F.concat(F.filter("items", lambda i: bit(w, i)), F.when(contains(w, l), F.array(F.lit(LONG))).otherwise(F.array().cast("array<int>")))
    return hits.select(*words("s", n), F.explode(present).alias("item"), "w_pos", "w_neg").groupBy(*words("s", n), "item").agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))


def count_wide(wtx: DataFrame, nodes: DataFrame, all_items: Sequence[int], known: int | None = None) -> DataFrame:
    """One aggregate row for each node with a pair of sums for each live item; no rows are multiplied."""
    n = word_count(wtx)
    hits = beside(wtx, nodes, known=known)
    w, l = [F.col(c) for c in words("w", n)], [F.col(c) for c in words("l", n)]
    aggs = []
    for i in [*all_items, LONG]:
        has = contains(w, l) if i == LONG else w[i // BITS].bitwiseAND(F.lit(1 << (i % BITS)).cast("bigint")) != 0
        aggs += [F.sum(F.when(has, F.col("w_pos")).otherwise(0)).alias(f"p{i}"), F.sum(F.when(has, F.col("w_neg")).otherwise(0)).alias(f"n{i}")]
    got = hits.groupBy(*words("s", n)).agg(*aggs, F.first("items").alias("items"))
    pairs = F.array(*[F.struct(F.lit(i).alias("item"), F.col(f"p{i}").alias("pos"), F.col(f"n{i}").alias("neg")) for i in [*all_items, LONG]])
    return got.select(*words("s", n), "items", F.explode(pairs).alias("c")).where("(c.item = -1 or array_contains(items, c.item)) and c.pos + c.neg > 0").select(*words("s", n), "c.*")


def count_per_candidate(wtx: DataFrame, nodes: DataFrame) -> DataFrame:
    """Every probe set is a key of its own and is tested by itself (the slower alternative, kept for comparison)."""
    n = word_count(wtx)
    s = [F.col(c) for c in words("s", n)]
    from .model import with_item

    single = nodes.select(*words("s", n), F.explode("items").alias("item"))
    probes = single.select(*words("s", n), "item", *[c.alias(f"t{k}") for k, c in enumerate(with_item(s, F.col("item")))])
    probes = probes.union(nodes.select(*words("s", n), F.lit(LONG).alias("item"), *words("l", n)))
    hits = beside(wtx, probes, "t")
    return hits.groupBy(*words("s", n), "item").agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))


def count_projected(wtx: DataFrame, nodes: DataFrame) -> DataFrame:
    """Rows are dealt to nodes by an equi-join on the stem's highest item, so neither side is broadcast and skewed items are split by adaptive joins."""
    return count_bitmask(wtx, nodes, most=-1)


def count_stem_trie(wtx: DataFrame, nodes: DataFrame) -> DataFrame:
    """Stems are matched item by item along their sorted prefixes: each step is an equi-join of (prefix, next item) with the items that a row still has."""
    from .model import with_item

    n = word_count(wtx)
    m = n * BITS
    every = F.sequence(F.lit(0), F.lit(m - 1))
    w, s = [F.col(c) for c in words("w", n)], [F.col(c) for c in words("s", n)]
    path = nodes.withColumn("path", F.filter(every, lambda i: bit(s, i)))
    depth = path.agg(F.max(F.size("path"))).first()[0] or 0
    prefixes = path.select(F.explode(F.transform(F.sequence(F.lit(0), F.size("path")), lambda k: F.slice("path", F.lit(1), k))).alias("prefix")).distinct()
    steps = prefixes.where(F.size("prefix") > 0).select(F.slice("prefix", F.lit(1), F.size("prefix") - 1).alias("before"), F.element_at("prefix", -1).alias("next"), F.size("prefix").alias("size"))
    rows = wtx.select(*words("w", n), "w_pos", "w_neg", F.array().cast("array<int>").alias("before"))
    found = rows
    for k in range(1, depth + 1):
        last = F.coalesce(F.element_at(F.concat(F.array(F.lit(-1)), "before"), -1), F.lit(-1))
        ahead = rows.select(*words("w", n), "w_pos", "w_neg", "before", F.explode(F.filter(every, lambda i: bit(w, i) & (i > last))).alias("next"))
        rows = ahead.join(steps.where(F.col("size") == k).drop("size"), ["before", "next"]).select(*words("w", n), "w_pos", "w_neg", F.concat("before", F.array("next")).alias("before"))
        found = found.union(rows)
    hits = found.join(path, found.before == path.path)
    l = [F.col(c) for c in words("l", n)]
    present = F.concat(F.filter("items", lambda i: bit(w, i)), F.when(contains(w, l), F.array(F.lit(LONG))).otherwise(F.array().cast("array<int>")))
    return hits.select(*words("s", n), F.explode(present).alias("item"), "w_pos", "w_neg").groupBy(*words("s", n), "item").agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))


def count_arrow(wtx: DataFrame, nodes: DataFrame, most: int = 50_000) -> DataFrame:
    """Blocks of rows against the nodes in numpy. The nodes are sent to the tasks, so their number is checked first."""
    n = word_count(wtx)
    level = nodes.select(*words("s", n), "items", *words("l", n)).limit(most + 1).collect()
    if len(level) > most:
        return count_projected(wtx, nodes)
    stems = np.array([r[:n] for r in level], np.int64).reshape(-1, n)
    longs = np.array([r[n + 1 :] for r in level], np.int64).reshape(-1, n)
    items = [list(r[n]) for r in level]
    schema = pa.schema([*((c, pa.int64()) for c in words("s", n)), ("item", pa.int32()), ("pos", pa.int64()), ("neg", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[int, int], list[int]] = {}
        for batch in batches:
            w = np.stack([batch.column(k).to_numpy() for k in range(n)], 1)
            weights = np.stack([batch.column(n).to_numpy(), batch.column(n + 1).to_numpy()], 1)
            for k, s in enumerate(stems):
                rows = np.flatnonzero(((w & s) == s).all(1))
                if not len(rows):
                    continue
                part, weight = w[rows], weights[rows]
                for i in items[k]:
                    got = weight[(part[:, i // BITS] >> (i % BITS)) & 1 == 1].sum(0)
                    if got.any():
                        acc = sums.setdefault((k, i), [0, 0])
                        acc[0] += int(got[0])
                        acc[1] += int(got[1])
                got = weight[((part & longs[k]) == longs[k]).all(1)].sum(0)
                if got.any():
                    acc = sums.setdefault((k, LONG), [0, 0])
                    acc[0] += int(got[0])
                    acc[1] += int(got[1])
        keys = list(sums)
        columns = [*(pa.array([int(stems[k][j]) for k, _ in keys], pa.int64()) for j in range(n)), pa.array([i for _, i in keys], pa.int32()), pa.array([sums[x][0] for x in keys], pa.int64()), pa.array([sums[x][1] for x in keys], pa.int64())]
        yield pa.RecordBatch.from_arrays(columns, schema=schema)

    kinds = ", ".join([*(f"{c} bigint" for c in words("s", n)), "item int, pos bigint, neg bigint"])
    return wtx.select(*words("w", n), "w_pos", "w_neg").mapInArrow(run, kinds).groupBy(*words("s", n), "item").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))


def sent_table(wtx: DataFrame) -> tuple[Broadcast, str]:
    """The columns of a table whose masks fit in a task (mask words, pos, neg), sent to the tasks once for all jobs and runs on it, and a name for them."""
    if "sent_table" not in wtx.__dict__:
        table = wtx.select(*words("w", word_count(wtx)), "w_pos", "w_neg").toArrow()
        wtx.__dict__["sent_table"] = wtx.sparkSession.sparkContext.broadcast([c.to_numpy() for c in table.columns]), uuid.uuid4().hex
    return wtx.__dict__["sent_table"]


def count_bitmaps(wtx: DataFrame, nodes: DataFrame, all_items: Sequence[int], known: int | None = None) -> DataFrame:
    """Nodes are dealt to tasks, each of which holds the whole table as a bitmap of rows for each item; for tables whose masks fit in a task."""
    n = word_count(wtx)
    (sent, key), ids = sent_table(wtx), list(all_items)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            rows = []
            for node in frame.itertuples(index=False):
                maps = bitmaps_of(key, sent.value, ids)
                own, exts = maps.every(), [int(i) for i in node[n]]
                for i in [k * BITS + b for k in range(n) for b in range(BITS) if node[k] >> b & 1]:
                    own = own & maps.of(i)
                sums, whole = maps.totals_with(own, exts)
                found = [*zip(exts, *sums.tolist(), strict=True), (LONG, *whole)]
                rows += [(*node[:n], i, p, q) for i, p, q in found if p + q]
            yield pd.DataFrame(rows, columns=[*words("s", n), "item", "pos", "neg"])

    kinds = ", ".join([*(f"{c} bigint" for c in words("s", n)), "item int, pos bigint, neg bigint"])
    dealt = nodes.select(*words("s", n), "items").repartition(max(1, min(nodes.count() if known is None else known, 4 * wtx.sparkSession.sparkContext.defaultParallelism)))
    return dealt.mapInPandas(run, kinds)


def bit_blocks(wtx: DataFrame, items: Sequence[int], rows: int = 1 << 19) -> DataFrame:
    """The masks as written blocks of about `rows` rows, each the bitmaps of `items` over its rows (`local.Bitmaps`): a bit a row and item while weights are 1, read again for each level."""
    n = word_count(wtx)
    kinds = pa.schema([("bits", pa.binary()), ("own", pa.binary()), ("starts", pa.list_(pa.int64())), ("pos", pa.list_(pa.int64())), ("neg", pa.list_(pa.int64()))])

    def block(held: list[list[np.ndarray]]) -> pa.RecordBatch:
        columns = [np.concatenate(c) for c in zip(*held, strict=True)]
        maps = Bitmaps(np.stack(columns[:n], 1), np.stack(columns[n:], 1), items)
        return pa.RecordBatch.from_arrays([pa.array([x], t.type) for x, t in zip((maps.bits.tobytes(), maps.own.tobytes(), maps.starts, *maps.values), kinds, strict=True)], schema=kinds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        for batch in batches:
            held.append([c.to_numpy() for c in batch.columns])
            if sum(len(h[0]) for h in held) >= rows:
                yield block(held)
                held = []
        if held:
            yield block(held)

    return stored(wtx.select(*words("w", n), "w_pos", "w_neg").mapInArrow(run, "bits binary, own binary, starts array<bigint>, pos array<bigint>, neg array<bigint>"), "blocks")


def count_blocks(blocks: DataFrame, nodes: DataFrame, all_items: Sequence[int], known: int | None = None, most: int = MOST_BROADCAST) -> DataFrame:
    """Every block of rows counts all nodes where it lies, and only counts are shuffled; more than `most` nodes go in portions, each sent to the tasks. blocks: of `all_items`."""
    n = word_count(nodes, "s")
    portions = max(1, -(-(nodes.count() if known is None else known) // most))
    if portions == 1:
        return _count_portion(blocks, nodes, all_items, n)
    at = F.pmod(F.xxhash64(*words("s", n)), F.lit(portions))
    out = _count_portion(blocks, nodes.where(at == 0), all_items, n)
    for k in range(1, portions):
        out = out.unionByName(_count_portion(blocks, nodes.where(at == k), all_items, n))
    return out


def _count_portion(blocks: DataFrame, nodes: DataFrame, all_items: Sequence[int], n: int) -> DataFrame:
    table = nodes.select(*words("s", n), "items").toArrow().combine_chunks()
    masks = np.stack([c.to_numpy() for c in table.columns[:n]], 1)
    lists = table.column(n).to_pylist()
    place = {i: k for k, i in enumerate(all_items)}
    stems = [tuple(place[i] for i in (k * BITS + b for k in range(n) for b in range(BITS)) if int(s[i // BITS]) >> (i % BITS) & 1) for s in masks]
    order = sorted(range(len(stems)), key=stems.__getitem__)  # nodes of one prefix stand together, so its rows are found once
    ends = np.cumsum([0, *map(len, lists)])
    sent = blocks.sparkSession.sparkContext.broadcast((masks, stems, order, ends, np.array([i for x in lists for i in x], np.int32)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        masks, stems, order, ends, items = sent.value
        sums, whole, some = np.zeros((2, len(items)), np.int64), np.zeros((2, len(stems)), np.int64), False
        for batch in batches:
            for bits, own, starts, pos, neg in zip(*batch.columns, strict=True):
                every, some = np.frombuffer(own.as_buffer(), np.uint64), True
                maps = Bitmaps.given(place, np.frombuffer(bits.as_buffer(), np.uint64).reshape(len(place), -1), every, starts.values.to_numpy(), np.stack([pos.values.to_numpy(), neg.values.to_numpy()]))
                path: list[tuple[int, np.ndarray]] = []
                for k in order:
                    stem, same = stems[k], 0
                    while same < min(len(path), len(stem)) and path[same][0] == stem[same]:
                        same += 1
                    del path[same:]
                    for j in stem[same:]:
                        path.append((j, (path[-1][1] if path else every) & maps.bits[j]))
                    got, long = maps.totals_with(path[-1][1] if path else every, items[ends[k] : ends[k + 1]].tolist())
                    sums[:, ends[k] : ends[k + 1]] += got
                    whole[:, k] += long
        if some:
            at = np.concatenate([np.repeat(np.arange(len(stems)), np.diff(ends)), np.arange(len(stems))])
            item, (p, q) = np.concatenate([items, np.full(len(stems), LONG, np.int32)]), np.concatenate([sums, whole], 1)
            kept = np.flatnonzero(p + q)
            yield pa.RecordBatch.from_arrays([*(pa.array(masks[at[kept], k]) for k in range(n)), pa.array(item[kept]), pa.array(p[kept]), pa.array(q[kept])], names=[*words("s", n), "item", "pos", "neg"])

    kinds = ", ".join([*(f"{c} bigint" for c in words("s", n)), "item int, pos bigint, neg bigint"])
    return blocks.mapInArrow(run, kinds).groupBy(*words("s", n), "item").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))


def count_level(wtx: DataFrame, nodes: DataFrame, strategy: str = "auto", node_count: int | None = None, all_items: Sequence[int] = (), most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """bitmaps: for tables that fit in a task; auto, bitmask: a broadcast of the nodes while their number is small, else an equi-join that deals rows to them."""
    if strategy in ("auto", "bitmask"):
        return count_bitmask(wtx, nodes, node_count, most_broadcast)
    if strategy == "wide":
        return count_wide(wtx, nodes, all_items, node_count)
    if strategy == "bitmaps":
        return count_bitmaps(wtx, nodes, all_items, node_count)
    if strategy == "projected":
        return count_projected(wtx, nodes)
    if strategy == "stem_trie":
        return count_stem_trie(wtx, nodes)
    if strategy == "arrow":
        return count_arrow(wtx, nodes)
    if strategy == "per_candidate":
        return count_per_candidate(wtx, nodes)
    raise ValueError(f"no counting strategy {strategy!r}")
