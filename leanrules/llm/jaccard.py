"""Exact n-gram Jaccard join of whole texts, in four steps.

1. A text's set: 64-bit hashes of its distinct n-word shingles, sorted. Linked sets differ in at most k elements, where k
   depends on their sizes alone. Sizes are banded; within a band the hash range is cut into more than k parts, so linked sets agree on
   some part as a whole. Each set gives a key for each part (and for the band below, if a partner may lie there): no linked pair is missed, and a key stands for several shingles.
2. The sets that share a key are a tile, or, where many, several tiles of neighbouring size bands and chunks. In a tile hashed bitmaps bound the overlap from above by bit
   counts. Pairs that pass connect candidate groups. Equal sets are one node here.
3. Each candidate group is a tile of sorted arrays, or several as before, in which pairs that pass the bitmaps once more get an exact intersection. In both steps pairs already
   connected are skipped, so a group of copies gives a tree of links, not all pairs.
4. Components of the links.

Defined results: a null text, or one without words, has the empty set and is linked with nothing; fewer than n words are one shingle; repeated rows are linked;
a null id takes part, but is no component's name unless nothing else is there.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sub_batches, stored
from .components import connected_components

U = np.uint64
BAND = 1.5  # of sizes, for the keys


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    return x ^ (x >> U(32))


class WordHashes(dict):
    """Hash of each word seen; emptied when full."""

    def __init__(self, most: int = 200_000):
        super().__init__()
        self.most = most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


class Shingler:
    """Sorted distinct shingle hashes of a UTF-8 text; A-Z count as a-z."""

    def __init__(self, n: int):
        self.n, self.hashes = n, WordHashes()

    def __call__(self, text: bytes | None) -> np.ndarray:
        words = (text or b"").lower().split()
        if not words:
            return np.empty(0, U)
        if len(words) < self.n:
            return mixed(np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=len(words))], U))
        h = np.fromiter(map(self.hashes.__getitem__, words), U, len(words))
        n = len(h) - self.n + 1
        out = h[:n].copy()
        for k in range(1, self.n):
            out *= U(0x9E3779B97F4A7C15)
            out += h[k : n + k]
        return np.unique(mixed(out))


def _plan(band: int, num: int, den: int) -> tuple[int, int]:
    """Of a band's smaller sets: parts, and the most elements in which a set of the band and a linked set of it or the next band differ."""
    most = math.ceil(BAND ** (band + 1)) - 1  # the band's largest size
    k = math.floor((most + most * den / num) * (den - num) / (den + num) + 1e-9)
    empty = (k + 1) * math.exp(-math.ceil(BAND**band) / (k + 1))
    return k + 1 + (math.ceil(empty + 4 * math.sqrt(empty)) if k else 0), k


def size_band(n: int) -> int:
    b = int(math.log(n) / math.log(BAND))
    while math.ceil(BAND ** (b + 1)) <= n:
        b += 1
    while math.ceil(BAND**b) > n:
        b -= 1
    return b


def part_keys(s: np.ndarray, num: int, den: int, plans: dict) -> list[np.ndarray]:
    """The keys under which a set is looked up."""
    n, band, out = len(s), size_band(len(s)), []
    lowest = size_band(max(1, -(-n * num // den)))  # of the smallest set that may be linked
    for b in range(lowest, band + 1):
        if b not in plans:
            m, k = _plan(b, num, den)
            plans[b] = m, k, np.array([(i << 64) // m for i in range(m)], U), mixed(np.arange(m, dtype=U) + U(b << 32) + U(1 << 62))
        m, k, starts, names = plans[b]
        at = np.searchsorted(s, starts)
        full = np.diff(at, append=n) > 0
        sums = np.zeros(m, U)
        sums[full] = np.add.reduceat(mixed(s + U(0x632BE59BD9B4E019)), at[full])
        # m - k parts at least are equal in linked sets: unless so many are empty here, a part that is not empty is among them
        use = np.ones(m, bool) if m - int(full.sum()) >= m - k else full
        out.append(mixed(sums[use] + names[use]))
    return out


def bitmap(s: np.ndarray, bits: int) -> np.ndarray:
    row = np.zeros(bits, bool)
    row[((s >> U(8)) % U(bits)).astype(np.int64)] = True
    return np.packbits(row, bitorder="little")


def bitmap_bits(n: int) -> int:
    """A power of two, 2 to 4 bits for each element, 64 at least."""
    return max(64, 1 << (2 * n - 1).bit_length())


def _passing(size: np.ndarray, maps: np.ndarray, num: int, den: int, side: np.ndarray | None, check) -> list[tuple[int, int]]:  # noqa: ANN001
    """For sets in order of size, with bitmaps of one width: pairs within the sizes' ratio whose bit counts allow the overlap and that check accepts, until all are connected."""
    root = np.arange(len(size))
    out = []
    reach = np.searchsorted(size, size * den / num + 1e-9, "right")
    for r in range(len(size)):
        near = np.arange(r + 1, reach[r])
        near = near[root[near] != root[r]]
        if side is not None:
            near = near[side[near] != side[r]]
        for at in range(0, len(near), 4096):
            part = near[at : at + 4096]
            part = part[root[part] != root[r]]
            least = -(-(num * (size[part] + size[r])) // (num + den))  # overlap that a link needs
            over_r = size[r] - np.bitwise_count(maps[r] & ~maps[part]).sum(1, dtype=np.int64)
            part, least = part[over_r >= least], least[over_r >= least]
            over_p = size[part] - np.bitwise_count(maps[part] & ~maps[r]).sum(1, dtype=np.int64)
            part, least = part[over_p >= least], least[over_p >= least]
            for p, need in zip(part.tolist(), least.tolist(), strict=True):
                if root[p] != root[r] and check(r, p, need):
                    out.append((r, p))
                    root[root == root[p]] = root[r]
    return out


def joined_bitmaps(size: list[int], maps: list[bytes], num: int, den: int, half: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Pairs that connect the sets as all pairs do whose bitmaps allow a link. Wide bitmaps are folded to the narrowest."""
    order = np.argsort(size, kind="stable")
    width = min(map(len, maps))
    flat = np.stack([np.bitwise_or.reduce(np.frombuffer(maps[i], np.uint8).reshape(-1, width), 0) for i in order]).view(U)
    side = None if half is None else np.asarray(half)[order]
    return [(int(order[a]), int(order[b])) for a, b in _passing(np.array(size)[order], flat, num, den, side, lambda r, p, need: True)]


def joined_sets(sets: list[np.ndarray], num: int, den: int, half: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links that connect the sets as all links do. half: only pairs of different halves count."""
    order = np.argsort([len(s) for s in sets], kind="stable")
    size = np.array([len(sets[i]) for i in order])
    if len(size) < 2:
        return []
    side = None if half is None else np.asarray(half)[order]
    bits = min(1 << 13, 2 * bitmap_bits(int(np.percentile(size, 90))))
    maps = np.stack([bitmap(sets[i], bits) for i in order]).view(U)

    def linked(r: int, p: int, need: int) -> bool:
        a, b = sets[order[r]], sets[order[p]]
        spot = np.searchsorted(b, a)
        spot[spot == len(b)] = 0
        return int((b[spot] == a).sum()) >= need

    return [(int(order[a]), int(order[b])) for a, b in _passing(size, maps, num, den, side, linked)]


def shingle_sets(docs: DataFrame, id_col: str, text_col: str, n: int, num: int, den: int) -> DataFrame:
    """(id, n, s1, s2, keys, bits) of each row."""
    schema = pa.schema([("id", pa.int64()), ("n", pa.int64()), ("s1", pa.int64()), ("s2", pa.int64()), ("keys", pa.list_(pa.int64())), ("bits", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, plans = Shingler(n), {}
        for batch in sub_batches(batches):
            count, name, ends, flat, maps = [], [], [0], [np.empty(0, U)], []
            for t in batch.column(1):
                s = sets(t.as_py())
                count.append(len(s))
                name.append(xxhash.xxh3_128_digest(s.tobytes()))
                own = part_keys(s, num, den, plans) if len(s) else []
                flat += own
                maps.append(bitmap(s, bitmap_bits(len(s))).tobytes() if len(s) else None)
                ends.append(ends[-1] + sum(map(len, own)))
            halves = np.frombuffer(b"".join(name), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(count, pa.int64()), pa.array(halves[:, 0]), pa.array(halves[:, 1]), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(flat).view(np.int64))), pa.array(maps, pa.binary())], schema=schema)

    return docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string").cast("binary")).mapInArrow(run, "id bigint, n bigint, s1 bigint, s2 bigint, keys array<bigint>, bits binary")


def _tiled(nodes: DataFrame, group: str, num: int, den: int, tile: int) -> DataFrame:
    """Adds tiles, (tile, half) of each node: its whole group, or for a group of more than `tile` weight its size band and chunk with each neighbouring one.

    Sets that may be linked are in the same or neighbouring bands. half is null where all pairs of a tile count, else the side that a node stands on.
    """
    if "component" != group:
        nodes = nodes.withColumnRenamed(group, "component")
    total = nodes.groupBy("component").agg(F.sum("weight").alias("total"))
    band = F.floor(F.log(F.col("n").cast("double")) / F.lit(math.log(den / num) * 1.000001)).cast("int")
    banded = nodes.join(total, "component").withColumn("band", F.when(F.col("total") > tile, band))
    chunks = banded.where("band is not null").groupBy("component", "band").agg(F.ceil(F.sum("weight") / F.lit(tile / 2)).cast("int").alias("chunks"))
    chunks = chunks.select("component", "band", "chunks")
    near = lambda by, name: chunks.select(F.col("component").alias(f"c{name}"), (F.col("band") - by).alias(f"b{name}"), F.col("chunks").alias(name))
    for by, name in ((0, "here"), (1, "above"), (-1, "below")):
        side = near(by, name)
        banded = banded.join(side, (banded.component == side[f"c{name}"]) & (banded.band == side[f"b{name}"]), "left").drop(f"c{name}", f"b{name}")
    chunk = F.pmod("s2", F.col("here")).cast("int")
    pair = lambda low, i, high, j, half: F.struct(F.concat_ws("/", F.col("component").cast("string"), low.cast("string"), i.cast("string"), high.cast("string"), j.cast("string")).alias("tile"), half.cast("int").alias("half"))
    b, one = F.col("band"), F.lit(1)
    upto = lambda count: F.when(count > 0, F.sequence(F.lit(0), F.greatest(count, one) - 1)).otherwise(F.array().cast("array<int>"))
    here, above, below = (F.coalesce(F.col(c), F.lit(0)) for c in ("here", "above", "below"))
    tiles = F.concat(
        F.transform(upto(here), lambda j: pair(b, F.least(j, chunk), b, F.greatest(j, chunk), F.when(j != chunk, (chunk > j).cast("int")))),
        F.transform(upto(above), lambda j: pair(b, chunk, b + 1, j, F.lit(0))),
        F.transform(upto(below), lambda j: pair(b - 1, j, b, chunk, F.lit(1))),
    )
    whole = F.array(F.struct(F.col("component").cast("string").alias("tile"), F.lit(None).cast("int").alias("half")))
    return banded.withColumn("tiles", F.when(F.col("band").isNull(), whole).otherwise(tiles))


def _candidates(tiled: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b) by first fingerprints: pairs that connect the sets of each tile as far as their bitmaps allow links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rows = None, []

        def pairs() -> pa.RecordBatch:
            got = joined_bitmaps([r[2] for r in rows], [r[3] for r in rows], num, den, None if rows[0][1] is None else np.array([r[1] for r in rows]))
            return pa.RecordBatch.from_arrays([pa.array([rows[a][0] for a, _ in got], pa.int64()), pa.array([rows[b][0] for _, b in got], pa.int64())], names=["a", "b"])

        for batch in sub_batches(batches, 1024):
            for at, name, half, n, bits in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if at != now:
                    if len(rows) > 1:
                        yield pairs()
                    now, rows = at, []
                rows.append((name, half, n, bits))
        if len(rows) > 1:
            yield pairs()

    dealt = tiled.select("tile", "s1", "half", "n", "bits").repartition("tile").sortWithinPartitions("tile", "s1")
    return dealt.mapInArrow(run, "a bigint, b bigint").distinct()


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n: int = 3, num: int = 90, den: int = 100, tile: int = 4_000_000, broadcast_rows: int = 200_000) -> DataFrame:
    """(id_col, n_shingles, component_id) for every row: links are den * |intersection| >= num * |union|.

    tile: most shingles of a group that are held in one task. broadcast_rows: ids are broadcast only after a count within it.
    """
    sets = stored(shingle_sets(docs, id_col, text_col, n, num, den), "jaccard-sets")
    keyed = sets.where("n > 0").select("s1", F.explode("keys").alias("key"))
    # only whether a key has different sets is asked for here, so 48 bits of the fingerprints will do
    part = F.shiftright("s1", 16)
    shared = stored(keyed.groupBy("key").agg(F.min(part).alias("lo"), F.max(part).alias("hi")).where("lo < hi").select("key"), "jaccard-keys")
    n_shared = shared.count()
    if n_shared <= 10 * broadcast_rows:  # some at a time, so that what every task holds stays small
        turns = max(1, -(-2 * n_shared // (5 * broadcast_rows)))
        mine = lambda df, k: df.where(F.pmod("key", F.lit(turns)) == k)
        parts = [stored(mine(keyed, k).join(F.broadcast(mine(shared, k)), "key").distinct(), "jaccard-members") for k in range(turns)]
        members = reduce(DataFrame.union, parts)
    else:
        members = stored(keyed.join(shared, "key").distinct(), "jaccard-members")
    # copies share most of their keys: of keys with the same sets behind them one is enough
    alike = members.groupBy("key").agg(F.bit_xor(F.xxhash64("s1")).alias("x"), F.bit_xor(F.xxhash64("s1", F.lit(1))).alias("y"), F.count("*").alias("sets")).where("sets > 1")
    kept = stored(alike.groupBy("x", "y", "sets").agg(F.min("key").alias("key")).select("key"), "jaccard-kept")
    members = stored(members.join(F.broadcast(kept) if kept.count() <= 5 * broadcast_rows else kept, "key", "left_semi"), "jaccard-members")
    own = sets.join(members.select("s1").distinct(), "s1", "left_semi").groupBy("s1").agg(F.first("n").alias("n"), F.first("s2").alias("s2"), F.first("bits").alias("bits"))
    own = stored(own, "jaccard-bitmaps")
    sized = members.join(own.select("s1", "n", "s2"), "s1").withColumn("weight", F.col("n") / 8)
    tiled = _tiled(sized, "key", num, den, tile).select("s1", F.explode("tiles").alias("t")).select("s1", "t.tile", "t.half").join(own.select("s1", "n", "bits"), "s1")
    groups = connected_components(stored(_candidates(tiled, num, den), "jaccard-candidates"))
    named = sets.where("n > 0").select("id", "n", "s1", "s2")
    nodes = stored(named.join(groups, named.s1 == groups.node).groupBy("component", "s1", "s2", "n").agg(F.min("id").alias("id")), "jaccard-nodes")
    links = _links(docs, nodes, id_col, text_col, n, num, den, tile, broadcast_rows)
    parts = connected_components(links)
    key = F.concat(F.hex("s1"), F.lit("-"), F.hex("s2"))
    own = named.select("id", key.alias("key"))
    least = own.groupBy("key").agg(F.min("id").alias("id"))
    least = least.join(parts, least.key == parts.node, "left").select("key", "id", F.coalesce("component", "key").alias("part"))
    best = least.groupBy("part").agg(F.min("id").alias("component_id"))
    best = least.join(best, "part").select(F.col("key").alias("of"), "component_id")
    rows = sets.select("id", "n", F.when(F.col("n") > 0, key).alias("key"))
    out = rows.join(best, rows.key == best.of, "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("id")).alias("component_id"))


def _links(docs: DataFrame, nodes: DataFrame, id_col: str, text_col: str, n: int, num: int, den: int, tile: int, broadcast_rows: int) -> DataFrame:
    """Verified links (a, b) between distinct sets, named by their fingerprints."""
    placed = _tiled(nodes.withColumn("weight", F.col("n")), "component", num, den, tile).select("id", "s1", "s2", "tiles")
    placed = stored(placed, "jaccard-tiles")
    if placed.count() <= broadcast_rows:
        placed = F.broadcast(placed)
    texts = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc"), F.col(f"`{text_col}`").cast("string").cast("binary").alias("body"))
    found = texts.join(placed, F.expr("doc <=> id")).select("body", "s1", "s2", "tiles")

    def shingled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = Shingler(n)
        for batch in sub_batches(batches, 256):
            body = [sets(t.as_py()).tobytes() for t in batch.column(0)]
            same = [xxhash.xxh3_128_digest(x) == a.to_bytes(8, "little", signed=True) + c.to_bytes(8, "little", signed=True) for x, a, c in zip(body, batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(body, pa.binary()), *batch.columns[1:]], names=batch.schema.names).filter(pa.array(same))

    def verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("a", pa.string()), ("b", pa.string())])
        now, names, sets, halves = None, [], [], []

        def links() -> pa.RecordBatch:
            pairs = joined_sets(sets, num, den, None if not halves or halves[0] is None else np.array(halves))
            return pa.RecordBatch.from_arrays([pa.array([names[i] for i, _ in pairs], pa.string()), pa.array([names[j] for _, j in pairs], pa.string())], schema=schema)

        for batch in sub_batches(batches, 1024):
            for at, half, name, body in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if at != now:
                    if len(sets) > 1:
                        yield links()
                    now, names, sets, halves = at, [], [], []
                if not names or names[-1] != name:
                    names.append(name)
                    sets.append(np.frombuffer(body, U))
                    halves.append(half)
        if len(sets) > 1:
            yield links()

    sized = found.mapInArrow(shingled, "body binary, s1 bigint, s2 bigint, tiles array<struct<tile:string,half:int>>")
    dealt = sized.select(F.explode("tiles").alias("t"), F.concat(F.hex("s1"), F.lit("-"), F.hex("s2")).alias("name"), "body").select("t.tile", "t.half", "name", "body")
    dealt = dealt.repartition("tile").sortWithinPartitions("tile", "name")
    return stored(dealt.mapInArrow(verified, "a string, b string"), "jaccard-links")
