"""Nearest neighbours by randomly rotated one-bit codes.

A vector is normalised, rotated by one random orthogonal matrix, and kept as the signs of its components: D bits,
packed, and one correction scalar, the inner product of the sign vector with the rotated one. For a query the inner product with the sign
vector, divided by the scalar, estimates the cosine without bias; its error stays within eps * sqrt((1 - c^2) / c^2 / (D - 1)) with a probability that
eps sets. A vector is looked up exactly only if the estimate plus this bound reaches the best k so far, so codes decide what is reranked.

Queries and vectors are dealt in blocks: every vector block meets every query block once, and each meeting returns its k best.
Defined results: vectors that are null, zero, of another length than most, or that hold null or non-finite components take no part; equal scores go to the smaller id; repeated ids count each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored


def rotation(dim: int, seed: int) -> np.ndarray:
    """A random orthogonal matrix."""
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def one_bit_codes(unit: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Packed signs of the rotated rows, and for each the inner product of its sign vector (of length 1) with it."""
    turned = unit @ turn
    return np.packbits(turned > 0, axis=1), np.abs(turned).sum(1) / np.sqrt(unit.shape[1])


def estimates(queries: np.ndarray, codes: np.ndarray, scalar: np.ndarray) -> np.ndarray:
    """Estimated cosines of rotated unit queries with coded vectors, from the bits: <q, signs> = 2 * (sum of q where set) - sum of q."""
    dim = queries.shape[1]
    bits = np.unpackbits(codes, axis=1, count=dim).astype(np.float32)
    q = queries.astype(np.float32)
    return (2 * (q @ bits.T) - q.sum(1, keepdims=True)) / (np.float32(np.sqrt(dim)) * scalar.astype(np.float32))


def cosines(q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Of one vector with rows, in double precision, each row by itself so that equal vectors score alike."""
    return (v * q).sum(1) / (np.sqrt((v * v).sum(1)) * np.sqrt((q * q).sum()))


def block_best(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, v: np.ndarray, k: int, turn: np.ndarray, eps: float) -> tuple[list[int], list[int], list[float], int]:
    """The k nearest of a block of vectors for each of a block of queries, and how many exact cosines that took."""
    out_q, out_v, out_s, exact = [], [], [], 0
    unit = v / np.sqrt((v * v).sum(1, keepdims=True))
    codes, scalar = one_bit_codes(unit, turn)
    slack = eps * np.sqrt(np.maximum(1 - scalar**2, 0) / scalar**2 / max(1, v.shape[1] - 1))
    uq = (q / np.sqrt((q * q).sum(1, keepdims=True))) @ turn
    for at in range(0, len(q), 64):
        upper = estimates(uq[at : at + 64], codes, scalar) + slack.astype(np.float32)
        for row, top in enumerate(upper, at):
            other = ids != q_ids[row]
            best_s, best_v = np.empty(0), np.empty(0, np.int64)
            order = np.argsort(-top, kind="stable")
            order = order[other[order]]
            for part in (order[: 8 * k], order[8 * k :]):
                if len(best_s) >= k:
                    part = part[top[part] >= best_s[k - 1] - 1e-6]
                if len(part):
                    exact += len(part)
                    s, i = np.append(best_s, cosines(q[row], v[part])), np.append(best_v, ids[part])
                    first = np.lexsort((i, -s))[:k]
                    best_s, best_v = s[first], i[first]
            out_q += [int(q_ids[row])] * len(best_s)
            out_v += best_v.tolist()
            out_s += best_s.tolist()
    return out_q, out_v, out_s, exact


def nearest(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5, every: int = 50, block: int = 20_000, query_block: int = 2_000, eps: float = 3.5, seed: int = 11) -> DataFrame:
    """(query_id, rank, id_col, score): for each row whose id is divisible by `every`, its k nearest other rows by cosine.

    No task holds more than about a block of vectors and a block of queries; blocks are hashed by id and their numbers follow the counts.
    """
    raw = F.col(f"`{vector_col}`").cast("array<double>")
    whole = vectors.select(F.col(f"`{id_col}`").cast("long").alias("id"), raw.alias("v")).where(F.col("id").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("v", lambda x: x != 0))
    clean = stored(whole, "vectors")
    sizes = clean.groupBy(F.size("v").alias("dim")).agg(F.count("*").alias("n"), F.count_if(F.expr(f"id % {int(every)} = 0")).alias("q")).orderBy(F.desc("n"), "dim").limit(1).collect()
    dim, n, asked = (sizes[0].dim, sizes[0].n, sizes[0].q) if sizes else (1, 0, 0)
    clean = clean.where(F.size("v") == dim)
    blocks, q_blocks = max(1, -(-n // block)), max(1, -(-asked // query_block))
    spread = lambda count, salt: F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(count)).cast("int")
    rows = clean.select(F.lit(False).alias("asks"), "id", "v", spread(blocks, 1).alias("b"), F.explode(F.sequence(F.lit(0), F.lit(q_blocks - 1))).alias("qb"))
    asks = clean.where(F.expr(f"id % {int(every)} = 0")).select(F.lit(True).alias("asks"), "id", "v", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("b"), spread(q_blocks, 2).alias("qb"))
    turn = rotation(dim, seed)
    schema = pa.schema([("query_id", pa.int64()), ("id", pa.int64()), ("score", pa.float64())])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, ([], [], [], [])

        def found() -> pa.RecordBatch:
            asks, ids = np.concatenate(held[0]), np.concatenate(held[1])
            v = np.concatenate(held[2])
            q, i, s, _ = block_best(ids[asks], v[asks], ids[~asks], v[~asks], k, turn, eps) if (~asks).any() and asks.any() else ([], [], [], 0)
            return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(i, pa.int64()), pa.array(s, pa.float64())], schema=schema)

        for batch in batches:
            cell = batch.column(3).to_numpy().astype(np.int64) << 32 | batch.column(4).to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(cell)) + 1).tolist(), len(cell)]
            for a, z in zip(cuts, cuts[1:], strict=False):
                if a == z:
                    continue
                if cell[a] != now:
                    if held[0]:
                        yield found()
                    now, held = cell[a], ([], [], [], [])
                part = batch.slice(a, z - a)
                held[0].append(part.column(0).to_numpy(zero_copy_only=False).astype(bool))
                held[1].append(part.column(1).to_numpy())
                held[2].append(part.column(2).flatten().to_numpy().reshape(-1, dim).astype(np.float64))
        if held[0]:
            yield found()

    dealt = asks.select("asks", "id", "v", "b", "qb").union(rows).repartition("b", "qb").sortWithinPartitions("b", "qb")
    best = dealt.mapInArrow(meet, "query_id bigint, id bigint, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), F.col("id").alias(id_col), "score")
