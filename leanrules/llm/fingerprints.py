"""Improbable-feature digests of whole texts.

Every window of WINDOW bytes has a Shannon entropy; how often each entropy occurs over the whole corpus ranks the windows, rarest
first. A window is a feature if it is the (leftmost) rarest of at least POPULAR of the runs of SPAN windows that hold it. Features go, in order,
into Bloom filters of BITS bits, a new one after MOST features; the chain is the fingerprint. Two chains are compared filter by filter: the shared bits beyond those that chance gives,
over the most that there could be; each filter of the shorter chain counts with its best partner.

Entropies come from sliding counts: what a byte adds or takes away depends on how often it stands in the 31 bytes before or behind it, and
those counts are sums of shifted comparisons over many texts at once.

Defined results: a null text counts as empty; an empty text has an empty fingerprint, which is unlike any other and like itself (1); a text shorter than a
window is one feature; equal texts have equal fingerprints under the same ranks; repeated rows and equal ids follow each other in the order of a text hash; null ids come last.
"""

from __future__ import annotations

import base64
import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sub_batches
from .jaccard import mixed

WINDOW, SPAN, POPULAR, BITS, MOST, HASHES = 32, 32, 8, 2048, 160, 5
BINS = 1000
_ONE = 1 << 16
_F = np.array([round(c * np.log2(c) * _ONE) if c else 0 for c in range(WINDOW + 1)], np.int64)
_G = np.diff(_F).astype(np.int32)  # what the next equal byte adds
_TOP = int(_F[WINDOW])
CHUNK = 96_000


def _laid(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The texts one after another, with fillers around each that equal nothing near, and where each begins."""
    filler = np.arange(256, 256 + 2 * WINDOW, dtype=np.uint16)
    parts, at, n = [filler], [], len(filler)
    for t in texts:
        at.append(n)
        parts += [np.frombuffer(t, np.uint8).astype(np.uint16), filler]
        n += len(t) + len(filler)
    return np.concatenate(parts), np.array(at, np.int64)


def entropy_bins(x: np.ndarray) -> np.ndarray:
    """For each place, the entropy of the window that begins there, as 0 to BINS."""
    n = len(x)
    before, behind = np.zeros(n, np.uint8), np.ones(n, np.uint8)
    for lag in range(1, WINDOW):
        if lag >= n:
            break
        same = (x[lag:] == x[:-lag]).view(np.uint8)
        before[lag:] += same
        behind[:-lag] += same
    come, gone = np.cumsum(_G[before]), np.cumsum(_G[behind - 1])
    if n < WINDOW:
        return np.empty(0, np.int32)
    total = come[WINDOW - 1 :].copy()
    total[1:] -= gone[: n - WINDOW]
    return ((_TOP - total) * BINS // _TOP).astype(np.int32)


def chunks(texts: list[bytes]) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about CHUNK bytes."""
    first, size = 0, 0
    for k, t in enumerate(texts):
        size += len(t) + 2 * WINDOW
        if size >= CHUNK:
            yield first, k + 1
            first, size = k + 1, 0
    if first < len(texts):
        yield first, len(texts)


def entropy_counts(texts: list[bytes]) -> np.ndarray:
    """How many windows have each entropy."""
    out = np.zeros(BINS + 1, np.int64)
    for a, z in chunks(texts):
        x, _ = _laid(texts[a:z])
        bins = entropy_bins(x)
        inside = _inside(x)
        out += np.bincount(bins[inside], minlength=BINS + 1)
    return out


def _inside(x: np.ndarray) -> np.ndarray:
    """Where a window holds no filler."""
    fill = np.cumsum(x > 255)
    n = len(x) - WINDOW + 1
    if n <= 0:
        return np.zeros(0, bool)
    return fill[WINDOW - 1 :] - np.concatenate([[0], fill[: n - 1]]) == 0


def rarity(counts: np.ndarray) -> np.ndarray:
    """Rank of each entropy, 0 for the rarest. Windows of one repeated byte say nothing and come last."""
    rank = np.empty(BINS + 1, np.int32)
    rank[np.lexsort((np.arange(BINS + 1), counts))] = np.arange(BINS + 1)
    rank[0] = BINS + 1
    return rank


def features(texts: list[bytes], rank: np.ndarray) -> list[np.ndarray]:
    """64-bit hashes of each text's features, in order, each once."""
    out: list[np.ndarray] = []
    for a, z in chunks(texts):
        x, at = _laid(texts[a:z])
        ends = np.append(at[1:], len(x))
        spots = np.empty(0, np.int64)
        if len(x) >= WINDOW:
            inside = _inside(x)
            n = len(inside)
            key = np.full(n + SPAN - 1, (BINS + 2) << 32, np.int64)
            key[:n] = np.where(inside, rank[entropy_bins(x)], BINS + 2).astype(np.int64) << 32
            key += np.arange(len(key))
            low, width = key, 1
            while width < SPAN:
                low = np.minimum(low[:-width], low[width:])
                width *= 2
            best = low[low < (BINS + 2) << 32] & 0xFFFFFFFF
            spots = np.flatnonzero(np.bincount(best, minlength=n) >= POPULAR)
            # a text of few windows has none that is the rarest so often
        where = np.searchsorted(spots, at)
        until = np.searchsorted(spots, ends)
        body = x.astype(np.uint8)
        hashes = np.zeros(len(spots), np.uint64)
        if len(spots):
            rows = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(body, WINDOW)[spots]).view(np.uint64)
            for k in range(rows.shape[1]):
                hashes = mixed(hashes * np.uint64(0x9E3779B97F4A7C15) + rows[:, k] + np.uint64(k + 1))
        for t, i, j in zip(texts[a:z], where.tolist(), until.tolist(), strict=True):
            own = hashes[i:j]
            if len(own):
                _, first = np.unique(own, return_index=True)
                out.append(own[np.sort(first)])
            elif t:
                out.append(np.frombuffer(hashlib.sha256(t).digest()[:8], np.uint64))
            else:
                out.append(own)
    return out


def filters(feature: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The chain: its filters (rows of bytes) and how many features each holds."""
    n = -(-len(feature) // MOST)
    bits = np.zeros((n, BITS), bool)
    row = np.arange(len(feature)) // MOST
    for k in range(HASHES):
        bits[row, ((feature >> np.uint64(11 * k)) % np.uint64(BITS)).astype(np.int64)] = True
    return np.packbits(bits, axis=1), np.bincount(row, minlength=n) if n else np.zeros(0, np.int64)


def likeness(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], cut: float = 0.1) -> float:
    """0 to 1. cut: how far above chance, as a share of what is possible, an overlap must be to count."""
    if not len(a[0]) or not len(b[0]):
        return float(len(a[0]) == len(b[0]))
    if len(a[0]) > len(b[0]) or len(a[0]) == len(b[0]) and a[1].sum() > b[1].sum():
        a, b = b, a
    fa, fb = a[0].view(np.uint64), b[0].view(np.uint64)
    na, nb = np.bitwise_count(fa).sum(1, dtype=np.int64), np.bitwise_count(fb).sum(1, dtype=np.int64)
    best = np.zeros(len(fa))
    for r in range(len(fa)):
        both = np.bitwise_count(fa[r] & fb).sum(1, dtype=np.int64)
        chance, most = na[r] * nb / BITS, np.minimum(na[r], nb)
        floor = chance + cut * (most - chance)
        best[r] = np.where(both > floor, (both - floor) / np.maximum(most - floor, 1e-9), 0).max()
    return float(min(1.0, (best * a[1]).sum() / a[1].sum()))


def written(chain: tuple[np.ndarray, np.ndarray]) -> str:
    return ";".join(f"{n}:{base64.b64encode(f.tobytes()).decode()}" for f, n in zip(chain[0], chain[1].tolist(), strict=True))


def corpus_ranks(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """Ranks of the entropies over all windows of all texts: each task sends one row of counts, which are added up in the JVM."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(BINS + 1, np.int64)
        for batch in sub_batches(batches):
            total += entropy_counts([t.as_py() or b"" for t in batch.column(0)])
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(total[used], pa.int64())], names=["bin", "n"])

    rows = docs.select(F.col(f"`{text_col}`").cast("string").cast("binary")).mapInArrow(run, "bin int, n bigint").groupBy("bin").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(BINS + 1, np.int64)
    for r in rows:
        counts[r.bin] = r.n
    return rarity(counts)


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rows_per_bucket: int = 4_000, most_buckets: int = 4_096) -> DataFrame:
    """id_col, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every row.

    The next document is the one before in id order, so rows are dealt into id ranges, and the first row of each range is also sent to the range that ends before it. One shuffle; a range streams through its task.
    """
    spark = docs.sparkSession
    rank = corpus_ranks(docs, text_col)
    body = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), body.alias("text"))
    count = rows.count()
    buckets = max(1, min(most_buckets, -(-count // rows_per_bucket)))
    cuts = rows.agg(F.percentile_approx("id", F.array(*[F.lit(k / buckets) for k in range(1, buckets)]), F.lit(20 * buckets))).first()[0] if buckets > 1 else None
    cuts = sorted(set(cuts or []))
    step = 64
    coarse, fine = cuts[step - 1 :: step], [cuts[k : k + step] for k in range(0, len(cuts), step)] or [[]]
    literal = lambda v, kind: F.from_json(F.lit(json.dumps(v)), kind)
    below = lambda a: F.size(F.filter(a, lambda c: c < F.col("id")))
    part = below(literal(coarse, "array<bigint>"))
    bucket = F.when(F.col("id").isNull(), -1).otherwise(part * step + below(F.coalesce(F.get(literal(fine, "array<array<bigint>>"), part), F.array().cast("array<bigint>"))))
    keyed = rows.withColumn("h", F.xxhash64("text")).withColumn("b", bucket.cast("int"))
    heads = sorted(keyed.groupBy("b").agg(F.max(F.struct("id", "h")).alias("head")).collect(), key=lambda r: -r.b)
    # the first row of each range goes to the range before it, the very first to the last
    sent = [{"of": r.b, "head_id": r.head.id, "head_h": r.head.h, "to": heads[k - 1].b} for k, r in enumerate(heads)]
    table = spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(sent)), "array<struct<of:int,head_id:bigint,head_h:bigint,to:int>>")).alias("r")).select("r.*")
    twice = F.expr("id <=> head_id and h = head_h")
    seen = lambda b, extra: F.struct(b.alias("b"), F.lit(extra).alias("extra"))
    dealt = keyed.join(F.broadcast(table), keyed.b == table["of"]).select("id", "text", "h", F.explode(F.when(twice, F.array(seen(F.col("b"), False), seen(F.col("to"), True))).otherwise(F.array(seen(F.col("b"), False)))).alias("at"))
    dealt = dealt.select("at.b", "at.extra", "id", "h", "text").repartition("b").sortWithinPartitions("b", "extra", F.desc_nulls_last("id"), F.desc("h"))
    schema = pa.schema([(id_col, pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # the last row of its own range so far: (b, id, text, chain)
        for batch in sub_batches(batches, 256):
            own = list(zip(*(batch.column(k).to_pylist() for k in (0, 1, 2, 4)), strict=True))
            chain = [filters(f) for f in features([t.encode() for *_, t in own], rank)]
            pairs = []
            for (b, extra, i, t), c in zip(own, chain, strict=True):
                if held and held[0] == b:
                    pairs.append((held, t, c))
                    held = None
                if not extra:
                    held = (b, i, t, c)
            edits = [t[: len(t) - len(t) // 2] + other[: len(t) // 2] for (_, _, t, _), other, _ in pairs]
            raw = [e.encode() for e in edits]
            edited = [filters(f) for f in features(raw, rank)]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([h[1] for h, _, _ in pairs], pa.int64()),
                    pa.array([len(h[2]) for h, _, _ in pairs], pa.int64()),
                    pa.array([hashlib.sha256(e).hexdigest() for e in raw], pa.string()),
                    pa.array([written(h[3]) for h, _, _ in pairs], pa.string()),
                    pa.array([written(e) for e in edited], pa.string()),
                    pa.array([likeness(h[3], e) for (h, _, _), e in zip(pairs, edited, strict=True)], pa.float64()),
                    pa.array([likeness(h[3], c) for h, _, c in pairs], pa.float64()),
                ],
                schema=schema,
            )

    kinds = f"`{id_col}` bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return dealt.mapInArrow(run, kinds)
