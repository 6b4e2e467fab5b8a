"""A quality classifier by positive-unlabelled learning.

Trusted positives are the rows labelled good; everything else of the corpus is unlabelled. The non-negative unbiased risk
pi * E_p[l(f)] + max(0, E_u[l(-f)] - pi * E_p[l(-f)]) is minimised with the logistic loss, where the class prior pi is estimated from the two samples alone: where a
first score is high there are next to no bad rows, so the share of unlabelled rows there over that of positives is pi. Features are counts and ratios of a whole text.

Fitting uses two bounded samples (`most_positive`, `most_unlabelled`, drawn by a hash of the id); every row is scored with whole texts.
Defined results: a null text counts as empty; an empty text has all-zero counts and gets that point's score; without positives or unlabelled rows every score is the prior 0.5.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored, sub_batches

_CLASS = np.full(256, 9, np.int64)  # 9: bytes of characters beyond ASCII
_CLASS[:128] = 7  # other ASCII
for _k, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n\r", b".,;:'\"?-()", b"!", b"", b"#$%&*@^~<>|\\/=+_`[]{}")):
    _CLASS[list(_chars)] = _k

FEATURES = ("words", "upper", "digits", "lines", "stops", "shouts", "controls", "symbols", "beyond", "word_size", "long_words", "distinct_words", "distinct_lines", "repeated_lines", "marked_words", "upper_words", "bare_words", "top_word", "ended_lines")


def features(text: bytes) -> list[float]:
    """Of a UTF-8 text, in the order of FEATURES; each is between 0 and about 1 but the first, a logarithm."""
    words, lines = text.split(), [x for x in text.split(b"\n") if x.strip()]
    n, size, m = max(1, len(words)), max(1, len(text)), max(1, len(lines))
    c = np.bincount(_CLASS[np.frombuffer(text, np.uint8)], minlength=10) / size
    kinds: dict[bytes, int] = {}
    for w in words:
        kinds[w] = kinds.get(w, 0) + 1
    marked = upper = bare = long = 0
    for w, k in kinds.items():
        if w[-2:] in _ENDS or w[-1:] in b"!|":
            marked += k
        if w.isupper() and len(w) > 1:
            upper += k
        if not w[:1].isalnum() and w[0] < 128:
            bare += k
        if len(w) > 18:
            long += k
    own: dict[bytes, int] = {}
    for x in lines:
        own[x] = own.get(x, 0) + 1
    return [np.log1p(len(words)) / 10, c[1], c[2], c[4], c[5], c[6], c[7], c[8], c[9], min(1.0, sum(map(len, words)) / n / 20), long / n, len(kinds) / n, len(own) / m, sum(k for k in own.values() if k > 1) / m, marked / n, upper / n, bare / n, max(kinds.values(), default=0) / n, sum(x.rstrip()[-1:] in b".?!:\"" for x in lines) / m]


_ENDS = frozenset(bytes([x, x]) for x in b"!#$%&*@^~+=?|")


def expanded(x: np.ndarray) -> np.ndarray:
    """Features, their square roots, and whether they are zero: a linear model over these bends where the features do."""
    return np.hstack([x, np.sqrt(np.abs(x)), (x[:, 1:] > 1e-9).astype(float), x[:, 11:12] * x[:, :1], x[:, 11:12] ** 2, x[:, 12:13] * x[:, 14:15]])


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float
    prior: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        return np.clip((expanded(x) - self.mean) / self.scale, -6, 6) @ self.weights + self.bias

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -30, 30)))


def _fit(p: np.ndarray, u: np.ndarray, prior: float, steps: int, decay: float, rate: float = 0.03) -> tuple[np.ndarray, float]:
    """Adam on the non-negative risk; where its bracket is negative, the step goes against it."""
    w, b = np.zeros(p.shape[1]), 0.0
    first, second = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    for t in range(1, steps + 1):
        fp, fu = p @ w + b, u @ w + b
        bracket = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
        gp, gu = -prior * sigmoid(-fp) / len(p), np.zeros(len(u))
        against_p, against_u = -prior * sigmoid(fp) / len(p), sigmoid(fu) / len(u)
        if bracket >= 0:
            gp, gu = gp + against_p, against_u
        else:
            gp, gu = -against_p, -against_u
        g = np.append(p.T @ gp + u.T @ gu + decay * w, gp.sum() + gu.sum())
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g * g
        move = rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-9)
        w, b = w - move[:-1], b - move[-1]
    return w, b


def estimated_prior(p: np.ndarray, u: np.ndarray) -> float:
    """Least share of unlabelled over positive rows above a score, for scores that hold a fair part of the positives."""
    cuts = np.quantile(p, np.linspace(0.1, 0.6, 26))
    ratios = [(u >= c).mean() / max((p >= c).mean(), 1e-9) for c in cuts]
    return float(np.clip(np.median(ratios), 0.05, 0.98))


def fit_pu(positive: np.ndarray, unlabelled: np.ndarray, steps: int = 1500, decay: float = 1e-4) -> Model:
    both = np.vstack([expanded(positive), expanded(unlabelled)])
    mean, scale = both.mean(0), both.std(0) + 1e-6
    p, u = (np.clip((expanded(x) - mean) / scale, -6, 6) for x in (positive, unlabelled))
    w, b = _fit(p, u, 0.5, 300, 1e-3)
    prior = estimated_prior(p @ w + b, u @ w + b)
    w, b = _fit(p, u, prior, steps, decay)
    return Model(mean, scale, w, b, prior)


def text_features(docs: DataFrame, id_col: str, text_col: str, row: Column) -> DataFrame:
    """(id, row, x): one pass over whole texts."""
    schema = pa.schema([("id", pa.int64()), ("row", pa.int64()), ("x", pa.list_(pa.float32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sub_batches(batches):
            x = np.array([features(t.as_py() or b"") for t in batch.column(1)], np.float32).reshape(-1)
            ends = np.arange(batch.num_rows + 1, dtype=np.int32) * len(FEATURES)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.ListArray.from_arrays(pa.array(ends), pa.array(x))], schema=schema)

    return docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string").cast("binary"), row.cast("long").alias("row")).mapInArrow(run, "id bigint, row bigint, x array<float>")


def quality_scores(
    docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", least: float = 0.7, most_positive: int = 8_000, most_unlabelled: int = 16_000, folds: int = 4, held: int = 2, steps: int = 1000, seed: int = 5, row_col: str | None = None
) -> DataFrame:
    """(id_col, held_out, score, predicted) of every row, and row_col, a number that names the row, if given; `predicted` is score >= least.

    Only rows outside the held-out fold (crc32 of the id as text, modulo folds) are learnt from: those labelled 1 are the positives, those that `labels` does not name are the unlabelled.
    """
    x = stored(text_features(docs, id_col, text_col, F.lit(0) if row_col is None else F.col(f"`{row_col}`")), "quality-features")
    fold = F.pmod(F.crc32(F.coalesce(F.col("id").cast("string"), F.lit("")).cast("binary")), F.lit(folds))
    named = labels.select(F.col(f"`{id_col}`").cast("long").alias("of"), F.col(f"`{label_col}`").cast("int").alias("y")).groupBy("of").agg(F.max("y").alias("y"), F.count("*").alias("named"))
    learnt = x.where(fold != held).join(named, x.id == named.of, "left")
    turn = F.xxhash64("id", F.lit(seed))
    good, other = F.col("y") == 1, F.col("named").isNull()
    n = learnt.agg(F.count_if(good).alias("p"), F.count_if(other).alias("u")).first()

    def draw(which: Column, most: int, there: int) -> np.ndarray:
        # a first cut by the hash leaves few more than asked for, so that tasks send the driver no more than that
        some = (turn / F.lit(2.0**64) + 0.5) < 2.0 * most / max(there, 1)
        return np.array([r.x for r in learnt.where(which & some).orderBy(turn, "id").limit(most).select("x").collect()], float)

    p, u = draw(good, most_positive, n.p), draw(other, most_unlabelled, n.u)
    model = fit_pu(p, u, steps) if len(p) and len(u) else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.column(2).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(FEATURES)).astype(float)
            score = model.score(rows) if model else np.full(len(rows), 0.5)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score)], names=["id", "row", "score"])

    scored = x.mapInArrow(run, "id bigint, row bigint, score double")
    return scored.select(F.col("id").alias(id_col), (fold == held).alias("held_out"), "score", (F.col("score") >= least).cast("int").alias("predicted"), *([] if row_col is None else [F.col("row").alias(row_col)]))
