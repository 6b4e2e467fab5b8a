"""The depth-first miner of a subtree: the same bounds, over rows behind a small interface.

`ArrayRows` and `BitRows` are numpy arrays and bitmaps in a task, for the hybrid; `mine.TableRows` are written projections, for the depth-first traversal of a whole table.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence

import numpy as np

from .model import BITS, SLACK, AntiMonotone

Rule = tuple[tuple[int, ...], int, int, float]


def conf_cap(x: float, y: float) -> float:
    return x / (x + y) if x + y > 0 else 0.0


def imp_cap_direct(p: float, y: float, beta: float, minsup: float) -> float:
    if math.isinf(beta):
        return conf_cap(p, y)
    x = min(max(math.sqrt(y * y + y * beta), minsup), p)
    return x / (x + y) - x / (x + y + beta) if x > 0 and beta else 0.0


ORDERS: dict[str, Callable[[int, int, int, int], float]] = {
    "loss_desc": lambda p, q, lost, i: -lost,
    "lexical": lambda p, q, lost, i: 0,
    "support": lambda p, q, lost, i: p + q,
    "support_desc": lambda p, q, lost, i: -p - q,
    "rule_support": lambda p, q, lost, i: p,
    "rule_support_desc": lambda p, q, lost, i: -p,
    "confidence": lambda p, q, lost, i: conf_cap(p, q),
    "confidence_desc": lambda p, q, lost, i: -conf_cap(p, q),
}


def order_key(order) -> Callable[[int, int, int, int], float]:  # noqa: ANN001
    """A named order, or a user's: a function of an item's pos, neg, lost and item, by name, that uses arithmetic only, so that it works on numbers and Columns alike."""
    if callable(order):
        return lambda p, q, lost, i: order({"pos": p, "neg": q, "lost": lost, "item": i})
    return ORDERS[order]


class ArrayRows:
    """Rows that hold a stem, as booleans by item, with their weights."""

    def __init__(self, has: np.ndarray, w: np.ndarray):
        self.has, self.w = has, w

    def totals(self) -> tuple[int, int]:
        p, q = self.w.sum(0).tolist()
        return int(p), int(q)

    def counts(self, exts: Sequence[int]) -> tuple[dict[int, int], dict[int, int], int]:
        """(pos, neg of the stem with each item, neg of the stem with all of them)."""
        sub = self.has[:, exts]
        sums = sub.T.astype(np.int64) @ self.w
        return dict(zip(exts, sums[:, 0].tolist(), strict=True)), dict(zip(exts, sums[:, 1].tolist(), strict=True)), int(self.w[sub.all(1), 1].sum())

    def having(self, item: int, rest: Sequence[int]) -> ArrayRows:
        rows = self.has[:, item]
        return ArrayRows(self.has[rows], self.w[rows])

    def release(self) -> None:
        pass


def packed(flags: np.ndarray) -> np.ndarray:
    """A bitmap of rows, in words of 64."""
    out = np.packbits(flags, bitorder="little")
    return np.pad(out, (0, -len(out) % 8)).view(np.uint64)


class Bitmaps:
    """Weighted masks by item, so that a count is exact and a few operations on words.

    w: mask words by row; weights: (pos, neg) by row. A row stands once in a section for each binary digit of its weights, so with weights of 1 a bitmap has a bit a row; sections begin
    at whole words. A common divisor of the weights is taken out first, as repeated rows have one. bits: a bitmap for each of `items`; starts: each section's first word; values: what a bit
    of a section adds to pos and neg.
    """

    def __init__(self, w: np.ndarray, weights: np.ndarray, items: Sequence[int]):
        sections: list[tuple[int, int, np.ndarray]] = []
        for kind in (0, 1):
            unit = int(np.gcd.reduce(weights[:, kind])) if len(w) else 0
            parts = weights[:, kind] // max(1, unit)
            for b in range(int(parts.max()).bit_length() if len(w) else 0):
                at = np.flatnonzero(parts >> b & 1)
                if len(at):
                    sections.append((kind, unit << b, at))
        ends = np.cumsum([0, *(-(-len(at) // 64) for *_, at in sections)])
        bits, own = np.zeros((len(items), ends[-1]), np.uint64), np.zeros(ends[-1], np.uint64)
        values = np.zeros((2, len(sections)), np.int64)
        for k, (kind, value, at) in enumerate(sections):
            part, of = w[at], slice(ends[k], ends[k + 1])
            for j, i in enumerate(items):
                bits[j, of] = packed(part[:, i // BITS] >> (i % BITS) & 1 == 1)
            own[of] = packed(np.ones(len(at), bool))
            values[kind, k] = value
        self._set({i: k for k, i in enumerate(items)}, bits, own, ends[:-1], values)

    def _set(self, place: dict[int, int], bits: np.ndarray, own: np.ndarray, starts: np.ndarray, values: np.ndarray) -> None:
        self.place, self.bits, self.own, self.starts, self.values = place, bits, own, np.asarray(starts, np.int64), values

    @classmethod
    def given(cls, *parts) -> Bitmaps:  # noqa: ANN002
        """From place (row of bits by item), bits, the bitmap of all rows, starts and values."""
        out = cls.__new__(cls)
        out._set(*parts)
        return out

    def every(self) -> np.ndarray:
        return self.own

    def of(self, item: int) -> np.ndarray:
        return self.bits[self.place[item]]

    def _sums(self, words: np.ndarray) -> np.ndarray:
        """pos and neg (two rows) of bitmaps (rows of words)."""
        if not len(self.starts):
            return np.zeros((2, len(words)), np.int64)
        ones = np.bitwise_count(words)
        ends = [*self.starts[1:].tolist(), words.shape[1]]
        return self.values @ np.stack([ones[:, a:b].sum(1, dtype=np.int64) for a, b in zip(self.starts.tolist(), ends, strict=True)])

    def total(self, own: np.ndarray) -> tuple[int, int]:
        """(pos, neg) of the rows of a bitmap."""
        p, q = self._sums(own[None])[:, 0].tolist()
        return p, q

    def totals_with(self, own: np.ndarray, items: Sequence[int]) -> tuple[np.ndarray, tuple[int, int]]:
        """pos and neg (two rows) of a bitmap's rows that have each of some items too; (pos, neg) of those that have all."""
        at, maps = [self.place[i] for i in items], self
        live = np.flatnonzero(own)
        if 2 * len(live) <= len(own):
            maps, own, at = self.narrowed(live, items), own[live], range(len(at))
        step = max(1, (1 << 17) // max(1, len(own)))
        sums = [maps._sums(maps.bits[at[k : k + step]] & own) for k in range(0, len(at), step)]
        every = own
        for k in at:
            every = every & maps.bits[k]
        return np.concatenate([np.zeros((2, 0), np.int64), *sums], 1), maps.total(every)

    def narrowed(self, live: np.ndarray, items: Sequence[int]) -> Bitmaps:
        """The same of some words and items only."""
        starts = np.searchsorted(live, self.starts)
        ends = np.append(starts[1:], len(live))
        full = starts < ends
        bits = np.stack([self.bits[self.place[i]][live] for i in items]) if len(items) else np.empty((0, len(live)), np.uint64)
        return Bitmaps.given({i: k for k, i in enumerate(items)}, bits, self.own[live], starts[full], self.values[:, full])


_LAST: dict[tuple, Bitmaps] = {}


def bitmaps_of(key: str, columns: Sequence[np.ndarray], items: Sequence[int]) -> Bitmaps:
    """The bitmaps of a table of masks that was sent to the tasks (mask words, pos, neg), kept for the next task of this worker. key: names the table."""
    if (key, *items) not in _LAST:
        _LAST.clear()
        _LAST[key, *items] = Bitmaps(np.stack(columns[:-2], 1), np.stack(columns[-2:], 1), items)
    return _LAST[key, *items]


class BitRows:
    """Rows that hold a stem, as a bitmap over a table of masks; where half of its words are empty, the others are taken out."""

    def __init__(self, maps: Bitmaps, own: np.ndarray):
        self.maps, self.own = maps, own

    def totals(self) -> tuple[int, int]:
        return self.maps.total(self.own)

    def counts(self, exts: Sequence[int]) -> tuple[dict[int, int], dict[int, int], int]:
        sums, (_, long_neg) = self.maps.totals_with(self.own, exts)
        return dict(zip(exts, sums[0].tolist(), strict=True)), dict(zip(exts, sums[1].tolist(), strict=True)), long_neg

    def having(self, item: int, rest: Sequence[int]) -> BitRows:
        maps, own = self.maps, self.own & self.maps.of(item)
        live = np.flatnonzero(own)
        if 2 * len(live) > len(own):
            return BitRows(maps, own)
        return BitRows(maps.narrowed(live, rest), own[live])

    def release(self) -> None:
        pass


def mine_subtree(
    rows: ArrayRows, stem: Sequence[int], exts: Sequence[int], z: float, beta: float, minsup: int, minconf: float, minimp: float, max_len: int | None, order, use: frozenset[str], constraints: Sequence[AntiMonotone] = (), stats: dict[str, int] | None = None, emit: Callable[[Rule], None] | None = None  # noqa: ANN001
) -> list[Rule]:
    """Rules strictly below a node, given the rows that hold its stem; they go to emit, or are returned. siblings: a child also learns from the long counts of children before it that contain all its items."""
    out: list[Rule] = []
    emit = emit or out.append
    ask_imp = minimp > -1e299
    key = order_key(order)
    stats = {} if stats is None else stats

    def dead(p: float, y: float, z_: float, b: float) -> bool:
        if "sup" in use and p < minsup or "conf" in use and conf_cap(p, y) < minconf - SLACK:
            return True
        return ask_imp and ("imp_a" in use and conf_cap(p, y) - z_ < minimp - SLACK or "imp_b" in use and imp_cap_direct(p, y, b, minsup) < minimp - SLACK)

    def worthy(p: int, q: int, z_: float) -> bool:
        return p >= minsup and p + q > 0 and p / (p + q) >= minconf - SLACK and p / (p + q) - z_ >= minimp - SLACK

    def down(rows: ArrayRows, stem: tuple[int, ...], exts: list[int], p: int, q: int, z: float, beta: float, known: float) -> tuple[frozenset[int], int]:
        """Mines below a node; returns all its items and their neg count, for its siblings. known: a bound of that count."""
        stats["counted"] = stats.get("counted", 0) + 1
        stats["height"] = max(stats.get("height", 0), len(stem) + 1)
        pos, neg, long_neg = rows.counts(exts)
        seen = frozenset((*stem, *exts)), long_neg
        live = list(exts)
        while True:
            lost = sum(q - neg[i] for i in live)
            y = max(long_neg, known, q - lost, 0)
            if dead(p, y, z, beta):
                return seen
            gone = []
            for i in live:
                li = q - neg[i]
                yi = max(y, neg[i] - (lost - li))
                allowed = all(c.holds([*stem, i]) for c in constraints)
                if not allowed or dead(pos[i], yi, max(z, conf_cap(pos[i], neg[i])), min(beta, li)):
                    gone.append(i)
                    if allowed and worthy(pos[i], neg[i], z):
                        emit((tuple(sorted((*stem, i))), pos[i], neg[i], z))
            if not gone:
                break
            live = [i for i in live if i not in set(gone)]
        live.sort(key=lambda i: (key(pos[i], neg[i], q - neg[i], i), i))
        before: list[tuple[frozenset[int], int]] = []
        for k, i in enumerate(live):
            pi, qi, rest = pos[i], neg[i], live[k + 1 :]
            if worthy(pi, qi, z):
                emit((tuple(sorted((*stem, i))), pi, qi, z))
            if not rest or max_len is not None and len(stem) + 1 >= max_len:
                continue
            zi, bi = max(z, conf_cap(pi, qi)), min(beta, q - qi)
            whole = frozenset((*stem, i, *rest))
            sibling = max((count for items, count in before if whole <= items), default=0)
            if sibling > long_neg:
                stats["sibling_bounds"] = stats.get("sibling_bounds", 0) + 1
            y = max(long_neg, sibling, qi - sum(q - neg[j] for j in rest), 0)
            if dead(pi, y, zi, bi):
                continue
            rest = [j for j in rest if not dead(min(pi, pos[j]), y, zi, bi)]
            if rest:
                child = rows.having(i, rest)
                before.append(down(child, (*stem, i), rest, pi, qi, zi, bi, sibling))
                child.release()
        return seen

    if exts and not (max_len is not None and len(stem) >= max_len):
        down(rows, tuple(stem), list(exts), *rows.totals(), z, beta, 0)
    return out
