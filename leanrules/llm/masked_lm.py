"""Scores of documents by masked pseudo-likelihood.

A small network predicts every token from the two tokens on each side of it. A token is a word between white space. The `frequent` most frequent words are
leaves of their own, of all others each belongs to one of `shared` leaves by its ending and has a share of that leaf from its own count in the corpus. Leaves stand in clusters of CLUSTER, so
that a word's probability is that of its cluster, given the neighbours, times that of its leaf in the cluster, given the neighbours, times its share of the leaf.
A document's score is the sum of the logarithms of all its tokens' conditional probabilities.

What is gathered covers the corpus. Words are counted over all documents. Every text is coded once, as the leaves of its words. Coded texts are dealt by their hashes to shards, as many
as the tokens need; the copies of a text go to different shards, so no text makes one shard heavy. A shard trains in its own order, by hashes, from the last round's parameters; each round takes other shards, the rounds together all of them,
and a round's result is the mean over its shards by tokens. Neither a shard's content nor its order depends on how rows are partitioned, and the mean is taken in whole numbers, so the scores do
not depend on it either.

Defined results: a null or empty text has no tokens, log_prob 0 and a null mean; a very long text is coded, trained on and scored whole, in pieces that see their neighbours; words of
one count (ties) are named together or not at all, and are ranked by their hashes; repeated rows score alike (but for the last digits of single precision) and count and train as often as they occur; an empty table gives no rows; further columns are not read.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import one_blas_thread, stored, sub_batches

SIDES = (-2, -1, 1, 2)
CLUSTER = 64
STEP = 2.0**-24  # of a parameter, where parameters are summed
JOINED = 1 << 40  # stands for the cost of a word that is not named
BLOCK = 8192  # parameters that are summed together
ONES = np.ones(32_768 // CLUSTER, np.float32)
PIECE = 8192  # leaves of a line when texts are scored


def hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words)).view(np.int64)


def endings(words: pa.Array) -> np.ndarray:
    """A number below 65,536 for the last two bytes of each word; words are not empty."""
    words = words.cast(pa.large_binary())
    edges = np.frombuffer(words.buffers()[1], np.int64, len(words) + 1, words.offset * 8)
    data = np.frombuffer(words.buffers()[2], np.uint8).astype(np.uint64) if len(words) else np.zeros(0, np.uint64)
    last, before = data[edges[1:] - 1], np.where(np.diff(edges) > 1, data[np.maximum(edges[1:] - 2, 0)], 0)
    return ((((before << 8 | last) + 1) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64)


def split_words(texts: pa.Array) -> tuple[np.ndarray, pa.DictionaryArray]:
    """(words of each text, all their words one after another); null like empty."""
    lists = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
    words, edges = lists.flatten(), lists.offsets.to_numpy() - lists.offsets[0].as_py()
    real = pc.not_equal(words, "")  # white space at the ends of a text
    before = np.r_[0, np.cumsum(real.to_numpy(zero_copy_only=False))]
    return np.diff(before[edges]), words.filter(real).dictionary_encode()


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(word, ending, n): how often each word, named by its hash, occurs in all texts; ending: a number for its last two bytes. Counted by batches before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sub_batches(batches, 8192):
            words = split_words(batch.column(0))[1]
            n = np.bincount(words.indices.to_numpy(), minlength=len(words.dictionary))
            yield pa.RecordBatch.from_arrays([pa.array(hashes(words.dictionary.cast(pa.binary()).to_pylist())), pa.array(endings(words.dictionary), pa.int32()), pa.array(n, pa.int64())], names=["word", "ending", "n"])

    return docs.select(F.col(f"`{text_col}`").cast("string")).mapInArrow(run, "word bigint, ending int, n bigint").groupBy("word", "ending").agg(F.sum("n").alias("n"))


class Vocabulary:
    """What every task knows: the leaf and the cost, -1000 log of its share of the leaf, of each named word, and of each shared leaf the words in all.

    floor: only words of this size, an eighth of a power of two, or more are named. shares: of each leaf in all words.
    """

    def __init__(self, frequent: int, shared: int, words: np.ndarray, leaf: np.ndarray, costs: np.ndarray, totals: np.ndarray, shares: np.ndarray, floor: int):
        self.frequent, self.shared, self.words, self.leaf, self.costs, self.totals, self.shares, self.floor = frequent, shared, words, leaf, costs, totals, shares, floor
        self.leaves = len(shares)
        #: all words but those that occur once are named, so no other's count need be looked up
        self.closed = floor <= size_class(2)

    def packed(self, hashed: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """leaf + leaves * cost of words by their hashes and endings, JOINED for the cost of a word whose count must be looked up."""
        at = np.minimum(np.searchsorted(self.words, hashed), max(len(self.words) - 1, 0))
        own = self.frequent + ends % self.shared
        cost = np.round(1000 * np.log(self.totals[own - self.frequent])).astype(np.int64) if self.closed else JOINED
        rare = own + self.leaves * cost
        return np.where(self.words[at] == hashed, self.leaf[at] + self.leaves * self.costs[at].astype(np.int64), rare) if len(self.words) else rare

    def others(self, counts: DataFrame) -> DataFrame:
        """(word, cost) of all counted words that are not named."""
        total = F.get(F.array(*map(F.lit, self.totals.tolist())), F.col("ending") % self.shared)
        return counts.where(_size() < self.floor).select("word", F.round(1000 * F.log(total / F.col("n"))).cast("long").alias("cost"))


def size_class(n: int) -> int:
    return math.floor(math.log2(n) * 8)


def _size() -> F.Column:
    return F.floor(F.log2("n") * 8)


def vocabulary(counts: DataFrame, frequent: int, shared: int, named: int) -> Vocabulary:
    """From counts of all words. The driver gets the most frequent words, `named` at most, and the total of each shared leaf."""
    seen, floor = 0, 1 << 30
    for r in sorted(counts.groupBy(_size().alias("k")).count().collect(), key=lambda r: -r.k):
        if (seen := seen + r["count"]) > named:
            break
        floor = r.k
    top = counts.where(_size() >= floor).toArrow()
    word, end, n = (top.column(k).to_numpy().astype(np.int64) for k in range(3))
    order = np.lexsort((word, -n))
    word, end, n = word[order], end[order], n[order]
    leaf = np.where(np.arange(len(n)) < frequent, np.arange(len(n)), frequent + end % shared)
    share = np.zeros(-(-(frequent + shared) // CLUSTER) * CLUSTER)
    np.add.at(share, leaf, n)
    for r in counts.where(_size() < floor).groupBy((F.col("ending") % shared).alias("k")).agg(F.sum("n").alias("n")).collect():
        share[frequent + r.k] += r.n
    costs = np.round(1000 * np.log(share[leaf] / n)).astype(np.int32)
    order = np.argsort(word)
    return Vocabulary(frequent, shared, word[order], leaf[order].astype(np.int16), costs[order], np.maximum(share[frequent : frequent + shared], 1), share / max(share.sum(), 1), floor)


def coded_texts(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, id, text, codes, n, cost, tail) of every row: a number for the row, the text's hash, its words' leaves in two bytes each, their number, the costs that are known, the words whose costs are not."""
    sent = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc, at = sent.value, TaskContext.get().partitionId() << 40
        for batch in sub_batches(batches, 4096):
            sizes, words = split_words(batch.column(1))
            hashed, place = hashes(words.dictionary.cast(pa.binary()).to_pylist()), words.indices.to_numpy()
            packed = voc.packed(hashed, endings(words.dictionary))[place]
            ends, cost = np.cumsum(sizes), packed // voc.leaves
            late = cost == JOINED
            tail = hashed[place[late]]
            sums = np.r_[0, np.cumsum(np.where(late, 0, cost))]
            n, codes, begins = len(sizes), (packed % voc.leaves).astype("<i2"), ends - sizes
            columns = [
                pa.array(np.arange(at, at + n)),
                batch.column(0),
                pa.array(hashes([t.as_py() or b"" for t in batch.column(1).cast(pa.binary())])),
                pa.array([codes[a:z].tobytes() for a, z in zip(begins, ends, strict=True)], pa.binary()),
                pa.array(sizes.astype(np.int64)),
                pa.array(sums[ends] - sums[begins]),
                pa.ListArray.from_arrays(np.r_[0, np.cumsum(late)][np.r_[0, ends]].astype(np.int32), pa.array(tail)),
            ]
            yield pa.RecordBatch.from_arrays(columns, names=["row", "id", "text", "codes", "n", "cost", "tail"])
            at += n

    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string"))
    return stored(rows.mapInArrow(run, "row bigint, id bigint, text bigint, codes binary, n bigint, cost bigint, tail array<bigint>"), "coded-texts")


class Network:
    """Parameters in one vector, and views of its parts.

    A token's neighbours have an embedding each, weighed by a gate for their side, summed, tanh; a one stands behind these hidden values, so that the last row of a matrix is its bias.
    From them come the probabilities of the clusters and, within the token's cluster, of its leaves. A fresh network gives every leaf its share of the counts, whatever the neighbours.
    """

    def __init__(self, leaves: int, width: int, flat: np.ndarray | None = None, shares: np.ndarray | None = None, seed: int = 3):
        self.leaves, self.width, clusters = leaves, width, leaves // CLUSTER
        shapes = ((leaves + 1, width), (len(SIDES), width), (width,), (width + 1, clusters), (clusters, width + 1, CLUSTER))
        if flat is None:
            flat = np.random.default_rng(seed).standard_normal(sum(map(math.prod, shapes))) * 0.1
        self.flat = flat.astype(np.float32)
        parts = np.split(self.flat, np.cumsum([math.prod(s) for s in shapes])[:-1])
        self.embedding, self.gates, self.bias, self.outer, self.inner = (p.reshape(s) for p, s in zip(parts, shapes, strict=True))
        if shares is not None:
            self.gates[:], self.bias[:] = 1, 0
            grid = (shares + 1e-9).reshape(clusters, CLUSTER)
            self.outer[-1] = np.log(grid.sum(1))
            self.inner[:, -1] = np.log(grid / grid.sum(1, keepdims=True))

    def hidden(self, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(embeddings of a line of leaves, hidden values of all but the two at each end). Neighbours are shifts of the line, so each leaf is looked up once."""
        looked_up = self.embedding[line]
        n = len(line) - 4
        z = np.empty((n, self.width), np.float32)
        z[:] = self.bias
        for gate, side in zip(self.gates, SIDES, strict=True):
            z += looked_up[2 + side : 2 + side + n] * gate
        out = np.ones((n, self.width + 1), np.float32)
        np.tanh(z, out=out[:, :-1])
        return looked_up, out

    def _tokens(self, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places of the tokens in the line's inner part, their leaves), leaves ascending."""
        inner = line[2:-2].astype(np.int16)
        order = np.argsort(inner, kind="stable")
        order = order[: np.searchsorted(inner, self.leaves, sorter=order)]
        return order, line[2:-2][order]

    def _by_cluster(self, target: np.ndarray) -> Iterator[tuple[int, slice, np.ndarray, np.ndarray]]:
        """(cluster, where its tokens are, 0.. for them, their leaves in it); target ascends."""
        edges = np.searchsorted(target, np.arange(0, self.leaves + 1, CLUSTER)).tolist()
        rows, own = np.arange(len(target)), target % CLUSTER
        for k, (a, b) in enumerate(pairwise(edges)):
            if a < b:
                yield k, slice(a, b), rows[: b - a], own[a:b]

    def _bounds(self) -> tuple[bool, list[bool]]:
        """Whether logits may pass 80, where their exponentials would overflow, in the outer matrix and in each inner one: hidden values are within 1."""
        return bool(np.abs(self.outer).sum(0).max() > 80), (np.abs(self.inner).sum(1).max(1) > 80).tolist()

    @staticmethod
    def _exp(z: np.ndarray, matrix: np.ndarray, large: bool) -> tuple[np.ndarray, np.ndarray]:
        """(exponentials of the logits, their sums)."""
        e = z @ matrix
        if large:
            np.minimum(e, 80, out=e)
        np.exp(e, out=e)
        return e, e @ ONES[: e.shape[1]]

    def log_probs(self, line: np.ndarray) -> np.ndarray:
        """Of each token of the line's inner part, in its order; what is outside has 0."""
        out = np.zeros(len(line) - 4)
        at, target = self._tokens(line)
        z, (large, larger) = self.hidden(line)[1][at], self._bounds()
        e, total = self._exp(z, self.outer, large)
        p = e[np.arange(len(at)), target // CLUSTER] / total
        for k, where, row, own in self._by_cluster(target):
            e, total = self._exp(z[where], self.inner[k], larger[k])
            p[where] *= e[row, own] / total
        out[at] = np.log(np.maximum(p, 1e-30))
        return out

    def gradient(self, line: np.ndarray) -> np.ndarray:
        """Of the mean negative log-probability of the line's tokens."""
        g = Network(self.leaves, self.width, np.zeros_like(self.flat))
        at, target = self._tokens(line)
        n = np.float32(len(at))
        looked_up, every = self.hidden(line)
        z = every[at]

        def missed(z: np.ndarray, matrix: np.ndarray, large: bool, row: np.ndarray, own: np.ndarray) -> np.ndarray:
            e, total = self._exp(z, matrix, large)
            e *= (1 / (n * total))[:, None]
            e[row, own] -= 1 / n
            return e

        large, larger = self._bounds()
        p = missed(z, self.outer, large, np.arange(len(at)), target // CLUSTER)
        back = p @ self.outer.T
        np.matmul(z.T, p, out=g.outer)
        for k, where, row, own in self._by_cluster(target):
            part = z[where]
            q = missed(part, self.inner[k], larger[k], row, own)
            back[where] += q @ self.inner[k].T
            np.matmul(part.T, q, out=g.inner[k])
        back *= 1 - z * z
        back = back[:, :-1]
        back.sum(0, out=g.bias)
        spread = np.zeros((len(every), self.width), np.float32)
        spread[at] = back
        moved = np.zeros_like(looked_up)
        for k, (gate, side) in enumerate(zip(self.gates, SIDES, strict=True)):
            np.einsum("ij,ij->j", spread, looked_up[2 + side : 2 + side + len(spread)], out=g.gates[k])
            moved[2 + side : 2 + side + len(spread)] += spread * gate
        # sums of the rows of each leaf, in sorted order
        order = np.argsort(line.astype(np.int16), kind="stable")
        leaves = line[order]
        first = np.flatnonzero(np.r_[True, leaves[1:] != leaves[:-1]])
        g.embedding[leaves[first]] = np.add.reduceat(moved[order], first, axis=0)
        return g.flat


class Adam:
    """Moves a vector in place against its gradients."""

    def __init__(self, flat: np.ndarray, rate: float):
        self.flat, self.rate, self.t = flat, rate, 0
        self.first, self.second, self.spare = (np.zeros_like(flat) for _ in range(3))

    def move(self, g: np.ndarray) -> None:
        self.t += 1
        spare = self.spare
        self.first *= 0.9
        np.multiply(g, 0.1, out=spare)
        self.first += spare
        self.second *= 0.99
        np.multiply(g, g, out=g)
        g *= 0.01
        self.second += g
        np.sqrt(self.second, out=spare)
        spare += 1e-8 * math.sqrt(1 - 0.99**self.t)
        np.divide(self.first, spare, out=spare)
        spare *= self.rate * math.sqrt(1 - 0.99**self.t) / (1 - 0.9**self.t)
        self.flat -= spare


class Lines:
    """Texts one after another in a line of leaves, with two of the outside between them, cut into lines of one length that see two leaves more on each side."""

    def __init__(self, outside: int, length: int):
        self.length, self.pad = length, np.full(2, outside, np.int16)
        self.parts, self.n = [self.pad], 2

    def add(self, codes: bytes) -> Iterator[np.ndarray]:
        """Full lines, once there are any."""
        if codes:
            self.parts += [np.frombuffer(codes, "<i2"), self.pad]
            self.n += len(codes) // 2 + 2
        if self.n >= self.length + 4:
            whole, at = np.concatenate(self.parts), 0
            while len(whole) - at >= self.length + 4:
                yield whole[at : at + self.length + 4].astype(np.int64)
                at += self.length
            self.parts, self.n = [whole[at:]], len(whole) - at

    def rest(self) -> Iterator[np.ndarray]:
        """What is left, if it holds a token. Full lines leave four leaves at least, of which the first two were seen by the last one."""
        whole = np.concatenate([*self.parts, self.pad])
        if (whole[2:-2] != self.pad[0]).any():
            yield whole.astype(np.int64)


class Shard:
    """Training on the texts of one shard, in the order in which they come."""

    def __init__(self, net: Network, rate: float, batch_size: int):
        self.net, self.adam, self.lines, self.seen = net, Adam(net.flat, rate), Lines(net.leaves, batch_size), 0

    def add(self, codes: bytes) -> None:
        for line in self.lines.add(codes):
            self.learn(line)

    def close(self) -> None:
        for line in self.lines.rest():
            self.learn(line)

    def learn(self, line: np.ndarray) -> None:
        tokens = int((line[2:-2] != self.net.leaves).sum())
        if tokens:
            self.adam.move(self.net.gradient(line))
            self.seen += tokens


def summed(parts: DataFrame, blocks: int) -> list[tuple[int, np.ndarray, int]]:
    """(block, sum of values, sum of weights): each block's rows are added one by one in its task, however many tasks have sent them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        weights: Counter[int] = Counter()
        for batch in batches:
            for block, value, weight in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                sums[block] = sums.get(block, 0) + np.frombuffer(value, "<i8")
                weights[block] += weight
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([v.tobytes() for v in sums.values()], pa.binary()), pa.array([weights[k] for k in sums], pa.int64())], names=["block", "value", "weight"])

    # the driver gets one row of each block: the parameters, whose number is fixed
    rows = parts.repartition(blocks, "block").mapInArrow(run, "block int, value binary, weight bigint").collect()
    return sorted((r.block, np.frombuffer(r.value, "<i8"), r.weight) for r in rows)


def trained(coded: DataFrame, vocabulary: Vocabulary, width: int = 32, rounds: int = 3, epochs: int = 1, shard_tokens: int = 1_000_000, batch_size: int = 4096, rate: float = 0.02) -> Network:
    """Goes `epochs` times over all tokens of the coded texts, each time in `rounds` rounds of other shards. `.seen`: tokens trained on, with their repeats."""
    net, total = Network(vocabulary.leaves, width, shares=vocabulary.shares), 0
    texts = stored(coded.where("n > 0").groupBy("text").agg(F.max("codes").alias("codes"), F.max("n").alias("n"), F.count("*").alias("copies")), "distinct-texts")
    tokens = texts.agg(F.sum(F.col("n") * F.col("copies"))).first()[0] or 0
    shards = max(rounds, -(-tokens // shard_tokens))
    # copy j goes j shards further; a shard that gets several copies trains on them one after another
    dealt = texts.withColumn("j", F.explode(F.sequence(F.lit(0), F.least("copies", F.lit(shards)).cast("int") - 1)))
    dealt = dealt.select(F.pmod(F.pmod("text", F.lit(shards)) + F.col("j"), F.lit(shards)).alias("shard"), F.xxhash64("text", "j").alias("place"), "codes", (F.floor((F.col("copies") - 1 - F.col("j")) / shards) + 1).cast("long").alias("times"))
    blocks = -(-len(net.flat) // BLOCK)
    for turn in range(rounds * epochs):
        start, pace = net.flat, rate / (1 + turn)

        def run(batches: Iterator[pa.RecordBatch], start: np.ndarray = start, pace: float = pace) -> Iterator[pa.RecordBatch]:
            one_blas_thread()
            moved, weights, now, shard = np.zeros(len(start), np.int64), 0, None, None

            def close() -> None:
                nonlocal weights
                if shard:
                    shard.close()
                    weight = -(-shard.seen // 1024)
                    moved[:] += np.round((shard.net.flat - start).astype(float) / STEP).astype(np.int64) * weight
                    weights += weight

            for batch in sub_batches(batches, 256):
                for number, codes, times in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3).to_pylist(), strict=True):
                    if number != now:
                        close()
                        now, shard = number, Shard(Network(vocabulary_leaves, width, start.copy()), pace, batch_size)
                    for _ in range(times):
                        shard.add(codes.as_py())
            close()
            if weights:
                parts = [moved[k * BLOCK : (k + 1) * BLOCK].astype("<i8").tobytes() for k in range(blocks)]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(blocks), pa.int32()), pa.array(parts, pa.binary()), pa.array(np.full(blocks, weights), pa.int64())], names=["block", "value", "weight"])

        vocabulary_leaves = vocabulary.leaves
        mine = dealt.where(F.col("shard") % rounds == turn % rounds)
        tasks = min(2 * -(-shards // rounds), 20_000)
        sums = summed(mine.repartition(tasks, "shard").sortWithinPartitions("shard", "place").mapInArrow(run, "block int, value binary, weight bigint"), blocks)
        if sums:
            net = Network(vocabulary.leaves, width, (start + np.concatenate([value / weight for _, value, weight in sums]) * STEP).astype(np.float32))
    net.seen = tokens * epochs
    return net


def scores(coded: DataFrame, network: Network, vocabulary: Vocabulary, counts: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id_col, n_tokens, log_prob, mean_log_prob) of every coded text. A word that is not named gets its share of its leaf by a join with the counts, unless all such words occur once."""
    leaves, width = network.leaves, network.width
    sent = coded.sparkSession.sparkContext.broadcast(network.flat)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one_blas_thread()
        net = Network(leaves, width, sent.value)
        for batch in sub_batches(batches, 256):
            n, lines = batch.column(3).to_numpy(), Lines(leaves, PIECE)
            found = [net.log_probs(line) for codes in batch.column(2) for line in lines.add(codes.as_py())] + [net.log_probs(line) for line in lines.rest()]
            # places of the line: a text's tokens, then two of the outside
            sums = np.r_[0, np.cumsum(np.concatenate([*found, np.zeros(2)]))]
            ends = np.cumsum(n + 2 * (n > 0))
            total = sums[ends - 2 * (n > 0)] - sums[ends - n - 2 * (n > 0)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(3), pa.array(total - batch.column(4).to_numpy() / 1000, pa.float64())], names=["row", "id", "n", "total"])

    found = coded.select("row", "id", "codes", "n", "cost").mapInArrow(run, "row bigint, id bigint, n bigint, total double")
    total = F.col("total")
    if not vocabulary.closed:
        # a word that was not counted has what its leaf has left, like a word that occurs once
        unknown = int(np.round(1000 * np.log(vocabulary.totals.mean())))
        tails = coded.select("row", F.explode("tail").alias("word")).join(vocabulary.others(counts), "word", "left")
        costs = tails.groupBy("row").agg(F.sum(F.coalesce("cost", F.lit(unknown))).alias("tail_cost"))
        found = found.join(costs, "row", "left")
        total = total - F.coalesce("tail_cost", F.lit(0)) / 1000
    return found.select(F.col("id").alias(id_col), F.col("n").alias("n_tokens"), total.alias("log_prob"), F.when(F.col("n") > 0, total / F.col("n")).alias("mean_log_prob"))


def masked_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", frequent: int = 3840, shared: int = 256, named: int = 1_000_000, **training: float) -> DataFrame:
    """Counts, codes, trains and scores. frequent + shared leaves, 32,000 at most; named: most words whose counts are sent to every task, 14 bytes each."""
    counts = stored(word_counts(docs, text_col), "words")
    words = vocabulary(counts, frequent, shared, named)
    coded = coded_texts(docs, words, id_col, text_col)
    return scores(coded, trained(coded, words, **training), words, counts, id_col)
