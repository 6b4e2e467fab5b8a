"""The miner: level by level, depth first over stored projections, or by subtrees handed to tasks; then exact improvement.

By default a table whose masks fit in a task (`handoff_rows`) is sent to all tasks, which mine subtrees. A larger one is written as blocks of bitmaps, which count the nodes of each level where they
lie; only where a level has more nodes than are sent to tasks, those whose rows fit in a task are mined there, as 'hybrid' does at each level.
"""

from __future__ import annotations

import time
from collections.abc import Iterator, Sequence
from dataclasses import replace
from decimal import Decimal

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import frontier as Fr
from . import measures as M
from .counting import MOST_BROADCAST, beside, bit_blocks, count_blocks, count_level, sent_table
from .encode import compact, encode_masks, project_items
from .local import ArrayRows, Bitmaps, BitRows, Rule, bitmaps_of, mine_subtree
from .model import BITS, SLACK, MineOptions, MineResult, NodeLimit, Resolved, Thresholds, bit, contains, item_array, mask_of, released, stored, word_count, words
from .refine import drop_by_peers, refine_rules

STATS = "run string, level int, nodes_in bigint, nodes_counted bigint, dead_sup bigint, dead_conf bigint, dead_imp_a bigint, dead_imp_b bigint, exts_dropped bigint, rules_emitted bigint, passes int, rows_held bigint, seconds double"


def _held(batch: pa.RecordBatch, n: int, items: Sequence[int]) -> tuple[np.ndarray, np.ndarray]:
    """(rows by items, weights by row) of a batch of masks, in a type in which their products are exact."""
    w, weights = np.stack([batch.column(k).to_numpy() for k in range(n)], 1), np.stack([batch.column(n + k).to_numpy() for k in (0, 1)], 1)
    kind = np.float64 if float(weights.sum(dtype=np.float64)) < 2**52 else np.int64
    return np.stack([w[:, i // BITS] >> (i % BITS) & 1 for i in items], 1).astype(kind), weights.astype(kind)


def single_counts(wtx: DataFrame, m: int) -> list[tuple[int, int, int]]:
    """(item, pos, neg) of every item: sums of each task's rows, then of the tasks."""
    n = word_count(wtx)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((m, 2), np.int64)
        for batch in batches:
            has, weights = _held(batch, n, range(m))
            total += (has.T @ weights).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(m, dtype=np.int32)), pa.array(total[:, 0].copy()), pa.array(total[:, 1].copy())], names=["item", "pos", "neg"])

    if not m:
        return []
    sums = wtx.select(*words("w", n), "w_pos", "w_neg").mapInArrow(run, "item int, pos bigint, neg bigint").groupBy("item").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    got = {r.item: (int(r.pos), int(r.neg)) for r in sums.collect()}
    return [(i, *got.get(i, (0, 0))) for i in range(m)]


def pair_counts(wtx: DataFrame, items: Sequence[int], most: int = 1000) -> DataFrame:
    """(i, j, pos, neg) of all pairs i < j that some row has, in one job: up to `most` items by a table of all pairs in each task, beyond by rows of pairs."""
    n, items = word_count(wtx), sorted(items)
    if 1 < len(items) <= most:

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((2, len(items), len(items)), np.int64)
            for batch in batches:
                has, weights = _held(batch, n, items)
                for kind in (0, 1):
                    total[kind] += (has.T @ (has * weights[:, kind : kind + 1])).astype(np.int64)
            a, b = np.nonzero(np.triu(total.any(0), 1))
            ids = np.array(items, np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(ids[b]), pa.array(total[0, a, b]), pa.array(total[1, a, b])], names=["i", "j", "pos", "neg"])

        two = wtx.select(*words("w", n), "w_pos", "w_neg").mapInArrow(run, "i int, j int, pos bigint, neg bigint")
        return two.groupBy("i", "j").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    own = wtx.select(F.filter(F.array(*[F.lit(i) for i in items]).cast("array<int>"), lambda i: bit([F.col(c) for c in words("w", n)], i)).alias("of"), "w_pos", "w_neg")
    one = own.select("of", "w_pos", "w_neg", F.posexplode("of").alias("at", "i"))
    two = one.select("i", F.explode(F.slice("of", F.col("at") + 2, F.greatest(F.size("of"), F.lit(1)))).alias("j"), "w_pos", "w_neg")
    return two.groupBy("i", "j").agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))


def _single_mask(item: Column, n: int) -> list[Column]:
    return [F.when(F.floor(item / BITS) == k, F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(item, F.lit(BITS)).cast("int"))).otherwise(F.lit(0).cast("bigint")) for k in range(n)]


def _allowed(df: DataFrame, opts: MineOptions, items: Sequence[int]) -> Column:
    s = [F.col(c) for c in words("s", word_count(df, "s"))]
    out = F.lit(True)
    for c in opts.constraints:
        out = out & c.column(item_array(s, items))
    return out


class _Run:
    """One mining run: what it emits and what it counts."""

    def __init__(self, wtx: DataFrame, items: list[tuple[int, int, int]], r: Resolved, opts: MineOptions):
        self.wtx, self.items, self.r, self.opts, self.n = wtx, items, r, opts, word_count(wtx)
        self.ids = [i for i, _, _ in items]
        self.all_fit = False  # whether all masks fit in a task
        self.blocks: DataFrame | None = None  # of a table that does not, where levels are counted
        self.rules: list[DataFrame] = []
        self.stats: list[tuple] = []

    def children(self, counted: DataFrame) -> DataFrame:
        """Children of a counted and pruned level; the rules that this gives are kept."""
        opts = self.opts
        self.rules.append(Fr.emit_found(counted))
        alive = counted.where("reason is null and size(exts) > 0")
        out = Fr.expand(alive, opts.order)
        if opts.peers or opts.peer_support:
            out = stored(out, "children")
        if opts.peers:
            out = Fr.tighten_from_peers(out, counted, self.ids)
        if opts.peer_support:
            out = Fr.peer_support_prune(out, counted, self.ids, self.r)
        if opts.constraints:
            out = out.where(_allowed(out, opts, self.ids))
        return stored(out, "children")

    def noted(self, name: str, level: int, nodes: int, counted: DataFrame, before: DataFrame, rules: int, passes: int, held: int, began: float) -> None:
        dead = lambda k: F.count_if(F.col("reason") == k)
        g = counted.agg(dead("sup"), dead("conf"), dead("imp_a"), dead("imp_b"), F.coalesce(F.sum(F.size("exts")), F.lit(0))).first()
        was = before.agg(F.coalesce(F.sum(F.size("exts")), F.lit(0))).first()[0]
        self.stats.append((name, level, nodes, nodes, *(int(x) for x in g[:4]), int(was - g[4]), rules, passes, held, time.time() - began))

    def levels(self, nodes: DataFrame, level: int, wtx: DataFrame, name: str, held: int = 0) -> None:
        """From uncounted nodes of one level downwards."""
        r, opts = self.r, self.opts
        pairs = None
        while True:
            began = time.time()
            nodes = stored(nodes, "nodes")
            g = nodes.count()
            if self.blocks is not None and name == "hybrid" and g > MOST_BROADCAST:
                nodes = stored(self.handed_off(nodes), "nodes")
                g = nodes.count()
            if not g:
                return
            if g > opts.max_nodes:
                raise NodeLimit(f"{g} nodes at level {level}, more than max_nodes: raise minsup, minconf or minimp, or use traversal='hybrid'")
            passes = 1
            if opts.seed == "pairs" and level == 0:
                table = wtx.sparkSession.createDataFrame([(*[0] * self.n, i, p, q) for i, p, q in self.items], ", ".join([*(f"{c} bigint" for c in words("s", self.n)), "item int, pos bigint, neg bigint"]))
                counts, passes = table, 0
            elif self.blocks is not None:
                counts = count_blocks(self.blocks, Fr.probes(nodes), self.ids, g)
            elif opts.seed == "pairs" and level == 1 and name == "bfs":
                pairs = pair_counts(wtx, self.ids)
                both = pairs.select("i", "j", "pos", "neg").union(pairs.select("j", "i", "pos", "neg"))
                counts = both.select(*[c.alias(f"s{k}") for k, c in enumerate(_single_mask(F.col("i"), self.n))], F.col("j").alias("item"), "pos", "neg")
            else:
                counts = count_level(wtx, Fr.probes(nodes), "bitmaps" if self.all_fit and opts.counting == "auto" else opts.counting, g, self.ids)
            counted = stored(Fr.prune_counted(Fr.attach(nodes, counts), r, opts), "counted")
            children = self.children(counted)
            heads = Fr.emit_heads(children, r)
            self.rules.append(heads)
            self.noted(name, level, g, counted, nodes, heads.count(), passes, held, began)
            level += 1
            if r.max_len is not None and level >= r.max_len:
                return
            nodes = Fr.prune_uncounted(children, r, opts).where("reason is null and size(exts) > 0").drop("reason", "z0")
            if name == "hybrid" and self.blocks is None:
                nodes = self.handed_off(nodes)

    def handed_off(self, nodes: DataFrame) -> DataFrame:
        """Nodes whose rows fit in a task are mined there; the others are returned. A node's rows are at most its pos and neg."""
        nodes = stored(nodes, "nodes")
        fit = nodes.where(F.col("pos") + F.col("neg") <= self.opts.handoff_rows)
        if not fit.isEmpty():
            self.subtrees(fit)
        return nodes.where(F.col("pos") + F.col("neg") > self.opts.handoff_rows)

    def subtrees(self, nodes: DataFrame, all_fit: bool = False) -> None:
        """Each node's rows go to one task, which mines all below it. all_fit: the whole table fits in a task, so it is sent to all of them and only nodes are dealt."""
        n, r, opts = self.n, self.r, self.opts
        ids, use, order = self.ids, opts.use_bounds, opts.order
        kinds = ", ".join([*(f"{c} bigint" for c in words("s", n)), "pos bigint, neg bigint, z0 double"])

        def below(maps: Bitmaps, one: pd.Series) -> pd.DataFrame:
            """The rules below a node, given all rows that hold its stem or more."""
            stem = [k * BITS + b for k in range(n) for b in range(BITS) if int(one[f"s{k}"]) >> b & 1]
            own = maps.every()
            for i in stem:
                own = own & maps.of(i)
            beta = float("inf") if pd.isna(one["beta"]) else float(one["beta"])
            got = mine_subtree(BitRows(maps, own), stem, [int(i) for i in one["of"]], float(one["z"]), beta, r.minsup, r.minconf, r.imp, r.max_len, order, use, opts.constraints)
            rows = [(*mask_of(items, n), p, q, z) for items, p, q, z in got]
            return pd.DataFrame(rows, columns=[*words("s", n), "pos", "neg", "z0"])

        of = F.transform("exts", lambda e: e["item"]).alias("of")
        beta = F.col("beta").cast("double").alias("beta")
        if all_fit:
            sent, key = sent_table(self.wtx)

            def solve_some(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
                for frame in frames:
                    for _, one in frame.iterrows():
                        yield below(bitmaps_of(key, sent.value, ids), one)

            dealt = nodes.select(*words("s", n), "z", beta, of).repartition(max(1, min(nodes.count(), 4 * self.wtx.sparkSession.sparkContext.defaultParallelism)))
            self.rules.append(dealt.mapInPandas(solve_some, kinds))
            return

        def solve(df: pd.DataFrame) -> pd.DataFrame:
            return below(Bitmaps(df[words("w", n)].to_numpy(np.int64), df[["w_pos", "w_neg"]].to_numpy(np.int64), ids), df.iloc[0])

        dealt = beside(self.wtx, nodes).select(*words("w", n), "w_pos", "w_neg", *words("s", n), "z", beta, of)
        self.rules.append(dealt.groupBy(*words("s", n)).applyInPandas(solve, kinds))


class TableRows:
    """Rows that hold a stem, as a written table of masks: what `local.mine_subtree` asks of rows, one job a node.

    A child's table is its parent's rows that have the child's item, projected to the items that are still open and compacted; it is deleted when the walk leaves the child. held: rows of all open nodes' tables.
    """

    def __init__(self, wtx: DataFrame, held: dict[str, int]):
        self.wtx, self.held, self.n = wtx, held, word_count(wtx)
        self.rows = wtx.count()
        held["now"] = held.get("now", 0) + self.rows
        held["most"] = max(held.get("most", 0), held["now"])

    def totals(self) -> tuple[int, int]:
        n, npos = M.totals(self.wtx)
        return npos, n - npos

    def counts(self, exts: Sequence[int]) -> tuple[dict[int, int], dict[int, int], int]:
        w = [F.col(c) for c in words("w", self.n)]
        has = lambda i: w[i // BITS].bitwiseAND(F.lit(1 << (i % BITS)).cast("bigint")) != 0
        sums = [F.sum(F.when(has(i), F.col(c)).otherwise(0)) for i in exts for c in ("w_pos", "w_neg")]
        got = [int(x or 0) for x in self.wtx.agg(*sums, F.sum(F.when(contains(w, [F.lit(v) for v in mask_of(exts, self.n)]), F.col("w_neg")).otherwise(0))).first()]
        return dict(zip(exts, got[0:-1:2], strict=True)), dict(zip(exts, got[1:-1:2], strict=True)), got[-1]

    def having(self, item: int, rest: Sequence[int]) -> TableRows:
        w = [F.col(c) for c in words("w", self.n)]
        mine = self.wtx.where(contains(w, [F.lit(v) for v in mask_of([item], self.n)]))
        open_ = mine.select(*[c.bitwiseAND(F.lit(v).cast("bigint")).alias(f"w{k}") for k, (c, v) in enumerate(zip(w, mask_of(rest, self.n), strict=True))], "w_pos", "w_neg")
        return TableRows(stored(open_.groupBy(*words("w", self.n)).agg(F.sum("w_pos").alias("w_pos"), F.sum("w_neg").alias("w_neg")), "projection"), self.held)

    def release(self) -> None:
        self.held["now"] -= self.rows
        released(self.wtx)


def depth_first(wtx: DataFrame, items: list[tuple[int, int, int]], r: Resolved, opts: MineOptions, flush: int = 100_000) -> tuple[DataFrame, list[tuple]]:
    """Depth first at every level, over stored projections (`TableRows`). Rules are written whenever `flush` of them wait."""
    n, spark, began = word_count(wtx), wtx.sparkSession, time.time()
    kinds = ", ".join([*(f"{c} bigint" for c in words("s", n)), "pos bigint, neg bigint, z0 double"])
    waiting: list[Rule] = []
    written: list[DataFrame] = []

    def write() -> None:
        written.append(stored(spark.createDataFrame([(*mask_of(items, n), p, q, z) for items, p, q, z in waiting], kinds), "rules"))
        waiting.clear()

    def emit(rule: Rule) -> None:
        waiting.append(rule)
        if len(waiting) >= flush:
            write()

    held: dict[str, int] = {}
    stats: dict[str, int] = {}
    mine_subtree(TableRows(wtx, held), (), [i for i, _, _ in items], r.base, float("inf"), r.minsup, r.minconf, r.imp, r.max_len, opts.order, opts.use_bounds, opts.constraints, stats, emit)
    write()
    out = written[0]
    for more in written[1:]:
        out = out.unionByName(more)
    nodes = stats.get("counted", 0)
    return out, [("dfs", stats.get("height", 0), nodes, nodes, 0, 0, 0, 0, 0, out.count(), nodes, held["most"], time.time() - began)]


def blocks_of(wtx: DataFrame, ids: Sequence[int]) -> DataFrame:
    """The bitmap blocks of a table, written once for all runs on it."""
    known = wtx.__dict__.setdefault("bit_blocks", {})
    if tuple(ids) not in known:
        known[tuple(ids)] = bit_blocks(wtx, ids)
    return known[tuple(ids)]


def mine_candidates(wtx: DataFrame, items: list[tuple[int, int, int]], r: Resolved, opts: MineOptions) -> tuple[DataFrame, list[tuple]]:
    """All rules that are frequent, confident and better than their tree ancestors (s0.., pos, neg, z0), and the run's figures."""
    if opts.traversal == "dfs":
        return depth_first(wtx, items, r, opts)
    run = _Run(wtx, items, r, opts)
    spark = wtx.sparkSession
    root = Fr.seed_root(spark, items, r, run.n)
    rows = wtx.count()
    mode = "hybrid" if opts.traversal == "auto" else opts.traversal
    run.all_fit = rows <= opts.handoff_rows
    if not run.all_fit and items and opts.counting == "auto" and opts.traversal in ("auto", "bfs"):
        run.blocks = blocks_of(wtx, run.ids)
    if mode == "bfs":
        run.levels(root, 0, wtx, "bfs")
    else:
        seeded = replace(opts, seed="pairs")
        top = _Run(wtx, items, r, seeded)
        began = time.time()
        table = spark.createDataFrame([(*[0] * run.n, i, p, q) for i, p, q in items], ", ".join([*(f"{c} bigint" for c in words("s", run.n)), "item int, pos bigint, neg bigint"]))
        counted = stored(Fr.prune_counted(Fr.attach(root, table), r, opts), "counted")
        children = top.children(counted)
        run.rules += [*top.rules, Fr.emit_heads(children, r)]
        nodes = Fr.prune_uncounted(children, r, opts).where("reason is null and size(exts) > 0").drop("reason", "z0")
        nodes = stored(nodes, "nodes")
        run.noted(mode, 0, 1, counted, root, 0, 0, rows, began)
        if r.max_len is None or r.max_len > 1:
            if rows <= opts.handoff_rows:
                run.subtrees(nodes, all_fit=True)
            else:
                run.levels(nodes if run.blocks is not None else run.handed_off(nodes), 1, wtx, "hybrid")
    out = run.rules[0]
    for more in run.rules[1:]:
        out = out.unionByName(more)
    return stored(out, "candidates"), run.stats


def exactly_lean(rules: DataFrame, wtx: DataFrame, minimp: float) -> DataFrame:
    """Rules that beat their best sub-rule by minimp in whole numbers: pos * n_sub - pos_sub * n >= minimp * n * n_sub, with minimp as written."""
    n = word_count(wtx)
    one = lambda k: F.aggregate("best_sub", F.lit(0).cast("bigint"), lambda a, i: F.when(F.floor(i / BITS) == k, a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(i, F.lit(BITS)).cast("int")))).otherwise(a))
    subs = rules.select(*[one(k).alias(f"s{k}") for k in range(n)]).distinct()
    counts = M.count_sets(wtx, subs).select(*[F.col(a).alias(b) for a, b in zip(words("s", n), words("t", n), strict=True)], F.col("pos").alias("t_pos"), (F.col("pos") + F.col("neg")).alias("t_n"))
    scale = 10**12
    whole = lambda c: c.cast("decimal(38,0)")
    own = F.col("pos") + F.col("neg")
    gain = whole(F.col("pos")) * F.col("t_n") - whole(F.col("t_pos")) * own
    enough = whole(gain * F.lit(scale).cast("decimal(13,0)")) >= whole(F.lit(int(Decimal(str(minimp)) * scale)).cast("decimal(13,0)") * whole(own * F.lit(1)) * F.col("t_n"))
    keyed = rules.withColumns({f"t{k}": one(k) for k in range(n)})
    return keyed.join(counts, words("t", n)).where(enough).select(*rules.columns)


def finished(rules: DataFrame, r: Resolved, labels: Sequence[str] | None = None, target: str = "target") -> DataFrame:
    """The result's columns from s0.., pos, neg and, where known, improvement, best_sub, best_sub_conf."""
    n = word_count(rules, "s")
    s = [F.col(c) for c in words("s", n)]
    items = item_array(s, range(n * BITS))
    p, q, total, npos = F.col("pos"), F.col("neg"), F.lit(r.n), F.lit(r.npos)
    out = rules.withColumn("antecedent", items)
    named = F.transform("antecedent", lambda i: F.get(F.array(*[F.lit(x) for x in labels]), i)) if labels else F.transform("antecedent", lambda i: i.cast("string"))
    extra = [c for c in ("improvement", "best_sub", "best_sub_conf") if c in rules.columns]
    return out.select(
        *words("s", n), F.lit(target).alias("target"), "antecedent", F.array_join(named, " & ").alias("labels"), F.size("antecedent").alias("size"), "pos", "neg",
        (p / total).alias("support_frac"), M.coverage(p, npos).alias("coverage"), M.confidence(p, q).alias("confidence"), M.lift(p, q, total, npos).alias("lift"), M.conviction(p, q, total, npos).alias("conviction"), *extra,
    )


def mine_masks(wtx: DataFrame, m: int, thr: Thresholds, opts: MineOptions = MineOptions(), labels: Sequence[str] | None = None, target: str = "target") -> MineResult:  # noqa: B008
    """Mines weighted masks of m items."""
    n, npos = M.totals(wtx)
    r = M.resolve(thr, n, npos)
    began = time.time()
    singles = single_counts(wtx, m)
    items = [x for x in singles if x[0] not in opts.must_not and ("sup" not in opts.use_bounds or x[1] >= r.minsup)]
    if len(items) <= 0.8 * m:
        wtx = stored(project_items(wtx, [i for i, _, _ in items]), "wtx")
    cands, stats = mine_candidates(wtx, items, r, opts)
    if opts.must:
        s = [F.col(c) for c in words("s", word_count(wtx))]
        cands = cands.where(contains(s, [F.lit(v) for v in mask_of(opts.must, word_count(wtx))]))
    if opts.constraints:
        cands = cands.where(_allowed(cands, opts, [i for i, _, _ in items]))
    mined = time.time()
    if opts.refine == "none":
        rules = cands.drop("z0")
    else:
        peers = cands if r.minimp is None else drop_by_peers(cands, r.minimp - SLACK)
        if opts.refine == "peers_only":
            rules = peers.drop("z0")
        elif opts.refine == "naive":
            from .refine import refine_naive

            rules = refine_naive(stored(peers, "peers"), wtx).drop("z0")
            rules = stored(rules if r.minimp is None else rules.where(F.col("improvement") >= r.minimp - SLACK), "rules")
        else:
            rules = refine_rules(peers, wtx, r.minimp, blocks=wtx.__dict__.get("bit_blocks", {}).get(ids := tuple(i for i, _, _ in items)), ids=ids).drop("z0")
        if r.minimp is not None and "improvement" in rules.columns:
            rules = exactly_lean(rules, wtx, r.minimp) if r.exact else rules.where(F.col("improvement") >= r.minimp)
    if r.minconf > 0:
        rules = rules.where(M.confidence(F.col("pos"), F.col("neg")) >= r.minconf)
    out = finished(rules, r, labels, target)
    spark = wtx.sparkSession
    seconds = {"mine": mined - began, "refine": time.time() - mined}
    catalog = spark.createDataFrame([(i, labels[i] if labels else str(i), p, q) for i, p, q in singles], "item_id int, label string, pos bigint, neg bigint")
    return MineResult(out, spark.createDataFrame(stats, STATS), catalog, wtx, r, seconds)


def mine_rules(df: DataFrame, target: Column, items: dict[str, Column], thr: Thresholds, opts: MineOptions = MineOptions(), name: str = "target") -> MineResult:  # noqa: B008
    """Mines a table. items: a label and a boolean Column for each item; `attribute_items` makes them from attributes."""
    wtx = stored(compact(encode_masks(df, list(items.values()), target)), "wtx")
    return mine_masks(wtx, len(items), thr, opts, list(items), name)


def attribute_items(df: DataFrame, attrs: Sequence[str], most_values: int = 1000) -> dict[str, Column]:
    """An item for each value of each attribute, from one distinct pass."""
    pairs = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.col(f"`{a}`").cast("string").alias("v")) for a in attrs])).alias("x")
    got = df.select(pairs).select("x.*").where("v is not null").distinct().limit(most_values + 1).collect()
    if len(got) > most_values:
        raise ValueError(f"more than {most_values} attribute values: bin the attributes first")
    return {f"{r.a}={r.v}": F.col(f"`{r.a}`").cast("string") == r.v for r in sorted(got)}


def mine_segments(df: DataFrame, segment: str, w: Sequence[str], thr: Thresholds, m: int) -> DataFrame:
    """Independent mining of each segment of compacted masks in its own task: (segment, s0, pos, neg, improvement). For segments whose masks fit in a task."""

    def solve(batch: pd.DataFrame) -> pd.DataFrame:
        has = (batch["w0"].to_numpy()[:, None] >> np.arange(m)) & 1 == 1
        weight = batch[["w_pos", "w_neg"]].to_numpy(np.int64)
        npos, nneg = weight.sum(0).tolist()
        r = M.resolve(thr, npos + nneg, npos)
        got = mine_subtree(ArrayRows(has, weight), (), list(range(m)), r.base, float("inf"), r.minsup, r.minconf, r.imp, r.max_len, "loss_desc", frozenset({"sup", "conf", "imp_a", "imp_b"}))
        rows = []
        for items, p, q, _ in got:
            best = r.base
            for k in range(1, (1 << len(items)) - 1):
                sub = [i for b, i in enumerate(items) if k >> b & 1]
                rows_in = has[:, sub].all(1)
                a, b = weight[rows_in].sum(0).tolist()
                best = max(best, a / (a + b) if a + b else 0.0)
            if p / (p + q) - best >= r.imp:
                rows.append((batch[segment].iloc[0], sum(1 << i for i in items), p, q, p / (p + q) - best))
        return pd.DataFrame(rows, columns=[segment, "s0", "pos", "neg", "improvement"])

    kind = dict(df.dtypes)[segment]
    return df.select(segment, *w, "w_pos", "w_neg").groupBy(segment).applyInPandas(solve, f"{segment} {kind}, s0 bigint, pos bigint, neg bigint, improvement double")


