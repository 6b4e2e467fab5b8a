"""Parameters, results, and what the modules share about masks and storage."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Items in one mask word; the sign bit and one more stay unused.
BITS = 62
#: Slack below which a bound counts as reaching a threshold, so rounding never prunes.
SLACK = 1e-12


@dataclass(frozen=True)
class AntiMonotone:
    """A user constraint g(items) >= least, where g never rises as items are added. weights: per item; agg: 'min' or 'neg_sum' or 'size'."""

    name: str
    weights: dict[int, float]
    agg: str
    least: float

    def holds(self, items: Sequence[int]) -> bool:
        values = [self.weights.get(i, 0.0) for i in items]
        got = {"min": min(values, default=float("inf")), "neg_sum": -sum(values), "size": -float(len(values))}[self.agg]
        return got >= self.least

    def column(self, items: Column) -> Column:
        table = F.create_map(*[x for i, w in self.weights.items() for x in (F.lit(i), F.lit(float(w)))]) if self.weights else F.create_map(F.lit(-1), F.lit(0.0))
        values = F.transform(items, lambda i: F.coalesce(F.try_element_at(table, i), F.lit(0.0)))
        got = {"min": F.coalesce(F.array_min(values), F.lit(float("inf"))), "neg_sum": -F.aggregate(values, F.lit(0.0), lambda a, v: a + v), "size": -F.size(values).cast("double")}[self.agg]
        return got >= self.least


@dataclass(frozen=True)
class Thresholds:
    """Exactly one of minsup (rows with antecedent and target) and mincov (share of the target's rows). Of minconf, minlift and minconviction the strictest wins."""

    minsup: int | None = None
    mincov: float | None = None
    minconf: float | None = None
    minlift: float | None = None
    minconviction: float | None = None
    minimp: float | None = None
    max_len: int | None = None
    exact: bool = False

    @staticmethod
    def low_defaults() -> Thresholds:
        """Weak settings to tighten afterwards: a rule must cover a twentieth of the target, beat the base rate and its sub-rules by .002."""
        return Thresholds(mincov=0.05, minimp=0.002, minlift=1.0)


@dataclass(frozen=True)
class MineOptions:
    seed: str = "pairs"  # or 'root'
    order: str = "loss_desc"
    traversal: str = "auto"  # 'bfs', 'dfs', 'hybrid'
    peers: bool = False
    peer_support: bool = False
    counting: str = "auto"
    use_bounds: frozenset[str] = frozenset({"sup", "conf", "imp_a", "imp_b"})
    prune_uncounted: bool = True
    prune_rounds: int = 3
    refine: str = "search"  # 'naive', 'peers_only', 'none'
    constraints: tuple[AntiMonotone, ...] = ()
    max_nodes: int = 2_000_000
    handoff_rows: int = 1_000_000
    must: tuple[int, ...] = ()
    must_not: tuple[int, ...] = ()


@dataclass
class Resolved:
    """Thresholds as numbers. n: rows; npos: the target's rows."""

    n: int
    npos: int
    minsup: int
    minconf: float
    minimp: float | None
    max_len: int | None
    exact: bool = False

    @property
    def base(self) -> float:
        return self.npos / self.n if self.n else 0.0

    @property
    def imp(self) -> float:
        return -1e300 if self.minimp is None else self.minimp


@dataclass
class MineResult:
    rules: DataFrame
    stats: DataFrame
    catalog: DataFrame
    wtx: DataFrame
    resolved: Resolved
    seconds: dict[str, float] = field(default_factory=dict)

    def explain(self, items: Sequence[int]) -> DataFrame:
        from .refine import explain_rule

        return explain_rule(self.wtx, items)


class NodeLimit(RuntimeError):
    """The frontier is larger than max_nodes."""


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster shares; one of our own only where none is set."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        path = f"file://{tempfile.mkdtemp(prefix='leanrules-')}"
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Written to the shared folder and read back: what follows does not depend on this plan or on executors that may go."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def released(df: DataFrame) -> None:
    """Deletes a stored table that nothing reads any more."""
    context = df.sparkSession.sparkContext
    path = context._jvm.org.apache.hadoop.fs.Path(df.stored_at) if getattr(df, "stored_at", None) else None
    if path:
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)


def words(prefix: str, count: int) -> list[str]:
    return [f"{prefix}{k}" for k in range(count)]


def word_count(df: DataFrame, prefix: str = "w") -> int:
    n = 0
    while f"{prefix}{n}" in df.columns:
        n += 1
    return n


def mask_of(items: Sequence[int], count: int) -> list[int]:
    out = [0] * count
    for i in items:
        out[i // BITS] |= 1 << (i % BITS)
    return out


def bit(cols: Sequence[Column], item: Column) -> Column:
    """Whether a mask has an item that is itself a column."""
    word = F.get(F.array(*cols), F.floor(item / BITS).cast("int")) if len(cols) > 1 else cols[0]
    return F.call_function("shiftright", word, F.pmod(item, F.lit(BITS)).cast("int")).bitwiseAND(F.lit(1).cast("bigint")) == 1


def with_item(cols: Sequence[Column], item: Column) -> list[Column]:
    """The mask words with one more item."""
    one = lambda k: F.when(F.floor(item / BITS) == k, F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(item, F.lit(BITS)).cast("int"))).otherwise(F.lit(0).cast("bigint"))
    return [c.bitwiseOR(one(k)) for k, c in enumerate(cols)]


def contains(big: Sequence[Column], small: Sequence[Column]) -> Column:
    out = big[0].bitwiseAND(small[0]) == small[0]
    for b, s in zip(big[1:], small[1:], strict=True):
        out = out & (b.bitwiseAND(s) == s)
    return out


def item_array(cols: Sequence[Column], items: Sequence[int]) -> Column:
    """The sorted items of a mask."""
    return F.filter(F.array(*[F.lit(i) for i in sorted(items)]).cast("array<int>"), lambda i: bit(cols, i))
