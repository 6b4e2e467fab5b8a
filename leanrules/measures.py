"""Interest measures of rules, as Columns over counts, and thresholds turned into counts and confidences.

pos: rows with the antecedent and the target; neg: rows with the antecedent but not the target; n, npos: all rows and the target's rows.
"""

from __future__ import annotations

from decimal import ROUND_CEILING, Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .counting import MOST_BROADCAST, beside
from .model import Resolved, Thresholds, stored, word_count, words


def confidence(pos: Column, neg: Column) -> Column:
    """Null for an antecedent that no row has."""
    return F.when(pos + neg > 0, pos / (pos + neg))


def lift(pos: Column, neg: Column, n: Column, npos: Column) -> Column:
    return F.when((pos + neg > 0) & (npos > 0), pos * n / ((pos + neg) * npos))


def conviction(pos: Column, neg: Column, n: Column, npos: Column) -> Column:
    """Null where the rule has no exception; `is_exact` tells these from empty antecedents."""
    return F.when((neg > 0) & (n > 0), (n - npos) * (pos + neg) / (n * neg))


def is_exact(pos: Column, neg: Column) -> Column:
    return (neg == 0) & (pos > 0)


def coverage(pos: Column, npos: Column) -> Column:
    return F.when(npos > 0, pos / npos)


def lift_gain(improvement: Column, n: Column, npos: Column) -> Column:
    """Improvement on the scale of lift; it orders rules alike."""
    return F.when(npos > 0, improvement * n / npos)


def totals(wtx: DataFrame) -> tuple[int, int]:
    """(rows, the target's rows)."""
    r = wtx.agg(F.coalesce(F.sum(F.col("w_pos") + F.col("w_neg")), F.lit(0)).alias("n"), F.coalesce(F.sum("w_pos"), F.lit(0)).alias("npos")).first()
    return int(r.n), int(r.npos)


def base_rate(wtx: DataFrame) -> DataFrame:
    """(n, npos, base_rate): the confidence of the empty antecedent."""
    out = wtx.agg(F.sum(F.col("w_pos") + F.col("w_neg")).alias("n"), F.sum("w_pos").alias("npos"))
    return out.withColumn("base_rate", F.when(F.col("n") > 0, F.col("npos") / F.col("n")))


def count_sets(wtx: DataFrame, sets: DataFrame, keep: tuple[str, ...] = (), most: int = MOST_BROADCAST) -> DataFrame:
    """Adds pos and neg to item sets given as mask words s0, s1, ...; sets that no row has get zeros. Few sets are broadcast after a count; more meet the rows by an equi-join on their highest item."""
    n = word_count(wtx)
    s = words("s", n)
    got = beside(wtx, stored(sets.select(*s).distinct(), "sets"), most=most).groupBy(*s).agg(F.sum("w_pos").alias("pos"), F.sum("w_neg").alias("neg"))
    out = sets.select(*s, *keep).join(got, s, "left")
    return out.withColumn("pos", F.coalesce("pos", F.lit(0).cast("bigint"))).withColumn("neg", F.coalesce("neg", F.lit(0).cast("bigint")))


support = count_sets
count_rules = count_sets


def resolve_minsup(thr: Thresholds, npos: int) -> int:
    """In decimal arithmetic, so that .05 of 12177 is not a rounding accident; 1 at least."""
    if (thr.minsup is None) == (thr.mincov is None):
        raise ValueError("give exactly one of minsup and mincov")
    if thr.minsup is not None:
        return max(1, int(thr.minsup))
    return max(1, int((Decimal(str(thr.mincov)) * npos).to_integral_value(ROUND_CEILING)))


def conf_from_lift(minlift: float, n: int, npos: int) -> float:
    return minlift * npos / n if n else 0.0


def conf_from_conviction(minconviction: float, n: int, npos: int) -> float:
    return 1 - (n - npos) / n / minconviction if n and minconviction > 0 else 0.0


def resolve(thr: Thresholds, n: int, npos: int) -> Resolved:
    confs = [0.0]
    if thr.minconf is not None:
        confs.append(thr.minconf)
    if thr.minlift is not None:
        confs.append(conf_from_lift(thr.minlift, n, npos))
    if thr.minconviction is not None:
        confs.append(conf_from_conviction(thr.minconviction, n, npos))
    # no positive margin: improvement is not asked for
    return Resolved(n, npos, resolve_minsup(thr, npos), max(confs), thr.minimp if thr.minimp else None, thr.max_len, thr.exact)
