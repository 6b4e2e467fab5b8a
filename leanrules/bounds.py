"""Upper bounds on what the rules below a search node can reach, as Columns over the node's counts.

A node is a stem with the items that it may still add; its rules contain the stem and lie within stem and items together. p: pos of the
stem; y: a lower bound of the neg count of stem and all items; z: best confidence among the stem's tree ancestors and itself; beta: an upper bound of
the smallest number of non-target rows that some stem item excludes from the rest of the stem (null: unbounded); lost(i): non-target rows of the stem without i.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .model import SLACK, Resolved


def conf_cap(x: Column, y: Column) -> Column:
    """Most confidence with at most x target rows and at least y others."""
    return F.when(x + y > 0, x / (x + y)).otherwise(F.lit(0.0))


def y_from_losses(neg: Column, losses: Column) -> Column:
    """Rows without the target that hold all items: those of the stem less, for each item, those that it loses."""
    return F.greatest(neg - losses, F.lit(0).cast("bigint"))


def y_from_parent(parent_long_neg: Column) -> Column:
    """A child's items are among its parent's."""
    return parent_long_neg


def y_uncounted(neg: Column, losses: Column, parent_long_neg: Column) -> Column:
    return F.greatest(y_from_parent(parent_long_neg), y_from_losses(neg, losses))


def y_counted(neg: Column, losses: Column, long_neg: Column) -> Column:
    """The same for a counted node whose items have become fewer since."""
    return F.greatest(long_neg, y_from_losses(neg, losses))


def y_from_sibling(y: Column, inside: Column, sibling_long_neg: Column) -> Column:
    """inside: whether stem and items lie within the stem and items of a sibling that was counted."""
    return F.when(inside, F.greatest(y, sibling_long_neg)).otherwise(y)


def imp_cap_by_conf(cap: Column, z: Column) -> Column:
    return cap - z


def imp_cap_direct(p: Column, y: Column, beta: Column, minsup: Column) -> Column:
    """Most improvement of a frequent rule: the gain over dropping the stem item that excludes fewest non-target rows is concave in the rule's pos, with its top at sqrt(y*y + y*beta)."""
    x = F.least(F.greatest(F.sqrt(y.cast("double") * y + y.cast("double") * beta), minsup.cast("double")), p.cast("double"))
    gain = x / (x + y) - x / (x + y + beta)
    return F.when(beta.isNull(), conf_cap(p, y)).when(beta == 0, F.lit(0.0)).when(x > 0, gain).otherwise(F.lit(0.0))


def next_z(z: Column, own: Column) -> Column:
    return F.greatest(z, own)  # greatest skips nulls: a stem without rows adds nothing


def next_beta(beta: Column, lost: Column) -> Column:
    return F.least(beta, lost)


def zero_beta(beta: Column) -> Column:
    return F.coalesce(beta == 0, F.lit(False))


def imp_cap(p: Column, y: Column, z: Column, beta: Column, minsup: Column) -> Column:
    return F.least(imp_cap_by_conf(conf_cap(p, y), z), imp_cap_direct(p, y, beta, minsup))


def sup_cap(p: Column) -> Column:
    return p


def dead_reason(p: Column, y: Column, z: Column, beta: Column, r: Resolved, use: frozenset[str]) -> Column:
    """The first bound that rules out every rule of a node: 'sup', 'conf', 'imp_a', 'imp_b'; null if none does."""
    out = F.when(F.lit("sup" in use) & (sup_cap(p) < r.minsup), "sup")
    if "conf" in use and r.minconf > 0:
        out = out.when(conf_cap(p, y) < r.minconf - SLACK, "conf")
    if r.minimp is not None:
        if "imp_a" in use:
            out = out.when(imp_cap_by_conf(conf_cap(p, y), z) < r.minimp - SLACK, "imp_a")
        if "imp_b" in use:
            out = out.when(imp_cap_direct(p, y, beta, F.lit(r.minsup)) < r.minimp - SLACK, "imp_b")
    return out


def is_dead(p: Column, y: Column, z: Column, beta: Column, r: Resolved, use: frozenset[str]) -> Column:
    return dead_reason(p, y, z, beta, r, use).isNotNull()
