"""Connected components of an edge table by alternating star rounds, each written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(node, component): each node of an edge with the least node that it reaches.

    Every round hangs each node's neighbours on the least of them. Only aggregates and equi-joins are used, so a hub with very many
    neighbours is combined before shuffling and split by skew handling. Edges with a null end are ignored.
    """
    x, y = F.col(a), F.col(b)
    now = stored(edges.where(x != y).select(F.greatest(x, y).alias("hi"), F.least(x, y).alias("lo")).distinct(), "edges")
    mark = None
    for _ in range(rounds):
        state = now.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if state == mark or not state[0]:
            return now.select(F.col("hi").alias("node"), F.col("lo").alias("component")).union(now.select("lo", "lo").distinct())
        mark = state
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(now.select("lo", "hi"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").where("v <> m").select(F.col("v").alias("hi"), F.col("m").alias("lo"))
        # an edge to a smaller neighbour is also seen from that neighbour; its own edge to m keeps the tree whole
        large = large.union(least.where("u <> m").select(F.col("u").alias("hi"), F.col("m").alias("lo"))).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").select(F.explode(F.array(F.struct(F.col("hi"), F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e")).select("e.*")
        now = stored(small.where("hi <> lo").distinct(), "edges")
    raise RuntimeError(f"components did not settle in {rounds} rounds")
