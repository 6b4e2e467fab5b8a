"""User functions: SQL functions and views over rules, an Arrow-batched label renderer, an entropy aggregate, table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from .fixtures import LINE12
from .mine import mine_masks
from .model import Thresholds
from .oracle import lean, power_set
from .queries import add, power


def register(spark: SparkSession) -> None:
    """lr_conf, lr_lift and lr_conviction as SQL functions that the optimizer inlines, and proper_subsets as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lr_conf(pos BIGINT, neg BIGINT) RETURNS DOUBLE RETURN CASE WHEN pos + neg > 0 THEN pos / (pos + neg) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lr_lift(pos BIGINT, neg BIGINT, n BIGINT, npos BIGINT) RETURNS DOUBLE RETURN CASE WHEN pos + neg > 0 AND npos > 0 THEN pos * n / ((pos + neg) * npos) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lr_conviction(pos BIGINT, neg BIGINT, n BIGINT, npos BIGINT) RETURNS DOUBLE RETURN CASE WHEN neg > 0 AND n > 0 THEN (n - npos) * (pos + neg) / (n * neg) END")
    spark.udtf.register("proper_subsets", ProperSubsets)


def register_views(spark: SparkSession, rules: DataFrame, catalog: DataFrame) -> None:
    rules.createOrReplaceTempView("lr_rules")
    catalog.createOrReplaceTempView("lr_items")


@udtf(returnType=T.StructType([T.StructField("s", T.LongType()), T.StructField("sub", T.LongType())]))
class ProperSubsets:
    """(s, sub) for every proper subset of a mask, the empty one included."""

    def eval(self, s: int) -> Iterator[tuple[int, int]]:
        if s is None:
            return
        sub = s
        while sub:
            sub = (sub - 1) & s
            yield s, sub


def q_sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    wtx = LINE12.wtx(spark, sf_dir)
    got = mine_masks(wtx, 12, Thresholds(mincov=0.2, minimp=0.02), labels=LINE12.labels)
    register_views(spark, got.rules, got.catalog)
    n, npos = got.resolved.n, got.resolved.npos
    return spark.sql(f"SELECT s0 AS s, lr_conf(pos, neg) AS c, lr_lift(pos, neg, {n}L, {npos}L) AS l, lr_conviction(pos, neg, {n}L, {npos}L) AS v FROM lr_rules")


add("q_sql_functions", q_sql_functions, lean(LINE12, 0.2, minimp=0.02, columns="s, conf AS c, CAST(pos * (SELECT n FROM tot) AS DOUBLE) / CAST((pos + neg) * (SELECT npos FROM tot) AS DOUBLE) AS l, CASE WHEN neg > 0 THEN CAST(((SELECT n FROM tot) - (SELECT npos FROM tot)) * (pos + neg) AS DOUBLE) / CAST((SELECT n FROM tot) * neg AS DOUBLE) END AS v"))


def label_udf(labels: tuple[str, ...]):  # noqa: ANN201
    @pandas_udf("string")
    def render(mask: pd.Series) -> pd.Series:
        return pd.Series([" & ".join(x for k, x in enumerate(labels) if m >> k & 1) for m in mask.to_numpy()])

    return render


def q_udf_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    ps = power(spark, sf_dir).where(F.bit_count("s") <= 2)
    return ps.select("s", label_udf(LINE12.labels)("s").alias("rule"))


_NAMES = " UNION ALL ".join(f"SELECT {k} AS k, '{x}' AS x" for k, x in enumerate(LINE12.labels))
add("q_udf_label", q_udf_label, power_set(LINE12) + f",\nnm AS ({_NAMES})\nSELECT s, coalesce(string_agg(x, ' & ' ORDER BY k), '') AS rule FROM ps LEFT JOIN nm ON (s >> k) & 1 = 1 WHERE bit_count(s) <= 2 GROUP BY s")


@pandas_udf(T.DoubleType())
def target_entropy(pos: pd.Series, neg: pd.Series) -> float:
    """Entropy in bits of the target within a group of weighted rows."""
    p, q = float(pos.sum()), float(neg.sum())
    if p + q == 0:
        return 0.0
    share = np.array([p, q]) / (p + q)
    share = share[share > 0]
    return float(-(share * np.log2(share)).sum())


def q_udaf_entropy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each item: the target's entropy among its rows."""
    wtx = LINE12.wtx(spark, sf_dir)
    item = F.explode(F.filter(F.sequence(F.lit(0), F.lit(11)), lambda i: F.call_function("shiftright", F.col("w0"), i).bitwiseAND(F.lit(1).cast("bigint")) == 1)).alias("item")
    return wtx.select(item, "w_pos", "w_neg").groupBy("item").agg(target_entropy("w_pos", "w_neg").alias("entropy"))


add("q_udaf_entropy", q_udaf_entropy)


def q_udtf_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Improvement of chosen rules by the table function and a join with the power set."""
    register(spark)
    ps = power(spark, sf_dir)
    ps.createOrReplaceTempView("lr_power")
    return spark.sql("SELECT r.s, max(b.conf) AS best FROM (SELECT s FROM lr_power WHERE s IN (67, 514, 3075)) r, LATERAL proper_subsets(r.s) x JOIN lr_power b ON b.s = x.sub GROUP BY r.s")


add("q_udtf_subsets", q_udtf_subsets, power_set(LINE12) + "\nSELECT a.s, max(b.conf) AS best FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s WHERE a.s IN (67, 514, 3075) GROUP BY a.s")
