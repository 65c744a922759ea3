"""Accuracy and cost measures of estimates held against exact eccentricities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def paired(est: DataFrame, ecc: DataFrame) -> DataFrame:
    """e, est, n: how many nodes have each pair; sums over these do not depend on the order of rows.

    Every node of ecc counts: one without an estimate has est null, is not exact and has an error of one.
    """
    return ecc.join(est, "id", "left").groupBy("e", "est").agg(F.count(F.lit(1)).alias("n"))


def accuracy(est: DataFrame, ecc: DataFrame) -> DataFrame:
    """cr (share exact) and are (mean relative error over nodes with e > 0), rounded to 6 digits."""
    n = F.col("n")
    error = F.abs(F.col("e") - F.coalesce("est", F.lit(0))) / F.col("e")
    return paired(est, ecc).agg(
        F.round(F.sum(F.when(F.col("e") == F.col("est"), n).otherwise(0)) / F.sum(n), 6).alias("cr"),
        F.round(F.sum(F.when(F.col("e") > 0, error * n).otherwise(0)) / F.sum(F.when(F.col("e") > 0, n)), 6).alias("are"),
    )


def approx_ok_ratio(est: DataFrame, ecc: DataFrame, delta: float) -> DataFrame:
    """Share of nodes with e / (1 + delta) <= est <= e."""
    ok = (F.col("e") <= F.lit(1 + delta) * F.col("est") + 1e-9) & (F.col("est") <= F.col("e"))
    return paired(est, ecc).agg(F.round(F.sum(F.when(ok, F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("ok"))


def constant_factor_range(est: DataFrame, ecc: DataFrame) -> DataFrame:
    """least and greatest est / e."""
    return paired(est, ecc).where("e > 0").agg(F.round(F.min(F.col("est") / F.col("e")), 6).alias("least"), F.round(F.max(F.col("est") / F.col("e")), 6).alias("greatest"))


def median_are(runs: DataFrame) -> DataFrame:
    return runs.groupBy("method").agg(F.round(F.expr("percentile(are, 0.5)"), 6).alias("median_are"))


def success_rate(verdicts: DataFrame, good: str) -> DataFrame:
    return verdicts.agg(F.round(F.avg(F.expr(good).cast("int")), 6).alias("rate"))
