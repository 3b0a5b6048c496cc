"""How large the heavy element of a flagged group is."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def size_simple(verdict: DataFrame) -> DataFrame:
    """Root of the group's estimate: within a factor of sqrt(2) under the guarantees."""
    return verdict.withColumn("size_simple", F.sqrt(F.greatest(F.col("f2_hat"), F.lit(0.0))))


def size_debiased(verdict: DataFrame, groups: int, by: tuple[str, ...] = (), exclude_flagged: bool = False) -> DataFrame:
    """Less the mean estimate of the other groups, which removes the expected share of other elements.

    Groups that no update reached count with an estimate of zero. The sums are one small row per scope,
    joined back; with ``exclude_flagged`` flagged groups stay out of the mean.
    """
    counted = F.lit(True) if not exclude_flagged else ~F.col("flagged")
    sums = verdict.groupBy(*by).agg(F.sum(F.when(counted, F.col("f2_hat")).otherwise(0.0)).alias("_sum"), F.count_if(~counted).alias("_out"))
    sums = F.broadcast(sums)
    joined = verdict.join(sums, list(by)) if by else verdict.crossJoin(sums)
    inside = F.when(counted, F.col("f2_hat")).otherwise(0.0)
    others = F.lit(groups) - F.col("_out") - F.when(counted, 1).otherwise(0)
    mean = F.when(others > 0, (F.col("_sum") - inside) / others).otherwise(0.0)
    return joined.withColumn("size_debiased", F.sqrt(F.greatest(F.lit(0.0), F.col("f2_hat") - mean))).drop("_sum", "_out")
