"""Alarms on summed sketches, polls of flagged groups, and refinement inside them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..model import SketchSpec
from . import sketch as S


def alarm_level(threshold: float, eps: float) -> float:
    return (1 - eps) * float(threshold) ** 2


def flag_groups(sk: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5, how: str = "mean") -> DataFrame:
    """(by..., grp, f2_hat, flagged): a group is flagged at or above (1 - eps) threshold^2."""
    verdict = S.estimate_f2(sk, spec, how).withColumn("flagged", F.col("f2_hat") >= alarm_level(threshold, eps))
    return verdict.drop("counters", "mass", "updates")


def has_heavy(sk: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5) -> DataFrame:
    """One row ``has_heavy``."""
    return flag_groups(sk, spec, threshold, eps).agg(F.coalesce(F.max("flagged"), F.lit(False)).alias("has_heavy"))


def in_flagged(updates: DataFrame, verdict: DataFrame, spec: SketchSpec) -> DataFrame:
    """Updates of flagged groups, elements kept. The flagged groups' numbers (at most ``groups``) are the
    small side of a semi join; an empty one lets adaptive execution skip the scan."""
    placed = hashing.with_group(updates.withColumn(S.KEY, hashing.fold_key("element", kind=spec.key_kind)), S.KEY, spec).drop(S.KEY)
    flagged = verdict.where("flagged").select("grp").distinct()
    small = F.broadcast(flagged) if spec.groups <= 5_000_000 else flagged
    return placed.join(small, "grp", "left_semi")


def poll_groups(updates: DataFrame, verdict: DataFrame, spec: SketchSpec, threshold: float) -> DataFrame:
    """(element, total) of all elements of flagged groups that reach the threshold: exact."""
    totals = in_flagged(updates, verdict, spec).groupBy("element").agg(F.sum("cnt").alias("total"))
    return totals.where(F.col("total") >= threshold)


def confirm(updates: DataFrame, heavy: DataFrame, threshold: float) -> DataFrame:
    """The centre's last question: (element, total) of polled elements, their totals asked of all nodes again."""
    asked = updates.join(heavy.select("element").distinct(), "element", "left_semi")
    return asked.groupBy("element").agg(F.sum("cnt").alias("total")).where(F.col("total") >= threshold)


def detect(updates: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5) -> tuple[DataFrame, DataFrame]:
    """(verdict, polled heavy elements), both lazy."""
    verdict = flag_groups(S.sketch_total(updates, spec), spec, threshold, eps)
    return verdict, poll_groups(updates, verdict, spec, threshold)


def drilldown_cost(updates: DataFrame, verdict: DataFrame, spec: SketchSpec) -> DataFrame:
    """One row: flagged groups, and the elements and rows that live in them."""
    inside = in_flagged(updates, verdict, spec).agg(F.count_distinct("element").alias("elements"), F.count("*").alias("rows"))
    return inside.crossJoin(verdict.agg(F.count_if("flagged").alias("flagged_groups")))


def refine(updates: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5, levels: int = 3, stop_at: int = 64) -> tuple[DataFrame, list[dict]]:
    """Repeat the method with fresh functions inside flagged groups, then poll what is left.

    Returns (element, total) and a line for each level. A level keeps the (node, element) counts of
    flagged groups only and writes them to the shared folder, so the next one reads what is left. The loop
    ends when at most ``stop_at`` elements are left, or a level left as many as it found.
    """
    from ..sources.storage import materialise

    rows, log, before = updates, [], None
    for level in range(levels):
        own = spec if level == 0 else spec.reseed(level)
        verdict = flag_groups(S.sketch_total(rows, own), own, threshold, eps)
        verdict = materialise(verdict.where("flagged").select("grp", "flagged"), "flagged")
        left = in_flagged(rows, verdict, own).groupBy("node", "element").agg(F.sum("cnt").alias("cnt"))
        rows = materialise(left, "candidates")
        left = rows.agg(F.count_distinct("element").alias("n")).first()["n"]
        log.append({"level": level, "flagged": verdict.count(), "groups": own.groups, "candidates": left})
        if left <= stop_at or left == before:
            break
        before = left
    totals = rows.groupBy("element").agg(F.sum("cnt").alias("total")).where(F.col("total") >= threshold)
    return totals, log


def flag_groups_exact(updates: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5) -> DataFrame:
    """The alarm with exact second moments: what is left of the error is collisions alone."""
    totals = updates.select(hashing.fold_key("element", kind=spec.key_kind).alias("key"), "cnt").groupBy("key").agg(F.sum("cnt").alias("c"))
    exact = F.sum(F.col("c").cast(S.EXACT) * F.col("c").cast(S.EXACT)).cast("double")
    f2 = hashing.with_group(totals, "key", spec).groupBy("grp").agg(exact.alias("f2_hat"))
    return f2.withColumn("flagged", F.col("f2_hat") >= alarm_level(threshold, eps))


def gap_population(updates: DataFrame, threshold: float, lam: float) -> DataFrame:
    """(element, total) strictly between lambda times the threshold and the threshold."""
    totals = updates.groupBy("element").agg(F.sum("cnt").alias("total"))
    return totals.where((F.col("total") > lam * threshold) & (F.col("total") < threshold))
