"""Protocols: who learns what in which round, and how the number of groups is chosen."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import bounds
from ..model import SketchSpec
from ..operators import detect, sizing
from ..operators import sketch as S


@dataclass
class Detection:
    """A run's specification and lazy results."""

    spec: SketchSpec
    threshold: float
    eps: float
    sketch: DataFrame
    verdict: DataFrame
    heavy: DataFrame
    rounds: tuple[str, ...]

    def sizes(self) -> DataFrame:
        """Flagged groups with both size estimates."""
        sized = sizing.size_debiased(sizing.size_simple(self.verdict), self.spec.groups)
        return sized.where("flagged")


def bags(updates: DataFrame) -> DataFrame:
    """Nodes' bags (node, element, cnt), written once: every later round reads them and not the source.

    Worth it where an update is dear to make (text that is split) or repeats; the write is the nodes' own
    storage, and the rounds' messages stay sketches.
    """
    from ..sources.storage import materialise
    from ..sources.updates import preaggregate

    return materialise(preaggregate(updates), "bags")


def run(updates: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5, rounds=("sketch", "poll")) -> Detection:
    total = S.sketch_total(updates, spec)
    verdict = detect.flag_groups(total, spec, threshold, eps)
    return Detection(spec, threshold, eps, total, verdict, detect.poll_groups(updates, verdict, spec, threshold), tuple(rounds))


def detect_gap_only(updates: DataFrame, threshold: float, lam: float, n: int, **spec) -> Detection:
    """Groups from the number of elements and the gap alone; one round and the poll."""
    return run(updates, SketchSpec(groups=bounds.groups_from_gap(n, lam), **spec), threshold)


def grand_total(updates: DataFrame) -> int:
    """Nodes send their totals, the centre adds them: one number to the driver."""
    by_node = updates.groupBy("node").agg(F.sum("cnt").alias("m"))
    return by_node.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("f1")).first()["f1"]


def detect_with_total(updates: DataFrame, threshold: float, bound: float, eps: float = 0.5, beta: float = 9.0, rounding: str = "ceil", **spec) -> Detection:
    """Two phases: the grand total first, then sketches of as few groups as it allows."""
    lam = bound / threshold
    if eps >= bounds.max_eps(lam):
        raise ValueError(f"eps must stay below {bounds.max_eps(lam):.3f} for this gap")
    total = grand_total(updates)
    groups = bounds.groups_from_total(max(total, 1), bound, lam, eps, beta, rounding)
    return run(updates, SketchSpec(groups=groups, **spec), threshold, eps, ("total", "sketch", "poll"))


def detect_fixed(updates: DataFrame, threshold: float, groups: int, eps: float = 0.5, **spec) -> Detection:
    """No gap known and no guarantee: a fixed number of groups."""
    return run(updates, SketchSpec(groups=groups, **spec), threshold, eps)


def groups_for(expected: float | None, bound: float, lam: float, start: int, eps: float = 0.5, beta: float = 9.0) -> int:
    """Groups of a window whose total is expected to be ``expected``; ``start`` where nothing is known yet."""
    return start if expected is None else bounds.groups_from_total(max(expected, 1), bound, lam, eps, beta)


def plan_next_window(history: DataFrame, k: int, bound: float, lam: float, start: int = 100, eps: float = 0.5, beta: float = 9.0) -> DataFrame:
    """(window_start, mass, expected, groups): each window's groups from the mean total of the ``k``
    windows before it and the absolute ``bound``; its own total is known too late to count. The first
    window has ``start`` groups. Windows are few beside their updates: they are put in one order."""
    w = W.orderBy("window_start").rowsBetween(-k, -1)
    factor = lam**2 * beta * (1 + eps) / (1 - eps)
    planned = history.select("window_start", "mass", F.avg("mass").over(w).alias("expected"))
    exact = factor * F.col("expected") / float(bound)
    whole = F.when(F.abs(exact - F.round(exact)) < 1e-9 * F.greatest(F.lit(1.0), exact), F.round(exact)).otherwise(F.ceil(exact))
    return planned.withColumn("groups", F.when(F.col("expected").isNull(), F.lit(start)).otherwise(F.greatest(F.lit(1), whole)).cast("long"))


def sensitivity(total: float, bound: float, threshold: float, factors_bound, factors_total, eps: float = 0.5, beta: float = 5.0) -> list[dict]:
    """Groups chosen when the bound and the grand total are misjudged by factors."""
    out = []
    for fb in factors_bound:
        for ft in factors_total:
            b = bound * fb
            out.append({"bound_factor": fb, "total_factor": ft, "groups": bounds.groups_from_total(total * ft, b, b / threshold, eps, beta, "floor"), "collision": bounds.collision_total(b / threshold, eps, beta)})
    return out
