"""Decisions taken before a plan is built, each with its reason."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SketchSpec
from ..operators import sketch as S
from ..sources.updates import preaggregate


@dataclass
class Plan:
    df: DataFrame
    exact: bool = False
    decisions: list[str] = field(default_factory=list)

    def explain(self) -> str:
        return "\n".join(self.decisions)


def message_bytes(tasks: int, spec: SketchSpec) -> int:
    """Most bytes that map tasks hand to the exchange."""
    return tasks * spec.groups * (spec.counters + 2) * 8


def plan_sketch(updates: DataFrame, spec: SketchSpec, tasks: int, task_memory: int = 1 << 30, distinct: int | None = None, repeats: float | None = None) -> Plan:
    """The total sketch by the cheapest way that fits.

    ``repeats``: updates per (task, element), where known; collapsing first pays when it exceeds the
    counters' cost over an exchange's. ``distinct``: distinct elements; where exact counts are cheaper than
    sketches the plan is those, (element, total), and says so in ``exact``.
    """
    says, rows = [], updates
    state = spec.groups * (spec.counters + 2) * 8
    if repeats is not None and repeats > 4 and spec.counters >= 10:
        rows = preaggregate(updates)
        says.append(f"collapse: {repeats:.1f} updates an element in a task")
    else:
        says.append("no collapse: partial sums already combine within a task")
    if distinct is not None and message_bytes(tasks, spec) > tasks * min(distinct, 10**12) * 24:
        says.append(f"exact counts are cheaper: {distinct} elements against {spec.groups} groups of {spec.counters} counters")
        return Plan(rows.groupBy("element").agg(F.sum("cnt").alias("total")), True, says)
    passes = max(1, -(-state // (task_memory // 4)))
    if spec.counters > S.WIDE:
        says.append(f"arrow: {spec.counters} counters outgrow generated code")
        return Plan(S.arrow_sketch(rows, spec), False, says)
    if passes == 1:
        says.append(f"one pass: {state} bytes of state a task")
        return Plan(S.sketch_total(rows, spec), False, says)
    says.append(f"{passes} passes over ranges of groups: {state} bytes of state a task")
    from ..functions.hashing import with_group

    placed = with_group(S.keyed(rows, spec), S.KEY, spec, "_place")
    out = None
    for p in range(passes):
        # a semi join, not a filter: a filter on the group would be pushed below the polynomial
        own = F.broadcast(placed.sparkSession.range(p, spec.groups, passes).select(F.col("id").cast("int").alias("_place")))
        part = S.sketch_total(placed.join(own, "_place", "left_semi").drop("_place"), spec)
        out = part if out is None else out.unionByName(part)
    return Plan(out, False, says)


def plan_heavy(updates: DataFrame, spec: SketchSpec, threshold: float, tasks: int, eps: float = 0.5, **known) -> Plan:
    """(element, total) of the heavy elements by the way that ``plan_sketch`` finds cheapest: exact counts, or
    sketch, alarm and poll."""
    from ..operators import detect

    plan = plan_sketch(updates, spec, tasks, **known)
    if plan.exact:
        return Plan(plan.df.where(F.col("total") >= threshold), True, plan.decisions)
    verdict = detect.flag_groups(plan.df, spec, threshold, eps)
    return Plan(detect.poll_groups(updates, verdict, spec, threshold), False, plan.decisions)


def split_bytes(spec: SketchSpec, per_task_share: float = 0.05) -> int:
    """``spark.sql.files.maxPartitionBytes`` at which a task's message is at most that share of its split."""
    return int(spec.groups * (spec.counters + 2) * 8 / per_task_share)
