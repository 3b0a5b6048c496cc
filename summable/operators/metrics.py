"""Costs and accuracy of runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SketchSpec
from .baselines import local_counts


def comm_counters(nodes: int, spec: SketchSpec) -> int:
    return nodes * spec.groups * spec.counters


def comm_bytes(nodes: int, spec: SketchSpec, counter_bytes: int = 4) -> int:
    return comm_counters(nodes, spec) * counter_bytes


def raw_bytes(updates: DataFrame, label_bytes: int = 4, counter_bytes: int = 4) -> DataFrame:
    """One row: distinct (node, element) pairs and their bytes."""
    return local_counts(updates).agg(F.count("*").alias("pairs")).select("pairs", (F.col("pairs") * (label_bytes + counter_bytes)).alias("raw_bytes"))


def comm_ratio(updates: DataFrame, nodes: int, spec: SketchSpec, counter_bytes: int = 4, label_bytes: int = 4) -> DataFrame:
    sent = comm_bytes(nodes, spec, counter_bytes)
    return raw_bytes(updates, label_bytes, counter_bytes).select("raw_bytes", F.lit(sent).cast("long").alias("sketch_bytes"), (F.lit(float(sent)) / F.col("raw_bytes")).alias("ratio"))


def node_memory(spec: SketchSpec) -> int:
    """Counters a node holds."""
    return spec.groups * spec.counters


def update_ops(spec: SketchSpec) -> dict:
    """Work for one update: sign functions taken from so many polynomials, and additions."""
    return {"signs": spec.counters, "additions": spec.counters, "polynomials": 1 + spec.rows * spec.slices}


def rates(groups: DataFrame, by: list[str], trials: int) -> DataFrame:
    """Miss and false-alarm rates from (by..., g, trial, grp, heavy, flagged) rows of groups in use.

    Groups without elements are never flagged; they count in the false-alarm rate's base.
    """
    got = groups.groupBy(*by, "g").agg(
        F.count_if("heavy").alias("heavy"), F.count_if(F.col("heavy") & ~F.col("flagged")).alias("missed"), F.count_if(~F.col("heavy") & F.col("flagged")).alias("false_alarms"),
    )
    base = F.col("g") * trials - F.col("heavy")
    return got.select(*by, "g", "heavy", "missed", "false_alarms", F.try_divide("missed", "heavy").alias("miss_rate"), F.try_divide(F.col("false_alarms"), base).alias("false_alarm_rate"))


def plan_costs(df: DataFrame) -> dict:
    """Exchanges, broadcasts and Python steps of a plan, by name."""
    import re

    text = df._jdf.queryExecution().executedPlan().toString()
    return {
        "exchanges": len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single|round)", text)),
        "broadcasts": text.count("BroadcastExchange"), "python": len(re.findall(r"MapInArrow|MapInPandas|ArrowEvalPython|BatchEvalPython|FlatMapGroups", text)),
    }


def spark_costs(df: DataFrame) -> dict:
    """Runs a query's plan and reads its own figures: seconds, bytes and rows that its exchanges wrote, spill,
    peak memory of its operators, and rows that came out."""
    import time

    from py4j.protocol import Py4JError

    execution = df._jdf.queryExecution()
    began = time.time()
    rows = execution.toRdd().count()
    found = {"seconds": time.time() - began, "rows": rows, "shuffle_bytes": 0, "shuffle_rows": 0, "spill_bytes": 0, "peak_bytes": 0}
    kinds = {"shuffleBytesWritten": "shuffle_bytes", "shuffleRecordsWritten": "shuffle_rows", "spillSize": "spill_bytes", "peakMemory": "peak_bytes"}
    todo = [execution.executedPlan()]
    while todo:
        node = todo.pop()
        name = node.nodeName()
        if name.startswith("ReusedExchange"):
            continue  # counted where it was made
        if name.startswith("AdaptiveSparkPlan"):
            todo.append(node.executedPlan())
            continue
        try:
            todo.append(node.plan())  # a query stage
            continue
        except Py4JError:
            pass
        for metric, column in kinds.items():
            value = node.metrics().get(metric)
            if value.isDefined():
                found[column] += value.get().value()
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return found


def rounds(run) -> int:
    """Round trips of a run: the totals, sketches and polls that its protocol asked of the nodes."""
    return len(run.rounds)
