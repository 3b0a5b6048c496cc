"""The relational work around the methods: joins, grouping sets, windows and set operations on verdicts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .baselines import totals


def band_join(updates: DataFrame, threshold: float, lam: float) -> DataFrame:
    """(band, elements, mass): totals joined by range to the bands below, inside and above the gap."""
    spark = updates.sparkSession
    bands = spark.createDataFrame([("light", float("-inf"), lam * threshold), ("gap", lam * threshold, float(threshold)), ("heavy", float(threshold), float("inf"))], "band string, low double, high double")
    t = totals(updates)
    joined = t.join(F.broadcast(bands), (t["total"] >= bands["low"]) & (t["total"] < bands["high"]))
    return joined.groupBy("band").agg(F.count("*").alias("elements"), F.sum("total").alias("mass"))


def theta_grid(verdict: DataFrame, settings: list[tuple[float, float]]) -> DataFrame:
    """(threshold, eps, alarms) for many settings at once: a nested-loop join with a small grid."""
    grid = verdict.sparkSession.createDataFrame([(float(t), float(e)) for t, e in settings], "threshold double, eps double")
    hit = verdict.select("f2_hat").join(F.broadcast(grid), F.col("f2_hat") >= (1 - F.col("eps")) * F.col("threshold") * F.col("threshold"), "right")
    return hit.groupBy("threshold", "eps").agg(F.count("f2_hat").alias("alarms"))


def compare_verdicts(old: DataFrame, new: DataFrame) -> DataFrame:
    """(grp, change): alarms that are new, gone or kept between two snapshots."""
    a, b = old.where("flagged").select("grp", F.lit(1).alias("o")), new.where("flagged").select("grp", F.lit(1).alias("n"))
    change = F.when(F.col("o").isNull(), "new").when(F.col("n").isNull(), "gone").otherwise("kept")
    return a.join(b, "grp", "full").select("grp", change.alias("change"))


def set_operations(a: DataFrame, b: DataFrame) -> DataFrame:
    """(kind, n): sizes of union, intersection and differences of two sets of elements."""
    named = {"union": a.union(b).distinct(), "intersect": a.intersect(b), "only_a": a.exceptAll(a.intersect(b)), "only_b": b.exceptAll(a.intersect(b))}
    out = None
    for kind, df in named.items():
        row = df.agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def rank_nodes(updates: DataFrame) -> DataFrame:
    """Nodes by mass: row_number, rank, dense_rank, quartile and percent_rank."""
    mass = updates.groupBy("node").agg(F.sum("cnt").alias("mass"))
    by_mass = W.orderBy(F.desc("mass"))
    full = W.orderBy(F.desc("mass"), "node")
    return mass.select("node", "mass", F.row_number().over(full).alias("place"), F.rank().over(by_mass).alias("rank"), F.dense_rank().over(by_mass).alias("dense"), F.ntile(4).over(full).alias("quartile"), F.round(F.percent_rank().over(by_mass), 6).alias("share"))


def mass_by_day(updates: DataFrame) -> DataFrame:
    return updates.groupBy(F.to_date("ts").alias("day")).agg(F.sum("cnt").alias("mass"))


def day_changes(updates: DataFrame, k: int = 3) -> DataFrame:
    """Daily mass with the day before, the day after, the running total and the mean of ``k`` days before."""
    w = W.orderBy("day")
    return mass_by_day(updates).select("day", "mass", F.lag("mass").over(w).alias("before"), F.lead("mass").over(w).alias("after"), F.sum("mass").over(w).alias("running"), F.round(F.avg("mass").over(w.rowsBetween(-k, -1)), 6).alias("expected"))


def as_of(updates: DataFrame, plans: DataFrame, limit: int = 100_000) -> DataFrame:
    """Each update with the groups of the newest plan (ts, groups) at or before its time.

    Plans are one a period. Up to ``limit`` of them are one row that is broadcast, so updates are neither
    shuffled nor sorted; more are sorted together with the updates, hour by hour: each hour starts with
    the newest plan before it.
    """
    if plans.count() > limit:
        return _as_of_by_hour(updates, plans)
    row = plans.agg(F.sort_array(F.collect_list(F.struct("ts", F.col("groups").cast("long").alias("groups")))).alias("plans"))
    newest = F.array_max(F.filter("plans", lambda p: p["ts"] <= F.col("ts")))
    return updates.crossJoin(F.broadcast(row)).select(*updates.columns, newest["groups"].alias("groups"))


def _as_of_by_hour(updates: DataFrame, plans: DataFrame) -> DataFrame:
    hour = F.date_trunc("hour", F.col("ts"))
    last = plans.groupBy(hour.alias("_hour")).agg(F.max_by("groups", "ts").alias("groups"))
    held = updates.select(hour.alias("_hour")).distinct().join(last, "_hour", "full")  # hours, not rows
    before = held.select("_hour", F.last("groups", ignorenulls=True).over(W.orderBy("_hour").rowsBetween(W.unboundedPreceding, -1)).alias("groups"))
    starts = before.select("_hour", F.col("_hour").alias("ts"), "groups").where("groups IS NOT NULL")
    own = plans.select(hour.alias("_hour"), "ts", F.col("groups").cast("long").alias("groups"))
    first = starts.join(own.select("_hour", "ts"), ["_hour", "ts"], "left_anti")  # a plan of the full hour itself wins
    return as_of_by_key(updates.withColumn("_hour", hour), first.unionByName(own), "_hour").select(*updates.columns, "groups")


def as_of_by_key(updates: DataFrame, plans: DataFrame, key: str) -> DataFrame:
    """The same with plans (key, ts, groups) of their own for every key: one sort of both, then the last value."""
    rest = [c for c in updates.columns if c not in (key, "ts")]
    left = updates.select(key, "ts", F.struct(*rest).alias("u"), F.lit(None).cast("long").alias("groups"), F.lit(1).alias("kind"))
    right = plans.select(key, "ts", F.lit(None).cast(left.schema["u"].dataType).alias("u"), F.col("groups").cast("long").alias("groups"), F.lit(0).alias("kind"))
    w = W.partitionBy(key).orderBy("ts", "kind").rowsBetween(W.unboundedPreceding, 0)
    found = left.unionByName(right).select(key, "ts", "u", "kind", F.last("groups", ignorenulls=True).over(w).alias("groups"))
    return found.where("kind = 1").select(key, "ts", "u.*", "groups")


def cube_mass(docs: DataFrame) -> DataFrame:
    """(lang, source, level, documents, chars) for every combination and total."""
    return docs.cube("lang", "source").agg(F.grouping_id().cast("int").alias("level"), F.count("*").alias("documents"), F.sum("n_chars").alias("chars"))


def pivot_mass(events: DataFrame) -> DataFrame:
    """Daily counts with a column for each kind of event; Spark refuses more kinds than its pivot limit."""
    return events.groupBy(F.to_date("ts").alias("day")).pivot("event_type").agg(F.count("event_type")).na.fill(0)


def unpivot_counters(sk: DataFrame, z: int) -> DataFrame:
    """Counters wide to long: (grp, at, value)."""
    wide = sk.select("grp", *[F.get("counters", F.lit(i)).alias(f"c{i}") for i in range(z)])
    return wide.unpivot("grp", [f"c{i}" for i in range(z)], "at", "value")


def total_statistics(updates: DataFrame) -> DataFrame:
    """One row: how the totals are spread."""
    t = totals(updates)
    return t.agg(
        F.count("*").alias("elements"), F.sum("total").alias("mass"), F.min("total").alias("least"), F.max("total").alias("most"), F.round(F.avg("total"), 6).alias("mean"),
        F.round(F.stddev("total"), 6).alias("deviation"), F.round(F.variance("total"), 4).alias("variance"), F.median("total").alias("median"), F.count_if(F.col("total") == 1).alias("single"),
    )


def rollup_counts(docs: DataFrame) -> DataFrame:
    """(source, lang, documents) for each pair, each source and all."""
    return docs.rollup("source", "lang").agg(F.count("*").alias("documents"))


def grouping_sets_counts(docs: DataFrame) -> DataFrame:
    """(source, lang, documents) for each source and each language, not for pairs."""
    return docs.groupingSets([["source"], ["lang"]], "source", "lang").agg(F.count("*").alias("documents"))


def labelled(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(lang, quality, documents): documents joined with their labels; both grow, so the join shuffles ids only."""
    return docs.select("doc_id", "lang").join(labels.select("doc_id", "quality"), "doc_id").groupBy("lang", "quality").agg(F.count("*").alias("documents"))


def filtered_mass(events: DataFrame) -> DataFrame:
    """(event_type, n, value) of events that pass a list, a range and a pattern."""
    kept = events.where(F.col("event_type").isin("click", "view", "purchase") & F.col("value").between(10, 90) & F.col("props").like('%"k"%'))
    return kept.groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum(F.round(F.col("value") * 100).cast("long")) / 100, 2).alias("value"))


def shared_tokens(updates: DataFrame) -> DataFrame:
    """(a, b, shared): pairs of nodes and how many elements both hold.

    Elements held by the same nodes are counted together first, so pairs are made once for each set of
    nodes; a set is bounded by the number of nodes, however frequent its elements are.
    """
    held = updates.groupBy("element").agg(F.array_sort(F.collect_set("node")).alias("nodes")).where(F.size("nodes") > 1)
    sets = held.groupBy("nodes").agg(F.count("*").alias("n"))
    firsts = sets.select("n", "nodes", F.posexplode("nodes").alias("i", "a"))
    pairs = firsts.select("n", "a", F.explode(F.slice("nodes", F.col("i") + 2, F.size("nodes"))).alias("b"))
    return pairs.groupBy("a", "b").agg(F.sum("n").alias("shared"))


def top_groups(verdict: DataFrame, k: int = 5) -> DataFrame:
    """The ``k`` groups with the largest estimates: a bounded sort in each task, then one of what is left."""
    return verdict.select("grp", "f2_hat").orderBy(F.desc("f2_hat"), "grp").limit(k)
