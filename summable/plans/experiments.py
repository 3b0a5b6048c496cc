"""The experiments on the given tables: each returns a small table of measures."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds, hashing
from ..sources import updates as U
from .harness import MAX_COUNTERS, Config, Variant, error_rates, group_outcomes, size_errors, sketch_quality, wide_quality

LAM = 1 / 3
PLANTED_KEY, LIGHT_KEY = 999_999_937, 999_999_893  # no md5 key of a token equals them but by a 1 in 2^60 chance
GROUPS = (10, 20, 40, 60, 100, 150, 220, 360)
COUNTERS = (1, 2, 3, 5, 8, 10, 15, 20)
LIGHT = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.75, 0.8, 0.9, 0.95)
SIZES = (1.0, 1.25, 1.5, 2.0, 3.0, 5.0)
GAPS = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9)


def keyed_totals(updates: DataFrame, kind: str) -> DataFrame:
    """(key, c) of every element, aggregated once."""
    return updates.withColumn("key", hashing.fold_key("element", kind=kind)).groupBy("key").agg(F.sum("cnt").alias("c"))


def facts(totals: DataFrame, share: int = 40) -> dict:
    """Grand total, threshold and the four largest totals: a few numbers on the driver."""
    f1 = totals.agg(F.sum("c").alias("f1")).first()["f1"]
    top = [(r["key"], r["c"]) for r in totals.orderBy(F.desc("c"), "key").limit(4).collect()]
    return {"f1": f1, "threshold": -(-f1 // share), "top": top}


def setting(name: str, totals: DataFrame, share: int = 40) -> tuple[DataFrame, list[Variant], list[Config]]:
    """(base totals, variants, configurations) of an experiment by name.

    ``counters``, ``light`` and ``sizes`` lower the threshold to twice the third largest total, take out what
    reaches it and put a heavy element in: right at the threshold, or of the sizes asked for. Elements in
    the gap stay.
    """
    rest = lambda limit: totals.where(F.col("c") < limit)
    f = facts(totals, share)
    t, top = f["threshold"], f["top"]
    low = 2 * top[2][1] if len(top) > 2 else t  # the third largest total as the bound: two elements may lie in the gap
    if name == "base":
        return totals, [Variant(1.0, t)], [Config(bounds.groups_from_total(f["f1"], LAM * t, LAM, 0.5, 9.0), 10)]
    if name == "groups":
        return totals, [Variant(1.0, t)], [Config(g, 10) for g in GROUPS]
    if name == "misjudged":
        bound, total = LAM * t * 0.8, f["f1"] * 0.545
        return totals, [Variant(1.0, t)], [Config(bounds.groups_from_total(total, bound, bound / t, 0.5, 5.0, "floor"), 10)]
    if name == "counters":
        return rest(low), [Variant(1.0, low, ((PLANTED_KEY, low),))], [Config(100, z) for z in COUNTERS]
    if name == "light":
        return rest(low), [Variant(r, low, ((PLANTED_KEY, low), (LIGHT_KEY, math.floor(r * low)))) for r in LIGHT], [Config(100, 10)]
    if name == "sizes":
        return rest(low), [Variant(r, low, ((PLANTED_KEY, math.ceil(r * low)),)) for r in SIZES], [Config(100, 10)]
    if name == "gap":
        bound = top[3][1] if len(top) > 3 else 1
        rest_ = totals.where(~F.col("key").isin([k for k, _ in top[:3]]))
        return rest_, [Variant(lam, bound / lam, ((PLANTED_KEY, math.ceil(bound / lam)),)) for lam in GAPS], [Config(100, 10)]
    raise ValueError(f"unknown experiment: {name}")


EXPERIMENTS = ("base", "groups", "misjudged", "counters", "light", "sizes", "gap")


def run(name: str, totals: DataFrame, trials: int = 20, seed: int = 11, measure: Callable | None = None) -> DataFrame:
    """Error rates (or size errors, for ``sizes``) of an experiment over ``totals(key, c)``."""
    base, variants, configs = setting(name, totals)
    outcomes = group_outcomes(base, variants, configs, trials, seed=seed)
    if measure:
        return measure(outcomes)
    return size_errors(outcomes) if name == "sizes" else error_rates(outcomes, trials)


def tuning(totals: DataFrame, counters=(5, 10, 20, 50), trials: int = 50) -> DataFrame:
    """How many counters make the whole-table estimate good in most trials."""
    return sketch_quality(totals, list(counters), trials) if max(counters) <= MAX_COUNTERS else wide_quality(totals, list(counters), trials)


def setting_sql(name: str, totals_sql: str, share: int = 40) -> dict:
    """The same settings in SQL, thresholds and sizes worked out there: CTEs before, totals, variants, added
    elements and configurations for ``outcomes_ctes``."""
    whole = lambda x, how: f"(CASE WHEN abs({x} - round({x})) < 1e-9 * greatest(1, abs({x})) THEN round({x}) ELSE {how}({x}) END)::INTEGER"
    factor = LAM**2 * 9.0 * 3
    before = f"every AS MATERIALIZED ({totals_sql}), f AS (SELECT sum(c)::DOUBLE AS f1, ceil(sum(c)::DOUBLE / {share})::BIGINT AS t FROM every), top AS (SELECT key, c, row_number() OVER (ORDER BY c DESC, key) AS place FROM every QUALIFY place <= 4), low AS (SELECT 2 * c AS low FROM top WHERE place = 3)"
    labels = lambda xs: "(VALUES " + ", ".join(f"({x!r}::DOUBLE)" for x in xs) + ") v(label)"
    none = "SELECT NULL::DOUBLE AS label, NULL::BIGINT AS key, NULL::BIGINT AS c"
    out = {"before": before, "totals": "SELECT * FROM every", "variants": "SELECT 1.0::DOUBLE AS label, t::DOUBLE AS threshold FROM f", "added": none, "configs": "SELECT 100 AS g, 10 AS z", "width": 10}
    if name == "base":
        out["configs"] = f"SELECT {whole(f'({factor!r} * f1 / ({LAM!r} * t))', 'ceil')} AS g, 10 AS z FROM f"
    elif name == "groups":
        out["configs"] = f"SELECT g, 10 AS z FROM (VALUES {', '.join(f'({g})' for g in GROUPS)}) v(g)"
    elif name == "misjudged":
        lam = f"{LAM * 0.8!r}::DOUBLE"
        out["configs"] = f"SELECT {whole(f'(({lam})::DOUBLE * {lam} * 5.0 * 3 * (f1 * 0.545) / ({lam} * t))', 'floor')} AS g, 10 AS z FROM f"
    elif name == "gap":
        out["totals"] = "SELECT * FROM every WHERE key NOT IN (SELECT key FROM top WHERE place <= 3)"
        out["variants"] = f"SELECT label, c / label AS threshold FROM top, {labels(GAPS)} WHERE place = 4"
        out["added"] = f"SELECT label, {PLANTED_KEY}::BIGINT AS key, ceil(c / label)::BIGINT AS c FROM top, {labels(GAPS)} WHERE place = 4"
    else:
        xs = {"counters": (1.0,), "light": LIGHT, "sizes": SIZES}[name]
        out["totals"] = "SELECT * FROM every WHERE c < (SELECT low FROM low)"
        out["variants"] = f"SELECT label, low::DOUBLE AS threshold FROM low, {labels(xs)}"
        size = "ceil(label * low)" if name == "sizes" else "low"
        out["added"] = f"SELECT label, {PLANTED_KEY}::BIGINT AS key, {size}::BIGINT AS c FROM low, {labels(xs)}"
        if name == "light":
            out["added"] += f" UNION ALL SELECT label, {LIGHT_KEY}, floor(label * low)::BIGINT FROM low, {labels(xs)}"
        if name == "counters":
            out |= {"configs": f"SELECT 100 AS g, z FROM (VALUES {', '.join(f'({z})' for z in COUNTERS)}) v(z)", "width": max(COUNTERS)}
    return out


def disjoint_sets(keys: DataFrame, sets: int, shared: bool) -> DataFrame:
    """The hard instance over distinct ``keys(key)``: dealt to ``sets`` nodes they are disjoint sets; ``shared``, the
    smallest key of every node is one and the same, -1."""
    rows = keys.select(F.pmod("key", F.lit(sets)).alias("node"), F.col("key").alias("element"), F.lit(1).cast("long").alias("cnt"))
    if not shared:
        return rows
    first = rows.groupBy("node").agg(F.min("element").alias("first"))
    common = F.when(F.col("element") == F.col("first"), F.lit(-1).cast("long")).otherwise(F.col("element"))
    return rows.join(F.broadcast(first), "node").select("node", common.alias("element"), "cnt")


def splits(spark, sf_dir) -> dict[str, DataFrame]:
    """The planted workload divided among nodes in five ways, one of them adversarial."""
    made = {n: U.planted(spark, sf_dir, n) for n in ("l_orderkey % 100", "l_suppkey", "l_suppkey % 5", "0")}
    names = dict(zip(("thin", "supplier", "few", "one"), made.values(), strict=True))
    names["adversarial"] = U.planted(spark, sf_dir, "CASE WHEN (l_orderkey * 31 + l_linenumber) % 25 = 0 THEN l_orderkey % 100 ELSE 0 END")
    return names
