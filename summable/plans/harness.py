"""Many draws of the functions in one job.

A sketch depends on totals only, so updates are aggregated to (key, c) once and every trial's functions
are applied to the totals: keys x trials rows, never updates x trials. Coefficients are columns of a
small table of trials. Sketches being linear, variants of a workload (an element added or resized) share
the base sketch and add their own element's.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..operators import metrics
from ..operators.sketch import EXACT

MAX_COUNTERS = hashing.SLICE


@dataclass(frozen=True)
class Config:
    groups: int
    counters: int


@dataclass(frozen=True)
class Variant:
    """Elements added to the base: (key, count) pairs, the threshold and a label."""

    label: float
    threshold: float
    added: tuple[tuple[int, int], ...] = ()


def trial_rows(trials: int, seed: int) -> list[tuple]:
    return [(t, *hashing.coefficients(seed, f"trial-group:{t}"), *hashing.coefficients(seed, f"trial-sign:{t}")) for t in range(trials)]


TRIAL = "trial int, " + ", ".join(f"{x}{i} long" for x in "gs" for i in range(4))


def _placed(totals: DataFrame, trials: DataFrame, configs: list[Config], keep: list[str]) -> DataFrame:
    """Rows (keep..., trial, g, z, grp, sv, c): one for each configuration."""
    df = totals.crossJoin(F.broadcast(trials))  # a fixed, small number of trials
    df = hashing.with_poly4(df, "key", [F.col(f"g{i}") for i in range(4)], "gv")
    df = hashing.with_poly4(df, "key", [F.col(f"s{i}") for i in range(4)], "sv")
    cfg = F.explode(F.array(*[F.struct(F.lit(c.groups).alias("g"), F.lit(c.counters).alias("z")) for c in configs])).alias("cfg")
    df = df.select(*keep, "trial", "gv", "sv", "c", cfg)
    return df.select(*keep, "trial", "cfg.g", "cfg.z", F.pmod("gv", F.col("cfg.g")).cast("int").alias("grp"), "sv", "c")


def _sketch(placed: DataFrame, keep: list[str], width: int) -> DataFrame:
    sums = [F.sum(hashing.sign_column("sv", b) * F.col("c")).alias(f"c{b}") for b in range(width)]
    return placed.groupBy(*keep, "trial", "g", "z", "grp").agg(*sums, F.max("c").alias("top"))


def group_outcomes(totals: DataFrame, variants: list[Variant], configs: list[Config], trials: int, eps: float = 0.5, seed: int = 11) -> DataFrame:
    """(label, g, z, trial, grp, f2_hat, heavy, flagged, top) of every group in use."""
    spark = totals.sparkSession
    width = max(c.counters for c in configs)
    if width > MAX_COUNTERS:
        raise ValueError(f"at most {MAX_COUNTERS} counters in trials")
    drawn = spark.createDataFrame(trial_rows(trials, seed), TRIAL)
    base = _sketch(_placed(totals.select("key", "c"), drawn, configs, []), [], width)
    listed = spark.createDataFrame([(v.label, float(v.threshold)) for v in variants], "label double, threshold double")
    out = base.crossJoin(F.broadcast(listed.select("label")))
    extra = [(v.label, k, c) for v in variants for k, c in v.added]
    if extra:
        added = spark.createDataFrame(extra, "label double, key long, c long")
        out = out.unionByName(_sketch(_placed(added, drawn, configs, ["label"]), ["label"], width).select(out.columns))
    summed = out.groupBy("label", "trial", "g", "z", "grp").agg(*[F.sum(f"c{b}").alias(f"c{b}") for b in range(width)], F.max("top").alias("top"))
    squares = F.array(*[F.col(f"c{b}") for b in range(width)])
    f2 = F.aggregate(F.slice(squares, F.lit(1), F.col("z")), F.lit(0).cast(EXACT), lambda s, x: (s + x.cast(EXACT) * x.cast(EXACT)).cast(EXACT)).cast("double") / F.col("z")
    judged = summed.select("label", "g", "z", "trial", "grp", f2.alias("f2_hat"), "top").join(F.broadcast(listed), "label")
    return judged.select("label", "g", "z", "trial", "grp", "f2_hat", (F.col("top") >= F.col("threshold")).alias("heavy"), (F.col("f2_hat") >= (1 - eps) * F.col("threshold") * F.col("threshold")).alias("flagged"), "top")


def error_rates(outcomes: DataFrame, trials: int) -> DataFrame:
    """(label, g, z, heavy, missed, false_alarms, miss_rate, false_alarm_rate)."""
    return metrics.rates(outcomes, ["label", "z"], trials)


def size_errors(outcomes: DataFrame) -> DataFrame:
    """(label, g, z, simple, debiased): mean relative size errors over the heavy groups of all trials."""
    sums = outcomes.groupBy("label", "g", "z", "trial").agg(F.sum("f2_hat").alias("all"))
    heavy = outcomes.where("heavy").join(sums, ["label", "g", "z", "trial"])
    mean = (F.col("all") - F.col("f2_hat")) / F.greatest(F.col("g") - 1, F.lit(1))
    error = lambda size: F.abs(size - F.col("top")) / F.col("top")
    debiased = F.sqrt(F.greatest(F.lit(0.0), F.col("f2_hat") - mean))
    return heavy.groupBy("label", "g", "z").agg(F.avg(error(F.sqrt("f2_hat"))).alias("simple"), F.avg(error(debiased)).alias("debiased"))


def sketch_quality(totals: DataFrame, counters: list[int], trials: int, eps: float = 0.5, seed: int = 11) -> DataFrame:
    """(z, within): share of trials whose whole-table estimate errs by less than ``eps``."""
    outcomes = group_outcomes(totals, [Variant(0.0, 1.0)], [Config(1, z) for z in counters], trials, eps, seed)
    exact = totals.agg(F.sum(F.col("c").cast(EXACT) * F.col("c").cast(EXACT)).cast("double").alias("f2"))
    off = F.abs(F.col("f2_hat") - F.col("f2")) / F.col("f2")
    return outcomes.crossJoin(F.broadcast(exact)).groupBy("z").agg((F.count_if(off < eps) / F.count("*")).alias("within"), F.avg(off).alias("mean_error"))


def wide_quality(totals: DataFrame, counters: list[int], trials: int, eps: float = 0.5, seed: int = 11) -> DataFrame:
    """As ``sketch_quality`` for any number of counters: each task adds its keys into a row of counters a trial
    over arrays, then Spark adds the tasks' rows; the first z counters are a sketch of z."""
    width = max(counters)
    parts = [(t, b, hashing.coefficients(seed, f"wide:{t}:{b}")) for t in range(trials) for b in range(-(-width // hashing.SLICE))]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from ..operators.sketch import poly_array

        held = {}
        for batch in batches:
            keys, c = (batch.column(n).to_numpy(zero_copy_only=False) for n in ("key", "c"))
            for at in range(0, len(keys), 8192):
                k, n = keys[at: at + 8192], c[at: at + 8192]
                total = int(n.sum())
                for t, b, coeffs in parts:
                    v = poly_array(k, coeffs)
                    bits = range(min(hashing.SLICE, width - b * hashing.SLICE))
                    sums = np.array([total - 2 * int(n[(v >> i & 1).astype(bool)].sum()) for i in bits], np.int64)
                    held[t, b] = held[t, b] + sums if (t, b) in held else sums
        if held:
            rows = [(t, b * hashing.SLICE + i, int(x)) for (t, b), sums in held.items() for i, x in enumerate(sums)]
            yield pa.RecordBatch.from_arrays([pa.array(x, kind) for x, kind in zip(zip(*rows), (pa.int32(), pa.int32(), pa.int64()))], ["trial", "at", "s"])

    made = totals.select("key", "c").mapInArrow(run, "trial int, at int, s long").groupBy("trial", "at").agg(F.sum("s").alias("s"))
    z = F.explode(F.array(*map(F.lit, counters))).alias("z")
    square = F.col("s").cast(EXACT) * F.col("s").cast(EXACT)
    f2 = made.select("trial", "at", square.alias("q"), z).where("at < z").groupBy("trial", "z").agg((F.sum("q").cast("double") / F.col("z")).alias("f2_hat"))
    exact = totals.agg(F.sum(F.col("c").cast(EXACT) * F.col("c").cast(EXACT)).cast("double").alias("f2"))
    off = F.abs(F.col("f2_hat") - F.col("f2")) / F.col("f2")
    return f2.crossJoin(F.broadcast(exact)).groupBy("z").agg((F.count_if(off < eps) / F.count("*")).alias("within"), F.avg(off).alias("mean_error"))


def wide_quality_sql(totals_sql: str, counters: list[int], trials: int, eps: float = 0.5, seed: int = 11) -> str:
    """DuckDB SQL for ``wide_quality``."""
    from .. import oracle

    width = max(counters)
    rows = ", ".join("(" + ", ".join(map(str, (t, b, *hashing.coefficients(seed, f"wide:{t}:{b}")))) + ")" for t in range(trials) for b in range(-(-width // hashing.SLICE)))
    sums = ", ".join(f"sum({oracle.sign_sql('v', i)} * c)::BIGINT" for i in range(hashing.SLICE))
    return f"""WITH tot AS MATERIALIZED ({totals_sql}), tr(trial, b, s0, s1, s2, s3) AS (VALUES {rows}),
v AS (SELECT trial, b, {oracle.poly_sql('key', ['s0', 's1', 's2', 's3'])} AS v, c FROM tot, tr),
l AS (SELECT trial, b, [{sums}] AS s FROM v GROUP BY ALL),
m AS (SELECT trial, b * {hashing.SLICE} + i - 1 AS place, s[i]::HUGEINT AS s FROM l, range(1, {hashing.SLICE + 1}) r(i)),
e AS (SELECT trial, z, sum(s * s)::DOUBLE / z AS f FROM m, (VALUES {', '.join(f'({z})' for z in counters)}) c(z) WHERE place < z GROUP BY trial, z),
x AS (SELECT sum(c::HUGEINT * c)::DOUBLE AS f2 FROM tot)
SELECT z, round(count(*) FILTER (abs(f - f2) / f2 < {eps})::DOUBLE / count(*), 6) AS within, round(avg(abs(f - f2) / f2), 6) AS mean_error FROM e, x GROUP BY z"""


# --- the same in SQL -----------------------------------------------------------------------------


def literal_setting(totals_sql: str, variants: list[Variant], configs: list[Config]) -> dict:
    """A setting for ``outcomes_ctes`` of values known beforehand."""
    extra = [(v.label, k, c) for v in variants for k, c in v.added]
    return {
        "before": "", "totals": totals_sql, "width": max(c.counters for c in configs),
        "variants": "SELECT * FROM (VALUES " + ", ".join(f"({v.label!r}::DOUBLE, {float(v.threshold)!r}::DOUBLE)" for v in variants) + ") x(label, threshold)",
        "added": "SELECT * FROM (VALUES " + (", ".join(f"({lab!r}::DOUBLE, {k}::BIGINT, {c}::BIGINT)" for lab, k, c in extra) or "(NULL::DOUBLE, NULL::BIGINT, NULL::BIGINT)") + ") x(label, key, c)",
        "configs": "SELECT * FROM (VALUES " + ", ".join(f"({c.groups}, {c.counters})" for c in configs) + ") x(g, z)",
    }


def outcomes_ctes(setting: dict, trials: int, eps: float = 0.5, seed: int = 11) -> str:
    from .. import oracle

    width = setting["width"]
    before = setting["before"] + ", " if setting["before"] else ""
    rows = ", ".join("(" + ", ".join(map(str, r)) + ")" for r in trial_rows(trials, seed))
    names = "trial, " + ", ".join(f"{x}{i}" for x in "gs" for i in range(4))
    g, s = (oracle.poly_sql("key", [f"{x}{i}" for i in range(4)]) for x in "gs")
    sums = ", ".join(f"sum({oracle.sign_sql('sv', b)} * c)::BIGINT AS c{b}" for b in range(width))
    again = ", ".join(f"sum(c{b})::BIGINT AS c{b}" for b in range(width))
    f2 = " + ".join(f"CASE WHEN z > {b} THEN c{b}::HUGEINT * c{b} ELSE 0 END" for b in range(width))
    return f"""{before}tot AS ({setting["totals"]}), tr({names}) AS (VALUES {rows}), cfg AS ({setting["configs"]}), va AS ({setting["variants"]}), ad AS ({setting["added"]}),
pb AS (SELECT trial, g, z, ({g} % g)::INTEGER AS grp, {s} AS sv, c FROM tot, tr, cfg),
pa AS (SELECT label, trial, g, z, ({g} % g)::INTEGER AS grp, {s} AS sv, c FROM ad, tr, cfg WHERE label IS NOT NULL),
sb AS (SELECT trial, g, z, grp, {sums}, max(c) AS top FROM pb GROUP BY ALL),
sa AS (SELECT label, trial, g, z, grp, {sums}, max(c) AS top FROM pa GROUP BY ALL),
su AS (SELECT label, trial, g, z, grp, {again}, max(top) AS top FROM (SELECT * FROM sa UNION ALL BY NAME SELECT label, sb.* FROM sb, va) GROUP BY label, trial, g, z, grp),
oc AS (SELECT label, g, z, trial, grp, ({f2})::DOUBLE / z AS f2_hat, top >= threshold AS heavy, (({f2})::DOUBLE / z) >= {1 - eps} * threshold * threshold AS flagged, top FROM su JOIN va USING (label))"""


def sizes_sql(ctes: str) -> str:
    """DuckDB SQL for ``size_errors``."""
    error = lambda size: f"round(avg(abs({size} - top) / top), 6)"
    return f"""WITH {ctes}, s AS (SELECT label, g, z, trial, sum(f2_hat) AS whole FROM oc GROUP BY ALL)
SELECT label, g, z, {error('sqrt(f2_hat)')} AS simple, {error('sqrt(greatest(0, f2_hat - (whole - f2_hat) / greatest(g - 1, 1)))')} AS debiased
FROM oc JOIN s USING (label, g, z, trial) WHERE heavy GROUP BY label, g, z"""


def rates_sql(ctes: str, trials: int) -> str:
    return f"""WITH {ctes}
SELECT label, g, z, count(*) FILTER (heavy)::BIGINT AS heavy, count(*) FILTER (heavy AND NOT flagged)::BIGINT AS missed, count(*) FILTER (NOT heavy AND flagged)::BIGINT AS false_alarms,
  round((count(*) FILTER (heavy AND NOT flagged))::DOUBLE / nullif(count(*) FILTER (heavy), 0), 6) AS miss_rate,
  round((count(*) FILTER (NOT heavy AND flagged))::DOUBLE / nullif(g * {trials} - count(*) FILTER (heavy), 0), 6) AS false_alarm_rate
FROM oc GROUP BY label, g, z"""
