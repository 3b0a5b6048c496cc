"""Sizes and guarantees in closed form: how many groups and counters, and what may go wrong."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def _rounded(x: float, rounding: str) -> int:
    # a value that is whole but for rounding error stays whole
    near = round(x)
    if abs(x - near) < 1e-9 * max(1.0, abs(x)):
        return max(1, near)
    return max(1, math.ceil(x) if rounding == "ceil" else math.floor(x))


# --- counters of one sketch ----------------------------------------------------------------------


def counters_mean(eps: float, delta: float) -> int:
    """Counters whose plain average of squares errs by more than ``eps`` with probability ``delta`` at most."""
    return _rounded(2 / (delta * eps**2), "ceil")


def counters_median(eps: float, delta: float) -> tuple[int, int]:
    """(rows, width) of a median of averages with the same guarantee."""
    total = 32 * math.log(1 / delta) / eps**2
    width = _rounded(16 / eps**2, "ceil")
    return max(1, math.ceil(total / width - 1e-9)), width


def counters_median_total(eps: float, delta: float) -> int:
    return _rounded(32 * math.log(1 / delta) / eps**2, "ceil")


def cost_for_eps(eps: float, unit: float = 1.0) -> float:
    """Communication relative to that at eps = 1: it grows with 1 / eps^2."""
    return unit / eps**2


# --- groups --------------------------------------------------------------------------------------


def groups_from_gap(n: int, lam: float, rounding: str = "ceil") -> int:
    return _rounded(6 * n * lam**2, rounding)


def collision_gap(lam: float) -> float:
    """Bound on the probability that other elements alone lift a group to the alarm level."""
    return (math.e / 4) ** (1 / (6 * lam**2))


def groups_from_total(total: float, bound: float, lam: float, eps: float = 0.5, beta: float = 2.0, rounding: str = "ceil") -> int:
    return _rounded(lam**2 * beta * (1 + eps) / (1 - eps) * total / bound, rounding)


def collision_total(lam: float, eps: float, beta: float) -> float:
    """The same probability when groups are sized by the grand total."""
    alarm = (1 - eps) / (1 + eps) / lam**2  # worst elements that make a false alarm
    return math.exp(alarm * (1 - 1 / beta)) / beta**alarm


def binomial_kl(q: float, p: float) -> float:
    out = 0.0
    if q > 0:
        out += q * math.log(q / p)
    if q < 1:
        out += (1 - q) * math.log((1 - q) / (1 - p))
    return out


def chernoff_min(trials: float, p: float, limit: float) -> float:
    """Tight exponential bound on a binomial reaching ``limit``: the minimum over all exponents."""
    if limit >= trials:
        return 0.0 if limit > trials else p**trials
    if limit <= trials * p:
        return 1.0
    return math.exp(-trials * binomial_kl(limit / trials, p))


def chernoff(beta: float, p: float, n: float) -> float:
    """Bound on a binomial exceeding ``beta`` times its mean."""
    return (math.exp(beta - 1) / beta**beta) ** (n * p)


def collision_total_tight(total: float, bound: float, lam: float, eps: float, groups: int) -> float:
    """As ``collision_total`` for a given number of groups, without its relaxations."""
    return chernoff_min(total / bound, 1 / groups, (1 - eps) / (1 + eps) / lam**2)


def false_alarm_bound(delta: float, collision: float) -> float:
    return min(1.0, delta + collision)


def miss_bound(delta: float) -> float:
    return delta


def max_eps(lam: float) -> float:
    """Largest error at which a lone element at the bound stays below the alarm level."""
    return (1 - lam**2) / (1 + lam**2)


def plan_parameters(total: float, lam: float, threshold: float, target: float, counters=lambda eps: 10, grid: int = 200) -> dict:
    """The cheapest (eps, beta) on a grid whose collision probability is at most ``target``."""
    best = None
    for i in range(1, grid):
        eps = max_eps(lam) * i / grid
        for j in range(1, grid):
            beta = 1 + 19 * j / grid
            p = collision_total(lam, eps, beta)
            if p <= target:
                g = groups_from_total(total, lam * threshold, lam, eps, beta)
                cost = g * counters(eps)
                if best is None or (cost, -eps) < (best["cost"], -best["eps"]):
                    best = {"eps": eps, "beta": beta, "groups": g, "cost": cost, "collision": p}
                break
    if best is None:
        raise ValueError("no parameters on the grid meet the target")
    return best


# --- communication -------------------------------------------------------------------------------


def lower_bound_bits(n: int, lam: float) -> float:
    """Order of the bits every node must send, whatever the algorithm."""
    return n * lam**2 / math.log2(1 / lam)


def counters_shipped(n: int, lam: float, eps: float, delta: float, form: str = "mean") -> float:
    each = 2 / (delta * eps**2) if form == "mean" else 32 * math.log(1 / delta) / eps**2
    return 6 * n * lam**2 * each


def naive_bytes(n: int, id_bytes: int = 12, counter_bytes: int = 8) -> int:
    return n * (id_bytes + counter_bytes)


def higher_moment_cost(n: float, k: float) -> float:
    return n ** (1 - 2 / k) if k > 2 else 1.0


def candidates_expected(lam: float) -> float:
    """Elements a flagged group holds on average under the gap's sizing."""
    return 1 / (6 * lam**2)


# --- the same as columns -------------------------------------------------------------------------


def bounds_columns(lam: Column, eps: Column, beta: Column) -> dict[str, Column]:
    """Closed forms over parameter columns, for tables of many settings."""
    alarm = (1 - eps) / (1 + eps) / F.pow(lam, F.lit(2.0))
    return {
        "collision_gap": F.pow(F.lit(math.e / 4), F.lit(1.0) / (6 * F.pow(lam, F.lit(2.0)))),
        "collision_total": F.exp(alarm * (1 - F.lit(1.0) / beta)) / F.pow(beta, alarm),
        "max_eps": (1 - F.pow(lam, F.lit(2.0))) / (1 + F.pow(lam, F.lit(2.0))),
        "groups_per_ratio": F.pow(lam, F.lit(2.0)) * beta * (1 + eps) / (1 - eps),
    }


# --- worst vectors, majorisation, moment generating functions ------------------------------------


def worst_vector(spark, total: int, bound: int, n: int) -> DataFrame:
    """(key, c): the admissible counts most likely to collide, as many at the bound as the total allows."""
    full = -(-total // bound)
    if full > n:
        raise ValueError("the total cannot be held by n elements below the bound")
    return spark.range(n).select(F.col("id").alias("key"), F.when(F.col("id") < full, bound).otherwise(0).cast("long").alias("c"))


def majorised_by(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row ``majorised``: whether the counts of ``a(c)`` are majorised by those of ``b(c)``.

    Ranked prefix sums are compared where either has a step. Equal counts are one row of a histogram
    before the ordered window, so what the window sorts is the number of different counts.
    """
    def curve(df, name):
        h = df.groupBy("c").agg(F.count("*").alias("k"))
        w = W.orderBy(F.desc("c"))
        return h.select(F.sum("k").over(w).alias("at"), F.sum(F.col("k") * F.col("c")).over(w).cast("double").alias(name), F.col("c").cast("double").alias(f"{name}_slope"))

    ca, cb = curve(a, "pa"), curve(b, "pb")
    both = ca.join(cb, "at", "full")
    # between two steps a prefix sum is linear with the slope of the next step
    ahead = W.orderBy("at").rowsBetween(0, W.unboundedFollowing)
    behind = W.orderBy("at").rowsBetween(W.unboundedPreceding, 0)
    filled = both
    for name in ("pa", "pb"):
        nxt = F.first(F.struct("at", name, f"{name}_slope"), ignorenulls=True)
        filled = filled.withColumn(f"{name}_next", F.min(F.when(F.col(name).isNotNull(), F.struct("at", name, f"{name}_slope"))).over(ahead))
        filled = filled.withColumn(f"{name}_last", F.max(F.when(F.col(name).isNotNull(), F.struct("at", name))).over(behind))
        del nxt
        at_next = F.col(f"{name}_next")
        filled = filled.withColumn(f"{name}_v", F.coalesce(at_next[name] - (at_next["at"] - F.col("at")) * at_next[f"{name}_slope"], F.col(f"{name}_last")[name]))
    worst = filled.agg(F.max(F.col("pa_v") - F.col("pb_v")).alias("d"))
    sums = a.agg(F.sum("c").alias("sa")).crossJoin(b.agg(F.sum("c").alias("sb")))
    return worst.crossJoin(sums).select((F.coalesce(F.col("d"), F.lit(0.0)) <= 0).alias("below"), (F.coalesce("sa", F.lit(0)) == F.coalesce("sb", F.lit(0))).alias("same")).select((F.col("below") & F.col("same")).alias("majorised"))


def log_mgf(counts: DataFrame, groups: int, theta: float, p: float = 2.0) -> DataFrame:
    """One row ``log_mgf``: log of E exp(theta * moment of a group) under independent placement."""
    term = F.log1p(F.expm1(theta * F.pow(F.col("c").cast("double"), F.lit(p))) / groups)
    return counts.agg(F.sum(term).alias("log_mgf"))


def count_histogram(counts: DataFrame) -> DataFrame:
    return counts.groupBy("c").agg(F.count("*").alias("k"))


def chernoff_empirical(histogram: list[tuple[int, int]], groups: int, level: float, steps: int = 200) -> float:
    """Bound on a group's second moment reaching ``level``, from a histogram of measured counts."""
    best, top = 0.0, max((c for c, _ in histogram), default=1)
    for i in range(1, steps + 1):
        theta = 40.0 * i / steps / max(1, top) ** 2
        value = -theta * level + sum(k * math.log1p(math.expm1(theta * c * c) / groups) for c, k in histogram)
        best = min(best, value)
    return math.exp(best)
