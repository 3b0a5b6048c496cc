"""What the sketches are compared with: exact shipping and reports of local frequency."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import bounds, hashing
from ..model import SketchSpec
from . import detect
from . import sketch as S


def totals(updates: DataFrame) -> DataFrame:
    return updates.groupBy("element").agg(F.sum("cnt").alias("total"))


def exact_heavy(updates: DataFrame, threshold: float) -> DataFrame:
    """Ship every (element, count) and add: exact, at the cost of all elements."""
    return totals(updates).where(F.col("total") >= threshold)


def local_counts(updates: DataFrame) -> DataFrame:
    return updates.groupBy("node", "element").agg(F.sum("cnt").alias("local"))


def local_frequent(updates: DataFrame, limit: float) -> DataFrame:
    """(element, reported): what nodes report when only local counts of ``limit`` or more are sent."""
    return local_counts(updates).where(F.col("local") >= limit).groupBy("element").agg(F.sum("local").alias("reported"), F.count("*").alias("nodes"))


def local_topk(updates: DataFrame, k: int) -> DataFrame:
    """(node, element, local, place): each node's ``k`` most frequent elements, ties by element."""
    order = W.partitionBy("node").orderBy(F.desc("local"), "element")
    return local_counts(updates).withColumn("place", F.row_number().over(order)).where(F.col("place") <= k)


def local_share(updates: DataFrame, threshold: float, nodes: int) -> DataFrame:
    """Candidates by the share threshold / nodes, then a poll: never misses, cost depends on the split."""
    candidates = local_counts(updates).where(F.col("local") >= threshold / nodes).select("element").distinct()
    return totals(updates.join(candidates, "element", "left_semi")).where(F.col("total") >= threshold)


def ablate_sizing(n: int, total: float, bound: float, lam: float, eps: float, beta: float) -> dict:
    return {"gap_only": bounds.groups_from_gap(n, lam, "floor"), "with_total": bounds.groups_from_total(total, bound, lam, eps, beta)}


def ablate_estimator(sk: DataFrame, spec: SketchSpec) -> DataFrame:
    """Both estimates of every group from the same counters."""
    return sk.select("grp", S.f2_column(spec, "mean").alias("mean"), S.f2_column(spec, "median_of_means").alias("median_of_means"))


def frequency_moments(updates: DataFrame, ks=range(1, 11)) -> DataFrame:
    """One row f1, f2, ...: sums of powers of totals, whole numbers of up to 38 digits up to k = 3, floating
    point beyond."""
    c = F.col("total").cast(S.EXACT)

    def power(k):
        if k <= 3:
            out = c
            for _ in range(k - 1):
                out = (out * c).cast(S.EXACT)
            return F.sum(out).cast("double")
        return F.sum(F.pow(F.col("total").cast("double"), F.lit(float(k))))

    return totals(updates).agg(*[power(k).alias(f"f{k}") for k in ks])


def ungrouped_alarm(updates: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5) -> DataFrame:
    """The whole table as one group."""
    one = spec.with_groups(1)
    return detect.flag_groups(S.sketch_total(updates, one), one, threshold, eps)


def sample_heavy(updates: DataFrame, share: float, threshold: float, seed: int = 7) -> DataFrame:
    """Totals scaled up from a random sample of updates; for reference only."""
    drawn = updates.sample(share, seed).groupBy("element").agg((F.sum("cnt") / share).alias("estimate"))
    return drawn.where(F.col("estimate") >= threshold)


def count_min(updates: DataFrame, spec: SketchSpec, depth: int, width: int) -> DataFrame:
    """(row, cell, total): a count-min sketch, another one that adds up, of ``depth`` rows of ``width`` cells."""
    placed = _cells(S.keyed(updates, spec), spec, depth, width)
    return placed.groupBy("row", "cell").agg(F.sum("cnt").alias("total"))


def _cells(keyed: DataFrame, spec: SketchSpec, depth: int, width: int) -> DataFrame:
    values = []
    for r in range(depth):
        keyed = hashing.with_poly4(keyed, S.KEY, hashing.coefficients(spec.seed, f"count-min:{r}"), f"_m{r}")
        values.append(F.struct(F.lit(r).alias("row"), F.pmod(f"_m{r}", F.lit(width)).cast("int").alias("cell")))
    rest = [c for c in keyed.columns if not c.startswith("_m")]
    return keyed.select(*rest, F.explode(F.array(*values)).alias("at")).select(*rest, "at.row", "at.cell")


def count_min_heavy(updates: DataFrame, threshold: float, spec: SketchSpec, depth: int = 4, width: int = 1024) -> DataFrame:
    """(element, estimate): elements whose count-min estimate reaches the threshold; counts are weighted, an
    estimate is never below the truth where they are not negative. Elements are asked one by one, which is
    what a sketch by groups avoids."""
    sketch = count_min(updates, spec, depth, width)
    asked = updates.select("element").distinct().withColumn(S.KEY, hashing.fold_key("element", kind=spec.key_kind))
    cells = _cells(asked, spec, depth, width).join(sketch, ["row", "cell"])
    return cells.groupBy("element").agg(F.min("total").alias("estimate")).where(F.col("estimate") >= threshold)
