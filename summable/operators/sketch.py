"""Grouped second-moment sketches: made at nodes, added anywhere, estimated at the centre.

A sketch row is a group's counters: for every counter the sum over its elements of sign times count.
All are sums of BIGINTs, so Spark's partial and final aggregation is the two-tier network, and neither
order, retries nor the shape of a tree can change a result.
"""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing
from ..model import SLICE, SketchSpec, SpecMismatch

KEY = "_folded_element"  # reserved: a column of any other name is the caller's
WIDE = 64  # beyond so many counters the expressions outgrow generated code
EXACT = "decimal(38,0)"


def keyed(updates: DataFrame, spec: SketchSpec) -> DataFrame:
    """(keep columns, KEY, cnt): the element folded to a number before anything is shuffled."""
    if KEY in updates.columns:
        return updates
    return updates.withColumn(KEY, hashing.fold_key("element", kind=spec.key_kind)).drop("element")


def _sketch(updates: DataFrame, spec: SketchSpec, by: list) -> DataFrame:
    df = hashing.with_group(keyed(updates, spec), KEY, spec)
    df, signs = hashing.with_signs(df, KEY, spec)
    sums = [F.sum(s * F.col("cnt")).alias(f"c{i}") for i, s in enumerate(signs)]
    wide = df.groupBy(*by, "grp").agg(*sums, F.sum("cnt").alias("mass"), F.count("*").alias("updates"))
    return wide.select(*by, "grp", F.array(*[f"c{i}" for i in range(len(signs))]).alias("counters"), "mass", "updates")


def sketch_nodes(updates: DataFrame, spec: SketchSpec, by: tuple[str, ...] = ("node",)) -> DataFrame:
    """Every node's message: (by..., grp, counters, mass, updates)."""
    return _sketch(updates, spec, list(by))


def sketch_total(updates: DataFrame, spec: SketchSpec) -> DataFrame:
    """The sketch of all nodes together in one aggregation, without making theirs."""
    return arrow_sketch(updates, spec) if spec.counters > WIDE else _sketch(updates, spec, [])


def sum_sketches(sketches: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Add sketches counter by counter over everything but ``by`` and the group."""
    long = sketches.select(*by, "grp", F.posexplode("counters").alias("at", "value"))
    counters = long.groupBy(*by, "grp", "at").agg(F.sum("value").alias("value"))
    counters = counters.groupBy(*by, "grp").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "value"))), lambda x: x["value"]).alias("counters"))
    totals = sketches.groupBy(*by, "grp").agg(F.sum("mass").alias("mass"), F.sum("updates").alias("updates"))
    return counters.join(totals, [*by, "grp"])


def sum_wide(sketches: DataFrame, spec: SketchSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """As ``sum_sketches`` with one sum per counter: a single exchange, for up to ``WIDE`` counters."""
    z = spec.counters
    sums = [F.sum(F.get("counters", F.lit(i))).alias(f"c{i}") for i in range(z)]
    wide = sketches.groupBy(*by, "grp").agg(*sums, F.sum("mass").alias("mass"), F.sum("updates").alias("updates"))
    return wide.select(*by, "grp", F.array(*[f"c{i}" for i in range(z)]).alias("counters"), "mass", "updates")


def merge(a: DataFrame, b: DataFrame, spec: SketchSpec, spec_b: SketchSpec | None = None) -> DataFrame:
    """The sketch of the union. Different specifications are refused."""
    if spec_b is not None and spec != spec_b:
        raise SpecMismatch(f"{spec} and {spec_b}")
    return sum_wide(a.unionByName(b), spec) if spec.counters <= WIDE else sum_sketches(a.unionByName(b))


def negate(sk: DataFrame) -> DataFrame:
    return sk.withColumns({"counters": F.transform("counters", lambda x: -x), "mass": -F.col("mass"), "updates": -F.col("updates")})


def subtract(a: DataFrame, b: DataFrame, spec: SketchSpec, spec_b: SketchSpec | None = None) -> DataFrame:
    return merge(a, negate(b), spec, spec_b)


def fold_groups(sk: DataFrame, spec: SketchSpec, groups: int) -> tuple[DataFrame, SketchSpec]:
    """A sketch of fewer groups out of one of many, where the new number divides the old."""
    if spec.groups % groups:
        raise ValueError(f"{groups} does not divide {spec.groups}")
    return sum_wide(sk.withColumn("grp", F.pmod("grp", F.lit(groups))), spec), spec.with_groups(groups)


# --- estimates -----------------------------------------------------------------------------------


def _squares(counters: Column) -> Column:
    return F.aggregate(counters, F.lit(0).cast(EXACT), lambda s, x: (s + x.cast(EXACT) * x.cast(EXACT)).cast(EXACT)).cast("double")


def f2_column(spec: SketchSpec, how: str = "mean", counters: Column | str = "counters") -> Column:
    """Second-moment estimate of a group: average of squared counters, or median of the rows' averages."""
    counters = F.col(counters) if isinstance(counters, str) else counters
    if how == "mean":
        return _squares(counters) / spec.counters
    if how != "median_of_means":
        raise ValueError(f"unknown estimate: {how}")
    rows = F.array_sort(F.transform(F.sequence(F.lit(0), F.lit(spec.rows - 1)), lambda r: _squares(F.slice(counters, r * spec.width + 1, spec.width)) / spec.width))
    low, high = (spec.rows - 1) // 2, spec.rows // 2
    return (F.get(rows, F.lit(low)) + F.get(rows, F.lit(high))) / 2


def estimate_f2(sk: DataFrame, spec: SketchSpec, how: str = "mean") -> DataFrame:
    return sk.withColumn("f2_hat", f2_column(spec, how))


def second_moment(updates: DataFrame, spec: SketchSpec, how: str = "mean") -> DataFrame:
    """One row ``f2_hat``: the whole table's second moment, from a sketch of one group."""
    one = spec.with_groups(1)
    return estimate_f2(sketch_total(updates, one), one, how).select("f2_hat")


def vector_second_moment(updates: DataFrame, spec: SketchSpec) -> DataFrame:
    """(node, f2_hat): squared norm of each node's signed count vector."""
    one = spec.with_groups(1)
    return estimate_f2(sketch_nodes(updates, one), one).select("node", "f2_hat")


def point_estimate(sk: DataFrame, keys: DataFrame, spec: SketchSpec) -> DataFrame:
    """(key, estimate) of single elements' totals: mean over counters of sign times counter."""
    asked = hashing.with_group(keyed(keys, spec).select(F.col(KEY).alias("key")).distinct(), "key", spec)
    asked, signs = hashing.with_signs(asked, "key", spec)
    asked = asked.select("key", "grp", F.array(*signs).alias("signs"))
    joined = asked.join(sk.select("grp", "counters"), "grp", "left")
    total = F.aggregate(F.zip_with("signs", "counters", lambda s, c: s * c), F.lit(0).cast(EXACT), lambda a, x: (a + x).cast(EXACT))
    return joined.select("key", F.coalesce(total.cast("double") / spec.counters, F.lit(0.0)).alias("estimate"))


def inner_product(a: DataFrame, b: DataFrame, spec: SketchSpec, spec_b: SketchSpec | None = None) -> DataFrame:
    """One row ``estimate``: inner product of two tables' count vectors, which is their join's size."""
    if spec_b is not None and spec != spec_b:
        raise SpecMismatch(f"{spec} and {spec_b}")
    both = a.select("grp", F.col("counters").alias("x")).join(b.select("grp", F.col("counters").alias("y")), "grp")
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p.cast(EXACT) * q.cast(EXACT)), F.lit(0).cast(EXACT), lambda s, v: (s + v).cast(EXACT))
    return both.agg((F.coalesce(F.sum(dot.cast("double")), F.lit(0.0)) / spec.counters).alias("estimate"))


# --- wide sketches: numpy over Arrow batches -----------------------------------------------------


def _mulmod(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    a1, a0, b1, b0 = a >> 31, a & hashing.LOW31, b >> 31, b & hashing.LOW31
    hi, mid, lo = a1 * b1, a1 * b0 + a0 * b1, a0 * b0
    s = 2 * hi + (mid >> 30) + ((mid & hashing.LOW30) << 31) + (lo & hashing.PRIME) + (lo >> 61)
    return ((s & hashing.PRIME) + (s >> 61)) % hashing.PRIME


def poly_array(keys: np.ndarray, coeffs) -> np.ndarray:
    value = np.full(len(keys), coeffs[0], np.int64)
    for c in coeffs[1:]:
        value = (_mulmod(value, keys) + c) % hashing.PRIME
    return value


def sign_matrix(keys: np.ndarray, spec: SketchSpec) -> np.ndarray:
    """(counters, keys) of +1 and -1."""
    out = []
    for row in range(spec.rows):
        for part in range(spec.slices):
            v = poly_array(keys, hashing.sign_coefficients(spec, row, part))
            out += [1 - 2 * ((v >> b) & 1) for b in range(min(SLICE, spec.width - part * SLICE))]
    return np.array(out, np.int64)


def arrow_sketch(updates: DataFrame, spec: SketchSpec) -> DataFrame:
    """The total sketch for many counters: each task adds its batches into groups, then Spark adds the
    tasks' groups. Equal to the other form bit for bit."""
    z = spec.counters

    def run(batches):
        import pyarrow as pa

        held: dict[int, list] = {}
        for batch in batches:
            keys, cnt = batch.column("key").to_numpy(zero_copy_only=False), batch.column("cnt").to_numpy(zero_copy_only=False)
            for at in range(0, len(keys), 8192):
                k, c = keys[at: at + 8192], cnt[at: at + 8192]
                grp = poly_array(k, hashing.group_coefficients(spec)) % spec.groups
                groups, own = np.unique(grp, return_inverse=True)
                signed = sign_matrix(k, spec) * c
                order = np.argsort(own, kind="stable")
                starts = np.searchsorted(own[order], np.arange(len(groups)))
                sums = np.add.reduceat(signed[:, order], starts, axis=1)
                mass, n = np.add.reduceat(c[order], starts), np.bincount(own)
                for i, g in enumerate(groups.tolist()):
                    row = held.setdefault(g, [np.zeros(z, np.int64), 0, 0])
                    row[0] += sums[:, i]
                    row[1] += int(mass[i])
                    row[2] += int(n[i])
        if held:
            yield pa.RecordBatch.from_pydict({
                "grp": pa.array(list(held), pa.int32()), "counters": pa.array([r[0].tolist() for r in held.values()], pa.list_(pa.int64())),
                "mass": pa.array([r[1] for r in held.values()], pa.int64()), "updates": pa.array([r[2] for r in held.values()], pa.int64()),
            })

    rows = keyed(updates, spec).select(F.col(KEY).alias("key"), "cnt")
    return sum_sketches(rows.mapInArrow(run, "grp int, counters array<long>, mass long, updates long"))


# --- a real-valued alternative -------------------------------------------------------------------


def stable_sketch(updates: DataFrame, spec: SketchSpec) -> DataFrame:
    """(grp, projections): sums of count times a Gaussian drawn from the element by Box and Muller."""
    df = hashing.with_group(keyed(updates, spec), KEY, spec)
    sums = []
    for i in range(spec.counters):
        df = hashing.with_poly4(df, KEY, hashing.coefficients(spec.seed, f"stable:{i}"), f"_u{i}")
        u = (F.shiftright(f"_u{i}", 31) + 1) / float((1 << 30) + 1)
        v = F.col(f"_u{i}").bitwiseAND(F.lit(hashing.LOW31)) / float(1 << 31)
        sums.append(F.sum(F.sqrt(-2 * F.log(u)) * F.cos(v * 6.283185307179586) * F.col("cnt")).alias(f"p{i}"))
    wide = df.groupBy("grp").agg(*sums)
    return wide.select("grp", F.array(*[f"p{i}" for i in range(spec.counters)]).alias("projections"))


def estimate_f2_stable(sk: DataFrame, spec: SketchSpec) -> DataFrame:
    return sk.select("grp", (F.aggregate("projections", F.lit(0.0), lambda s, x: s + x * x) / spec.counters).alias("f2_hat"))


# --- at rest -------------------------------------------------------------------------------------


def write_sketch(sk: DataFrame, spec: SketchSpec, path: str, by: list[str] | None = None, mode: str = "error") -> None:
    """Sketch rows below ``path``/rows, the specification beside them."""
    spark = sk.sparkSession
    writer = sk.write.mode(mode)
    (writer.partitionBy(*by) if by else writer).parquet(f"{path}/rows")
    if mode != "append":
        spark.createDataFrame([(json.dumps(spec.as_dict()),)], "spec string").coalesce(1).write.mode(mode).parquet(f"{path}/spec")


def read_sketch(spark, path: str) -> tuple[DataFrame, SketchSpec]:
    spec = SketchSpec(**json.loads(spark.read.parquet(f"{path}/spec").first()["spec"]))
    return spark.read.parquet(f"{path}/rows"), spec


def append_sketch(sk: DataFrame, spec: SketchSpec, path: str, by: list[str] | None = None) -> None:
    """Add another period's sketch; its specification must be the stored one."""
    _, held = read_sketch(sk.sparkSession, path)
    if held != spec:
        raise SpecMismatch(f"{held} and {spec}")
    write_sketch(sk, spec, path, by, mode="append")
