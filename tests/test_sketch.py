import numpy as np
import pytest
from pyspark.sql import functions as F

from summable.functions import hashing as H
from summable.functions import sqlapi
from summable.model import SketchSpec, SpecMismatch
from summable.operators import sketch as S
from summable.sources import updates as U

SPEC = SketchSpec(groups=5, width=6, seed=4)
ROWS = [(0, 1, 3), (0, 2, 1), (1, 1, 4), (1, 7, 2), (2, 9, -5), (2, 1, 1), (3, 2, 8)]


@pytest.fixture()
def updates(spark):
    return spark.createDataFrame(ROWS, "node long, element long, cnt long")


def rows(sk):
    return {r["grp"]: (list(r["counters"]), r["mass"], r["updates"]) for r in sk.collect()}


def by_hand(data, spec):
    out = {}
    for _, e, c in data:
        g = H.poly_int(e, H.group_coefficients(spec)) % spec.groups
        row = out.setdefault(g, ([0] * spec.counters, 0, 0))
        for r in range(spec.rows):
            for b in range(spec.width):
                v = H.poly_int(e, H.sign_coefficients(spec, r, b // 60))
                row[0][r * spec.width + b] += H.sign_int(v, b % 60) * c
        out[g] = (row[0], row[1] + c, row[2] + 1)
    return out


def test_sketch_equals_definition(updates):
    assert rows(S.sketch_total(updates, SPEC)) == by_hand(ROWS, SPEC)


def test_every_way_of_adding_agrees(updates):
    want = rows(S.sketch_total(updates, SPEC))
    nodes = S.sketch_nodes(updates, SPEC)
    assert rows(S.sum_sketches(nodes)) == want
    assert rows(S.sum_wide(nodes, SPEC)) == want
    halves = [S.sketch_total(updates.where(f"node % 2 = {i}"), SPEC) for i in (0, 1)]
    assert rows(S.merge(*halves, SPEC)) == rows(S.merge(*reversed(halves), SPEC)) == want
    assert rows(S.arrow_sketch(updates, SPEC)) == want


def test_wide_sketch_equals_definition(updates):
    wide = SketchSpec(groups=3, rows=2, width=65, seed=8)
    assert rows(S.sketch_total(updates, wide)) == by_hand(ROWS, wide)


def test_difference_and_negation(updates):
    sk = S.sketch_total(updates, SPEC)
    assert all(not any(c) and m == 0 for c, m, _ in rows(S.subtract(sk, sk, SPEC)).values())


def test_different_functions_are_refused(updates):
    other = SPEC.reseed(1)
    a, b = S.sketch_total(updates, SPEC), S.sketch_total(updates, other)
    for f in (S.merge, S.subtract, S.inner_product):
        with pytest.raises(SpecMismatch):
            f(a, b, SPEC, other)


def test_folding_equals_fewer_groups(updates):
    spec = SketchSpec(groups=12, width=4, seed=6)
    folded, small = S.fold_groups(S.sketch_total(updates, spec), spec, 4)
    assert rows(folded) == rows(S.sketch_total(updates, small))
    with pytest.raises(ValueError):
        S.fold_groups(folded, small, 3)


def test_estimates(spark):
    spec = SketchSpec(groups=1, rows=4, width=2, seed=1)
    sk = spark.createDataFrame([(0, [1, 3, 2, 2, 0, 4, 5, 1], 0, 0)], "grp int, counters array<long>, mass long, updates long")
    means = sorted([(1 + 9) / 2, (4 + 4) / 2, (0 + 16) / 2, (25 + 1) / 2])
    assert S.estimate_f2(sk, spec).first()["f2_hat"] == pytest.approx(60 / 8)
    assert S.estimate_f2(sk, spec, "median_of_means").first()["f2_hat"] == pytest.approx((means[1] + means[2]) / 2)
    with pytest.raises(ValueError):
        S.f2_column(spec, "mode")


def test_counter_variance_matches_theory(spark):
    counts = np.array([5, 3, 3, 2, 1, 1, 1, 1])
    f2, f4 = (counts**2).sum(), (counts**4).sum()
    keys = np.arange(1, 9)
    squares = []
    for seed in range(300):
        m = S.sign_matrix(keys, SketchSpec(groups=1, width=10, seed=seed))
        squares.extend((m @ counts) ** 2)
    squares = np.array(squares, float)
    assert squares.mean() == pytest.approx(f2, rel=0.1)
    assert squares.var() == pytest.approx(2 * (f2**2 - f4), rel=0.25)


def test_large_counters_do_not_overflow(spark):
    big = spark.createDataFrame([(0, 1, 2**40), (0, 1, 2**41)], "node long, element long, cnt long")
    est = S.estimate_f2(S.sketch_total(big, SPEC), SPEC).first()["f2_hat"]
    assert est == float((2**40 + 2**41) ** 2)


def test_point_estimates_and_join_size(updates):
    sk = S.sketch_total(updates, SketchSpec(groups=64, width=10, seed=3))
    spec = SketchSpec(groups=64, width=10, seed=3)
    got = {r["key"]: r["estimate"] for r in S.point_estimate(sk, updates.select("element", "cnt"), spec).collect()}
    assert got[1] == pytest.approx(8, abs=8) and set(got) == {1, 2, 7, 9}
    one = SketchSpec(groups=512, width=20, seed=3)
    a = S.sketch_total(updates, one)
    f2 = sum(v * v for v in (8, 9, 2, -5))
    assert S.inner_product(a, a, one).first()["estimate"] == pytest.approx(f2, rel=0.5)


def test_save_read_append(updates, tmp_path):
    path = f"file://{tmp_path}/sk"
    S.write_sketch(S.sketch_total(updates.where("node < 2"), SPEC), SPEC, path)
    S.append_sketch(S.sketch_total(updates.where("node >= 2"), SPEC), SPEC, path)
    got, spec = S.read_sketch(updates.sparkSession, path)
    assert spec == SPEC and rows(S.sum_wide(got, spec)) == by_hand(ROWS, SPEC)
    with pytest.raises(SpecMismatch):
        S.append_sketch(S.sketch_total(updates, SPEC.reseed(2)), SPEC.reseed(2), path)


def test_sql_and_pandas_forms(updates):
    spark = updates.sparkSession
    sqlapi.register(spark)
    sqlapi.polynomial_view(updates, "element", SPEC, "poly")
    assert rows(spark.sql(sqlapi.sketch_query("poly", SPEC))) == by_hand(ROWS, SPEC)
    agg = sqlapi.sketch_udaf(SPEC)
    df = H.with_group(S.keyed(updates, SPEC), S.KEY, SPEC)
    got = {r["grp"]: list(r["c"]) for r in df.groupBy("grp").agg(agg(S.KEY, "cnt").alias("c")).collect()}
    assert got == {g: c for g, (c, _, _) in by_hand(ROWS, SPEC).items()}
    assert spark.sql("SELECT token FROM sk_tokens('a b')").count() == 2


def test_edges(spark):
    raw = spark.createDataFrame([(0, None, 1), (0, 5, None), (1, 5, 2)], "node long, element long, cnt long")
    u = U.as_updates(raw, "element", "cnt", "node")
    assert rows(S.sketch_total(u, SPEC)) == by_hand([(0, 5, 0), (1, 5, 2)], SPEC)
    assert U.dropped(raw, "element").first()["dropped"] == 1
    empty = u.limit(0)
    assert S.sketch_total(empty, SPEC).count() == 0
    assert S.sketch_total(empty, SketchSpec(groups=2, width=70)).count() == 0
    with pytest.raises(ValueError):
        SketchSpec(groups=0)


def test_one_exchange_and_no_python(updates):
    from summable.operators.metrics import plan_costs

    df = S.sketch_total(updates, SPEC)
    costs = plan_costs(df)
    assert costs["exchanges"] == 1 and costs["python"] == 0
    text = df._jdf.queryExecution().optimizedPlan().toString()
    lead = str(H.group_coefficients(SPEC)[1])
    assert text.count(lead) == 1  # the polynomial is not repeated


def test_stable_sketch_is_close(spark):
    u = spark.range(500).select(F.lit(0).cast("long").alias("node"), F.col("id").alias("element"), F.lit(2).cast("long").alias("cnt"))
    spec = SketchSpec(groups=1, width=16, seed=5)
    assert S.estimate_f2_stable(S.stable_sketch(u, spec), spec).first()["f2_hat"] == pytest.approx(2000, rel=0.8)
