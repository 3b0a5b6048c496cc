import hashlib
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from summable import oracle
from summable.functions import hashing as H
from summable.model import SketchSpec

EXTREMES = [0, 1, -1, 2**31 - 1, 2**31, H.PRIME - 2, H.PRIME - 1, H.PRIME, H.PRIME + 1, 2**63 - 1, -(2**63), 123456789012345]


def test_polynomials_agree_with_big_integers_and_duckdb(spark):
    rng = random.Random(1)
    keys = EXTREMES + [rng.randrange(-(2**63), 2**63) for _ in range(200)]
    worst = (H.PRIME - 1,) * 4
    for coeffs in (H.coefficients(5, "x"), worst, (1, 0, 0, 0)):
        df = spark.createDataFrame([(k,) for k in keys], "element long").withColumn("key", H.fold_key("element"))
        got = {r["element"]: (r["key"], r["v"]) for r in H.with_poly4(df, "key", coeffs, "v").collect()}
        con = duckdb.connect()
        con.execute("create table t (element BIGINT)")
        con.executemany("insert into t values (?)", [[k] for k in keys])
        sql = con.execute(f"with k as (select element, {oracle.key_sql('element')} as key from t) select element, key, {oracle.poly_sql('key', coeffs)} from k").fetchall()
        for e, key, v in sql:
            assert key == e % H.PRIME
            assert got[e] == (key, v) == (key, H.poly_int(key, coeffs))


def test_coefficient_columns_equal_literals(spark):
    c = H.coefficients(9, "y")
    df = spark.range(50).withColumnRenamed("id", "key")
    named = spark.createDataFrame([c], "a long, b long, c long, d long")
    got = H.with_poly4(df.crossJoin(named), "key", [F.col(x) for x in "abcd"], "v")
    assert {r["key"]: r["v"] for r in got.collect()} == {k: H.poly_int(k, c) for k in range(50)}


def test_text_keys(spark):
    df = spark.createDataFrame([("a", 1), ("é", 2), ("", 3)], "t string, n int")
    for r in df.select("t", H.fold_key("t", kind="md5").alias("k"), H.fold_key("t", kind="xx64").alias("x"), H.fold_key("t", "n", kind="md5").alias("p")).collect():
        assert r["k"] == int(hashlib.md5(r["t"].encode()).hexdigest()[:15], 16) < H.PRIME
        assert 0 <= r["x"] < H.PRIME and r["p"] != r["k"]
    with pytest.raises(ValueError):
        H.fold_key("t", kind="crc")


def test_four_wise_independence_on_a_small_field():
    p = 5
    from itertools import product

    seen = {}
    for c in product(range(p), repeat=4):
        values = tuple((((c[0] * x + c[1]) * x + c[2]) * x + c[3]) % p for x in (0, 1, 2, 4))
        seen[values] = seen.get(values, 0) + 1
    assert len(seen) == p**4 and set(seen.values()) == {1}


def test_signs_balance(spark):
    spec = SketchSpec(groups=4, width=10, seed=2)
    df, signs = H.with_signs(spark.range(20_000).withColumnRenamed("id", "key"), "key", spec)
    means = df.agg(*[F.avg(s).alias(f"m{i}") for i, s in enumerate(signs)]).first()
    assert all(abs(m) < 0.04 for m in means)


def test_coefficients_are_reproducible():
    assert H.coefficients(1, "a") == H.coefficients(1, "a") != H.coefficients(2, "a")
    assert all(0 <= c < H.PRIME for c in H.coefficients(3, "b"))
    spec = SketchSpec(groups=10)
    assert spec.reseed(0) != spec.reseed(1) != spec
