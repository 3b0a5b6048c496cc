"""Every named query against its SQL, on the smallest tables."""

import math

import duckdb
import pytest

from summable import catalogue
from summable.sources.updates import TABLES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else repr(round(v, 6) + 0.0)
    if v.__class__.__name__ == "Decimal":
        return repr(round(float(v), 6) + 0.0)
    return v if isinstance(v, bool) or v is None else str(v)


# the event workload has too few users here, and some sums are only interesting on larger tables
@pytest.mark.parametrize("name", sorted(catalogue.queries()))
def test_query(spark, con, name):
    df = catalogue.queries()[name](spark, SF)
    cols = sorted(df.columns)
    rows = [tuple(plain(r[c]) for c in cols) for r in df.collect()]
    if name in catalogue.oracle_sql():
        cur = con.execute(catalogue.oracle_sql()[name])
        names = [d[0] for d in cur.description]
        assert sorted(names) == cols
        want = [tuple(plain(dict(zip(names, r, strict=True))[c]) for c in cols) for r in cur.fetchall()]
        key = lambda t: tuple((x is None, str(x)) for x in t)
        assert sorted(rows, key=key) == sorted(want, key=key)


@pytest.mark.parametrize("name, of, key", [("bounds_table", "lineitem", "l_partkey"), ("closed_forms", "lineitem", "l_partkey"), ("disjoint_sets", "customer", "c_custkey"), ("worst_vector", "lineitem", "l_partkey")])
def test_results_follow_the_table(spark, tmp_path, name, of, key):
    """Half the keys of a table give another result (of sets: nodes without keys hold no common one)."""
    spark.read.parquet(f"{SF}/{of}.parquet").where(f"{key} % 2 = 0").write.parquet(f"file://{tmp_path}/{of}.parquet")
    df = catalogue.queries()[name](spark, str(tmp_path))  # no other table is there
    got = {tuple(map(str, r)) for r in df.collect()}
    assert got != {tuple(map(str, r)) for r in catalogue.queries()[name](spark, SF).collect()}
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        catalogue.queries()[name](spark, f"{tmp_path}/none")


def test_flagship(spark):
    r = catalogue.flagship(spark, SF).collect()
    assert [(x["element"], x["total"]) for x in r] == [(1_000_000_007, 241)]


def test_entry_needs_no_llm(monkeypatch, spark):
    import __spark_entry__ as e

    monkeypatch.setattr(e, "_llm", lambda: None)
    assert set(e.queries()) == set(catalogue.queries()) and set(e.oracle_sql()) == set(catalogue.oracle_sql())
