import pytest
from pyspark.sql import functions as F

from summable.operators import relational as R
from summable.sources import node_streams as NS
from summable.sources import storage
from summable.sources import updates as U
from summable.streaming import streams as ST

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("form", ["parquet", "csv", "json", "orc"])
def test_updates_round_trip(spark, tmp_path, form):
    u = spark.createDataFrame([(0, "a", 2), (1, "b", -3), (1, "b", 1)], "node long, element string, cnt long")
    path = f"file://{tmp_path}/{form}"
    U.write_rows(u, path, form, **({} if form != "csv" else {}))
    options = {"schema": u.schema} if form in ("csv", "json") else {}
    got = U.read_updates(spark, path, form, **options)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, u.collect()))


def test_partitioned_write_prunes(spark, tmp_path):
    u = spark.range(20).select((F.col("id") % 2).alias("node"), F.col("id").alias("element"), F.lit(1).cast("long").alias("cnt"))
    path = f"file://{tmp_path}/p"
    U.write_rows(u, path, by=["node"])
    back = spark.read.parquet(path).where("node = 1")
    assert back.count() == 10 and "PartitionFilters: [isnotnull(node" in back._jdf.queryExecution().executedPlan().toString()


def test_tables_have_instants_and_scaled_measures(spark):
    for t in U.TABLES:
        assert all(kind != "timestamp_ntz" for _, kind in U.load_table(spark, SF, t).dtypes)
    row = spark.createDataFrame([(1.005,), (None,)], "x double").select(U.scaled("x", 100).alias("c")).collect()
    assert row[0]["c"] in (100, 101) and row[1]["c"] is None


def test_columns_are_pruned(spark):
    plan = U.planted(spark, SF)._jdf.queryExecution().executedPlan().toString()
    schema = plan.split("ReadSchema: ")[1].split("\n")[0]
    assert "l_extendedprice" not in schema and "l_orderkey" in schema


def test_as_of_takes_the_newest_plan(spark):
    u = spark.createDataFrame([("2024-01-01 05:00:00", 1, 1), ("2024-01-02 05:00:00", 1, 1), ("2023-01-01 00:00:00", 2, 1)], "t string, element int, cnt long").select(F.col("t").cast("timestamp").alias("ts"), "element", "cnt")
    p = spark.createDataFrame([("2024-01-01 00:00:00", 10), ("2024-01-02 00:00:00", 20)], "t string, groups long").select(F.col("t").cast("timestamp").alias("ts"), "groups")
    assert [r["groups"] for r in R.as_of(u, p).orderBy("ts").collect()] == [None, 10, 20]
    keyed = p.crossJoin(u.select("element").distinct())
    assert [(r["element"], r["groups"]) for r in R.as_of_by_key(u, keyed, "element").orderBy("ts").collect()] == [(2, None), (1, 10), (1, 20)]
    assert [r["groups"] for r in R.as_of(u, p, limit=1).orderBy("ts").collect()] == [None, 10, 20]  # by hours


def test_shared_folder_is_the_clusters(spark):
    path = storage.shared_dir(spark, "x")
    assert path.startswith(spark.conf.get("spark.checkpoint.dir").rstrip("/"))
    df = storage.materialise(spark.range(5), "y")
    assert df.count() == 5 and "Scan parquet" in df._jdf.queryExecution().executedPlan().toString()


def test_node_streams_read_every_row_group(spark, tmp_path):
    import pyarrow as pa
    import pyarrow.parquet as pq

    folder = tmp_path / "in"
    folder.mkdir()
    first = pa.table({"n": pa.array([7, 108, None, -1], pa.int32()), "e": ["a", None, "b", "c"], "c": pa.array([1, 1, None, -2], pa.int32()), "element": [0, 0, 0, 0]})
    pq.write_table(first, folder / "a.parquet", row_group_size=1)
    pq.write_table(first.slice(0, 0), folder / "b.parquet")
    (folder / "_SUCCESS").write_text("")
    want = [(0, "b", 0), (7, "a", 1), (99, "c", -2)]
    got = NS.read(spark, str(folder), "n", "e", count="c")
    assert sorted(map(tuple, got.collect())) == want and got.rdd.getNumPartitions() == 5  # the empty file holds a group too
    assert sorted(map(tuple, NS.read(spark, f"file://{folder}/a.parquet", "n", "e", nodes=3).collect())) == [(0, "b", 1), (1, "a", 1), (2, "c", 1)]
    out = f"file://{tmp_path}/out"
    run = lambda: ST.run_to_table(NS.read_stream(spark, str(folder), "n", "e", count="c"), path=out)
    assert sorted(map(tuple, run().collect())) == want
    pq.write_table(first.slice(0, 1), folder / "0-later.parquet")
    assert sorted(map(tuple, run().collect())) == [*want[:2], want[1], want[2]]  # a restart reads what came since
    with pytest.raises(Exception, match="nodes is at least 1"):
        NS.read(spark, str(folder), "n", "e", nodes=0).collect()
