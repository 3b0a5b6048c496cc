import pytest
from pyspark.sql import functions as F

from summable.model import SketchSpec
from summable.operators import baselines as B
from summable.operators import detect as D
from summable.operators import metrics as M
from summable.operators import relational as R
from summable.operators import sizing as Z
from summable.operators import sketch as S
from summable.operators import topology as T
from summable.plans import planner, protocol
from summable.streaming import streams as ST

SPEC = SketchSpec(groups=16, width=10, seed=3)


@pytest.fixture(scope="module")
def updates(spark):
    """200 light elements and one that is thin at every one of ten nodes."""
    light = spark.range(2000).select((F.col("id") % 10).alias("node"), (F.col("id") % 200).alias("element"), F.lit(1).cast("long").alias("cnt"))
    heavy = spark.range(500).select((F.col("id") % 10).alias("node"), F.lit(777).cast("long").alias("element"), F.lit(1).cast("long").alias("cnt"))
    return light.unionByName(heavy)


def found(df):
    return {(r["element"], r["total"]) for r in df.collect()}


def test_detect_poll_refine(updates):
    verdict, heavy = D.detect(updates, SPEC, 400)
    assert found(heavy) == {(777, 500)} == found(B.exact_heavy(updates, 400))
    assert D.has_heavy(S.sketch_total(updates, SPEC), SPEC, 400).first()["has_heavy"]
    refined, log = D.refine(updates, SPEC, 400)
    assert found(refined) == {(777, 500)} and log[0]["flagged"] >= 1
    none, log = D.refine(updates, SPEC, 10_000)
    assert none.count() == 0 and log[-1]["flagged"] == 0
    assert D.detect(updates, SPEC, 10_000)[1].count() == 0


def test_exact_moments_and_gap(updates):
    exact = {r["grp"]: r["f2_hat"] for r in D.flag_groups_exact(updates, SPEC, 400).collect()}
    assert sum(exact.values()) == 200 * 100 + 500**2
    assert D.gap_population(updates, 600, 0.5).collect()[0]["element"] == 777
    cost = D.drilldown_cost(updates, D.flag_groups(S.sketch_total(updates, SPEC), SPEC, 400), SPEC).first()
    assert cost["flagged_groups"] == 1 and cost["rows"] >= 500


def test_two_heavy_in_one_group(updates):
    one = SketchSpec(groups=1, width=10, seed=3)
    more = updates.unionByName(updates.where("element = 777").withColumn("element", F.lit(778).cast("long")))
    assert found(D.detect(more, one, 400)[1]) == {(777, 500), (778, 500)}


def test_negative_totals_and_all_equal(spark):
    u = spark.createDataFrame([(0, i, -50 if i == 3 else 1) for i in range(20)], "node long, element long, cnt long")
    assert D.detect(u, SPEC, 40)[1].count() == 0
    flat = spark.createDataFrame([(0, i, 5) for i in range(20)], "node long, element long, cnt long")
    assert D.detect(flat, SPEC, 5)[1].count() == 20


def test_sizes(updates):
    v = D.flag_groups(S.sketch_total(updates, SPEC), SPEC, 400)
    s = Z.size_debiased(Z.size_simple(v), SPEC.groups).where("flagged").first()
    assert 500 / 2**0.5 <= s["size_simple"] <= 500 * 2**0.5
    assert abs(s["size_debiased"] - 500) <= abs(s["size_simple"] - 500) + 10
    x = Z.size_debiased(v, SPEC.groups, exclude_flagged=True).where("flagged").first()
    rest = [r["f2_hat"] for r in v.where("NOT flagged").collect()]
    assert x["size_debiased"] == pytest.approx((s["f2_hat"] - sum(rest) / (SPEC.groups - 1)) ** 0.5)


def test_local_reports_miss_and_shares_do_not(updates):
    assert B.local_frequent(updates, 60).count() == 0
    assert found(B.local_share(updates, 400, 10)) == {(777, 500)}
    assert {r["element"] for r in B.local_topk(updates, 1).collect()} == {777}
    m = B.frequency_moments(updates, (1, 2, 4)).first()
    assert (m["f1"], m["f2"]) == (2500, 270_000) and m["f4"] == 200 * 10**4 + 500**4


def test_protocols(updates):
    run = protocol.detect_with_total(updates, 400, 100, seed=3)
    assert run.spec.groups == 43 and run.rounds == ("total", "sketch", "poll")
    assert found(run.heavy) == {(777, 500)} and run.sizes().count() == 1
    assert found(protocol.detect_gap_only(updates, 400, 0.2, 201, seed=3).heavy) == {(777, 500)}
    assert found(protocol.detect_fixed(updates, 400, 8, seed=3).heavy) == {(777, 500)}
    with pytest.raises(ValueError):
        protocol.detect_with_total(updates, 400, 399)
    assert protocol.grand_total(updates.limit(0)) == 0
    grid = protocol.sensitivity(3.673e7, 5e5, 1.5e6, (1.0, 0.8), (1.0, 0.545))
    assert len(grid) == 4 and all(g["groups"] > 0 for g in grid)


def test_next_window(spark):
    h = spark.createDataFrame([(i, 100 + i) for i in range(6)], "window_start int, mass long")
    p = {r["window_start"]: r for r in protocol.plan_next_window(h, 2, 0.02, 1 / 3).collect()}
    assert p[0]["expected"] is None and p[3]["expected"] == pytest.approx(101.5)
    rising = spark.createDataFrame([(i, m) for i, m in enumerate((100, 100, 100, 400, 1600))], "window_start int, mass long")
    groups = [r["groups"] for r in protocol.plan_next_window(rising, 3, 2, 1 / 3, start=100).orderBy("window_start").collect()]
    assert groups == [100, 150, 150, 150, 300]  # 3 * mean / 2: the window's own total plays no part
    assert [protocol.groups_for(x, 2, 1 / 3, 100) for x in (None, 100, 200)] == [100, 150, 300]


def test_a_column_called_key_is_the_callers(updates):
    odd = updates.withColumn("key", F.lit(5))
    assert found(D.detect(odd, SPEC, 400)[1]) == found(D.detect(updates, SPEC, 400)[1]) == {(777, 500)}
    assert "key" in D.in_flagged(odd, D.flag_groups(S.sketch_total(odd, SPEC), SPEC, 400), SPEC).columns


def test_refinement_stops(updates):
    few = SketchSpec(groups=2, width=4, seed=3)
    _, log = D.refine(updates, few, 400, levels=4, stop_at=10**9)
    assert len(log) == 1 and log[0]["candidates"] >= 1
    heavy, log = D.refine(updates, few, 400, levels=4, stop_at=1)
    assert found(heavy) == {(777, 500)} and 1 <= len(log) <= 4
    assert found(D.confirm(updates, heavy, 400)) == {(777, 500)}


def test_count_min_finds_weighted_heavy_elements(updates):
    got = {r["element"]: r["estimate"] for r in B.count_min_heavy(updates, 400, SPEC, 3, 64).collect()}
    assert got[777] >= 500 and B.count_min_heavy(updates, 10**6, SPEC).count() == 0


def test_costs_come_from_the_plans_own_figures(updates):
    cost = M.spark_costs(S.sketch_total(updates, SPEC))
    assert 0 < cost["rows"] <= SPEC.groups and cost["shuffle_bytes"] > 0 and cost["shuffle_rows"] >= cost["rows"] and cost["seconds"] > 0


def test_trees(spark, updates):
    small = SketchSpec(groups=4, width=3, seed=1)
    sk = S.sketch_nodes(updates, small)
    shapes = {
        "chain": [(i, i - 1 if i else None, i) for i in range(10)],
        "star": [(0, None, 0)] + [(i, 0, 1) for i in range(1, 10)],
        "binary": [(0, None, 0)] + [(i, (i - 1) // 2, (i + 1).bit_length() - 1) for i in range(1, 10)],
    }
    star = sorted(map(tuple, S.sketch_total(updates, small).collect()))
    for rows in shapes.values():
        tree = spark.createDataFrame(rows, "node long, parent long, depth int")
        root = T.aggregate_tree(sk, tree, small).where("depth = 0").select("grp", "counters", "mass", "updates")
        assert sorted(map(tuple, root.collect())) == star
    assert sorted(map(tuple, T.salted_sum(sk, small).collect())) == star


def test_a_long_path(spark, updates):
    """Fifty levels: a plan for each level, none for their square."""
    small = SketchSpec(groups=2, width=2, seed=1)
    sk = S.sketch_nodes(updates, small)
    tree = spark.createDataFrame([(i, i - 1 if i else None, i) for i in range(50)], "node long, parent long, depth int")
    root = T.aggregate_tree(sk, tree, small).where("depth = 0").select("grp", "counters", "mass", "updates")
    assert sorted(map(tuple, root.collect())) == sorted(map(tuple, S.sketch_total(updates, small).collect()))


def test_spanning_tree(spark):
    with pytest.raises(ValueError):
        T.spanning_tree(spark.createDataFrame([(i, i + 1) for i in range(6)], "src long, dst long"), 0, max_depth=3)
    edges = [(1, 2), (2, 3), (3, 4), (4, 1), (4, 5), (6, 5), (7, 7)]
    t = {r["node"]: (r["parent"], r["depth"]) for r in T.spanning_tree(spark.createDataFrame(edges, "src long, dst long"), 1).collect()}
    assert t == {1: (None, 0), 2: (1, 1), 4: (1, 1), 3: (2, 2), 5: (4, 2), 6: (5, 3)}


def test_planner_says_why(updates):
    p = planner.plan_sketch(updates, SPEC, tasks=4, task_memory=16 * 12 * 8 * 2)
    assert "2 passes" in p.explain() or "passes" in p.explain()
    assert sorted(map(tuple, p.df.collect())) == sorted(map(tuple, S.sketch_total(updates, SPEC).collect()))
    assert "arrow" in planner.plan_sketch(updates, SketchSpec(groups=2, width=100), 4).explain()
    assert "exact" in planner.plan_sketch(updates, SPEC, 4, distinct=5).explain()
    exact = planner.plan_heavy(updates, SPEC, 400, 4, distinct=5)
    assert exact.exact and found(exact.df) == found(planner.plan_heavy(updates, SPEC, 400, 4).df) == {(777, 500)}
    assert "collapse: 9.0" in planner.plan_sketch(updates, SPEC, 4, repeats=9).explain()
    assert planner.split_bytes(SPEC) > 0


def test_measures(updates):
    assert M.comm_bytes(100, SketchSpec(groups=221, width=10)) == 884_000
    raw = M.raw_bytes(updates).first()
    assert raw["pairs"] == 210 and raw["raw_bytes"] == 1680
    assert M.node_memory(SPEC) == 160 and M.update_ops(SPEC)["polynomials"] == 2
    assert M.comm_ratio(updates, 10, SPEC).first()["ratio"] == pytest.approx(10 * 160 * 4 / 1680)
    assert M.rounds(protocol.detect_with_total(updates, 400, 100, seed=3)) == 3


@pytest.fixture(scope="module")
def timed(spark):
    base = "2024-01-01 00:00:00"
    return spark.range(600).select((F.col("id") % 3).alias("node"), (F.col("id") % 7).alias("element"), F.lit(1).cast("long").alias("cnt"), (F.lit(base).cast("timestamp") + F.make_dt_interval(F.lit(0), F.lit(0), F.col("id").cast("int") * 10)).alias("ts"), F.col("id").alias("event_id"))


def test_stream_equals_batch(spark, timed):
    small = SketchSpec(groups=4, width=3, seed=1)
    path = ST.replay(timed, "ts", 3)
    key = lambda df: sorted(str(tuple(r)) for r in df.collect())
    batch = ST.windowed_sketch(timed, small, "1 day")
    stream = ST.windowed_sketch(ST.read_updates_stream(spark, path, timed.schema), small, "1 day", delay="2 hours")
    assert key(ST.latest(ST.run_to_table(stream, "update"), ["window_start", "window_end", "grp"])) == key(batch)
    again = ST.windowed_sketch(ST.read_updates_stream(spark, path, timed.schema), small, "1 day", delay="2 hours")
    closed = ST.run_to_table(again)  # append: windows that the watermark has passed
    assert set(key(closed)) < set(key(batch)) and closed.count() > 0
    total = ST.windowed_sketch(ST.read_updates_stream(spark, path, timed.schema), small)
    assert key(ST.latest(ST.run_to_table(total, "update"), ["grp"])) == key(S.sketch_total(timed, small))
    panes = ST.pane_sum(ST.windowed_sketch(timed, small, "6 hours"), small, 86400, 21600)
    assert key(panes) == key(ST.windowed_sketch(timed, small, "1 day", "6 hours"))


def test_restart_continues(spark, timed, tmp_path):
    small = SketchSpec(groups=4, width=3, seed=1)
    path, out = f"{tmp_path}/in", f"file://{tmp_path}/out"
    timed.where("event_id < 300").coalesce(1).write.parquet(path)
    run = lambda: ST.run_to_table(ST.windowed_sketch(ST.read_updates_stream(spark, path, timed.schema), small), "update", out)
    run()
    timed.where("event_id >= 300").coalesce(1).write.mode("append").parquet(path)
    assert sorted(map(tuple, ST.latest(run(), ["grp"]).collect())) == sorted(map(tuple, S.sketch_total(timed, small).collect()))


def test_duplicates_enter_once(spark, timed):
    path = ST.replay(timed.unionByName(timed.where("event_id < 50")), "ts", 1)
    once = ST.dedupe_updates(ST.read_updates_stream(spark, path, timed.schema))
    assert ST.run_to_table(once).count() == 600
    assert ST.dedupe_updates(timed.unionByName(timed)).count() == 600


def test_alarms_raise_and_clear(spark, tmp_path):
    rows = [(1, f"2024-01-0{d} 00:00:00", f) for d, f in enumerate((10.0, 120.0, 90.0, 130.0, 20.0, 110.0), 1)]
    v = spark.createDataFrame(rows, "grp int, t string, f2_hat double").select("grp", F.col("t").cast("timestamp").alias("window_start"), "f2_hat")
    v.coalesce(1).write.parquet(f"{tmp_path}/v")
    out = ST.run_to_table(ST.alarm_state(spark.readStream.schema(v.schema).parquet(f"{tmp_path}/v"), 100, 50))
    assert [r["state"] for r in out.orderBy("window_start").collect()] == ["raised", "cleared", "raised"]


def test_interval_poll_and_tree_step(spark, timed):
    small = SketchSpec(groups=4, width=10, seed=1)
    a = ST.alarms(ST.windowed_sketch(timed, small, "1 day"), small, 10)
    assert ST.stream_poll(a, timed, small).count() > 0
    tree = spark.createDataFrame([(0, 9), (1, 9), (2, 9)], "node long, parent long")
    assert {r["node"] for r in ST.stream_tree(S.sketch_nodes(timed, small), tree).collect()} == {9}


def test_next_batches_are_sized_by_the_last_ones(spark, timed):
    small = SketchSpec(groups=30, width=4, seed=1)
    stream = ST.read_updates_stream(spark, ST.replay(timed, "ts", 4), timed.schema)
    out = ST.stream_adaptive(stream, small, 2, 20, 1 / 3)
    sizes = {r["groups"] for r in out.select("groups").distinct().collect()}
    assert 30 in sizes and len(sizes) > 1
    assert out.agg({"mass": "sum"}).first()[0] == 600


def test_shared_tokens_of_all_nodes(spark):
    rows = [(n, e) for n in (0, 3, 19, 20, 57, 99) for e in range(40) if e % (n % 5 + 2) == 0] * 2
    got = {(r["a"], r["b"]): r["shared"] for r in R.shared_tokens(spark.createDataFrame(rows, "node int, element long")).collect()}
    held = {n: {e for m, e in rows if m == n} for n, _ in rows}
    assert got == {(a, b): len(held[a] & held[b]) for a in held for b in held if a < b and held[a] & held[b]}
    assert (20, 99) in got
