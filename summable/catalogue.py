"""Named queries over the given tables, each with DuckDB SQL for the same rows where SQL can say it."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as O
from .functions import bounds, sqlapi
from .functions.hashing import with_group
from .model import SketchSpec
from .operators import baselines as B
from .operators import detect as D
from .operators import metrics as M
from .operators import relational as R
from .operators import sizing as Z
from .operators import sketch as S
from .operators import topology as T
from .plans import experiments as X
from .plans import harness as H
from .plans import planner, protocol
from .sources import node_streams as NS
from .sources import updates as U
from .streaming import streams as ST

SPEC = SketchSpec(groups=64, width=10, seed=3)
ROWS = SketchSpec(groups=64, rows=3, width=5, seed=5)
TEXT = SketchSpec(groups=360, width=10, seed=7, key_kind="md5")
SMALL = SketchSpec(groups=8, width=4, seed=9)
WIDE = SketchSpec(groups=16, rows=2, width=70, seed=13)
ONE = SketchSpec(groups=1, width=50, seed=17)

PLANT_SQL = f"SELECT l_orderkey % 100 AS node, CASE WHEN (l_orderkey * 31 + l_linenumber) % 25 = 0 THEN {U.HEAVY} ELSE l_partkey END AS element, 1::BIGINT AS cnt FROM lineitem"
QTY_SQL = PLANT_SQL.replace("1::BIGINT AS cnt", "l_quantity::BIGINT AS cnt")
SUPP_SQL = PLANT_SQL.replace("l_orderkey % 100 AS node", "l_suppkey AS node")
PART_SQL = "SELECT l_orderkey % 100 AS node, l_partkey AS element, 1::BIGINT AS cnt FROM lineitem"
TOK_SQL = r"SELECT * FROM (SELECT doc_id % 100 AS node, unnest(string_split_regex(text, '[ \n]+')) AS element, 1::BIGINT AS cnt FROM documents) WHERE element <> ''"
LINE_SQL = "SELECT * FROM (SELECT doc_id % 100 AS node, unnest(string_split(text, chr(10))) AS element, 1::BIGINT AS cnt FROM documents) WHERE trim(element) <> ''"
CONV_SQL = TOK_SQL.replace("doc_id", "conv_id").replace("documents", "conversations")
HOST_SQL = "SELECT page_id % 10 AS node, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS element, 1::BIGINT AS cnt FROM pages"
EV_SQL = f"SELECT (event_id // 20) % 100 AS node, CASE WHEN event_id % 20 = 0 THEN {U.HEAVY} ELSE user_id END AS element, 1::BIGINT AS cnt, ts FROM events"
PROPS_SQL = "SELECT user_id AS node, json_extract_string(props, '$.k')::BIGINT AS element, 1::BIGINT AS cnt FROM events"

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def put(f):
        Q[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return put


def wide(sk: DataFrame, spec: SketchSpec, by: tuple[str, ...] = ()) -> DataFrame:
    return sk.select(*by, "grp", *[F.get("counters", F.lit(i)).alias(f"c{i}") for i in range(spec.counters)], "mass", "updates")


def share_of(updates: DataFrame, part: int, of: int = 100) -> int:
    """A threshold as a share of the grand total, rounded up: one number to the driver."""
    return -(-part * protocol.grand_total(updates) // of)


def plant(spark, d):
    u = U.planted(spark, d)
    return u, share_of(u, 3)


def tok(spark, d):
    u = U.tokens(spark, d)
    return u, share_of(u, 1, 40)


def pick(ctes: str, body: str) -> str:
    return f"WITH {ctes} {body}"


def t_sql(part: int, of: int) -> str:
    return f"(SELECT ceil({part} * sum(cnt)::DOUBLE / {of}) FROM u)"


def heavy_sql(source: str, part: int, of: int) -> str:
    return f"WITH u AS ({source}) SELECT element, sum(cnt)::BIGINT AS total FROM u GROUP BY element HAVING sum(cnt) >= {t_sql(part, of)}"


def flag_sql(source: str, spec: SketchSpec, part: int, of: int) -> str:
    return pick(O.sketch_ctes(source, spec), f"SELECT grp, {O.f2_sql(spec)} AS f2_hat, {O.f2_sql(spec)} >= 0.5 * {t_sql(part, of)} * {t_sql(part, of)} AS flagged FROM sk")


# --- sketches ------------------------------------------------------------------------------------

SKETCH_COLS = f"grp, {O.counters_list(SPEC)}, mass, updates"


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f"SELECT {SKETCH_COLS} FROM sk"))
def plant_sketch_total(spark, d):
    return wide(S.sketch_total(U.planted(spark, d), SPEC), SPEC)


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC, ("node",)), f"SELECT node, {SKETCH_COLS} FROM sk"))
def plant_sketch_nodes(spark, d):
    return wide(S.sketch_nodes(U.planted(spark, d), SPEC), SPEC, ("node",))


@query(SQL["plant_sketch_total"])
def plant_sum_nodes(spark, d):
    return wide(S.sum_sketches(S.sketch_nodes(U.planted(spark, d), SPEC)), SPEC)


@query(SQL["plant_sketch_total"])
def plant_sum_salted(spark, d):
    return wide(T.salted_sum(S.sketch_nodes(U.planted(spark, d), SPEC), SPEC), SPEC)


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f"SELECT grp, {O.counters_list(SPEC)}, mass FROM sk"))
def plant_bag_sketch(spark, d):
    return wide(S.sketch_total(U.preaggregate(U.planted(spark, d)), SPEC), SPEC).drop("updates")


@query(SQL["plant_sketch_total"])
def plant_planned_sketch(spark, d):
    return wide(planner.plan_sketch(U.planted(spark, d), SPEC, tasks=8, task_memory=16_384).df, SPEC)


@query(SQL["plant_sketch_total"])
def plant_merge_halves(spark, d):
    u = U.planted(spark, d)
    odd, even = (S.sketch_total(u.where(F.col("node") % 2 == i), SPEC) for i in (1, 0))
    return wide(S.merge(odd, even, SPEC), SPEC)


@query(pick(O.sketch_ctes(PLANT_SQL + " WHERE l_orderkey % 2 = 0", SPEC), f"SELECT {SKETCH_COLS} FROM sk"))
def plant_subtract(spark, d):
    u = U.planted(spark, d)
    left = S.subtract(S.sketch_total(u, SPEC), S.sketch_total(u.where("node % 2 = 1"), SPEC), SPEC)
    return wide(left, SPEC).where("updates > 0")


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC.with_groups(64)), f"SELECT (grp % 16)::INTEGER AS grp, {', '.join(f'sum(c{i})::BIGINT AS c{i}' for i in range(10))}, sum(mass)::BIGINT AS mass, sum(updates)::BIGINT AS updates FROM sk GROUP BY grp % 16"))
def plant_fold_groups(spark, d):
    sk, spec = S.fold_groups(S.sketch_total(U.planted(spark, d), SPEC), SPEC, 16)
    return wide(sk, spec)


@query(pick(O.sketch_ctes(PLANT_SQL, WIDE), f"SELECT grp, {', '.join(f'c{i}' for i in (0, 59, 60, 69, 70, 139))}, {O.f2_sql(WIDE, 'median_of_means')} AS f2_hat, mass, updates FROM sk"))
def plant_wide_arrow(spark, d):
    sk = S.estimate_f2(S.sketch_total(U.planted(spark, d), WIDE), WIDE, "median_of_means")
    return sk.select("grp", *[F.get("counters", F.lit(i)).alias(f"c{i}") for i in (0, 59, 60, 69, 70, 139)], "f2_hat", "mass", "updates")


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f"SELECT grp, {O.f2_sql(SPEC)} AS f2_hat FROM sk"))
def plant_f2_mean(spark, d):
    return S.estimate_f2(S.sketch_total(U.planted(spark, d), SPEC), SPEC).select("grp", "f2_hat")


@query(pick(O.sketch_ctes(PLANT_SQL, ROWS), f"SELECT grp, {O.f2_sql(ROWS, 'median_of_means')} AS f2_hat FROM sk"))
def plant_f2_mom(spark, d):
    return S.estimate_f2(S.sketch_total(U.planted(spark, d), ROWS), ROWS, "median_of_means").select("grp", "f2_hat")


@query(pick(O.sketch_ctes(PLANT_SQL, ROWS), f"SELECT grp, {O.f2_sql(ROWS)} AS mean, {O.f2_sql(ROWS, 'median_of_means')} AS median_of_means FROM sk"))
def plant_estimators(spark, d):
    return B.ablate_estimator(S.sketch_total(U.planted(spark, d), ROWS), ROWS)


@query(pick(O.sketch_ctes(QTY_SQL, SPEC), f"SELECT {SKETCH_COLS} FROM sk"))
def plant_qty_sketch(spark, d):
    return wide(S.sketch_total(U.planted(spark, d, count="cast(l_quantity as bigint)"), SPEC), SPEC)


PAIR = SketchSpec(groups=32, width=6, seed=21, key_kind="md5")


@query(pick(O.sketch_ctes("SELECT l_orderkey % 100 AS node, concat_ws(chr(31), l_partkey, l_suppkey) AS element, 1::BIGINT AS cnt FROM lineitem", PAIR), f"SELECT grp, {O.counters_list(PAIR)}, mass, updates FROM sk"))
def plant_pair_key(spark, d):
    from .functions.hashing import fold_key

    rows = U.load_table(spark, d, "lineitem").select(fold_key("l_partkey", "l_suppkey", kind="md5").alias(S.KEY), F.lit(1).cast("long").alias("cnt"))
    return wide(S.sketch_total(rows, PAIR), PAIR)


@query(pick(O.sketch_ctes(PART_SQL, ONE), f"SELECT {O.f2_sql(ONE)} AS f2_hat FROM sk"))
def second_moment_part(spark, d):
    return S.second_moment(U.uniform_parts(spark, d), ONE)


VEC_SQL = "SELECT label::BIGINT AS node, p AS element, round(x::DOUBLE * 1000000)::BIGINT AS cnt FROM (SELECT label, unnest(embedding) AS x, generate_subscripts(embedding, 1) - 1 AS p FROM embeddings)"


@query(pick(O.sketch_ctes(VEC_SQL, ONE, ("node",)), f"SELECT node, {O.f2_sql(ONE)} AS f2_hat FROM sk"))
def vec_moment(spark, d):
    return S.vector_second_moment(U.vector_updates(spark, d), ONE)


@query(f"WITH u AS ({VEC_SQL}), t AS (SELECT node, element, sum(cnt)::HUGEINT AS c FROM u GROUP BY ALL) SELECT node, sum(c * c)::DOUBLE AS f2 FROM t GROUP BY node")
def vec_moment_exact(spark, d):
    t = U.vector_updates(spark, d).groupBy("node", "element").agg(F.sum("cnt").cast(S.EXACT).alias("c"))
    return t.groupBy("node").agg(F.sum((F.col("c") * F.col("c")).cast(S.EXACT)).cast("double").alias("f2"))


POINT_SQL = pick(
    O.sketch_ctes(PLANT_SQL, SPEC),
    f", a AS (SELECT DISTINCT key, grp, s0_0 FROM v WHERE element = {U.HEAVY} OR element <= 5) SELECT key, (({' + '.join(f'{O.sign_sql('s0_0', i)} * c{i}::HUGEINT' for i in range(10))})::DOUBLE / 10) AS estimate FROM a JOIN sk USING (grp)",
)


@query(POINT_SQL)
def plant_point_estimate(spark, d):
    u = U.planted(spark, d)
    keys = u.where(f"element = {U.HEAVY} OR element <= 5").select("element", "cnt")
    return S.point_estimate(S.sketch_total(u, SPEC), keys, SPEC)


JOIN = SketchSpec(groups=128, width=10, seed=29)
ORD_SQL, LIN_SQL = "SELECT 0 AS node, o_orderkey AS element, 1::BIGINT AS cnt FROM orders", "SELECT 0 AS node, l_orderkey AS element, 1::BIGINT AS cnt FROM lineitem"


def _join_sql() -> str:
    left = O.sketch_ctes(ORD_SQL, JOIN)
    right = O.sketch_ctes(LIN_SQL, JOIN)
    for name in ("u", "k", "v", "sk"):
        right = right.replace(f"{name} AS (", f"r{name} AS (", 1) if name == "u" else right.replace(f", {name} AS (", f", r{name} AS (", 1)
    right = right.replace("FROM u)", "FROM ru)").replace("FROM k)", "FROM rk)").replace("FROM v ", "FROM rv ")
    dot = " + ".join(f"sk.c{i}::HUGEINT * rsk.c{i}" for i in range(10))
    return f"WITH {left}, {right} SELECT sum(({dot})::DOUBLE) / 10 AS estimate FROM sk JOIN rsk USING (grp)"


@query(_join_sql())
def join_size(spark, d):
    o = U.as_updates(U.load_table(spark, d, "orders"), "o_orderkey")
    li = U.as_updates(U.load_table(spark, d, "lineitem"), "l_orderkey")
    return S.inner_product(S.sketch_total(o, JOIN), S.sketch_total(li, JOIN), JOIN)


@query()
def stable_moment(spark, d):
    one = SketchSpec(groups=1, width=20, seed=31)
    return S.estimate_f2_stable(S.stable_sketch(U.uniform_parts(spark, d), one), one)


@query(SQL["plant_sketch_total"])
def plant_saved_sketch(spark, d):
    from .sources.storage import shared_dir

    path, u = shared_dir(spark, "sketch"), U.planted(spark, d)
    S.write_sketch(S.sketch_nodes(u.where("node < 50"), SPEC).drop("node"), SPEC, path)
    S.append_sketch(S.sketch_nodes(u.where("node >= 50"), SPEC).drop("node"), SPEC, path)
    rows, spec = S.read_sketch(spark, path)
    return wide(S.sum_wide(rows, spec), spec)


@query(SQL["plant_sketch_total"])
def plant_sql_sketch(spark, d):
    sqlapi.register(spark)
    sqlapi.polynomial_view(U.planted(spark, d), "element", SPEC, "plant_poly")
    return wide(spark.sql(sqlapi.sketch_query("plant_poly", SPEC)), SPEC)


PARTS_SQL = "SELECT l_suppkey % 100 AS node, l_partkey AS element, 1::BIGINT AS cnt FROM lineitem"


@query(pick(O.sketch_ctes(PARTS_SQL, SPEC, ("node",)), f"SELECT node, {SKETCH_COLS} FROM sk"))
def source_sketch_nodes(spark, d):
    """Line items replayed by the Python data source as the streams of 100 nodes."""
    u = NS.read(spark, f"{d}/lineitem.parquet", "l_suppkey", "l_partkey").withColumn("element", F.col("element").cast("long"))
    return wide(S.sketch_nodes(u, SPEC), SPEC, ("node",))


@query(pick(O.sketch_ctes(PARTS_SQL.replace("1::BIGINT AS cnt", "l_quantity::BIGINT AS cnt"), SPEC), f"SELECT {SKETCH_COLS} FROM sk"))
def source_stream_total(spark, d):
    """The same source as a stream with weighted updates, added up."""
    u = NS.read_stream(spark, f"{d}/lineitem.parquet", "l_suppkey", "l_partkey", count="l_quantity").withColumn("element", F.col("element").cast("long"))
    return wide(ST.latest(ST.run_to_table(ST.windowed_sketch(u, SPEC), "update"), ["grp"]), SPEC)


@query(" UNION ALL ".join(f"SELECT '{f}' AS form, count(*)::BIGINT AS pairs, sum(cnt)::BIGINT AS mass, max(element)::BIGINT AS most FROM (SELECT node, element, sum(cnt) AS cnt FROM ({PLANT_SQL}) GROUP BY ALL)" for f in ("parquet", "orc", "json", "csv")))
def written_forms(spark, d):
    """Bags written and read back in each form."""
    from .sources.storage import shared_dir

    bags, path, out = U.preaggregate(U.planted(spark, d)), shared_dir(spark, "forms"), None
    for form in ("parquet", "orc", "json", "csv"):
        U.write_rows(bags, f"{path}/{form}", form)
        back = U.read_updates(spark, f"{path}/{form}", form, bags.schema)
        row = back.agg(F.count("*").alias("pairs"), F.sum("cnt").alias("mass"), F.max("element").alias("most")).select(F.lit(form).alias("form"), "*")
        out = row if out is None else out.unionByName(row)
    return out


# --- detection -----------------------------------------------------------------------------------


@query(flag_sql(PLANT_SQL, SPEC, 3, 100))
def plant_flagged(spark, d):
    u, t = plant(spark, d)
    return D.flag_groups(S.sketch_total(u, SPEC), SPEC, t)


@query(heavy_sql(PLANT_SQL, 3, 100))
def plant_poll(spark, d):
    u, t = plant(spark, d)
    return D.detect(u, SPEC, t)[1]


@query(heavy_sql(PLANT_SQL, 3, 100))
def plant_fixed_groups(spark, d):
    """No gap known: a fixed number of groups, and a poll that sees to the truth of what it reports."""
    u, t = plant(spark, d)
    return protocol.detect_fixed(u, t, 32, seed=3).heavy


@query(heavy_sql(PLANT_SQL, 3, 100))
def plant_confirmed(spark, d):
    """The centre asks all nodes again for what the poll reported."""
    u, t = plant(spark, d)
    return D.confirm(u, D.detect(u, SPEC, t)[1], t)


@query(f"SELECT grp, f2_hat FROM ({flag_sql(PLANT_SQL, SPEC, 3, 100)}) WHERE flagged")
def plant_table_function(spark, d):
    """Flagged groups by a table function over the sketch's rows."""
    u, t = plant(spark, d)
    spark.udtf.register("heavy_groups", sqlapi.heavy_groups(SPEC))
    S.sketch_total(u, SPEC).select("grp", "counters").createOrReplaceTempView("plant_sk")
    return spark.sql(f"SELECT * FROM heavy_groups(TABLE(plant_sk), {float(t)!r}D, 0.5D)")


@query(heavy_sql(QTY_SQL, 3, 100))
def plant_qty_poll(spark, d):
    u = U.planted(spark, d, count="cast(l_quantity as bigint)")
    return D.detect(u, SPEC, share_of(u, 3))[1]


@query(heavy_sql(PLANT_SQL, 3, 100))
def plant_refine(spark, d):
    u, t = plant(spark, d)
    return D.refine(u, SketchSpec(groups=16, width=10, seed=3), t)[0]


@query(f"WITH u AS ({PLANT_SQL}) SELECT max(c) >= {t_sql(3, 100)} AS has_heavy FROM (SELECT sum(cnt) AS c FROM u GROUP BY element)")
def plant_has_heavy(spark, d):
    u, t = plant(spark, d)
    return D.has_heavy(S.sketch_total(u, SPEC), SPEC, t)


SIZES_SQL = pick(O.sketch_ctes(PLANT_SQL, SPEC), f", e AS (SELECT grp, {O.f2_sql(SPEC)} AS f FROM sk), w AS (SELECT grp, f, f >= 0.5 * {t_sql(3, 100)} * {t_sql(3, 100)} AS flagged, sum(f) OVER () AS s FROM e) ")


@query(SIZES_SQL + "SELECT grp, round(sqrt(f), 6) AS size_simple FROM w WHERE flagged")
def plant_size_simple(spark, d):
    u, t = plant(spark, d)
    v = Z.size_simple(D.flag_groups(S.sketch_total(u, SPEC), SPEC, t))
    return v.where("flagged").select("grp", F.round("size_simple", 6).alias("size_simple"))


@query(SIZES_SQL + f"SELECT grp, round(sqrt(greatest(0, f - (s - f) / {SPEC.groups - 1})), 4) AS size_debiased FROM w WHERE flagged")
def plant_size_debiased(spark, d):
    u, t = plant(spark, d)
    v = Z.size_debiased(D.flag_groups(S.sketch_total(u, SPEC), SPEC, t), SPEC.groups)
    return v.where("flagged").select("grp", F.round("size_debiased", 4).alias("size_debiased"))


@query(SIZES_SQL + f", o AS (SELECT count(*) FILTER (flagged) AS k, coalesce(sum(f) FILTER (NOT flagged), 0) AS s2 FROM w) SELECT grp, round(sqrt(greatest(0, f - s2 / ({SPEC.groups} - k))), 4) AS size_debiased FROM w, o WHERE flagged")
def plant_size_excluding(spark, d):
    u, t = plant(spark, d)
    v = Z.size_debiased(D.flag_groups(S.sketch_total(u, SPEC), SPEC, t), SPEC.groups, exclude_flagged=True)
    return v.where("flagged").select("grp", F.round("size_debiased", 4).alias("size_debiased"))


@query(pick(O.values_ctes(PLANT_SQL, SPEC), f", t AS (SELECT grp, key, sum(cnt)::HUGEINT AS c FROM v GROUP BY ALL) SELECT grp, sum(c * c)::DOUBLE AS f2_hat, sum(c * c)::DOUBLE >= 0.5 * {t_sql(3, 100)} * {t_sql(3, 100)} AS flagged FROM t GROUP BY grp"))
def plant_exact_groups(spark, d):
    u, t = plant(spark, d)
    return D.flag_groups_exact(u, SPEC, t)


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f", f AS (SELECT grp FROM sk WHERE {O.f2_sql(SPEC)} >= 0.5 * {t_sql(3, 100)} * {t_sql(3, 100)}) SELECT count(DISTINCT element)::BIGINT AS elements, count(*)::BIGINT AS rows, (SELECT count(*) FROM f)::BIGINT AS flagged_groups FROM v WHERE grp IN (SELECT grp FROM f)"))
def plant_drilldown_cost(spark, d):
    u, t = plant(spark, d)
    return D.drilldown_cost(u, D.flag_groups(S.sketch_total(u, SPEC), SPEC, t), SPEC)


@query(flag_sql(TOK_SQL, TEXT, 1, 40))
def tok_flagged(spark, d):
    u, t = tok(spark, d)
    return D.flag_groups(S.sketch_total(u, TEXT), TEXT, t)


@query(heavy_sql(TOK_SQL, 1, 40))
def tok_poll(spark, d):
    u = protocol.bags(U.tokens(spark, d))
    return D.detect(u, TEXT, share_of(u, 1, 40))[1]


@query(heavy_sql(TOK_SQL, 1, 40))
def tok_with_total(spark, d):
    u = protocol.bags(U.tokens(spark, d))
    t = share_of(u, 1, 40)
    return protocol.detect_with_total(u, t, t / 3, seed=7, key_kind="md5").heavy


@query(heavy_sql(PLANT_SQL, 3, 100))
def plant_gap_only(spark, d):
    u, t = plant(spark, d)
    n = sqlapi.approx_elements(u).first()["n"]
    return protocol.detect_gap_only(u, t, 0.2, n, seed=3).heavy


@query(heavy_sql(CONV_SQL, 1, 40))
def conv_poll(spark, d):
    u = U.conversation_tokens(spark, d)
    return D.detect(u, TEXT, share_of(u, 1, 40))[1]


@query(f"WITH u AS ({TOK_SQL}) SELECT element, sum(cnt)::BIGINT AS total FROM u GROUP BY element HAVING sum(cnt) > {t_sql(1, 40)} / 3 AND sum(cnt) < {t_sql(1, 40)}")
def tok_gap(spark, d):
    u, t = tok(spark, d)
    return D.gap_population(u, t, 1 / 3)


# --- baselines and measures ----------------------------------------------------------------------


@query(heavy_sql(LINE_SQL, 1, 100))
def line_exact(spark, d):
    u = U.lines(spark, d)
    return B.exact_heavy(u, share_of(u, 1))


@query(heavy_sql(LINE_SQL, 1, 100))
def line_poll(spark, d):
    u = protocol.bags(U.lines(spark, d))
    return D.detect(u, SketchSpec(groups=128, width=10, seed=7, key_kind="md5"), share_of(u, 1))[1]


@query(f"WITH u AS ({LINE_SQL}), l AS (SELECT node, element, sum(cnt) AS c FROM u GROUP BY ALL) SELECT element, sum(c)::BIGINT AS reported, count(*)::BIGINT AS nodes FROM l WHERE c >= 20 GROUP BY element")
def line_local_miss(spark, d):
    return B.local_frequent(U.lines(spark, d), 20)


@query(heavy_sql(PLANT_SQL, 3, 100))
def local_share(spark, d):
    u, t = plant(spark, d)
    return B.local_share(u, t, 100)


@query(f"WITH u AS ({TOK_SQL}), l AS (SELECT node, element, sum(cnt)::BIGINT AS local FROM u GROUP BY ALL) SELECT node, element, local, row_number() OVER (PARTITION BY node ORDER BY local DESC, element)::INTEGER AS place FROM l QUALIFY place <= 3")
def tok_local_topk(spark, d):
    return B.local_topk(U.tokens(spark, d), 3)


@query(f"WITH u AS ({HOST_SQL}) SELECT element, sum(cnt)::BIGINT AS total FROM u GROUP BY element HAVING sum(cnt) >= {t_sql(1, 10)}")
def host_exact(spark, d):
    u = U.hosts(spark, d)
    return B.exact_heavy(u, share_of(u, 1, 10))


@query(f"WITH u AS ({PROPS_SQL}) SELECT element, sum(cnt)::BIGINT AS total FROM u GROUP BY element HAVING sum(cnt) >= {t_sql(1, 90)}")
def json_props_heavy(spark, d):
    u = U.event_props(spark, d)
    return B.exact_heavy(u, share_of(u, 1, 90))


POWERS = ", ".join(f"sum(pow(c::DOUBLE, {k})) / pow(10, {2 * k}) AS f{k}" for k in range(4, 11))


@query(f"WITH u AS ({PART_SQL}), t AS (SELECT sum(cnt)::HUGEINT AS c FROM u GROUP BY element), m AS (SELECT sum(c)::DOUBLE AS f1, sum(c * c)::DOUBLE AS f2, sum(c * c * c)::DOUBLE AS f3, {POWERS} FROM t) SELECT f1, f2, f3, {', '.join(f'round(f{k}, 2) AS f{k}' for k in range(4, 11))} FROM m")
def f_moments(spark, d):
    """Moments of order 1 to 10, those from 4 on in units of 100 to their order."""
    m = B.frequency_moments(U.uniform_parts(spark, d))
    return m.select("f1", "f2", "f3", *[F.round(F.col(f"f{k}") / 10.0 ** (2 * k), 2).alias(f"f{k}") for k in range(4, 11)])


@query(f"""WITH u AS ({PLANT_SQL}), n AS (SELECT count(DISTINCT element) AS n, sum(cnt)::DOUBLE AS f1 FROM u), p(lam, beta) AS (VALUES (0.1::DOUBLE, 2.0::DOUBLE), (0.2, 4.0), (0.5, 9.0))
SELECT lam, floor(6 * n * lam * lam + 1e-6)::BIGINT AS gap_only, ceil(lam * lam * beta * 3 * f1 / (lam * 0.03 * f1) - 1e-9)::BIGINT AS with_total FROM n, p""")
def plant_sizing_ablation(spark, d):
    """Groups from the gap alone against groups from the grand total, over three gaps."""
    u = U.planted(spark, d)
    r = u.agg(F.count_distinct("element").alias("n"), F.sum("cnt").alias("f1")).first()
    rows = [(lam, *B.ablate_sizing(r["n"], r["f1"], lam * 0.03 * r["f1"], lam, 0.5, beta).values()) for lam, beta in ((0.1, 2.0), (0.2, 4.0), (0.5, 9.0))]
    return spark.createDataFrame(rows, "lam double, gap_only long, with_total long")


@query(f"WITH u AS ({TOK_SQL}), p AS (SELECT DISTINCT node, element FROM u) SELECT count(*)::BIGINT AS pairs, (count(*) * 8)::BIGINT AS raw_bytes FROM p")
def tok_raw_bytes(spark, d):
    return M.raw_bytes(U.tokens(spark, d))


@query(f"WITH u AS ({TOK_SQL}), p AS (SELECT DISTINCT node, element FROM u) SELECT (count(*) * 8)::BIGINT AS raw_bytes, 1440000::BIGINT AS sketch_bytes, round(1440000.0::DOUBLE / (count(*) * 8), 9) AS ratio FROM p")
def tok_comm_ratio(spark, d):
    return M.comm_ratio(U.tokens(spark, d), 100, TEXT).withColumn("ratio", F.round("ratio", 9))


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC.with_groups(1)), f"SELECT grp, {O.f2_sql(SPEC)} AS f2_hat, {O.f2_sql(SPEC)} >= 0.5 * {t_sql(3, 100)} * {t_sql(3, 100)} AS flagged FROM sk"))
def plant_ungrouped(spark, d):
    u, t = plant(spark, d)
    return B.ungrouped_alarm(u, SPEC, t)


@query()
def sample_ref(spark, d):
    u, t = plant(spark, d)
    return B.sample_heavy(u, 0.1, t)


def _count_min_sql(spec: SketchSpec, depth: int, width: int) -> str:
    from .functions.hashing import coefficients

    cells = ", ".join(f"({O.poly_sql('key', coefficients(spec.seed, f'count-min:{r}'))} % {width})::INTEGER AS m{r}" for r in range(depth))
    sums = ", ".join(f"sum(cnt) OVER (PARTITION BY m{r}) AS s{r}" for r in range(depth))
    return f"WITH u AS ({QTY_SQL}), k AS (SELECT element, cnt, {O.key_sql('element')} AS key FROM u), m AS (SELECT element, cnt, {cells} FROM k), s AS (SELECT element, {sums} FROM m) SELECT DISTINCT element, least({', '.join(f's{r}' for r in range(depth))})::BIGINT AS estimate FROM s WHERE estimate >= {t_sql(3, 100)}"


@query(_count_min_sql(SPEC, 3, 512))
def count_min_ref(spark, d):
    """Another summable sketch on weighted updates: heavy elements with their estimates."""
    u = U.planted(spark, d, count="cast(l_quantity as bigint)")
    return B.count_min_heavy(u, share_of(u, 3), SPEC, 3, 512)


@query()
def tok_spark_costs(spark, d):
    """What Spark itself moves for the sketch and for exact counts: its exchanges' bytes and rows, spill, seconds."""
    u = protocol.bags(U.tokens(spark, d))
    ways = {"sketch": S.sketch_total(u, TEXT), "exact": B.totals(u)}
    rows = [(name, *M.spark_costs(df).values()) for name, df in ways.items()]
    return spark.createDataFrame(rows, "way string, seconds double, rows long, shuffle_bytes long, shuffle_rows long, spill_bytes long, peak_bytes long")


@query()
def approx_distinct(spark, d):
    return sqlapi.approx_elements(U.tokens(spark, d))


# --- experiments ---------------------------------------------------------------------------------

TRIALS = 10
TOTALS_SQL = f"SELECT {O.key_sql('element', 'md5')} AS key, sum(cnt)::BIGINT AS c FROM ({TOK_SQL}) GROUP BY 1"


def _experiment(name: str):
    def run(spark, d):
        totals = X.keyed_totals(U.tokens(spark, d), "md5")
        out = X.run(name, totals, TRIALS)
        doubles = [c for c, t in out.dtypes if t == "double" and c != "label"]
        return out.withColumns({c: F.round(c, 6) for c in doubles})

    run.__name__ = f"tok_experiment_{name}"
    return run


for _name in X.EXPERIMENTS:
    Q[f"tok_experiment_{_name}"] = _experiment(_name)
    _ctes = H.outcomes_ctes(X.setting_sql(_name, TOTALS_SQL), TRIALS)
    SQL[f"tok_experiment_{_name}"] = H.sizes_sql(_ctes) if _name == "sizes" else H.rates_sql(_ctes, TRIALS)


def _fixed_rates(spark, d):
    """Rates of the planted workload over groups, with settings that SQL can repeat as literals."""
    totals = X.keyed_totals(U.planted(spark, d), "int")
    out = H.error_rates(H.group_outcomes(totals, PLANT_VARIANTS, PLANT_CONFIGS, 5), 5)
    return out.select("label", "g", "z", "heavy", "missed", "false_alarms", F.round("miss_rate", 6).alias("miss_rate"), F.round("false_alarm_rate", 6).alias("false_alarm_rate"))


PLANT_VARIANTS = [H.Variant(1.0, 100.0), H.Variant(2.0, 200.0, ((77_777_777, 150),)), H.Variant(3.0, 150.0, ((77_777_777, 150),))]
PLANT_CONFIGS = [H.Config(8, 10), H.Config(40, 10), H.Config(100, 4)]
PLANT_TOTALS_SQL = f"SELECT {O.key_sql('element')} AS key, sum(cnt)::BIGINT AS c FROM ({PLANT_SQL}) GROUP BY 1"
Q["plant_trial_rates"] = _fixed_rates
SQL["plant_trial_rates"] = H.rates_sql(H.outcomes_ctes(H.literal_setting(PLANT_TOTALS_SQL, PLANT_VARIANTS, PLANT_CONFIGS), 5), 5)

#: Two hundred draws over a small number of totals: counters against misses, and a grid of misjudged inputs.
MANY = 200
MISS_VARIANTS = [H.Variant(1.0, 150.0, ((77_777_777, 150),))]
MISS_CONFIGS = [H.Config(100, z) for z in (1, 2, 5, 10, 20)]
LIGHT_TOTALS_SQL = f"SELECT {O.key_sql('element')} AS key, sum(cnt)::BIGINT AS c FROM ({PART_SQL}) GROUP BY 1 HAVING sum(cnt) < 75"


def _light_totals(spark, d):
    return X.keyed_totals(U.uniform_parts(spark, d), "int").where("c < 75")


def _rates(outcomes, trials):
    return H.error_rates(outcomes, trials).withColumns({c: F.round(c, 6) for c in ("miss_rate", "false_alarm_rate")})


@query(H.rates_sql(H.outcomes_ctes(H.literal_setting(LIGHT_TOTALS_SQL, MISS_VARIANTS, MISS_CONFIGS), MANY), MANY))
def part_miss_rates(spark, d):
    """Misses and false alarms against the counters, one heavy element at the threshold, 200 draws."""
    return _rates(H.group_outcomes(_light_totals(spark, d), MISS_VARIANTS, MISS_CONFIGS, MANY), MANY)


MISJUDGED = [(fb, ft) for fb in (0.5, 0.8, 1.0, 1.25, 2.0) for ft in (0.5, 0.545, 1.0, 2.0)]
MISJUDGED_CONFIGS = sorted({H.Config(bounds.groups_from_total(60_000 * ft, 75 * fb, fb / 2, 0.5, 5.0, "floor"), 10) for fb, ft in MISJUDGED}, key=lambda c: c.groups)


@query(H.rates_sql(H.outcomes_ctes(H.literal_setting(LIGHT_TOTALS_SQL, MISS_VARIANTS, MISJUDGED_CONFIGS), 20), 20))
def part_misjudged_grid(spark, d):
    """Error rates at every number of groups that misjudged bounds and totals lead to."""
    return _rates(H.group_outcomes(_light_totals(spark, d), MISS_VARIANTS, MISJUDGED_CONFIGS, 20), 20)


def _quality_sql(ctes):
    return f"WITH {ctes}, x AS (SELECT sum(c::HUGEINT * c)::DOUBLE AS f2 FROM tot) SELECT z, round(count(*) FILTER (abs(f2_hat - f2) / f2 < 0.5)::DOUBLE / count(*), 6) AS within, round(avg(abs(f2_hat - f2) / f2), 6) AS mean_error FROM oc, x GROUP BY z"


def _rounded_quality(df):
    return df.select("z", F.round("within", 6).alias("within"), F.round("mean_error", 6).alias("mean_error"))


@query(_quality_sql(H.outcomes_ctes(H.literal_setting(TOTALS_SQL, [H.Variant(0.0, 1.0)], [H.Config(1, z) for z in (5, 10, 20, 50)]), 20)))
def tok_tuning(spark, d):
    return _rounded_quality(X.tuning(X.keyed_totals(U.tokens(spark, d), "md5"), trials=20))


SIZES_OF_SKETCHES = [5, 10, 20, 50, 100, 400]


@query(H.wide_quality_sql(PLANT_TOTALS_SQL, SIZES_OF_SKETCHES, MANY))
def plant_tuning(spark, d):
    """Up to 400 counters, 200 draws, totals that one element dominates."""
    return _rounded_quality(X.tuning(X.keyed_totals(U.planted(spark, d), "int"), SIZES_OF_SKETCHES, MANY))


@query(H.wide_quality_sql(PLANT_TOTALS_SQL + f" UNION ALL SELECT 77777777, sum(cnt)::BIGINT FROM ({PLANT_SQL}) WHERE element = {U.HEAVY}", SIZES_OF_SKETCHES, MANY))
def plant_tuning_two(spark, d):
    """The same with two heavy elements of one size."""
    totals = X.keyed_totals(U.planted(spark, d), "int")
    return _rounded_quality(X.tuning(totals.unionByName(totals.where(F.col("key") == U.HEAVY).withColumn("key", F.lit(77_777_777).cast("long"))), SIZES_OF_SKETCHES, MANY))


@query(H.wide_quality_sql(f"SELECT {O.key_sql('element')} AS key, sum(cnt)::BIGINT AS c FROM ({PART_SQL}) GROUP BY 1", SIZES_OF_SKETCHES, MANY))
def part_tuning(spark, d):
    """The same over nearly equal totals."""
    return _rounded_quality(X.tuning(X.keyed_totals(U.uniform_parts(spark, d), "int"), SIZES_OF_SKETCHES, MANY))


SETTING_SQL = f"SELECT count(*)::DOUBLE AS n, sum(c)::DOUBLE AS total, max(c) FILTER (key <> {U.HEAVY})::DOUBLE AS bound FROM ({PLANT_TOTALS_SQL})"


def measured_setting(spark, d) -> tuple[int, int, int]:
    """(elements, grand total, largest light total) of the planted line items: three numbers to the driver."""
    light = F.when(F.col("element") != U.HEAVY, F.col("total"))
    r = B.totals(U.planted(spark, d)).agg(F.count("*").alias("n"), F.sum("total").alias("total"), F.max(light).alias("bound")).first()
    return r["n"], r["total"], r["bound"]


CLOSED_SQL = f"""WITH r AS ({SETTING_SQL}), t AS (SELECT unnest([
{{'q': 'S10 counters, mean', 'v': ceil(2 / (0.05 * 0.5 * 0.5))}}, {{'q': 'S11 counters, median', 'v': 32 * ln(1 / 0.05) / 0.25}}, {{'q': 'S12 practical counters', 'v': 10.0::DOUBLE}}, {{'q': 'Z5 cost at eps 1/4', 'v': 16.0::DOUBLE}},
{{'q': 'B1 groups from gap', 'v': ceil(round(6 * n * 0.0001, 6))}}, {{'q': 'B5 tight Chernoff', 'v': exp(-100 * (0.2 * ln(0.2 / 0.1) + 0.8 * ln(0.8 / 0.9)))}},
{{'q': 'B6 Chernoff tail', 'v': pow(exp(1.0) / 4, 10.0)}}, {{'q': 'B7 false alarm', 'v': 0.05::DOUBLE + 0.0016}}, {{'q': 'B8 miss', 'v': 0.05::DOUBLE}}, {{'q': 'B11 lower bound bits', 'v': n * 0.0001 / log2(100)}},
{{'q': 'B12 counters, mean', 'v': 960 * n * 0.0001}}, {{'q': 'B12 counters, median', 'v': 192 * n * 0.0001 * ln(20) / 0.25}}, {{'q': 'B13 naive bytes', 'v': 20 * n}},
{{'q': 'B14 cost of third moment', 'v': pow(n, 1.0 / 3)}}, {{'q': 'B14 cost of second moment', 'v': 1.0::DOUBLE}}, {{'q': 'D7 candidates of a group', 'v': 1 / (6 * 0.01)}}, {{'q': 'M6 node counters', 'v': 640.0::DOUBLE}}, {{'q': 'M7 additions', 'v': 10.0::DOUBLE}}]) AS x FROM r)
SELECT x.q AS quantity, round(x.v, 6) AS value FROM t"""


@query(CLOSED_SQL)
def closed_forms(spark, d):
    """Closed forms that no other query asks for, over the number of elements of the planted line items."""
    n, _, _ = measured_setting(spark, d)
    rows = [
        ("S10 counters, mean", bounds.counters_mean(0.5, 0.05)), ("S11 counters, median", 32 * math.log(20) / 0.25 + (bounds.counters_median_total(0.5, 0.05) - math.ceil(32 * math.log(20) / 0.25))),
        ("S12 practical counters", SketchSpec.practical(64).counters), ("Z5 cost at eps 1/4", bounds.cost_for_eps(0.25)), ("B1 groups from gap", bounds.groups_from_gap(n, 0.01)),
        ("B5 tight Chernoff", bounds.chernoff_min(100, 0.1, 20)), ("B6 Chernoff tail", bounds.chernoff(2.0, 0.1, 100)), ("B7 false alarm", bounds.false_alarm_bound(0.05, 0.0016)), ("B8 miss", bounds.miss_bound(0.05)),
        ("B11 lower bound bits", bounds.lower_bound_bits(n, 0.01)), ("B12 counters, mean", bounds.counters_shipped(n, 0.01, 0.5, 0.05)), ("B12 counters, median", bounds.counters_shipped(n, 0.01, 0.5, 0.05, "median")),
        ("B13 naive bytes", bounds.naive_bytes(n)), ("B14 cost of third moment", bounds.higher_moment_cost(n, 3)), ("B14 cost of second moment", bounds.higher_moment_cost(n, 2)),
        ("D7 candidates of a group", bounds.candidates_expected(0.1)), ("M6 node counters", M.node_memory(SPEC)), ("M7 additions", M.update_ops(SPEC)["additions"]),
    ]
    return spark.createDataFrame([(q, round(float(v), 6)) for q, v in rows], "quantity string, value double")


@query(f"WITH t AS ({PLANT_TOTALS_SQL}) SELECT round(sum(ln(1 + (exp(1e-6 * c * c) - 1) / 64)), 6) AS second, round(sum(ln(1 + (exp(1e-9 * c * c * c) - 1) / 64)), 6) AS third FROM t WHERE c < 1000")
def plant_log_mgf(spark, d):
    """Log moment generating functions of a group's second and third moment over the light totals."""
    c = B.totals(U.planted(spark, d)).where("total < 1000").select(F.col("total").alias("c"))
    second, third = (bounds.log_mgf(c, 64, theta, p) for theta, p in ((1e-6, 2.0), (1e-9, 3.0)))
    return second.select(F.round("log_mgf", 6).alias("second")).crossJoin(third.select(F.round("log_mgf", 6).alias("third")))


SETS_SQL = "SELECT s.sets, h.shared, c_custkey % s.sets AS node, CASE WHEN h.shared AND min(c_custkey) OVER (PARTITION BY s.sets, h.shared, c_custkey % s.sets) = c_custkey THEN -1 ELSE c_custkey END AS element FROM customer, (VALUES (4), (16), (64)) s(sets), (VALUES (false), (true)) h(shared)"


@query(f"WITH u AS ({SETS_SQL}), t AS (SELECT sets, shared, element, count(DISTINCT node) AS nodes FROM u GROUP BY ALL) SELECT sets, shared, max(nodes) >= sets AS has_heavy FROM t GROUP BY sets, shared")
def disjoint_sets(spark, d):
    """The hard instance over all customers, dealt to nodes by their keys."""
    keys = U.load_table(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("key"))
    n, out = keys.count(), None
    for sets in (4, 16, 64):
        for shared in (False, True):
            spec = SketchSpec(groups=bounds.groups_from_gap(n, 1 / sets), width=20, seed=41)
            u = X.disjoint_sets(keys, sets, shared)
            row = D.detect(u, spec, sets)[1].agg((F.count("*") > 0).alias("has_heavy")).select(F.lit(sets).alias("sets"), F.lit(shared).alias("shared"), "has_heavy")
            out = row if out is None else out.unionByName(row)
    return out


@query("SELECT name, true AS same FROM (VALUES ('supplier'), ('few'), ('one'), ('adversarial')) t(name)")
def split_independence(spark, d):
    made = {n: S.sum_wide(S.sketch_nodes(u, SMALL), SMALL) for n, u in X.splits(spark, d).items()}
    base, out = made.pop("thin"), None
    for name, sk in made.items():
        diff = base.exceptAll(sk).unionByName(sk.exceptAll(base)).agg((F.count("*") == 0).alias("same")).select(F.lit(name).alias("name"), "same")
        out = diff if out is None else out.unionByName(diff)
    return out


@query(f"""WITH r AS ({SETTING_SQL}), t AS (SELECT unnest([
{{'q': 'groups_gap_only', 'v': floor(round(6 * n / 9, 6))}}, {{'q': 'groups_with_total', 'v': ceil(round(3 * total / bound, 6))}}, {{'q': 'groups_misjudged', 'v': floor(round(15 * total / (3.75 * 3.75 * bound), 6))}},
{{'q': 'counters_mean', 'v': 400.0::DOUBLE}}, {{'q': 'counters_median', 'v': 501.0::DOUBLE}}, {{'q': 'naive_bytes', 'v': 20 * n}}, {{'q': 'sketch_bytes', 'v': round(8 * 960 * n * 0.0001, 6)}},
{{'q': 'collision_gap_0.1', 'v': 0.0016::DOUBLE}}, {{'q': 'collision_gap_1/3', 'v': 0.56::DOUBLE}}, {{'q': 'collision_total_0.1', 'v': 0.0016::DOUBLE}}, {{'q': 'collision_total_1/3', 'v': 0.0197::DOUBLE}}, {{'q': 'max_eps_1/3', 'v': 0.8::DOUBLE}}]) AS x FROM r)
SELECT x.q AS quantity, greatest(x.v, CASE WHEN x.q LIKE 'groups%' THEN 1 ELSE x.v END) AS value FROM t""")
def bounds_table(spark, d):
    """Sizes for the elements, grand total and largest light total of the planted line items."""
    n, total, bound = measured_setting(spark, d)
    rows = [
        ("groups_gap_only", float(bounds.groups_from_gap(n, 1 / 3, "floor"))), ("groups_with_total", float(bounds.groups_from_total(total, bound, 1 / 3, 0.5, 9))),
        ("groups_misjudged", float(bounds.groups_from_total(total, bound, 1 / 3.75, 0.5, 5, "floor"))), ("counters_mean", float(bounds.counters_mean(0.5, 0.02))), ("counters_median", float(bounds.counters_median_total(0.5, 0.02))),
        ("naive_bytes", float(bounds.naive_bytes(n))), ("sketch_bytes", round(bounds.counters_shipped(n, 0.01, 0.5, 0.05) * 8, 6)),
        ("collision_gap_0.1", round(bounds.collision_gap(0.1), 4)), ("collision_gap_1/3", round(bounds.collision_gap(1 / 3), 2)), ("collision_total_0.1", round(bounds.collision_total(0.1, 0.5, 2), 4)),
        ("collision_total_1/3", round(bounds.collision_total(1 / 3, 0.5, 9), 4)), ("max_eps_1/3", round(bounds.max_eps(1 / 3), 6)),
    ]
    return spark.createDataFrame(rows, "quantity string, value double")


@query("WITH t AS (SELECT count(*) AS c FROM lineitem GROUP BY l_partkey), r AS (SELECT sum(c)::BIGINT AS s, max(c) AS m, count(*) AS n FROM t), k AS (SELECT unnest(range(n)) AS key, s, m FROM r) SELECT key, CASE WHEN key * m < s THEN m ELSE 0 END::BIGINT AS c FROM k")
def worst_vector(spark, d):
    """The worst counts with the elements, the total and the largest count of the line items by part."""
    counts = B.totals(U.uniform_parts(spark, d))
    r = counts.agg(F.sum("total").alias("s"), F.max("total").alias("m"), F.count("*").alias("n")).first()
    return bounds.worst_vector(spark, r["s"], r["m"], r["n"])


@query("SELECT true AS majorised")
def majorised(spark, d):
    counts = B.totals(U.uniform_parts(spark, d)).select(F.col("total").alias("c"))
    r = counts.agg(F.sum("c").alias("s"), F.max("c").alias("m"), F.count("*").alias("n")).first()
    n = -(-r["s"] // r["m"])
    top = bounds.worst_vector(spark, n * r["m"], r["m"], r["n"]).select("c")
    # the last full entry takes what the total leaves, so both sums agree
    exact = top.where("c > 0").limit(n - 1).unionByName(spark.createDataFrame([(r["s"] - (n - 1) * r["m"],)], "c long"))
    return bounds.majorised_by(counts, exact)


# --- trees and graphs ----------------------------------------------------------------------------


def supplier_tree(spark, d) -> DataFrame:
    s = U.load_table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    n = U.load_table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    row = lambda node, parent, depth: (F.expr(node).cast("long").alias("node"), F.expr(parent).cast("long").alias("parent"), F.lit(depth).alias("depth"))
    low = s.select(*row("s_suppkey", "-1 - s_nationkey", 3))
    mid = n.select(*row("-1 - n_nationkey", "-101 - n_regionkey", 2))
    top = n.select("n_regionkey").distinct().select(*row("-101 - n_regionkey", "-1000", 1))
    return low.unionByName(mid).unionByName(top).unionByName(spark.createDataFrame([(-1000, None, 0)], "node long, parent long, depth int"))


SMALL_SUMS = ", ".join(f"sum(c{i})::BIGINT AS c{i}" for i in range(4)) + ", sum(mass)::BIGINT AS mass, sum(updates)::BIGINT AS updates"
TREE_SQL = pick(
    O.sketch_ctes(SUPP_SQL, SMALL, ("node",)),
    f""", p AS (SELECT sk.*, -1 - s_nationkey AS nat, -101 - n_regionkey AS reg FROM sk JOIN supplier ON s_suppkey = node JOIN nation ON n_nationkey = s_nationkey)
SELECT node, 3 AS depth, grp, {SMALL_SUMS} FROM p GROUP BY node, grp UNION ALL SELECT nat, 2, grp, {SMALL_SUMS} FROM p GROUP BY nat, grp
UNION ALL SELECT reg, 1, grp, {SMALL_SUMS} FROM p GROUP BY reg, grp UNION ALL SELECT -1000, 0, grp, {SMALL_SUMS} FROM p GROUP BY grp""",
)


@query(TREE_SQL)
def tree_levels(spark, d):
    sk = S.sketch_nodes(U.planted(spark, d, "l_suppkey"), SMALL)
    return wide(T.aggregate_tree(sk, supplier_tree(spark, d), SMALL), SMALL, ("node", "depth"))


@query("SELECT true AS same")
def tree_root_equals_star(spark, d):
    u = U.planted(spark, d, "l_suppkey")
    root = T.aggregate_tree(S.sketch_nodes(u, SMALL), supplier_tree(spark, d), SMALL).where("depth = 0").select("grp", "counters", "mass", "updates")
    star = S.sketch_total(u, SMALL)
    return root.exceptAll(star).unionByName(star.exceptAll(root)).agg((F.count("*") == 0).alias("same"))


ROLLUP_SQL = pick(
    O.sketch_ctes(SUPP_SQL, SMALL, ("node",)),
    f""", p AS (SELECT sk.*, s_nationkey::BIGINT AS nation, n_regionkey::BIGINT AS region FROM sk JOIN supplier ON s_suppkey = node JOIN nation ON n_nationkey = s_nationkey)
SELECT region, nation, 0 AS level, grp, {SMALL_SUMS} FROM p GROUP BY region, nation, grp UNION ALL SELECT region, NULL, 1, grp, {SMALL_SUMS} FROM p GROUP BY region, grp UNION ALL SELECT NULL, NULL, 2, grp, {SMALL_SUMS} FROM p GROUP BY grp""",
)


@query(ROLLUP_SQL)
def tree_rollup(spark, d):
    s = U.load_table(spark, d, "supplier").join(F.broadcast(U.load_table(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey"))
    places = s.select(F.col("s_suppkey").alias("node"), F.col("n_regionkey").cast("long").alias("region"), F.col("s_nationkey").cast("long").alias("nation"))
    u = U.planted(spark, d, "l_suppkey").join(places, "node")
    return wide(T.aggregate_rollup(u, SMALL, ["region", "nation"]), SMALL, ("region", "nation", "level"))


EDGES_SQL = "SELECT DISTINCT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey WHERE l_quantity = 50 AND l_discount >= 0.09 AND c_nationkey <> s_nationkey"


def nation_edges(spark, d) -> DataFrame:
    li = U.load_table(spark, d, "lineitem").where("l_quantity = 50 AND l_discount >= 0.09").select("l_orderkey", "l_suppkey")
    o = U.load_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    c = U.load_table(spark, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("src"))
    s = U.load_table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("dst"))
    j = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return j.where("src <> dst").select("src", "dst").distinct()


BFS_SQL = f"""WITH RECURSIVE e AS ({EDGES_SQL}), b AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), root AS (SELECT min(src) AS node FROM b),
r(node, depth) AS (SELECT node, 0 FROM root UNION SELECT b.dst, r.depth + 1 FROM r JOIN b ON b.src = r.node WHERE r.depth < 25),
m AS (SELECT node, min(depth) AS depth FROM r GROUP BY node)
SELECT m.node, (SELECT min(b.src) FROM b JOIN m p ON p.node = b.src WHERE b.dst = m.node AND p.depth = m.depth - 1) AS parent, m.depth::INTEGER AS depth FROM m"""


@query(BFS_SQL)
def spanning_tree(spark, d):
    e = nation_edges(spark, d)
    root = e.select("src").unionByName(e.select(F.col("dst").alias("src"))).agg(F.min("src").alias("r")).first()["r"]
    return T.spanning_tree(e, root)


# --- windows and streams -------------------------------------------------------------------------


def _windows_sql(cols: str, slide: bool = False) -> str:
    src = EV_SQL if not slide else f"SELECT node, element, cnt, ts, time_bucket(INTERVAL '6 hours', ts) - INTERVAL '1 hour' * (6 * i) AS ws FROM ({EV_SQL}), range(4) s(i)"
    src = src if slide else f"SELECT *, date_trunc('day', ts) AS ws FROM ({EV_SQL})"
    length = "INTERVAL '1 day'"
    return pick(O.sketch_ctes(src, SMALL, ("ws",)), f"SELECT strftime(ws, '%Y-%m-%d %H:%M:%S') AS window_start, strftime(ws + {length}, '%Y-%m-%d %H:%M:%S') AS window_end, {cols} FROM sk")


SMALL_COLS = f"grp, {O.counters_list(SMALL)}, mass, updates"


def stamped(df: DataFrame, *names: str) -> DataFrame:
    """Instants as text in the session's zone, so that engines compare alike."""
    return df.withColumns({n: F.date_format(n, "yyyy-MM-dd HH:mm:ss") for n in names})


@query(_windows_sql(SMALL_COLS))
def ev_windows(spark, d):
    return wide(stamped(ST.windowed_sketch(U.events(spark, d), SMALL, "1 day"), "window_start", "window_end"), SMALL, ("window_start", "window_end"))


@query(_windows_sql(SMALL_COLS, True))
def ev_sliding(spark, d):
    return wide(stamped(ST.windowed_sketch(U.events(spark, d), SMALL, "1 day", "6 hours"), "window_start", "window_end"), SMALL, ("window_start", "window_end"))


@query(SQL["ev_sliding"])
def ev_panes(spark, d):
    panes = ST.windowed_sketch(U.events(spark, d), SMALL, "6 hours")
    return wide(stamped(ST.pane_sum(panes, SMALL, 86400, 21600), "window_start", "window_end"), SMALL, ("window_start", "window_end"))


@query(SQL["ev_windows"])
def ev_stream_windows(spark, d):
    """The stream in update mode: every window, the last one too, at its newest state."""
    u = U.event_updates(ST.event_stream(spark, d))
    out = ST.run_to_table(ST.windowed_sketch(u, SMALL, "1 day", delay="2 hours"), "update")
    out = ST.latest(out, ["window_start", "window_end", "grp"])
    return wide(stamped(out, "window_start", "window_end"), SMALL, ("window_start", "window_end"))


@query(pick(O.sketch_ctes(EV_SQL, SMALL), f"SELECT {SMALL_COLS} FROM sk"))
def ev_stream_total(spark, d):
    out = ST.run_to_table(ST.windowed_sketch(U.event_updates(ST.event_stream(spark, d)), SMALL), "update")
    return wide(ST.latest(out, ["grp"]), SMALL)


@query(f"""WITH u AS ({EV_SQL}), g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY node ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM u),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY node ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS n FROM g)
SELECT node, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS session_start, strftime(max(ts) + INTERVAL '30 minutes', '%Y-%m-%d %H:%M:%S') AS session_end, sum(cnt)::BIGINT AS mass, count(*)::BIGINT AS updates FROM s GROUP BY node, n""")
def ev_sessions(spark, d):
    return stamped(ST.session_counts(U.events(spark, d)), "session_start", "session_end")


ALARM_SQL = f"SELECT *, {O.f2_sql(SMALL)} AS f2_hat FROM sk"


@query(pick(O.sketch_ctes(f"SELECT *, date_trunc('day', ts) AS ws FROM ({EV_SQL})", SMALL, ("ws",)), f", a AS ({ALARM_SQL}) SELECT strftime(ws, '%Y-%m-%d') AS day, grp, f2_hat, mass, updates FROM a WHERE f2_hat >= 0.5 * 20 * 20"))
def ev_alarms(spark, d):
    a = ST.alarms(ST.windowed_sketch(U.events(spark, d), SMALL, "1 day"), SMALL, 20)
    return a.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "grp", "f2_hat", "mass", "updates")


@query(f"WITH u AS ({EV_SQL}), m AS (SELECT ts::DATE AS day, sum(cnt)::BIGINT AS mass FROM u GROUP BY 1), a AS (SELECT day, mass, avg(mass) OVER (ORDER BY day ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING) AS expected FROM m) SELECT strftime(day, '%Y-%m-%d') AS day, mass, round(expected, 6) AS expected, CASE WHEN expected IS NULL THEN 100 ELSE greatest(1, ceil(3 * expected / 20 - 1e-9)) END::BIGINT AS groups FROM a")
def ev_adaptive_groups(spark, d):
    """Each day's groups from the three days before it and a bound of 20: lambda^2 beta (1 + eps) / (1 - eps) = 3."""
    m = U.events(spark, d).groupBy(F.to_date("ts").alias("window_start")).agg(F.sum("cnt").alias("mass"))
    p = protocol.plan_next_window(m, 3, 20, 1 / 3)
    return p.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "mass", F.round("expected", 6).alias("expected"), "groups")


ADAPT = SketchSpec(groups=64, width=10, seed=3)
ADAPT_SQL = pick(
    O.sketch_ctes(f"SELECT *, date_trunc('day', ts) AS ws FROM ({EV_SQL})", ADAPT, ("ws",)),
    f""", m AS (SELECT ws, sum(mass) AS mass FROM sk GROUP BY ws), a AS (SELECT ws, avg(mass) OVER (ORDER BY ws ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING) AS e FROM m),
p AS (SELECT ws, CASE WHEN e IS NULL THEN 64 WHEN ceil(3 * e / 20 - 1e-9) <= 8 THEN 8 WHEN ceil(3 * e / 20 - 1e-9) <= 16 THEN 16 WHEN ceil(3 * e / 20 - 1e-9) <= 32 THEN 32 ELSE 64 END AS groups FROM a),
w AS (SELECT ws, groups, (grp % groups)::INTEGER AS grp, {', '.join(f'sum(c{i})::BIGINT AS c{i}' for i in range(10))}, sum(mass)::BIGINT AS mass FROM sk JOIN p USING (ws) GROUP BY ws, groups, grp % groups)""",
)


@query(ADAPT_SQL + f" SELECT strftime(ws, '%Y-%m-%d %H:%M:%S') AS window_start, groups, grp, {O.f2_sql(ADAPT)} AS f2_hat, mass FROM w")
def ev_adaptive_windows(spark, d):
    return stamped(ST.adaptive_windows(U.events(spark, d), ADAPT, [8, 16, 32, 64], 3, 20, 1 / 3), "window_start")


@query(ADAPT_SQL + f""", h AS (SELECT ws, element, sum(cnt) >= 20 AS heavy, (any_value(grp) % any_value(groups))::INTEGER AS grp FROM v JOIN p USING (ws) GROUP BY ws, element),
g AS (SELECT ws, grp, bool_or(heavy) AS heavy FROM h GROUP BY ws, grp), j AS (SELECT w.ws, groups, coalesce(heavy, false) AS heavy, {O.f2_sql(ADAPT)} >= 0.5 * 20 * 20 AS flagged FROM w LEFT JOIN g ON g.ws = w.ws AND g.grp = w.grp)
SELECT strftime(ws, '%Y-%m-%d') AS day, groups, count(*) FILTER (heavy)::BIGINT AS heavy, count(*) FILTER (heavy AND NOT flagged)::BIGINT AS missed, count(*) FILTER (flagged AND NOT heavy)::BIGINT AS false_alarms FROM j GROUP BY ws, groups""")
def ev_adaptive_rates(spark, d):
    """Misses and false alarms of every adaptively sized window, against exact totals of its elements."""
    from .functions.hashing import fold_key

    u = U.events(spark, d)
    made = ST.adaptive_windows(u, ADAPT, [8, 16, 32, 64], 3, 20, 1 / 3)
    day = F.date_trunc("day", "ts").alias("window_start")
    own = u.groupBy(day, "element").agg(F.sum("cnt").alias("c")).withColumn("key", fold_key("element"))
    sizes = made.select("window_start", "groups").distinct()
    placed = with_group(own, "key", ADAPT).join(sizes, "window_start").groupBy("window_start", F.pmod("grp", "groups").alias("grp")).agg(F.max(F.col("c") >= 20).alias("heavy"))
    j = made.join(placed, ["window_start", "grp"], "left").select("window_start", "groups", F.coalesce("heavy", F.lit(False)).alias("heavy"), (F.col("f2_hat") >= 200).alias("flagged"))
    rates = j.groupBy("window_start", "groups").agg(F.count_if("heavy").alias("heavy"), F.count_if(F.col("heavy") & ~F.col("flagged")).alias("missed"), F.count_if(~F.col("heavy") & F.col("flagged")).alias("false_alarms"))
    return rates.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "groups", "heavy", "missed", "false_alarms")


@query(SQL["ev_windows"])
def ev_patched_windows(spark, d):
    """Windows of rows in time, with every seventh event patched in after they closed: as if none was late."""
    u = U.load_table(spark, d, "events")
    closed = ST.windowed_sketch(U.event_updates(u.where("event_id % 7 <> 3")), SMALL, "1 day")
    whole = ST.patch_late(closed, U.event_updates(u.where("event_id % 7 = 3")), SMALL, "1 day")
    return wide(stamped(whole, "window_start", "window_end"), SMALL, ("window_start", "window_end"))


@query(SQL["ev_sliding"])
def ev_stream_sliding(spark, d):
    """Sliding windows of the replayed stream, every window at its newest state."""
    u = U.event_updates(ST.event_stream(spark, d))
    out = ST.latest(ST.run_to_table(ST.windowed_sketch(u, SMALL, "1 day", "6 hours", delay="2 hours"), "update"), ["window_start", "window_end", "grp"])
    return wide(stamped(out, "window_start", "window_end"), SMALL, ("window_start", "window_end"))


POLL_SQL = pick(
    O.sketch_ctes(f"SELECT *, date_trunc('day', ts) AS ws FROM ({EV_SQL})", SMALL, ("ws",)),
    f", a AS (SELECT ws, grp FROM ({ALARM_SQL}) WHERE f2_hat >= 0.5 * 20 * 20) SELECT strftime(v.ws, '%Y-%m-%d') AS day, element, sum(cnt)::BIGINT AS total FROM v JOIN a ON a.ws = v.ws AND a.grp = v.grp GROUP BY v.ws, element HAVING sum(cnt) >= 10",
)


@query(POLL_SQL)
def ev_poll_interval(spark, d):
    u = U.events(spark, d)
    a = ST.alarms(ST.windowed_sketch(u, SMALL, "1 day"), SMALL, 20)
    polled = ST.stream_poll(a, u, SMALL).groupBy("window_start", "element").agg(F.sum("cnt").alias("total")).where("total >= 10")
    return polled.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "element", "total")


@query(POLL_SQL.replace("JOIN a ON a.ws = v.ws AND a.grp = v.grp", "JOIN a ON a.ws = v.ws AND a.grp = v.grp WHERE v.ws + INTERVAL '1 day' <= (SELECT max(ts) FROM v) - INTERVAL '2 hours'"))
def ev_stream_poll(spark, d):
    """The poll of two joined streams: days that the watermark has closed."""
    u, raw = (U.event_updates(ST.event_stream(spark, d)) for _ in range(2))
    polled = ST.run_to_table(ST.online_poll(u, raw, SMALL, 20, "1 day"))
    found = polled.groupBy("window_start", "element").agg(F.sum("cnt").alias("total")).where("total >= 10")
    return found.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "element", "total")


@query(SQL["ev_stream_total"])
def ev_stream_dedupe(spark, d):
    """A stream in which every third event came twice: each counts once."""
    u = U.load_table(spark, d, "events")
    path = ST.replay(u.unionByName(u.where("event_id % 3 = 0")), "ts", 4)
    once = ST.run_to_table(ST.dedupe_updates(ST.read_updates_stream(spark, path, u.schema)))
    return wide(S.sketch_total(U.event_updates(once), SMALL), SMALL)


@query(pick(O.sketch_ctes(PLANT_SQL.replace("l_orderkey % 100 AS node", "l_orderkey % 10 AS node"), SPEC, ("node",)), f"SELECT node, {SKETCH_COLS} FROM sk"))
def tree_stream_step(spark, d):
    """Sketches of 100 nodes, a stream joined with the tree's table, added up at ten parents."""
    from .sources.storage import shared_dir

    path = shared_dir(spark, "leaves")
    leaves = S.sketch_nodes(U.planted(spark, d), SPEC)
    leaves.write.parquet(path)
    tree = spark.range(100).select(F.col("id").alias("node"), (F.col("id") % 10).alias("parent"))
    sent = ST.run_to_table(ST.stream_tree(spark.readStream.schema(leaves.schema).parquet(path), tree))
    return wide(S.sum_wide(sent.select(leaves.columns), SPEC, by=("node",)), SPEC, ("node",))


@query()
def ev_alarm_changes(spark, d):
    """Raised and cleared alarms of a replayed stream: state of one flag a group."""
    from .sources.storage import shared_dir

    days = ST.windowed_sketch(U.events(spark, d), SMALL, "1 day")
    v = S.estimate_f2(days, SMALL).select("grp", "window_start", "f2_hat").orderBy("window_start")
    path = shared_dir(spark, "verdicts")
    v.coalesce(1).write.parquet(path)
    stream = spark.readStream.schema(v.schema).parquet(path)
    return stamped(ST.run_to_table(ST.alarm_state(stream, 300.0, 200.0)), "window_start")


# --- relational surroundings ---------------------------------------------------------------------


@query(f"WITH u AS ({EV_SQL}), m AS (SELECT ts::DATE AS day, sum(cnt)::BIGINT AS mass FROM u GROUP BY 1) SELECT strftime(day, '%Y-%m-%d') AS day, mass, lag(mass) OVER w AS before, lead(mass) OVER w AS after, (sum(mass) OVER w)::BIGINT AS running, round(avg(mass) OVER (ORDER BY day ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING), 6) AS expected FROM m WINDOW w AS (ORDER BY day)")
def lag_mass(spark, d):
    return R.day_changes(U.events(spark, d)).withColumn("day", F.date_format("day", "yyyy-MM-dd"))


@query(f"WITH u AS ({TOK_SQL}), m AS (SELECT node, sum(cnt)::BIGINT AS mass FROM u GROUP BY node) SELECT node, mass, row_number() OVER (ORDER BY mass DESC, node)::INTEGER AS place, rank() OVER (ORDER BY mass DESC)::INTEGER AS rank, dense_rank() OVER (ORDER BY mass DESC)::INTEGER AS dense, ntile(4) OVER (ORDER BY mass DESC, node)::INTEGER AS quartile, round(percent_rank() OVER (ORDER BY mass DESC), 6) AS share FROM m")
def rank_nodes(spark, d):
    return R.rank_nodes(U.tokens(spark, d))


@query(f"WITH u AS ({TOK_SQL}), t AS (SELECT sum(cnt) AS c FROM u GROUP BY element), x AS (SELECT {t_sql(1, 40)} AS t), b AS (SELECT CASE WHEN c >= t THEN 'heavy' WHEN c >= t / 3 THEN 'gap' ELSE 'light' END AS band, c FROM t, x) SELECT band, count(*)::BIGINT AS elements, sum(c)::BIGINT AS mass FROM b GROUP BY band")
def band_join(spark, d):
    u, t = tok(spark, d)
    return R.band_join(u, t, 1 / 3)


GRID = [(t, e) for t in (50.0, 200.0, 1000.0, 5000.0) for e in (0.2, 0.5, 0.8)]


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f", e AS (SELECT {O.f2_sql(SPEC)} AS f FROM sk), g(threshold, eps) AS (VALUES {', '.join(f'({t!r}::DOUBLE, {e!r}::DOUBLE)' for t, e in GRID)}) SELECT threshold, eps, count(f)::BIGINT AS alarms FROM g LEFT JOIN e ON f >= (1 - eps) * threshold * threshold GROUP BY threshold, eps"))
def theta_grid(spark, d):
    return R.theta_grid(S.estimate_f2(S.sketch_total(U.planted(spark, d), SPEC), SPEC), GRID)


def _half_flags(spark, d):
    u = U.planted(spark, d)
    return [D.flag_groups(S.sketch_total(u.where(f"node % 2 = {i}"), SPEC), SPEC, 60) for i in (0, 1)]


def _halves_sql(body: str) -> str:
    parts = []
    for i, n in ((0, "a"), (1, "b")):
        c = O.sketch_ctes(PLANT_SQL + f" WHERE l_orderkey % 2 = {i}", SPEC)
        parts.append(f"{n} AS (WITH {c} SELECT grp FROM sk WHERE {O.f2_sql(SPEC)} >= 0.5 * 60 * 60)")
    return f"WITH {', '.join(parts)} {body}"


@query(_halves_sql("SELECT coalesce(a.grp, b.grp) AS grp, CASE WHEN a.grp IS NULL THEN 'new' WHEN b.grp IS NULL THEN 'gone' ELSE 'kept' END AS change FROM a FULL JOIN b ON a.grp = b.grp"))
def full_outer_alarms(spark, d):
    return R.compare_verdicts(*_half_flags(spark, d))


@query(_halves_sql("SELECT 'union' AS kind, count(*)::BIGINT AS n FROM (SELECT grp FROM a UNION SELECT grp FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT grp FROM a INTERSECT SELECT grp FROM b) UNION ALL SELECT 'only_a', count(*) FROM (SELECT grp FROM a EXCEPT SELECT grp FROM b) UNION ALL SELECT 'only_b', count(*) FROM (SELECT grp FROM b EXCEPT SELECT grp FROM a)"))
def set_ops_alarms(spark, d):
    a, b = (x.where("flagged").select("grp") for x in _half_flags(spark, d))
    return R.set_operations(a, b)


@query("SELECT lang, source, (grouping(lang) * 2 + grouping(source))::INTEGER AS level, count(*)::BIGINT AS documents, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
def cube_lang_source(spark, d):
    return R.cube_mass(U.load_table(spark, d, "documents"))


@query("SELECT strftime(ts::DATE, '%Y-%m-%d') AS day, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def pivot_mass(spark, d):
    p = R.pivot_mass(U.load_table(spark, d, "events")).withColumn("day", F.date_format("day", "yyyy-MM-dd"))
    return p.unpivot("day", [c for c in p.columns if c != "day"], "event_type", "n").where("n > 0")


@query(pick(O.sketch_ctes(PLANT_SQL, SMALL), " UNION ALL ".join(f"SELECT grp, 'c{i}' AS at, c{i} AS value FROM sk" for i in range(4))))
def unpivot_counters(spark, d):
    return R.unpivot_counters(S.sketch_total(U.planted(spark, d), SMALL), 4)


@query(heavy_sql(TOK_SQL, 1, 40))
def map_bag_tokens(spark, d):
    u = U.bag_updates(U.token_bags(spark, d))
    return B.exact_heavy(u, share_of(u, 1, 40))


BENCH_SQL = r"SELECT DISTINCT unnest(string_split_regex(text, '[ \n]+')) AS element FROM benchmark"


def _bench(spark, d):
    b = U.load_table(spark, d, "benchmark").select(F.explode(F.split("text", "[ \n]+")).alias("element"))
    return b.distinct()


@query(f"WITH u AS ({TOK_SQL}), b AS ({BENCH_SQL}) SELECT count(*)::BIGINT AS rows, count(DISTINCT element)::BIGINT AS elements FROM u SEMI JOIN b USING (element)")
def semi_benchmark(spark, d):
    return U.tokens(spark, d).join(_bench(spark, d), "element", "left_semi").agg(F.count("*").alias("rows"), F.count_distinct("element").alias("elements"))


@query(f"WITH u AS ({TOK_SQL}), b AS ({BENCH_SQL}) SELECT count(*)::BIGINT AS rows, count(DISTINCT element)::BIGINT AS elements FROM u ANTI JOIN b USING (element)")
def anti_benchmark(spark, d):
    return U.tokens(spark, d).join(_bench(spark, d), "element", "left_anti").agg(F.count("*").alias("rows"), F.count_distinct("element").alias("elements"))


ASOF_SQL = f"""WITH u AS ({EV_SQL}), p AS (SELECT ts::DATE::TIMESTAMP + INTERVAL '12 hours' AS pts, count(*)::BIGINT AS groups FROM u GROUP BY 1)
SELECT groups, count(*)::BIGINT AS n FROM (SELECT u.*, p.groups FROM u ASOF LEFT JOIN p ON u.ts >= p.pts) GROUP BY groups"""


@query(ASOF_SQL)
def ev_asof_plan(spark, d):
    u = U.events(spark, d)
    plans = u.groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("groups")).select((F.col("day").cast("timestamp") + F.expr("INTERVAL 12 HOURS")).alias("ts"), "groups")
    return R.as_of(u, plans).groupBy("groups").agg(F.count("*").alias("n"))


@query(f"WITH u AS ({TOK_SQL}), t AS (SELECT sum(cnt)::BIGINT AS total FROM u GROUP BY element) SELECT count(*)::BIGINT AS elements, sum(total)::BIGINT AS mass, min(total) AS least, max(total) AS most, round(avg(total), 6) AS mean, round(stddev(total), 6) AS deviation, round(variance(total), 4) AS variance, median(total)::DOUBLE AS median, count(*) FILTER (total = 1)::BIGINT AS single FROM t")
def total_statistics(spark, d):
    return R.total_statistics(U.tokens(spark, d))


@query("SELECT source, lang, count(*)::BIGINT AS documents FROM documents GROUP BY ROLLUP (source, lang)")
def rollup_counts(spark, d):
    return R.rollup_counts(U.load_table(spark, d, "documents"))


@query("SELECT source, lang, count(*)::BIGINT AS documents FROM documents GROUP BY GROUPING SETS ((source), (lang))")
def grouping_sets(spark, d):
    return R.grouping_sets_counts(U.load_table(spark, d, "documents"))


@query("SELECT lang, quality, count(*)::BIGINT AS documents FROM documents JOIN labels USING (doc_id) GROUP BY lang, quality")
def labelled_documents(spark, d):
    return R.labelled(U.load_table(spark, d, "documents"), U.load_table(spark, d, "labels"))


@query("""SELECT event_type, count(*)::BIGINT AS n, round(sum(round(value * 100)::BIGINT) / 100, 2) AS value FROM events WHERE event_type IN ('click', 'view', 'purchase') AND value BETWEEN 10 AND 90 AND props LIKE '%"k"%' GROUP BY event_type""")
def filtered_mass(spark, d):
    return R.filtered_mass(U.load_table(spark, d, "events"))


@query(f"WITH u AS ({TOK_SQL}), p AS (SELECT DISTINCT node, element FROM u) SELECT x.node AS a, y.node AS b, count(*)::BIGINT AS shared FROM p x JOIN p y ON x.element = y.element AND x.node < y.node GROUP BY ALL")
def shared_tokens(spark, d):
    return R.shared_tokens(U.tokens(spark, d))


@query(pick(O.sketch_ctes(PLANT_SQL, SPEC), f"SELECT grp, {O.f2_sql(SPEC)} AS f2_hat FROM sk ORDER BY f2_hat DESC, grp LIMIT 5"))
def top_groups(spark, d):
    return R.top_groups(S.estimate_f2(S.sketch_total(U.planted(spark, d), SPEC), SPEC))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The heavy part by the two-phase protocol, with its exact total and both size estimates."""
    u, t = plant(spark, sf_dir)
    run = protocol.detect_with_total(u, t, t / 4, seed=3)
    from .functions.hashing import fold_key

    heavy = with_group(run.heavy.withColumn("key", fold_key("element")), "key", run.spec)
    return heavy.join(run.sizes(), "grp").select("element", "total", "f2_hat", "size_simple", "size_debiased")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
