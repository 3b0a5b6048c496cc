"""Mixing sources to target weights by iterative proportional fitting, in built-in functions only.

Tokens are summed per cell (source, language, topic). Cells' expected tokens are raked to the three
marginals under their caps: no cell can give more tokens than it has, so a round multiplies the cells of
each category by target over what the capped cells give. A cell's inclusion probability is its fitted
tokens over its own, and documents are drawn independently by a hash of their id, so the draw is the same
on every run and its expected tokens hold all three marginals.

How large a share of all tokens can hold the targets is bounded by the category that is rarest against
its target: at most the least ratio of natural to target share. Without a stated ``share`` the largest of
``FRACTIONS`` of that bound is taken whose fit holds every marginal within ``TOLERANCE``; a stated share
that cannot be held is refused.

The cells are categories, not documents. Up to ``MAX_CELLS`` of them are put in one row, where raking runs
as an ``aggregate`` over rounds; beyond, every round is a join with the categories' sums, to the same
result. Documents are read for their token count, then looked up in the cells.

A token is a word here, and a topic is the form of a text, by the first rule of ``TOPICS`` that holds;
callers that have token counts or topics of a model pass them as columns.

Defined cases: null source or language is a category of its own (the empty name); a null text has no
tokens; documents of cells without tokens get probability one; ids that repeat are drawn alike; an empty
table gives an empty one.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import bind, discard, materialise

MARGINS = ("source", "lang", "topic")
ALPHA = 0.7
ROUNDS = 100
FRACTIONS = (0.98, 0.9, 0.75, 0.5, 0.25, 0.1)
TOLERANCE = 0.005
MAX_CELLS = 20_000
SALT = "mix"

#: Topic by the form of a text, first rule that holds.
TOPICS = [("table", " | "), ("marked", "***"), ("licence", "icense"), ("shout", "!! "), ("contact", "@")]


def topic_of(text: Column) -> Column:
    found = F.lit("prose")
    for name, cue in reversed(TOPICS):
        found = F.when(text.contains(cue), name).otherwise(found)
    return F.when(text.isNull(), "none").otherwise(found)


def measure(docs: DataFrame, tokens: Column | None = None, topic: Column | None = None) -> DataFrame:
    """doc_id, source, lang, topic and n_tokens of every row; words and forms where no columns are given."""
    text = F.col("text")
    words = F.regexp_count(text, F.lit("[^ \\t-\\r]+"))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("source").cast("string"), F.lit("")).alias("source"),
        F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), (topic_of(text) if topic is None else F.coalesce(topic.cast("string"), F.lit(""))).alias("topic"),
        F.coalesce(words if tokens is None else tokens, F.lit(0)).cast("long").alias("n_tokens"),
    )


def marginal_targets(cells: DataFrame, margin: str, targets: dict[str, float] | None, alpha: float) -> DataFrame:
    """Natural and target share of every category that has tokens: given targets, else natural shares
    tempered by ``alpha``."""
    sums = cells.groupBy(margin).agg(F.sum("n").alias("n"))
    if targets is None:
        raw = sums.select(margin, "n", F.pow("n", F.lit(float(alpha))).alias("raw"))
    else:
        given = F.create_map(*[F.lit(x) for kv in targets.items() for x in kv])
        raw = sums.select(margin, "n", F.coalesce(given[F.col(margin)], F.lit(0.0)).cast("double").alias("raw"))
    share = lambda c: F.col(c) / F.sum(c).over(W.partitionBy())  # noqa: E731  categories, not documents
    return raw.select(margin, share("n").alias("natural"), share("raw").alias("target"))


def _given(cell: Column, factor: Column) -> Column:
    """Tokens that a cell gives under its cap."""
    return F.least(cell["n"], cell["n"] * factor)


def _rake(row: Column, goal: Column, rounds: int) -> Column:
    """Factors f0, f1, f2 (arrays by category) after alternating fits of the three marginals to ``goal``
    tokens, and ``error``, the largest relative miss of a category."""

    def sums(groups, own, a, b, x, y):
        """What every category gives, of its own factor and the others'."""
        return F.zip_with(groups, own, lambda g, o: F.aggregate(g["cells"], F.lit(0.0), lambda s, c: s + _given(c, o * F.get(a, c[x]) * F.get(b, c[y]))))

    def fit(groups, own, a, b, x, y):
        moved = F.zip_with(groups, sums(groups, own, a, b, x, y), lambda g, got: F.coalesce(F.try_divide(g["target"] * goal, got), F.lit(0.0)))
        return F.zip_with(own, moved, lambda o, m: o * m)

    ones = lambda groups: F.transform(groups, lambda g: F.lit(1.0))
    start = F.struct(ones(row["g0"]).alias("f0"), ones(row["g1"]).alias("f1"), ones(row["g2"]).alias("f2"))

    def round_(f, _):
        def second(f0):
            def third(f1):
                return F.struct(f0.alias("f0"), f1.alias("f1"), fit(row["g2"], f["f2"], f0, f1, "i0", "i1").alias("f2"))

            return bind(fit(row["g1"], f["f1"], f0, f["f2"], "i0", "i2"), third)

        return bind(fit(row["g0"], f["f0"], f["f1"], f["f2"], "i1", "i2"), second)

    def judged(f):
        def miss(groups, own, a, b, x, y):
            off = F.zip_with(groups, sums(groups, own, a, b, x, y), lambda g, got: F.coalesce(F.try_divide(F.abs(got - g["target"] * goal), g["target"] * goal), F.lit(0.0)))
            return F.aggregate(off, F.lit(0.0), lambda m, o: F.greatest(m, o))

        error = F.greatest(miss(row["g0"], f["f0"], f["f1"], f["f2"], "i1", "i2"), miss(row["g1"], f["f1"], f["f0"], f["f2"], "i0", "i2"), miss(row["g2"], f["f2"], f["f0"], f["f1"], "i0", "i1"))
        return F.struct(f["f0"].alias("f0"), f["f1"].alias("f1"), f["f2"].alias("f2"), error.alias("error"))

    return bind(F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, round_), judged)


def _in_one_row(full: DataFrame, shares: list[float], total: int, rounds: int) -> DataFrame:
    """(cells..., given, error, share) for every share, fitted in one row of all cells."""
    groups = []
    for i in range(3):
        others = F.struct(F.col("n").cast("double").alias("n"), "i0", "i1", "i2")
        own = full.groupBy(f"i{i}").agg(F.first(f"t{i}").alias("target"), F.sort_array(F.collect_list(others)).alias("cells"))
        groups.append(own.agg(F.sort_array(F.collect_list(F.struct(F.col(f"i{i}").alias("i"), "target", "cells"))).alias(f"g{i}")))
    row = groups[0].crossJoin(groups[1]).crossJoin(groups[2])  # three single rows
    row = row.select("*", F.explode(F.array(*map(F.lit, shares))).alias("share"))
    fits = row.select("share", _rake(F.struct("g0", "g1", "g2"), F.col("share") * F.lit(float(total)), rounds).alias("f"))
    fitted = full.crossJoin(F.broadcast(fits))  # a row for every share
    factor = F.get(F.col("f.f0"), F.col("i0")) * F.get(F.col("f.f1"), F.col("i1")) * F.get(F.col("f.f2"), F.col("i2"))
    return fitted.select(*MARGINS, "n", F.least(F.col("n").cast("double"), F.col("n") * factor).alias("given"), F.col("f.error").alias("error"), "share")


def _by_rounds(full: DataFrame, shares: list[float], total: int, rounds: int) -> DataFrame:
    """The same by joins: a round is three aggregations, written to shared storage."""
    state = full.select("*", F.explode(F.array(*map(F.lit, shares))).alias("share")).withColumn("u", F.col("n").cast("double"))
    capped = F.sum(F.least(F.col("n").cast("double"), F.col("u"))).alias("got")
    for _ in range(rounds):
        for i, m in enumerate(MARGINS):
            got = state.groupBy("share", m).agg(capped)
            goal = F.col(f"t{i}") * F.col("share") * float(total)
            state = state.join(got, ["share", m]).withColumn("u", F.col("u") * F.coalesce(F.try_divide(goal, F.col("got")), F.lit(0.0))).drop("got")
        last, state = state, materialise(state, "mix-round")
        if hasattr(last, "table_path"):
            discard(last)
    miss = None
    for i, m in enumerate(MARGINS):
        goal = F.first(f"t{i}") * F.col("share") * float(total)
        off = state.groupBy("share", m).agg(capped, goal.alias("goal")).select("share", F.coalesce(F.try_divide(F.abs(F.col("got") - F.col("goal")), F.col("goal")), F.lit(0.0)).alias("e"))
        miss = off if miss is None else miss.unionByName(off)
    errors = miss.groupBy("share").agg(F.max("e").alias("error"))
    return state.join(F.broadcast(errors), "share").select(*MARGINS, "n", F.least(F.col("n").cast("double"), "u").alias("given"), "error", "share")


def raked_cells(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, alpha: float = ALPHA, share: float | None = None, rounds: int = ROUNDS, most: int = MAX_CELLS) -> DataFrame:
    """``cells(source, lang, topic, n)`` with ``given``, the expected tokens of each, whose sums hold all
    marginals, the largest relative ``error`` of a category and the ``share`` of all tokens."""
    full = cells.where("n > 0")
    limits = []
    for i, m in enumerate(MARGINS):
        aim = marginal_targets(full, m, (targets or {}).get(m), alpha)
        limits.append(aim.agg(F.min(F.try_divide("natural", "target")).alias("limit")))
        aim = aim.select(m, F.col("target").alias(f"t{i}"), (F.row_number().over(W.orderBy(m)) - 1).alias(f"i{i}"))
        full = full.join(F.broadcast(aim), m)
    full = materialise(full, "mix-cells")
    told = reduce(DataFrame.unionByName, limits).agg(F.least(F.lit(1.0), F.min("limit")).alias("limit")).crossJoin(full.agg(F.sum("n").alias("n"), F.count("*").alias("k"))).first()
    if not told["k"]:
        return full.select(*MARGINS, "n", F.col("n").cast("double").alias("given"), F.lit(0.0).alias("error"), F.lit(1.0).alias("share"))
    if share is not None and share > told["limit"] * (1 + 1e-9):
        raise ValueError(f"a share of {share} cannot hold the targets; at most {told['limit']:.4f} can")
    shares = [float(share)] if share is not None else [f * told["limit"] for f in FRACTIONS]
    fitted = materialise((_in_one_row if told["k"] <= most else _by_rounds)(full, shares, told["n"], rounds), "mix-fits")
    good = F.max(F.when(F.col("error") <= TOLERANCE, F.col("share")))
    best = fitted.agg(F.coalesce(good, F.min_by("share", F.struct("error", -F.col("share")))).alias("share"), good.isNull().alias("missed"), F.min("error").alias("error")).first()
    if best["missed"] and share is not None:
        raise ValueError(f"a share of {share} misses a marginal by {best['error']:.3f}")
    return fitted.where(F.col("share") == best["share"])


def probabilities(raked: DataFrame) -> DataFrame:
    """Inclusion probabilities of the cells: tokens given over tokens held."""
    return raked.select(*MARGINS, F.least(F.lit(1.0), F.greatest(F.lit(0.0), F.col("given") / F.col("n"))).alias("probability"))


def uniform(doc_id: Column, salt: str = SALT) -> Column:
    """A number in [0, 1) from 52 bits of md5 of the id."""
    name = F.concat(F.lit(salt + ":"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def calibrated(measured: DataFrame, targets=None, alpha: float = ALPHA, share: float | None = None, rounds: int = ROUNDS) -> DataFrame:
    cells = materialise(measured.groupBy(*MARGINS).agg(F.sum("n_tokens").alias("n")), "mix-cells")
    return materialise(probabilities(raked_cells(cells, targets, alpha, share, rounds)), "mix-probabilities")


def mix(docs: DataFrame, targets=None, alpha: float = ALPHA, share: float | None = None, salt: str = SALT, tokens: Column | None = None, topic: Column | None = None) -> DataFrame:
    """Every row's doc_id, cell, n_tokens, probability and ``selected``."""
    measured = materialise(measure(docs, tokens, topic), "mix-measured")
    chance = calibrated(measured, targets, alpha, share)
    out = measured.join(F.broadcast(chance) if chance.count() <= MAX_CELLS else chance, list(MARGINS), "left")
    p = F.coalesce("probability", F.lit(1.0))
    return out.select("doc_id", *MARGINS, "n_tokens", F.round(p, 9).alias("probability"), (uniform(F.col("doc_id"), salt) < p).alias("selected"))


def select_documents(docs: DataFrame, targets=None, alpha: float = ALPHA, share: float | None = None, salt: str = SALT) -> DataFrame:
    """The drawn rows of ``docs``, all its columns."""
    chance = calibrated(measure(docs), targets, alpha, share)
    chance = (F.broadcast(chance) if chance.count() <= MAX_CELLS else chance).alias("c")
    cell = {"source": F.coalesce(F.col("d.source").cast("string"), F.lit("")), "lang": F.coalesce(F.col("d.lang").cast("string"), F.lit("")), "topic": topic_of(F.col("d.text"))}
    out = docs.alias("d").join(chance, [cell[m] == F.col(f"c.{m}") for m in MARGINS], "left")
    return out.where(uniform(F.col("d.doc_id"), salt) < F.coalesce("c.probability", F.lit(1.0))).select("d.*")


def oracle(alpha: float = ALPHA, rounds: int = ROUNDS, salt: str = SALT) -> str:
    """DuckDB SQL for ``mix`` over ``documents``: targets, the bound on the share, and raking as a recursion."""
    topic = " ".join(f"WHEN contains(text, '{cue}') THEN '{name}'" for name, cue in TOPICS)
    aims = ", ".join(f"t{i} AS (SELECT {m}, raw / sum(raw) OVER () AS t{i}, n / sum(n) OVER () AS nat FROM (SELECT {m}, sum(n)::DOUBLE AS n, pow(sum(n), {alpha}) AS raw FROM c GROUP BY {m}))" for i, m in enumerate(MARGINS))
    step = "SELECT * FROM it WHERE i < " + str(rounds)
    for i, m in enumerate(MARGINS):
        step = f"SELECT * REPLACE (u * t{i} * share * total / sum(least(n, u)) OVER (PARTITION BY share, {m}) AS u) FROM ({step})"
    misses = " UNION ALL ".join(f"SELECT share, abs(sum(least(n, u)) - any_value(t{i}) * share * any_value(total)) / (any_value(t{i}) * share * any_value(total)) AS e FROM fitted GROUP BY share, {m}" for i, m in enumerate(MARGINS))
    return f"""
WITH RECURSIVE m AS (
  SELECT doc_id, coalesce(source, '') AS source, coalesce(lang, '') AS lang,
         CASE WHEN text IS NULL THEN 'none' {topic} ELSE 'prose' END AS topic,
         coalesce(len(regexp_extract_all(text, '[^ \\t-\\r]+')), 0)::BIGINT AS n_tokens
  FROM documents),
c AS (SELECT source, lang, topic, sum(n_tokens)::BIGINT AS n FROM m GROUP BY ALL HAVING sum(n_tokens) > 0),
{aims},
bound AS (SELECT least(1.0, min(r)) AS top FROM (SELECT nat / t0 AS r FROM t0 UNION ALL SELECT nat / t1 FROM t1 UNION ALL SELECT nat / t2 FROM t2)),
sh AS (SELECT f * top AS share FROM bound, (VALUES {", ".join(f"({f}::DOUBLE)" for f in FRACTIONS)}) v(f)),
s AS (SELECT c.*, t0, t1, t2, (sum(n) OVER ())::DOUBLE AS total FROM c JOIN t0 USING (source) JOIN t1 USING (lang) JOIN t2 USING (topic)),
it AS (
  SELECT 0 AS i, share, source, lang, topic, n::DOUBLE AS n, t0, t1, t2, total, n::DOUBLE AS u FROM s, sh
  UNION ALL
  SELECT i + 1, share, source, lang, topic, n, t0, t1, t2, total, u FROM ({step})),
fitted AS (SELECT * FROM it WHERE i = {rounds}),
e AS (SELECT share, max(e) AS e FROM ({misses}) GROUP BY share),
best AS (SELECT coalesce(max(share) FILTER (e <= {TOLERANCE}), arg_min(share, e)) AS share FROM e),
p AS (SELECT source, lang, topic, least(1.0, u / n) AS p FROM fitted JOIN best USING (share))
SELECT doc_id, m.source, m.lang, m.topic, n_tokens, round(coalesce(p, 1.0), 9) AS probability,
       ('0x' || substr(md5('{salt}:' || coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT / {float(1 << 52)!r} < coalesce(p, 1.0) AS selected
FROM m LEFT JOIN p USING (source, lang, topic)
"""
