"""The methods from SQL: inlined scalar functions, views and table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import SketchSpec
from . import hashing


def register(spark: SparkSession) -> None:
    """SQL functions that Catalyst inlines (no Python at run time), and a table function for tokens."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sk_fold(x BIGINT) RETURNS BIGINT RETURN pmod(x, {hashing.PRIME}L)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sk_fold_text(x STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(x), 1, 15), 16, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sk_sign(v BIGINT, b INT) RETURNS BIGINT RETURN 1 - 2 * (shiftright(v, b) & 1L)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sk_tokens(x STRING) RETURNS TABLE (token STRING) RETURN SELECT t AS token FROM (SELECT explode(split(x, '[ \\n]+')) AS t) WHERE t <> ''")


def polynomial_view(df: DataFrame, key: str, spec: SketchSpec, name: str) -> None:
    """A view of ``df`` with the group and the sign values, for sketches written in SQL."""
    out = hashing.with_group(df.withColumn("key", hashing.fold_key(key, kind=spec.key_kind)), "key", spec)
    for row in range(spec.rows):
        for part in range(spec.slices):
            out = hashing.with_poly4(out, "key", hashing.sign_coefficients(spec, row, part), f"s{row}_{part}")
    out.createOrReplaceTempView(name)


def sketch_query(view: str, spec: SketchSpec, count: str = "cnt") -> str:
    """The sketch over such a view as SQL text."""
    terms = [f"sum(sk_sign(s{r}_{b // hashing.SLICE}, {b % hashing.SLICE}) * {count})" for r in range(spec.rows) for b in range(spec.width)]
    return f"SELECT grp, array({', '.join(terms)}) AS counters, sum({count}) AS mass, count(*) AS updates FROM {view} GROUP BY grp"


def heavy_groups(spec: SketchSpec):
    """A table function over sketch rows: ``SELECT * FROM heavy_groups(TABLE(sk), threshold, eps)`` gives
    (grp, f2_hat) of the groups at the alarm level. It reads summed groups, at most ``spec.groups`` rows."""
    from pyspark.sql.functions import udtf

    z = spec.counters

    @udtf(returnType="grp int, f2_hat double")
    class HeavyGroups:
        def eval(self, row, threshold, eps):
            f2 = float(sum(c * c for c in row["counters"])) / z
            if f2 >= (1 - float(eps)) * float(threshold) ** 2:
                yield row["grp"], f2

    return HeavyGroups


def sketch_udaf(spec: SketchSpec):
    """A grouped-aggregate pandas function (key, cnt) to counters: the independent check of the others."""
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    from ..operators.sketch import sign_matrix

    def sketch_agg(key, cnt):
        return (sign_matrix(key.to_numpy(), spec) * cnt.to_numpy()).sum(axis=1).tolist()

    return pandas_udf(sketch_agg, "array<long>", PandasUDFType.GROUPED_AGG)


def approx_elements(updates: DataFrame, rsd: float = 0.02) -> DataFrame:
    """Approximate number of distinct elements, for sizing by the gap."""
    return updates.agg(F.approx_count_distinct("element", rsd).alias("n"))
