"""Readers that bring tables to updates (node, element, cnt[, ts]) and writers of results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; local timestamps become instants of the session's zone, as watermarks need."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.withColumns({c: F.col(c).cast("timestamp") for c, t in df.dtypes if t == "timestamp_ntz"})


def as_updates(df: DataFrame, element: Column | str, count: Column | str | int = 1, node: Column | str | int = 0, ts: Column | str | None = None) -> DataFrame:
    """Rows (node, element, cnt[, ts]). Null elements are dropped, null counts are zero, other counts
    are rounded to whole numbers."""
    col = lambda x: x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)
    cnt = F.coalesce(col(count).cast("long"), F.lit(0).cast("long"))
    out = [col(node).cast("long").alias("node"), col(element).alias("element"), cnt.alias("cnt")]
    if ts is not None:
        out.append(col(ts).cast("timestamp").alias("ts"))
    return df.select(*out).where(F.col("element").isNotNull())


def scaled(value: Column | str, factor: int) -> Column:
    """A decimal measure as a whole number of its parts (cents: factor 100)."""
    value = F.col(value) if isinstance(value, str) else value
    return F.round(value * factor).cast("long")


def dropped(df: DataFrame, element: str) -> DataFrame:
    """How many rows have no element."""
    return df.agg(F.count_if(F.col(element).isNull()).alias("dropped"), F.count("*").alias("rows"))


def preaggregate(updates: DataFrame) -> DataFrame:
    """A bag: one row a node and element. Pays off only where updates repeat a lot inside tasks."""
    return updates.groupBy("node", "element").agg(F.sum("cnt").alias("cnt"))


def read_updates(spark: SparkSession, path: str, form: str = "parquet", schema=None, **options) -> DataFrame:
    """Updates from Parquet, CSV, JSON or ORC with the columns node, element, cnt."""
    reader = spark.read.format(form).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return as_updates(df, "element", "cnt", "node", "ts" if "ts" in df.columns else None)


def write_rows(df: DataFrame, path: str, form: str = "parquet", by: list[str] | None = None, mode: str = "error") -> None:
    writer = df.write.format(form).mode(mode)
    (writer.partitionBy(*by) if by else writer).save(path)


# --- workloads -----------------------------------------------------------------------------------


def tokens(spark, sf_dir, pattern: str = "[ \n]+") -> DataFrame:
    """Every token of every document; the node is the document's residue. Explode, fold and partial
    sum stay in one stage."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text")
    t = docs.select(F.pmod("doc_id", F.lit(100)).alias("node"), F.explode(F.split("text", pattern)).alias("element")).where("element <> ''")
    return as_updates(t, "element", 1, "node")


def lines(spark, sf_dir) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text")
    t = docs.select(F.pmod("doc_id", F.lit(100)).alias("node"), F.explode(F.split("text", "\n")).alias("element"))
    return as_updates(t.where(F.trim("element") != ""), "element", 1, "node")


HEAVY = 1_000_000_007


def planted(spark, sf_dir, node: str = "l_orderkey % 100", count: str = "1") -> DataFrame:
    """Line items by part, one in 25 given to a planted element that is thin at every node."""
    df = load_table(spark, sf_dir, "lineitem")
    element = F.expr(f"CASE WHEN (l_orderkey * 31 + l_linenumber) % 25 = 0 THEN {HEAVY} ELSE l_partkey END")
    return as_updates(df, element, F.expr(count), F.expr(node))


def uniform_parts(spark, sf_dir) -> DataFrame:
    return as_updates(load_table(spark, sf_dir, "lineitem"), "l_partkey", 1, F.expr("l_orderkey % 100"))


def events(spark, sf_dir, count: str = "1") -> DataFrame:
    df = load_table(spark, sf_dir, "events")
    return event_updates(df, count)


def event_updates(df: DataFrame, count: str = "1") -> DataFrame:
    element = F.expr(f"CASE WHEN event_id % 20 = 0 THEN {HEAVY} ELSE user_id END")
    return as_updates(df, element, F.expr(count), F.expr("floor(event_id / 20) % 100"), "ts")


def conversation_tokens(spark, sf_dir) -> DataFrame:
    df = load_table(spark, sf_dir, "conversations").select("conv_id", F.explode(F.split("text", "[ \n]+")).alias("element"))
    return as_updates(df.where("element <> ''"), "element", 1, F.expr("conv_id % 100"))


def hosts(spark, sf_dir) -> DataFrame:
    df = load_table(spark, sf_dir, "pages")
    return as_updates(df, F.regexp_extract("url", "^[a-z]+://([^/]+)", 1), 1, F.expr("page_id % 10"))


def event_props(spark, sf_dir) -> DataFrame:
    df = load_table(spark, sf_dir, "events")
    return as_updates(df, F.get_json_object("props", "$.k").cast("long"), 1, "user_id")


def vector_updates(spark, sf_dir) -> DataFrame:
    """(node = label, element = dimension, cnt = component in millionths, signed)."""
    df = load_table(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("pos", "x"))
    return as_updates(df, F.col("pos").cast("long"), F.round(F.col("x").cast("double") * 1_000_000).cast("long"), "label")


def token_bags(spark, sf_dir) -> DataFrame:
    """doc_id with a map of its tokens' counts, from built-in functions."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "[ \n]+")).alias("t")).where("t <> ''")
    counted = docs.groupBy("doc_id", "t").agg(F.count("*").alias("c"))
    return counted.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "c"))).alias("bag"))


def bag_updates(bags: DataFrame) -> DataFrame:
    exploded = bags.select(F.pmod("doc_id", F.lit(100)).alias("node"), F.explode("bag").alias("element", "cnt"))
    return as_updates(exploded, "element", "cnt", "node")
