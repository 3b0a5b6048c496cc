"""Helpers shared by the operators: tables, shared storage and labelled components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from hashlib import blake2b

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bind(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often ``body`` names it."""
    return F.transform(F.array(value), body)[0]


def shared_dir(spark: SparkSession, label: str) -> str:
    """A new folder below ``spark.checkpoint.dir``, which driver and executors share.

    Where that setting is absent a temporary folder is used in a local session, whose driver and executor
    are one process; any other session is refused.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError(f"spark.checkpoint.dir is not set; executors of {master} need a shared folder")
        base = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to shared storage and read it back: lineage ends there and survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark, label)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.table_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete materialised tables that nothing reads any more."""
    for df in tables:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        path = jvm.org.apache.hadoop.fs.Path(df.table_path)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def filesystem(uri: str):
    """(pyarrow file system, path) for any URI pyarrow knows: file, hdfs, s3, gs."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[len("file:"):].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


_KEEP = np.array([0] + [(1 << (8 * n)) - 1 for n in range(1, 9)], np.uint64)  # the first n bytes of eight
LONG = 16


def word_keys(buffer: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first, second, length) of the words buffer[start:end], equal only for equal words.

    Words of up to 16 bytes are their own two numbers; longer ones have a 128-bit BLAKE2 digest instead.
    """
    size = end - start
    lanes = np.ndarray(len(buffer) + 8, "<u8", np.concatenate([buffer, np.zeros(16, np.uint8)]), strides=(1,))
    first = lanes[start] & _KEEP[np.minimum(size, 8)]
    second = lanes[np.minimum(start + 8, len(buffer))] & _KEEP[np.clip(size - 8, 0, 8)]
    far = np.flatnonzero(size > LONG)
    if len(far):
        data = memoryview(np.ascontiguousarray(buffer))
        digests = b"".join([blake2b(data[a:b], digest_size=16).digest() for a, b in zip(start[far].tolist(), end[far].tolist(), strict=True)])
        first[far], second[far] = np.frombuffer(digests, "<u8").reshape(-1, 2).T
    return first, second, size


def mixed(*parts: np.ndarray) -> np.ndarray:
    """A 64-bit hash of rows of numbers, for places in tables and orders, never for identity."""
    out = np.zeros(len(parts[0]), np.uint64)
    for x in parts:
        out = (out ^ out >> np.uint64(29)) * np.uint64(0x9E3779B97F4A7C15) + x.astype(np.uint64)
        out = (out ^ out >> np.uint64(31)) * np.uint64(0xD6E8FEB86659FD93)
    return out ^ out >> np.uint64(32)


def numbered(*parts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of every row among the distinct rows, an index of each distinct row); rows are compared whole."""
    _, index, number = np.unique(mixed(*parts), return_index=True, return_inverse=True)
    number = number.reshape(-1)
    if any((x[index][number] != x).any() for x in parts):  # different rows with one hash
        order = np.lexsort(parts)
        change = np.zeros(len(order), bool)
        for x in parts:
            change[1:] |= x[order][1:] != x[order][:-1]
        change[:1] = True
        number = np.empty(len(order), np.int64)
        number[order] = np.cumsum(change) - 1
        index = order[change]
    return number, index


_held: dict = {}


def held(key, make):
    """A worker's one large object (a model with its cache); asking for another drops it."""
    if key not in _held:
        release()
        _held[key] = make()
    return _held[key]


def release() -> None:
    """Drop what the worker holds for another operator; workers outlive queries."""
    _held.clear()
    trim()


def trim() -> None:
    """Give what Arrow and the C library keep of freed memory back to the system, where they can."""
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    give = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if give is not None:
        give(0)


def filter_rows(df: DataFrame, columns: list[str], keep) -> DataFrame:
    """Rows of ``df``, all its columns, for which ``keep(pandas frame of columns)`` has true."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                yield part.filter(pa.array(np.asarray(keep(part.select(columns).to_pandas()), bool)))
            trim()

    return df.mapInArrow(run, df.schema)


def told_apart(rows: DataFrame, column: str, wanted: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows whose ``column`` of longs may be in ``wanted``, a written table; rows whose is surely not, null included).

    What is wanted is broadcast as a map of eight bits a row, 1 to 32 MB, so rows that a join would drop or leave
    alone need not be shuffled for it. A bit that two numbers share costs time only.
    """
    bits = 1 << min(max(8 * wanted.count() - 1, (1 << 23) - 1).bit_length(), 28)
    place = F.pmod(column, F.lit(bits)) + 1
    by = wanted.select(place.alias("p")).groupBy(F.bitmap_bucket_number("p").alias("_b"))
    found = rows.join(F.broadcast(by.agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("_m"))), F.bitmap_bucket_number(place) == F.col("_b"), "left")
    at = F.bitmap_bit_position(place)
    byte = F.conv(F.hex(F.substring("_m", (F.shiftright(at, 3) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    may = F.coalesce(F.getbit(byte, F.pmod(at, F.lit(8)).cast("int")) == 1, F.lit(False))
    return found.where(may).select(*rows.columns), found.where(~may).select(*rows.columns)


HUBS = 10_000


def join_hubs(rows: DataFrame, table: DataFrame, key: str, total: int) -> DataFrame:
    """Inner join of ``rows`` with ``table``, which has one row a ``key`` and, in ``n``, how many of ``rows`` have it.

    Keys with more than 1 / ``HUBS`` of the ``total`` rows are fewer than ``HUBS``; they are broadcast and their
    rows stay where they are. The others are shuffled. ``n`` is dropped.
    """
    most, values = max(total // HUBS, 32), [c for c in table.columns if c not in (key, "n")]
    packed = table.select(key, F.struct(*values).alias("_t"), "n")
    hubs = packed.where(F.col("n") > most).select(key, F.col("_t").alias("_h"))
    marked = rows.join(F.broadcast(hubs), key, "left")
    rest = marked.where("_h IS NULL").drop("_h").join(packed.where(F.col("n") <= most).drop("n"), key)
    found = marked.where("_h IS NOT NULL").withColumnRenamed("_h", "_t").unionByName(rest)
    return found.select(*rows.columns, *[F.col("_t")[c].alias(c) for c in values])


FEW_EDGES = 1_000_000


def smallest_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, the smallest node reachable from each) of the edges (a, b), in memory: every tree's root is hung
    under the smallest root it has an edge to, until no edge joins two trees."""
    names, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at.reshape(2, -1)
    root = np.arange(len(names))
    while len(x):
        low, high = np.minimum(root[x], root[y]), np.maximum(root[x], root[y])
        joins = low < high
        x, y = x[joins], y[joins]
        np.minimum.at(root, high[joins], low[joins])
        while (root[root] != root).any():
            root = root[root]
    return names, names[root]


def few_components(pairs: DataFrame) -> DataFrame:
    """(node, component) of a graph that one task can hold."""
    kind = pairs.schema["u"].dataType.simpleString()

    def run(batches):
        held = [(b["u"].to_numpy(), b["v"].to_numpy()) for b in batches]
        if held:
            nodes, low = smallest_reachable(*map(np.concatenate, zip(*held, strict=True)))
            yield pd.DataFrame({"node": nodes, "component": low})[nodes != low]

    return materialise(pairs.repartition(1).mapInPandas(run, f"node {kind}, component {kind}"), "cc")


def connected_components(edges: DataFrame, max_rounds: int = 60, few: int = FEW_EDGES) -> DataFrame:
    """Smallest node reachable from every node of ``edges(a, b)``: rows (node, component).

    Alternating large-star and small-star rounds while there are more than ``few`` edges. Every round regroups
    the edges by one end with the built-in hash aggregation, so a hot node costs one minimum, never a collected
    neighbour list, and its edges are not brought together in one task.
    Each round is written to shared storage; only two counts come to the driver. A round's plan costs the driver
    memory whatever the edges, so up to ``few`` of them are settled by one task in one go.
    """
    pairs = materialise(
        edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "cc"
    )
    last, ends = None, 2 * pairs.count()
    for _ in range(max_rounds):
        if ends <= 2 * few:
            return few_components(pairs)
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least("u", F.min("v")).alias("m"), F.count("*").alias("n"))
        large = join_hubs(both, low, "u", ends).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        down = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        small_low = down.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = join_hubs(down, small_low, "u", ends).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        before, pairs = pairs, materialise(small.unionByName(small_low.select("u", F.col("m").alias("v"))).distinct(), "cc")
        discard(before)
        state = pairs.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if last == (state["n"], state["h"]):
            break
        last, ends = (state["n"], state["h"]), 2 * state["n"]
    else:
        raise RuntimeError("components did not settle")
    return pairs.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("component"))
