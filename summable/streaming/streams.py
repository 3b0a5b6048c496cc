"""Structured Streaming forms: windows of sketches, alarms, and what follows from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import hashing
from ..model import SketchSpec
from ..operators import detect
from ..operators import sketch as S
from ..sources.storage import shared_dir
from ..sources.updates import load_table


def replay(df: DataFrame, time: str, files: int, path: str | None = None) -> str:
    """Write a table in time order as ``files`` files for a stream to read one after another."""
    path = path or shared_dir(df.sparkSession, "replay")
    cuts = df.agg(F.percentile_approx(time, [i / files for i in range(1, files)], 10_000).alias("c")).first()["c"] if files > 1 else []
    part = sum((F.coalesce(F.col(time) > F.lit(c), F.lit(False)).cast("int") for c in cuts or []), F.lit(0))
    # a file a batch, named in order, each written by one task of its own range
    for i in range(files):
        df.where(part == i).coalesce(1).sortWithinPartitions(time).write.mode("append").parquet(path)
    return path


def read_updates_stream(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    """A directory of files as a stream; local timestamps become instants, which watermarks require."""
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return df.withColumns({c: F.col(c).cast("timestamp") for c, t in df.dtypes if t == "timestamp_ntz"})


def windowed_sketch(updates: DataFrame, spec: SketchSpec, length: str | None = None, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """(window_start, window_end, grp, counters, mass, updates) for batch and stream alike.

    One stateful aggregation; estimates and alarms are projections of its rows. Without ``length`` the
    sketch is cumulative.
    """
    if delay and updates.isStreaming:
        updates = updates.withWatermark("ts", delay)
    df = hashing.with_group(S.keyed(updates, spec), S.KEY, spec)
    df, signs = hashing.with_signs(df, S.KEY, spec)
    sums = [F.sum(s * F.col("cnt")).alias(f"c{i}") for i, s in enumerate(signs)]
    sums += [F.sum("cnt").alias("mass"), F.count("*").alias("updates")]
    counters = F.array(*[f"c{i}" for i in range(len(signs))]).alias("counters")
    if length is None:
        return df.groupBy("grp").agg(*sums).select("grp", counters, "mass", "updates")
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return df.groupBy(w.alias("w"), "grp").agg(*sums).select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "grp", counters, "mass", "updates")


def pane_sum(panes: DataFrame, spec: SketchSpec, length_s: int, slide_s: int) -> DataFrame:
    """Sliding windows out of tumbling panes as long as the slide: sketches add, updates are read once."""
    k = length_s // slide_s
    start = F.explode(F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.timestamp_seconds(F.unix_timestamp("window_start") - i * slide_s)))
    spread = panes.select(start.alias("s"), "grp", "counters", "mass", "updates")
    summed = S.sum_wide(spread, spec, by=("s",))
    return summed.select(F.col("s").alias("window_start"), F.timestamp_seconds(F.unix_timestamp("s") + length_s).alias("window_end"), "grp", "counters", "mass", "updates")


def session_counts(updates: DataFrame, gap: str = "30 minutes", delay: str | None = None) -> DataFrame:
    """(node, session_start, session_end, mass, updates) of bursts of a node's updates."""
    if delay and updates.isStreaming:
        updates = updates.withWatermark("ts", delay)
    s = updates.groupBy("node", F.session_window("ts", gap).alias("s")).agg(F.sum("cnt").alias("mass"), F.count("*").alias("updates"))
    return s.select("node", F.col("s.start").alias("session_start"), F.col("s.end").alias("session_end"), "mass", "updates")


def alarms(sketches: DataFrame, spec: SketchSpec, threshold: float | Column, eps: float = 0.5) -> DataFrame:
    """Flagged (window, group) rows; the threshold may be a column."""
    t = threshold if isinstance(threshold, Column) else F.lit(float(threshold))
    est = S.estimate_f2(sketches, spec)
    return est.where(F.col("f2_hat") >= (1 - eps) * t * t).drop("counters")


def dedupe_updates(events: DataFrame, key: str = "event_id", delay: str = "2 hours") -> DataFrame:
    """Each event once: within the watermark on a stream, over all rows in batch."""
    if events.isStreaming:
        return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])
    return events.dropDuplicates([key])


def stream_poll(alarm_rows: DataFrame, updates: DataFrame, spec: SketchSpec, slack: str = "0 seconds") -> DataFrame:
    """Updates of flagged groups inside their alarm's window: an interval join on group and time.

    On streams both sides need a watermark; here the raw updates wait for alarms of their window.
    """
    placed = hashing.with_group(updates.withColumn(S.KEY, hashing.fold_key("element", kind=spec.key_kind)), S.KEY, spec)
    a = alarm_rows.select(F.col("grp").alias("a_grp"), "window_start", "window_end")
    inside = F.expr(f"grp = a_grp AND ts >= window_start - INTERVAL {slack} AND ts < window_end + INTERVAL {slack}")
    return placed.join(a, inside).select("window_start", "grp", "element", "cnt", "ts")


def online_poll(updates: DataFrame, raw: DataFrame, spec: SketchSpec, threshold: float, length: str, eps: float = 0.5, delay: str = "2 hours") -> DataFrame:
    """(window_start, element, cnt, ts): the poll of a running system, two streams joined by group and time.

    ``updates`` are sketched in windows, each of which raises its alarms once the watermark has passed its
    end; ``raw`` are the same updates read again, which wait in the join's state for one window's length and
    the delay, no longer. Append mode; windows that are still open say nothing.
    """
    placed = hashing.with_group(S.keyed(updates.withWatermark("ts", delay), spec), S.KEY, spec)
    placed, signs = hashing.with_signs(placed, S.KEY, spec)
    sums = [F.sum(s * F.col("cnt")).alias(f"c{i}") for i, s in enumerate(signs)]
    closed = placed.groupBy(F.window("ts", length).alias("w"), "grp").agg(*sums)
    # the window's own time, which carries the watermark on to the join
    sketches = closed.select(F.window_time("w").alias("closes"), F.col("w.start").alias("window_start"), F.col("grp").alias("a_grp"), F.array(*[f"c{i}" for i in range(len(signs))]).alias("counters"))
    raised = sketches.where(S.f2_column(spec) >= detect.alarm_level(threshold, eps)).drop("counters")
    waiting = hashing.with_group(raw.withWatermark("ts", delay).withColumn(S.KEY, hashing.fold_key("element", kind=spec.key_kind)), S.KEY, spec)
    inside = F.expr(f"grp = a_grp AND ts <= closes AND ts > closes - INTERVAL {length}")
    return waiting.join(raised, inside).select("window_start", "element", "cnt", "ts")


def patch_late(windows: DataFrame, late: DataFrame, spec: SketchSpec, length: str) -> DataFrame:
    """Closed windows with the updates added that came after them: the late rows' own sketch, merged in.

    ``windows`` are rows of ``windowed_sketch``; linear sketches make this equal to a window that waited.
    """
    add = windowed_sketch(late, spec, length)
    return S.sum_wide(windows.unionByName(add.select(windows.columns)), spec, by=("window_start", "window_end"))


def stream_tree(sketches: DataFrame, tree: DataFrame) -> DataFrame:
    """Sketch rows sent to their node's parent: a stream joined with a static table."""
    return sketches.join(F.broadcast(tree.select("node", "parent")), "node").drop("node").withColumnRenamed("parent", "node")


ALARM_STATE = "grp int, window_start timestamp, state string"


def alarm_state(verdicts: DataFrame, raise_at: float, clear_at: float) -> DataFrame:
    """(grp, window_start, state): ``raised`` when a group's estimate reaches one level, ``cleared`` when
    it falls below a lower one; nothing in between. State is one flag a group."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, batches, state: GroupState):
        up = state.get[0] if state.exists else False
        rows = pd.concat(list(batches)).sort_values("window_start")
        out = []
        for start, f2 in zip(rows["window_start"], rows["f2_hat"], strict=True):
            if not up and f2 >= raise_at:
                up = True
                out.append((key[0], start, "raised"))
            elif up and f2 < clear_at:
                up = False
                out.append((key[0], start, "cleared"))
        state.update((up,))
        yield pd.DataFrame(out, columns=["grp", "window_start", "state"])

    return verdicts.select("grp", "window_start", "f2_hat").groupBy("grp").applyInPandasWithState(step, ALARM_STATE, "up boolean", "append", GroupStateTimeout.NoTimeout)


def run_to_table(df: DataFrame, mode: str = "append", path: str | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it wrote.

    Append mode goes to Parquet files. In the other modes each batch's result replaces or updates the
    last one's, so batches are kept apart by number and the newest row of a key wins.
    """
    spark = df.sparkSession
    path = path or shared_dir(spark, "stream")
    if mode == "append":
        q = df.writeStream.outputMode("append").format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/check").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{path}/rows")

    def put(batch, number):
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/rows/b={number}")

    q = df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}/check").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{path}/rows").drop("b")


def latest(batches: DataFrame, keys: list[str]) -> DataFrame:
    """The newest row of each key of an update-mode result."""
    rest = [c for c in batches.columns if c not in (*keys, "_batch")]
    newest = batches.groupBy(*keys).agg(F.max_by(F.struct(*rest), "_batch").alias("r"))
    return newest.select(*keys, "r.*")


def adaptive_windows(updates: DataFrame, fine: SketchSpec, choices: list[int], k: int, bound: float, lam: float, length: str = "1 day") -> DataFrame:
    """(window_start, groups, grp, f2_hat): every window at the number of groups its past calls for.

    All windows are sketched once with a fine number of groups; folding gives any divisor, so the choice
    is made after the fact and costs no second pass. ``choices`` divide ``fine.groups``.
    """
    from ..plans.protocol import plan_next_window

    sk = windowed_sketch(updates, fine, length)
    masses = sk.groupBy("window_start").agg(F.sum("mass").alias("mass"))
    planned = plan_next_window(masses, k, bound, lam, start=fine.groups)
    ladder = sorted(choices)
    pick = F.lit(ladder[-1])
    for g in reversed(ladder):
        pick = F.when(F.col("groups") <= g, g).otherwise(pick)
    planned = planned.select("window_start", F.coalesce(pick, F.lit(ladder[-1])).alias("chosen"))
    joined = sk.join(F.broadcast(planned), "window_start")
    folded = S.sum_wide(joined.withColumn("grp", F.pmod("grp", F.col("chosen"))), fine, by=("window_start", "chosen"))
    return S.estimate_f2(folded, fine).select("window_start", F.col("chosen").alias("groups"), "grp", "f2_hat", "mass")


def stream_adaptive(updates: DataFrame, spec: SketchSpec, k: int, bound: float, lam: float, length: str = "1 day", eps: float = 0.5, beta: float = 9.0) -> DataFrame:
    """(window_start, groups, grp, f2_hat, mass) of a stream whose next windows are sized by the last ones.

    Each micro-batch is planned with the mean mass of the ``k`` newest windows before it and the absolute
    ``bound``, so the number of groups is a literal of its plan and the batch is read once; the first batch
    uses the specification's. Batches should hold whole windows. The history is what earlier batches wrote.
    """
    from ..plans.protocol import groups_for

    spark = updates.sparkSession
    path = shared_dir(spark, "adaptive")

    def put(batch, number):
        groups = spec.groups
        if number:
            seen = spark.read.parquet(*[f"{path}/rows/b={i}" for i in range(number)])
            masses = seen.groupBy("window_start").agg(F.sum("mass").alias("m")).orderBy(F.desc("window_start")).limit(k)
            groups = groups_for(masses.agg(F.avg("m").alias("m")).first()["m"], bound, lam, spec.groups, eps, beta)
        own = spec.with_groups(groups)
        est = S.estimate_f2(windowed_sketch(batch, own, length), own).drop("counters", "updates")
        est.withColumn("groups", F.lit(groups)).write.mode("overwrite").parquet(f"{path}/rows/b={number}")

    q = updates.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/check").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{path}/rows").select("window_start", "groups", "grp", "f2_hat", "mass")


def event_stream(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The events table replayed in time order as a stream."""
    table = load_table(spark, sf_dir, "events")
    return read_updates_stream(spark, replay(table, "ts", files), table.schema)


def flagged_windows(sketches: DataFrame, spec: SketchSpec, threshold: float, eps: float = 0.5) -> DataFrame:
    return detect.flag_groups(sketches, spec, threshold, eps)
