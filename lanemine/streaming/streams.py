"""Structured Streaming over events and loads: windows, late data, joins, stateful change detection."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lanemine.sources.tables import shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 2) -> DataFrame:
    """A file stream with a fixed schema; event time as a UTC timestamp."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def split_files(spark: SparkSession, sf_dir: str, parts: int = 4, late: bool = False) -> str:
    """The events as files in time order (or with the first quarter last), for streams to read."""
    path = shared_dir(spark, "events")
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    lo, hi = e.agg(F.min("ts"), F.max("ts")).first()
    step = (hi - lo) / parts
    order = [*range(1, parts), 0] if late else range(parts)
    for k in order:
        piece = e.where((F.col("ts") >= F.lit(lo + step * k)) & (F.col("ts") < F.lit(lo + step * (k + 1))) if k + 1 < parts else F.col("ts") >= F.lit(lo + step * k))
        piece.coalesce(1).write.mode("append").parquet(path)
    return path


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream to the end of its input into Parquet (append) or memory (complete), and returns the rows."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession, "stream")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out")

    stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(stream: DataFrame, size: str = "1 day", delay: str = "2 days") -> DataFrame:
    w = stream.withWatermark("ts", delay).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, size: str = "7 days", step: str = "1 day", delay: str = "2 days") -> DataFrame:
    w = stream.withWatermark("ts", delay).groupBy(F.window("ts", size, step)).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "12 hours", delay: str = "2 days") -> DataFrame:
    w = stream.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


def deduplicated(stream: DataFrame, delay: str = "2 days") -> DataFrame:
    """One row an event id, state kept only inside the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id", "event_type")


def with_static(stream: DataFrame, customers: DataFrame) -> DataFrame:
    return stream.join(customers, stream.user_id == customers.c_custkey).select("event_id", "user_id", "c_mktsegment")


def followed(stream: DataFrame, other: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    """Errors with a purchase of the same user within the gap after: a stream-stream join whose state both watermarks bound."""
    a = stream.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", delay)
    b = other.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("v"), F.col("ts").alias("s")).withWatermark("s", delay)
    return a.join(b, F.expr(f"u = v AND s >= t AND s <= t + interval {gap}")).select("error_id", "purchase_id", F.col("u").alias("user_id"))


def change_events(stream: DataFrame, up: int = 1, down: int = 2) -> DataFrame:
    """user_id, event_id, before, value: whole values that differ from the user's one before by at least the ratio. State is a value a user."""

    def detect(key, batches: Iterator, state) -> Iterator:
        import pandas as pd

        before = state.get[0] if state.exists else None
        rows = pd.concat(batches).sort_values(["ts", "event_id"])
        out = []
        for i, v in zip(rows["event_id"], rows["v"], strict=True):
            if before is not None and abs(v - before) * down >= abs(before) * up:
                out.append((key[0], i, before, v))
            before = v
        state.update((int(before),))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "before", "value"])

    rows = stream.select("user_id", "event_id", "ts", F.floor("value").cast("long").alias("v"))
    return rows.groupBy("user_id").applyInPandasWithState(detect, "user_id long, event_id long, before long, value long", "before long", "append", "NoTimeout")


def silences(stream: DataFrame, gap_days: int = 3, delay: str = "2 days") -> DataFrame:
    """user_id, event_id: events after which the user is silent for longer than the gap. An event-time timer tells it when the watermark passes, or the
    user's next event does, whichever is first. State is an event a user."""
    gap = gap_days * 86_400_000

    def watch(key, batches: Iterator, state) -> Iterator:
        import pandas as pd

        out = []
        if state.hasTimedOut:
            event, ms, _ = state.get
            out.append((key[0], event))
            state.update((event, ms, True))
        else:
            last = state.get if state.exists else None
            for event, ms in pd.concat(batches).sort_values(["ms", "event_id"])[["event_id", "ms"]].itertuples(index=False):
                if last is not None and not last[2] and ms - last[1] > gap:
                    out.append((key[0], last[0]))
                last = (int(event), int(ms), False)
            state.update(last)
            if last[1] + gap > state.getCurrentWatermarkMs():
                state.setTimeoutTimestamp(last[1] + gap)
            else:
                out.append((key[0], last[0]))
                state.update((*last[:2], True))
        yield pd.DataFrame(out, columns=["user_id", "event_id"])

    rows = stream.withWatermark("ts", delay).select("user_id", "event_id", "ts", F.unix_millis("ts").alias("ms"))
    return rows.groupBy("user_id").applyInPandasWithState(watch, "user_id long, event_id long", "event_id long, ms long, told boolean", "append", "EventTimeTimeout")


def late_counts(stream: DataFrame, delay_days: int = 2) -> DataFrame:
    """day, n, late: rows, and those that come after the watermark of the batches before theirs, counted exactly in a side table by foreachBatch.

    A batch writes its counts and its largest event time under its own number, so one that is run again overwrites itself."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession, "late")
    schema = "day date, n long, late long, high timestamp"

    def keep(batch: DataFrame, number: int) -> None:
        before = None
        if number:
            before = spark.read.schema(f"{schema}, batch int").parquet(f"{base}/out").where(F.col("batch") < number).agg(F.max("high")).first()[0]
        late = F.lit(False) if before is None else F.col("ts") < F.lit(before) - F.expr(f"interval {delay_days} days")
        counted = batch.groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"), F.count_if(late).alias("late"), F.max("ts").alias("high"))
        counted.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(f"{schema}, batch int").parquet(f"{base}/out").groupBy("day").agg(F.sum("n").alias("n"), F.sum("late").alias("late"))


def lane_stream(spark: SparkSession, edges: DataFrame, files: int = 2) -> DataFrame:
    """Daily edges as a stream of files in day order."""
    path = shared_dir(spark, "lanes")
    e = edges.select("src", "dst", "elabel", "pickup")
    for part in (F.dayofmonth("pickup") <= 15, F.dayofmonth("pickup") > 15):
        e.where(part).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", files).parquet(path)


def lane_support(stream: DataFrame) -> DataFrame:
    """day, lanes: distinct lanes of a day, kept as a running aggregate; run with complete mode."""
    return stream.groupBy(F.col("pickup").alias("day")).agg(F.approx_count_distinct(F.struct("src", "dst"), 0.01).alias("lanes"))


def incremental_lane_counts(stream: DataFrame) -> DataFrame:
    """src, dst, elabel, days: days that hold a lane, brought up to date micro-batch by micro-batch: each batch adds its own (lane, day)
    rows to a table, and the support is their distinct count, so a day that arrives in parts counts once."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession, "lane-days")

    def add(batch: DataFrame, number: int) -> None:
        batch.select("src", "dst", "elabel", "pickup").distinct().write.mode("append").parquet(f"{base}/out")

    stream.writeStream.foreachBatch(add).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out").distinct().groupBy("src", "dst", "elabel").agg(F.count("*").alias("days"))


def incremental_lane_sets(stream: DataFrame, support: int) -> DataFrame:
    """lanes (two lanes that share an end), days: sets that stand on enough days, brought up to date micro-batch by micro-batch.

    A batch joins its new lanes to all lanes of the same days, its own and stored ones, and stores the (set, day) rows that come of it; a day that
    arrives in parts counts once. Sets of lanes below the support stay stored, as later days may lift them."""
    spark, base = stream.sparkSession, shared_dir(stream.sparkSession, "lane-sets")
    lanes, sets = "day date, lane string, src long, dst long, batch int", "day date, lanes string, batch int"

    def add(batch: DataFrame, number: int) -> None:
        name = F.concat(F.col("src"), F.lit(">"), F.col("dst"), F.lit("#"), F.col("elabel"))
        new = batch.select(F.col("pickup").alias("day"), name.alias("lane"), "src", "dst").distinct()
        new.write.mode("overwrite").parquet(f"{base}/lanes/batch={number}")
        known = spark.read.schema(lanes).parquet(f"{base}/lanes").where(F.col("batch") <= number).drop("batch")
        far = known.select("day", F.col("lane").alias("other"), F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
        near = new.select("day", "lane", F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
        pair = F.concat_ws(" ", F.least("lane", "other"), F.greatest("lane", "other"))
        near.join(far, ["day", "v"]).where("lane <> other").select("day", pair.alias("lanes")).distinct().write.mode("overwrite").parquet(f"{base}/sets/batch={number}")

    stream.writeStream.foreachBatch(add).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    stored = spark.read.schema(sets).parquet(f"{base}/sets").select("day", "lanes").distinct()
    return stored.groupBy("lanes").agg(F.count("*").alias("days")).where(F.col("days") >= support)
