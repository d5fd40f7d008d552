"""Compressing streams: a plan is frozen on a sample, then every micro-batch becomes pages by it."""

from __future__ import annotations

import json
from contextlib import contextmanager
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planpress.plans.execute import PART_SHIFT, CompressedTable, execute
from planpress.plans.knowledge import facts_from_data
from planpress.plans.families import value_operators
from planpress.plans.plan import CompressionPlan, Operator, parse_plan
from planpress.session import scratch, stage

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@dataclass(frozen=True)
class FrozenPlan:
    """A plan fitted once; values outside its estimates become patches, and their share tells when to fit anew."""

    plan: CompressionPlan
    schema: T.StructType

    @staticmethod
    def fit(sample: DataFrame, column_lz: bool = True) -> FrozenPlan:
        facts = facts_from_data(sample)
        ops = [op for c in sample.columns for op in value_operators(facts, c)]
        if column_lz:
            ops += [Operator.of("lz77", c) for c in sample.columns]
        return FrozenPlan(CompressionPlan(tuple(ops)), sample.schema)

    def compress(self, batch: DataFrame, order: tuple[str, ...] | None) -> CompressedTable:
        return execute(self.plan, batch, order)

    def table(self, pages: DataFrame) -> CompressedTable:
        return CompressedTable(pages, self.plan, self.schema)

    def to_json(self) -> str:
        return json.dumps({"plan": self.plan.render(), "schema": self.schema.jsonValue()})

    @staticmethod
    def from_json(text: str) -> FrozenPlan:
        raw = json.loads(text)
        return FrozenPlan(parse_plan(raw["plan"]), T.StructType.fromJson(raw["schema"]))


def read_events(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    """Events as a stream; ts becomes a timestamp, as watermarks need one."""
    name, parent = "events.parquet", folder
    source = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).option("pathGlobFilter", f"{name}*").parquet(parent)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def arrivals(spark: SparkSession, folder: str, files: int = 4, minutes: int = 30, late: int = 0) -> DataFrame:
    """Events as a stream of several files, one for each micro-batch, as they arrive: up to `minutes` out of order.

    With `late`, a last file brings the events of the first days again, so many days' worth, long after their time.
    """
    out = scratch(spark, "arrivals")
    ev = spark.read.parquet(f"{folder}/events.parquet")
    ends = ev.agg(F.min("ts").alias("low"), F.max("ts").alias("high")).first()
    span = (ends.high - ends.low) / files
    jitter = F.pmod(F.xxhash64("event_id"), F.lit(minutes * 60)).cast("int")
    arrived = ev.withColumn("arrived", F.col("ts") + F.make_dt_interval(secs=jitter))
    for k in range(files):
        low, high = ends.low + k * span, ends.low + (k + 1) * span
        part = arrived if k == 0 else arrived.where(F.col("arrived") >= F.lit(low))
        part = part if k == files - 1 else part.where(F.col("arrived") < F.lit(high))
        part.drop("arrived").coalesce(1).write.mode("append").parquet(out)
    if late:
        old = ev.where(F.col("ts") < F.lit(ends.low) + F.make_dt_interval(days=F.lit(late)))
        old.withColumn("event_id", F.col("event_id") + F.lit(10**12)).coalesce(1).write.mode("append").parquet(out)
    source = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(out)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


@contextmanager
def _state_on_disk(spark: SparkSession):
    """Streams that start inside keep their state in RocksDB, in bounded memory: in complete mode no watermark empties it."""
    prefix = "spark.sql.streaming.stateStore."
    wanted = {
        f"{prefix}providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
        f"{prefix}rocksdb.boundedMemoryUsage": "true",
        f"{prefix}rocksdb.maxMemoryUsageMB": "200",
    }
    before = {key: spark.conf.get(key, None) for key in wanted}
    for key, value in wanted.items():
        spark.conf.set(key, value)
    try:
        yield
    finally:
        for key, value in before.items():
            spark.conf.unset(key) if value is None else spark.conf.set(key, value)


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All that is there now, through files, and back as a table; nothing comes to the driver.

    In complete mode a batch replaces what the one before wrote, and so does a batch that runs again.
    """
    spark = stream.sparkSession
    check, out = scratch(spark, f"{name}_check"), scratch(spark, name)
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(out)

    spark.createDataFrame([], stream.schema).write.parquet(out)
    with _state_on_disk(spark):
        stream.writeStream.foreachBatch(write).option("checkpointLocation", check).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


#: A page's part holds the task below this bit, the number of the micro-batch above.
BATCH_SHIFT = 16


def _numbered(pages: DataFrame, number: int) -> DataFrame:
    """Pages of a micro-batch under numbers that no other batch has, in the order of the batches."""
    task = F.shiftright("page_id", PART_SHIFT)
    fits = F.assert_true(task < (1 << BATCH_SHIFT), F.lit("too many tasks in a micro-batch"))
    return pages.withColumn("page_id", F.coalesce(fits.cast("long"), F.col("page_id") + F.lit(number << (BATCH_SHIFT + PART_SHIFT))))


def compress_stream(stream: DataFrame, frozen: FrozenPlan, order: tuple[str, ...], name: str = "frames") -> CompressedTable:
    """Pages of each micro-batch under its number: a batch that runs again replaces its own pages."""
    spark, out = stream.sparkSession, scratch(stream.sparkSession, name)

    def write(batch: DataFrame, number: int) -> None:
        _numbered(frozen.compress(batch, order).pages, number).write.mode("overwrite").parquet(f"{out}/batch_id={number}")

    check = scratch(spark, f"{name}_check")
    stream.writeStream.foreachBatch(write).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return frozen.table(spark.read.parquet(out).drop("batch_id"))


def compress_drifting(stream: DataFrame, frozen: FrozenPlan, order: tuple[str, ...], limit: float = 1.5, name: str = "drift") -> list[tuple[int, CompressedTable]]:
    """Pages of a stream whose values may leave the plan's estimates: (first batch, table) for each plan in turn.

    The drift of a batch is its bytes a row over those of the batch that the plan was fitted for or first met. Beyond
    `limit` the plan is fitted anew, on that batch, and holds from there on; the plan of a batch is written beside its
    pages, so a batch that runs again finds the plan that it had.
    """
    spark, out = stream.sparkSession, scratch(stream.sparkSession, name)
    plans, base = {0: frozen}, {}

    def bytes_a_row(table: CompressedTable) -> float:
        row = table.stats().first()
        return row.compressed_bytes / max(1, row.n_rows)

    def write(batch: DataFrame, number: int) -> None:
        held = stage(batch, f"{name}_batch")
        first = max(k for k in plans if k <= number)
        done = stage_pages(plans[first].compress(held, order))
        now = bytes_a_row(done)
        if now > limit * base.setdefault(first, now):
            plans[number] = FrozenPlan.fit(held)
            done = stage_pages(plans[number].compress(held, order))
            base[number], first = bytes_a_row(done), number
        _numbered(done.pages, number).write.mode("overwrite").parquet(f"{out}/plan_of={first}/batch_id={number}")

    def stage_pages(table: CompressedTable) -> CompressedTable:
        return CompressedTable(stage(table.pages, f"{name}_pages"), table.plan, table.schema)

    check = scratch(spark, f"{name}_check")
    stream.writeStream.foreachBatch(write).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return [(k, plan.table(spark.read.parquet(f"{out}/plan_of={k}").drop("batch_id"))) for k, plan in sorted(plans.items())]


def tumbling(stream: DataFrame) -> DataFrame:
    """Events and bytes in for each day."""
    size = F.octet_length("props") + F.octet_length("event_type")
    day = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"))
    return day.agg(F.count(F.lit(1)).alias("n"), F.sum(size).alias("bytes_in")).select(
        F.col("window.start").cast("timestamp_ntz").alias("day"), "n", "bytes_in"
    )


def sliding(stream: DataFrame) -> DataFrame:
    span = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "6 hours"), "event_type")
    return span.agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sessions(stream: DataFrame) -> DataFrame:
    """Stretches of a user's events without a break of thirty minutes: natural pages of a user."""
    span = stream.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id")
    return span.agg(F.count(F.lit(1)).alias("n")).select(
        F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "n"
    )


def deduplicated(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


DELTAS = "user_id long, event_id long, delta_us long"
#: Days after which a silent user's state is dropped; the next event then starts anew.
FORGET_DAYS = 30


def user_deltas(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Microseconds since the same user's event before, in event time.

    Events wait in the state until the watermark has passed them and leave it in order, whatever micro-batch they came
    in; later than the watermark they are late data and dropped by the engine. A user's state is the last event and those
    of one delay, and goes when the user has been silent for FORGET_DAYS.
    """

    def step(key, frames, state):
        last, held = (state.get[0], list(zip(state.get[1], state.get[2], strict=True))) if state.exists else (None, [])
        mark = state.getCurrentWatermarkMs()
        for frame in frames:
            held += zip(frame["us"].tolist(), frame["event_id"].tolist(), strict=True)
        held.sort()
        ready = [x for x in held if x[0] < mark * 1000]
        held, out = held[len(ready) :], []
        for us, event_id in ready:
            out.append((key[0], event_id, 0 if last is None else us - last))
            last = us
        if held or last // 1000 + FORGET_DAYS * 86_400_000 > mark:
            state.update((last, [us for us, _ in held], [event_id for _, event_id in held]))
            state.setTimeoutTimestamp(max(mark + 1, held[0][0] // 1000 if held else last // 1000 + FORGET_DAYS * 86_400_000))
        else:
            state.remove()
        yield pd.DataFrame(out, columns=["user_id", "event_id", "delta_us"]).astype("int64")

    plain = stream.withWatermark("ts", delay).select("user_id", "event_id", "ts", F.unix_micros("ts").alias("us"))
    state = "last long, waiting_us array<long>, waiting_ids array<long>"
    return plain.groupBy("user_id").applyInPandasWithState(step, DELTAS, state, "append", "EventTimeTimeout")


def enriched(stream: DataFrame, table: DataFrame) -> DataFrame:
    """A stream with a frozen dictionary's codes."""
    return stream.join(F.broadcast(table), "event_type").select("event_id", "event_type", "code")


def views_before_purchases(views: DataFrame, purchases: DataFrame, hours: int = 1) -> DataFrame:
    """Pairs of a user's view and a purchase at most some hours later."""
    v = views.where("event_type = 'view'").withWatermark("ts", "2 hours").select(F.col("user_id").alias("vu"), F.col("ts").alias("vt"), F.col("event_id").alias("view_id"))
    p = purchases.where("event_type = 'purchase'").withWatermark("ts", "2 hours").select(F.col("user_id").alias("pu"), F.col("ts").alias("pt"), F.col("event_id").alias("purchase_id"))
    near = (F.col("vu") == F.col("pu")) & (F.col("pt") >= F.col("vt")) & (F.col("pt") <= F.col("vt") + F.expr(f"INTERVAL {hours} HOURS"))
    return v.join(p, near).select("view_id", "purchase_id")
