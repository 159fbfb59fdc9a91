"""Baskets from event streams, samples over unbounded streams, and mining each batch."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from votemine.schemas import EVENTS
from votemine.session import ensure_checkpoint_dir


def read_events(spark: SparkSession, path: str, schema: str = EVENTS, files_per_trigger: int | None = None) -> DataFrame:
    """A stream over Parquet files as they come."""
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


def tumbling_baskets(events: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    """The set of event types per user and window."""
    grouped = events.withWatermark("ts", late).groupBy(F.window("ts", width), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return grouped.select(F.col("window.start").alias("start"), "user_id", "items")


def sliding_baskets(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 day") -> DataFrame:
    grouped = events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return grouped.select(F.col("window.start").alias("start"), "user_id", "items")


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    grouped = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"), F.count("*").alias("events"))
    return grouped.select(F.col("session.start").alias("start"), F.col("session.end").alias("stop"), "user_id", "items", "events")


def distinct_events(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, with state bounded by the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_tags(events: DataFrame, tags: DataFrame) -> DataFrame:
    """Stream-static join: add the tag of each event type."""
    return events.join(tags, "event_type", "left")


def reservoirs(events: DataFrame, n_samples: int, rows: int, seed: int = 1, shards: int = 16) -> DataFrame:
    """shard, seen, slots: for each shard of the events, N x `rows` slots uniform with replacement over what came so far.

    Events are dealt to shards by event_id, so no sample is one task's work and no event is copied. A batch of b events after t
    replaces each slot with chance b / (t + b) by one of them. Emits the shards that changed, in update mode; merged_reservoirs
    makes samples of the latest rows.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen, slots = state.get if state.exists else (0, [""] * (n_samples * rows))
        slots = np.array(slots, dtype=object)
        for batch in batches:
            items = batch.sort_values("event_id")["event_type"].to_numpy(dtype=object)
            rng = np.random.default_rng([seed, int(key[0]), seen])
            fresh = np.flatnonzero(rng.random(len(slots)) < len(items) / (seen + len(items)))
            slots[fresh] = items[rng.integers(0, len(items), len(fresh))]
            seen += len(items)
        state.update((seen, slots.tolist()))
        yield pd.DataFrame({"shard": [key[0]], "seen": [seen], "slots": [slots.tolist()]})

    dealt = events.withColumn("shard", F.pmod(F.xxhash64("event_id"), F.lit(shards)).cast("int"))
    return dealt.groupBy("shard").applyInPandasWithState(step, "shard int, seen long, slots array<string>", "seen long, slots array<string>", "update", "NoTimeout")


def merged_reservoirs(shards: DataFrame, rows: int, seed: int = 1) -> DataFrame:
    """sample_id, seen, slots: every slot is taken from one shard's, with a chance of the events it has seen."""
    latest = shards.groupBy("shard").agg(F.max_by("slots", "seen").alias("slots"), F.max("seen").alias("seen"))
    one = latest.select("shard", "seen", F.posexplode("slots").alias("place", "item"))
    u = (F.pmod(F.xxhash64(F.lit(seed), "shard", "place"), F.lit(1 << 52)) + 0.5) / F.lit(float(1 << 52))
    slot = one.withColumn("wait", -F.log(u) / F.col("seen")).groupBy("place").agg(F.min_by("item", "wait").alias("item"), F.sum("seen").alias("seen"))
    placed = slot.withColumn("sample_id", F.floor(F.col("place") / F.lit(rows)).cast("int"))
    return placed.groupBy("sample_id").agg(F.max("seen").alias("seen"), F.transform(F.array_sort(F.collect_list(F.struct("place", "item"))), lambda x: x["item"]).alias("slots"))


def run_available(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Run a stream over what there is and give back what it wrote, from the shared folder.

    Append keeps every batch's rows, complete the last batch's, update the last row of each key column set by the caller.
    """
    spark = stream.sparkSession
    ensure_checkpoint_dir(spark)
    home = f"{spark.sparkContext.getCheckpointDir().rstrip('/')}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        if each is not None:
            each(batch, number)
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{home}/out/{number:06d}" if mode != "complete" else f"{home}/out/last")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{home}/state").foreachBatch(keep).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("_batch", T.IntegerType())])).parquet(f"{home}/out/*")


def mine_batches(events: DataFrame, mine: Callable[[DataFrame], DataFrame], store: Callable[[DataFrame, int], None]) -> DataFrame:
    """Mine the baskets of every batch: `mine` gets transactions (tid, items), `store` the answer and the batch number."""

    def each(batch: DataFrame, number: int) -> None:
        store(mine(batch.select(F.xxhash64("start", "user_id").alias("tid"), "items")), number)

    return run_available(tumbling_baskets(events), "complete", each)


def late_rows(query) -> int:
    """Rows dropped behind the watermark, from a finished query's progress."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p.get("stateOperators", []))
