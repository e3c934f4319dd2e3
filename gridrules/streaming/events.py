"""Structured Streaming over events: growing baskets, sessions, gated releases."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

from gridrules.operators.gates import gate_answered_only
from gridrules.operators.miner import Config, Miner, solution_at
from gridrules.operators.rules import Thresholds
from gridrules.runtime import is_folder, shared_dir, workers_import
from gridrules.sources.baskets import load, user_day


def stream_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream; ``ts`` becomes a timestamp with a zone, which a watermark needs."""
    schema: StructType = load(spark, sf_dir, "events").schema
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    # A stream reads a folder: the table's own, or the one that holds its single file.
    if is_folder(spark, f"{sf_dir}/events.parquet"):
        rows = reader.parquet(f"{sf_dir}/events.parquet")
    else:
        rows = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def userday_support(events: DataFrame, late: str = "2 days") -> DataFrame:
    """(day, event_type, user_id): each user of a type and day once, as soon as it is seen; repeated events don't count.

    The state is a row for each (day, type, user) within the watermark, dealt by all three, so no type's users lie in one row;
    ``support_of`` counts what has come out.
    """
    days = events.withWatermark("ts", late).select(F.date_trunc("day", "ts").alias("day"), "event_type", "user_id", "ts")
    seen = days.dropDuplicatesWithinWatermark(["day", "event_type", "user_id"])
    return seen.select(F.to_date("day").alias("day"), "event_type", "user_id")


def support_of(seen: DataFrame) -> DataFrame:
    """(day, event_type, support) of what ``userday_support`` has written; a user that came again after its state went counts once."""
    return seen.select("day", "event_type", "user_id").distinct().groupBy("day", "event_type").agg(F.count("*").alias("support"))


def sliding_counts(events: DataFrame, late: str | None = "2 days") -> DataFrame:
    """(begin, event_type, events) over the last 7 days, a day apart."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.window("ts", "7 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("events")).select(F.col("w.start").alias("begin"), "event_type", "events")


def with_catalogue(events: DataFrame, known: DataFrame, key: str) -> DataFrame:
    """Events with what a table knows of their ``key``; the table is read with each micro-batch, and broadcast if its size allows."""
    return events.join(known, key)


def session_baskets(events: DataFrame, gap: str = "6 hours", late: str | None = None) -> DataFrame:
    """(user_id, begin, items): the event types of a user's session."""
    rows = events.withWatermark("ts", late) if late else events
    made = rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return made.select("user_id", F.col("w.start").alias("begin"), "items")


def interval_pairs(views: DataFrame, purchases: DataFrame, within: str = "1 hour", late: str = "2 days") -> DataFrame:
    """Purchases with the views of the same user in the time before; a stream-stream join bounded on both sides."""
    a = views.select(F.col("user_id"), F.col("ts").alias("viewed")).withWatermark("viewed", late)
    b = purchases.select(F.col("user_id").alias("buyer"), F.col("ts").alias("bought")).withWatermark("bought", late)
    return a.join(b, F.expr(f"user_id = buyer AND viewed <= bought AND viewed >= bought - interval {within}")).select("user_id", "viewed", "bought")


RELEASE = "event_type string, day string, users long, events long"
NEW = "event_type string, day string, new long, events long"


def first_seen(events: DataFrame) -> DataFrame:
    """NEW rows: for each type and day of a micro-batch the users never seen before and the events.

    The state is one flag for each (type, user), dealt by both, so a common type is spread like any other.
    """
    workers_import(events.sparkSession)
    rows = events.select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"), "user_id")

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        frame = pd.concat(list(batches), ignore_index=True)
        by_day = frame.groupby("day").size().sort_index()
        new = [0] * len(by_day)
        if not state.exists and len(new):
            new[0] = 1
            state.update((True,))
        yield pd.DataFrame({"event_type": key[0], "day": by_day.index, "new": new, "events": by_day.to_numpy()})

    return rows.groupBy("event_type", "user_id").applyInPandasWithState(update, NEW, "seen boolean", "append", GroupStateTimeout.NoTimeout)


def gated_release(seen: DataFrame, k: int) -> DataFrame:
    """RELEASE: per event type, running totals of users and events, published only once both have grown by k.

    ``seen`` is what ``first_seen`` has written; its sums by type and day are small, and the gate's fold goes over these.
    """
    days = seen.groupBy("event_type", "day").agg(F.sum("new").alias("new"), F.sum("events").alias("events"))
    order = Window.partitionBy("event_type").orderBy("day").rowsBetween(Window.unboundedPreceding, 0)
    known = days.select(F.col("event_type").alias("tracker"), "day", F.unix_date(F.to_date("day")).alias("t"), F.sum("new").over(order).alias("resources"), F.sum("events").over(order).alias("votes"))
    shown = gate_answered_only(known, k).where("answered")
    return shown.select(F.col("tracker").alias("event_type"), F.date_format(F.date_from_unix_date(F.col("t").cast("int")), "yyyy-MM-dd").alias("day"), F.col("resources").alias("users"), F.col("votes").alias("events"))


def stream_mined(events: DataFrame, edges: DataFrame, resources: int, thresholds: Thresholds) -> DataFrame:
    """(run, resource, rule_id) that a plain miner accepts after all micro-batches of a stream.

    Every micro-batch brings transactions to the resources of its users, in a slot of its own, and an epoch of steps is run on
    them; when the stream is at its end the miner goes on until nothing changes.
    """
    spark = events.sparkSession
    everyone = spark.range(resources).withColumnRenamed("id", "resource")
    miner = Miner(edges, everyone, Config(thresholds))
    rows = events.select((F.col("user_id") % resources).alias("resource"), user_day().alias("tid"), F.concat(F.lit("e:"), "event_type").alias("item"))

    def batch(part: DataFrame, number: int) -> None:
        sets = part.groupBy("resource", "tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
        miner.arrive(sets.withColumn("slot", F.lit(miner.reader.total)))
        miner.epoch()
        miner.grow()

    base = f"{shared_dir(spark)}/stream-mined-{id(events)}"
    rows.writeStream.option("checkpointLocation", base).foreachBatch(batch).trigger(availableNow=True).start().awaitTermination()
    while miner.step < miner.config.most_steps:
        miner.epoch()
        if miner.settled(miner.grow()):
            break
    return solution_at(miner.history[-1])


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now and returns what it wrote, from files in the shared folder."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{name}-{id(stream)}"

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").foreachBatch(lambda b, n: write(b.drop("batch"), n)).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema.add("batch", "integer")).parquet(f"{base}/out")
