"""Visit logs as streams: windows, sessions, dwell by keyed state, and micro-batches into profiles."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream; its times become instants, since a watermark needs them."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def daily(events: DataFrame, late: str = "1 hour", window: str = "1 day", slide: str | None = None) -> DataFrame:
    """Looks a type and window; rows later than the watermark are dropped."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


DWELL = "user_id long, event_id long, dwell_s double, marked boolean"


def dwell(events: DataFrame, mark: str = "purchase", late: str = "1 hour") -> DataFrame:
    """Each look of a user with its length, told when the next look of that user comes: the last look is the state."""

    def run(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get if state.exists else None
        # parts come in no order, so that a user's looks of one micro-batch are sorted together; the trigger bounds them
        rows = []
        for r in pd.concat(parts).sort_values(["ts", "event_id"]).itertuples():
            at = r.ts.timestamp()
            if last is not None:
                rows.append((key[0], last[0], at - last[1], last[2]))
            last = (int(r.event_id), float(at), r.event_type == mark)
        yield pd.DataFrame(rows, columns=["user_id", "event_id", "dwell_s", "marked"])
        if last is not None:
            state.update(last)

    small = events.withWatermark("ts", late).select("user_id", "event_id", "ts", "event_type")
    return small.groupBy("user_id").applyInPandasWithState(run, DWELL, "event_id long, at double, marked boolean", "append", GroupStateTimeout.NoTimeout)


def absorb(stream: DataFrame, take: Callable[[DataFrame, int], None], checkpoint: str):  # type: ignore[no-untyped-def]
    """Micro-batches of visits to ``take(batch, batch_id)``. A batch may come again after a restart: write by its id."""
    return stream.writeStream.foreachBatch(take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def first_looks(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Without repeated deliveries of an event within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def as_of(visits: DataFrame, versions: DataFrame) -> DataFrame:
    """The model version in force at each visit: ``visits(user_id, ts, ...)`` and ``versions(user_id, ts, version)`` in one sort a user, where
    a version counts from its own instant."""
    from pyspark.sql import Window

    both = visits.withColumns({"_v": F.lit(None).cast("long"), "_kind": F.lit(1)}).unionByName(versions.select("user_id", "ts", F.col("version").cast("long").alias("_v"), F.lit(0).alias("_kind")), allowMissingColumns=True)
    w = Window.partitionBy("user_id").orderBy("ts", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("version", F.last("_v", ignorenulls=True).over(w)).where("_kind = 1").drop("_v", "_kind")
