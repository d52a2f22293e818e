"""Structured Streaming: reporting periods as they close."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from quorate import runtime


def stream_sightings(events: DataFrame, ts: Column, site: Column, item: Column, length: str, delay: str) -> DataFrame:
    """(period, site, item) once each: late rows beyond the delay are dropped by the watermark."""
    rows = events.select(ts.cast("timestamp").alias("ts"), site.cast("string").alias("site"), item.cast("string").alias("item")).where("site is not null and item is not null").withWatermark("ts", delay)
    return rows.select(F.window("ts", length).alias("w"), "site", "item").dropDuplicates(["w", "site", "item"])


def closed_sightings(events: DataFrame, ts: Column, site: Column, item: Column, length: str, delay: str, slide: str | None = None) -> DataFrame:
    """(period, site, item), once each, when their period closes and not before; append mode. All of a period's rows
    come in one micro-batch, so a quorum protocol can run on it."""
    rows = events.select(ts.cast("timestamp").alias("ts"), site.cast("string").alias("site"), item.cast("string").alias("item")).where("site is not null and item is not null").withWatermark("ts", delay)
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return rows.groupBy(window.alias("w"), "site", "item").agg(F.count("*").alias("rows")).select(F.col("w.start").alias("period"), "site", "item")


def with_attributes(stream: DataFrame, attributes: DataFrame, key: str = "site") -> DataFrame:
    """A stream with a static table of attributes or policies; a site without any keeps its rows."""
    return stream.join(attributes, key, "left")


def dropped_late(query) -> int:
    """Rows that a query's watermark has dropped so far."""
    return sum(op["numRowsDroppedByWatermark"] for progress in query.recentProgress for op in json.loads(progress.json)["stateOperators"])


def stream_support(sightings: DataFrame, w: int) -> DataFrame:
    """(period, item, support) of each closed period; append mode."""
    counted = sightings.groupBy("w", "item").agg(F.count("*").alias("support"))
    return counted.where(F.col("support") >= w).select(F.col("w.start").alias("period"), "item", "support")


def stream_blocks(sightings: DataFrame, m: int, family: str = "xxhash") -> DataFrame:
    """(period, site, block, bits): one-hash site filters, grown in state block by block."""
    from quorate.functions.hashing import position

    pos = position(F.col("item"), 0, m, family).cast("bigint")
    rows = sightings.select("w", "site", F.bitmap_bucket_number(pos).alias("block"), F.bitmap_bit_position(pos).alias("bit"))
    return rows.groupBy("w", "site", "block").agg(F.bitmap_construct_agg("bit").alias("bits")).select(F.col("w.start").alias("period"), "site", "block", "bits")


def stream_sessions(events: DataFrame, ts: Column, item: Column, gap: str, delay: str) -> DataFrame:
    """(start, end, item, sightings): bursts of an item."""
    rows = events.select(ts.cast("timestamp").alias("ts"), item.cast("string").alias("item")).withWatermark("ts", delay)
    counted = rows.groupBy(F.session_window("ts", gap).alias("s"), "item").agg(F.count("*").alias("sightings"))
    return counted.select("s.start", "s.end", "item", "sightings")


def at_close(closed: DataFrame, checkpoint: str, protocol: Callable[[DataFrame], DataFrame], sink: str):
    """Run a batch protocol on the periods that close (see ``closed_sightings``).

    The protocol keeps the column ``period``; the sink is a folder for each period, and a micro-batch that is run again
    overwrites the folders of its own periods.
    """

    def run(batch: DataFrame, number: int) -> None:
        protocol(batch).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("period").parquet(sink)

    return closed.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(run).trigger(availableNow=True).start()


def stream_persistence(reports: DataFrame, min_periods: int) -> DataFrame:
    """(item, periods) whenever a report brings an item to ``min_periods`` or more periods.

    The periods themselves are the state, so one that is reported in several micro-batches counts once.
    """
    runtime.ship(reports.sparkSession)

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0]) if state.exists else set()
        before = len(seen)
        for f in frames:
            seen.update(int(p.value) for p in pd.to_datetime(f["period"].unique()))
        state.update((sorted(seen),))
        if len(seen) >= min_periods and len(seen) > before:
            yield pd.DataFrame({"item": [key[0]], "periods": [len(seen)]})

    return reports.groupBy("item").applyInPandasWithState(update, "item string, periods bigint", "seen array<bigint>", "update", GroupStateTimeout.NoTimeout)
