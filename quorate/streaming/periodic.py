"""Reporting periods over a batch table, and what repeats over periods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quorate.functions.hashing import position
from quorate.plans.params import sparse_from_error


def sightings_by_period(df: DataFrame, ts: Column, site: Column, item: Column, length: str, slide: str | None = None) -> DataFrame:
    """(period, site, item), distinct; ``period`` is the window's start. With ``slide`` the windows overlap."""
    window = F.window(ts.cast("timestamp"), length, slide) if slide else F.window(ts.cast("timestamp"), length)
    rows = df.select(window.alias("w"), site.cast("string").alias("site"), item.cast("string").alias("item"))
    return rows.select(F.col("w.start").alias("period"), "site", "item").where("site is not null and item is not null").distinct()


def exact_by_period(s: DataFrame, w: int) -> DataFrame:
    """(period, item, support) of the quorum items of each period."""
    return s.groupBy("period", "item").agg(F.count("*").alias("support")).where(F.col("support") >= w)


def sparse_by_period(s: DataFrame, w: int, a: int, error: float, family: str = "xxhash") -> DataFrame:
    """(period, site, item) reported by one-hash filters whose size follows each period's largest site."""
    sizes = s.groupBy("period", "site").agg(F.count("*").alias("n")).groupBy("period").agg(F.max("n").alias("n"))
    per_item = sparse_from_error(error, 1_000_000, a - w + 1)[0] / 1_000_000
    spots = s.join(F.broadcast(sizes), "period").withColumn("m", F.ceil(F.col("n") * per_item).cast("bigint"))
    spots = spots.withColumn("pos", F.pmod(position(F.col("item"), 0, 1 << 62, family) - 1, F.col("m")))
    master = spots.select("period", "site", "pos").distinct().groupBy("period", "pos").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= w)
    return spots.join(master, ["period", "pos"], "left_semi").select("period", "site", "item")


def filters_by_period(s: DataFrame, w: int, a: int, k: int, bits_per_item: float, family: str = "xxhash") -> DataFrame:
    """(period, site, item) reported by plain filters of k hash functions, sized by each period's largest site.

    With w = a this is the all-sites method; k is the textbook number or the tuned one.
    """
    sizes = s.groupBy("period", "site").agg(F.count("*").alias("n")).groupBy("period").agg(F.floor(F.max("n") * bits_per_item).cast("bigint").alias("m"))
    spots = s.join(F.broadcast(sizes), "period")  # a row for each period
    spots = spots.withColumn("pos", F.explode(F.array(*(F.pmod(position(F.col("item"), i, 1 << 62, family) - 1, F.col("m")) for i in range(k)))))
    tally = spots.select("period", "site", "pos").distinct().groupBy("period", "pos").agg(F.count("*").alias("cnt"))
    low = spots.select("period", "item", "pos").distinct().join(tally, ["period", "pos"]).groupBy("period", "item").agg(F.min("cnt").alias("low"))
    return s.join(low.where(F.col("low") >= w), ["period", "item"], "left_semi").select("period", "site", "item")


def persistence(results: DataFrame, period_seconds: int, min_periods: int) -> DataFrame:
    """(item, periods, longest_run, first_period) of items reported in at least ``min_periods`` periods.

    Consecutive periods form islands: the period's number less its rank is constant within one.
    """
    own = results.select("item", "period").distinct().withColumn("number", F.floor(F.unix_timestamp("period") / period_seconds))
    ranked = own.withColumn("island", F.col("number") - F.row_number().over(Window.partitionBy("item").orderBy("number")))
    runs = ranked.groupBy("item", "island").agg(F.count("*").alias("run"), F.min("period").alias("start"))
    return runs.groupBy("item").agg(F.sum("run").alias("periods"), F.max("run").alias("longest_run"), F.min("start").alias("first_period")).where(F.col("periods") >= min_periods)


def moving_support(s: DataFrame, periods: int, period_seconds: int) -> DataFrame:
    """(item, period, support, moving): support and its sum over the last so many periods."""
    own = s.groupBy("item", "period").agg(F.count("*").alias("support"))
    frame = Window.partitionBy("item").orderBy(F.unix_timestamp("period")).rangeBetween(-(periods - 1) * period_seconds, 0)
    return own.withColumn("moving", F.sum("support").over(frame))


def growth(results: DataFrame) -> DataFrame:
    """(period, items, fresh): reported items of each period and how many appear for the first time."""
    own = results.select("item", "period").distinct()
    first = own.groupBy("item").agg(F.min("period").alias("period")).groupBy("period").agg(F.count("*").alias("fresh"))
    return own.groupBy("period").agg(F.count("*").alias("items")).join(first, "period", "left").select("period", "items", F.coalesce("fresh", F.lit(0)).alias("fresh"))
