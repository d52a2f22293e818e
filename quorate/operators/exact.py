"""Exact answers: supports and quorum sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def support(s: DataFrame) -> DataFrame:
    """(item, support): how many sites saw each item. Sightings are distinct, so this is a plain count."""
    return s.groupBy("item").agg(F.count("*").alias("support"))


def quorum_items(s: DataFrame, w: int) -> DataFrame:
    """(item) held by at least w sites."""
    return support(s).where(F.col("support") >= w).select("item")


def quorum_sets(s: DataFrame, w: int) -> DataFrame:
    """(site, item): each site's own items that at least w sites hold.

    A count and a semi join: the count is reduced before its shuffle, so an item seen everywhere is no hot key.
    """
    return s if w <= 1 else s.join(quorum_items(s, w), "item", "left_semi").select("site", "item")


def site_sizes(s: DataFrame) -> DataFrame:
    return s.groupBy("site").agg(F.count("*").alias("n_items"))


def support_histogram(s: DataFrame) -> DataFrame:
    return support(s).groupBy("support").agg(F.count("*").alias("items"))


def site_overlap(s: DataFrame, w: int) -> DataFrame:
    """(site, other, shared): how many quorum items each pair of sites has in common.

    Items carry at most as many sites as there are, so the pairs of an item are bounded by the number of sites.
    """
    own = quorum_sets(s, w)
    other = own.select("item", F.col("site").alias("other"))
    return own.join(other, "item").where("site < other").groupBy("site", "other").agg(F.count("*").alias("shared"))


def sites_of(s: DataFrame, w: int) -> DataFrame:
    """(item, support, sites) of the quorum items: which sites explain a report."""
    return s.groupBy("item").agg(F.count("*").alias("support"), F.sort_array(F.collect_set("site")).alias("sites")).where(F.col("support") >= w)
