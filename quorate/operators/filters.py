"""Site filters, tallies, master and reply filters, and lookups, as relations of bit positions.

Three layouts of a filter: ``positions`` rows (site, pos), which never materialise zeros and so suit any m; ``blocks``
of 32768 bits; ``packed`` gap-coded blocks (see codec). Positions count from 1, as Spark's bitmap functions do.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate.functions.hashing import position, positions
from quorate.plans.params import FilterPlan

BLOCK_BITS = 32_768


def hashed(rows: DataFrame, plan: FilterPlan) -> DataFrame:
    """rows with one row for each hash function's ``pos``; with k = 1 no row is multiplied."""
    if plan.k == 1:
        return rows.withColumn("pos", position(F.col("item"), 0, plan.m, plan.family, plan.seed).cast("bigint"))
    return rows.withColumn("pos", F.explode(positions(F.col("item"), plan.k, plan.m, plan.family, plan.seed)))


def site_filters(s: DataFrame, plan: FilterPlan) -> DataFrame:
    """(site, pos): the set bits of every site's filter."""
    return hashed(s, plan).select("site", "pos").distinct()


def counting_filters(s: DataFrame, plan: FilterPlan) -> DataFrame:
    """(site, pos, cnt): counters in place of bits."""
    return hashed(s, plan).groupBy("site", "pos").agg(F.count("*").cast("int").alias("cnt"))


def merge_counting(filters: DataFrame) -> DataFrame:
    """(pos, cnt): position-wise sum."""
    return filters.groupBy("pos").agg(F.sum("cnt").alias("cnt"))


def tally(filters: DataFrame) -> DataFrame:
    """(pos, cnt): how many sites have each bit."""
    return filters.groupBy("pos").agg(F.count("*").alias("cnt"))


def master(counts: DataFrame, w: int) -> DataFrame:
    """(pos): bits that at least w sites have."""
    return counts.where(F.col("cnt") >= w).select("pos")


def replies(filters: DataFrame, top: DataFrame) -> DataFrame:
    """(site, pos): the master filter cut down to each site's own bits."""
    return filters.join(top, "pos", "left_semi").select("site", "pos")


def probe(items: DataFrame, bits: DataFrame, plan: FilterPlan) -> DataFrame:
    """(item, found) for distinct items: whether all of an item's positions are in ``bits`` (pos)."""
    spots = hashed(items.select("item").distinct(), plan).distinct()
    marked = spots.join(bits.select("pos", F.lit(True).alias("hit")), "pos", "left")
    return marked.groupBy("item").agg(F.bool_and(F.coalesce("hit", F.lit(False))).alias("found"))


def lookup(s: DataFrame, top: DataFrame, plan: FilterPlan) -> DataFrame:
    """(site, item) reported with the master filter.

    A site's own items have all their bits in its own filter, so master and reply filters give them the same answer;
    each distinct item is therefore probed once instead of once for each site.
    """
    if plan.k == 1:
        return hashed(s, plan).join(top, "pos", "left_semi").select("site", "item")
    spots = hashed(s.select("item").distinct(), plan)
    marked = spots.join(top.select("pos", F.lit(1).alias("hit")), "pos", "left")
    good = marked.groupBy("item").agg((F.count("*") == F.count("hit")).alias("all")).where("all").select("item")
    return s.join(good, "item", "left_semi").select("site", "item")


def lookup_by_site(s: DataFrame, own_replies: DataFrame, plan: FilterPlan) -> DataFrame:
    """(site, item) reported with each site's reply filter: the protocol's own last step."""
    spots = hashed(s, plan).distinct()
    if plan.k == 1:
        return spots.join(own_replies, ["site", "pos"], "left_semi").select("site", "item")
    marked = spots.join(own_replies.withColumn("hit", F.lit(1)), ["site", "pos"], "left")
    return marked.groupBy("site", "item").agg(F.bool_and(F.col("hit").isNotNull()).alias("all")).where("all").select("site", "item")


def to_blocks(filters: DataFrame) -> DataFrame:
    """(site, block, bits) bitmaps of the set bits."""
    at = F.col("pos")
    return filters.groupBy("site", F.expr("bitmap_bucket_number(pos)").alias("block")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))


def from_blocks(blocks: DataFrame) -> DataFrame:
    """(site, pos) of the ones in bitmaps."""
    byte = F.conv(F.hex(F.substring("bits", F.col("byte") + 1, F.lit(1))), 16, 10).cast("int")
    rows = blocks.select("site", "block", "bits", F.explode(F.sequence(F.lit(0), F.length("bits") - 1)).alias("byte")).select("site", "block", "byte", byte.alias("v")).where("v > 0")
    ones = rows.select("site", "block", "byte", "v", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("bit")).where("(shiftright(v, bit) & 1) = 1")
    return ones.select("site", ((F.col("block") - 1) * BLOCK_BITS + F.col("byte") * 8 + F.col("bit") + 1).cast("bigint").alias("pos"))


def unanimous_blocks(blocks: DataFrame, a: int) -> DataFrame:
    """(block, bits): bitwise AND over all sites; a block that some site lacks is all zeros there and drops out."""
    return blocks.groupBy("block").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n")).where(F.col("n") == a).select("block", "bits")
