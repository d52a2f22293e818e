"""Accuracy and cost measures of a result against the exact answer."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quorate.operators import exact, filters


def flags(result, truth: DataFrame | None = None) -> DataFrame:
    """(site, item, true, reported) for every sighting."""
    truth = exact.quorum_sets(result.sightings, result.w) if truth is None else truth
    return (
        result.sightings.join(truth.withColumn("true", F.lit(True)), ["site", "item"], "left")
        .join(result.reported.withColumn("reported", F.lit(True)), ["site", "item"], "left")
        .select("site", "item", F.coalesce("true", F.lit(False)).alias("true"), F.coalesce("reported", F.lit(False)).alias("reported"))
    )


def site_error(result, truth: DataFrame | None = None) -> DataFrame:
    """(site, non_quorum, wrong, missed, error, complete); error is null where a site has no non-quorum item."""
    rows = flags(result, truth).groupBy("site").agg(
        F.count_if(~F.col("true")).alias("non_quorum"),
        F.count_if(~F.col("true") & F.col("reported")).alias("wrong"),
        F.count_if(F.col("true") & ~F.col("reported")).alias("missed"),
    )
    return rows.select("*", F.try_divide(F.col("wrong").cast("double"), F.col("non_quorum")).alias("error"), (F.col("missed") == 0).alias("complete"))


def summary(result, truth: DataFrame | None = None) -> DataFrame:
    """One row: worst and mean site error, sites left out of them, misses, reported pairs, precision."""
    truth = exact.quorum_sets(result.sightings, result.w) if truth is None else truth
    s = site_error(result, truth).join(exact.site_sizes(result.reported).withColumnRenamed("n_items", "reported"), "site", "left")
    reported = F.coalesce(F.sum("reported"), F.lit(0))
    return s.agg(
        F.max("error").alias("worst_error"),
        F.avg("error").alias("mean_error"),
        F.count_if(F.col("error").isNull()).alias("undefined_sites"),
        F.sum("missed").alias("misses"),
        F.sum("wrong").alias("wrong"),
        F.sum("non_quorum").alias("non_quorum"),
        reported.alias("reported"),
        F.when(reported > 0, 1 - F.sum("wrong") / reported).alias("precision"),
    )


def misses(result, truth: DataFrame | None = None) -> DataFrame:
    """(site, item) that should have been reported and were not; must be empty."""
    truth = exact.quorum_sets(result.sightings, result.w) if truth is None else truth
    return truth.join(result.reported, ["site", "item"], "left_anti")


def fill(rows: DataFrame, m: int, by_site: bool = True) -> DataFrame:
    """Share of ones."""
    group = rows.groupBy("site") if by_site else rows.groupBy()
    return group.agg(F.count("*").alias("ones"), (F.count("*") / F.lit(float(m))).alias("fill"))


def mean_noise(counts: DataFrame, m: int) -> DataFrame:
    """(mean_tally): average over all m positions, zeros included."""
    return counts.agg((F.sum("cnt") / F.lit(float(m))).alias("mean_tally"))


def tally_histogram(counts: DataFrame, m: int) -> DataFrame:
    """(cnt, positions), the untouched positions as cnt 0."""
    own = counts.groupBy("cnt").agg(F.count("*").alias("positions"))
    zero = counts.agg(F.lit(0).cast("bigint").alias("cnt"), (F.lit(m) - F.count("*")).cast("bigint").alias("positions"))
    return own.select(F.col("cnt").cast("bigint").alias("cnt"), "positions").unionByName(zero)


def noise_bits(result) -> DataFrame:
    """(pos): ones of the master that no quorum item set."""
    truth = exact.quorum_items(result.sightings, result.w)
    return result.master.join(filters.hashed(truth, result.plan).select("pos").distinct(), "pos", "left_anti")


def tally_vs_counting(s: DataFrame, plan) -> DataFrame:
    """(pos, tally, counting): the tally of bits never exceeds the merged counters."""
    t = filters.tally(filters.site_filters(s, plan)).withColumnRenamed("cnt", "tally")
    c = filters.merge_counting(filters.counting_filters(s, plan)).withColumnRenamed("cnt", "counting")
    return t.join(c, "pos", "full_outer").select("pos", F.coalesce("tally", F.lit(0)).alias("tally"), F.coalesce("counting", F.lit(0)).alias("counting"))


def _entropy(ones: Column, m: int) -> Column:
    from quorate.functions.expressions import binary_entropy

    return F.lit(float(m)) * binary_entropy(ones / F.lit(float(m)))


def _raw_traffic(up: DataFrame, down: DataFrame, id_bits: int) -> DataFrame:
    sent = exact.site_sizes(up).select("site", (F.col("n_items") * float(id_bits)).alias("bits_up"))
    back = exact.site_sizes(down).select("site", (F.col("n_items") * float(id_bits)).alias("bits_down"))
    return sent.join(back, "site", "left").select("site", "bits_up", F.coalesce("bits_down", F.lit(0.0)).alias("bits_down"))


def traffic(result, id_bits: int = 64) -> DataFrame:
    """(site, bits_up, bits_down) at the merger, by what the method sends.

    Raw items; whole filters, or filters at the entropy limit; counting filters up and plain filters down; a filter
    pass and then the raw survivors; nothing at all for a quorum of 1.
    """
    sites = exact.site_sizes(result.sightings).select("site")
    if result.w == 1:
        return sites.select("site", F.lit(0.0).alias("bits_up"), F.lit(0.0).alias("bits_down"))
    if result.inner is not None:
        first = traffic(result.inner, id_bits)
        second = _raw_traffic(result.inner.reported, result.reported, id_bits).withColumnsRenamed({"bits_up": "more_up", "bits_down": "more_down"})
        both = first.join(second, "site", "left")
        return both.select("site", (F.col("bits_up") + F.coalesce("more_up", F.lit(0.0))).alias("bits_up"), (F.col("bits_down") + F.coalesce("more_down", F.lit(0.0))).alias("bits_down"))
    if result.plan is None:
        return _raw_traffic(result.sightings, result.reported, id_bits)
    m = result.plan.m
    if result.method == "counting":
        return counting_bits(result.sightings, result.plan).select("site", "bits_up", F.lit(float(m)).alias("bits_down"))
    if not result.plan.compressed:
        return sites.select("site", F.lit(float(m)).alias("bits_up"), F.lit(float(m)).alias("bits_down"))
    up = result.site_filters.groupBy("site").agg(F.count("*").alias("u"))
    down = result.replies.groupBy("site").agg(F.count("*").alias("d"))
    return up.join(down, "site", "left").select("site", _entropy(F.col("u"), m).alias("bits_up"), F.coalesce(_entropy(F.col("d"), m), F.lit(0.0)).alias("bits_down"))


def filter_traffic(result) -> DataFrame:
    """(direction, most, average, bound): bits of one filter over sites, each direction apart, against the plan's bound."""
    bound = float(result.plan.z if result.plan.compressed and result.plan.z else result.plan.m)
    long = traffic(result).unpivot("site", ["bits_up", "bits_down"], "direction", "bits")
    return long.groupBy("direction").agg(F.max("bits").alias("most"), F.avg("bits").alias("average")).withColumn("bound", F.lit(bound))


def compression(result) -> DataFrame:
    """(site, fill_up, ratio_up, fill_down, ratio_down): packed bits for each filter bit, by sparsity, up and down."""
    from quorate.operators import codec

    m = float(result.plan.m)

    def side(rows: DataFrame, name: str) -> DataFrame:
        packed = codec.packed_bits(codec.pack(rows, result.plan.m, result.plan.n_max, result.plan.k))
        ones = rows.groupBy("site").agg((F.count("*") / m).alias(f"fill_{name}"))
        return ones.join(packed, "site").select("site", f"fill_{name}", (F.col("bits") / m).alias(f"ratio_{name}"), F.col("bits").alias(f"bits_{name}"))

    return side(result.site_filters, "up").join(side(result.replies, "down"), "site", "left")


def reply_excess(result) -> DataFrame:
    """(site, ones_up, ones_down) where a reply has more ones than the site's own filter; must be empty."""
    up = result.site_filters.groupBy("site").agg(F.count("*").alias("ones_up"))
    down = result.replies.groupBy("site").agg(F.count("*").alias("ones_down"))
    return up.join(down, "site", "full_outer").where("coalesce(ones_down, 0) > coalesce(ones_up, 0)")


def fills(result) -> DataFrame:
    """(kind, site, ones, fill, expected): site, master and reply filters; ``expected`` is 1 - p of a site's own size."""
    m, k = result.plan.m, result.plan.k
    sizes = exact.site_sizes(result.sightings)
    expected = 1 - F.exp(-F.lit(float(k)) * F.col("n_items") / F.lit(float(m)))
    own = fill(result.site_filters, m).join(sizes, "site").select(F.lit("site").alias("kind"), "site", "ones", "fill", expected.alias("expected"))
    back = fill(result.replies, m).select(F.lit("reply").alias("kind"), "site", "ones", "fill", F.lit(None).cast("double").alias("expected"))
    top = fill(result.master, m, by_site=False).select(F.lit("master").alias("kind"), F.lit("").alias("site"), "ones", "fill", F.lit(None).cast("double").alias("expected"))
    return own.unionByName(back).unionByName(top)


def counting_bits(s: DataFrame, plan) -> DataFrame:
    """(site, bits_up) of counting filters whose counters hold the largest value of all."""
    c = filters.counting_filters(s, plan)
    width = c.agg(F.ceil(F.log2(F.max("cnt") + 1)).alias("width"))
    return c.select("site").distinct().crossJoin(width).select("site", (F.col("width") * float(plan.m)).alias("bits_up"))


def hash_evaluations(result) -> DataFrame:
    """(site, evaluations): k for each item built and k for each item looked up; the merger makes none."""
    return exact.site_sizes(result.sightings).select("site", (F.col("n_items") * 2 * (result.plan.k if result.plan else 0)).alias("evaluations"))


def handshake_bits(a: int, size_bits: int = 64, parameters: int = 3) -> int:
    """Sizes up and parameters down; not part of the protocol's own traffic."""
    return a * size_bits * (1 + parameters)


def rounds(method: str, a: int) -> int:
    """Message rounds: one through a merger (two with a raw second pass), halving rounds between peers, none for w = 1."""
    if method == "peer":
        return max(0, (a - 1).bit_length())
    return 0 if method == "identity" else 2 if method.startswith("exact_after") else 1


def round_table(s: DataFrame, methods: list[str]) -> DataFrame:
    """(method, rounds, handshake_bits) for the sites of these sightings."""
    a = s.agg(F.count_distinct("site").cast("int").alias("a")).select("a", F.explode(F.array(*map(F.lit, methods))).alias("method"))
    peer = F.when(F.col("a") <= 1, 0).otherwise(F.length(F.bin(F.col("a") - 1)))  # as in ``rounds``
    others = F.coalesce(*(F.when(F.col("method") == m, rounds(m, 1)) for m in methods))
    return a.select("method", F.when(F.col("method") == "peer", peer).otherwise(others).alias("rounds"), (F.col("a") * handshake_bits(1)).alias("handshake_bits"))


def error_by_support(result) -> DataFrame:
    """(support, sightings, wrong): wrong reports grow with support towards the quorum."""
    sup = exact.support(result.sightings)
    return flags(result).where(~F.col("true")).join(sup, "item").groupBy("support").agg(F.count("*").alias("sightings"), F.count_if("reported").alias("wrong"))


def of(result, truth: DataFrame | None = None) -> DataFrame:
    """(method, site, non_quorum, wrong, missed, error, bits_up, bits_down)."""
    return site_error(result, truth).join(traffic(result), "site").select(F.lit(result.method).alias("method"), "site", "non_quorum", "wrong", "missed", "error", "bits_up", "bits_down")
