"""The experiment workloads: sweeps over quorum, budget, cap and number of sites. Each returns one table of measures."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quorate import runtime
from quorate.functions.expressions import binary_entropy
from quorate.functions.expressions import worst_error as bound
from quorate.functions.hashing import drawn, position
from quorate.operators import exact, filters, measures, protocol
from quorate.operators.passages import WORD_BITS, counted, held_by, numbered
from quorate.operators.protocol import Result
from quorate.plans.params import FilterPlan, make_plan


@dataclass(frozen=True)
class Run:
    """One point of an experiment: a method and its goal at a quorum, for one draw of the hash functions."""

    method: str
    w: int
    goal: str  # bits_per_item or error
    value: float
    seed: int = 0

    def plan(self, a: int, n_max: int, family: str, **more) -> FilterPlan:
        return make_plan(self.method, a, n_max, self.w, family=family, seed=self.seed, **{self.goal: self.value}, **more)


def _grid(methods: Iterable[str], ws: Iterable[int], goal: str, values: Iterable[float], seeds: Iterable[int]) -> list[Run]:
    return [Run(m, w, goal, float(v), s) for m in methods for w in ws for v in values for s in seeds]


def sweep(s: DataFrame, runs: list[Run], family: str = "xxhash", k_rule: str | None = None, known: protocol.SiteSizes | None = None, in_steps: bool = False) -> DataFrame:
    """(method, w, goal, value, seed, m, k, error_bound, mean_error, worst_error, misses, bits_up, bits_down): all runs in one plan.

    Runs that share m, k and seed share filters. For each distinct item and filter the least tally over the item's
    positions decides every quorum at once, so what grows with the data is one pass a filter; the quorums meet only
    histograms of at most (number of sites)^3 rows. Sightings are read twice: pass a stored table. ``in_steps`` takes one
    size of filters after the other, which keeps far less on disk at once where filters have many hash functions.
    """
    spark = s.sparkSession
    known = known or protocol.handshake(s)
    plans = [r.plan(known.a, known.n_max, family, **({"k_rule": k_rule} if k_rule and r.method == "tuned" else {})) for r in runs]
    shapes = sorted({(p.m, p.k, p.seed) for p in plans})
    number = {shape: i for i, shape in enumerate(shapes)}
    table = spark.createDataFrame([(number[p.m, p.k, p.seed], r.method, r.w, r.goal, r.value, r.seed, p.m, p.k, float(p.error_bound), p.compressed) for r, p in zip(runs, plans)], "f int, method string, w int, goal string, value double, seed int, m long, k int, error_bound double, compressed boolean")
    judged, ones = (_in_steps if in_steps else _at_once)(s, number, family, known)

    plan = F.broadcast(table)  # a row for each run
    own, truth, said = ["method", "w", "goal", "value", "seed"], F.col("support") >= F.col("w"), F.col("low") >= F.col("w")
    count = lambda c: F.sum(F.when(c, F.col("n")).otherwise(0))
    site = judged.join(plan, "f").groupBy(*own, "m", "k", "error_bound", "site").agg(count(~truth).alias("others"), count(~truth & said).alias("wrong"), count(truth & ~said).alias("missed"))
    ratio = F.try_divide(F.col("wrong").cast("double"), F.col("others"))
    errors = site.groupBy(*own, "m", "k", "error_bound").agg(F.avg(ratio).alias("mean_error"), F.max(ratio).alias("worst_error"), F.sum("missed").alias("misses"))
    sent = ones.join(plan, "f").groupBy(*own, F.col("m").alias("_m"), "compressed", "site").agg(F.sum("n").alias("u"), count(F.col("cnt") >= F.col("w")).alias("d"))
    wire = lambda c: F.when(F.col("compressed"), F.col("_m") * binary_entropy(F.col(c) / F.col("_m").cast("double"))).otherwise(F.col("_m").cast("double"))
    traffic = sent.groupBy(*own).agg(F.sum(wire("u")).alias("bits_up"), F.sum(wire("d")).alias("bits_down"))
    return errors.join(traffic, own).select(*own, "m", "k", "error_bound", "mean_error", "worst_error", "misses", "bits_up", "bits_down")


def _at_once(s: DataFrame, number: dict[tuple[int, int, int], int], family: str, known: protocol.SiteSizes) -> tuple[DataFrame, DataFrame]:
    """(f, site, support, low, n) of sightings and (f, site, cnt, n) of ones, for all filters (m, k, seed) in one plan."""
    spark, shapes = s.sparkSession, list(number)
    spots = F.broadcast(spark.createDataFrame([(i, m, seed, j) for (m, k, seed), i in number.items() for j in range(k)], "f int, _m long, _seed int, _j int"))  # a row for each hash function of each filter
    items = s.groupBy("item").agg(F.count("*").alias("support"), F.collect_list("site").alias("sites"))  # at most a sites
    if family == "double":
        hashed = items.join(spots, F.lit(True)).withColumn("pos", position(F.col("item"), F.col("_j"), F.col("_m"), family, F.col("_seed")).cast("long"))
    else:  # one draw for each item, seed and hash number serves filters of every size
        draws = F.broadcast(spark.createDataFrame(sorted({(seed, j) for _, k, seed in shapes for j in range(k)}), "_seed int, _j int"))
        each = items.join(draws, F.lit(True)).withColumn("_h", drawn(F.col("item"), F.col("_j"), family, F.col("_seed")))
        hashed = each.join(spots, ["_seed", "_j"]).withColumn("pos", F.pmod("_h", "_m") + 1)
    bits = hashed.select("f", "pos", F.explode("sites").alias("site")).distinct()
    tally = bits.groupBy("f", "pos").agg(F.count("*").alias("cnt"))
    low = hashed.select("f", "item", "support", "pos").join(tally, ["f", "pos"]).groupBy("f", "item").agg(F.min("cnt").alias("low"), F.first("support").alias("support"))
    judged = s.join(low, "item").groupBy("f", "site", "support", "low").agg(F.count("*").alias("n"))
    ones = bits.join(tally, ["f", "pos"]).groupBy("f", "site", "cnt").agg(F.count("*").alias("n"))
    return judged, ones


def _in_steps(s: DataFrame, number: dict[tuple[int, int, int], int], family: str, known: protocol.SiteSizes) -> tuple[DataFrame, DataFrame]:
    """The same, one m and seed at a time, with its shuffles freed before the next.

    Filters of one m and seed differ by their k only, and the first k positions of an item are the same in all of them:
    a position goes through an exchange once, its item as a number and the item's sites as bits, and serves every k.
    What is kept of a step are counts of equal site sets.
    """
    spark, names, scratch = s.sparkSession, sorted(known.sizes), runtime.Scratch(s.sparkSession)
    width = known.a.bit_length()  # of a tally; all ones where a position is beyond a filter's k
    judged, ones = [], []
    with runtime.shuffles_freed(spark):
        held, words = held_by(s.select("item", numbered(names).alias("site")), "item", known.a)
        items = scratch.save(held.withColumn("id", F.monotonically_increasing_id()), "items")
        for m, seed in sorted({(m, seed) for m, _, seed in number}):
            ks = sorted(k for n, k, x in number if (n, x) == (m, seed))
            spots = F.array(*(position(F.col("item"), j, m, family, seed).cast("long") for j in range(ks[-1])))
            rows = items.select("id", *words, F.posexplode(spots).alias("j", "pos"))
            upto = lambda k, x: F.bit_or(F.when(F.col("j") < k, F.col(x)).otherwise(F.lit(0).cast("long")))
            sets = {k: [f"{x}_{k}" for x in words] for k in ks}
            every = [(k, x, name) for k in ks for x, name in zip(words, sets[k])]
            bits = rows.select("pos", "j", *words).repartition("pos").groupBy("pos").agg(*(upto(k, x).alias(name) for k, x, name in every))
            bits = scratch.save(bits.groupBy(*(name for _, _, name in every)).agg(F.count("*").alias("n")), "ones")
            for k in ks:
                at = bits.select(_sites_in(sets[k], names).alias("site"), counted(sets[k]).cast("long").alias("cnt"), "n").where("cnt > 0")
                ones.append(at.groupBy("site", "cnt").agg(F.sum("n").alias("n")).select(F.lit(number[m, k, seed]).alias("f"), "site", "cnt", "n"))

            tallied = rows.select("id", "j", *(counted([upto(k, x).over(Window.partitionBy("pos")) for x in words]).cast("long").alias(f"low_{k}") for k in ks))
            packs = [ks[i : i + 62 // width] for i in range(0, len(ks), 62 // width)]
            pack = [reduce(Column.bitwiseOR, (F.shiftleft(F.when(F.col("j") < k, F.col(f"low_{k}")).otherwise(F.lit((1 << width) - 1).cast("long")), i * width) for i, k in enumerate(own))).alias(f"pack_{n}") for n, own in enumerate(packs)]
            least = [F.min(F.shiftright(f"pack_{n}", i * width).bitwiseAND(F.lit((1 << width) - 1))).alias(f"low_{k}") for n, own in enumerate(packs) for i, k in enumerate(own)]
            low = tallied.select("id", *pack).repartition("id").groupBy("id").agg(*least)
            lows = [f"low_{k}" for k in ks]
            equal = scratch.save(low.join(items.select("id", *words), "id").groupBy(*words, *lows).agg(F.count("*").alias("n")), "judged")
            for k in ks:
                at = equal.select(_sites_in(words, names).alias("site"), counted(words).cast("long").alias("support"), F.col(f"low_{k}").alias("low"), "n")
                judged.append(at.groupBy("site", "support", "low").agg(F.sum("n").alias("n")).select(F.lit(number[m, k, seed]).alias("f"), "site", "support", "low", "n"))
    return _all(judged), _all(ones)


def _sites_in(words: list[str], names: list[str]) -> Column:
    """A row for each site that the bits name."""
    said = [F.when(F.getbit(F.col(words[i // WORD_BITS]), F.lit(i % WORD_BITS)) == 1, F.lit(x)) for i, x in enumerate(names)]
    return F.explode(F.array_compact(F.array(*said)))


def over_seeds(results: DataFrame) -> DataFrame:
    """Mean, least and greatest of the measures over repetitions, the theoretical bound beside them."""
    measured = [f(c).alias(f"{name}_{c}") for c in ("mean_error", "worst_error") for name, f in (("avg", F.avg), ("min", F.min), ("max", F.max))]
    return results.groupBy("method", "w", "goal", "value").agg(F.count("*").alias("runs"), F.max("error_bound").alias("error_bound"), *measured, F.sum("misses").alias("misses"), F.avg("bits_up").alias("bits_up"), F.avg("bits_down").alias("bits_down"))


def classic_by_quorum(s: DataFrame, ws: Iterable[int] = range(2, 11), bits_per_item: Iterable[float] = (8, 15), seeds: Iterable[int] = (0,), family: str = "xxhash") -> DataFrame:
    """Textbook filters for every quorum; all quorums of a size and seed share one tally."""
    return sweep(s, _grid(("classic",), ws, "bits_per_item", bits_per_item, seeds), family)


def classic_vs_tuned(s: DataFrame, ws: Iterable[int] = range(2, 11), bits_per_item: Iterable[float] = (15, 30), seeds: Iterable[int] = (0,), k_rule: str = "ceil", family: str = "xxhash") -> DataFrame:
    return sweep(s, _grid(("classic", "tuned"), ws, "bits_per_item", bits_per_item, seeds), family, k_rule)


def by_budget(s: DataFrame, ws: Iterable[int] = (3, 8), budgets: Iterable[float] = (8, 10, 12, 15), methods: Iterable[str] = ("classic", "tuned", "sparse"), seeds: Iterable[int] = (0,), family: str = "xxhash") -> DataFrame:
    """Errors and traffic under a per-filter budget, in bits an item of the largest site."""
    return sweep(s, _grid(methods, ws, "bits_per_item", budgets, seeds), family)


def by_sites(make: Callable[[int], DataFrame], site_counts: Iterable[int] = (10, 20, 40), ws: Iterable[int] = (3, 8), budgets: Iterable[float] = (8, 10, 12, 15), seeds: Iterable[int] = (0,), family: str = "xxhash") -> DataFrame:
    """Compressed filters for more and more sites."""
    return reduce(DataFrame.unionByName, [sweep(make(a), _grid(("sparse",), ws, "bits_per_item", budgets, seeds), family).withColumn("a", F.lit(a)) for a in site_counts])


def by_cap(s: DataFrame, ws: Iterable[int] = (3, 8), caps: Iterable[float] = (0.005, 0.01, 0.02, 0.03, 0.05), methods: Iterable[str] = ("tuned", "sparse"), seeds: Iterable[int] = (0,), family: str = "xxhash") -> DataFrame:
    """Errors and traffic under an error cap."""
    return sweep(s, _grid(methods, ws, "error", caps, seeds), family)


def _row(result: Result, **labels) -> DataFrame:
    cost = measures.traffic(result).agg(F.sum("bits_up").alias("bits_up"), F.sum("bits_down").alias("bits_down"))
    own = {"method": result.method, "w": result.w, **labels, "m": result.plan.m, "k": result.plan.k, "error_bound": float(result.plan.error_bound)}
    return measures.summary(result).crossJoin(cost).select(*(F.lit(v).alias(k) for k, v in own.items()), "mean_error", "worst_error", "misses", "bits_up", "bits_down")


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


#: The worked example: positions of the items, and which site holds which.
EXAMPLE_SPOTS = {"e1": (2, 5), "e2": (1, 5), "e3": (2, 7), "e4": (4, 7)}
EXAMPLE_HELD = (("s1", "e1"), ("s2", "e1"), ("s1", "e2"), ("s2", "e3"), ("s3", "e4"))


def worked_example(spark: SparkSession) -> DataFrame:
    """(site, item, true, reported) of three sites with forced positions and a quorum of 2: the second site reports one
    wrong item, and the master has a bit that only noise set."""
    return step_by_step(spark.createDataFrame([(s, e, p) for s, e in EXAMPLE_HELD for p in EXAMPLE_SPOTS[e]], "site string, item string, pos bigint"), 2)


def step_by_step(rows: DataFrame, w: int) -> DataFrame:
    """(site, item, true, reported) of (site, item, pos) rows, by site, master and reply filters one after the other."""
    bits = rows.select("site", "pos").distinct()
    replies = filters.replies(bits, filters.master(filters.tally(bits), w))
    said = rows.join(replies.withColumn("hit", F.lit(1)), ["site", "pos"], "left").groupBy("site", "item").agg((F.count("*") == F.count("hit")).alias("reported"))
    support = rows.groupBy("item").agg((F.count_distinct("site") >= w).alias("true"))
    return said.join(support, "item").select("site", "item", "true", "reported")


def unanimous_equivalence(s: DataFrame, bits_per_item: float = 15) -> DataFrame:
    """(site, item) on which the all-sites method and the general one at w = a disagree; must be empty."""
    known = protocol.handshake(s)
    general = protocol.classic_quorum(s, known.a, bits_per_item, known=known)
    special = protocol.unanimous(s, general.plan)
    return general.reported.exceptAll(special.reported).unionByName(special.reported.exceptAll(general.reported))


def ablate(s: DataFrame, w: int, over: str, family: str = "xxhash") -> DataFrame:
    """One thing varied: ``k`` of compressed filters, ``rounding`` rules of tuned ones, or the hash ``family``."""
    known = protocol.handshake(s)
    if over == "k":
        return _all([_row(protocol.filter_quorum(s, w, "sparse", bits_per_item=10, k=k, known=known, family=family), choice=str(k)) for k in (1, 2, 3)])
    if over == "rounding":
        budget = [_row(protocol.tuned_quorum(s, w, bits_per_item=15, k_rule=r, known=known, family=family), choice=r) for r in ("ceil", "best")]
        return _all(budget + [_row(protocol.tuned_quorum(s, w, error=0.01, k_rule=r, known=known, family=family), choice=r) for r in ("floor", "safe")])
    if over == "family":
        return _all([_row(protocol.tuned_quorum(s, w, bits_per_item=30, family=f, known=known), choice=f) for f in ("xxhash", "portable_md5", "double")])  # several hash functions: with one, all families draw one number
    if over == "codec":
        from quorate.operators import codec

        r = protocol.sparse_quorum(s, w, error=0.03, known=known, family=family)
        parts = {"rice": codec.packed_bits(r.packed()), "entropy": codec.entropy_bits(r.site_filters, r.plan.m), "deflate": codec.deflate_bits(r.site_filters, r.plan.m)}
        return _all([b.agg(F.sum("bits").alias("bits_up")).select(F.lit(c).alias("choice"), "bits_up") for c, b in parts.items()])
    if over == "layout":
        r = protocol.classic_quorum(s, w, known=known)
        back = filters.from_blocks(filters.to_blocks(r.site_filters))
        return back.exceptAll(r.site_filters).unionByName(r.site_filters.exceptAll(back))
    raise ValueError(f"nothing to vary called {over}")


def _shape(s: DataFrame) -> DataFrame:
    """One row: a sites, the largest of n items."""
    return exact.site_sizes(s).agg(F.count("*").cast("double").alias("a"), F.max("n_items").cast("double").alias("n"))


def _each(**values: Iterable) -> list[Column]:
    return [F.explode(F.array(*map(F.lit, v))).alias(k) for k, v in values.items()]


def bound_table(s: DataFrame, ws: Iterable[int], bits_per_item: Iterable[float], ks: Iterable[int]) -> DataFrame:
    """(w, bits an item of the largest site, k, bound): worst error of plain filters over these sightings."""
    grid = _shape(s)
    for c in _each(w=ws, bits=bits_per_item, k=ks):
        grid = grid.select("*", c)
    return grid.select("w", "bits", "k", bound(F.floor(F.col("bits") * F.col("n")), F.col("n"), F.col("k"), F.col("a"), F.col("w")).alias("bound"))


def cap_table(s: DataFrame, ws: Iterable[int], caps: Iterable[float]) -> DataFrame:
    """(w, cap, tuned, sparse): bits of the filters that keep a cap over these sightings, at the real-valued optimum."""
    grid = _shape(s)
    for c in _each(w=ws, cap=caps):
        grid = grid.select("*", c)
    alpha = F.col("a") - F.col("w") + 1
    tuned = -alpha * F.log("cap") / F.lit(math.log(2) ** 2) * F.col("n")
    return grid.select("w", "cap", tuned.alias("tuned"), (-alpha * F.col("n") / F.log(1 - F.col("cap"))).alias("sparse"))
