"""The protocols: which items of each site does a method report?

One handshake (a rows of set sizes) is the only action before a result is used; everything else is one lazy plan in
which the merger is as many reducers as there are ranges of bit positions.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime
from quorate.operators import codec, exact, filters
from quorate.plans.params import FilterPlan, make_plan, slack
from quorate.plans.planner import choose


@dataclass(frozen=True)
class SiteSizes:
    """What the merger learns first: how many items each site has."""

    sizes: dict[str, int]
    empty: int = 0

    @property
    def a(self) -> int:
        return len(self.sizes) + self.empty

    @property
    def n_max(self) -> int:
        return max(self.sizes.values(), default=0)


def handshake(s: DataFrame, sites: list[str] | None = None) -> SiteSizes:
    """Sizes of all sites; ``sites`` may name sites that hold nothing, which still count."""
    sizes = {r["site"]: r["n_items"] for r in exact.site_sizes(s).collect()}
    return SiteSizes(sizes, len(set(sites or ()) - set(sizes)))


@dataclass
class Result:
    """A method's answer and everything it came from; all tables are lazy."""

    sightings: DataFrame
    w: int
    method: str
    plan: FilterPlan | None = None
    answer: DataFrame | None = None
    inner: Result | None = None  # the filter pass before an exact answer
    known: SiteSizes | None = None

    @cached_property
    def site_filters(self) -> DataFrame:
        return filters.site_filters(self.sightings, self.plan)

    @cached_property
    def tally(self) -> DataFrame:
        return filters.tally(self.site_filters)

    @cached_property
    def master(self) -> DataFrame:
        return filters.master(self.tally, self.w)

    @cached_property
    def replies(self) -> DataFrame:
        return filters.replies(self.site_filters, self.master)

    @cached_property
    def reported(self) -> DataFrame:
        if self.answer is not None:
            return self.answer
        return filters.lookup(self.sightings, self.master, self.plan)

    @cached_property
    def reported_by_site(self) -> DataFrame:
        """The same answer through the reply filters."""
        return filters.lookup_by_site(self.sightings, self.replies, self.plan) if self.plan else self.reported

    def items(self) -> DataFrame:
        return self.reported.select("item").distinct()

    def measures(self, truth: DataFrame | None = None) -> DataFrame:
        from quorate.operators import measures

        return measures.of(self, truth)

    def packed(self) -> DataFrame:
        return codec.pack(self.site_filters, self.plan.m, self.plan.n_max, self.plan.k)

    def explain(self) -> str:
        own = f"{self.method}: quorum {self.w}" + (f" of {self.plan.a} sites, m={self.plan.m}, k={self.plan.k}, error bound {self.plan.error_bound}" if self.plan else ", exact")
        return own + "\n" + self.reported._jdf.queryExecution().explainString(self.reported.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def exact_exchange(s: DataFrame, w: int, sites: list[str] | None = None) -> Result:
    """Every site ships its items; the merger counts and ships the answers back. Empty ``sites`` change no answer."""
    if sites is not None:
        slack(max(1, handshake(s, sites).a), w)
    return Result(s, w, "exact", answer=exact.quorum_sets(s, w))


def filter_quorum(s: DataFrame, w: int, method: str, *, known: SiteSizes | None = None, sites: list[str] | None = None, **goal) -> Result:
    """``classic``, ``tuned`` or ``sparse`` filters; see ``make_plan`` for the goals. A quorum of 1 needs no filter."""
    s = runtime.stored(s)  # sites are read again for the lookup
    known = known or handshake(s, sites)
    slack(max(1, known.a), w)
    if w == 1:
        return Result(s, w, method, answer=s, known=known)
    plan = make_plan(method, known.a, known.n_max, w, **goal)
    return Result(s, w, method, plan, known=known)


def classic_quorum(s: DataFrame, w: int, bits_per_item: float = 8, k: int | None = None, **more) -> Result:
    return filter_quorum(s, w, "classic", bits_per_item=bits_per_item, k=k, **more)


def tuned_quorum(s: DataFrame, w: int, **goal) -> Result:
    return filter_quorum(s, w, "tuned", **goal)


def sparse_quorum(s: DataFrame, w: int, **goal) -> Result:
    return filter_quorum(s, w, "sparse", **goal)


def unanimous(s: DataFrame, plan: FilterPlan | None = None, *, sites: list[str] | None = None, **goal) -> Result:
    """Items of all sites, empty ones included: the master is the AND of all filters."""
    s = runtime.stored(s)
    if plan is None:
        known = handshake(s, sites)
        plan = make_plan("unanimous", known.a, known.n_max, known.a, **(goal or {"error": 0.01}))
    out = Result(s, plan.a, "unanimous", plan)
    out.__dict__["master"] = filters.tally(out.site_filters).where(F.col("cnt") == plan.a).select("pos")
    return out


def counting_exchange(s: DataFrame, w: int, plan: FilterPlan) -> Result:
    """Counting filters from every site, added up; an item is reported if its least counter reaches the quorum."""
    merged = filters.merge_counting(filters.counting_filters(s, plan))
    spots = filters.hashed(s.select("item").distinct(), plan).distinct()
    low = spots.join(merged, "pos").groupBy("item").agg(F.min("cnt").alias("low")).where(F.col("low") >= w).select("item")
    return Result(s, w, "counting", plan, answer=s.join(low, "item", "left_semi").select("site", "item"))


def exact_after_filter(inner: Result) -> Result:
    """Only what a filter method reports travels raw. An item survives at all of its sites or at none, so counting
    survivors gives its true support."""
    return Result(inner.sightings, inner.w, f"exact_after_{inner.method}", answer=exact.quorum_sets(runtime.stored(inner.reported), inner.w), inner=inner, known=inner.known)


def auto_quorum(s: DataFrame, w: int, *, known: SiteSizes | None = None, sites: list[str] | None = None, id_bits: int = 64, **goal) -> Result:
    """The cheapest method that meets the goal, by the planner's prices; the goal and any k are part of its plans."""
    s = runtime.stored(s)
    known = known or handshake(s, sites)
    best = choose([*known.sizes.values(), *[0] * known.empty], w, id_bits=id_bits, **goal)[0]
    if best.plan is None:
        return Result(s, w, best.method, answer=s if w == 1 else exact.quorum_sets(s, w), known=known)
    return Result(s, w, best.method, best.plan, known=known)


def peer_intersection(s: DataFrame) -> tuple[DataFrame, int]:
    """(items of all sites, rounds): sites merge pairwise without a merger, halving their number each round."""
    a = s.select("site").distinct().count()
    groups = s.select("site").distinct()
    from pyspark.sql import Window

    ranked = groups.withColumn("g", F.row_number().over(Window.orderBy("site")) - 1)  # a rows
    now = s.join(ranked, "site").select("g", "item")
    rounds = 0
    left = a
    while left > 1:
        merged = now.select(F.floor(F.col("g") / 2).alias("g"), "item", F.lit(1).alias("one"))
        odd = left % 2
        need = F.when((F.col("g") == left // 2) & F.lit(bool(odd)), 1).otherwise(2)
        now = merged.groupBy("g", "item").agg(F.count("*").alias("n")).where(F.col("n") == need).select("g", "item")
        left = (left + 1) // 2
        rounds += 1
    return now.select("item"), rounds
