"""The front door: ``Quorum(spark).scan(df, site=..., item=..., w=..., method=...)``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession

from quorate.model import sightings
from quorate.operators import protocol
from quorate.operators.protocol import Result


class Quorum:
    def __init__(self, spark: SparkSession):
        self.spark = spark

    def scan(self, df: DataFrame, *, site: Column | str, item: Column | str, w: int, method: str = "auto", sites: list[str] | None = None, exact_answer: bool = False, **goal) -> Result:
        """The items of each site that at least w sites hold.

        ``method``: exact, classic, tuned, sparse, unanimous, or auto (the planner's pick). ``goal``: error=... or
        bits_per_item=... or budget_bits=..., and family, seed, k, k_rule. ``sites`` names all sites, those that hold
        nothing too. ``exact_answer`` uses the filter as a pre-pass.
        """
        s = sightings(df, site, item)
        if method == "exact":
            return protocol.exact_exchange(s, w, sites)
        if method == "auto":
            out = protocol.auto_quorum(s, w, sites=sites, **(goal if goal.keys() & {"error", "bits_per_item", "budget_bits"} else {"error": 0.01} | goal))
        elif method == "unanimous":
            out = protocol.unanimous(s, sites=sites, **goal)
        else:
            out = protocol.filter_quorum(s, w, method, sites=sites, **goal)
        return protocol.exact_after_filter(out) if exact_answer else out
