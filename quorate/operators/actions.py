"""What a site does with a reported item: a policy for each site, a default for the rest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ACTIONS = ("block", "log", "cache")


def apply_policy(reported: DataFrame, policies: DataFrame, default: str = "log") -> DataFrame:
    """(site, item, action) for policies (site, action). Site policies have at most as many rows as there are sites."""
    own = policies.where(F.col("action").isin(*ACTIONS)).dropDuplicates(["site"])
    return reported.join(own, "site", "left").select("site", "item", F.coalesce("action", F.lit(default)).alias("action"))
