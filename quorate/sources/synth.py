"""Generated sightings with zipf-like supports, without any data on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def zipf_sightings(spark: SparkSession, a: int, items: int, exponent: float = 2.0, size_spread: float = 1.0, seed: int = 0, family: str = "xxhash") -> DataFrame:
    """(site, item): each item gets a support in 1..a with chance ~ support ** -exponent, and that many sites.

    Sites are drawn by hashed keys, weighted so that the smallest site is about ``size_spread`` times the largest.
    """
    weights = [j**-exponent for j in range(1, a + 1)]
    total, acc, steps = sum(weights), 0.0, []
    for j, w in enumerate(weights, 1):
        acc += w / total
        steps.append((j, acc))
    if family == "portable_md5":  # the same draws in any engine with md5
        drawn = lambda *keys: F.conv(F.substring(F.md5(F.concat_ws("/", F.lit(str(seed)), *(k.cast("string") for k in keys)).cast("binary")), 1, 13), 16, 10).cast("bigint")
    else:
        drawn = lambda *keys: F.pmod(F.xxhash64(F.lit(seed), *keys), F.lit(1 << 52))
    unit = lambda *keys: (drawn(*keys) + 0.5) / float(1 << 52)
    u = unit(F.lit("support"), F.col("id"))
    support = F.lit(a)
    for j, top in reversed(steps[:-1]):
        support = F.when(F.col("u") < top, F.lit(j)).otherwise(support)
    rows = spark.range(items).withColumn("u", u).withColumn("support", support)
    share = lambda i: F.lit(size_spread) + (1 - F.lit(size_spread)) * i / F.lit(max(1, a - 1))
    keyed = F.transform(F.sequence(F.lit(0), F.lit(a - 1)), lambda i: F.struct((-F.log(unit(F.lit("site"), F.col("id"), i)) / share(i)).alias("key"), i.alias("site")))
    chosen = F.slice(F.array_sort(keyed), F.lit(1), F.col("support"))
    return rows.select(F.explode(F.transform(chosen, lambda x: x["site"].cast("string"))).alias("site"), F.col("id").cast("string").alias("item"))


def zipf_sql(a: int, items: int, exponent: float = 2.0, seed: int = 0) -> str:
    """The rows of ``zipf_sightings`` with sites of one size and the portable family, as SQL."""
    total = sum(j**-exponent for j in range(1, a + 1))
    acc, steps = 0.0, []
    for j in range(1, a):
        acc += j**-exponent / total
        steps.append(f"when u < {acc!r} then {j}")
    unit = lambda text: f"(('0x' || substr(md5('{seed}/' || {text}), 1, 13))::bigint + 0.5) / {float(1 << 52)!r}"
    return f"""select site, item from (select id::varchar item, i::varchar site, sup, row_number() over (partition by id order by -ln({unit("'site/' || id || '/' || i")}), i) r
      from (select id, case {' '.join(steps)} else {a} end sup from (select id, {unit("'support/' || id")} u from (select unnest(range({items})) id))) x, (select unnest(range({a})) i) y) z where r <= sup"""


def uniform_sightings(spark: SparkSession, a: int, items: int, density: float, seed: int = 0) -> DataFrame:
    """Every (site, item) pair with the same chance."""
    draw = F.pmod(F.xxhash64(F.lit(seed), "item", "site"), F.lit(1_000_000)) / 1_000_000
    grid = spark.range(items).select(F.col("id").cast("string").alias("item"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(a - 1)), lambda i: i.cast("string"))).alias("site"))
    return grid.where(draw < density).select("site", "item")
