"""Quorums of passages, runs of n words: items that are many and long, and cheaper to derive again than to store.

A 64-bit key stands for a passage until the end. Texts are read three times: for the sizes of the sites, for the tally
of the filters, and for the passages that the master filter lets through, which alone become strings. Keys and positions
meet in one exchange of at most a row for each of them and task, the sites in it as bits. The exact pass counts the
strings, so passages that share a key change no answer.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quorate import runtime
from quorate.functions.hashing import position
from quorate.operators import protocol
from quorate.plans.params import slack
from quorate.plans.planner import choose

WORD_BITS = 64
#: Beyond so many rows a master filter is not sent to every executor; the passages then go through an exchange to it.
BROADCAST_ROWS = 4_000_000


@dataclass(frozen=True)
class Passages:
    """rows: (site, tokens), a row for each text; ``tokens`` should be a plain column."""

    rows: DataFrame
    n: int

    @property
    def whole(self) -> DataFrame:
        return self.rows.where(F.col("site").isNotNull() & (F.size("tokens") >= self.n)).select(F.col("site").cast("string").alias("site"), "tokens")

    def keyed(self, *more: str, site: Column | None = None) -> DataFrame:
        """(site, ``more``, at, key): every passage of every text, from word ``at`` on (from 0), repeats included."""
        keep = [(F.col("site") if site is None else site).alias("site"), *more]
        df, span = self.whole.select(*keep, F.transform("tokens", lambda t: F.xxhash64(t)).alias("a")), 1
        keep[0] = "site"
        while span < self.n:  # keys of longer and longer runs; the last two may overlap
            step = min(span, self.n - span)
            plain = df.select(*keep, F.explode(F.array("a")).alias("a"))  # one value, not computed anew for every use
            df = plain.select(*keep, F.zip_with("a", F.slice("a", F.lit(step + 1), F.size("a")), lambda x, y: F.xxhash64(x, y)).alias("a"))
            span += step
        plain = df.select(*keep, F.explode(F.array("a")).alias("a"))
        return plain.select(*keep, F.posexplode(F.slice("a", F.lit(1), F.size("a") - self.n + 1)).alias("at", "key"))

    def text(self, at: Column) -> Column:
        return F.array_join(F.slice("tokens", at + 1, F.lit(self.n)), " ")

    def sightings(self) -> DataFrame:
        """(site, item): distinct, as strings."""
        return self.keyed("tokens").select("site", self.text(F.col("at")).alias("item")).distinct()


def numbered(sites: list[str]) -> Column:
    return F.array_position(F.array(*map(F.lit, sites)), F.col("site")).cast("int") - 1


def held_by(rows: DataFrame, by: str, a: int) -> tuple[DataFrame, list[str]]:
    """(by, word_0, ...): the numbered sites of every value as bits; and the names of the words."""
    words = [f"word_{i}" for i in range(-(-a // WORD_BITS))]
    bit = F.expr(f"shiftleft(1L, cast(site % {WORD_BITS} as int))")
    own = [F.bit_or(bit if len(words) == 1 else F.when(F.floor(F.col("site") / WORD_BITS) == i, bit).otherwise(F.lit(0).cast("long"))).alias(w) for i, w in enumerate(words)]
    return rows.groupBy(by).agg(*own), words


def counted(words: list[Column | str]) -> Column:
    """How many sites the bits of these words name."""
    return reduce(Column.__add__, map(F.bit_count, words))


def handshake(p: Passages) -> protocol.SiteSizes:
    """How many distinct passages each site has, by their keys."""
    sites = sorted(r["site"] for r in p.whole.select("site").distinct().collect())
    if not sites:
        return protocol.SiteSizes({})
    held, words = held_by(p.keyed(site=numbered(sites)), "key", len(sites))
    sizes = held.agg(*(F.sum(F.expr(f"cast(getbit({words[i // WORD_BITS]}, {i % WORD_BITS}) as long)")).alias(str(i)) for i in range(len(sites)))).first()
    return protocol.SiteSizes({s: sizes[i] for i, s in enumerate(sites)})


def auto_quorum(p: Passages, w: int, *, id_bits: int = 64, **goal) -> protocol.Result:
    """As ``protocol.auto_quorum``. Its sightings are (site, item) of the passages that may pass: nobody stores the others."""
    spark = p.rows.sparkSession
    with runtime.shuffles_freed(spark):
        known = handshake(p)
        slack(max(1, known.a), w)
        if w == 1 or not known.sizes:
            return protocol.Result(p.sightings(), w, "identity", answer=p.sightings(), known=known)
        best = choose([*known.sizes.values()], w, id_bits=id_bits, **goal)[0]
        plan = best.plan
        spots = [position(F.col("key"), j, plan.m, plan.family, plan.seed).cast("bigint") for j in range(plan.k)] if plan else [F.col("key")]
        keyed = p.keyed(site=numbered(sorted(known.sizes)))
        at = keyed.select("site", (spots[0] if len(spots) == 1 else F.explode(F.array(*spots))).alias("pos"))
        held, words = held_by(at, "pos", known.a)
        top = runtime.stored(held.where(counted(words) >= w).select("pos"))
        small = top.count() <= BROADCAST_ROWS
        rows = p.keyed("tokens")
        if not small:  # the strings go through the exchange, not the texts around them
            rows = rows.select("site", p.text(F.col("at")).alias("item"), "key")
        for spot in spots:
            rows = rows.withColumn("pos", spot).join(F.broadcast(top) if small else top, "pos", "left_semi").drop("pos")
        found = runtime.stored(rows.select("site", p.text(F.col("at")).alias("item") if small else "item").distinct())
    return protocol.Result(found, w, best.method, plan, answer=found, known=known)
