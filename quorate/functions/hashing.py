"""Hash families: k positions in 1..m of an item, as expressions.

``xxhash`` is the default; ``portable_md5`` gives the same positions in any engine with md5, which lets an SQL engine
check every bit; ``double`` derives all k from two hashes. All sites must use one family, seed, m and k: a position
that differs between two sites would lose items.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

FAMILIES = ("xxhash", "portable_md5", "double")


def drawn(item: Column, i: Column | int, family: str = "xxhash", seed: int | Column = 0) -> Column:
    """The number behind position i, before it is cut to a filter's size: one draw serves filters of any size."""
    i = F.lit(i) if isinstance(i, int) else i
    seed = F.lit(seed) if isinstance(seed, int) else seed
    if family == "xxhash":
        return F.xxhash64(seed, i.cast("int"), item)
    if family == "portable_md5":
        text = F.concat(F.when(seed == 0, F.lit("")).otherwise(F.concat(seed.cast("string"), F.lit("/"))), i.cast("string"), F.lit(":"), item.cast("string"))
        return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("bigint")
    raise ValueError(f"no single draw in hash family {family}")


def position(item: Column, i: Column | int, m: Column | int, family: str = "xxhash", seed: int | Column = 0) -> Column:
    """Position i (from 0) of an item."""
    m = F.lit(m) if isinstance(m, int) else m
    if family != "double":
        return F.pmod(drawn(item, i, family, seed), m) + 1
    i = F.lit(i) if isinstance(i, int) else i
    seed = F.lit(seed) if isinstance(seed, int) else seed
    h1, h2 = F.xxhash64(seed, item), F.xxhash64(seed + 1, item)
    return F.pmod(F.pmod(h1, m) + i.cast("bigint") * F.pmod(h2, m), m) + 1  # both reduced first: no overflow below 2^57 bits


def positions(item: Column, k: int, m: int, family: str = "xxhash", seed: int | Column = 0) -> Column:
    """All k positions as an array; repeats are left in."""
    return F.array(*(position(item, i, m, family, seed).cast("bigint") for i in range(k)))
