"""Compressed filters: sorted gaps in Golomb-Rice code, block by block.

A block covers ``span`` positions of one site's filter. Its Rice parameter follows from its own density. ``deflate``
of the raw bit array and the entropy limit are there for comparison; ``entropy_bits`` needs no Python.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime

TARGET_SET = 65_536
HEADER_BITS = 64


def rice_pack(gaps: np.ndarray) -> tuple[int, bytes]:
    """(parameter, payload) of gaps >= 0: quotient in unary, remainder in ``parameter`` bits."""
    if not len(gaps):
        return 0, b""
    mean = float(gaps.mean())
    r = max(0, int(np.floor(np.log2(max(1.0, mean * np.log(2))))))
    high = (gaps >> r).astype(np.int64)
    ends = np.cumsum(high + 1 + r)
    bits = np.ones(int(ends[-1]), np.uint8)
    stops = ends - r - 1
    bits[stops] = 0
    for b in range(r):
        bits[stops + 1 + b] = (gaps >> (r - 1 - b)) & 1
    return r, np.packbits(bits).tobytes()


def rice_unpack(n: int, r: int, payload: bytes) -> np.ndarray:
    """The n gaps. The stop bit of each is the first zero after the one before it and its r low bits; following these
    links from the first stop is done by doubling, for all gaps at once."""
    if not n:
        return np.empty(0, np.int64)
    bits = np.unpackbits(np.frombuffer(payload, np.uint8))
    zeros = np.flatnonzero(bits == 0)
    step = np.append(np.minimum(np.searchsorted(zeros, zeros + 1 + r), len(zeros) - 1), len(zeros) - 1)
    stops = np.zeros(1, np.int64)
    while len(stops) < n:
        stops = np.concatenate([stops, step[stops]])  # the links now lead as many gaps on as there are stops
        step = step[step]
    at = zeros[stops[:n]]
    begin = np.concatenate(([0], at[:-1] + 1 + r))
    low = np.zeros(n, np.int64)
    for b in range(r):
        low = (low << 1) | bits[at + 1 + b]
    return ((at - begin) << r) | low


def pack(filters: DataFrame, m: int, n_max: int, k: int = 1) -> DataFrame:
    """(site, block, n_set, rice, payload) of (site, pos) filters; blocks hold about TARGET_SET ones at most."""
    runtime.ship(filters.sparkSession)
    span = max(1, int(m * TARGET_SET // max(1, n_max * k)))

    def encode(table: pa.Table) -> pa.Table:
        site, block = table.column("site")[0].as_py(), table.column("block")[0].as_py()
        pos = np.sort(table.column("pos").to_numpy())
        gaps = np.diff(pos, prepend=block * span) - 1
        r, payload = rice_pack(gaps)
        return pa.table({"site": [site], "block": pa.array([block], pa.int64()), "n_set": pa.array([len(pos)], pa.int32()), "rice": pa.array([r], pa.int32()), "payload": pa.array([payload], pa.binary())})

    rows = filters.select("site", F.floor((F.col("pos") - 1) / span).cast("bigint").alias("block"), "pos")
    return rows.groupBy("site", "block").applyInArrow(encode, "site string, block bigint, n_set int, rice int, payload binary").withColumn("span", F.lit(span).cast("bigint"))


def unpack(packed: DataFrame) -> DataFrame:
    """(site, pos) of packed filters."""
    runtime.ship(packed.sparkSession)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                pos = row["block"] * row["span"] + np.cumsum(rice_unpack(row["n_set"], row["rice"], row["payload"]) + 1)
                yield pa.RecordBatch.from_arrays([pa.array([row["site"]] * len(pos), pa.string()), pa.array(pos, pa.int64())], names=["site", "pos"])

    return packed.select("site", "block", "n_set", "rice", "payload", "span").mapInArrow(decode, "site string, pos bigint")


def packed_bits(packed: DataFrame) -> DataFrame:
    """(site, bits) on the wire, headers included."""
    return packed.groupBy("site").agg((F.sum(F.length("payload") * 8) + F.count("*") * HEADER_BITS).cast("double").alias("bits"))


def entropy_bits(filters: DataFrame, m: int) -> DataFrame:
    """(site, bits) at the entropy limit: m times the binary entropy of the filter's own fill."""
    from quorate.functions.expressions import binary_entropy

    return filters.groupBy("site").agg(F.count("*").alias("ones")).select("site", (F.lit(float(m)) * binary_entropy(F.col("ones") / F.lit(float(m)))).alias("bits"))


def deflate_bits(filters: DataFrame, m: int) -> DataFrame:
    """(site, bits) of the raw bit array under DEFLATE; the array is built for one block of positions at a time."""
    runtime.ship(filters.sparkSession)
    span = 1 << 20

    def encode(table: pa.Table) -> pa.Table:
        block = table.column("block")[0].as_py()
        bits = np.zeros(min(span, m - block * span), np.uint8)
        bits[table.column("pos").to_numpy() - 1 - block * span] = 1
        size = len(zlib.compress(np.packbits(bits).tobytes(), 6)) * 8
        return pa.table({"site": table.column("site").slice(0, 1).combine_chunks(), "bits": pa.array([float(size)])})

    rows = filters.select("site", F.floor((F.col("pos") - 1) / span).cast("bigint").alias("block"), "pos")
    return rows.groupBy("site", "block").applyInArrow(encode, "site string, bits double").groupBy("site").agg(F.sum("bits").alias("bits"))
