"""The methods for SQL users: table functions, scalar functions and query texts."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from quorate.plans.params import make_plan


@udtf(returnType="method string, m bigint, k int, z double, error_bound double, traffic_bound double")
class QuorumParams:
    """quorum_params(a, w, n_max, error): the parameters of every method that keeps the cap."""

    def eval(self, a: int, w: int, n_max: int, error: float) -> Iterator[tuple]:
        for method in ("tuned", "sparse"):
            p = make_plan(method, a, n_max, w, error=float(error))
            yield method, p.m, p.k, float(p.z if p.z is not None else p.m), float(p.error_bound), float(p.traffic_bound)


@udtf(returnType="pos bigint")
class UnpackFilter:
    """unpack_filter(block, span, n_set, rice, payload): the positions of a packed block."""

    def eval(self, block: int, span: int, n_set: int, rice: int, payload: bytes) -> Iterator[tuple]:
        from quorate.operators.codec import rice_unpack

        at = block * span
        for gap in rice_unpack(n_set, rice, payload).tolist():
            at += gap + 1
            yield (at,)


def register(spark: SparkSession) -> None:
    spark.udtf.register("quorum_params", QuorumParams)
    spark.udtf.register("unpack_filter", UnpackFilter)
    spark.sql("create or replace temporary function binary_entropy(p double) returns double return case when p <= 0 or p >= 1 then 0.0 else -p * log2(p) - (1 - p) * log2(1 - p) end")
    spark.sql("create or replace temporary function worst_error(m double, n double, k double, a double, w double) returns double return power(1 - power(exp(-k * n / m), a - w + 1), k)")


def exact(w: int, view: str) -> str:
    """The exact answer over a view of sightings (site, item)."""
    return f"select site, item from {view} where item in (select item from {view} group by item having count(*) >= {int(w)})"
