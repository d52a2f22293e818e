"""Filter store: filters on disk with the parameters that made them, and result sinks."""

from __future__ import annotations

from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quorate.plans.params import FilterPlan

VERSION = 1


def write_filters(filters: DataFrame, plan: FilterPlan, path: str, mode: str = "errorifexists") -> None:
    """(site, pos) filters by site folder, and the parameter record beside them."""
    filters.write.mode(mode).partitionBy("site").parquet(f"{path}/filters")
    record = {k: v for k, v in asdict(plan).items()} | {"version": VERSION}
    filters.sparkSession.createDataFrame([tuple(str(v) for v in record.values())], ", ".join(f"{k} string" for k in record)).write.mode(mode).parquet(f"{path}/plan")


def read_filters(spark: SparkSession, path: str, expected: FilterPlan | None = None) -> DataFrame:
    """Stored filters; refuses those made with other parameters, since mixed filters would lose items."""
    record = spark.read.parquet(f"{path}/plan").first().asDict()
    if record["version"] != str(VERSION):
        raise ValueError(f"stored by version {record['version']}, this is {VERSION}")
    if expected is not None:
        for name in ("m", "k", "family", "seed"):
            if record[name] != str(getattr(expected, name)):
                raise ValueError(f"stored with {name}={record[name]}, expected {getattr(expected, name)}")
    return spark.read.parquet(f"{path}/filters").select(F.col("site").cast("string").alias("site"), "pos")


def write_result(reported: DataFrame, target: str, form: str = "parquet", mode: str = "errorifexists") -> None:
    """A result as parquet, csv, json, orc, a table (``table``) or a temporary view (``view``)."""
    if form == "view":
        reported.createOrReplaceTempView(target)
    elif form == "table":
        reported.write.mode(mode).saveAsTable(target)
    else:
        reported.write.mode(mode).format(form).save(target)


def write_bucketed(s: DataFrame, table: str, buckets: int) -> None:
    """Sightings bucketed by item, so that supports and lookups need no further shuffle."""
    s.write.mode("overwrite").bucketBy(buckets, "item").sortBy("item").saveAsTable(table)
