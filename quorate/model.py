"""Data model: sightings, the distinct (site, item) pairs that every method starts from."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

def _as_item(df: DataFrame, c: Column | str) -> Column:
    column = F.col(c) if isinstance(c, str) else c
    kind = df.select(column.alias("c")).schema["c"].dataType
    if isinstance(kind, T.MapType):
        raise TypeError("a map is no item: turn it into its sorted entries first")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        raise TypeError("a float is no item: round it first")
    if isinstance(kind, T.BinaryType):
        return F.base64(column)
    return F.to_json(column) if isinstance(kind, (T.StructType, T.ArrayType)) else column.cast("string")


def sightings(df: DataFrame, site: Column | str, item: Column | str) -> DataFrame:
    """Distinct (site, item) rows as strings. Rows with a null in either are dropped; see ``dropped``."""
    rows = df.select(_as_item(df, site).alias("site"), _as_item(df, item).alias("item"))
    return rows.where("site is not null and item is not null").distinct()


def dropped(df: DataFrame, site: Column | str, item: Column | str) -> DataFrame:
    """One row: how many rows ``sightings`` drops for a null, and how many as repeats."""
    rows = df.select(_as_item(df, site).alias("site"), _as_item(df, item).alias("item"))
    whole = F.col("site").isNotNull() & F.col("item").isNotNull()
    return rows.agg(F.count_if(~whole).alias("nulls"), (F.count_if(whole) - F.count_distinct(F.when(whole, F.struct("site", "item")))).alias("repeats"))
