"""Sources: tables, site logs in other formats, and the workloads that turn the given tables into sightings."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quorate.functions.expressions import shingles, words
from quorate.model import sightings
from quorate.runtime import load


def read_logs(spark: SparkSession, path: str, form: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, text, orc or parquet logs. A folder for each site (``site=...``) becomes a site column."""
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(form).load(path)


def read_stream(spark: SparkSession, path: str, schema: str, form: str = "parquet", files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).format(form).load(path)


@dataclass(frozen=True)
class Workload:
    """Where sightings come from: a plan for Spark and the same in SQL."""

    rows: Callable[[SparkSession, str], tuple[DataFrame, Column, Column]]
    sql: str

    def __call__(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return sightings(*self.rows(spark, sf_dir))

    @property
    def sightings_sql(self) -> str:
        return f"select distinct site, item from ({self.sql}) q where site is not null and item is not null"


def _word_rows(table: str, site: str, text: str = "text") -> Callable:
    def rows(spark: SparkSession, sf_dir: str):
        df = load(spark, sf_dir, table).select(F.expr(site).alias("site"), F.explode(F.split(F.lower(F.col(text)), "[^a-z]+")).alias("item")).where("item <> ''")
        return df, F.col("site"), F.col("item")

    return rows


def _plain(table: str, site: str, item: str) -> Callable:
    def rows(spark: SparkSession, sf_dir: str):
        return load(spark, sf_dir, table), F.expr(site), F.expr(item)

    return rows


def _nation(spark: SparkSession, sf_dir: str):
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    df = load(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return df, F.col("s_nationkey"), F.col("l_partkey")


def _lines(spark: SparkSession, sf_dir: str):
    df = load(spark, sf_dir, "documents").select("source", F.explode(F.split("text", "\n")).alias("item")).where("item <> ''")
    return df, F.col("source"), F.col("item")


def _vectors(spark: SparkSession, sf_dir: str):
    signs = F.array_join(F.transform(F.slice("embedding", 1, 12), lambda x: F.when(x >= 0, "1").otherwise("0")), "")
    return load(spark, sf_dir, "embeddings"), F.col("label"), signs


def _quality(spark: SparkSession, sf_dir: str):
    labels = load(spark, sf_dir, "labels").select("doc_id", (2 * F.col("quality") + F.col("toxic")).alias("site"))
    df = load(spark, sf_dir, "documents").select("doc_id", "text").join(labels, "doc_id").select("site", F.explode(words("text")).alias("item"))
    return df, F.col("site"), F.col("item")


def leak_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(site, tokens) of documents and benchmark items."""
    rows = load(spark, sf_dir, "documents").select("source", "text").unionByName(load(spark, sf_dir, "benchmark").select(F.lit("benchmark").alias("source"), "text"))
    # an array of one array, exploded: the tokens are then a plain column, not cut anew for every shingle
    return rows.select(F.col("source").alias("site"), F.explode(F.array(words("text"))).alias("tokens"))


def _leak(spark: SparkSession, sf_dir: str):
    tokens = leak_tokens(spark, sf_dir).withColumnRenamed("site", "source")
    return tokens.select("source", F.explode(shingles(F.col("tokens"), 8)).alias("item")), F.col("source"), F.col("item")


def _words_sql(table: str, site: str, text: str = "text") -> str:
    return f"select site, item from (select ({site})::varchar site, unnest(string_split_regex(lower({text}), '[^a-z]+')) item from {table}) t where item <> ''"


_HOST = "regexp_extract(url, '^https?://([^/?#]+)', 1)"

WORKLOADS: dict[str, Workload] = {
    "part": Workload(_plain("lineitem", "l_suppkey % 10", "l_partkey"), "select (l_suppkey % 10)::varchar site, l_partkey::varchar item from lineitem"),
    "nation": Workload(_nation, "select s_nationkey::varchar site, l_partkey::varchar item from lineitem join supplier on l_suppkey = s_suppkey"),
    "cust": Workload(_plain("orders", "o_orderpriority", "o_custkey"), "select o_orderpriority site, o_custkey::varchar item from orders"),
    "year": Workload(_plain("orders", "year(o_orderdate)", "o_custkey"), "select year(o_orderdate)::varchar site, o_custkey::varchar item from orders"),
    "flags": Workload(_plain("lineitem", "concat(l_returnflag, l_linestatus)", "l_partkey"), "select l_returnflag || l_linestatus site, l_partkey::varchar item from lineitem"),
    "userday": Workload(_plain("events", "cast(ts as date)", "user_id"), "select cast(ts as date)::varchar site, user_id::varchar item from events"),
    "props": Workload(_plain("events", "event_type", "concat(user_id, '|', get_json_object(props, '$.k'))"), "select event_type site, user_id::varchar || '|' || json_extract_string(props, '$.k') item from events"),
    "word": Workload(_word_rows("documents", "source"), _words_sql("documents", "source")),
    "word10": Workload(_word_rows("documents", "doc_id % 10"), _words_sql("documents", "doc_id % 10")),
    "line": Workload(_lines, "select source site, item from (select source, unnest(string_split(text, chr(10))) item from documents) t where item <> ''"),
    "host": Workload(_word_rows("pages", _HOST, "html"), _words_sql("pages", _HOST, "html")),
    "conv": Workload(_word_rows("conversations", "conv_id % 10"), _words_sql("conversations", "conv_id % 10")),
    "vec": Workload(_vectors, "select label::varchar site, array_to_string([case when x >= 0 then '1' else '0' end for x in embedding[1:12]], '') item from embeddings"),
    "qual": Workload(_quality, "select site, item from (select (2 * quality + toxic)::varchar site, unnest(string_split_regex(lower(text), '[^a-z]+')) item from documents join labels using (doc_id)) t where item <> ''"),
    "leak": Workload(
        _leak,
        "select site, array_to_string(ws[i:i + 7], ' ') item from (select site, ws, unnest(range(1, len(ws) - 6)) i from (select source site, list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '') ws from (select source, text from documents union all select 'benchmark', text from benchmark) u) v) t",
    ),
}
