"""The training-data pipeline: five stages over ``documents``, each on all that the one before kept.

Toxic documents go, one document of each near-duplicate group stays, documents that hold benchmark items go, personal
data is redacted, and what is left is packed into token sequences. A stage returns the columns of documents; the last
returns pieces with their places. An empty table gives an empty result of the same columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quorate import runtime
from quorate.llm import decontamination, minmax, packing, pii, toxicity

NEAR_SHINGLE = 5
NEAR_PERCENT = 80


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text scores below the toxicity threshold; the model learns from the labelled rows of all documents."""
    model = toxicity.train(runtime.load(spark, sf_dir, "documents"), runtime.load(spark, sf_dir, "labels"))
    return toxicity.keep_ordinary(docs, model)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group: the document with the least doc_id. Rows with a null doc_id stay.

    Rows that repeat a doc_id are one document, of which the row that comes first by its other columns stays.
    """
    kept = minmax.groups(docs, shingle=NEAR_SHINGLE, percent=NEAR_PERCENT).where("kept and doc_id is not null").select("doc_id")
    repeats = kept.groupBy("doc_id").agg(F.count("*").alias("_q_n")).where("_q_n > 1")
    out = docs.where("doc_id is null").unionByName(docs.join(kept.distinct(), "doc_id", "left_semi").select(*docs.columns))
    if repeats.isEmpty():
        return out
    named = out.where("doc_id is not null").groupBy("doc_id").agg(F.min(F.struct(*(F.col(c) for c in docs.columns if c != "doc_id"))).alias("_q_row"))
    first = named.select(*(F.col("doc_id") if c == "doc_id" else F.col("_q_row")[c].alias(c) for c in docs.columns))
    return out.where("doc_id is null").unionByName(first)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold no benchmark item within its edit budget."""
    return decontamination.clean(docs, runtime.load(spark, sf_dir, "benchmark"))


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with personal data in the text replaced by its kind."""
    return pii.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all rows and their places in sequences."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_benchmark),
    ("personal_data", redact_personal_data),
    ("packing", pack_sequences),
]

#: Stages learn models and tokenize, which SQL cannot express; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; every stage's rows are stored and read again."""
    scratch = runtime.Scratch(spark)
    docs = runtime.load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir), name)
    return docs
