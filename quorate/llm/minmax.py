"""Near-duplicate groups by min-max hashing.

Each of ``PERMUTATIONS`` hash functions is evaluated once for each shingle, and both its least and its greatest value
are kept, which gives twice as many signature values as evaluations. Bands of these values name candidates; links are
confirmed on the full shingle sets. The number of values in a band is the largest for which a pair exactly at the
threshold misses all bands with a probability of at most ``MISS``.

Documents with equal sets become one class, with a number, before anything is compared. A class of which too few shingles occur in
any other candidate is set aside: it cannot link. In each bucket only pairs with one pivot are checked, the document
that shares most of its shingles. Components that these links leave apart are then searched for links between them with
an exact prefix filter over all candidates, so no link is lost and no group is expanded into all its pairs.

Documents without words (null text too) have no shingles and no links. Rows with a null doc_id are linked with nothing
and have a null component. Rows that repeat a doc_id are grouped by their own texts, row by row. Empty tables give empty results. Ties need no rule, as a component is named by its least doc_id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime
from quorate.llm.shingles import forget_words, mixed, shingle_set
from quorate.llm.worker_cache import claim
from quorate.operators.components import components

PERMUTATIONS = 64
MISS = 1e-6
BROADCAST_IDS = 1_000_000
BUSY = 64
SALTS = 16

_draw = np.random.default_rng(20240229)
_MULTIPLY = _draw.integers(1, 1 << 63, PERMUTATIONS, np.uint64) | np.uint64(1)
_ADD = _draw.integers(0, 1 << 63, PERMUTATIONS, np.uint64)


def band_rows(threshold: float) -> int:
    """Values in a band."""
    fits = [r for r in range(1, 17) if (1 - threshold**r) ** (2 * PERMUTATIONS // r) <= MISS]
    return max(fits, default=1)


def signature(shingles: np.ndarray) -> np.ndarray:
    """Least and greatest value of every hash function over a non-empty set."""
    low = np.full(PERMUTATIONS, ~np.uint64(0))
    high = np.zeros(PERMUTATIONS, np.uint64)
    for at in range(0, len(shingles), 4096):
        h = shingles[None, at : at + 4096] * _MULTIPLY[:, None] + _ADD[:, None]
        h ^= h >> np.uint64(32)
        np.minimum(low, h.min(1), out=low)
        np.maximum(high, h.max(1), out=high)
    return np.concatenate([low, high])


def bands(values: np.ndarray, rows: int) -> np.ndarray:
    n = len(values) // rows
    cells = values[: n * rows].reshape(rows, n)
    h = np.arange(1, n + 1, dtype=np.uint64)
    for row in cells:
        h = mixed(h * np.uint64(0x9E3779B97F4A7C15) + row)
    return h


def _lists(parts: list[np.ndarray]) -> pa.Array:
    offsets = np.cumsum([0, *(len(p) for p in parts)]).astype(np.int32)
    flat = np.concatenate(parts).view(np.int64) if parts else np.empty(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))


def signatures(docs: DataFrame, shingle: int, threshold: float) -> DataFrame:
    """(doc_id, n_shingles, h1, h2, bands) of every row; h1 and h2 together name the set."""
    runtime.ship(docs.sparkSession)
    runtime.bounded_batches(docs.sparkSession)
    rows = band_rows(threshold)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("shingles", forget_words)
        none = np.empty(0, np.uint64)
        for batch in batches:
            size, names, keys = [], [], []
            for text in batch.column(1).cast(pa.binary()).to_pylist():
                own = shingle_set(text, shingle)
                size.append(len(own))
                names.append(np.frombuffer(xxhash.xxh3_128_digest(own.tobytes()), np.int64))
                keys.append(bands(signature(own), rows) if len(own) else none)
            both = np.array(names, np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size, pa.int64()), pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy()), _lists(keys)], names=["doc_id", "n_shingles", "h1", "h2", "bands"])

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(sign, "doc_id long, n_shingles long, h1 long, h2 long, bands array<long>")


def shingle_sets(docs: DataFrame, shingle: int) -> DataFrame:
    """(doc_id, h1, h2, shingles) for (doc_id, text) rows; h1 and h2 as in ``signatures``."""

    def collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("shingles", forget_words)
        for batch in batches:
            own = [shingle_set(t, shingle) for t in batch.column(1).cast(pa.binary()).to_pylist()]
            both = np.array([np.frombuffer(xxhash.xxh3_128_digest(x.tobytes()), np.int64) for x in own], np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy()), _lists(own)], names=["doc_id", "h1", "h2", "shingles"])

    return docs.mapInArrow(collect, "doc_id long, h1 long, h2 long, shingles array<long>")


def _confirmed(sets: DataFrame, pairs: DataFrame, percent: int, scratch: runtime.Scratch) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold.

    A document of many pairs, the pivot of a large bucket, is no hot key: its set is sent under ``SALTS`` numbers, and
    its pairs are dealt over them.
    """
    either = pairs.select(F.explode(F.array("a", "b")).alias("rep"))
    busy = scratch.save(either.groupBy("rep").agg(F.count("*").alias("n")).where(F.col("n") > BUSY).select("rep", F.lit(SALTS).alias("salts")), "busy")
    busy = F.broadcast(busy) if busy.count() <= BROADCAST_IDS else busy
    dealt = sets.join(busy, "rep", "left").select("rep", "shingles", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1)).alias("salt"))

    def side(rows: DataFrame, name: str, other: str) -> DataFrame:
        own = rows.join(busy.withColumnRenamed("rep", name), name, "left")
        keyed = own.withColumn("salt", F.pmod(F.xxhash64(other), F.coalesce("salts", F.lit(1))).cast("int")).drop("salts")
        return keyed.join(dealt.select(F.col("rep").alias(name), "salt", F.col("shingles").alias(f"s{name}")), [name, "salt"]).drop("salt")

    with_both = side(side(pairs, "b", "a"), "a", "b")
    both = with_both.withColumn("_q_shared", F.size(F.array_intersect("sa", "sb")).cast("long"))
    total = F.size("sa") + F.size("sb") - F.col("_q_shared")
    links = both.where((F.col("_q_shared") > 0) & (100 * F.col("_q_shared") >= percent * total))
    return scratch.save(links.select("a", "b").distinct(), "links")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()


def _able(docs: DataFrame, classes: DataFrame, met: DataFrame, shingle: int, percent: int, scratch: runtime.Scratch) -> tuple[DataFrame, DataFrame]:
    """The classes of ``met`` that can link with anything, with ``c``, and the full sets of all of them.

    ``c`` counts a class's shingles that some other member has too. No intersection is larger, so a class with
    c < percent of n has no link, and neither has a pair whose least c is too small for the two sizes.
    """
    members = scratch.save(met.select("rep").distinct().join(classes.select("rep", "doc_id", "h1", "h2", "n"), "rep"), "ids")
    few = members.count() <= BROADCAST_IDS // 4  # 32 bytes each; beyond that both sides are shuffled
    ids, named = members.select("doc_id").distinct(), members.select("rep", "doc_id", "h1", "h2")
    texts = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").join(F.broadcast(ids) if few else ids, "doc_id", "left_semi")
    own_sets = shingle_sets(texts, shingle).join(F.broadcast(named) if few else named, ["doc_id", "h1", "h2"])
    sets = scratch.save(own_sets.select("rep", "shingles"), "sets")
    lone = sets.select("rep", F.explode("shingles").alias("s")).groupBy("s").agg(F.min("rep").alias("low"), F.max("rep").alias("top")).where("low = top").withColumnRenamed("low", "rep")
    own = lone.groupBy("rep").agg(F.count("*").alias("lone"))
    able = members.join(own, "rep", "left").withColumn("c", F.col("n") - F.coalesce("lone", F.lit(0))).where(100 * F.col("c") >= percent * F.col("n"))
    return scratch.save(able.select("rep", "n", "c"), "able"), sets


def _prefix_pairs(able: DataFrame, sets: DataFrame, known: DataFrame, percent: int) -> DataFrame:
    """Every pair (a, b) of different components that can link: an exact prefix filter on shingles.

    Shingles are ordered from rare to frequent. Two sets that share i shingles also share one among the first
    size - i + 1 of each; i follows from the two sizes. Frequent shingles come last, so the body that a group of near
    copies has in common makes no candidates between documents that lack too much of it.
    """
    own = able.join(known, F.col("rep") == F.col("node"), "left").select("rep", "n", F.coalesce("component", "rep").alias("component"))
    tokens = sets.join(own.select("rep"), "rep", "left_semi").select("rep", F.explode("shingles").alias("s"))
    common = tokens.groupBy("s").agg(F.count("*").alias("df")).where("df > 1")
    lists = tokens.join(common, "s").groupBy("rep").agg(F.sort_array(F.collect_set(F.struct("df", "s"))).alias("l"))
    most = F.col("n") - F.ceil(F.col("n") * percent / 100) + 1
    lone = F.col("n") - F.size("l")
    first = lists.join(own, "rep").where(lone < most).select("rep", "n", "component", lone.alias("lone"), F.posexplode(F.slice("l", F.lit(1), (most - lone).cast("int"))).alias("p", "e"))
    rows = first.select("rep", "n", "component", F.col("e.s").alias("s"), (F.col("p") + F.col("lone")).alias("at"))
    other = rows.selectExpr("rep other", "n other_n", "component other_component", "s", "at other_at")
    least = F.ceil((percent * (F.col("n") + F.col("other_n"))) / (100 + percent))
    fits = (F.col("component") < F.col("other_component")) & (F.col("at") <= F.col("n") - least) & (F.col("other_at") <= F.col("other_n") - least)
    return rows.join(other, "s").where(fits).select(F.col("rep").alias("a"), F.col("other").alias("b"))


def groups(docs: DataFrame, shingle: int = 5, percent: int = 80, note: list | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of ``docs``; see the module text.

    Links join documents with 100 * intersection >= percent * union of their shingle sets. ``note`` gets the number
    of pairs checked and confirmed in each round.
    """
    scratch = runtime.Scratch(docs.sparkSession)
    signed = scratch.save(signatures(docs, shingle, percent / 100), "signed")
    named = signed.where("doc_id is not null and n_shingles > 0")
    sorts = named.groupBy("h1", "h2").agg(F.min("doc_id").alias("doc_id"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands"))
    # a number, not the least doc_id: rows with one doc_id may be of several classes
    classes = scratch.save(sorts.withColumn("rep", F.monotonically_increasing_id()), "classes")
    spread = classes.select(F.explode("bands").alias("key"), "rep", "n")
    meeting = spread.groupBy("key").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).where("low < high").select("key")
    met = scratch.save(spread.join(meeting, "key").select("key", "rep", "n"), "met")
    able, sets = _able(docs, classes, met, shingle, percent, scratch)

    members = met.select("key", "rep").join(able, "rep").select("key", "rep", "n", "c")
    rank = -F.col("c") / F.col("n")  # the pivot of a bucket is the document that shares most of its shingles
    pivots = members.groupBy("key").agg(F.min(F.struct(rank.alias("r"), "rep", "n", "c")).alias("p")).select("key", F.col("p.rep").alias("other"), F.col("p.n").alias("other_n"), F.col("p.c").alias("other_c"))
    most = F.least("c", "other_c")
    possible = (F.col("rep") != F.col("other")) & (100 * most >= percent * (F.col("n") + F.col("other_n") - most))
    pairs = scratch.save(_ordered(members.join(pivots, "key").where(possible).select(F.col("rep").alias("a"), F.col("other").alias("b"))), "pairs")
    links = _confirmed(sets, pairs, percent, scratch)
    known = scratch.save(components(links, scratch), "known")
    rest = scratch.save(_ordered(_prefix_pairs(able, sets, known, percent)).join(pairs, ["a", "b"], "left_anti"), "rest")
    more = _confirmed(sets, rest, percent, scratch)
    if note is not None:
        note.extend([(pairs.count(), links.count()), (rest.count(), more.count())])
    known = scratch.save(components(links.unionByName(more), scratch), "known")

    linked = known.join(classes.select(F.col("rep").alias("node"), "doc_id"), "node")
    least = linked.groupBy("component").agg(F.min("doc_id").alias("least"))
    found = known.join(least, "component").select("node", "least")
    named_class = classes.select("h1", "h2", "rep", "doc_id").join(found, F.col("rep") == F.col("node"), "left").select("h1", "h2", F.coalesce("least", "doc_id").alias("component"))
    own = signed.select("doc_id", "n_shingles", "h1", "h2")
    empty = own.where("n_shingles = 0").withColumn("component", F.lit(None).cast("long"))  # they meet nobody, so they join nothing
    out = own.where("n_shingles > 0").join(named_class, ["h1", "h2"], "left").unionByName(empty)
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
