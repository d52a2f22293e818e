"""Language identification by rank-order n-gram profiles.

Text is lower-cased, every run of non-letters becomes one boundary mark, and all n-grams of one to ``N_MAX`` symbols
are counted. A language's profile is the ranking of its ``TOP`` most frequent n-grams; a document's profile is the
same for the document. The out-of-place distance adds, over the document's n-grams, the difference of the two ranks,
or ``TOP`` where the language lacks the n-gram. The nearest language wins; ties go to the first name in order.

A null text, or one without a letter, is ``und`` with score 0. Without any profile everything is ``und``.
Empty tables give empty results; repeated rows are judged alike; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quorate import runtime

N_MAX = 3
TOP = 300
SAMPLE_PER_LANGUAGE = 600

_letters: np.ndarray | None = None


def letters() -> np.ndarray:
    """True for every code point that is a letter."""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _letters


def gram_counts(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram codes (ascending) and their counts. A code packs up to three 21-bit symbols, so it is exact."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    is_letter = letters()[points]
    if not is_letter.any():
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    kept = is_letter.copy()
    kept[1:] |= is_letter[:-1]
    seq = np.zeros(int(kept.sum()) + 2, np.uint64)  # boundary marks are 1, so that codes of different n differ
    seq[1:-1] = np.where(is_letter, points, 0)[kept]
    seq += 1
    if seq[-2] == 1:
        seq = seq[:-1]
    codes, parts = seq, [seq[seq > 1]]
    for n in range(1, N_MAX):
        codes = (codes[:-1] << np.uint64(21)) | seq[n:]
        parts.append(codes)
    flat = np.sort(np.concatenate(parts))
    starts = np.flatnonzero(np.concatenate(([True], flat[1:] != flat[:-1])))
    return flat[starts], np.diff(np.append(starts, len(flat)))


def ranked(codes: np.ndarray, counts: np.ndarray, top: int = TOP) -> np.ndarray:
    """The most frequent codes, most frequent first; equal counts by code."""
    if len(codes) > 4 * top:
        floor = np.partition(counts, len(counts) - top)[len(counts) - top]
        keep = counts >= floor
        codes, counts = codes[keep], counts[keep]
    return codes[np.argsort(-counts, kind="stable")[:top]]


@dataclass(frozen=True)
class Profiles:
    """Learned rankings: ``ranks[i, j]`` is the rank of ``codes[i]`` in language j, or TOP where it has none."""

    languages: tuple[str, ...]
    codes: np.ndarray
    ranks: np.ndarray

    @staticmethod
    def of(rankings: dict[str, np.ndarray]) -> Profiles:
        names = tuple(sorted(rankings))
        codes = np.unique(np.concatenate([rankings[n] for n in names])) if names else np.empty(0, np.uint64)
        ranks = np.full((len(codes), len(names)), TOP, np.int64)
        for j, n in enumerate(names):
            ranks[np.searchsorted(codes, rankings[n]), j] = np.arange(len(rankings[n]))
        return Profiles(names, codes, ranks)

    def predict(self, text: str | None) -> tuple[str, float]:
        mine = ranked(*gram_counts(text))
        if not len(mine) or not len(self.codes):
            return "und", 0.0
        at = np.minimum(np.searchsorted(self.codes, mine), len(self.codes) - 1)
        theirs = self.ranks[at]
        theirs[self.codes[at] != mine] = TOP
        apart = np.where(theirs < TOP, np.abs(theirs - np.arange(len(mine))[:, None]), TOP).sum(0)
        best = int(apart.argmin())
        if len(apart) == 1:
            return self.languages[0], 1.0 - float(apart[0]) / (TOP * len(mine))
        rest = float(np.delete(apart, best).min())
        total = rest + float(apart[best])
        return self.languages[best], rest / total if total else 0.5


def sample(rows: DataFrame, per_language: int) -> DataFrame:
    """At most so many rows of each language, the same ones on every run: first thinned by hash, then ranked."""
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return rows
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    share = F.create_map(*(F.lit(x) for k, n in sizes.items() for x in (k, min(1 << 30, int((1 << 30) * 1.5 * per_language / n) + 1))))
    few = rows.withColumn("_q_draw", draw).where(F.col("_q_draw") < share[F.col("lang")])
    order = Window.partitionBy("lang").orderBy("_q_draw", "doc_id", "text")
    return few.withColumn("_q_n", F.row_number().over(order)).where(F.col("_q_n") <= per_language).drop("_q_draw", "_q_n")


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts: dict[str, list[str]] = {}
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            texts.setdefault(lang, []).append(text or "")
        for lang, own in texts.items():
            codes, counts = gram_counts("\n".join(own))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes), pa.string()), pa.array(codes.view(np.int64)), pa.array(counts, pa.int64())], names=["lang", "code", "n"])


def train(rows: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> Profiles:
    """Profiles from (doc_id, text, lang) rows with a language, on a bounded sample of each language."""
    runtime.ship(rows.sparkSession)
    runtime.bounded_batches(rows.sparkSession)
    chosen = sample(rows.where("lang is not null and text is not null").select("doc_id", "text", "lang"), per_language)
    sums = chosen.select("lang", "text").mapInArrow(_counted, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "code")
    top = sums.withColumn("r", F.row_number().over(order)).where(F.col("r") <= TOP).collect()
    rankings: dict[str, list] = {}
    for row in sorted(top, key=lambda x: (x["lang"], x["r"])):
        rankings.setdefault(row["lang"], []).append(row["code"])
    return Profiles.of({k: np.array(v, np.int64).view(np.uint64) for k, v in rankings.items()})


def predict(docs: DataFrame, profiles: Profiles) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for (doc_id, held_out, text) rows."""
    runtime.ship(docs.sparkSession)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            said = [profiles.predict(t) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([x[0] for x in said], pa.string()), pa.array([x[1] for x in said], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    return docs.select("doc_id", "held_out", "text").mapInArrow(judge, "doc_id long, held_out boolean, lang_pred string, score double")


def identify(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> DataFrame:
    """Learn from two thirds of the labelled documents, predict all. A null doc_id is never held out."""
    rows = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text", "cast(lang as string) lang", "coalesce(crc32(cast(doc_id as string)) % 3 = 1, false) held_out")
    return predict(rows, train(rows.where("not held_out"), per_language))
