"""Benchmark decontamination by pigeonhole edit matching.

A test item may occur in a document with up to k edits, k being a share of its length. Cut into p > k pieces, at
least p - k pieces of such an occurrence are unchanged. An Aho-Corasick automaton over the pieces of all items finds
every exact piece hit in one pass over a document; each hit names a place where the item may begin, give or take k.
The places that unchanged pieces of one occurrence name differ by k at most, so only places with p - k different
pieces that close together are looked at: there, Myers' bit-parallel recurrence finds the least edit distance of the
item to any passage.

Texts are compared lower-cased, with white space runs as one space. Items shorter than ``MIN_LENGTH`` characters
after that have no edits to spend: they convict a document that has them exactly, as whole words, however short they
are, so items that everyday text has too should be left out of the benchmark table. Items without a word character
name nothing and match nothing. Null texts match nothing. Repeated items report each item_id; repeated documents report alike.
Empty tables give empty results. The item table is sent to all executors: its size is checked against
``MAX_BENCHMARK_BYTES``, and larger ones are worked off in parts, one pass over the documents for each.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime

EDIT_SHARE = 0.1
MIN_LENGTH = 40
PIECE = 8
MAX_BENCHMARK_BYTES = 32 << 20

_SPACE = re.compile(r"\s+")


def normal(text: str | None) -> str:
    return _SPACE.sub(" ", text.lower()).strip() if text else ""


def normal_with_map(text: str) -> tuple[str, list[int]]:
    """The normal form and, for each of its characters, the place in the text it comes from."""
    out, places, gap = [], [], False
    for i, ch in enumerate(text):
        if ch.isspace():
            gap = bool(out)
            continue
        if gap:
            out.append(" ")
            places.append(i - 1)
            gap = False
        for low in ch.lower():
            out.append(low)
            places.append(i)
    return "".join(out), places


def budget(length: int, share: float = EDIT_SHARE) -> int:
    """Edits allowed for an item: a share of its length, but fewer than it has characters."""
    if length < MIN_LENGTH:
        return 0
    return max(0, min(int(length * share), length - 1))


def pieces(item: str, k: int) -> list[tuple[int, str]]:
    """(start, piece) of pieces of nearly equal length that cover the item: of PIECE characters, but k + 2 at least."""
    p = min(len(item), max(k + 2, len(item) // PIECE)) if k else 1
    cuts = [len(item) * i // p for i in range(p + 1)]
    return [(a, item[a:b]) for a, b in zip(cuts, cuts[1:])]


def masks(item: str) -> dict[str, int]:
    out: dict[str, int] = {}
    for i, ch in enumerate(item):
        out[ch] = out.get(ch, 0) | 1 << i
    return out


def myers(item: str, text: str, k: int, peq: dict[str, int] | None = None) -> tuple[int, int] | None:
    """(distance, end) of the passage of ``text`` nearest to ``item``, the first one among equals; None beyond k.

    Bit i of the two vertical vectors says whether the edit distance grows or falls from item prefix i to i + 1.
    """
    m = len(item)
    if not m:
        return None
    peq = masks(item) if peq is None else peq
    full, high = (1 << m) - 1, 1 << (m - 1)
    up, down, score = full, 0, m
    best: tuple[int, int] | None = None
    for j, ch in enumerate(text):
        eq = peq.get(ch, 0)
        xv = eq | down
        xh = (((eq & up) + up) ^ up) | eq
        grow = down | (full & ~(xh | up))
        fall = up & xh
        if grow & high:
            score += 1
        elif fall & high:
            score -= 1
        grow = (grow << 1) & full
        fall = (fall << 1) & full
        up = fall | (full & ~(xv | grow))
        down = grow & xv
        if score <= k and (best is None or score < best[0]):
            best = (score, j + 1)
    return best


class Matcher:
    """Finds items in documents."""

    def __init__(self, items: list[tuple[int, str]], share: float = EDIT_SHARE):
        self.items: list[tuple[list[int], str, int, dict[str, int], int]] = []
        self.machine = ahocorasick.Automaton()
        by_text: dict[str, list[int]] = {}
        for item_id, text in items:
            own = normal(text)
            if any(c.isalnum() for c in own):
                by_text.setdefault(own, []).append(item_id)
        owners: dict[str, list[tuple[int, int]]] = {}
        for own, ids in sorted(by_text.items()):
            k = budget(len(own), share)
            cut = pieces(own, k)
            for start, piece in cut:
                owners.setdefault(piece, []).append((len(self.items), start))
            self.items.append((sorted(ids), own, k, masks(own), len(cut) - k))
        for piece, where in owners.items():
            self.machine.add_word(piece, (len(piece), where))
        if owners:
            self.machine.make_automaton()

    def find(self, text: str | None) -> list[tuple[int, int, int, int]]:
        """(item_id, distance, start, end) of the nearest passage for each item; places are in the given text."""
        if not text or not self.items:
            return []
        body = normal(text)
        starts: dict[int, list[tuple[int, int]]] = {}
        for end, (n, where) in self.machine.iter(body):
            for at, offset in where:
                starts.setdefault(at, []).append((end + 1 - n - offset, offset))
        if not starts:
            return []
        found = []
        for at, hits in starts.items():
            ids, item, k, peq, need = self.items[at]
            if len(hits) < need:
                continue
            m, best = len(item), None
            for low, high in _merged(_agreed(sorted(hits), k, need), m, k):
                low, high = max(0, low), min(len(body), high)
                hit = self._nearest(body, low, high, item, k, peq, m)
                if hit and (best is None or hit < best):
                    best = hit
            if best:
                found.extend((i, best[0], best[1], best[2]) for i in ids)
        if found and body != text:
            places = normal_with_map(text)[1]
            found = [(i, d, places[a], places[b - 1] + 1) for i, d, a, b in found]
        return sorted(found)

    @staticmethod
    def _nearest(body: str, low: int, high: int, item: str, k: int, peq: dict[str, int], m: int) -> tuple[int, int, int] | None:
        exact = body.find(item, low, high)
        while exact >= 0 and m < MIN_LENGTH and not _whole(body, exact, exact + m):
            exact = body.find(item, exact + 1, high)
        if exact >= 0:
            return 0, exact, exact + m
        if k == 0:
            return None
        hit = myers(item, body[low:high], k, peq)
        if not hit:
            return None
        distance, end = hit
        end += low
        back = body[max(low, end - m - k) : end][::-1]  # the same search backwards gives where it begins
        begin = myers(item[::-1], back, k)
        return (distance, end - begin[1], end) if begin else None


def _whole(body: str, a: int, b: int) -> bool:
    return not (a and body[a - 1].isalnum() and body[a].isalnum()) and not (b < len(body) and body[b].isalnum() and body[b - 1].isalnum())


def _agreed(hits: list[tuple[int, int]], k: int, need: int) -> list[int]:
    """The begins of those (begin, piece) hits that lie with ``need`` different pieces in a stretch of k, by place."""
    if need <= 1:
        return sorted({b for b, _ in hits})
    out: set[int] = set()
    inside: dict[int, int] = {}
    first = done = 0
    for i, (b, piece) in enumerate(hits):
        inside[piece] = inside.get(piece, 0) + 1
        while hits[first][0] < b - k:
            old = hits[first][1]
            inside[old] -= 1
            if not inside[old]:
                del inside[old]
            first += 1
        if len(inside) >= need:
            done = max(done, first)
            out.update(h[0] for h in hits[done : i + 1])
            done = i + 1
    return sorted(out)


def _merged(begins: list[int], m: int, k: int) -> Iterator[tuple[int, int]]:
    """Windows around the places where an item may begin; those that touch are joined."""
    low = high = None
    for b in begins:
        if low is None:
            low, high = b - k, b + m + k
        elif b - k <= high:
            high = b + m + k
        else:
            yield low, high
            low, high = b - k, b + m + k
    if low is not None:
        yield low, high


def _parts(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    """The items in parts of about MAX_BENCHMARK_BYTES; one part at a time is on the driver."""
    rows = benchmark.selectExpr("cast(item_id as long) item_id", "cast(text as string) text").where("item_id is not null and text is not null")
    total = rows.agg(F.sum(F.octet_length("text")).alias("b")).first()["b"] or 0
    n = -(-total // MAX_BENCHMARK_BYTES)
    numbered = rows.withColumn("_q_part", F.pmod(F.xxhash64("text"), F.lit(max(1, n))))
    for p in range(n):
        yield [(r["item_id"], r["text"]) for r in numbered.where(F.col("_q_part") == p).orderBy("item_id", "text").collect()]


FOUND = "doc_id long, item_id long, distance int, start long, end long"


def matches(docs: DataFrame, benchmark: DataFrame, share: float = EDIT_SHARE) -> DataFrame:
    """(doc_id, item_id, distance, start, end) of the nearest passage for every document and item that match."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    rows = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text")
    out = None
    for items in _parts(benchmark):
        sent = spark.sparkContext.broadcast(items)

        def look(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(sent.value, share)
            for batch in batches:
                got = [(d, *hit) for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for hit in matcher.find(t)]
                cols = list(zip(*got)) or [[]] * 5
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["doc_id", "item_id", "distance", "start", "end"])

        found = rows.mapInArrow(look, FOUND)
        out = found if out is None else out.unionByName(found)
    return spark.createDataFrame([], FOUND) if out is None else out


def clean(docs: DataFrame, benchmark: DataFrame, share: float = EDIT_SHARE) -> DataFrame:
    """The rows of docs that hold no benchmark item, with their own columns."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    at = docs.columns.index("text")
    for items in _parts(benchmark):
        sent = spark.sparkContext.broadcast(items)

        def look(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(sent.value, share)
            for batch in batches:
                yield batch.filter(pa.array([not matcher.find(t) for t in batch.column(at).to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(look, docs.schema)
    return docs
