"""Best-fit packing by pattern non-negative least squares.

Documents become token ids and are cut only where they are longer than a sequence. The histogram of piece lengths
(at most ``capacity`` numbers, whatever the corpus) goes to the driver. There every pattern of one to ``depth``
quantised lengths that fills a sequence is a column of a matrix; non-negative least squares finds how often each
pattern should repeat to use up the histogram, the counts are rounded down to what is there, and the pieces that are
left go to the fullest sequence with room, longest first. All of this works on counts, so its cost does not grow
with the data. Spark then numbers the pieces of each length (sharded, so that a length shared by a third of all rows
is no hot key) and looks their places up in the plan, which is a bounded table.

A null text is an empty document: just the end mark. Repeated rows are separate documents. Rows with a null doc_id
are packed like others. An empty table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quorate import runtime
from quorate.llm.merges import Merges
from quorate.llm.worker_cache import claim

CAPACITY = 2048
QUANTUM = 16
DEPTH = 4
END_ID = 0
STRETCH = 3 << 20
WIDTH = 24

_MIX = np.uint64(0x9E3779B97F4A7C15)
_tokenizers: dict[str | None, ChunkTokenizer] = {}


def _byte_kinds() -> np.ndarray:
    """Kind of every byte: 0 white space, 1 letter, 2 digit, 3 punctuation, 4 other; see ``ChunkTokenizer``."""
    kinds = np.full(256, 4, np.uint8)
    for b in range(128):
        c = chr(b)
        kinds[b] = 0 if c in " \t\n\r\x0b\x0c" else 1 if c.isalpha() else 2 if c.isdigit() else 3 if c.isprintable() and c != "'" else 4
    return kinds


class ChunkTokenizer:
    """Ids by a tokenizer whose pre-tokenizer never joins text across ASCII white space.

    Such text can be encoded chunk by chunk. Most chunks hold only Latin letters, digits and punctuation without an
    apostrophe: there the pre-tokenizer's pieces are the runs of letters, the single digits and the runs of
    punctuation, the normalizer just lower-cases, and each distinct piece of a stretch of text is merged once, all of
    them together (see merges). Every other chunk goes to the tokenizer as it stands, each distinct one once. Nothing
    is kept from stretch to stretch, so memory depends on ``STRETCH`` alone.
    """

    KINDS = _byte_kinds()
    SPACE = re.compile(rb"[\x20\x09-\x0d]")

    def __init__(self, path: str | None = None):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        if path is None:
            from quorate import _tokenizer_assets

            path = _tokenizer_assets.path("word_bpe_49k.json")
        self.model = Tokenizer.from_file(path)
        self.merges = Merges.of_file(path)

    def _encode_each(self, chunks: list[bytes]) -> list[np.ndarray]:
        out: list[np.ndarray] = []
        for at in range(0, len(chunks), 2_000):
            out += [np.array(e.ids, "<u4") for e in self.model.encode_batch_fast([c.decode("utf-8") for c in chunks[at : at + 2_000]], add_special_tokens=False)]
        return out

    def _ids(self, texts: list[bytes]) -> list[bytes]:
        """Ids of some texts that together make a stretch."""
        raw = np.frombuffer(b" ".join(texts) + b" " * (1 + WIDTH), np.uint8)
        kind = self.KINDS[raw]
        # Latin letters of two bytes, lower-cased like the others
        lead = np.flatnonzero(raw[:-1] == 0xC3)
        tail = raw[lead + 1]
        letter = (tail >= 0x80) & (tail <= 0xBF) & (tail != 0x97) & (tail != 0xB7)
        lead, tail = lead[letter], tail[letter]
        kind[lead] = kind[lead + 1] = 1
        lower = np.where((raw >= 65) & (raw <= 90), raw | 32, raw)
        lower[lead + 1] = np.where(tail <= 0x9E, tail + 32, tail)
        kind[np.flatnonzero((raw[:-1] == 60) & (raw[1:] == 124))] = 4  # a special token might begin here
        # chunks with other bytes, or all if the merges are not known, are left to the tokenizer
        filled = kind != 0
        edge = np.flatnonzero(filled[1:] != filled[:-1]) + 1
        edge = np.concatenate(([0], edge)) if filled[0] else edge
        first, last = edge[0::2], edge[1::2]
        odd = np.maximum.reduceat(kind, first) == 4 if len(first) else np.zeros(0, bool)
        if self.merges is None:
            odd[:] = True
        for a, b in zip(first[odd].tolist(), last[odd].tolist()):
            kind[a:b] = 4
        cut = np.flatnonzero((kind[1:] != kind[:-1]) | (kind[1:] == 2)) + 1
        start = np.concatenate(([0], cut))
        size = np.diff(np.append(start, len(raw)))
        full = kind[start] != 0
        start, size = start[full], size[full]
        entry = np.full(len(start), -1, np.int64)
        plain = kind[start] != 4
        short = np.flatnonzero(plain & (size <= WIDTH))
        table: list[np.ndarray] = []
        lengths: list[np.ndarray] = []
        used = 0
        if len(short):
            words = _words_at(lower, start[short], size[short])
            name = words[:, 0].copy()
            for d in range(1, words.shape[1]):
                name = (name ^ (name >> np.uint64(29))) * _MIX + words[:, d]
            _, sample, which = np.unique(name, return_index=True, return_inverse=True)
            same = (words[sample[which]] == words).all(1)
            entry[short[same]] = which[same]
            at, n = start[short[sample]], size[short[sample]]
            ids, counts = self.merges.flat(lower[np.repeat(at - (np.cumsum(n) - n), n) + np.arange(n.sum())], n)
            table.append(ids)
            lengths.append(counts)
            used = len(sample)
        rest = np.flatnonzero(entry < 0)  # chunks for the tokenizer, long pieces, and pieces whose names collide
        if len(rest):
            by_text: dict[tuple[bool, bytes], int] = {}
            body, low = raw.tobytes(), lower.tobytes()
            for i, a, n, ours in zip(rest.tolist(), start[rest].tolist(), size[rest].tolist(), plain[rest].tolist()):
                entry[i] = used + by_text.setdefault((ours, (low if ours else body)[a : a + n]), len(by_text))
            found: list[np.ndarray | None] = [None] * len(by_text)
            theirs = [c for ours, c in by_text if not ours]
            mine = [c for ours, c in by_text if ours]
            ids, counts = self.merges.flat(np.frombuffer(b"".join(mine), np.uint8), np.array([len(c) for c in mine])) if mine else (np.zeros(0, "<u4"), np.zeros(0, np.int64))
            from_merges, from_model = iter(np.split(ids, np.cumsum(counts)[:-1])), iter(self._encode_each(theirs))
            for (ours, _), i in by_text.items():
                found[i] = next(from_merges if ours else from_model)
            table += found
            lengths.append(np.array([len(f) for f in found], np.int64))
        ends = np.cumsum([len(t) + 1 for t in texts])  # where each text and its joint end
        if not table:
            return [b""] * len(texts)
        ids, counts = np.concatenate(table), np.concatenate(lengths)
        offset = np.cumsum(counts) - counts
        n = counts[entry]
        until = np.cumsum(n)
        whole = ids[np.repeat(offset[entry] - (until - n), n) + np.arange(until[-1] if len(until) else 0)].astype("<u4").tobytes()
        before = np.concatenate(([0], until))[np.searchsorted(start, ends)].tolist()
        return [whole[4 * a : 4 * b] for a, b in zip([0, *before], before)]

    def encode(self, texts: Iterable[bytes | None]) -> Iterator[bytes]:
        """Little-endian 32-bit ids of each text, without an end mark."""
        held: list[bytes] = []
        size = 0
        for raw in texts:
            raw = raw or b""
            if held and size + len(raw) > STRETCH:
                yield from self._ids(held)
                held, size = [], 0
            if len(raw) > STRETCH:
                yield b"".join(self._long(raw))
            else:
                held.append(raw)
                size += len(raw)
        if held:
            yield from self._ids(held)

    def _long(self, raw: bytes) -> Iterator[bytes]:
        """Ids of one long text, in stretches that end at white space."""
        at = 0
        while at < len(raw):
            gap = self.SPACE.search(raw, at + STRETCH)
            end = gap.start() if gap else len(raw)
            yield from self._ids([raw[at:end]])
            at = end


def _words_at(raw: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The bytes of short pieces as rows of 64-bit numbers, padded with zeros."""
    every = np.lib.stride_tricks.as_strided(raw, (len(raw) - WIDTH, WIDTH), (1, 1))
    rows = every[start]
    rows *= np.arange(WIDTH) < size[:, None]
    return rows.view(np.uint64)


def tokenizer(path: str | None) -> ChunkTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = ChunkTokenizer(path)
    return _tokenizers[path]


PIECE_ROWS = 10_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row for each piece of each document; ``ids`` (binary) too if asked for."""
    runtime.ship(docs.sparkSession)
    runtime.bounded_batches(docs.sparkSession)
    end = np.array([END_ID], "<u4").tobytes()

    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids
    kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()] + [pa.binary()] * with_ids

    def packed(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("packing", _tokenizers.clear)
        tool = tokenizer(path)
        for batch in batches:
            rows: list[tuple] = []
            held = 0
            for doc, raw in zip(batch.column(0).to_pylist(), tool.encode(t.as_buffer().to_pybytes() if t.is_valid else None for t in batch.column(1).cast(pa.binary()))):
                raw += end
                for n, at in enumerate(range(0, len(raw), 4 * capacity)):
                    piece = raw[at : at + 4 * capacity]
                    rows.append((doc, n, at // 4, len(piece) // 4, zlib.crc32(piece), *((piece,) if with_ids else ())))
                    held += len(piece) if with_ids else 0
                    if len(rows) >= PIECE_ROWS or held > STRETCH:
                        yield packed(rows)
                        rows, held = [], 0
            if rows:
                yield packed(rows)

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(cut, PIECES + (", ids binary" if with_ids else ""))


def patterns(units: int, depth: int) -> list[tuple[int, ...]]:
    """All descending tuples of one to ``depth`` positive numbers that add up to ``units``."""
    out: list[tuple[int, ...]] = []

    def grow(head: tuple[int, ...], left: int, most: int, slots: int) -> None:
        if left == 0:
            out.append(head)
        elif slots:
            for x in range(min(left, most), -(-left // slots) - 1, -1):
                grow((*head, x), left - x, x, slots - 1)

    grow((), units, units, depth)
    return out


def nnls(a: np.ndarray, b: np.ndarray, rounds: int = 600) -> np.ndarray:
    """x >= 0 with least ||ax - b||, by an active set."""
    x = np.zeros(a.shape[1])
    active = np.zeros(a.shape[1], bool)
    slack = 1e-9 * max(1.0, float(np.abs(b).max(initial=0)))
    for _ in range(rounds):
        gain = a.T @ (b - a @ x)
        gain[active] = -np.inf
        best = int(gain.argmax())
        if gain[best] <= slack:
            break
        active[best] = True
        while True:
            at = np.flatnonzero(active)
            trial = np.linalg.lstsq(a[:, at], b, rcond=None)[0]
            if (trial > slack).all():
                x[:] = 0
                x[at] = trial
                break
            low = trial <= slack
            step = np.min(x[at][low] / np.maximum(x[at][low] - trial[low], 1e-300))
            x[at] += step * (trial - x[at])
            dropped = at[(x[at] <= slack) & low]
            if not len(dropped):
                dropped = at[low]
            x[dropped] = 0
            active[dropped] = False
            if not active.any():
                break
    return x


@dataclass(frozen=True)
class Plan:
    """``entries``: (lengths in a sequence, number of such sequences); ``patterned``: how many came from patterns."""

    capacity: int
    entries: list[tuple[tuple[int, ...], int]]
    patterned: int

    @property
    def sequences(self) -> int:
        return sum(n for _, n in self.entries)

    def runs(self) -> list[tuple[int, int, int, int, int]]:
        """(length, first rank, rank after the last, first sequence, offset): where the ranks of a length go."""
        used: dict[int, int] = {}
        out, base = [], 0
        for lengths, n in self.entries:
            at = 0
            for l in lengths:
                first = used.get(l, 0)
                out.append((l, first, first + n, base, at))
                used[l] = first + n
                at += l
            base += n
        return out


def make_plan(histogram: dict[int, int], capacity: int = CAPACITY, quantum: int = QUANTUM, depth: int = DEPTH) -> Plan:
    """Places for all pieces of a length histogram."""
    left = {l: n for l, n in histogram.items() if n > 0}
    units = -(-capacity // quantum)
    bins: dict[int, list[int]] = {}
    for l in sorted(left, reverse=True):
        bins.setdefault(-(-l // quantum), []).append(l)
    wanted = np.zeros(units + 1)
    for u, ls in bins.items():
        wanted[u] = sum(left[l] for l in ls)
    usable = [p for p in patterns(units, depth) if all(wanted[u] for u in p)]
    open_entries: list[tuple[tuple[int, ...], int]] = []
    if usable:
        a = np.zeros((units + 1, len(usable)))
        for j, p in enumerate(usable):
            for u in p:
                a[u, j] += 1
        weight = np.sqrt((np.arange(units + 1) + 1) / units)  # long pieces are the hard ones: fit them first
        fitted = nnls(a * weight[:, None], wanted * weight)
        for j in np.argsort(-fitted, kind="stable"):
            p, repeat = usable[j], int(np.floor(fitted[j] + 0.5))
            while repeat > 0:
                lengths, need = [], {}
                room = capacity
                for k, u in enumerate(p):  # the longest of each bin; the last slot takes what fills the sequence best
                    longest = room if k == len(p) - 1 else u * quantum
                    l = next((l for v in range(-(-longest // quantum), u - 1, -1) for l in bins.get(v, ()) if l <= longest and left.get(l, 0) > need.get(l, 0)), None)
                    if l is None:
                        break
                    lengths.append(l)
                    need[l] = need.get(l, 0) + 1
                    room -= l
                if len(lengths) < len(p):
                    break
                n = min(repeat, *(left[l] // k for l, k in need.items()))
                for l, k in need.items():
                    left[l] -= n * k
                open_entries.append((tuple(lengths), n))
                repeat -= n
    patterned = sum(n for _, n in open_entries)
    return Plan(capacity, _best_fit(open_entries, left, capacity), patterned)


def _best_fit(entries: list[tuple[tuple[int, ...], int]], left: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Put what is left, longest first, into the sequences with the least room that suffices; all on counts."""
    by_room: list[list[tuple[tuple[int, ...], int]]] = [[] for _ in range(capacity + 1)]
    for lengths, n in entries:
        by_room[capacity - sum(lengths)].append((lengths, n))
    for l in sorted((l for l, n in left.items() if n), reverse=True):
        n, room = left[l], l
        while n:
            while room <= capacity and not by_room[room]:
                room += 1
            lengths, k = by_room[room].pop() if room <= capacity else ((), -(-n // (capacity // l)))
            own = capacity - sum(lengths)
            each = own // l
            whole = min(k, n // each)
            if whole:
                by_room[own - each * l].append((lengths + (l,) * each, whole))
                n -= whole * each
            if whole < k and n and n < each:
                by_room[own - n * l].append((lengths + (l,) * n, 1))
                k, n = k - 1, 0
            if k > whole and lengths:
                by_room[own].append((lengths, k - whole))
    return [e for es in by_room for e in es]


def place(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Piece rows plus sequence_id and offset. ``cut`` is read several times: pass a stored table."""
    spark = cut.sparkSession
    histogram = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}
    runs = make_plan(histogram, capacity).runs()
    table = spark.createDataFrame(runs or [(0, 0, 0, 0, 0)], "_q_length long, _q_from long, _q_to long, _q_base long, offset long")
    shards = max(64, int(spark.conf.get("spark.sql.shuffle.partitions")))
    keyed = cut.withColumn("_q_shard", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(shards)))
    counts = keyed.groupBy("length", "_q_shard").agg(F.count("*").alias("_q_n"))
    before = Window.partitionBy("length").orderBy("_q_shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("length", "_q_shard", F.coalesce(F.sum("_q_n").over(before), F.lit(0)).alias("_q_before"))
    inside = Window.partitionBy("length", "_q_shard").orderBy("doc_id", "piece", "start", "ids_crc32")
    numbered = keyed.withColumn("_q_rank", F.row_number().over(inside) - 1).join(bases, ["length", "_q_shard"])
    rank = F.col("_q_rank") + F.col("_q_before")
    return (
        numbered.join(F.broadcast(table), (F.col("length") == F.col("_q_length")) & (rank >= F.col("_q_from")) & (rank < F.col("_q_to")))
        .withColumn("sequence_id", F.col("_q_base") + rank - F.col("_q_from"))
        .select(*cut.columns, "sequence_id", "offset")
    )


def pack(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """Tokenize, cut, plan and place all documents; see the module text."""
    scratch = runtime.Scratch(docs.sparkSession)
    return place(scratch.save(pieces(docs, capacity, path, with_ids), "pieces"), capacity)
