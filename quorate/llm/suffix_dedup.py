"""Removal of repeated passages with blockwise difference-cover suffix sorting.

Every byte covered by a 50-byte string that also starts in a document with a smaller doc_id goes. A suffix array of all
bytes of a corpus would be shipped and sorted many times its size, so suffixes are first dealt into buckets that only
hold what may repeat, without losing anything:

1. Each 50-byte window names its anchor, the 24-byte piece in it of least hash. Equal windows have equal anchors at
   equal offsets. Documents send one 40-bit hash for each anchor (about one anchor in 14 bytes), packed, each once for
   every ``FLUSH`` bytes of text; anchors that several documents have come back as a flag. A chance flag costs work, not
   correctness.
2. Documents send the text around flagged anchors, once for each distinct text in a batch, to the anchor's bucket. There
   the windows of all texts are suffix-sorted (see blockwise); neighbours with 50 common bytes are one string, whose
   least doc_id decides. An anchor that stands in very many documents has no bucket of its own: its windows are dealt
   out one by one, by their hash, and are sorted in the same way.
3. Answers are joined to the documents, which drop the covered bytes. Texts are shuffled once: the same exchange serves
   steps 2 and 3.

Whole copies need no windows: all of a copy's bytes go if a smaller doc_id has the same text of 50 bytes or more; they
send no texts in step 2.

A null text is empty. Rows with a null doc_id are neither cut nor do they cut others. Rows with equal doc_ids do not
cut each other. Texts may be of any length a string can have; what a task holds is bounded by ``PART_BYTES``, by
``FLUSH`` and by its longest text. Empty tables give empty results; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime
from quorate.llm.blockwise import classes
from quorate.llm.shingles import mixed

SPAN = 50
GRAM = 24
REACH = SPAN - GRAM  # how far a window can begin before its anchor
FLUSH = 16 << 20  # bytes of text whose anchors are packed together
PART_BYTES = 128 << 20  # bytes of text whose anchors meet in one task
CHUNK = 30_000
HOT = 200_000  # an anchor with more texts than this is dealt out by windows
MAX_HOT = 4_000_000  # so that hot anchors, sent to all tasks, take at most 8 bytes each of this; HOT grows instead
SALTS = 16

_BASE = 0x9E3779B97F4A7C15 | 1


def _power(n: int) -> np.uint64:
    return np.uint64(pow(_BASE, n, 1 << 64))


def _grown(a: np.ndarray, la: int, b: np.ndarray, lb: int, n: int) -> np.ndarray:
    """Hashes of la + lb bytes from those of la and, la further on, lb bytes."""
    size = n - la - lb + 1
    return a[:size] * _power(lb) + b[la : la + size]


def units(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(key, place, first start, last start) of every unit: a run of windows with one anchor."""
    n = len(raw)
    if n < SPAN:
        none = np.empty(0, np.int64)
        return none.astype(np.uint64), none, none, none
    h = np.frombuffer(raw, np.uint8).astype(np.uint64) + np.uint64(1)
    for size in (1, 2, 4):
        h = _grown(h, size, h, size, n)
    gram = mixed(_grown(_grown(h, 8, h, 8, n), 16, h, 8, n) * np.uint64(_BASE))
    low = np.uint64((1 << 31) - 1)
    key = (gram & ~low) | np.arange(len(gram), dtype=np.uint64)
    for d in (1, 2, 4, 8):
        key = np.minimum(key[:-d], key[d:])
    key = np.minimum(key[: len(key) - REACH + 15], key[REACH - 15 :])
    at = (key & low).astype(np.int64)
    first = np.concatenate(([0], np.flatnonzero(at[1:] != at[:-1]) + 1))
    last = np.concatenate((first[1:] - 1, [len(at) - 1]))
    anchor = at[first]
    return gram[anchor], anchor, first, last


def dealt(keys: np.ndarray, parts: int) -> np.ndarray:
    """The task in which a key's documents meet."""
    return ((keys & np.uint64(0xFFFFFF)) % np.uint64(parts)).astype(np.int64)


def short_name(keys: np.ndarray, parts: int) -> np.ndarray:
    """What a task knows of a key: 40 bits and the task itself."""
    return (keys & ~np.uint64(0xFFFFFF)) | dealt(keys, parts).astype(np.uint64)


def pack_five(keys: np.ndarray) -> bytes:
    """The upper 40 bits of each key."""
    return (keys >> np.uint64(24)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5].tobytes()


def unpack_five(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 5, 8), np.uint8)
    out[:, 3:] = np.frombuffer(raw, np.uint8).reshape(-1, 5)
    return out.view("<u8").ravel().astype(np.uint64)


def pack_places(at: np.ndarray) -> bytes:
    """Ascending numbers below 2^32 as gaps, one plane of bytes after the other, so that small gaps compress well."""
    return np.diff(at, prepend=0).astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def unpack_places(raw: bytes) -> np.ndarray:
    planes = np.frombuffer(raw, np.uint8).reshape(4, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view("<u4").ravel(), dtype=np.int64)


def _identity(docs: DataFrame) -> DataFrame:
    """(doc_id, k, text): k tells rows with one doc_id and different texts apart and is never null."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"))
    return rows.select("doc_id", F.xxhash64("doc_id", "text").alias("k"), "text")


PACKED = "part int, token long, kind int, a binary, b binary, c binary"
KEYS, KNOWN, NAMES = 0, 1, 2
_PACKED_KINDS = (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary())


def _batch(rows: list[tuple], kinds: tuple, names: str) -> pa.RecordBatch:
    columns = [pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * len(kinds), kinds)]
    return pa.RecordBatch.from_arrays(columns, names=[n.split()[0] for n in names.split(", ")])


def _anchors(parts: int, flush: int):
    """Anchors of all documents. Every ``flush`` bytes of text give one row for each task with the keys that one document
    has (a: keys, b: their places) and those that several have (c: keys and how often), one row of places known to be
    shared, and one row that says which places belong to which document."""

    def rows_of(token: int, docs: list[int], names: list[int], found: list[np.ndarray]) -> Iterator[tuple]:
        sizes = np.array([len(f) for f in found])
        keys = np.concatenate(found)
        if not len(keys):
            return
        doc = np.repeat(np.arange(len(found)), sizes)
        order = np.argsort(keys, kind="stable")
        k, d = keys[order], doc[order]
        starts = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
        count = np.diff(np.append(starts, len(k)))
        several = np.minimum.reduceat(d, starts) != np.maximum.reduceat(d, starts)
        single = np.sort(order[np.repeat(~several, count)])
        known = np.sort(order[np.repeat(several, count)])
        shared, often = k[starts][several], np.minimum(count[several], 65535).astype("<u2")
        part, shared_part = dealt(keys[single], parts), dealt(shared, parts)
        by, shared_by = np.argsort(part, kind="stable"), np.argsort(shared_part, kind="stable")
        edges = np.searchsorted(part[by], np.arange(parts + 1))
        shared_edges = np.searchsorted(shared_part[shared_by], np.arange(parts + 1))
        for p in np.union1d(part, shared_part).tolist():
            own = single[by[edges[p] : edges[p + 1]]]
            more = shared_by[shared_edges[p] : shared_edges[p + 1]]
            yield p, token, KEYS, pack_five(keys[own]), pack_places(own), pack_five(shared[more]) + often[more].tobytes()
        home = token % parts
        if len(known):
            yield home, token, KNOWN, None, pack_places(known), None
        yield home, token, NAMES, np.array(docs, "<i8").tobytes(), np.array(names, "<i8").tobytes(), sizes.astype("<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        token = TaskContext.get().partitionId() << 32  # a task that runs again numbers its rows alike
        docs: list[int] = []
        names: list[int] = []
        found: list[np.ndarray] = []
        size = 0
        for batch in batches:
            for doc, name, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary())):
                raw = text.as_buffer()
                docs.append(doc)
                names.append(name)
                found.append(units(raw)[0])
                size += len(raw)
                if size >= flush:
                    yield _batch(list(rows_of(token, docs, names, found)), _PACKED_KINDS, PACKED)
                    token, docs, names, found, size = token + 1, [], [], [], 0
        if docs:
            yield _batch(list(rows_of(token, docs, names, found)), _PACKED_KINDS, PACKED)

    return run


FLAGS = "token long, kind int, a binary, b binary, c binary, hot long"
_FLAG_KINDS = (pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int64())


def _flagged(hot_above: int):
    """Places whose key stands in several documents; rows with ``hot`` name a key of more than hot_above texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple]] = {}
        for batch in batches:
            parts, tokens, kinds, *rest = (batch.column(i).to_pylist() for i in range(6))
            passed = []
            for part, token, kind, a, b, c in zip(parts, tokens, kinds, *rest):
                if kind == KEYS:
                    held.setdefault(part, []).append((token, a, b, c))
                else:
                    passed.append((token, kind, a, b, c, None))
            if passed:
                yield _batch(passed, _FLAG_KINDS, FLAGS)
        while held:
            part, rows = held.popitem()
            yield _batch(flagged_places(part, rows, hot_above), _FLAG_KINDS, FLAGS)

    return run


def flagged_places(part: int, rows: list[tuple[int, bytes, bytes, bytes]], hot_above: int) -> list[tuple]:
    """FLAGS rows of one task's keys; see ``_anchors``."""
    n = [len(a) // 5 for _, a, _, _ in rows]
    m = [len(c) // 7 for _, _, _, c in rows]
    keys = unpack_five(b"".join([a for _, a, _, _ in rows] + [c[: 5 * k] for (_, _, _, c), k in zip(rows, m)]))
    which = np.repeat(np.concatenate([np.arange(len(rows)), np.arange(len(rows))]), n + m)
    often = np.ones(len(keys), np.int64)
    often[sum(n) :] = np.frombuffer(b"".join(c[5 * k :] for (_, _, _, c), k in zip(rows, m)), "<u2")
    order = np.argsort(keys, kind="stable")
    k, w = keys[order], which[order]
    starts = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
    if not len(keys):
        return []
    several = np.minimum.reduceat(w, starts) != np.maximum.reduceat(w, starts)
    total = np.add.reduceat(often[order], starts)
    out: list[tuple] = [(None, None, None, None, None, h) for h in (k[starts[total > hot_above]] | np.uint64(part)).view(np.int64).tolist()]
    flag = np.zeros(len(keys), bool)
    flag[order] = np.repeat(several, np.diff(np.append(starts, len(k))))
    ends = np.cumsum(n)
    for (token, _, b, _), low, high in zip(rows, ends - n, ends):
        if flag[low:high].any():
            out.append((token, KNOWN, None, pack_places(unpack_places(b)[flag[low:high]]), None, None))
    return out


def _gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, k, ords): the flagged units of each document. Rows come sorted by token."""
    kinds, names = (pa.int64(), pa.int64(), pa.binary()), "doc_id long, k long, ords binary"

    def done(rows: list[tuple]) -> list[tuple]:
        named = next(((a, b, c) for kind, a, b, c in rows if kind == NAMES), None)
        places = [unpack_places(b) for kind, _, b, _ in rows if kind == KNOWN]
        if named is None or not places:
            return []
        at = np.sort(np.concatenate(places))
        docs, keys, sizes = (np.frombuffer(x, t) for x, t in zip(named, ("<i8", "<i8", "<u4")))
        ends = np.cumsum(sizes, dtype=np.int64)
        edges = np.searchsorted(at, ends)
        lows = np.concatenate(([0], edges[:-1]))
        return [(docs[i].item(), keys[i].item(), (at[lows[i] : edges[i]] - (ends[i] - sizes[i])).astype("<u4").tobytes()) for i in np.flatnonzero(edges > lows)]

    held: list[tuple] = []
    token = None
    for batch in batches:
        out: list[tuple] = []
        for t, *row in zip(*(batch.column(i).to_pylist() for i in range(5))):
            if t != token:
                out += done(held)
                held, token = [], t
            held.append(tuple(row))
        yield _batch(out, kinds, names)
    yield _batch(done(held), kinds, names)


CONTEXTS = "key long, rel int, body binary, doc_id long, k long, start int, mask int"
_CONTEXT_KINDS = (pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.int64(), pa.int32(), pa.int32())


def _contexts(hot: np.ndarray, parts: int):
    """The texts around flagged units. ``mask`` is set where a text needs no bucket: the batch has it with a smaller
    doc_id. The windows of hot keys go out one by one, each with its own hash as key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen: dict[tuple, list] = {}
            for doc, k, text, ords in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()), batch.column(3).to_pylist()):
                raw = text.as_py()
                keys, anchor, first, last = units(raw)
                at = np.unique(np.frombuffer(ords, "<u4"))
                at = at[at < len(keys)]
                is_hot = np.isin(short_name(keys[at], parts), hot) if len(hot) else np.zeros(len(at), bool)
                cold = at[~is_hot]
                for key, a, s, e in zip(keys[cold].view(np.int64).tolist(), anchor[cold].tolist(), first[cold].tolist(), last[cold].tolist()):
                    seen.setdefault((key, a - s, raw[s : e + SPAN]), []).append((doc, k, s))
                for s, e in zip(first[at[is_hot]].tolist(), last[at[is_hot]].tolist()):
                    for w in range(s, e + 1):
                        body = raw[w : w + SPAN]
                        seen.setdefault((int.from_bytes(hashlib.blake2b(body, digest_size=8).digest(), "little", signed=True), -1, body), []).append((doc, k, w))
            rows: list[tuple] = []
            for (key, rel, body), where in seen.items():
                where.sort()
                low = where[0][0]
                full = (1 << (len(body) - SPAN + 1)) - 1
                for doc, k, s in where:
                    rows.append((key, rel, b"", doc, k, s, full) if doc > low else (key, rel, body, doc, k, s, None))
            yield _batch(rows, _CONTEXT_KINDS, CONTEXTS)

    return run


ANSWERS = "doc_id long, k long, start int, mask int"


def resolve(rows: list[tuple[int, int, bytes, int]]) -> list[int]:
    """For (key, rel, body, doc_id) rows with whole keys: bits of the windows that a smaller doc_id has."""
    ids: dict[tuple, int] = {}
    least: list[int] = []
    which = []
    for key, rel, body, doc in rows:
        i = ids.setdefault((key, rel, body), len(ids))
        if i == len(least):
            least.append(doc)
        elif doc < least[i]:
            least[i] = doc
        which.append(i)
    texts = list(ids)
    several: dict[int, int] = {}
    for key, _, _ in texts:
        several[key] = several.get(key, 0) + 1
    low: list[np.ndarray | None] = [None] * len(texts)
    open_ids = [i for i, t in enumerate(texts) if several[t[0]] > 1]
    if open_ids:
        block = b"".join(texts[i][2] for i in open_ids)
        sizes = np.array([len(texts[i][2]) for i in open_ids])
        count = sizes - SPAN + 1
        begin = np.cumsum(sizes) - sizes
        starts = np.repeat(begin, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        label = classes(block, starts, SPAN)
        best = np.full(int(label.max()) + 1, np.iinfo(np.int64).max)
        np.minimum.at(best, label, np.repeat(np.array([least[i] for i in open_ids], np.int64), count))
        for i, part in zip(open_ids, np.split(best[label], np.cumsum(count)[:-1])):
            low[i] = part
    weights = 1 << np.arange(REACH + 2)
    out = []
    for (_, _, body, doc), i in zip(rows, which):
        part = low[i]
        if part is None:
            out.append((1 << (len(body) - SPAN + 1)) - 1 if least[i] < doc else 0)
        else:
            out.append(int(weights[: len(part)][part < doc].sum()))
    return out


def _answers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by key; whole keys are resolved together, some thousands of texts at a time."""
    held: list[tuple] = []

    def flush(rows: list[tuple]) -> pa.RecordBatch:
        masks = resolve([(r[0], r[1], r[2], r[3]) for r in rows])
        kept = [(r[3], r[4], r[5], m) for r, m in zip(rows, masks) if m]
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*kept) if kept else [[]] * 4, kinds)], names=["doc_id", "k", "start", "mask"])

    for batch in batches:
        held.extend(zip(*(batch.column(i).to_pylist() for i in range(6))))
        if len(held) > CHUNK:
            last = held[-1][0]
            cut = len(held)
            while cut and held[cut - 1][0] == last:
                cut -= 1
            if cut:
                yield flush(held[:cut])
                held = held[cut:]
    if held:
        yield flush(held)


REMOVED = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def covered(n: int, starts: list[int], masks: list[int]) -> np.ndarray:
    """Which of n bytes lie in a removed window."""
    s, m = np.array(starts, np.int64), np.array(masks, np.int64)
    which, bit = np.nonzero((m[:, None] >> np.arange(REACH + 1)) & 1)
    at = s[which] + bit
    edge = np.bincount(at, minlength=n + 1) - np.bincount(at + SPAN, minlength=n + 1)
    return np.cumsum(edge[:-1]) > 0


def _answers_and_known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Answers already known in the batch that sent them pass through; the others are resolved."""
    passed: list[pa.RecordBatch] = []

    def open_rows() -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known = batch.column(6).is_valid()
            passed.append(batch.filter(known).select(["doc_id", "k", "start", "mask"]))
            yield batch.filter(pa.compute.invert(known))

    import pyarrow.compute  # noqa: F401

    for answer in _answers(open_rows()):
        yield answer
        while passed:
            yield passed.pop()
    while passed:
        yield passed.pop()


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out: list[tuple] = []
        for doc, text, copy, found in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()), batch.column(2).to_pylist(), batch.column(3).to_pylist()):
            raw = text.as_buffer()
            found = [f for f in found or () if f["doc_id"] == doc]
            if not copy and not found:
                out.append((doc, len(raw), 0, 0, hashlib.sha256(raw).hexdigest()))
                continue
            gone = np.ones(len(raw), bool) if copy else covered(len(raw), [f["start"] for f in found], [f["mask"] for f in found])
            kept = np.frombuffer(raw, np.uint8)[~gone]
            spans = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
            out.append((doc, len(raw), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
        yield _batch(out, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()), REMOVED)


def _copies(long: DataFrame) -> DataFrame:
    """(doc_id, k) of documents whose whole text a smaller doc_id has. Large groups of copies are dealt over salts."""
    names = long.select("doc_id", "k", F.md5(F.col("text").cast("binary")).alias("h"))
    firsts = names.groupBy("h").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high")
    salted = firsts.select("h", "low", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    return names.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(salted, ["h", "salt"]).where("doc_id > low").select("doc_id", "k").distinct()


def remove_repeats(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    scratch = runtime.Scratch(spark)
    whole = _identity(docs)
    long = whole.where(F.col("doc_id").isNotNull() & (F.octet_length("text") >= SPAN))
    copies = scratch.save(_copies(long), "copies")
    size = long.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = max(least, -(-size // PART_BYTES))
    packed = long.select("doc_id", "k", "text").mapInArrow(_anchors(parts, FLUSH), PACKED)
    flags = scratch.save(packed.repartition(parts, "part").mapInArrow(_flagged(max(HOT, size // MAX_HOT)), FLAGS), "flags")
    named = flags.where("hot is not null").select("hot").distinct().collect()  # at most MAX_HOT numbers, as HOT grows with the input
    hot = np.sort(np.array([r["hot"] for r in named], np.int64)).view(np.uint64)

    homes = flags.where("token is not null").select("token", "kind", "a", "b", "c").repartition(parts, "token").sortWithinPartitions("token")
    wanted = homes.mapInArrow(_gathered, "doc_id long, k long, ords binary").join(copies, ["doc_id", "k"], "left_anti").select("k", "ords")
    base = whole.repartition(parts, "k")
    texts = base.join(wanted.groupBy("k").agg(F.first("ords").alias("ords")), "k").select("doc_id", "k", "text", "ords")
    contexts = texts.mapInArrow(_contexts(hot, parts), CONTEXTS)
    dealt_out = contexts.repartition(parts, F.when(F.col("mask").isNull(), F.col("key")).otherwise(F.xxhash64("doc_id", "start"))).sortWithinPartitions("key")
    answers = dealt_out.mapInArrow(_answers_and_known, ANSWERS)
    found = answers.groupBy("k").agg(F.collect_list(F.struct("doc_id", "start", "mask")).alias("found"))
    whole_copies = copies.groupBy("k").agg(F.lit(True).alias("copy"))
    marked = base.join(whole_copies, "k", "left").join(found, "k", "left")
    return marked.select("doc_id", "text", F.coalesce("copy", F.lit(False)).alias("copy"), "found").mapInArrow(_cut, REMOVED)
