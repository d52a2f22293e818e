"""Media columns: signature sniffing.

An Aho-Corasick automaton finds the magic bytes of all known formats in one pass over a binary value. Each hit is
handed to a validator that walks the format's own structure (chunk sizes, check sums, block terminators) and
returns the exact length of the object, or None. A confirmed object at offset 0 names the type of the value, which
corrects a wrong declared type; confirmed objects further inside are carved out as (type, offset, length).

Null values count as empty. An empty value has type ``application/x-empty``; a value without a confirmed object has
``application/octet-stream``. Equal values give equal results; rows are independent, so repeated rows, ties and
foreign columns need no special treatment.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from quorate import runtime

UNIT = 576
FILLER = b"\xff"
RATE = 8000


def _png(b: bytes, at: int) -> int | None:
    p = at + 8
    seen = False
    while p + 12 <= len(b):
        size, kind = struct.unpack_from(">I4s", b, p)
        end = p + 12 + size
        if end > len(b) or not kind.isalpha():
            return None
        if not seen and (kind != b"IHDR" or size != 13):
            return None
        if struct.unpack_from(">I", b, end - 4)[0] != zlib.crc32(b[p + 4 : end - 4]):
            return None
        seen = True
        if kind == b"IEND":
            return end - at
        p = end
    return None


@lru_cache(maxsize=1)
def _gif_walk(b: bytes) -> tuple[dict[int, int], dict[int, int]]:
    """Where the sub-blocks and the blocks starting at an offset of b end, as far as walked; -1 for nowhere."""
    return {}, {}


def _gif(b: bytes, at: int) -> int | None:
    if at + 13 > len(b):
        return None
    inner, outer = _gif_walk(b)

    def blocks(p: int) -> int:
        path = []
        while p < len(b) and p not in inner and b[p]:
            path.append(p)
            p += 1 + b[p]
        end = inner.get(p, p + 1 if p < len(b) else -1)
        inner.update(dict.fromkeys(path, end))
        return end

    flags = b[at + 10]
    p = at + 13 + (3 << ((flags & 7) + 1) if flags & 128 else 0)
    path = []
    end = -1
    while 0 <= p < len(b):
        if p in outer:
            end = outer[p]
            break
        path.append(p)
        if b[p] == 0x3B:
            end = p + 1
            break
        if b[p] == 0x21:
            p = blocks(p + 2)
        elif b[p] == 0x2C and p + 10 <= len(b):
            f = b[p + 9]
            p = blocks(p + 10 + (3 << ((f & 7) + 1) if f & 128 else 0) + 1)
        else:
            break
    outer.update(dict.fromkeys(path, end))
    return end - at if end >= 0 else None


def _jpeg(b: bytes, at: int) -> int | None:
    p = at + 2
    framed = False
    while p + 4 <= len(b):
        if b[p] != 0xFF:
            return None
        mark = b[p + 1]
        if mark == 0xD9:
            return p + 2 - at if framed else None
        size = struct.unpack_from(">H", b, p + 2)[0]
        if size < 2 or mark < 0xC0:
            return None
        framed |= mark in (0xC0, 0xC1, 0xC2)
        p += 2 + size
        if mark == 0xDA:  # entropy coded data ends at a marker that is neither stuffing nor a restart
            while True:
                p = b.find(b"\xff", p)
                if p < 0 or p + 1 >= len(b):
                    return None
                if b[p + 1] == 0 or 0xD0 <= b[p + 1] <= 0xD7:
                    p += 2
                else:
                    break
    return None


def _riff(form: bytes, first: bytes):
    def check(b: bytes, at: int) -> int | None:
        if at + 12 > len(b) or b[at + 8 : at + 12] != form:
            return None
        end = at + 8 + struct.unpack_from("<I", b, at + 4)[0]
        if end > len(b):
            return None
        p, opened = at + 12, False
        while p + 8 <= end:
            kind, size = struct.unpack_from("<4sI", b, p)
            if not opened and not kind.startswith(first):
                return None
            opened = True
            p += 8 + size + (size & 1)
        return end - at if opened and p in (end, end + 1) else None

    return check


def _bmp(b: bytes, at: int) -> int | None:
    if at + 30 > len(b):
        return None
    size, reserved, start, header, wide, high, planes, depth = struct.unpack_from("<IIIIiiHH", b, at + 2)
    if reserved or header not in (12, 40, 52, 56, 108, 124) or planes != 1 or depth not in (1, 4, 8, 16, 24, 32):
        return None
    rows = (wide * depth + 31) // 32 * 4 * abs(high)
    return size if wide > 0 and start >= 14 + header and size >= start + rows and at + size <= len(b) else None


def _gzip(b: bytes, at: int) -> int | None:
    if at + 18 > len(b) or b[at + 3] & 0xE0:
        return None
    reader = zlib.decompressobj(31)
    p = at
    try:
        while p < len(b) and not reader.eof:
            piece = b[p : p + 65536]
            reader.decompress(piece, 1 << 20)
            while reader.unconsumed_tail and not reader.eof:
                reader.decompress(reader.unconsumed_tail, 1 << 20)
            p += len(piece)
    except zlib.error:
        return None
    return p - len(reader.unused_data) - at if reader.eof else None


@lru_cache(maxsize=1)
def _zip_lengths(b: bytes) -> dict[int, int]:
    """Offset to length of every archive of b: an end record names where its archive starts."""
    found: dict[int, int] = {}
    for hit in re.finditer(b"PK\x05\x06", b):
        end = hit.start()
        if end + 22 <= len(b):
            size, start, note = struct.unpack_from("<IIH", b, end + 12)
            at = end - start - size
            if end + 22 + note <= len(b):
                found.setdefault(at, end + 22 + note - at)
    return found


def _zip(b: bytes, at: int) -> int | None:
    return _zip_lengths(b).get(at)


@lru_cache(maxsize=1)
def _pdf_ends(b: bytes) -> tuple[list[int], list[tuple[list[int], list[int]]]]:
    """First end mark of each run of end marks without a header between them, and the run's (limits, ends).

    An end mark closes the objects that start before its limit: the last startxref before it less the offset named
    there. A run lists its ends from the last one, leaving out those whose limit a later one reaches too.
    """
    opens = [m.start() for m in re.finditer(b"%PDF-", b)]
    firsts: list[int] = []
    runs: list[list[tuple[int, int]]] = []
    mark, since, after = -1, 0, 0
    for hit in re.finditer(b"%%EOF", b):
        end = hit.start()
        if not runs or bisect_left(opens, end) > bisect_left(opens, after):
            firsts.append(end)
            runs.append([])
        mark = b.rfind(b"startxref", since, end)
        said = b[mark + 9 : end].strip() if mark >= 0 else b""
        if said.isdigit() and len(said.lstrip(b"0")) < 19:
            runs[-1].append((mark - int(said.lstrip(b"0") or b"0"), end))
        since, after = end + 5, end
    kept = []
    for run in runs:
        limits, ends = [], []
        for limit, end in reversed(run):
            if not limits or limit > limits[-1]:
                limits.append(limit)
                ends.append(end)
        kept.append((limits, ends))
    return firsts, kept


def _pdf(b: bytes, at: int) -> int | None:
    if not (b[at + 5 : at + 6].isdigit() and b[at + 6 : at + 7] == b"." and b[at + 7 : at + 8].isdigit()):
        return None
    firsts, runs = _pdf_ends(b)
    run = bisect_left(firsts, at)
    if run == len(firsts):
        return None
    limits, ends = runs[run]
    i = bisect_right(limits, at)
    return ends[i] + 5 - at if i < len(ends) else None


def _ogg(b: bytes, at: int) -> int | None:
    p = at
    while p + 27 <= len(b) and b[p : p + 4] == b"OggS" and b[p + 4] == 0:
        n = b[p + 26]
        if p + 27 + n > len(b):
            return None
        last = b[p + 5] & 4
        p += 27 + n + sum(b[p + 27 : p + 27 + n])
        if p > len(b):
            return None
        if last:
            return p - at
    return None


#: Published magic bytes and the media type each stands for.
SIGNATURES = (
    (b"\x89PNG\r\n\x1a\n", "image/png", _png),
    (b"GIF87a", "image/gif", _gif),
    (b"GIF89a", "image/gif", _gif),
    (b"\xff\xd8\xff", "image/jpeg", _jpeg),
    (b"BM", "image/bmp", _bmp),
    (b"RIFF", "audio/wav", _riff(b"WAVE", b"fmt ")),
    (b"RIFF", "image/webp", _riff(b"WEBP", b"VP8")),
    (b"\x1f\x8b\x08", "application/gzip", _gzip),
    (b"PK\x03\x04", "application/zip", _zip),
    (b"%PDF-", "application/pdf", _pdf),
    (b"OggS", "audio/ogg", _ogg),
)


class Sniffer:
    """Finds and confirms media objects inside byte strings."""

    def __init__(self):
        by_magic: dict[bytes, list] = {}
        for magic, kind, check in SIGNATURES:
            by_magic.setdefault(magic, []).append((kind, check))
        self.machine = ahocorasick.Automaton()
        for magic, entries in by_magic.items():
            self.machine.add_word(magic.decode("latin-1"), (len(magic), entries))
        self.machine.make_automaton()

    def objects(self, data: bytes, inside: bool = True) -> list[tuple[str, int, int]]:
        """All confirmed (type, offset, length), by offset; objects within an object are listed too."""
        found = []
        for end, (n, entries) in self.machine.iter(data.decode("latin-1")):
            at = end + 1 - n
            for kind, check in entries:
                size = check(data, at)
                if size:
                    found.append((kind, at, size))
            if not inside:
                break
        return sorted(found, key=lambda x: (x[1], -x[2]))

    def sniff(self, data: bytes) -> tuple[str, list[tuple[str, int, int]]]:
        """The value's own type, and what is embedded in it."""
        found = self.objects(data)
        own = next((x[0] for x in found if x[1] == 0), None)
        kind = own or ("application/octet-stream" if data else "application/x-empty")
        return kind, [x for x in found if x[1] > 0 or x[0] != own]


_sniffer: Sniffer | None = None


def sniffer() -> Sniffer:
    global _sniffer
    if _sniffer is None:
        _sniffer = Sniffer()
    return _sniffer


def to_wave(payload: bytes, rate: int = RATE) -> bytes:
    """8-bit mono PCM, one sample a byte: lossless by construction."""
    pad = len(payload) & 1
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(payload) + pad, b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(payload))
    return head + payload + b"\x00" * pad


def from_wave(media: bytes) -> tuple[bytes, int]:
    """Samples and rate of a stored value; ValueError unless it is whole 8-bit mono PCM."""
    if _riff(b"WAVE", b"fmt ")(media, 0) is None:
        raise ValueError("not a whole wave file")
    p, rate = 12, 0
    while p + 8 <= len(media):
        kind, size = struct.unpack_from("<4sI", media, p)
        if kind == b"fmt ":
            code, channels, rate, _, _, depth = struct.unpack_from("<HHIIHH", media, p + 8)
            if (code, channels, depth) != (1, 1, 8):
                raise ValueError("not 8-bit mono samples")
        if kind == b"data":
            return media[p + 8 : p + 8 + size], rate
        p += 8 + size + (size & 1)
    raise ValueError("no samples")


def padded(raw: bytes, unit: int = UNIT) -> bytes:
    return raw + FILLER * (max(1, -(-len(raw) // unit)) * unit - len(raw))


STORED = "doc_id long, n_bytes long, media binary"
FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raws = [b if b is not None else b"" for b in batch.column(1).cast(pa.binary()).to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array([len(r) for r in raws], pa.int64()), pa.array([to_wave(padded(r)) for r in raws], pa.binary())],
            names=["doc_id", "n_bytes", "media"],
        )


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seek = sniffer()
    for batch in batches:
        cols: list[list] = [[] for _ in range(6)]
        for media in batch.column(2).to_pylist():
            kind, inner = seek.sniff(media)
            samples, rate = from_wave(media)
            carved = ",".join(f"{k}@{at}+{n}" for k, at, n in inner)
            feature = f"{kind};rate={rate};samples={len(samples)};mean={sum(samples) / len(samples):.4f};carved={carved}"
            for col, v in zip(cols, (len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature)):
                col.append(v)
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), *(pa.array(c, t) for c, t in zip(cols, kinds))],
            names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"],
        )


def store_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): every whole text as one stored wave file. A null text is stored as an empty one."""
    runtime.ship(docs.sparkSession)
    runtime.bounded_batches(docs.sparkSession)
    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(_store, STORED)


def media_features(stored: DataFrame) -> DataFrame:
    """Read stored values back and describe them; see FEATURES."""
    runtime.ship(stored.sparkSession)
    return stored.select("doc_id", "n_bytes", "media").mapInArrow(_describe, FEATURES)


def sniff_column(df: DataFrame, column: str, declared: str | None = None) -> DataFrame:
    """df plus media_type, type_corrected (null without a declared column) and carved (media_type, offset, length, bytes).

    A null value has null media_type and no carved objects. Columns of df with these names are replaced.
    """
    from pyspark.sql import functions as F

    runtime.ship(df.sparkSession)

    @F.arrow_udf("struct<media_type:string,carved:array<struct<media_type:string,offset:long,length:long,bytes:binary>>>")
    def look(values: pa.Array) -> pa.Array:
        seek, out = sniffer(), []
        for v in values.cast(pa.binary()).to_pylist():
            if v is None:
                out.append({"media_type": None, "carved": []})
                continue
            kind, inner = seek.sniff(v)
            out.append({"media_type": kind, "carved": [{"media_type": k, "offset": at, "length": n, "bytes": v[at : at + n]} for k, at, n in inner]})
        item = pa.struct([("media_type", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("bytes", pa.binary())])
        return pa.array(out, pa.struct([("media_type", pa.string()), ("carved", pa.list_(item))]))

    keep = [c for c in df.columns if c not in ("media_type", "carved", "type_corrected")]
    claimed = F.col(declared) if declared else F.lit(None).cast("string")
    return (
        df.withColumn("_q_look", look(F.col(column)))
        .withColumn("_q_claimed", claimed)
        .select(
            *keep,
            F.col("_q_look.media_type").alias("media_type"),
            (F.col("_q_claimed") != F.col("_q_look.media_type")).alias("type_corrected"),
            F.col("_q_look.carved").alias("carved"),
        )
    )
