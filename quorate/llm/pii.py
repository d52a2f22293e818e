"""Personal data by candidate gradient boosting.

Generators of high recall propose spans, which may overlap: the four base kinds, written-out e-mail addresses,
national phone numbers with or without a trunk zero, IPv6 addresses (compressed ones too), grouped numbers that look like cards. Boosted trees judge each proposal on its
format (lengths, groups, separators, check digits) and its context (the words before it, the characters around it).
They are trained on generated findings: genuine-looking data in sentences against versions, dates, order numbers,
digests and the like. Their log-odds are calibrated on a part kept aside, and each kind's threshold is the highest one
that keeps ``KEPT`` of the findings of the lowest one that reaches ``PRECISION`` there. Base spans are facts of format and always stay.

Offsets count code points; ends are exclusive. A null text is an empty one, without spans. Repeated rows are judged
alike, rows with a null doc_id too. Long texts take time in proportion to their length. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import ipaddress
import random
import re
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from quorate import runtime
from quorate.llm.toxicity import logistic
from quorate.llm.trees import Tree, boost

KINDS = ("email", "ip", "card", "phone")
PRECISION = 0.98
KEPT = 0.99
CONTEXT = 40

# The base patterns. The look-behind of the second only skips starts inside a run of digits, which can
# never be leftmost; it keeps long runs linear.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

_NAME, _AT = r"[A-Za-z0-9._%+-]{1,64}\s?", r"(?:\[at\]|\(at\)|\{at\}|\bat\b)"
_HOST = r"\s?[A-Za-z0-9-]{1,63}(?:\s?(?:\[dot\]|\(dot\)|\{dot\}|\bdot\b|\.)\s?[A-Za-z0-9-]{2,63}){1,3}"
_SPELT = re.compile(_NAME + _AT + _HOST, re.I)
_SPELT_TAIL = re.compile(_AT + _HOST, re.I)
_SPELT_NAME = re.compile(_NAME + r"\Z", re.I)
_NATIONAL = re.compile(r"(?<![\w+.-])(?:\([0-9]{2,4}\)[ -]?|[0-9]{2,4}[ .-])[0-9]{3,4}(?:[ .-][0-9]{2,4}){1,2}(?![\w.-]*[0-9])")
_TRUNK = re.compile(r"(?<![\w+.-])0[1-9][0-9]{1,4}(?:[ ./-]| - )[0-9]{2,4}(?:[ -]?[0-9]{2,4}){1,3}(?![\w.-]*[0-9])")
_IP6 = re.compile(r"(?<![\w:.])(?:[0-9A-Fa-f]{0,4}:){2,8}(?:[0-9A-Fa-f]{0,4}|[0-9]{1,3}(?:\.[0-9]{1,3}){3})(?![\w:])")
_DIGIT = re.compile(r"[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        v = ord(d) - 48
        if i & 1:
            v = v * 2 - 9 * (v > 4)
        total += v
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost, not overlapping; walks from each @ so that long words without one cost nothing."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    return out


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """The spans of the four base kinds, by start and then kind."""
    out = [("email", a, b) for a, b in _emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        for m in _IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m.group().split(".")):
                out.append(("ip", m.start(), m.end()))
        for m in _CARD.finditer(text):
            if 12 <= m.end() - m.start() and 12 <= len(d := _digits(m.group())) <= 19 and luhn(d):
                out.append(("card", m.start(), m.end()))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 9 <= len(_digits(m.group())) <= 15:
                    out.append(("phone", m.start(), m.end()))
    return sorted(out, key=_order)


def _order(span: tuple[str, int, int]) -> tuple[int, int, int]:
    return span[1], KINDS.index(span[0]), span[2]


def _spelt(text: str) -> Iterator[tuple[str, int, int]]:
    """What _SPELT finds, by walking from each ``at`` that a domain follows."""
    free, tail = 0, _SPELT_TAIL.search(text)
    while tail:
        at = tail.start()
        low = max(free, at - 65)
        name = _SPELT_NAME.search(text[low:at])
        m = _SPELT.match(text, low + name.start()) if name else None
        if m:
            free = m.end()
            yield "email", m.start(), free
        tail = _SPELT_TAIL.search(text, max(at + 1, free))


def _ip6(text: str) -> Iterator[tuple[str, int, int]]:
    """IPv6 addresses, compressed or not; a bare :: is none."""
    for m in _IP6.finditer(text):
        try:
            ipaddress.IPv6Address(m.group())
        except ValueError:
            continue
        if m.group() != "::":
            yield "ip", m.start(), m.end()


def proposals(text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans of the wider generators that are not base spans."""
    out = []
    out += _spelt(text)
    if _DIGIT.search(text):
        out += [("phone", m.start(), m.end()) for m in _NATIONAL.finditer(text)]
        out += [("phone", m.start(), m.end()) for m in _TRUNK.finditer(text) if 7 <= len(_digits(m.group())) <= 13]
        out += [("card", m.start(), m.end()) for m in _CARD.finditer(text) if m.end() - m.start() >= 13 and 13 <= len(_digits(m.group())) <= 19]
    if "::" in text or text.count(":") >= 7:
        out += _ip6(text)
    starts = sorted({a for _, a, _ in base})
    reach = dict.fromkeys(starts, 0)
    for _, a, b in base:
        reach[a] = max(reach[a], b)
    ends = list(accumulate((reach[a] for a in starts), max))  # the farthest end of all base spans up to each start
    return sorted({s for s in out if not (i := bisect_right(starts, s[1])) or ends[i - 1] < s[2]}, key=_order)


#: Cue words, by what they announce.
CUES = {
    "email": ("mail", "email", "e-mail", "contact", "write", "reach", "address", "correo", "courriel"),
    "phone": ("phone", "tel", "telephone", "call", "mobile", "cell", "fax", "dial", "ring", "whatsapp", "telefon", "teléfono", "téléphone"),
    "card": ("card", "visa", "mastercard", "amex", "credit", "debit", "payment", "pay", "karte", "tarjeta", "carte"),
    "ip": ("ip", "host", "server", "login", "address", "client", "from", "ipv6"),
    "other": ("version", "v", "build", "order", "invoice", "isbn", "issn", "part", "serial", "ticket", "case", "section", "page", "sha1", "sha256", "md5", "commit", "hash", "mac", "date", "on", "since", "score", "range", "id", "no", "number", "tracking"),
}


def features(text: str, span: tuple[str, int, int]) -> list[float]:
    kind, a, b = span
    own = text[a:b]
    digits = _digits(own)
    before = re.findall(r"[^\W\d_]+(?:-[^\W\d_]+)*|[:=#$]", text[max(0, a - CONTEXT) : a].lower())[-4:]
    after = re.findall(r"[^\W_]+", text[b : b + 20].lower())[:1]
    groups = re.findall(r"[0-9]+", own)
    x = [float(kind == k) for k in KINDS]
    x += [float(any(w in CUES[c] for w in before)) for c in CUES]
    x += [float(bool(before) and before[-1] in CUES[c]) for c in CUES]
    x += [float(len(own)), float(len(digits)), len(digits) / max(1, len(own)), float(len(groups)), float(max(map(len, groups), default=0)), float(min(map(len, groups), default=0))]
    x += [float(own.count(c)) for c in " -.(:"]
    x += [float(len(digits) >= 12 and luhn(digits)), float(len(set(digits))), float(digits[:1] in ("3", "4", "5", "6")), float(len(groups) in (1, 4) and {len(g) for g in groups} <= {4, 16})]
    x += [float("[" in own or "(at" in own.lower()), float(" dot " in own.lower()), float(own.lower().rsplit(".", 1)[-1].strip() in ("com", "org", "net", "edu", "de", "fr", "es") or own.lower().split()[-1] in ("com", "org", "net", "edu"))]
    x += [float(text[a - 1 : a].isalnum()), float(text[b : b + 1].isalnum()), float(text[a - 1 : a] in "#$€£=/_"), float(text[b : b + 1] in "%€$£/_"), float(bool(after) and after[0] in ("px", "kg", "usd", "eur", "pages", "ms", "am", "pm", "bytes"))]
    return x


def labelled_findings(n: int = 4000, seed: int = 11) -> list[tuple[str, str, int]]:
    """Generated (kind, sentence, label): genuine data and look-alikes in sentences; the finding is between marks."""
    rng = random.Random(seed)
    digit = lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    word = lambda: "".join(rng.choice("abcdefghilmnoprstu") for _ in range(rng.randint(3, 8)))

    def card(valid: bool) -> str:
        d = rng.choice("3456") + digit(14)
        last = next(c for c in "0123456789" if luhn(d + c))
        d += last if valid else str((int(last) + rng.randint(1, 9)) % 10)
        return rng.choice((d, " ".join(d[i : i + 4] for i in range(0, 16, 4)), "-".join(d[i : i + 4] for i in range(0, 16, 4))))

    def national() -> str:
        if rng.random() < 0.4:
            return f"0{rng.choice('123456789')}{digit(rng.randint(1, 3))}{rng.choice((' ', '-', '/', ' - '))}{rng.choice((digit(rng.randint(5, 8)), digit(3) + ' ' + digit(rng.randint(2, 4)), digit(2) + ' ' + digit(2) + ' ' + digit(2)))}"
        return rng.choice(("({}) {}-{}", "{}-{}-{}", "{}.{}.{}", "{} {} {}")).format(digit(3), digit(3), digit(4))

    out = []
    for _ in range(n):
        lead, tail = " ".join(word() for _ in range(rng.randint(0, 6))), " ".join(word() for _ in range(rng.randint(0, 4)))
        kind, genuine = rng.choice(KINDS), rng.random() < 0.5
        cue = rng.choice(CUES[kind]) if rng.random() < (0.75 if genuine else 0.1) else (rng.choice(CUES["other"]) if rng.random() < (0.05 if genuine else 0.7) else word())
        if kind == "email":
            if genuine:
                at, dot = rng.choice(((" [at] ", " [dot] "), ("(at)", "(dot)"), (" at ", " dot "), ("[at]", "."), (" (at) ", ".")))
                own = f"{word()}{at}{word()}{dot}{rng.choice(('com', 'org', 'net', 'edu', 'de'))}"
            else:
                own = rng.choice((f"{word()} at {word()} dot {word()}", f"{word()} at {word()}.{word()}", f"{word()} at {word()} . {word()}"))
        elif kind == "ip":
            own = ":".join(f"{rng.randrange(65536):x}" for _ in range(8)) if genuine else ":".join(digit(2) for _ in range(8))
        elif kind == "card":
            own = card(False) if not genuine else card(True)
            if not genuine and rng.random() < 0.4:
                own = digit(rng.randint(13, 19))
        else:
            own = national() if genuine else rng.choice((f"{rng.randint(1990, 2030)}-{digit(4)}-{digit(2)}", f"{digit(3)} {digit(3)} {digit(3)}", f"{digit(2)}.{digit(3)}.{digit(4)}", f"{digit(4)} {digit(4)} {digit(4)}", f"0{digit(3)}-{digit(5)}", f"0{digit(2)} {digit(3)} {digit(3)}"))
        out.append((kind, f"{lead} {cue}{rng.choice((' ', ': ', ' ', ' = '))}\x01{own}\x02 {tail}.", int(genuine)))
    group = lambda: f"{rng.randrange(1, 65536):x}"
    for _ in range(n // 8):  # compressed IPv6 against scopes in code and times
        genuine = rng.random() < 0.5
        left, right = rng.randint(1, 4), rng.randint(0, 3)
        if genuine:
            own = ":".join([rng.choice(("2001", "2a02", "fe80", "fd00", group())), *(group() for _ in range(left - 1))]) + "::" + ":".join(rng.choice((group(), digit(1))) for _ in range(right))
            cue = rng.choice(CUES["ip"]) if rng.random() < 0.75 else word()
        else:
            own = rng.choice((f"{rng.choice(('add', 'bad', 'cab', 'dad', 'face', 'fee', 'ace'))}::{rng.choice(('add', 'bed', 'dead', 'fade', 'c', 'a'))}", f"{digit(2)}::{digit(2)}", f"::{rng.choice(('add', 'bed', 'fade'))}"))
            cue = rng.choice(CUES["other"]) if rng.random() < 0.5 else word()
        lead, tail = " ".join(word() for _ in range(rng.randint(0, 6))), " ".join(word() for _ in range(rng.randint(0, 4)))
        out.append(("ip", f"{lead} {cue}{rng.choice((' ', ': ', ' = '))}\x01{own}\x02 {tail}.", int(genuine)))
    return out


@dataclass(frozen=True)
class Model:
    base: float
    trees: tuple[Tree, ...]
    curve: tuple[float, float]
    thresholds: dict[str, float]

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        z = self.base + sum(t(x) for t in self.trees)
        return 1 / (1 + np.exp(-(self.curve[0] + self.curve[1] * z)))

    def selected(self, text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
        some = proposals(text, base)
        if not some:
            return []
        p = self.probabilities(np.array([features(text, s) for s in some]))
        taken: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
        chosen: list[tuple[str, int, int]] = []
        for k in np.argsort(-p, kind="stable"):  # the likeliest first; later ones of a kind may not overlap it
            kind, a, b = some[k]
            if p[k] < self.thresholds[kind]:
                continue
            own = taken[kind]  # sorted and apart from each other
            i = bisect_left(own, (a, a))
            if (i == 0 or own[i - 1][1] <= a) and (i == len(own) or own[i][0] >= b):
                own.insert(i, (a, b))
                chosen.append(some[k])
        return chosen


def train(findings: list[tuple[str, str, int]] | None = None, precision: float = PRECISION) -> Model:
    findings = labelled_findings() if findings is None else findings
    x, y, kinds = [], [], []
    for kind, marked, label in findings:
        a = marked.index("\x01")
        b = marked.index("\x02") - 1
        x.append(features(marked.replace("\x01", "").replace("\x02", ""), (kind, a, b)))
        y.append(float(label))
        kinds.append(kind)
    x, y, kinds = np.array(x), np.array(y), np.array(kinds)
    held = np.arange(len(x)) % 4 == 0
    base, trees = boost(x[~held], y[~held])
    z = base + sum(t(x[held]) for t in trees)
    curve = logistic(np.stack([np.ones(len(z)), z], 1), y[held])
    model = Model(base, tuple(trees), (float(curve[0]), float(curve[1])), {})
    p, thresholds = model.probabilities(x[held]), {}
    for kind in KINDS:
        own, truth = p[kinds[held] == kind], y[held][kinds[held] == kind]
        order = np.argsort(-own, kind="stable")
        right = np.cumsum(truth[order]) / np.arange(1, len(own) + 1)
        good = np.flatnonzero(right >= precision)
        if not len(good):
            thresholds[kind] = 1.1
            continue
        found = np.cumsum(truth[order])[good]
        thresholds[kind] = float(own[order][good[np.argmax(found >= KEPT * found[-1])]])
    return Model(base, tuple(trees), model.curve, thresholds)


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=_order))


FOUND = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long"


def find(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """Base counts and digest, and all spans, of every row."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    model = model or train()

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: list[list[int]] = [[] for _ in KINDS]
            digest, every, total = [], [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                base = base_spans(text)
                for k, col in zip(KINDS, counts):
                    col.append(sum(s[0] == k for s in base))
                digest.append(hashlib.sha256(joined(base).encode()).hexdigest())
                spans = base + model.selected(text, base)
                every.append(joined(spans))
                total.append(len(spans))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(digest, pa.string()), pa.array(every, pa.string()), pa.array(total, pa.int64())],
                names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_spans"],
            )

    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(look, FOUND)


def redacted(text: str | None, model: Model) -> str | None:
    """The text with every span replaced by its kind in brackets; spans that overlap become one."""
    if not text:
        return text
    base = base_spans(text)
    spans = sorted(base + model.selected(text, base), key=_order)
    if not spans:
        return text
    out, at, i = [], 0, 0
    while i < len(spans):
        kind, a, b = spans[i]
        while i + 1 < len(spans) and spans[i + 1][1] < b:
            i += 1
            b = max(b, spans[i][2])
        out += [text[at:a], f"[{kind.upper()}]"]
        at = b
        i += 1
    return "".join(out) + text[at:]


def redact(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """docs with redacted text, and n_chars (if there) made to fit where the text changed."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    model = model or train()
    at = docs.columns.index("text")
    size = docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            old = batch.column(at).to_pylist()
            new = [redacted(t, model) for t in old]
            cols = list(batch.columns)
            cols[at] = pa.array(new, batch.schema.field(at).type)
            if size is not None:
                cols[size] = pa.array([len(b) if a != b else n for a, b, n in zip(old, new, cols[size].to_pylist())], batch.schema.field(size).type)
            yield pa.RecordBatch.from_arrays(cols, schema=batch.schema)

    return docs.mapInArrow(look, docs.schema)
