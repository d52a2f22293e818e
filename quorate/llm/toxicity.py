"""Toxicity by compression distance.

Two zstandard dictionaries are trained, by zstandard's own cover trainer, on windows of labelled text: one on windows of
toxic documents, one on windows of ordinary ones. A toxic document is ordinary prose but for a few passages, so training
on all its windows would teach ordinary prose twice. Its windows are therefore first chosen: those with a character
n-gram that is surely more frequent in toxic than in ordinary documents, picked greedily until no further one explains a
hundredth of the toxic sample. Surely means that the lower confidence bound of the smoothed log ratio of the two shares
passes ``LIFT``: a bare ratio would drop the marks of a language by the luck of the sample, since shares are pooled over
all languages. Chosen windows enter as often as they occur, so the trainer keeps the segments that recur among them.
With too few windows to train on, a dictionary is the windows themselves. The ordinary dictionary is trained on at most
``ORDINARY_WINDOWS`` windows of the labelled sample, evenly spaced over it.

A window is one word inside a fixed carrier that both dictionaries know, so that frame overhead cancels and short
words are compared beyond the shortest gain zstandard codes. A window's evidence is its compressed length with the
ordinary dictionary less that with the toxic one. A document's features are the greatest evidence and how many of its
distinct words pass two thresholds; a logistic curve fitted on labelled documents not used for the dictionaries turns
them into a probability.

A null or empty text has the features of no evidence. Documents without a label are scored like others. Labels that are
null are not learned from; without any toxic or any ordinary label all scores are 0. Repeated rows score alike; a
document with several labels is learned once for each. Empty tables give empty results.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate import runtime
from quorate.llm.worker_cache import claim

SAMPLE_TOXIC = 2_500
SAMPLE_ORDINARY = 5_000
LEVEL = 12
THRESHOLD = 0.3
CARRIER = b"#carrier text 0123456789;"
GRAMS = (4, 5, 6)
LIFT = 4.0
DEVIATIONS = 2.0
CACHED_WORDS = 250_000
TOXIC_BYTES = 4_096
ORDINARY_BYTES = 32_768
ORDINARY_WINDOWS = 500_000

# The three start offsets that end the header of a trained dictionary, three 32-bit numbers.
HEADER_END = b"\x01\x00\x00\x00\x04\x00\x00\x00\x08\x00\x00\x00"

_WORD = re.compile(r"\w+")


def words(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def _grams(word: str) -> set[str]:
    w = f" {word} "
    return {w[i : i + k] for k in GRAMS for i in range(len(w) - k + 1)}


def log_lift(c: int, n: int, o: int, m: int) -> float:
    """Lower bound of log((c / n) / (o / m)), smoothed by half a document, DEVIATIONS standard errors down."""
    return float(np.log((c + 0.5) / (n + 1)) - np.log((o + 0.5) / (m + 1)) - DEVIATIONS * np.sqrt(1 / (c + 0.5) + 1 / (o + 0.5)))


def marking_words(toxic: list[set[str]], ordinary: list[set[str]], share: float = 0.01, lift: float = LIFT) -> list[str]:
    """Words of toxic documents that hold an n-gram marking them, by falling document count; see the module text."""
    in_toxic, in_ordinary = Counter(w for d in toxic for w in d), Counter(w for d in ordinary for w in d)
    n, m = max(1, len(toxic)), max(1, len(ordinary))
    seen_t: Counter = Counter()
    seen_o: Counter = Counter()
    for tally, out in ((in_toxic, seen_t), (in_ordinary, seen_o)):
        for w, c in tally.items():
            for g in _grams(w):
                out[g] += c
    marks = {g for g, c in seen_t.items() if c >= share * n and log_lift(c, n, seen_o.get(g, 0), m) > np.log(lift)}
    of_word = {w: _grams(w) & marks for w in in_toxic}
    left = [set().union(*(of_word[w] for w in d)) for d in toxic]
    chosen: set[str] = set()
    while left:
        tally = Counter(g for s in left for g in s)
        if not tally:
            break
        best, c = max(tally.items(), key=lambda x: (x[1], len(x[0]), x[0]))
        if c < share * n:
            break
        chosen.add(best)
        left = [s for s in left if best not in s]
    strong = {g for g, c in seen_t.items() if g in marks and c >= 2 * share * n}
    found = [w for w, gs in of_word.items() if gs & (chosen | strong)]
    return sorted(found, key=lambda w: (-in_toxic[w], w))


def trained(windows: list[str], size: int) -> bytes:
    """Content of a zstandard dictionary trained on the windows, its most useful segments last, then the carrier.

    The trained entropy tables are left out: they price literals differently on the two sides, and a window is too
    short to make up for it. Fewer windows than the trainer needs are themselves the content.
    """
    samples = [f" {w} ".encode("utf-8", "surrogatepass") for w in windows]
    try:
        content = zstandard.train_dictionary(size, samples, level=LEVEL).as_bytes().partition(HEADER_END)[2]
    except zstandard.ZstdError:
        content = b""
    return (content or b"".join(samples)[-size:]) + CARRIER


@dataclass
class Model:
    """Two dictionaries and a calibrated curve. Compressors are made where the model is used."""

    toxic: bytes
    ordinary: bytes
    weights: list[float] = field(default_factory=list)
    known: dict[str, int] = field(default_factory=dict)

    def __getstate__(self) -> dict:
        return {"toxic": self.toxic, "ordinary": self.ordinary, "weights": self.weights, "known": {}}

    def _tools(self):
        if not hasattr(self, "_pair"):
            pair = []
            for raw in (self.ordinary, self.toxic):
                d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
                d.precompute_compress(level=LEVEL)
                pair.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_checksum=False, write_content_size=False, write_dict_id=False).compress)
            self._pair = pair
        return self._pair

    def evidence(self, word: str) -> int:
        found = self.known.get(word)
        if found is None:
            if len(self.known) > CACHED_WORDS:
                self.known.clear()
            ordinary, toxic = self._tools()
            window = CARRIER + f" {word} ".encode("utf-8", "surrogatepass") + CARRIER
            found = self.known[word] = len(ordinary(window)) - len(toxic(window))
        return found

    def features(self, text: str | None) -> tuple[float, ...]:
        distinct = set(words(text))
        known = self.known
        values = [known[w] if w in known else self.evidence(w) for w in distinct]
        two, three = sum(v >= 2 for v in values), sum(v >= 3 for v in values)
        n = max(1, len(values))
        return (1.0, float(max(values, default=0)), float(np.log1p(two)), float(np.log1p(three)), float(np.log1p(n)), two / n)

    def score(self, text: str | None) -> float:
        if not self.weights:
            return 0.0
        z = float(np.dot(self.weights, self.features(text)))
        return 1.0 / (1.0 + np.exp(-min(40.0, max(-40.0, z))))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 60) -> np.ndarray:
    """Weights of a ridge logistic regression, by Newton steps."""
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (p - y) + ridge * w
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w)), gradient)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(rows: list[tuple[str | None, int]]) -> Model:
    """A model from (text, label) rows in a fixed order; every third row is kept for calibration."""
    learn = [(set(words(t)), y) for i, (t, y) in enumerate(rows) if i % 3]
    toxic, ordinary = [d for d, y in learn if y], [d for d, y in learn if not y]
    if not toxic or not ordinary:
        return Model(b"", b"")
    marking = set(marking_words(toxic, ordinary))
    marked = [w for i, (t, y) in enumerate(rows) if i % 3 and y for w in words(t) if w in marking]
    plain = [w for d in ordinary for w in sorted(d)]
    model = Model(trained(marked, TOXIC_BYTES), trained(plain[:: -(-len(plain) // ORDINARY_WINDOWS) or 1], ORDINARY_BYTES))
    held = [(t, y) for i, (t, y) in enumerate(rows) if not i % 3]
    x = np.array([model.features(t) for t, _ in held])
    y = np.array([float(v > 0) for _, v in held])
    if 0 < y.sum() < len(y):
        model.weights = logistic(x, y).tolist()
    return model


def sample(docs: DataFrame, labels: DataFrame, toxic: int = SAMPLE_TOXIC, ordinary: int = SAMPLE_ORDINARY) -> list[tuple[str | None, int]]:
    """At most so many labelled rows of each kind outside the held-out part, the same on every run."""
    named = labels.selectExpr("cast(doc_id as long) doc_id", "cast(toxic as int) toxic").where("doc_id is not null and toxic in (0, 1) and crc32(cast(doc_id as string)) % 4 <> 2")
    draw = F.xxhash64(F.lit("toxicity"), "doc_id")
    parts = [named.where(F.col("toxic") == k).orderBy(draw, "doc_id").limit(n) for k, n in ((1, toxic), (0, ordinary))]
    chosen = F.broadcast(parts[0].unionByName(parts[1]))  # bounded by the two parameters
    texts = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text")
    got = texts.join(chosen, "doc_id").select(draw.alias("d"), "doc_id", "text", "toxic").collect()
    return [(r["text"], r["toxic"]) for r in sorted(got, key=lambda r: (r["d"], r["doc_id"], r["text"] or "", r["toxic"]))]


def train(docs: DataFrame, labels: DataFrame, toxic: int = SAMPLE_TOXIC, ordinary: int = SAMPLE_ORDINARY) -> Model:
    return fit(sample(docs, labels, toxic, ordinary))


def scores(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row. A null doc_id is never held out."""
    spark = docs.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("toxicity")
        for batch in batches:
            said = [model.score(t) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(said, pa.float64()), pa.array([int(s >= THRESHOLD) for s in said], pa.int32())],
                names=["doc_id", "held_out", "score", "predicted"],
            )

    rows = docs.selectExpr("cast(doc_id as long) doc_id", "coalesce(crc32(cast(doc_id as string)) % 4 = 2, false) held_out", "cast(text as string) text")
    return rows.mapInArrow(judge, "doc_id long, held_out boolean, score double, predicted int")


def keep_ordinary(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs that score below the threshold, with their own columns."""
    runtime.ship(docs.sparkSession)
    runtime.bounded_batches(docs.sparkSession)
    at = docs.columns.index("text")

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("toxicity")
        for batch in batches:
            yield batch.filter(pa.array([model.score(t) < threshold for t in batch.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(judge, docs.schema)
