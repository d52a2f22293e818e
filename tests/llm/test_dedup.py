"""Suffix-array and min-max near-dedup against brute force, on small texts and on a whole small table."""

import hashlib
import random
import re

import pytest

from quorate.llm import minmax, suffix_dedup
from quorate.runtime import load

SPAN = 50


def table(spark, rows):
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, rep bigint, key string, component string")


def padded(texts):
    """(doc_id, text) rows with extra columns whose names clash with inner ones."""
    return [(i, t, "xx", 1, "k", "c") for i, t in texts]


def brute_repeats(texts):
    first = {}
    for i, t in sorted((i, t) for i, t in texts if i is not None):
        raw = (t or "").encode()
        for p in range(len(raw) - SPAN + 1):
            first.setdefault(raw[p : p + SPAN], i)
    out = []
    for i, t in texts:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        if i is not None:
            for p in range(len(raw) - SPAN + 1):
                if first[raw[p : p + SPAN]] < i:
                    gone[p : p + SPAN] = b"\1" * SPAN
        spans = len(re.findall(b"\1+", bytes(gone)))
        kept = bytes(c for c, g in zip(raw, gone) if not g)
        out.append((i, len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def removed(spark, texts):
    df = suffix_dedup.remove_repeats(table(spark, padded(texts)).repartition(3))
    return sorted(map(tuple, df.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()), key=str)


def words(rng, n, most=400):
    return " ".join(f"w{rng.randrange(most)}" for _ in range(n))


def test_repeats_planted(spark):
    rng = random.Random(1)
    passage, accents = words(rng, 30), "é" * 40 + words(rng, 20)
    texts = [(i, words(rng, 60)) for i in range(20)]
    texts += [(30 + i, words(rng, 10 + i) + passage + words(rng, 9)) for i in range(8)]
    texts += [(50 + i, accents + words(rng, i) + passage[: 45 + i]) for i in range(8)]
    texts += [(70, texts[0][1]), (71, texts[0][1]), (72, "a" * 500), (73, "a" * 49), (74, "b" + "a" * 50), (75, None), (76, ""), (None, texts[0][1])]
    texts += [(80, passage + " " + passage), (81, "x" + passage[3:60] + "y" + passage[3:60])]
    assert removed(spark, texts) == brute_repeats(texts)


def test_repeats_one_id_twice_and_empty(spark):
    body = words(random.Random(2), 40)
    texts = [(5, body), (5, body), (5, body + " tail"), (9, body)]
    assert removed(spark, texts) == brute_repeats(texts)
    assert removed(spark, []) == []


def test_repeats_whole_table(spark, sf):
    docs = load(spark, sf, "documents")
    texts = [(r.doc_id, r.text) for r in docs.collect()]
    got = suffix_dedup.remove_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()
    assert sorted(map(tuple, got), key=str) == brute_repeats(texts)


def shingles(text, n):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", low)
    if not w:
        return frozenset()
    return frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)])


def brute_groups(texts, n, percent):
    sets = [shingles(t, n) for _, t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and texts[i][0] is not None and texts[j][0] is not None and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(texts):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted(((d, len(sets[i]), least[find(i)] if d is not None else None, d is None or least[find(i)] == d) for i, (d, _) in enumerate(texts)), key=str)


def grouped(df, n, percent):
    return sorted(map(tuple, minmax.groups(df, n, percent).select("doc_id", "n_shingles", "component_id", "kept").collect()), key=str)


@pytest.mark.parametrize(("n", "percent"), [(3, 85), (5, 80)])
def test_groups_planted(spark, n, percent):
    rng = random.Random(3)
    texts = [(100 + i, words(rng, rng.randrange(1, 80))) for i in range(20)]
    for g in range(4):
        body = words(rng, 60).split(" ")
        for c in range(8):  # a chain: every copy changes a little more
            body = list(body)
            for _ in range(rng.randrange(0, 3)):
                body[rng.randrange(len(body))] = f"z{rng.randrange(999)}"
            texts.append((1000 - 10 * c + g, " ".join(body)))
    texts += [(1, None), (2, ""), (3, " \t\n"), (4, "One"), (5, "oNE"), (6, "one two"), (7, "one\x0btwo"), (8, "É x y z"), (9, "é x y z"), (None, "one"), (None, None)]
    df = table(spark, padded(texts)).repartition(3)
    assert grouped(df, n, percent) == brute_groups(texts, n, percent)
    assert grouped(df.limit(0), n, percent) == []


def test_groups_one_doc_id_two_texts(spark):
    rng = random.Random(5)
    one, two = words(rng, 60), words(rng, 60)
    near = lambda t: t + " zz"
    texts = [(9, one), (9, two), (9, one), (7, near(one)), (8, near(two)), (10, words(rng, 30))]
    df = table(spark, padded(texts)).repartition(3)
    assert grouped(df, 3, 85) == brute_groups(texts, 3, 85)


def test_groups_whole_table(spark, sf):
    docs = load(spark, sf, "documents")
    texts = [(r.doc_id, r.text) for r in docs.collect()]
    assert grouped(docs, 3, 85) == brute_groups(texts, 3, 85)


def test_signature_is_least_and_greatest():
    import numpy as np

    one = np.array([5, 900, 77], np.uint64)
    low, high = np.split(minmax.signature(one), 2)
    single = [minmax.signature(one[i : i + 1])[: minmax.PERMUTATIONS] for i in range(3)]
    assert (low == np.min(single, 0)).all() and (high == np.max(single, 0)).all()
