"""Long and hostile inputs, hot keys, and pieces that have an exact reference."""

import random
import time

import numpy as np

from quorate.llm import html_text, media, minmax, packing, pii, secret_scan, suffix_dedup
from quorate.llm.merges import Merges
from test_dedup import brute_groups, brute_repeats, grouped, padded, removed, table, words


def test_tokenizer_equals_the_model():
    tool = packing.ChunkTokenizer()
    rng = np.random.RandomState(3)
    alphabet = [65, 97, 39, 48, 32, 10, 233, 201, 215, 60, 124, 33, 0x301, 0x4E00, 160, 95, 0x85, 0x1C]
    texts = ["", " ", "don't it's 'S O'REILLY's", "a<|endoftext|>b <|startoftext|>", "É à ÀÉÎ × ÷ 3×4", "é café", "x" * 50 + " " + "é" * 40 + "!!!...---" * 9, "İstanbul ſs ß ẞ", "12345 a1b2c3 (x)=[y];"]
    texts += ["".join(chr(c) for c in rng.choice(alphabet, 200)) for _ in range(60)]
    got = [np.frombuffer(x, "<u4").tolist() for x in tool.encode(t.encode() for t in texts)]
    assert got == [tool.model.encode(t, add_special_tokens=False).ids for t in texts]


def test_tokenizer_in_stretches(monkeypatch):
    tool = packing.ChunkTokenizer()
    rng = random.Random(4)
    texts = [words(rng, rng.randrange(400)) + "é, x!" for _ in range(30)]
    whole = list(tool.encode(t.encode() for t in texts))
    monkeypatch.setattr(packing, "STRETCH", 500)
    assert list(tool.encode(t.encode() for t in texts)) == whole


def test_merges_of_runs_of_one_letter():
    from quorate import _tokenizer_assets

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    merges, model = Merges.of_file(path), packing.ChunkTokenizer().model
    some = ["a" * n for n in range(1, 60)] + ["xax" * 9, "éé" * 7, "hahahahaha" * 5, "ooooooooo"]
    got = [np.frombuffer(x, "<u4").tolist() for x in merges.encode([w.encode() for w in some])]
    assert got == [model.encode(w, add_special_tokens=False).ids for w in some]


def test_places_and_keys_round_trip():
    at = np.unique(np.random.default_rng(1).integers(0, 1 << 31, 500))
    assert (suffix_dedup.unpack_places(suffix_dedup.pack_places(at)) == at).all()
    keys = np.random.default_rng(2).integers(0, 1 << 63, 500, np.uint64)
    assert (suffix_dedup.unpack_five(suffix_dedup.pack_five(keys)) == keys & ~np.uint64(0xFFFFFF)).all()


def _shared_passages(rng):
    passage = words(rng, 30)
    texts = [(i, words(rng, 10 + i % 7) + passage + words(rng, 9)) for i in range(40)]
    return texts + [(50 + i, passage[i : 70 + i] + words(rng, 5)) for i in range(20)] + [(90, words(rng, 60_000)), (91, words(rng, 3) + passage)]


def test_repeats_with_hot_anchors_and_small_packets(spark, monkeypatch):
    texts = _shared_passages(random.Random(7))
    want = brute_repeats(texts)
    monkeypatch.setattr(suffix_dedup, "HOT", 3)
    monkeypatch.setattr(suffix_dedup, "FLUSH", 900)
    assert removed(spark, texts) == want


def test_groups_with_a_long_text_and_a_busy_pivot(spark, monkeypatch):
    rng = random.Random(8)
    body = words(rng, 120).split()
    texts = [(i, " ".join(body[:i] + [f"new{i}"] + body[i + 1 :])) for i in range(60)] + [(70, words(rng, 60_000)), (71, None), (72, "")]
    monkeypatch.setattr(minmax, "BUSY", 2)
    monkeypatch.setattr(minmax, "BROADCAST_IDS", 1)  # the ways beyond the size bound too

    assert grouped(table(spark, padded(texts)).repartition(3), 3, 85) == brute_groups(texts, 3, 85)


def _blocks(source):
    return [text for _, text, _ in html_text.Page(source).runs]


def test_html_optional_tags_and_unclosed_elements():
    assert _blocks("<html><head><title>T</title><article><p>Hello <math><mi>x</mi></math> holds.</p></article>") == ["Hello x holds."]
    assert _blocks('<head><script>"<div>"</script><meta a><p>in body') == ["in body"]
    assert _blocks("<body><p>a<video><p>b") == ["a", "b"]
    assert _blocks("<p>a<video>no</video> b") == ["a b"]
    assert _blocks("<script>x</scripting>y</script><p>z") == ["z"]
    assert _blocks("<head>\n<title>T</title>\n</head><body>text") == ["text"]


def test_html_of_a_megabyte_in_seconds():
    for source in ("<div>" * 100_000 + "</p>" * 100_000, "<a" * 500_000, "<p>" * 300_000, "<li><table>" + "<div>" * 100_000 + "</li>" * 100_000, "<!" * 500_000):
        start = time.perf_counter()
        html_text.Page(source)
        assert time.perf_counter() - start < 20


def test_personal_data_held_out_by_kind():
    model = pii.train()
    for kind in pii.KINDS:
        right = wrong = missed = 0
        for k, marked, label in pii.labelled_findings(1500, seed=99):
            if k != kind:
                continue
            a, b = marked.index("\x01"), marked.index("\x02") - 1
            text = marked.replace("\x01", "").replace("\x02", "")
            p = model.probabilities(np.array([pii.features(text, (k, a, b))]))[0]
            said = p >= model.thresholds[k]
            right, wrong, missed = right + (said and label), wrong + (said and not label), missed + (not said and label)
        print(kind, "precision", right / max(1, right + wrong), "recall", right / max(1, right + missed))
        assert right / max(1, right + wrong) >= 0.95 and right / max(1, right + missed) >= 0.6


def test_personal_data_in_a_long_text():
    text = "mail a@b.com 030 1234567 10.0.0.1 see jo [at] mail [dot] com\n" * 20_000
    start = time.perf_counter()
    base = pii.base_spans(text)
    spans = pii.train().selected(text, base)
    assert len(base) == 40_000 and len(spans) >= 20_000 and time.perf_counter() - start < 60


def test_media_long_hostile_texts():
    """Marks of one format repeated through a long value: every validator stays near linear time."""
    for data in (b"%PDF-1.4" * 9_000 + b"%%EOF" * 14_000, b"startxref" + b"%%EOF" * 28_000, b"PK\x03\x04PK\x05\x06" * 18_000, (b"GIF89a" + b"\x01" * 7 + b"!!") * 9_000):
        begun = time.time()
        media.sniffer().objects(data)
        assert time.time() - begun < 5


def test_media_last_valid_end():
    pdf = b"%PDF-1.4\nstartxref\n3\n%%EOF"
    assert media.sniffer().objects(b"ab" + pdf + b"\n%%EOF" + pdf) == [("application/pdf", 2, len(pdf)), ("application/pdf", 8 + len(pdf), len(pdf))]
    assert media.sniffer().objects(b"%PDF-1.4\nstartxref\n" + b"9" * 5_000 + b"\n%%EOF") == []


def test_secrets_many_keys_in_one_text(spark):
    keys = [f"k{i:05d}abcDEF0123456789" for i in range(8_000)]
    text = " ".join(keys) + " token = " + keys[5]
    begun = time.time()
    rows = {r.candidate: r for r in secret_scan.scan(spark.createDataFrame([(1, text)], "doc_id long, text string")).collect()}
    assert time.time() - begun < 60 and sorted(rows) == sorted(keys)
    assert rows[keys[5]].occurrences == 2 and rows[keys[6]].occurrences == 1
    assert all(rows[k].start == text.index(k) for k in keys[::97])
