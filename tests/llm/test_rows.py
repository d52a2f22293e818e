"""Operators that work row by row or on bounded models: references, round trips, held-out accuracy."""

import hashlib
import re
import zlib

import pytest
from pyspark.sql import functions as F

from quorate.llm import decontamination, html_text, langid, media, packing, pii, secret_scan, toxicity
from quorate.runtime import load

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, d bigint"
EDGES = [(1, None), (2, ""), (3, "x" * 300_000), (4, "a b"), (4, "a b"), (None, "null id"), (5, "12 !?"), (6, "é\U0001f600 ü")]


@pytest.fixture(scope="module")
def edges(spark):
    """Null and empty and very long texts, repeated rows, clashing extra columns."""
    return spark.createDataFrame([(i, t, None, None, None, 0.5, 7) for i, t in EDGES], DOCS).repartition(3)


def test_language_held_out(spark, sf, edges):
    docs = load(spark, sf, "documents")
    got = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out and lang is not null").collect()
    assert len(got) > 20 and sum(r.lang_pred == r.lang for r in got) / len(got) > 0.9
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 for r in got)
    both = docs.select("doc_id", "text", "lang").unionByName(edges.select("doc_id", "text", "lang"))
    rows = langid.identify(both).collect()
    assert len(rows) == docs.count() + len(EDGES)
    assert sum(r.lang_pred == "und" for r in langid.identify(edges).collect()) == len(EDGES)
    assert langid.identify(edges.limit(0)).count() == 0


def reference_spans(text):
    out = []
    for kind, pattern in (
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
        ("card", r"[0-9]([\x20-]?[0-9])+"),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"),
    ):
        if kind == "email" and "@" not in text:
            continue  # spares the pattern its quadratic walk
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m.group())
            if kind == "ip" and any(int(p) > 255 for p in m.group().split(".")):
                continue
            if kind == "card":
                total = sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(digits)))
                if not 12 <= len(digits) <= 19 or total % 10:
                    continue
            if kind == "phone" and not 9 <= len(digits) <= 15:
                continue
            out.append((kind, m.start(), m.end()))
    order = ("email", "ip", "card", "phone")
    return sorted(out, key=lambda s: (s[1], order.index(s[0])))


def test_personal_data_base(spark, sf, edges):
    hard = ["a@b.c, x@y@z.de 1.2.3.4.5.6.7.8 256.1.1.1", "4111 1111 1111 1111 4111-1111-1111-1112", "+49 (0)30 123456-78 ++1 2", "a@b..c @x.y %@-.-", "é +1 650 253 0000é", "0 " * 40]
    more = spark.createDataFrame([(900 + i, t) for i, t in enumerate(hard)], "doc_id bigint, text string")
    docs = load(spark, sf, "documents").select("doc_id", "text").unionByName(more).unionByName(edges.select("doc_id", "text"))
    want = {}
    for r in docs.collect():
        spans = reference_spans(r.text or "")
        count = [sum(s[0] == k for s in spans) for k in ("email", "ip", "card", "phone")]
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in spans)
        want[r.doc_id, r.text] = (*count, hashlib.sha256(joined.encode()).hexdigest(), set(joined.split(",")) - {""})
    got = pii.find(docs).collect()
    assert len(got) == docs.count()
    sums = sorted((str(r.doc_id), r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in got)
    every = {(str(k[0]), *v[:5]) for k, v in want.items()}
    assert set(sums) == every
    base = {(k[0], v[4]): v[5] for k, v in want.items()}
    assert all(base[r.doc_id, r.base_sha256] <= set(r.spans.split(",")) for r in got)
    clean = pii.redact(edges.withColumn("text", F.lit("mail a@b.de now"))).first()
    assert "a@b.de" not in clean.text and set(edges.columns) == set(clean.asDict())
    assert pii.find(edges.limit(0)).count() == 0


PAGE = """<html><head><title>T</title><style>p{}</style></head><body><nav class="menu"><ul><li><a href="/">Home</a></li>
<li><a href="/x">News</a></li></ul></nav><article><h1>Tides &amp; moons</h1><p>The sea   rises twice a day, and nobody near the
harbour finds this strange any more.</p><p>Fishermen keep tables of it, which they inherit &#8212; and correct &#8212; by hand over years.</p></article>
<div class="comments"><p>Great post! I agree with all of it, thank you.</p></div><aside class="sidebar"><a href="/a">Related</a></aside>
<footer><p>Copyright 2020</p></footer><script>var x = "<p>no</p>";</script></body></html>"""


def test_html(spark, sf):
    rows = [(1, "u", PAGE, "t"), (2, None, None, "t"), (3, "u", "", "t"), (None, "u", PAGE, "t"), (4, "u", "<div><p>unclosed <b>tags", "t"), (5, "u", "<" * 50_000, "t")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, text string").repartition(2)
    got = {r.page_id: r for r in html_text.extract(pages).collect()}
    assert len(got) == 6
    text = got[1].text
    assert text.startswith("Tides & moons\n\nThe sea rises twice a day, and nobody near the harbour")
    assert "—" in text and not any(w in text for w in ("Home", "Copyright", "Related", "Great post", "var x"))
    assert got[None].text == text and got[1].n_chars == len(text) and got[2].text == "" == got[3].text and got[2].n_chars == 0
    assert html_text.extract(pages.limit(0)).count() == 0
    all_pages = load(spark, sf, "pages")
    assert html_text.extract(all_pages).where("n_chars > 0").count() > 0.9 * all_pages.count()


def test_marginals_match_enumeration():
    import itertools

    import numpy as np

    rng = np.random.default_rng(4)
    parent = np.array([-1, 0, 0, 1, 1, -1, 5])
    unary, edge = rng.normal(size=7), rng.normal(size=(2, 2))
    total, on = 0.0, np.zeros(7)
    for labels in itertools.product((0, 1), repeat=7):
        weight = np.exp(sum(u for u, y in zip(unary, labels) if y) + sum(edge[labels[p], labels[i]] for i, p in enumerate(parent) if p >= 0))
        total += weight
        on += weight * np.array(labels)
    assert np.allclose(html_text.marginals(unary, edge, parent)[0], on / total)


def test_media_round_trip(spark, edges):
    stored = media.store_texts(edges)
    raw = {(r.doc_id, r.n_bytes): r for r in stored.collect()}
    got = media.media_features(stored).collect()
    assert len(got) == len(EDGES)
    for r in got:
        text = next(t for i, t in EDGES if i == r.doc_id and len((t or "").encode()) == r.n_bytes)
        body = (text or "").encode()
        payload = body + b"\xff" * (576 - len(body) if len(body) < 576 else -len(body) % 576)
        assert r.payload_bytes == len(payload) and r.payload_sha256 == hashlib.sha256(payload).hexdigest()
        assert r.tail_crc32 == zlib.crc32(payload[-32:])
        own = bytes(raw[r.doc_id, r.n_bytes].media)
        assert media.from_wave(own)[0] == payload and r.media_bytes == len(own) and r.media_sha256 == hashlib.sha256(own).hexdigest()
    assert media.media_features(media.store_texts(edges.limit(0))).count() == 0


def test_sniffing(spark):
    import struct

    def chunk(kind, body):
        return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))

    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", 1, 1, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0\0")) + chunk(b"IEND", b"")
    rows = [(1, png, "image/gif"), (2, b"junk " + png + b" tail", "x"), (3, None, None), (4, b"", None), (5, png[:-6], "image/png")]
    df = spark.createDataFrame(rows, "id int, body binary, said string")
    got = {r.id: r for r in media.sniff_column(df, "body", "said").collect()}
    assert got[1].media_type == "image/png" and got[1].type_corrected and got[3].media_type is None and got[4].media_type == "application/x-empty"
    assert [(c.media_type, c.offset, c.length) for c in got[2].carved] == [("image/png", 5, len(png))]
    assert bytes(got[2].carved[0].bytes) == png and got[5].media_type != "image/png"


def test_toxicity_held_out(spark, edges):
    sf = "/root/testdata/sf0.1"  # the smaller tables have too few held-out labels to judge by
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    model = toxicity.train(docs, labels)
    rows = toxicity.scores(docs, model).join(labels, "doc_id").where("held_out").collect()
    toxic, clean = [r for r in rows if r.toxic == 1], [r for r in rows if r.toxic == 0]
    above = sum((a.score > b.score) + 0.5 * (a.score == b.score) for a in toxic for b in clean) / (len(toxic) * len(clean))
    assert above > 0.9 and sum(r.predicted for r in clean) / len(clean) < 0.05
    assert sum(r.predicted for r in toxic) / len(toxic) > 0.85
    sample = [(set(toxicity.words(t)), y) for i, (t, y) in enumerate(toxicity.sample(docs, labels)) if i % 3]
    listed = set(toxicity.marking_words([d for d, y in sample if y], [d for d, y in sample if not y]))
    text = {r.doc_id: r.text for r in docs.collect()}
    counts = {r.doc_id: len(listed & set(toxicity.words(text[r.doc_id]))) for r in toxic + clean}
    bare = sum((counts[a.doc_id] > counts[b.doc_id]) + 0.5 * (counts[a.doc_id] == counts[b.doc_id]) for a in toxic for b in clean) / (len(toxic) * len(clean))
    print(f"AUC {above:.3f} by compression, {bare:.3f} by the words of the chosen windows")
    assert above > bare  # the dictionaries decide better than the bare list of words in the windows they are trained on
    assert all(r.predicted == (r.score >= 0.3) and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert toxicity.scores(edges, model).count() == len(EDGES) and toxicity.scores(edges.limit(0), model).count() == 0
    assert toxicity.keep_ordinary(edges, model).columns == edges.columns
    none = toxicity.train(docs, labels.limit(0))
    assert toxicity.scores(edges, none).agg(F.max("score")).first()[0] == 0.0


def test_toxicity_small_samples():
    assert toxicity.fit([]).score("x") == 0.0 and toxicity.fit([("a", 1), ("b", 1)]).score("a") == 0.0
    few = [("you awful scum", 1), ("a quiet day", 0), ("the scum again", 1), ("nice weather", 0), (None, 0), ("", 1)] * 4
    model = toxicity.fit(few)
    assert model.toxic.endswith(toxicity.CARRIER) and 0 <= model.score("scum") <= 1
    assert toxicity.fit(few).toxic == model.toxic  # the same rows in the same order make the same dictionary


def test_toxicity_recall_by_language(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    rows = toxicity.scores(docs, toxicity.train(docs, labels)).join(labels, "doc_id").join(docs.select("doc_id", "lang"), "doc_id").where("held_out and toxic = 1").collect()
    assert sum(r.predicted for r in rows) / len(rows) > 0.8
    for lang in {r.lang for r in rows}:
        own = [r.predicted for r in rows if r.lang == lang]
        assert len(own) < 5 or sum(own) / len(own) > 0.6, lang


def edit_distance(item, text):
    """Least edits between item and any passage of text."""
    row = list(range(len(item) + 1))
    best = row[-1]
    for c in text:
        diagonal, row[0] = row[0], 0
        for i, d in enumerate(item, 1):
            diagonal, row[i] = row[i], min(row[i] + 1, row[i - 1] + 1, diagonal + (c != d))
        best = min(best, row[-1])
    return best


def test_decontamination(spark, edges):
    items = [(1, "The quick brown fox jumps over the lazy dog near the river bank at dawn"), (2, None), (3, "?!"), (4, "In what year did the harbour bell first ring for the fishermen of the bay?")]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    one, four = items[0][1], items[3][1]
    texts = ["say " + one + " end", one.upper().replace(" ", "\n "), one.replace("quick", "quiet"), one[:30] + "XYZ" + one[30:], one[:40], "nothing here", four + " " + one, four.replace("harbour", "castle tower")]
    docs = spark.createDataFrame([(10 + i, t, 0) for i, t in enumerate(texts)], "doc_id bigint, text string, item_id int").unionByName(edges.select("doc_id", "text", F.lit(0).alias("item_id")))
    want = set()
    for i, t in enumerate(texts):
        for k, item in ((1, one), (4, four)):
            d = edit_distance(decontamination.normal(item), decontamination.normal(t))
            if d <= decontamination.budget(len(item)):
                want.add((10 + i, k, d))
    assert {(r.doc_id, r.item_id, r.distance) for r in decontamination.matches(docs, bench).collect()} == want
    left = decontamination.clean(docs, bench)
    assert left.columns == docs.columns and left.count() == docs.count() - len({d for d, _, _ in want})
    assert decontamination.matches(docs.limit(0), bench).count() == 0 and decontamination.matches(docs, bench.limit(0)).count() == 0


@pytest.mark.parametrize("share", [0.1, 0.2])
def test_decontamination_full_edit_budget(share):
    import random

    rng = random.Random(8)
    letters = "abcdefghij klmnop"
    draw = lambda n: "".join(rng.choice(letters.strip()) for _ in range(n)).replace("a", " ").strip().ljust(n, "x")
    items = [(i, decontamination.normal(draw(n)).ljust(n, "y")) for i, n in enumerate((40, 44, 47, 81, 95, 233, 90))]
    items.append((7, items[6][1][:40] * 3))  # pieces that repeat within an item
    matcher = decontamination.Matcher(items, share)
    at_bound = 0
    for i, item in items:
        k = int(len(item) * share)
        for edits in (0, 1, k // 2, k - 1, k, k, k, k + 1, k + 4):
            own = list(item)
            for p in sorted(rng.sample(range(1, len(own) - 1), edits), reverse=True):
                how = rng.choice("sid")
                own[p : p + 1] = {"s": ["#"], "i": ["#", own[p]], "d": []}[how]
            text = decontamination.normal(draw(60) + " " + "".join(own) + " " + draw(60))
            want = {(j, d) for j, other in items if (d := edit_distance(other, text)) <= int(len(other) * share)}
            got = matcher.find(text)
            assert {g[:2] for g in got} == want
            assert all(edit_distance(dict(items)[j], text[a:b]) == d for j, d, a, b in got)
            at_bound += (i, k) in want
    assert at_bound > len(items)


def test_packing(spark, sf, edges):
    import numpy as np
    from quorate import _tokenizer_assets
    from tokenizers import Tokenizer

    known = Tokenizer.from_file(str(_tokenizer_assets.path("word_bpe_49k.json")))
    docs = load(spark, sf, "documents").select("doc_id", "text").unionByName(edges.select("doc_id", "text"))
    got = packing.pack(docs).collect()
    want, total = [], 0
    for r in docs.collect():
        ids = [*known.encode(r.text or "", add_special_tokens=False).ids, 0]
        total += len(ids)
        for p, at in enumerate(range(0, len(ids), 2048)):
            part = ids[at : at + 2048]
            want.append((r.doc_id, p, at, len(part), zlib.crc32(np.array(part, "<u4").tobytes())))
    assert sorted((tuple(r[k] for k in ("doc_id", "piece", "start", "length", "ids_crc32")) for r in got), key=str) == sorted(want, key=str)
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in by.values():
        end = 0
        for at, n in sorted(parts):
            assert at == end
            end += n
        assert end <= 2048
    assert len(by) <= -(-total // 2048) * 1.03 + 1
    assert packing.pack(edges.limit(0)).count() == 0


def test_secrets(spark, edges):
    rows = [
        (1, "deploy with password = Xk9fQ2mLp7RtZ4vB8nWc1sYd today"),
        (2, "token: ghp_a8F3kL0pQ9xZ2mN7bV4cR1tY6uJ5hG0dS3eW"),
        (3, "see src/main/java/com/example/internationalization/handler for it"),
        (4, "commit 3f785a2b9c0d1e4f5a6b7c8d9e0f1a2b3c4d5e6f merged"),
    ]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").unionByName(edges.select("doc_id", "text"))
    got = secret_scan.scan(docs)
    found = {(r.doc_id, r.is_secret): r for r in got.collect()}
    assert (1, True) in found and (2, True) in found and (3, True) not in found
    r = found[2, True]
    assert rows[1][1][r.start :].startswith(r.candidate) and r.occurrences == 1
    plan = secret_scan.findings(docs)._jdf.queryExecution().toString()
    assert not re.search("Python|ArrowEval|MapInArrow|MapInPandas|SerializeFromObject", plan)
    assert secret_scan.findings(docs.limit(0)).count() == 0


def test_secrets_of_any_length(spark):
    import random

    rng = random.Random(2)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    keys = {n: "".join(rng.choice(letters) for _ in range(n - 1)) + "=" for n in (64, 512, 513, 1600, 20_000)}
    docs = spark.createDataFrame([(n, f"private_key = {k} end") for n, k in keys.items()], "doc_id bigint, text string")
    got = secret_scan.scan(docs).where("is_secret").collect()
    assert {r.doc_id: r.candidate for r in got} == keys


def test_secrets_read_every_place(spark):
    key = "Xk9fQ2mLp7RtZ4vB8nWc1sYd"
    places = [f"commit {key} merged", f"example hash {key}", f"token = {key} today"]
    texts = [places[2], " and then ".join(places), " and then ".join(places[:2]), places[2] + " and then " + places[0]]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: r for r in secret_scan.scan(docs).collect()}
    assert len(got) == 4 and [got[i].occurrences for i in range(4)] == [1, 3, 2, 2]
    assert got[0].is_secret and got[0].score == got[1].score == got[3].score > got[2].score
    assert got[1].start == texts[1].index(key)


def test_personal_data_proposals_in_any_case():
    import random

    rng = random.Random(3)
    parts = ["at", "At", "[at]", "(AT)", "{aT}", " ", " ", ".", "dot", "[Dot]", "jo", "mail", "com", "x" * 70, "-", "\n", "é"]
    for _ in range(3000):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(1, 30)))
        got = {s for s in pii.proposals(text, []) if s[0] == "email"}
        assert got == {("email", m.start(), m.end()) for m in pii._SPELT.finditer(text)}
    model = pii.train()
    for text, kind in (("Contact John [AT] mail.com", "email"), ("write to JOHN (AT) MAIL.COM", "email"), ("mail jo {AT} mail [Dot] com", "email"), ("host 2001:db8::1 is down", "ip"), ("from fe80::1ff:fe23:4567:890a today", "ip")):
        assert f"[{kind.upper()}]" in pii.redacted(text, model), text
    for text in ("we met at home. The rain fell", "use std::cout and 12:30::45 ::"):
        assert pii.redacted(text, model) == text
