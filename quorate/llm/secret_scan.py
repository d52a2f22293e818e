"""Secret scans with a random forest, in DataFrame functions alone.

A text that may hold a secret (one regular expression, inside the scan's stage) is cut at every character that no
secret contains. Cut pieces that are long enough, however long, and mixed enough become candidates, once for each
distinct piece of a document, with the words around each of their occurrences. Features are expressions: length,
transitions between character classes, class shares, distinct characters, entropy, how much of the candidate common
words cover, whether it looks like a path, and which neighbouring words announce a secret or something harmless. A
random forest trained on labelled findings is compiled into conditional expressions, one for each tree; their mean is
the score of a candidate in one place, and the greatest over its places is its score.

Null texts have no candidates. A candidate that occurs several times in a document is one finding with its count;
``start`` is the first occurrence (code points from 0). Repeated documents report alike; rows with a null doc_id report
with a null doc_id. Empty tables give empty results. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quorate.llm.trees import Tree, forest

LEAST = 16
THRESHOLD = 0.5

# Characters of secrets, prefixes of published key formats, cue words, common identifier words.
CUT = r"[^A-Za-z0-9+/_=\-]+"
PREFIXES = r"^(AKIA|ASIA|ghp_|gho_|github_pat_|glpat-|xox[abpr]-|sk_live_|rk_live_|sk-|AIza|ya29|eyJ|SG_|npm_|pypi-)"
TELLING = ("token", "secret", "password", "passwd", "pwd", "apikey", "api_key", "key", "auth", "authorization", "bearer", "credential", "credentials", "private", "access_key", "secret_key", "client_secret", "access_token")
HARMLESS = ("sha1", "sha256", "sha512", "md5", "commit", "checksum", "digest", "hash", "integrity", "uuid", "guid", "id", "version", "build", "example", "sample", "test", "dummy", "placeholder", "etag", "revision", "fingerprint", "public", "blob", "tree")
COMMON = ("example", "module", "version", "package", "config", "default", "service", "function", "class", "import", "index", "static", "assets", "image", "style", "script", "public", "source", "build", "node", "test", "user", "data", "file", "path", "name", "type", "value", "http", "www", "com", "org", "main", "master", "release", "window", "button", "header", "footer", "content", "the", "and", "for", "with", "this", "that", "your", "here", "changeme", "insert", "replace", "abcdef", "123456", "xxxx", "0000")

FEATURES = ("length", "transitions", "digits", "uppers", "lowers", "marks", "distinct", "entropy", "covered", "hex", "pathlike", "known_prefix", "telling", "telling_next", "harmless", "padded")


def _words_like(column: Column, words: tuple[str, ...]) -> Column:
    return F.lower(column).isin(*words)


def candidates(docs: DataFrame) -> DataFrame:
    """(doc_id, candidate, places, occurrences, start) of every text that may hold a secret.

    ``places`` holds the distinct (before, before2, after) of all occurrences.
    """
    few = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) _q_text").where(F.col("_q_text").rlike(rf"[A-Za-z0-9+/_=\-]{{{LEAST}}}"))
    # an array of one array, exploded: what follows refers to it often, and would otherwise cut the text each time
    cut = few.select("doc_id", "_q_text", F.explode(F.array(F.split("_q_text", CUT))).alias("_q_parts"))
    none = F.array(F.lit(""))
    around = F.arrays_zip(
        F.col("_q_parts").alias("c"),
        F.concat(none, "_q_parts").alias("before"),
        F.concat(none, none, "_q_parts").alias("before2"),
        F.concat(F.slice("_q_parts", 2, F.greatest(F.size("_q_parts"), F.lit(1))), none).alias("after"),
    )
    likely = F.filter(around, lambda p: (F.length(p["c"]) >= LEAST) & p["c"].rlike("[0-9]") & p["c"].rlike("[A-Za-z]"))
    # sorted, equal candidates are neighbours and so are their equal places: each array is walked once however many there are
    hits = cut.select("doc_id", "_q_text", F.explode(F.array(F.sort_array(likely))).alias("_q_hits")).where(F.size("_q_hits") > 0)
    at = lambda i: F.get("_q_hits", i)
    last = F.size("_q_hits") - 1
    firsts = F.filter(F.sequence(F.lit(0), last), lambda i: (i == 0) | (at(i)["c"] != at(i - 1)["c"]))
    dealt = hits.select("doc_id", "_q_text", "_q_hits", F.explode(F.array(firsts)).alias("_q_firsts"))
    ends = F.concat(F.transform(F.slice("_q_firsts", 2, F.size("_q_firsts")), lambda i: i - 1), F.array(last))

    def finding(run: Column) -> Column:
        new = F.filter(F.sequence(run["a"], run["z"]), lambda i: (i == run["a"]) | ~at(i).eqNullSafe(at(i - 1)))
        name = at(run["a"])["c"]
        return F.struct(
            name.alias("candidate"),
            F.transform(new, lambda i: F.struct(*(at(i)[k].alias(k) for k in ("before", "before2", "after")))).alias("places"),
            (run["z"] - run["a"] + 1).cast("long").alias("occurrences"),
            (F.instr(F.col("_q_text"), name) - 1).cast("long").alias("start"),
        )

    runs = F.arrays_zip(F.col("_q_firsts").alias("a"), ends.alias("z"))
    return dealt.select("doc_id", F.inline(F.transform(runs, finding)))


def _own_features() -> dict[str, Column]:
    """Features of the candidate itself."""
    c = F.col("candidate")
    n = F.length(c)
    chars = F.split(c, "")

    def share(pattern: str) -> Column:
        return F.regexp_count(c, F.lit(pattern)) / n

    seen = F.array_distinct(F.filter(chars, lambda x: x != ""))
    entropy = F.aggregate(F.transform(seen, lambda x: (n - F.length(F.replace(c, x, F.lit("")))) / n), F.lit(0.0), lambda s, p: s - p * F.log2(p))
    covered = 1 - F.length(F.regexp_replace(F.lower(c), "|".join(COMMON), "")) / n
    return {
        "length": n.cast("double"),
        "transitions": F.regexp_count(c, F.lit("(?<=[a-z])(?=[^a-z])|(?<=[A-Z])(?=[^A-Z])|(?<=[0-9])(?=[^0-9])|(?<=[^A-Za-z0-9])(?=[A-Za-z0-9])")) / n,
        "digits": share("[0-9]"),
        "uppers": share("[A-Z]"),
        "lowers": share("[a-z]"),
        "marks": share("[^A-Za-z0-9]"),
        "distinct": F.size(seen) / n,
        "entropy": entropy,
        "covered": covered,
        "hex": c.rlike("^[0-9a-fA-F]+$").cast("double"),
        "slashes": (F.regexp_count(c, F.lit("/")) >= 2).cast("double"),
        "known_prefix": c.rlike(PREFIXES).cast("double"),
        "padded": c.rlike("=$").cast("double"),
    }


def _place_features(p: Column) -> Column:
    """Features of one place of a candidate; own features are columns."""
    before, before2, after = p["before"], p["before2"], p["after"]
    some = {
        "pathlike": F.col("f_slashes") + _words_like(before, ("http", "https", "file", "src", "href", "path", "usr", "var")).cast("double"),
        "telling": _words_like(before, TELLING) | _words_like(before2, TELLING),
        "telling_next": _words_like(before, (*TELLING, "=", "is")),
        "harmless": _words_like(before, HARMLESS) | _words_like(before2, HARMLESS) | _words_like(after, HARMLESS),
    }
    return F.struct(*(F.coalesce(v.cast("double"), F.lit(0.0)).alias(k) for k, v in some.items()))


PLACE_FEATURES = ("pathlike", "telling", "telling_next", "harmless")


def with_features(found: DataFrame) -> DataFrame:
    """``found`` with the candidate's own features in columns and the distinct ones of its places in an array."""
    own = found.select("*", *(F.coalesce(v.cast("double"), F.lit(0.0)).alias(f"f_{k}") for k, v in _own_features().items()))
    return own.withColumn("f_places", F.array_distinct(F.transform("places", _place_features)))


def _feature(name: str, place: Column) -> Column:
    return place[name] if name in PLACE_FEATURES else F.col(f"f_{name}")


def as_expression(tree: Tree, place: Column, node: int = 0) -> Column:
    if tree.feature[node] < 0:
        return F.lit(tree.value[node])
    asks = _feature(FEATURES[tree.feature[node]], place) <= F.lit(tree.cut[node])
    return F.when(asks, as_expression(tree, place, tree.left[node])).otherwise(as_expression(tree, place, tree.right[node]))


def labelled_findings(n: int = 1500, seed: int = 5) -> list[tuple[str, str, str, str, int]]:
    """Generated (candidate, before, before2, after, label) findings: secrets and what is often mistaken for one."""
    rng = random.Random(seed)
    letters = "abcdefghijklmnopqrstuvwxyz"
    draw = lambda alphabet, k: "".join(rng.choice(alphabet) for _ in range(k))
    b64 = letters + letters.upper() + "0123456789+/"
    hexa = "0123456789abcdef"
    plain = letters + letters.upper() + "0123456789"
    word = lambda: draw(letters, rng.randint(2, 8))
    out = []
    for _ in range(n):
        secret = rng.random() < 0.5
        case = rng.random()
        if secret:
            body = rng.choice((draw(hexa, rng.choice((32, 40, 64))), draw(b64, rng.choice((24, 40, 44, 86))) + rng.choice(("", "=", "==")), draw(plain, rng.choice((20, 32, 36)))))
            if case < 0.25:
                body = rng.choice(("AKIA" + draw(letters.upper() + "0123456789", 16), "ghp_" + draw(plain, 36), "sk_live_" + draw(plain, 24), "xoxb-" + draw("0123456789", 11) + "-" + draw(plain, 24), "eyJ" + draw(plain, 60)))
            before = rng.choice(TELLING) if case > 0.25 or rng.random() < 0.5 else word()
            before2 = rng.choice(("=", word(), ""))
            if rng.random() < 0.5:
                before, before2 = ("=", before)
            after = word()
        else:
            body = rng.choice(
                (
                    draw(hexa, rng.choice((32, 40, 64))),
                    "-".join(draw(hexa, k) for k in (8, 4, 4, 4, 12)),
                    "/".join(rng.choice(COMMON[:40]) for _ in range(4)) + "/" + word() + str(rng.randint(0, 99)),
                    "_".join(rng.choice(COMMON[:40]) for _ in range(3)) + "_" + str(rng.randint(0, 9999)),
                    "-".join(word() for _ in range(3)) + "-" + str(rng.randint(1, 2030)),
                    rng.choice(("your", "insert", "replace", "example", "changeme")) + "_" + rng.choice(("token", "secret", "key")) + "_here_" + str(rng.randint(0, 999)),
                    "x" * rng.randint(16, 40) + str(rng.randint(0, 9)),
                    draw(letters, rng.randint(14, 24)) + str(rng.randint(0, 99)),
                    "0123456789abcdef0123456789abcdef",
                )
            )
            before = rng.choice(HARMLESS) if rng.random() < 0.6 or set(body) <= set(hexa + "-") else rng.choice((word(), "=", rng.choice(TELLING) if rng.random() < 0.3 else word()))
            before2, after = rng.choice(("=", word(), "")), rng.choice((word(), ""))
        out.append((body, before, before2, after, int(secret)))
    return out


def train(spark: SparkSession, findings: list[tuple[str, str, str, str, int]] | None = None) -> list[Tree]:
    """A forest on the driver, from a bounded list of findings whose features the same expressions compute."""
    findings = labelled_findings() if findings is None else findings
    rows = spark.createDataFrame(findings, "candidate string, before string, before2 string, after string, label int")
    placed = with_features(rows.withColumn("places", F.array(F.struct("before", "before2", "after"))))
    got = placed.select(*(_feature(k, F.col("f_places")[0]) for k in FEATURES), "label").collect()
    x = np.array([list(r)[:-1] for r in got], float)
    y = np.array([r["label"] for r in got], float)
    return forest(x, y, trees=16, depth=5)


def scan(docs: DataFrame, trees: list[Tree] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, candidate, start, occurrences, score, is_secret) for every candidate of every row."""
    trees = train(docs.sparkSession) if trees is None else trees
    judged = with_features(candidates(docs))
    score = F.array_max(F.transform("f_places", lambda p: sum((as_expression(t, p) for t in trees[1:]), as_expression(trees[0], p)) / len(trees)))
    return judged.select("doc_id", "candidate", "start", "occurrences", score.alias("score")).withColumn("is_secret", F.col("score") >= threshold)


def findings(docs: DataFrame) -> DataFrame:
    """(doc_id, secret_sha256, n_chars, start, occurrences, score, is_secret): findings without the secrets themselves."""
    return scan(docs).select("doc_id", F.sha2("candidate", 256).alias("secret_sha256"), F.length("candidate").cast("long").alias("n_chars"), "start", "occurrences", F.round("score", 6).alias("score"), "is_secret")
