"""What the queries write, and that they do the whole job with it."""

import os
from urllib.parse import urlparse

import pytest

import __spark_entry__ as driver
from quorate import experiments, queries, runtime
from quorate.operators import passages, protocol
from quorate.sources.tables import WORKLOADS, leak_tokens


def written(spark) -> int:
    """Bytes of shuffles and scratch tables so far."""
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    shared = urlparse(runtime.scratch_root(spark)).path
    stored = sum(os.path.getsize(os.path.join(d, f)) for d, _, names in os.walk(shared) for f in names)
    return stored + sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def pairs(df):
    return sorted(map(tuple, df.select("site", "item").collect()))


def test_leak_writes_little(spark, sf):
    got = pairs(driver.queries()["auto_leak"](spark, sf))
    assert got == pairs(protocol.exact_exchange(WORKLOADS["leak"](spark, sf), 3).reported)
    # all three passes together; with passages as strings it was 14 times the table
    before, got = written(spark), driver.queries()["auto_leak"](spark, sf).count()
    assert got == 1218 and written(spark) - before < 8 * os.path.getsize(f"{sf}/documents.parquet")


@pytest.mark.parametrize("bits,most,goal,method", [(64, 10**6, {"error": 0.01}, "sparse"), (8, 10**6, {"error": 0.01}, "sparse"), (64, 0, {"error": 0.3, "k": 2}, "sparse"), (64, 10**6, {"error": 0.01, "id_bits": 1}, "exact")])
def test_passages(spark, sf, monkeypatch, bits, most, goal, method):
    """Sites in several words, master filters too large to send round, several hash functions, no filter at all."""
    monkeypatch.setattr(passages, "WORD_BITS", bits)
    monkeypatch.setattr(passages, "BROADCAST_ROWS", most)
    p = passages.Passages(leak_tokens(spark, sf), 8)
    r = passages.auto_quorum(p, 3, **goal)
    assert r.method == method and r.known == protocol.handshake(WORKLOADS["leak"](spark, sf))
    assert pairs(protocol.exact_after_filter(r).reported) == pairs(protocol.exact_exchange(WORKLOADS["leak"](spark, sf), 3).reported)


@pytest.fixture(scope="session")
def fewer(spark, sf, tmp_path_factory):
    """Tables in which one site of ten, and one of five, is missing."""
    d = str(tmp_path_factory.mktemp("fewer"))
    runtime.load(spark, sf, "lineitem").where("l_suppkey % 10 < 9").write.parquet(f"{d}/lineitem.parquet")
    runtime.load(spark, sf, "orders").where("o_orderpriority <> '1-URGENT'").write.parquet(f"{d}/orders.parquet")
    return d


def test_param_table_error_reads_a_table(spark, sf, fewer):
    bounds = lambda d: {(r.w, r.bits, r.k): r.bound for r in driver.queries()["param_table_error"](spark, d).collect()}
    whole, less = bounds(sf), bounds(fewer)
    assert whole[3, 30.0, 3] == pytest.approx(0.16698, abs=1e-5)
    assert len(less) == 18 and all(less[k] < whole[k] for k in whole)


def test_param_table_budget_reads_a_table(spark, sf, fewer):
    bits = lambda d: {(r.w, r.cap): r.tuned / protocol.handshake(WORKLOADS["part"](spark, d)).n_max for r in driver.queries()["param_table_budget"](spark, d).collect()}
    assert bits(sf)[3, 0.03] == pytest.approx(58.388, abs=1e-3)
    assert bits(fewer)[3, 0.03] == pytest.approx(58.388 * 7 / 8, abs=1e-3)


def test_rounds_reads_a_table(spark, sf, fewer):
    rounds = lambda d: {r.method: (r.rounds, r.handshake_bits) for r in driver.queries()["rounds"](spark, d).collect()}
    for d, a in ((sf, 10), (fewer, 9)):
        assert rounds(d) == {m: (n, 256 * a) for m, n in (("exact", 1), ("classic", 1), ("sparse", 1), ("exact_after_sparse", 2), ("peer", 4))}


def test_worked_example_reads_a_table(spark, sf, fewer):
    flags = lambda d: driver.queries()["worked_example"](spark, d).collect()
    for d, a in ((sf, 5), (fewer, 4)):
        rows = flags(d)
        assert len({r.site for r in rows}) == a and len(rows) == WORKLOADS["cust"](spark, d).count()
        assert all(r.reported for r in rows if r.true) and any(r.reported for r in rows if not r.true)


@pytest.mark.parametrize("bits,family", [(64, "portable_md5"), (8, "xxhash"), (64, "double")])
def test_sweep_in_steps(spark, sf, monkeypatch, bits, family):
    """The measures of filters taken one size after the other are those of all at once, and little is written for them."""
    monkeypatch.setattr(passages, "WORD_BITS", bits)
    monkeypatch.setattr(experiments, "WORD_BITS", bits)
    s = runtime.stored(WORKLOADS["conv"](spark, sf))
    runs = experiments._grid(("classic", "tuned"), (2, 3, 10), "bits_per_item", (15, 30), (0, 1))
    mark = written(spark)
    once = sorted(map(tuple, queries._rounded(experiments.sweep(s, runs, family)).collect()))
    between = written(spark)
    steps = sorted(map(tuple, queries._rounded(experiments.sweep(s, runs, family, in_steps=True)).collect()))
    assert steps == once and written(spark) - between < between - mark


def test_every_method_after_one_handshake(spark, sf, monkeypatch):
    calls, plain = [], protocol.handshake
    monkeypatch.setattr(protocol, "handshake", lambda *a: calls.append(a) or plain(*a))
    results = queries._every_method(WORKLOADS["cust"](spark, sf), 4)
    assert len(calls) == 1 and len(results) == 9
