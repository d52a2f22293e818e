import duckdb
import pytest
from pyspark.sql import functions as F

from quorate import experiments
from quorate.api import Quorum
from quorate.functions.expressions import item_key
from quorate.model import dropped, sightings
from quorate.operators import codec, exact, filters, measures, protocol
from quorate.operators.actions import apply_policy
from quorate.operators.components import components
from quorate.plans.params import FilterPlan
from quorate.runtime import Scratch
from quorate.sources import store
from quorate.sources.synth import uniform_sightings, zipf_sightings
from quorate.sources.tables import WORKLOADS, read_logs


def pairs(df):
    return sorted(map(tuple, df.select("site", "item").collect()))


#: FIXTURES.md section 4, sf0.001: sites, sightings, distinct items, largest site, and for some w the pairs to report.
GOLDEN = {"part": (10, 1905, 200, 195, {8: 1905, 9: 1753, 10: 1240}), "cust": (5, 644, 150, 132, {2: 644, 4: 585, 5: 365}), "word10": (10, 34807, 18968, 4774, {3: 15580, 8: 4360}), "conv": (10, 4212, 3119, 760, {3: 1042, 8: 232}), "line": (20, 1749, 1551, 156, {2: 352}), "props": (5, 939, 739, 202, {2: 369}), "leak": (21, 77298, 69705, 7193, {3: 1218})}


@pytest.mark.parametrize("key", GOLDEN)
def test_exact_answers(spark, sf, key):
    a, n, distinct, largest, answers = GOLDEN[key]
    s = WORKLOADS[key](spark, sf).persist()
    known = protocol.handshake(s)
    assert (known.a, s.count(), s.select("item").distinct().count(), known.n_max) == (a, n, distinct, largest)
    for w, want in answers.items():
        assert protocol.exact_exchange(s, w).reported.count() == want
    s.unpersist()


#: FIXTURES.md section 5, sf0.001, portable hash: m, k, site bits, master bits, reply bits, reported pairs.
BITS = [
    ("cust", 4, "classic", {"bits_per_item": 8}, (1056, 6, 2726, 553, 2596, 590)),
    ("cust", 4, "sparse", {"error": 0.03}, (8668, 1, 641, 127, 582, 585)),
    ("cust", 4, "tuned", {"error": 0.03}, (1927, 5, 2699, 540, 2499, 585)),
    ("conv", 3, "classic", {"bits_per_item": 8}, (6080, 6, 20035, 3652, 16597, 1861)),
    ("conv", 3, "sparse", {"error": 0.03}, (199612, 1, 4208, 230, 1043, 1046)),
    ("part", 10, "sparse", {"error": 0.03}, (6403, 1, 1878, 123, 1230, 1257)),
    ("part", 10, "tuned", {"error": 0.03}, (1424, 5, 7037, 532, 5320, 1249)),
    ("word10", 8, "sparse", {"error": 0.03}, (470203, 1, 34668, 488, 4405, 4451)),
]


@pytest.mark.parametrize("key,w,method,goal,want", BITS)
def test_filters_bit_for_bit(spark, sf, key, w, method, goal, want):
    r = protocol.filter_quorum(WORKLOADS[key](spark, sf), w, method, family="portable_md5", **goal)
    assert (r.plan.m, r.plan.k, r.site_filters.count(), r.master.count(), r.replies.count(), r.reported.count()) == want
    assert pairs(r.reported) == pairs(r.reported_by_site)
    assert measures.misses(r).count() == 0


def test_worked_example(spark):
    """Positions forced: the second site reports one wrong item, one master bit is noise and one reply drops it."""
    spots = {"e1": (2, 5), "e2": (1, 5), "e3": (2, 7), "e4": (4, 7)}
    held = [("s1", "e1"), ("s2", "e1"), ("s1", "e2"), ("s2", "e3"), ("s3", "e4")]
    rows = spark.createDataFrame([(s, e, p) for s, e in held for p in spots[e]], "site string, item string, pos bigint")
    bf = rows.select("site", "pos").distinct()
    t = filters.tally(bf)
    assert sorted(map(tuple, t.collect())) == [(1, 1), (2, 2), (4, 1), (5, 2), (7, 2)]
    merged = filters.merge_counting(rows.groupBy("site", "pos").agg(F.count("*").alias("cnt")))
    assert sorted(map(tuple, merged.collect())) == [(1, 1), (2, 3), (4, 1), (5, 3), (7, 2)]
    top = filters.master(t, 2)
    assert sorted(r.pos for r in top.collect()) == [2, 5, 7]
    rep = filters.replies(bf, top)
    assert sorted(map(tuple, rep.select("site", "pos").collect())) == [("s1", 2), ("s1", 5), ("s2", 2), ("s2", 5), ("s2", 7), ("s3", 7)]
    good = rows.join(rep.withColumn("hit", F.lit(1)), ["site", "pos"], "left").groupBy("site", "item").agg(F.bool_and(F.col("hit").isNotNull()).alias("f")).where("f")
    assert pairs(good) == [("s1", "e1"), ("s2", "e1"), ("s2", "e3")]


@pytest.mark.parametrize("seed", [1, 2])
def test_no_method_misses(spark, seed):
    s = uniform_sightings(spark, 6, 80, 0.4, seed).persist()
    for w in range(1, 7):
        truth = exact.quorum_sets(s, w)
        for method, goal in (("classic", {"bits_per_item": 4}), ("tuned", {"bits_per_item": 3}), ("sparse", {"bits_per_item": 5}), ("sparse", {"error": 0.2, "family": "double"})):
            r = protocol.filter_quorum(s, w, method, seed=seed, **goal)
            assert measures.misses(r, truth).count() == 0
        if w > 1:
            assert set(pairs(protocol.exact_after_filter(r).reported)) == set(pairs(truth))
            assert set(pairs(truth)) <= set(pairs(protocol.counting_exchange(s, w, r.plan).reported))
    s.unpersist()


def test_order_of_methods(spark, sf):
    s = WORKLOADS["word10"](spark, sf).persist()
    rows = {(r.method, r.w): r for r in experiments.by_budget(s, (3, 8), (10,)).collect()}
    assert rows["sparse", 3].mean_error < rows["tuned", 3].mean_error < rows["classic", 3].mean_error
    assert all(rows[m, 8].mean_error < 0.01 for m in ("classic", "tuned", "sparse"))  # at a high quorum all are accurate
    for w in (3, 8):
        assert rows["sparse", w].bits_up + rows["sparse", w].bits_down < rows["tuned", w].bits_up + rows["tuned", w].bits_down
    assert all(rows[m, 8].mean_error < rows[m, 3].mean_error for m in ("classic", "tuned", "sparse"))
    assert all(r.misses == 0 and r.mean_error <= r.error_bound + 0.02 for r in rows.values())
    caps = {(r.method, r.value): r for r in experiments.by_cap(s, (3,), (0.01, 0.05)).collect()}
    assert all(r.mean_error <= cap for (_, cap), r in caps.items())
    assert caps["sparse", 0.01].bits_up < caps["tuned", 0.01].bits_up
    sweep = {r.w: r.worst_error for r in experiments.classic_by_quorum(s, (2, 5, 10), (8,)).collect()}
    assert sweep[2] > sweep[5] > sweep[10]
    s.unpersist()


def test_unanimous_is_the_general_method_at_w_a(spark, sf):
    s = WORKLOADS["part"](spark, sf)
    assert experiments.unanimous_equivalence(s).count() == 0
    r = protocol.unanimous(s, error=0.03)
    blocks = filters.unanimous_blocks(filters.to_blocks(r.site_filters), r.plan.a)
    ones = filters.from_blocks(blocks.withColumn("site", F.lit("all"))).select("pos")
    assert sorted(x.pos for x in ones.collect()) == sorted(x.pos for x in r.master.collect())
    items, rounds = protocol.peer_intersection(s)
    assert rounds == 4 and sorted(x.item for x in items.collect()) == sorted(x.item for x in exact.quorum_items(s, 10).collect())


def test_more_sites_make_more_noise(spark):
    rows = experiments.by_sites(lambda a: zipf_sightings(spark, a, 4000, seed=3), (10, 40), (3,), (8,)).collect()
    assert rows[0].mean_error < rows[1].mean_error


def test_layouts_and_codec(spark, sf):
    r = protocol.sparse_quorum(WORKLOADS["conv"](spark, sf), 3, error=0.03)
    want = sorted(map(tuple, r.site_filters.collect()))
    packed = r.packed()
    assert sorted(map(tuple, codec.unpack(packed).collect())) == want
    rice, entropy, deflate = ({x.site: x.bits for x in b.collect()} for b in (codec.packed_bits(packed), codec.entropy_bits(r.site_filters, r.plan.m), codec.deflate_bits(r.site_filters, r.plan.m)))
    assert all(entropy[s] <= rice[s] <= entropy[s] * 1.05 + 200 for s in rice)
    assert all(rice[s] < deflate[s] for s in rice)
    assert experiments.ablate(WORKLOADS["cust"](spark, sf), 4, "layout").count() == 0


@pytest.mark.parametrize("pos", [[1], [1000], list(range(1, 1001)), list(range(1, 1001, 2)), [1, 10**12]])
def test_codec_edges(spark, pos):
    rows = spark.createDataFrame([("s", p) for p in pos], "site string, pos bigint")
    back = codec.unpack(codec.pack(rows, max(pos), len(pos)))
    assert sorted(r.pos for r in back.collect()) == pos


def test_doors(spark):
    df = spark.createDataFrame([("a", "x"), ("a", "x"), ("b", "x"), (None, "x"), ("a", None), ("b", "y")], "s string, i string")
    s = sightings(df, "s", "i")
    assert pairs(s) == [("a", "x"), ("b", "x"), ("b", "y")]
    assert tuple(dropped(df, "s", "i").first()) == (2, 1)
    keys = spark.createDataFrame([("a", "b|c"), ("a|b", "c"), ("a", None)], "p string, q string").select(item_key("p", "q").alias("k"))
    assert keys.distinct().count() == 3
    with pytest.raises(TypeError):
        sightings(df.withColumn("m", F.create_map("s", "i")), "s", "m")
    r = Quorum(spark).scan(df, site="s", item="i", w=2, method="exact")
    assert pairs(r.reported) == [("a", "x"), ("b", "x")]
    auto = Quorum(spark).scan(df, site="s", item="i", w=2, exact_answer=True, error=0.1)
    assert pairs(auto.reported) == [("a", "x"), ("b", "x")] and auto.items().count() == 1
    assert protocol.handshake(s, ["a", "b", "c"]).a == 3
    acts = apply_policy(r.reported, spark.createDataFrame([("a", "block")], "site string, action string"))
    assert sorted(map(tuple, acts.collect())) == [("a", "x", "block"), ("b", "x", "log")]
    assert "quorum 2" in auto.explain()
    with pytest.raises(ValueError):
        Quorum(spark).scan(df, site="s", item="i", w=3, method="sparse", error=0.1)


def test_goals_of_the_automatic_choice(spark, sf):
    s = WORKLOADS["part"](spark, sf)
    scan = lambda **goal: Quorum(spark).scan(s, site="site", item="item", w=9, method="auto", **goal)
    total = 10 * 195 * 20
    assert scan(budget_bits=total).plan is not None
    r = scan(error=0.05, k=2)
    assert r.plan is None or r.plan.k == 2 and r.plan.error_bound <= 0.05
    for method in ("tuned", "sparse"):
        plan = protocol.filter_quorum(s, 9, method, error=0.05, k=2).plan
        assert plan.k == 2 and plan.error_bound <= 0.0501


def test_sites_that_hold_nothing_count(spark, sf):
    s = WORKLOADS["cust"](spark, sf)
    sites = [r.site for r in s.select("site").distinct().collect()] + ["nothing"]
    scan = lambda method, w, **goal: Quorum(spark).scan(s, site="site", item="item", w=w, method=method, sites=sites, **goal)
    assert scan("unanimous", 6, error=0.03).reported.count() == 0
    assert scan("exact", 6).reported.count() == 0
    assert scan("auto", 6, error=0.03, exact_answer=True).reported.count() == 0
    assert scan("sparse", 4, error=0.03).plan.a == scan("auto", 4, bits_per_item=12).plan.a == 6


def test_sweep_is_each_method_on_its_own(spark, sf):
    s = WORKLOADS["conv"](spark, sf).persist()
    runs = experiments._grid(("classic", "tuned", "sparse"), (3, 8), "bits_per_item", (10,), (0, 1))
    for r in experiments.sweep(s, runs).collect():
        one = protocol.filter_quorum(s, r.w, r.method, bits_per_item=10, seed=r.seed)
        summary, cost = measures.summary(one).first(), measures.traffic(one).agg(F.sum("bits_up"), F.sum("bits_down")).first()
        assert (r.m, r.k, r.misses) == (one.plan.m, one.plan.k, 0)
        assert (r.mean_error, r.worst_error, r.bits_up, r.bits_down) == pytest.approx((summary.mean_error, summary.worst_error, *cost))
    again = {(r.method, r.w): r for r in experiments.over_seeds(experiments.sweep(s, runs)).collect()}
    assert all(r.runs == 2 and r.min_mean_error <= r.avg_mean_error <= r.max_mean_error for r in again.values())
    s.unpersist()


def test_traffic_of_every_method(spark, sf):
    s = WORKLOADS["cust"](spark, sf)
    total = lambda r: tuple(measures.traffic(r).agg(F.sum("bits_up"), F.sum("bits_down")).first())
    classic = protocol.classic_quorum(s, 4, 8)
    raw = total(protocol.exact_exchange(s, 4))
    assert raw == (644 * 64, 585 * 64)
    assert total(classic) == (5 * classic.plan.m, 5 * classic.plan.m)
    up, down = total(protocol.counting_exchange(s, 4, classic.plan))
    assert up > 5 * classic.plan.m and down == 5 * classic.plan.m
    inner = protocol.sparse_quorum(s, 4, error=0.03)
    up, down = total(protocol.exact_after_filter(inner))
    assert up == pytest.approx(total(inner)[0] + 64 * inner.reported.count()) and down == pytest.approx(total(inner)[1] + 585 * 64)
    assert total(protocol.classic_quorum(s, 1)) == (0, 0)
    assert measures.reply_excess(inner).count() == 0
    assert all(0 < r.ratio_up < 1 and r.bits_down <= r.bits_up + 64 for r in measures.compression(inner).collect())


def test_special_sets(spark):
    same = spark.createDataFrame([(s, str(i)) for s in "abc" for i in range(20)], "site string, item string")
    r = protocol.classic_quorum(same, 3)
    assert r.reported.count() == 60 and r.replies.count() == r.site_filters.count()
    apart = spark.createDataFrame([(s, s + str(i)) for s in "abc" for i in range(20)], "site string, item string")
    assert measures.summary(protocol.sparse_quorum(apart, 2, error=0.1)).first().misses == 0
    none = same.limit(0)
    assert protocol.exact_exchange(none, 2).reported.count() == 0
    one = same.where("site = 'a'")
    assert protocol.classic_quorum(one, 1).reported.count() == 20


def test_store_and_logs(spark, sf, tmp_path):
    r = protocol.sparse_quorum(WORKLOADS["cust"](spark, sf), 4, error=0.03)
    store.write_filters(r.site_filters, r.plan, str(tmp_path / "f"))
    assert store.read_filters(spark, str(tmp_path / "f"), r.plan).count() == r.site_filters.count()
    with pytest.raises(ValueError):
        store.read_filters(spark, str(tmp_path / "f"), FilterPlan("sparse", 4, 5, 10, 7, 1))
    for form in ("csv", "json", "orc", "parquet"):
        store.write_result(r.reported, str(tmp_path / form), form)
        assert read_logs(spark, str(tmp_path / form), form, "site string, item string").count() == r.reported.count()
    store.write_result(r.reported, "reported_view", "view")
    assert spark.table("reported_view").count() == r.reported.count()


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (101, 102), (5, 5), (102, 100), (100, 101)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a bigint, b bigint"), Scratch(spark)).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[102] == got[101] == got[100] == 100 and len(got) == 44
    assert components(spark.createDataFrame([], "a bigint, b bigint"), Scratch(spark)).count() == 0


def test_sql_users(spark, sf):
    from quorate import sql

    sql.register(spark)
    row = {r.method: r for r in spark.sql("select * from quorum_params(10, 3, 500000, 0.03)").collect()}
    assert row["sparse"].traffic_bound == pytest.approx(94.6e6, rel=0.01) and row["sparse"].k == 1
    assert spark.sql("select round(binary_entropy(0.5D), 6) e, round(worst_error(30D, 1D, 3D, 10D, 3D), 5) w").first() == (1.0, 0.16698)
    WORKLOADS["cust"](spark, sf).createOrReplaceTempView("seen")
    assert spark.sql(sql.exact(4, "seen")).count() == 585


def test_oracles_agree(spark, sf):
    """A few queries against their SQL; the driver compares them all."""
    from quorate import queries

    c = duckdb.connect()
    for t in ("orders", "lineitem", "documents", "events", "region", "nation", "supplier", "customer"):
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name in ("master_cust", "replies_cust", "tally_hist_cust", "noise_bits_cust", "persistence_userday", "rel_theta_grid", "rel_frames"):
        df = queries.queries()[name](spark, sf)
        got = c.execute(queries.oracle_sql()[name])
        order = [d[0] for d in got.description]
        want = sorted(tuple(map(str, r)) for r in got.fetchall())
        assert sorted(tuple(map(str, (r[k] for k in order))) for r in df.collect()) == want, name
