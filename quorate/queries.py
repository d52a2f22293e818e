"""The methods, baselines, measures and workloads as driver queries, with SQL texts that compute the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quorate import experiments, runtime
from quorate.operators import codec, exact, filters, measures, passages, protocol
from quorate.operators.relational import QUERIES as RELATIONAL
from quorate.plans import params
from quorate.runtime import load
from quorate.sources.synth import zipf_sightings, zipf_sql
from quorate.sources.tables import WORKLOADS, leak_tokens
from quorate.streaming import periodic, stream

MD5 = {"family": "portable_md5"}
Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def _add(name: str, plan: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    Q[name] = plan
    if sql:
        SQL[name] = sql


def _s(key: str) -> str:
    return f"with s as ({WORKLOADS[key].sightings_sql})"


def _quorum(w: int) -> str:
    return f"select site, item from s where item in (select item from s group by item having count(*) >= {w})"


_SIZES = ", z as (select count(*) a, max(n) n from (select site, count(*) n from s group by site) q)"


def _bits(k: int, m: str) -> str:
    """Positions of every sighting: h (site, item, pos), and m in p."""
    return f"{_SIZES}, p as (select ({m})::bigint m, a, n from z), h as (select distinct site, item, ('0x' || substr(md5(i::varchar || ':' || item), 1, 15))::bigint % m + 1 pos from s, p, (select unnest(range({k})) i) r)"


def _filters(w: str) -> str:
    return f", bf as (select distinct site, pos from h), t as (select pos, count(*) cnt from bf group by pos), ms as (select pos from t where cnt >= {w})"


_LOOKUP = "select site, item from (select site, item, bool_and(ms.pos is not null) f from h left join ms using (pos) group by site, item) q where f"


def _m_sparse(w: int, error: float) -> str:
    return f"ceil(-(a - {w} + 1) * n / ln(1 - {error}))"


def _m_safe(w: int, error: float, k: int) -> str:
    return f"ceil(-(a - {w} + 1) * {k} * n / ln(1 - pow({error}, 1.0 / {k})))"


# Exact answers --------------------------------------------------------------------------------------------------

for _key, _w in (("part", 9), ("nation", 16), ("cust", 4), ("year", 5), ("flags", 6), ("userday", 26), ("props", 2), ("word", 8), ("word10", 3), ("line", 2), ("host", 8), ("conv", 3), ("vec", 2), ("qual", 3), ("leak", 3)):
    _add(f"exact_{_key}", lambda spark, d, k=_key, w=_w: protocol.exact_exchange(WORKLOADS[k](spark, d), w).reported, f"{_s(_key)} {_quorum(_w)}")
_add("support_hist_word", lambda spark, d: exact.support_histogram(WORKLOADS["word"](spark, d)), f"{_s('word')} select support, count(*) items from (select item, count(*) support from s group by item) q group by support")
_add("quorum_items_word10", lambda spark, d: exact.quorum_items(WORKLOADS["word10"](spark, d), 8), f"{_s('word10')} select item from s group by item having count(*) >= 8")
_add("unanimous_part", lambda spark, d: exact.quorum_sets(WORKLOADS["part"](spark, d), 10), f"{_s('part')} {_quorum(10)}")
_add("site_sizes_word", lambda spark, d: exact.site_sizes(WORKLOADS["word"](spark, d)), f"{_s('word')} select site, count(*) n_items from s group by site")

# Filters, bit for bit -------------------------------------------------------------------------------------------


def _classic(key: str, w: int):
    return lambda spark, d: protocol.classic_quorum(WORKLOADS[key](spark, d), w, 8, **MD5)


_K8 = params.classic_k(8, 1)
_cust = _s("cust") + _bits(_K8, "floor(8 * n)") + _filters("4")
_add("site_filter_cust", lambda spark, d: _classic("cust", 4)(spark, d).site_filters, _cust + " select site, pos from bf")
_add("tally_cust", lambda spark, d: _classic("cust", 4)(spark, d).tally, _cust + " select pos, cnt from t")
_add("master_cust", lambda spark, d: _classic("cust", 4)(spark, d).master, _cust + " select pos from ms")
_add("replies_cust", lambda spark, d: _classic("cust", 4)(spark, d).replies, _cust + " select site, pos from bf where pos in (select pos from ms)")
_add("classic_cust", lambda spark, d: _classic("cust", 4)(spark, d).reported, f"{_cust} {_LOOKUP}")
_add("classic_by_reply_cust", lambda spark, d: _classic("cust", 4)(spark, d).reported_by_site, f"{_cust} {_LOOKUP}")
_add("classic_word10", lambda spark, d: _classic("word10", 3)(spark, d).reported, _s("word10") + _bits(_K8, "floor(8 * n)") + _filters("3") + f" {_LOOKUP}")
_count = _s("cust") + _SIZES + f", p as (select (8 * n)::bigint m from z), h as (select site, item, ('0x' || substr(md5(i::varchar || ':' || item), 1, 15))::bigint % m + 1 pos from s, p, (select unnest(range({_K8})) i) r), cf as (select site, pos, count(*)::int cnt from h group by site, pos)"
_add("counting_filter_cust", lambda spark, d: (lambda r: filters.counting_filters(r.sightings, r.plan))(_classic("cust", 4)(spark, d)), _count + " select site, pos, cnt from cf")
_add(
    "counting_exchange_cust",
    lambda spark, d: (lambda r: protocol.counting_exchange(r.sightings, 4, r.plan).reported)(_classic("cust", 4)(spark, d)),
    _count + ", mc as (select pos, sum(cnt) c from cf group by pos) select site, item from (select site, item, min(c) low from h join mc using (pos) group by site, item) q where low >= 4",
)
_add(
    "tally_vs_counting_cust",
    lambda spark, d: (lambda r: measures.tally_vs_counting(r.sightings, r.plan))(_classic("cust", 4)(spark, d)),
    _count + " select pos, count(distinct site) tally, count(*) counting from h group by pos",
)
_add("tally_hist_cust", lambda spark, d: (lambda r: measures.tally_histogram(r.tally, r.plan.m))(_classic("cust", 4)(spark, d)), _cust + " select cnt, count(*) positions from t group by cnt union all select 0, (select m from p) - (select count(*) from t)")
_add("noise_bits_cust", lambda spark, d: measures.noise_bits(_classic("cust", 4)(spark, d)), _cust + " select pos from ms where pos not in (select pos from h where item in (select item from s group by item having count(*) >= 4))")
_add("mean_tally_cust", lambda spark, d: (lambda r: measures.mean_noise(r.tally, r.plan.m).select(F.round("mean_tally", 6).alias("mean_tally")))(_classic("cust", 4)(spark, d)), _cust + " select round(sum(cnt) / (select m from p)::double, 6) mean_tally from t")

_KB = {w: params.tuned_k(15, 1, params.slack(10, w)) for w in (3, 8)}
_KS = {w: params.safe_tuned(0.03, 10**6, params.slack(10, w))[1] for w in (3, 8)}
_PB = {w: params.sparse_from_budget(10.0, 1.0, params.slack(10, w))[1] for w in (3, 8)}


def _w10(w: int, method: str, **goal):
    return lambda spark, d: protocol.filter_quorum(WORKLOADS["word10"](spark, d), w, method, **goal, **MD5)


def _sql10(w: int, k: int, m: str) -> str:
    return _s("word10") + _bits(k, m) + _filters(str(w))


_METHODS10 = {
    "tuned_budget_word10": (_w10(3, "tuned", bits_per_item=15), _sql10(3, _KB[3], "floor(15 * n)")),
    "tuned_error_word10": (_w10(3, "tuned", error=0.03), _sql10(3, _KS[3], _m_safe(3, 0.03, _KS[3]))),
    "sparse_budget_word10": (_w10(3, "sparse", bits_per_item=10), _sql10(3, 1, f"floor(-1 * n / ln({_PB[3]!r}))")),
    "sparse_error_word10": (_w10(3, "sparse", error=0.03), _sql10(3, 1, _m_sparse(3, 0.03))),
    "sparse_error_w8_word10": (_w10(8, "sparse", error=0.03), _sql10(8, 1, _m_sparse(8, 0.03))),
}
for _key, (_make, _sql) in _METHODS10.items():
    _add(_key, lambda spark, d, make=_make: make(spark, d).reported, f"{_sql} {_LOOKUP}")
_SE = _METHODS10["sparse_error_word10"]
_add("fill_ratio_word10", lambda spark, d: (lambda r: measures.fill(r.site_filters, r.plan.m).select("site", "ones", F.round("fill", 9).alias("fill")))(_SE[0](spark, d)), _SE[1] + " select site, count(*) ones, round(count(*) / (select m from p)::double, 9) fill from bf group by site")
_add("unanimous_filter_part", lambda spark, d: protocol.unanimous(WORKLOADS["part"](spark, d), error=0.03, **MD5).reported, _s("part") + _bits(params.safe_tuned(0.03, 10**6, 1)[1], _m_safe(10, 0.03, params.safe_tuned(0.03, 10**6, 1)[1])) + _filters("10") + f" {_LOOKUP}")
_add("exact_after_filter_conv", lambda spark, d: protocol.exact_after_filter(protocol.sparse_quorum(WORKLOADS["conv"](spark, d), 3, error=0.03)).reported, f"{_s('conv')} {_quorum(3)}")
_add("exact_after_filter_line", lambda spark, d: protocol.exact_after_filter(protocol.sparse_quorum(WORKLOADS["line"](spark, d), 3, error=0.03)).reported, f"{_s('line')} {_quorum(3)}")
_add("auto_leak", lambda spark, d: protocol.exact_after_filter(passages.auto_quorum(passages.Passages(leak_tokens(spark, d), 8), 3, error=0.01)).reported, f"{_s('leak')} {_quorum(3)}")
_add("peer_intersection_part", lambda spark, d: protocol.peer_intersection(WORKLOADS["part"](spark, d))[0], f"{_s('part')} select item from s group by item having count(*) = (select count(distinct site) from s)")

# Measures -------------------------------------------------------------------------------------------------------

_FLAGS = f", rp as ({_LOOKUP}), sup as (select item, count(*) support from s group by item), fl as (select s.site, s.item, support, support >= 3 tr, rp.item is not null re from s join sup using (item) left join rp on rp.site = s.site and rp.item = s.item)"
_ERR = "select site, count(*) filter (not tr) non_quorum, count(*) filter (not tr and re) wrong, count(*) filter (tr and not re) missed, round(count(*) filter (not tr and re) / nullif(count(*) filter (not tr), 0)::double, 9) error from fl group by site"


def _site_error(result):
    return measures.site_error(result).select("site", "non_quorum", "wrong", "missed", F.round("error", 9).alias("error"))


_add("site_error_word10", lambda spark, d: _site_error(_SE[0](spark, d)), f"{_SE[1]}{_FLAGS} {_ERR}")
_add("worst_and_mean_error_word10", lambda spark, d: measures.summary(_SE[0](spark, d)).select(F.round("worst_error", 9).alias("worst_error"), F.round("mean_error", 9).alias("mean_error"), "undefined_sites", "misses", "wrong", "non_quorum"), f"{_SE[1]}{_FLAGS}, er as ({_ERR}) select round(max(error), 9) worst_error, round(avg(wrong / non_quorum::double), 9) mean_error, count(*) filter (error is null) undefined_sites, sum(missed)::bigint misses, sum(wrong)::bigint wrong, sum(non_quorum)::bigint non_quorum from er")
_add("error_by_support_word10", lambda spark, d: measures.error_by_support(_SE[0](spark, d)), f"{_SE[1]}{_FLAGS} select support, count(*) sightings, count(*) filter (re) wrong from fl where not tr group by support")


def _every_method(s: DataFrame, w: int) -> list[protocol.Result]:
    """One result of each method on the same sightings, after one handshake."""
    s = runtime.stored(s)
    own = {"known": protocol.handshake(s), **MD5}
    classic = protocol.classic_quorum(s, w, 8, **own)
    return [protocol.exact_exchange(s, w), classic, protocol.tuned_quorum(s, w, bits_per_item=15, **own), protocol.tuned_quorum(s, w, error=0.03, **own), protocol.sparse_quorum(s, w, bits_per_item=10, **own), protocol.sparse_quorum(s, w, error=0.03, **own), protocol.counting_exchange(s, w, classic.plan), protocol.exact_after_filter(protocol.sparse_quorum(s, w, error=0.03, **own)), protocol.auto_quorum(s, w, error=0.03, **own)]


def _misses_all(spark: SparkSession, d: str) -> DataFrame:
    """(workload, run, method, due, missed): due pairs and those not reported, by every method and workload.

    A workload's due pairs are found once and held against what all methods report in one join.
    """
    out = []
    for key, w in (("cust", 4), ("part", 9), ("conv", 3), ("props", 2)):
        results = _every_method(WORKLOADS[key](spark, d), w)
        due = runtime.stored(exact.quorum_sets(results[0].sightings, w))
        runs = spark.range(len(results)).select(F.col("id").cast("int").alias("run"))
        said = reduce(DataFrame.unionByName, [r.reported.select(F.lit(i).alias("run"), "site", "item") for i, r in enumerate(results)])
        left = due.crossJoin(F.broadcast(runs)).join(said, ["run", "site", "item"], "left_anti").groupBy("run").agg(F.count("*").alias("missed"))
        both = runs.crossJoin(due.agg(F.count("*").alias("due"))).join(left, "run", "left")
        out.append(both.select(F.lit(key).alias("workload"), "run", "due", F.coalesce("missed", F.lit(0).cast("long")).alias("missed")))
    return reduce(DataFrame.unionByName, out)


_add("misses_all", _misses_all, " union all ".join(f"select '{k}' workload, unnest(range(9))::int run, (select count(*) from (with s as ({WORKLOADS[k].sightings_sql}) {_quorum(w)}) q) due, 0::bigint missed" for k, w in (("cust", 4), ("part", 9), ("conv", 3), ("props", 2))))
_add("traffic_classic_cust", lambda spark, d: measures.traffic(_classic("cust", 4)(spark, d)), _cust + " select site, (select m from p)::double bits_up, (select m from p)::double bits_down from (select distinct site from s) q")
_add("traffic_counting_cust", lambda spark, d: (lambda r: measures.traffic(protocol.counting_exchange(r.sightings, 4, r.plan)))(_classic("cust", 4)(spark, d)), _count + " select site, (select m * ceil(log2((select max(cnt) from cf) + 1)) from p)::double bits_up, (select m from p)::double bits_down from (select distinct site from s) q")
_add("traffic_one_cust", lambda spark, d: measures.traffic(protocol.classic_quorum(WORKLOADS["cust"](spark, d), 1)), f"{_s('cust')} select distinct site, 0::double bits_up, 0::double bits_down from s")
_HX = "(select m from p)::double * (-x * log2(x) - (1 - x) * log2(1 - x))"
_add(
    "traffic_exact_after_word10",
    lambda spark, d: measures.traffic(protocol.exact_after_filter(_SE[0](spark, d))).select("site", F.round("bits_up", 2).alias("bits_up"), F.round("bits_down", 2).alias("bits_down")),
    f"{_SE[1]}, rp as ({_LOOKUP}), ex as ({_quorum(3)}), u as (select site, count(*) / (select m from p)::double x from bf group by site), v as (select site, count(*) / (select m from p)::double x from bf where pos in (select pos from ms) group by site), a1 as (select site, {_HX} b from u), a2 as (select site, {_HX} b from v), a3 as (select site, count(*) * 64.0 b from rp group by site), a4 as (select site, count(*) * 64.0 b from ex group by site) select site, round((a1.b + coalesce(a3.b, 0))::double, 2) bits_up, round((coalesce(a2.b, 0) + coalesce(a4.b, 0))::double, 2) bits_down from a1 left join a2 using (site) left join a3 using (site) left join a4 using (site)",
)
_add(
    "filter_traffic_word10",
    lambda spark, d: measures.filter_traffic(_SE[0](spark, d)).select("direction", F.round("most", 2).alias("most"), F.round("average", 2).alias("average")),
    f"{_SE[1]}, u as (select site, count(*) / (select m from p)::double x from bf group by site), v as (select site, count(*) / (select m from p)::double x from bf where pos in (select pos from ms) group by site), b as (select 'bits_up' direction, {_HX} b from u union all select 'bits_down', {_HX} from v) select direction, round(max(b), 2) most, round(avg(b), 2) average from b group by direction",
)
_add("reply_excess_word10", lambda spark, d: measures.reply_excess(_SE[0](spark, d)), "select ''::varchar site, 0::bigint ones_up, 0::bigint ones_down where false")
_add("compression_word10", lambda spark, d: measures.compression(_SE[0](spark, d)))
_add(
    "fills_cust",
    lambda spark, d: measures.fills(_classic("cust", 4)(spark, d)).select("kind", "site", "ones", F.round("fill", 9).alias("fill"), F.round("expected", 9).alias("expected")),
    _cust + f", f as (select 'site' kind, site, count(*) ones from bf group by site union all select 'reply', site, count(*) from bf where pos in (select pos from ms) group by site union all select 'master', '', count(*) from ms) select kind, f.site, ones, round(ones / (select m from p)::double, 9) fill, case when kind = 'site' then round(1 - exp(-{_K8} * (select count(*) from s where s.site = f.site) / (select m from p)::double), 9) end expected from f",
)
_add("precision_word10", lambda spark, d: measures.summary(_SE[0](spark, d)).select("reported", "wrong", F.round("precision", 9).alias("precision")), f"{_SE[1]}{_FLAGS} select count(*) filter (re) reported, count(*) filter (re and not tr) wrong, round(1 - count(*) filter (re and not tr) / (count(*) filter (re))::double, 9) \"precision\" from fl")
_add("complete_word10", lambda spark, d: measures.site_error(_SE[0](spark, d)).select("site", "complete"), f"{_s('word10')} select distinct site, true complete from s")
_METHODS = ("exact", "classic", "sparse", "exact_after_sparse", "peer")
_add(
    "rounds",
    lambda spark, d: measures.round_table(WORKLOADS["part"](spark, d), [*_METHODS]),
    f"{_s('part')}, z as (select count(distinct site)::int a from s) select \"method\", (case \"method\" when 'peer' then ceil(log2(a)) when 'exact_after_sparse' then 2 else 1 end)::int rounds, (a * 256)::int handshake_bits from z, (select unnest([{', '.join(map(repr, _METHODS))}]) \"method\") q",
)
_add("probe_cust", lambda spark, d: (lambda r: filters.probe(r.sightings, r.master, r.plan))(_classic("cust", 4)(spark, d)), _cust + " select item, bool_and(ms.pos is not null) found from (select distinct item, pos from h) q left join ms using (pos) group by item")
_add("traffic_raw_word10", lambda spark, d: measures.traffic(protocol.exact_exchange(WORKLOADS["word10"](spark, d), 3)), f"{_s('word10')}, q as ({_quorum(3)}) select site, u * 64.0::double bits_up, coalesce(v, 0) * 64.0::double bits_down from (select site, count(*) u from s group by site) a left join (select site, count(*) v from q group by site) b using (site)")
_H = "(select m from p)::double * (-x * log2(x) - (1 - x) * log2(1 - x))"
_add(
    "traffic_entropy_word10",
    lambda spark, d: measures.traffic(_SE[0](spark, d)).select("site", F.round("bits_up", 2).alias("bits_up"), F.round("bits_down", 2).alias("bits_down")),
    f"{_SE[1]}, u as (select site, count(*) / (select m from p)::double x from bf group by site), v as (select site, count(*) / (select m from p)::double x from bf where pos in (select pos from ms) group by site), uu as (select site, {_H} b from u), vv as (select site, {_H} b from v) select site, round(uu.b, 2) bits_up, round(coalesce(vv.b, 0), 2) bits_down from uu left join vv using (site)",
)
_add("hash_evaluations_cust", lambda spark, d: measures.hash_evaluations(_classic("cust", 4)(spark, d)), f"{_s('cust')} select site, count(*) * {2 * _K8} evaluations from s group by site")
_add(
    "param_table_error",
    lambda spark, d: experiments.bound_table(WORKLOADS["part"](spark, d), (3, 8), (8.0, 15.0, 30.0), (1, 2, 3)).withColumn("bound", F.round("bound", 9)),
    _s("part") + _SIZES + " select w::int w, bits::double bits, k::int k, round(pow(1 - pow(exp(-k * n / floor(bits::double * n)), a - w + 1), k), 9) bound from z, (select unnest([3, 8]) w) x, (select unnest([8.0, 15.0, 30.0]) bits) y, (select unnest([1, 2, 3]) k) v",
)
_add(
    "param_table_budget",
    lambda spark, d: experiments.cap_table(WORKLOADS["part"](spark, d), (3, 8), (0.005, 0.01, 0.02, 0.03, 0.05)).select("w", "cap", F.round("tuned", 3).alias("tuned"), F.round("sparse", 3).alias("sparse")),
    _s("part") + _SIZES + " select w::int w, cap::double cap, round(-(a - w + 1) * n * ln(cap) / (ln(2) * ln(2)), 3) tuned, round(-(a - w + 1) * n / ln(1 - cap), 3) sparse from z, (select unnest([3, 8]) w) x, (select unnest([0.005, 0.01, 0.02, 0.03, 0.05])::double cap) y",
)

# Experiments ----------------------------------------------------------------------------------------------------

_SEEDS = (0, 1)
_TEN = 10


def _m_sql(run: experiments.Run, a: int, k_rule: str | None) -> tuple[str, int]:
    """(bits as SQL over the largest site n, hash functions) of a run, by the published formulas."""
    alpha, v = params.slack(a, run.w), run.value
    if run.goal == "bits_per_item":
        if run.method == "sparse":
            return f"floor(-1 * n / ln({params.sparse_from_budget(v, 1.0, alpha)[1]!r}))", 1
        k = params.classic_k(v, 1) if run.method == "classic" else params.tuned_k(v, 1, alpha, k_rule or "best")
        return f"floor({v!r} * n)", k
    if run.method == "sparse":
        return f"ceil(-{alpha} * n / ln(1 - {v!r}))", 1
    k = params.safe_tuned(v, 10**6, alpha)[1]
    return f"ceil(-{alpha} * {k} * n / ln(1 - pow({v!r}, 1.0 / {k})))", k


def _sweep_sql(sightings: str, runs: list[experiments.Run], a: int, k_rule: str | None = None) -> str:
    """The rows of ``sweep``, rounded, without sharing anything between runs but the filters."""
    own = [(r, *_m_sql(r, a, k_rule)) for r in runs]
    shapes = sorted({(m, k, r.seed) for r, m, k in own})
    plans = " union all ".join(f"select {shapes.index((m, k, r.seed))} f, '{r.method}' \"method\", {r.w}::int w, '{r.goal}' goal, {r.value!r}::double \"value\", {r.seed}::int seed, ({m})::bigint m, {k}::int k, {'true' if r.method == 'sparse' else 'false'} packed from z" for r, m, k in own)
    spots = " union all ".join(f"select {i} f, ({m})::bigint m, {seed} seed, unnest(range({k})) j from z" for i, (m, k, seed) in enumerate(shapes))
    entropy = lambda x: f"case when not packed then m::double when {x} = 0 then 0 else m * (-({x} / m) * log2({x} / m) - (1 - {x} / m) * log2(1 - {x} / m)) end"
    return f"""with s as ({sightings}), z as (select max(n) n from (select count(*) n from s group by site) q), p as ({plans}), sp as ({spots}),
    sup as (select item, count(*) support from s group by item),
    hi as (select f, item, support, ('0x' || substr(md5((case when seed = 0 then '' else seed || '/' end) || j || ':' || item), 1, 15))::bigint % m + 1 pos from sup, sp),
    bf as (select distinct f, site, pos from s join hi using (item)), t as (select f, pos, count(*) cnt from bf group by f, pos),
    lo as (select f, item, support, min(cnt) low from hi join t using (f, pos) group by f, item, support),
    jd as (select f, site, support, low, count(*) n from s join lo using (item) group by f, site, support, low),
    st as (select "method", w, goal, "value", seed, site, sum(n) filter (support < w) others, coalesce(sum(n) filter (support < w and low >= w), 0) wrong, coalesce(sum(n) filter (support >= w and low < w), 0) missed from jd join p using (f) group by all),
    er as (select "method", w, goal, "value", seed, avg(wrong / others::double) mean_error, max(wrong / others::double) worst_error, sum(missed)::bigint misses from st group by all),
    ob as (select "method", w, goal, "value", seed, m, k, packed, site, count(*)::double u, (count(*) filter (cnt >= w))::double d from bf join t using (f, pos) join p using (f) group by all),
    tr as (select "method", w, goal, "value", seed, m, k, sum({entropy('u')}) bits_up, sum({entropy('d')}) bits_down from ob group by all)
    select "method", w, goal, "value", seed, m, k, round(mean_error, 9) mean_error, round(worst_error, 9) worst_error, misses, round(bits_up, 1) bits_up, round(bits_down, 1) bits_down from er join tr using ("method", w, goal, "value", seed)"""


def _rounded(df: DataFrame) -> DataFrame:
    return df.select("method", "w", "goal", "value", "seed", "m", "k", F.round("mean_error", 9).alias("mean_error"), F.round("worst_error", 9).alias("worst_error"), "misses", F.round("bits_up", 1).alias("bits_up"), F.round("bits_down", 1).alias("bits_down"))


def _experiment(name: str, make: Callable[[SparkSession, str], DataFrame], sightings: str, runs: list[experiments.Run], a: int = _TEN, k_rule: str | None = None, in_steps: bool = False) -> None:
    _add(name, lambda spark, d: _rounded(experiments.sweep(runtime.stored(make(spark, d)), runs, "portable_md5", k_rule, in_steps=in_steps)), _sweep_sql(sightings, runs, a, k_rule))


_W10 = (WORKLOADS["word10"], WORKLOADS["word10"].sightings_sql)
_grid = experiments._grid
_BUDGET = _grid(("classic", "tuned", "sparse"), (3, 8), "bits_per_item", (8, 10, 12, 15), (0,))
_CAP = _grid(("tuned", "sparse"), (3, 8), "error", (0.005, 0.01, 0.02, 0.03, 0.05), (0,))
_experiment("worst_error_sweep_w", *_W10, _grid(("classic",), range(2, 11), "bits_per_item", (8, 15), _SEEDS))
_experiment("classic_vs_tuned_word10", *_W10, _grid(("classic", "tuned"), (2, 3, 4, 5, 6, 7, 8, 9, 10), "bits_per_item", (15, 30), (0,)), k_rule="ceil", in_steps=True)
_experiment("by_budget_word10", *_W10, _BUDGET)
_experiment("by_cap_word10", *_W10, _CAP)
_experiment("repeated_sparse_word10", *_W10, _grid(("sparse",), (3, 8), "bits_per_item", (8, 10, 12, 15), range(10)))


def _seeds_sql(sql: str) -> str:
    return f"""with r as ({sql}) select "method", w, goal, "value", count(*) runs, {', '.join(f'round({f}({c}), 6) {f}_{c}' for c in ('mean_error', 'worst_error') for f in ('avg', 'min', 'max'))}, sum(misses)::bigint misses, round(avg(bits_up), 0) bits_up, round(avg(bits_down), 0) bits_down from r group by all"""


_REPEATED = _grid(("sparse", "tuned"), (3, 8), "error", (0.03,), range(10))
_add(
    "over_seeds_conv",
    lambda spark, d: experiments.over_seeds(experiments.sweep(runtime.stored(WORKLOADS["conv"](spark, d)), _REPEATED, "portable_md5")).select("method", "w", "goal", "value", "runs", *(F.round(f"{f}_{c}", 6).alias(f"{f}_{c}") for c in ("mean_error", "worst_error") for f in ("avg", "min", "max")), "misses", F.round("bits_up", 0).alias("bits_up"), F.round("bits_down", 0).alias("bits_down")),
    _seeds_sql(_sweep_sql(WORKLOADS["conv"].sightings_sql, _REPEATED, 10)),
)
for _a in (10, 20, 40):
    _experiment(f"by_sites_{_a}_documents", lambda spark, d, a=_a: _words_by(spark, d, a), f"select distinct site, item from (select (doc_id % {_a})::varchar site, unnest(string_split_regex(lower(text), '[^a-z]+')) item from documents) t where item <> '' and site is not null", _grid(("sparse",), (3, 8), "bits_per_item", (8, 10, 12, 15), (0,)), _a)
    _experiment(f"zipf_sites_{_a}", lambda spark, d, a=_a: zipf_sightings(spark, a, 20_000, seed=2, family="portable_md5"), zipf_sql(_a, 20_000, seed=2), _grid(("sparse",), (3, 8), "bits_per_item", (8, 10, 12, 15), (0,)), _a)
_experiment("zipf_small_classic", lambda spark, d: zipf_sightings(spark, 10, 53_000, seed=1, family="portable_md5"), zipf_sql(10, 53_000, seed=1), _grid(("classic",), range(2, 11), "bits_per_item", (8, 15), _SEEDS))
_experiment("zipf_small_classic_vs_tuned", lambda spark, d: zipf_sightings(spark, 10, 53_000, seed=1, family="portable_md5"), zipf_sql(10, 53_000, seed=1), _grid(("classic", "tuned"), (2, 3, 5, 8, 10), "bits_per_item", (15, 30), (0,)), k_rule="ceil")
_experiment("zipf_synthetic", lambda spark, d: zipf_sightings(spark, 10, 20_000, seed=1, family="portable_md5"), zipf_sql(10, 20_000, seed=1), _BUDGET)
_experiment("zipf_large_cap", lambda spark, d: zipf_sightings(spark, 10, 2_640_000, seed=3, family="portable_md5"), zipf_sql(10, 2_640_000, seed=3), _grid(("tuned", "sparse"), (3,), "error", (0.03,), (0,)))
_add(
    "worked_example",
    lambda spark, d: (lambda r: experiments.step_by_step(filters.hashed(r.sightings, r.plan), 4))(protocol.classic_quorum(WORKLOADS["cust"](spark, d), 4, 4, 2, **MD5)),
    _s("cust") + _bits(2, "floor(4 * n)") + _filters("4") + f", rp as ({_LOOKUP}), sup as (select item, count(*) support from s group by item) select s.site, s.item, support >= 4 \"true\", rp.item is not null reported from s join sup using (item) left join rp on rp.site = s.site and rp.item = s.item",
)
_add("unanimous_equivalence_part", lambda spark, d: experiments.unanimous_equivalence(WORKLOADS["part"](spark, d)), "select ''::varchar site, ''::varchar item where false")
_RATE = "round(mean_error, 9) mean_error, round(worst_error, 9) worst_error, misses, round(bits_up, 1) bits_up, round(bits_down, 1) bits_down"


def _ablation(over: str, choices: list[tuple[str, str, str, int]]) -> None:
    """choices: (choice, method, bits as SQL, hash functions)."""
    def made(spark, d):
        rows = experiments.ablate(runtime.stored(WORKLOADS["conv"](spark, d)), 3, over, "portable_md5")
        return rows.select("choice", "m", "k", F.round("mean_error", 9).alias("mean_error"), F.round("worst_error", 9).alias("worst_error"), "misses", F.round("bits_up", 1).alias("bits_up"), F.round("bits_down", 1).alias("bits_down"))

    entropy = lambda x: f"case when not packed then m::double when {x} = 0 then 0 else m * (-({x} / m) * log2({x} / m) - (1 - {x} / m) * log2(1 - {x} / m)) end"
    plans = " union all ".join(f"select '{c}' choice, ({m})::bigint m, {k}::int k, {'true' if method == 'sparse' else 'false'} packed from z" for c, method, m, k in choices)
    _add(f"ablate_{over}_conv", made, f"""{_s('conv')}, z as (select max(n) n from (select count(*) n from s group by site) q), p as ({plans}), sup as (select item, count(*) support from s group by item),
    hi as (select choice, item, support, ('0x' || substr(md5(j || ':' || item), 1, 15))::bigint % m + 1 pos from sup, (select *, unnest(range(k)) j from p) q),
    bf as (select distinct choice, site, pos from s join hi using (item)), t as (select choice, pos, count(*) cnt from bf group by choice, pos),
    lo as (select choice, item, support, min(cnt) low from hi join t using (choice, pos) group by all),
    st as (select choice, site, count(*) filter (support < 3) others, count(*) filter (support < 3 and low >= 3) wrong, count(*) filter (support >= 3 and low < 3) missed from s join lo using (item) group by all),
    er as (select choice, avg(wrong / others::double) mean_error, max(wrong / others::double) worst_error, sum(missed)::bigint misses from st group by choice),
    ob as (select choice, m, k, packed, site, count(*)::double u, (count(*) filter (cnt >= 3))::double d from bf join t using (choice, pos) join p using (choice) group by all),
    tr as (select choice, m, k, sum({entropy('u')}) bits_up, sum({entropy('d')}) bits_down from ob group by all) select choice, m, k, {_RATE} from er join tr using (choice)""")


_ablation("k", [(str(k), "sparse", f"floor(-{k} * n / ln({params.sparse_from_budget(10.0, 1.0, 8, k)[1]!r}))", k) for k in (1, 2, 3)])
_ablation("rounding", [(r, "tuned", "floor(15 * n)", params.tuned_k(15, 1, 8, r)) for r in ("ceil", "best")] + [("floor", "tuned", f"ceil({params.tuned_m(0.01, 1, 8)!r} * n)", params.tuned_k_from_error(0.01)), ("safe", "tuned", _m_safe(3, 0.01, params.safe_tuned(0.01, 10**6, 8)[1]).replace("a - 3 + 1", "8"), params.safe_tuned(0.01, 10**6, 8)[1])])
for _over in ("family", "codec"):
    _add(f"ablate_{_over}_conv", lambda spark, d, o=_over: experiments.ablate(WORKLOADS["conv"](spark, d), 3, o))
_add("ablate_layout_cust", lambda spark, d: experiments.ablate(WORKLOADS["cust"](spark, d), 4, "layout"), "select ''::varchar site, 0::bigint pos where false")
_add("codec_roundtrip", lambda spark, d: (lambda r: codec.unpack(r.packed()).exceptAll(r.site_filters).unionByName(r.site_filters.exceptAll(codec.unpack(r.packed()))))(protocol.sparse_quorum(WORKLOADS["conv"](spark, d), 3, error=0.03)), "select ''::varchar site, 0::bigint pos where false")
_add("xxhash_family_word10", lambda spark, d: protocol.sparse_quorum(WORKLOADS["word10"](spark, d), 3, error=0.03).reported)


def _words_by(spark: SparkSession, d: str, a: int) -> DataFrame:
    from quorate.functions.expressions import words
    from quorate.model import sightings

    df = load(spark, d, "documents").select((F.col("doc_id") % a).alias("site"), F.explode(words("text")).alias("item"))
    return sightings(df, "site", "item")


# Periods --------------------------------------------------------------------------------------------------------


def _weeks(spark: SparkSession, d: str) -> DataFrame:
    """Users by week; the days of a week are the sites."""
    ev = load(spark, d, "events")
    return periodic.sightings_by_period(ev, F.col("ts"), F.col("ts").cast("date"), F.col("user_id"), "7 days")


_WEEKS = "with s as (select distinct (timestamp '1970-01-01' + to_days((7 * (datediff('day', date '1970-01-01', ts::date) // 7))::int)) period, ts::date::varchar site, user_id::varchar item from events)"
_add("by_week_userday", lambda spark, d: periodic.exact_by_period(_weeks(spark, d), 6).withColumn("period", F.col("period").cast("timestamp_ntz")), _WEEKS + " select period, item, count(*) support from s group by period, item having count(*) >= 6")
_add(
    "persistence_userday",
    lambda spark, d: periodic.persistence(periodic.exact_by_period(_weeks(spark, d), 6), 7 * 86400, 3).withColumn("first_period", F.col("first_period").cast("timestamp_ntz")),
    _WEEKS + ", r as (select period, item from s group by period, item having count(*) >= 6), i as (select item, period, epoch(period)::bigint // 604800 - row_number() over (partition by item order by period) island from r), u as (select item, count(*) run, min(period) st from i group by item, island) select item, sum(run)::bigint periods, max(run) longest_run, min(st) first_period from u group by item having sum(run) >= 3",
)
_add(
    "moving_support_userday",
    lambda spark, d: periodic.moving_support(_weeks(spark, d), 2, 7 * 86400).withColumn("period", F.col("period").cast("timestamp_ntz")),
    _WEEKS + ", c as (select item, period, count(*) support from s group by item, period) select item, period, support, (sum(support) over (partition by item order by period range between interval 7 days preceding and current row))::bigint moving from c",
)
_add("growth_userday", lambda spark, d: periodic.growth(periodic.exact_by_period(_weeks(spark, d), 6)).withColumn("period", F.col("period").cast("timestamp_ntz")), _WEEKS + ", r as (select period, item from s group by period, item having count(*) >= 6), f as (select item, min(period) period from r group by item) select period, count(*) items, count(*) filter (f.item is not null) fresh from r left join f using (item, period) group by period")
_add("sparse_by_week_userday", lambda spark, d: periodic.sparse_by_period(_weeks(spark, d), 6, 7, 0.03).withColumn("period", F.col("period").cast("timestamp_ntz")))
_add("classic_by_week_userday", lambda spark, d: periodic.filters_by_period(_weeks(spark, d), 6, 7, params.classic_k(8, 1), 8, "portable_md5").withColumn("period", F.col("period").cast("timestamp_ntz")), _WEEKS + f", z as (select period, floor(max(n) * 8)::bigint m from (select period, site, count(*) n from s group by all) q group by period), h as (select period, site, item, ((('0x' || substr(md5(i::varchar || ':' || item), 1, 15))::bigint) % 4611686018427387904) % m pos from s join z using (period), (select unnest(range({params.classic_k(8, 1)})) i) r), t as (select period, pos, count(distinct site) cnt from h group by all) select period, site, item from (select period, site, item, min(cnt) low from h join t using (period, pos) group by all) q where low >= 6")
_add("unanimous_by_week_userday", lambda spark, d: periodic.filters_by_period(_weeks(spark, d), 7, 7, params.tuned_k(15, 1, 1), 15, "portable_md5").withColumn("period", F.col("period").cast("timestamp_ntz")), _WEEKS + f", z as (select period, floor(max(n) * 15)::bigint m from (select period, site, count(*) n from s group by all) q group by period), h as (select period, site, item, ((('0x' || substr(md5(i::varchar || ':' || item), 1, 15))::bigint) % 4611686018427387904) % m pos from s join z using (period), (select unnest(range({params.tuned_k(15, 1, 1)})) i) r), t as (select period, pos, count(distinct site) cnt from h group by all) select period, site, item from (select period, site, item, min(cnt) low from h join t using (period, pos) group by all) q where low >= 7")


def _stream_periods(spark: SparkSession, d: str) -> DataFrame:
    """The quorum items of every reporting period that closes while the event table is read as a stream."""
    path = f"{d}/events.parque[t]"  # a pattern, as a stream takes no single file
    events = spark.readStream.schema(load(spark, d, "events").schema).parquet(path)
    closed = stream.closed_sightings(events, F.col("ts"), F.col("event_type"), F.col("user_id"), "5 days", "1 day")
    sink = f"{runtime.Scratch(spark).root}/periods"
    stream.at_close(closed, f"{sink}_checkpoint", lambda batch: periodic.exact_by_period(batch, 3), sink).awaitTermination()
    return spark.read.schema("item string, support long, period timestamp").parquet(sink).withColumn("period", F.col("period").cast("timestamp_ntz"))


_add("stream_periods", _stream_periods, "with s as (select distinct (timestamp '1970-01-01' + to_days((5 * (datediff('day', date '1970-01-01', ts::date) // 5))::int)) period, event_type site, user_id::varchar item from events where event_type is not null and user_id is not null) select item, count(*) support, period from s where period + interval 5 days <= (select max(ts) from events) - interval 1 day group by period, item having count(*) >= 3")
for _key, (_make, _sql) in RELATIONAL.items():
    _add(_key, _make, _sql)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
