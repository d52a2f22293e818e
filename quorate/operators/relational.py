"""Relational operators around the methods, each a query over the given tables with the same in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quorate.operators import exact
from quorate.runtime import load
from quorate.sources.tables import WORKLOADS

_S = {k: f"with s as ({w.sightings_sql})" for k, w in WORKLOADS.items()}
_SUPPORT = ", sup as (select item, count(*) support from s group by item)"

Query = tuple[Callable[[SparkSession, str], DataFrame], str | None]
QUERIES: dict[str, Query] = {}


def _query(name: str, sql: str):
    def keep(f):
        QUERIES[name] = (f, sql)
        return f

    return keep


@_query("rel_semi_join", _S["cust"] + " select site, item from s where item in (select item from s group by item having count(*) >= 4)")
def _semi(spark, d):
    return exact.quorum_sets(WORKLOADS["cust"](spark, d), 4)


@_query("rel_anti_join", _S["cust"] + " select site, item from s where item not in (select item from s group by item having count(*) >= 4)")
def _anti(spark, d):
    s = WORKLOADS["cust"](spark, d)
    return s.join(exact.quorum_items(s, 4), "item", "left_anti").select("site", "item")


@_query("rel_broadcast_join", "select r_name, count(distinct s_suppkey) suppliers from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by r_name")
def _broadcast(spark, d):
    nation = load(spark, d, "nation").select("n_nationkey", "n_regionkey")  # 25 and 5 rows at every scale
    region = load(spark, d, "region").select("r_regionkey", "r_name")
    own = load(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    joined = own.join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.count_distinct("s_suppkey").alias("suppliers"))


@_query("rel_full_outer", _S["cust"] + ", a as (select item, count(*) lo from s where site < '3' group by item), b as (select item, count(*) hi from s where site >= '3' group by item) select coalesce(a.item, b.item) item, coalesce(lo, 0) lo, coalesce(hi, 0) hi from a full join b on a.item = b.item")
def _full(spark, d):
    s = WORKLOADS["cust"](spark, d)
    a = s.where("site < '3'").groupBy("item").agg(F.count("*").alias("lo"))
    b = s.where("site >= '3'").groupBy("item").agg(F.count("*").alias("hi"))
    return a.join(b, "item", "full_outer").select("item", F.coalesce("lo", F.lit(0)).alias("lo"), F.coalesce("hi", F.lit(0)).alias("hi"))


@_query("rel_theta_grid", _S["word10"] + _SUPPORT + " select w, count(*) items, sum(support)::bigint pairs from sup join (select unnest(range(1, 11))::int w) g on support >= w group by w")
def _theta(spark, d):
    grid = spark.range(1, 11).select(F.col("id").cast("int").alias("w"))
    sup = exact.support(WORKLOADS["word10"](spark, d)).groupBy("support").agg(F.count("*").alias("n"))  # reduced to one row a support first
    return sup.join(F.broadcast(grid), F.col("support") >= F.col("w")).groupBy("w").agg(F.sum("n").alias("items"), F.sum(F.col("n") * F.col("support")).alias("pairs"))


@_query("rel_asof_join", "select event_id, max(p) prior from (select e.event_id, f.event_id p, rank() over (partition by e.event_id order by f.ts desc) r from events e join events f on e.user_id = f.user_id and f.event_type = 'click' and f.ts < e.ts where e.event_type = 'purchase') q where r = 1 group by event_id")
def _asof(spark, d):
    """Each purchase with its user's latest earlier click: one pass over the user's events, no pairs."""
    ev = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    click = F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))
    stamped = ev.groupBy("user_id", "ts").agg(F.max(click).alias("own"), F.collect_list(F.when(F.col("event_type") == "purchase", F.col("event_id"))).alias("ids"))
    before = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    return stamped.withColumn("last", F.last("own", ignorenulls=True).over(before)).where("last is not null").select(F.explode("ids").alias("event_id"), F.col("last.event_id").alias("prior"))


@_query("rel_interval_join", "select p, count(*) n from events join (select unnest(range(0, 5)) p) g on ts >= timestamp '2024-01-01' + to_days((p * 7)::int) and ts < timestamp '2024-01-01' + to_days((p * 7 + 7)::int) group by p")
def _interval(spark, d):
    start = F.lit("2024-01-01").cast("timestamp_ntz")
    grid = spark.range(0, 5).select(F.col("id").alias("p"), (start + F.make_dt_interval(F.col("id") * 7)).alias("a"), (start + F.make_dt_interval(F.col("id") * 7 + 7)).alias("b"))
    return load(spark, d, "events").select("ts").join(F.broadcast(grid), (F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("b"))).groupBy("p").agg(F.count("*").alias("n"))


@_query("rel_site_overlap", _S["cust"] + ", q as (select * from s where item in (select item from s group by item having count(*) >= 3)) select a.site, b.site other, count(*) shared from q a join q b on a.item = b.item and a.site < b.site group by a.site, b.site")
def _overlap(spark, d):
    return exact.site_overlap(WORKLOADS["cust"](spark, d), 3)


@_query("rel_cube", "select source, lang, count(*) docs, grouping(source) * 2 + grouping(lang) g from documents group by cube(source, lang)")
def _cube(spark, d):
    return load(spark, d, "documents").cube("source", "lang").agg(F.count("*").alias("docs"), F.grouping_id().alias("g"))


@_query("rel_rollup", "select o_orderpriority, year(o_orderdate)::int y, count(distinct o_custkey) custs from orders group by rollup(o_orderpriority, year(o_orderdate)::int)")
def _rollup(spark, d):
    return load(spark, d, "orders").select("o_orderpriority", F.year("o_orderdate").alias("y"), "o_custkey").rollup("o_orderpriority", "y").agg(F.count_distinct("o_custkey").alias("custs"))


@_query("rel_pivot", _S["cust"] + _SUPPORT + " select site, count(*) filter (support = 1) s1, count(*) filter (support = 2) s2, count(*) filter (support = 3) s3, count(*) filter (support = 4) s4, count(*) filter (support = 5) s5 from s join sup using (item) group by site")
def _pivot(spark, d):
    s = WORKLOADS["cust"](spark, d)
    wide = s.join(exact.support(s), "item").groupBy("site").pivot("support", [1, 2, 3, 4, 5]).count()
    return wide.select("site", *(F.coalesce(F.col(str(i)), F.lit(0)).alias(f"s{i}") for i in range(1, 6)))


@_query("rel_unpivot", "select r_name, 'key' measure, r_regionkey::bigint v from region union all select r_name, 'length', length(r_name)::bigint from region")
def _unpivot(spark, d):
    wide = load(spark, d, "region").select("r_name", F.col("r_regionkey").cast("bigint").alias("key"), F.length("r_name").cast("bigint").alias("length"))
    return wide.unpivot("r_name", ["key", "length"], "measure", "v")


@_query("rel_topk_per_site", _S["word10"] + _SUPPORT + " select site, item, support, r from (select site, item, support, row_number() over (partition by site order by support desc, item) r from s join sup using (item)) q where r <= 5")
def _topk(spark, d):
    s = WORKLOADS["word10"](spark, d)
    order = Window.partitionBy("site").orderBy(F.desc("support"), "item")
    return s.join(exact.support(s), "item").withColumn("r", F.row_number().over(order)).where("r <= 5").select("site", "item", "support", "r")


@_query("rel_ranking", _S["cust"] + ", n as (select site, count(*) n from s group by site) select site, n, rank() over (order by n desc) rk, dense_rank() over (order by n desc) dr, ntile(2) over (order by n desc, site) nt, lag(n) over (order by n desc, site) prev, first_value(site) over (order by n desc, site) top from n")
def _ranking(spark, d):
    n = WORKLOADS["cust"](spark, d).groupBy("site").agg(F.count("*").alias("n"))  # a rows
    by, tie = Window.orderBy(F.desc("n")), Window.orderBy(F.desc("n"), "site")
    return n.select("site", "n", F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("dr"), F.ntile(2).over(tie).alias("nt"), F.lag("n").over(tie).alias("prev"), F.first("site").over(tie).alias("top"))


@_query("rel_frames", "with q as (select user_id, cast(ts as date) dt, count(*) n from events group by 1, 2) select user_id, dt, n, (sum(n) over (partition by user_id order by dt range between interval 6 days preceding and current row))::bigint last7 from q")
def _frames(spark, d):
    q = load(spark, d, "events").groupBy("user_id", F.col("ts").cast("date").alias("dt")).agg(F.count("*").alias("n"))
    frame = Window.partitionBy("user_id").orderBy(F.datediff("dt", F.lit("2000-01-01"))).rangeBetween(-6, 0)
    return q.withColumn("last7", F.sum("n").over(frame))


@_query("rel_intersect", "select c_custkey k from customer intersect select o_custkey from orders")
def _intersect(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("k")).intersect(load(spark, d, "orders").select("o_custkey"))


@_query("rel_except", "select c_custkey k from customer except select o_custkey from orders")
def _except(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("k")).subtract(load(spark, d, "orders").select("o_custkey"))


@_query("rel_union", "select c_custkey k from customer union select s_suppkey from supplier")
def _union(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("k")).union(load(spark, d, "supplier").select("s_suppkey")).distinct()


@_query("rel_collect_sites", _S["cust"] + " select item, count(*) support, string_agg(site, ';' order by site) sites from s group by item having count(*) >= 4")
def _collect(spark, d):
    return exact.sites_of(WORKLOADS["cust"](spark, d), 4).select("item", "support", F.array_join("sites", ";").alias("sites"))


@_query("rel_conditional_agg", "select source, count(*) filter (lang = 'en') en, count(*) filter (n_chars > 1000) long_docs, bool_and(n_chars > 0) filled from documents group by source")
def _conditional(spark, d):
    return load(spark, d, "documents").groupBy("source").agg(F.count_if(F.col("lang") == "en").alias("en"), F.count_if(F.col("n_chars") > 1000).alias("long_docs"), F.bool_and(F.col("n_chars") > 0).alias("filled"))


@_query("rel_scalar_subquery", _S["cust"] + ", n as (select site, count(*) n from s group by site) select site, n from n where n = (select max(n) from n)")
def _scalar(spark, d):
    WORKLOADS["cust"](spark, d).groupBy("site").agg(F.count("*").alias("n")).createOrReplaceTempView("_q_sizes")
    return spark.sql("select site, n from _q_sizes where n = (select max(n) from _q_sizes)")


@_query("rel_scalar_functions", "select o_orderkey, upper(o_orderpriority) p, year(o_orderdate)::int y, date_trunc('month', o_orderdate)::date mo, md5(o_orderkey::varchar) h, (o_orderkey % 7)::bigint r, ceil(ln(o_orderkey + 1))::bigint lg from orders")
def _scalars(spark, d):
    o = load(spark, d, "orders")
    return o.select("o_orderkey", F.upper("o_orderpriority").alias("p"), F.year("o_orderdate").alias("y"), F.date_trunc("month", "o_orderdate").cast("date").alias("mo"), F.md5(F.col("o_orderkey").cast("string")).alias("h"), F.pmod("o_orderkey", F.lit(7)).cast("bigint").alias("r"), F.ceil(F.ln(F.col("o_orderkey") + 1)).cast("bigint").alias("lg"))


@_query("rel_join_hints", "select o_orderpriority, count(*) lines, round(sum(l_quantity), 2)::double quantity from lineitem join orders on l_orderkey = o_orderkey group by o_orderpriority")
def _hints(spark, d):
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_quantity")
    orders = load(spark, d, "orders").select("o_orderkey", "o_orderpriority")
    joined = lines.join(orders.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 2).cast("double").alias("quantity"))


@_query("rel_merge_hint", "select c_custkey, count(o_orderkey) orders from customer left join orders on c_custkey = o_custkey group by c_custkey")
def _merge(spark, d):
    customers, orders = load(spark, d, "customer").select("c_custkey"), load(spark, d, "orders").select("o_custkey", "o_orderkey")
    return customers.join(orders.hint("merge"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@_query("rel_percentiles", _S["word10"] + _SUPPORT + " select quantile_disc(support, 0.5)::bigint median, quantile_disc(support, 0.9)::bigint p90, quantile_disc(support, 0.99)::bigint p99, max(support) most from sup")
def _percentiles(spark, d):
    counts = exact.support(WORKLOADS["word10"](spark, d)).groupBy("support").agg(F.count("*").alias("n"))  # one row a support first
    p = lambda q: F.expr(f"percentile_disc({q}) within group (order by support)").cast("bigint")
    rows = counts.select("support", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("i"))
    return rows.agg(p(0.5).alias("median"), p(0.9).alias("p90"), p(0.99).alias("p99"), F.max("support").alias("most"))


@_query("rel_histogram", "select least(n_chars // 1000, 9)::bigint bucket, count(*) docs, min(n_chars)::bigint low, max(n_chars)::bigint high from documents group by 1")
def _histogram(spark, d):
    bucket = F.least(F.floor(F.col("n_chars") / 1000), F.lit(9)).cast("bigint")
    return load(spark, d, "documents").groupBy(bucket.alias("bucket")).agg(F.count("*").alias("docs"), F.min("n_chars").cast("bigint").alias("low"), F.max("n_chars").cast("bigint").alias("high"))


@_query("rel_window_tally", _S["cust"] + " select site, item, support from (select site, item, count(*) over (partition by item) support from s) q where support >= 4")
def _window_tally(spark, d):
    """Tally, threshold and reply in one shuffle: a count over each item's own rows, of which there are at most a."""
    s = WORKLOADS["cust"](spark, d)
    return s.withColumn("support", F.count("*").over(Window.partitionBy("item"))).where("support >= 4")


@_query("rel_site_ranks", _S["word10"] + ", n as (select site, count(*) n from s group by site) select site, round(percent_rank() over (order by n), 9) pr, round(cume_dist() over (order by n), 9) cd, lead(n) over (order by n, site) nxt, last_value(site) over (order by n, site rows between unbounded preceding and unbounded following) most, nth_value(site, 2) over (order by n, site rows between unbounded preceding and unbounded following) runner from n")
def _site_ranks(spark, d):
    n = WORKLOADS["word10"](spark, d).groupBy("site").agg(F.count("*").alias("n"))  # a rows
    by, tie = Window.orderBy("n"), Window.orderBy("n", "site")
    whole = tie.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return n.select("site", F.round(F.percent_rank().over(by), 9).alias("pr"), F.round(F.cume_dist().over(by), 9).alias("cd"), F.lead("n").over(tie).alias("nxt"), F.last("site").over(whole).alias("most"), F.nth_value("site", 2).over(whole).alias("runner"))


@_query("rel_except_all", "select o_custkey k from orders except all select c_custkey from customer")
def _except_all(spark, d):
    return load(spark, d, "orders").select(F.col("o_custkey").alias("k")).exceptAll(load(spark, d, "customer").select("c_custkey"))


@_query("rel_intersect_all", "select l_partkey k from lineitem intersect all select l_suppkey from lineitem")
def _intersect_all(spark, d):
    lines = load(spark, d, "lineitem")
    return lines.select(F.col("l_partkey").alias("k")).intersectAll(lines.select("l_suppkey"))


@_query("rel_hashed_sample", "select item, count(*) support from (" + WORKLOADS["word10"].sightings_sql + ") s where ('0x' || substr(md5(item), 1, 8))::bigint % 100 < 10 group by item")
def _sample(spark, d):
    """A tenth of the items, each with all its sites, so that supports stay exact: for estimates, never for answers."""
    s = WORKLOADS["word10"](spark, d)
    draw = F.conv(F.substring(F.md5(F.col("item").cast("binary")), 1, 8), 16, 10).cast("bigint") % 100
    return exact.support(s.where(draw < 10))


@_query("rel_exists", "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_orderpriority = '1-URGENT') and c_custkey not in (select o_custkey from orders where o_orderpriority = '5-LOW' and o_custkey is not null)")
def _exists(spark, d):
    customer, orders = load(spark, d, "customer").select("c_custkey"), load(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderpriority")
    urgent, low = orders.where("o_orderpriority = '1-URGENT'"), orders.where("o_orderpriority = '5-LOW'")
    return customer.join(urgent, "c_custkey", "left_semi").join(low, "c_custkey", "left_anti")


@_query("rel_text_functions", "select page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) host, upper(substr(url, 1, 5)) head, length(url)::bigint n, replace(translate(url, ':/', '__'), '_', '') flat, regexp_replace(url, '[0-9]+', '#', 'g') masked, trim('  ' || page_id::varchar || ' ') t from pages")
def _texts(spark, d):
    url = F.col("url")
    return load(spark, d, "pages").select("page_id", F.regexp_extract(url, "^https?://([^/?#]+)", 1).alias("host"), F.upper(F.substring(url, 1, 5)).alias("head"), F.length(url).cast("bigint").alias("n"), F.replace(F.translate(url, ":/", "__"), F.lit("_"), F.lit("")).alias("flat"), F.regexp_replace(url, "[0-9]+", "#").alias("masked"), F.trim(F.concat(F.lit("  "), F.col("page_id").cast("string"), F.lit(" "))).alias("t"))


@_query("rel_array_functions", "select label, count(*) rows, sum(len(embedding))::bigint cells, count(*) filter (len(list_filter(embedding[1:12], lambda x: x >= 0)) >= 6) mostly_up, count(*) filter (len(list_filter(embedding, lambda x: x > 0)) > 0) any_up from embeddings group by label")
def _arrays(spark, d):
    e = F.col("embedding")
    return load(spark, d, "embeddings").groupBy("label").agg(F.count("*").alias("rows"), F.sum(F.size(e)).cast("bigint").alias("cells"), F.count_if(F.size(F.filter(F.slice(e, 1, 12), lambda x: x >= 0)) >= 6).alias("mostly_up"), F.count_if(F.exists(e, lambda x: x > 0)).alias("any_up"))


@_query("rel_map_functions", _S["cust"] + " select item, count(*)::int n, min(site) low, max(site) high from s group by item")
def _maps(spark, d):
    s = WORKLOADS["cust"](spark, d)
    sites = s.groupBy("item").agg(F.map_from_entries(F.collect_list(F.struct("site", F.length("site")))).alias("m"))  # at most a entries
    keys = F.map_keys("m")
    return sites.select("item", F.size("m").alias("n"), F.array_min(keys).alias("low"), F.array_max(keys).alias("high"))


@_query("rel_json_functions", "select json_extract_string(props, '$.k') k, count(*) n, count(distinct user_id) users from events group by 1")
def _json(spark, d):
    k = F.from_json("props", "k string")["k"]
    return load(spark, d, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@_query("rel_bit_functions", "select o_orderkey, bit_count(o_orderkey)::int ones, (o_orderkey & 255)::bigint low, (o_orderkey | 1)::bigint odd, xor(o_orderkey, 5)::bigint mixed, sqrt(o_orderkey) root, greatest(o_orderkey % 7, o_orderkey % 5)::bigint g from orders")
def _bits(spark, d):
    k = F.col("o_orderkey").cast("bigint")
    return load(spark, d, "orders").select("o_orderkey", F.bit_count(k).alias("ones"), k.bitwiseAND(255).alias("low"), k.bitwiseOR(1).alias("odd"), k.bitwiseXOR(5).alias("mixed"), F.sqrt(k).alias("root"), F.greatest(k % 7, k % 5).alias("g"))


def _sketches(spark, d):
    """(item, support, estimate, missed): a sketch's support of each quorum item; unlike filters it may miss one."""
    s = WORKLOADS["cust"](spark, d)
    sketch = s.groupBy("item").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", 4)).alias("estimate"), F.approx_count_distinct("site", 0.3).alias("rough"))
    return exact.support(s).join(sketch, "item").where("support >= 4").withColumn("missed", F.col("estimate") < 4)


QUERIES["contrast_sketches_cust"] = (_sketches, None)
