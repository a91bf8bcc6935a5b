"""Queries of joins, filters, sketches, SQL functions, the generator source and the streams, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placegraph.functions.hashing import sql_h32
from placegraph.functions.sql import register_functions
from placegraph.operators import joins as J
from placegraph.operators import measures as M
from placegraph.operators import network as N
from placegraph.session import Scratch
from placegraph.sources import graphs as G
from placegraph.sources.generator import register_source
from placegraph.streaming import traffic as S
from placegraph.workloads.registry import _CAL, CP, SW, TR, V, _pid, calibrated, hashed, query, rows, samples


# --- joins and filters ------------------------------------------------------------------------------------
@query("join_skewed", f"select e.src, e.dst, e.w, c_nationkey as nation from {TR} e join customer on c_custkey = e.src")
def join_skewed(spark, d):
    """Trade edges with their customers' nations; customers of more than thirty edges count as hot here."""
    c = G.load(spark, d, "customer").select(F.col("c_custkey").alias("src"), F.col("c_nationkey").alias("nation"))
    return J.skew_join(Scratch(spark).keep(G.trade(spark, d)), c, "src", hot_from=30).select("src", "dst", "w", "nation")


@query("join_full_outer", "with o as (select o_custkey % 16 as pid, max(o_orderkey) % 8 as mid from orders group by 1), n as (select o_custkey % 20 as pid, min(o_orderkey) % 8 as mid from orders where o_custkey % 20 > 1 group by 1) select coalesce(o.pid, n.pid)::integer as pid, o.mid::integer as from_mid, n.mid::integer as to_mid from o full join n on o.pid = n.pid where o.mid is distinct from n.mid")
def join_full_outer(spark, d):
    """Two placements of customers' partitions, by their last and by their first order, side by side; also of partitions that only one of them has."""
    o, place = G.load(spark, d, "orders"), lambda x: (x % 8).cast("int").alias("mid")
    old = o.groupBy((F.col("o_custkey") % 16).cast("int").alias("pid")).agg(place(F.max("o_orderkey")))
    new = o.groupBy((F.col("o_custkey") % 20).cast("int").alias("pid")).agg(place(F.min("o_orderkey"))).where("pid > 1")
    return J.placement_changes(old, new)


query("join_theta", f"with c as materialized {_CAL} select x.a, x.b, count(y.mbps) as faster from c x left join c y on y.mbps >= 1.2 * x.mbps group by 1, 2")(lambda spark, d: J.dominated_links(Scratch(spark).keep(calibrated(spark, d)), 1.2))
query("induced_subgraph", f"select src, dst, w from {CP} where src % 3 = 0 and dst % 3 = 0")(lambda spark, d: J.induced_subgraph(e := G.copurchase(spark, d), J.select_vertices(G.vertices(e), F.col("vid") % 3 == 0)))
query("filter_edges", f"select src, dst, w from {CP} where w > 1")(lambda spark, d: J.filter_edges(G.copurchase(spark, d), F.col("w") > 1))
query("min_degree", f"select vid, count(*) as degree from (select unnest([src, dst]) as vid from {CP}) group by 1 having count(*) >= 120")(lambda spark, d: J.min_degree(G.copurchase(spark, d), 120))


# --- sketches, ranks -----------------------------------------------------------------------------------------
@query("degree_quantiles", f"with g as (select count(*) as n from (select unnest([src, dst]) as vid from {CP}) group by vid) select q::double as q, true as close from (values (0.25), (0.5), (0.9)) t(q), (select count(*) from g)")
def degree_quantiles(spark, d):
    """Quantiles of degrees from mergeable sketches of sixteen partitions, each within two percent of its rank."""
    e = hashed(G.copurchase(spark, d), 16)
    deg = Scratch(spark).keep(G.vertices(e).join(J.min_degree(e, 1), "vid"))
    part = deg.groupBy((F.col("vid") % 16).alias("p")).agg(F.kll_sketch_agg_bigint("degree").alias("k"))
    one = part.agg(F.kll_merge_agg_bigint("k").alias("k")) if hasattr(F, "kll_merge_agg_bigint") else deg.agg(F.kll_sketch_agg_bigint("degree").alias("k"))
    q = one.select(F.explode(F.array(*(F.struct(F.lit(x).alias("q"), F.kll_sketch_get_quantile_bigint("k", F.lit(x)).alias("v")) for x in (0.25, 0.5, 0.9)))).alias("x")).select("x.q", "x.v")
    ranked = deg.join(F.broadcast(q)).groupBy("q").agg(F.avg((F.col("degree") < F.col("v")).cast("double")).alias("below"), F.avg((F.col("degree") <= F.col("v")).cast("double")).alias("upto"))
    return ranked.select("q", ((F.col("below") <= F.col("q") + 0.02) & (F.col("upto") >= F.col("q") - 0.02)).alias("close"))


@query("reach_sketch", f"with e as {CP}, b as (select src, dst from e union select dst, src from e) select count(distinct dst) as reached, true as close from b")
def reach_sketch(spark, d):
    """Distinct neighbours of all parts by union of mergeable sketches of partitions, beside the exact number."""
    b = Scratch(spark).keep(hashed(G.both_ways(G.copurchase(spark, d)), 16))
    part = b.groupBy("pi").agg(F.hll_sketch_agg("dst", F.lit(14)).alias("h"))
    about = part.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("about"))
    exact = b.agg(F.count_distinct("dst").alias("reached"))
    return exact.join(F.broadcast(about)).select("reached", (F.abs(F.col("about") - F.col("reached")) <= 0.03 * F.col("reached")).alias("close"))


query("link_percentiles", f"select a, b, round(percent_rank() over (order by mbps), 9) as pr, ntile(4) over (order by mbps, a, b)::integer as quarter from {_CAL}")(lambda spark, d: calibrated(spark, d).select("a", "b", F.round(F.percent_rank().over(Window.orderBy("mbps")), 9).alias("pr"), F.ntile(4).over(Window.orderBy("mbps", "a", "b")).alias("quarter")))  # a row for each pair of machines


# --- machine graph, SQL functions, generator ------------------------------------------------------------------
@query("machine_graph", f"select least(x, y) as a, greatest(x, y) as b, round(avg(m), 6) as mbps from (select c_nationkey as x, s_nationkey as y, avg(l_quantity) as m from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey where c_nationkey <> s_nationkey group by 1, 2) group by 1, 2")
def machine_graph(spark, d):
    """Both directions measured apart, and their mean: a complete, symmetric graph of nations."""
    li, o, c, s = (G.load(spark, d, t) for t in ("lineitem", "orders", "customer", "supplier"))
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey")).where("c_nationkey <> s_nationkey")
    way = j.groupBy(F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b")).agg(F.avg("l_quantity").alias("mbps"))
    return N.machine_graph(way).withColumn("mbps", F.round("mbps", 6))


@query("sql_functions", f"with l as (select {_pid('src', 16)} as pi, {_pid('dst', 16)} as pj from {SW}) select cast(case when pi = pj then 4 else 4 - length(bin(xor(pi, pj))) end as integer) as lca, count(*) as edges, max({sql_h32('pi')}) as h from l group by 1")
def sql_functions(spark, d):
    """The engine's functions in plain SQL."""
    register_functions(spark)
    G.smallworld(spark, d).createOrReplaceTempView("g_raw_edges")
    return spark.sql("select g_lca(pi, pj, 4) as lca, count(*) as edges, max(g_h32(cast(pi as string))) as h from (select g_hash_pid(src, 16) as pi, g_hash_pid(dst, 16) as pj from g_raw_edges) group by 1")


@query("sql_table_function", "select p::integer as pid, h::integer as level, ((p >> (3 - h)::integer) + (1 << h::integer))::bigint as node from range(8) a(p), range(4) b(h)")
def sql_table_function(spark, d):
    register_functions(spark)
    return spark.sql("select cast(id as int) as pid, t.level, t.node from range(8), lateral g_tree_path(cast(id as int), 3) t")


@query("generator_source", f"with o as (select distinct o_custkey as src from orders), n as (select (max(src) // 40 + 1) * 40 as n from o) select src, dst, 1::bigint as w from (select src, case when {sql_h32('src', 'step', '43')} * 100 < 5::bigint * 4294967296 then {sql_h32('src', 'step', '42')} % n else src - src % 40 + (src + step) % 40 end as dst from o, n, range(1, 4) b(step)) where src <> dst")
def generator_source(spark, d):
    """Generated edges of as many rings as the customers' ids need, those that customers with orders send."""
    register_source(spark)
    o = G.load(spark, d, "orders").select(F.col("o_custkey").alias("src")).distinct()
    rings = o.agg(F.max("src")).first()[0] // 40 + 1
    e = spark.read.format("smallworld").option("rings", rings).option("size", 40).option("partitions", max(4, rings // 1000)).load()
    return e.join(o, "src", "left_semi")


# --- streams --------------------------------------------------------------------------------------------------
_CENTS = "cast(sum(cast(round(value * 100) as bigint)) as bigint) as cents"
query("stream_window_traffic", f"select date_trunc('hour', ts)::timestamp as start, cast(user_id % 16 as integer) as mid, count(*) as n, {_CENTS} from events group by 1, 2")(lambda spark, d: S.run_to_files(S.window_traffic(S.stream_events(spark, d)), "complete"))
query("stream_sliding", f"select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour])::timestamp as start, cast(user_id % 16 as integer) as mid, count(*) as n, {_CENTS} from events group by 1, 2")(lambda spark, d: S.run_to_files(S.window_traffic(S.stream_events(spark, d), width="2 hours", slide="1 hour"), "complete"))
query("stream_degree", "select user_id, count(*) as n from events group by 1")(lambda spark, d: S.run_to_files(S.degree_counts(S.stream_events(spark, d)), "complete"))
query("stream_sessions", "with g as (select user_id, ts, case when ts > lag(ts) over (partition by user_id order by ts, event_id) + interval 15 minutes then 1 else 0 end as cut, event_id from events), s as (select *, sum(cut) over (partition by user_id order by ts, event_id) as k from g) select user_id, min(ts) as start, max(ts) + interval 15 minutes as end, count(*) as n from s group by user_id, k")(lambda spark, d: S.run_to_files(S.sessions(S.stream_events(spark, d)), "complete"))
_PAIR = "(select least(user_id % 8, event_id % 8)::integer as a, greatest(user_id % 8, event_id % 8)::integer as b, ts, event_id, value from events where user_id % 8 <> event_id % 8)"


@query("stream_ema", f"select a, b, round(list_reduce(list(value order by ts, event_id), lambda x, y: x * (1 - 0.1::double) + y * 0.1::double), 6) as ema, count(*) as n from {_PAIR} group by 1, 2")
def stream_ema(spark, d):
    return S.run_to_files(S.ema_stream(S.stream_events(spark, d)), "update", ("a", "b")).withColumn("ema", F.round("ema", 6))


query("stream_static_join", "select event_id, (user_id % 25)::integer as mid, n_regionkey as pod from events join nation on n_nationkey = user_id % 25")(lambda spark, d: S.run_to_files(S.with_regions(S.stream_events(spark, d), G.load(spark, d, "nation"))))


def _types(spark, d) -> tuple[str, str]:
    return "click", "purchase"


query("stream_stream_join", "select a.event_id as asked, b.event_id as answered from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 30 minutes where a.event_type = 'click' and b.event_type = 'purchase'")(lambda spark, d: S.run_to_files(S.requests_answered(S.stream_events(spark, d), *_types(spark, d))))


def _split_files(spark, d, *parts: DataFrame) -> DataFrame:
    """A stream that takes the given rows in that order, one file a batch."""
    where = Scratch(spark).path()
    for df in parts:
        df.select(*(x.split()[0] for x in S.EVENTS.split(", "))).coalesce(1).write.mode("append").parquet(where)
    return spark.readStream.schema(S.EVENTS).option("maxFilesPerTrigger", 1).parquet(where)


@query("stream_dedup", "select event_id, user_id from events")
def stream_dedup(spark, d):
    """Every transfer logged twice, in two batches."""
    e = G.load(spark, d, "events")
    return S.run_to_files(S.without_repeats(_split_files(spark, d, e, e), "3650 days").select("event_id", "user_id"))


@query("stream_late", "with m as (select max(ts) filter (event_id % 10 <> 0) as last from events) select date_trunc('hour', ts)::timestamp as start, cast(user_id % 16 as integer) as mid, count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as cents from events, m where event_id % 10 <> 0 or date_trunc('hour', ts) + interval 1 hour > last - interval 2 hours group by 1, 2")
def stream_late(spark, d):
    """A tenth of the transfers arrives after all others: what is older than the watermark is dropped, the rest still counts."""
    e = G.load(spark, d, "events")
    none = e.orderBy(F.desc("ts")).limit(1).where("false")
    parts = [e.where("event_id % 10 <> 0"), *(x for x in [none] if x.head()), e.where("event_id % 10 = 0 and event_id < 0"), e.where("event_id % 10 = 0")]
    return S.run_to_files(S.window_traffic(_split_files(spark, d, *parts)), "update", ("start", "mid"))


@query("stream_remap")
def stream_remap(spark, d):
    """Batches of measured values (here: thirds of the log) update the bandwidths; a drift remaps with the fewest moves."""
    e = G.load(spark, d, "events")
    s = _split_files(spark, d, *(e.where(F.col("event_id") % 3 == k) for k in range(3)))
    log = S.remap_on_change(s.select((F.col("user_id") % 8).cast("int").alias("m"), "value"), 4, 8)
    return rows(spark, log, "batch int, drift double, moved int, version int")
