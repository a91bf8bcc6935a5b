"""Queries on storage, mapping upkeep, resource measures and design checks, with their SQL."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions import ids as I
from placegraph.functions.hashing import sql_h32
from placegraph.operators import apps as A
from placegraph.operators import measures as M
from placegraph.operators import network as N
from placegraph.operators import partition as P
from placegraph.operators import storage as W
from placegraph.plans import trees as T
from placegraph.session import Scratch
from placegraph.sources import graphs as G
from placegraph.workloads import experiments as X
from placegraph.workloads.registry import _ALL_MAPPINGS, CP, SW, V, _pid, _placed, hashed, partitioned, query, rows

MEMORY = 4096  # bytes: small enough that some partitions of the test graph exceed it
FORMATS = ("adjacency", "csv", "json", "orc", "parquet")


# --- partitions: choice of their number, sizes, memory, disk --------------------------------------
_MEMORIES = [(100, 32), (1000, 4), (10_000, 25), (1 << 40, 1)]


@query("choose_partitions", f"with g as (select 24 * count(*) as bytes from lineitem where l_partkey is not null), c as (select memory::bigint as memory, machines::integer as machines from (values {', '.join(map(str, _MEMORIES))}) t(memory, machines)) select bytes::bigint as graph_bytes, memory, machines, (select min(1::bigint << k) from range(50) t(k) where (1::bigint << k) >= machines and (1::bigint << k)::double * memory >= bytes)::bigint as parts from g, c")
def choose_partitions(spark, d):
    """Partitions of the graph of lines (three numbers each) for four memories (bytes) and numbers of machines."""
    size = 24 * G.load(spark, d, "lineitem").agg(F.count("l_partkey")).first()[0]
    return rows(spark, [(size, m, n, T.choose_partitions(size, m, n)) for m, n in _MEMORIES], "graph_bytes long, memory long, machines int, parts long")


@query("fewer_partitions_than_machines", "select unnest([4, 8, 64]) as parts, machines, unnest([4 < machines, 8 < machines, 64 < machines]) as rejected from (select count(distinct user_id % 8)::integer as machines from events)")
def fewer_partitions_than_machines(spark, d):
    """Three wishes for the machines that occur in events."""
    machines, out = G.load(spark, d, "events").agg(F.count_distinct(F.col("user_id") % 8)).first()[0], []
    for wanted in (4, 8, 64):
        try:
            T.choose_partitions(1, 1, machines, wanted=wanted)
            out.append((wanted, machines, False))
        except ValueError:
            out.append((wanted, machines, True))
    return rows(spark, out, "parts int, machines int, rejected boolean")


query("partition_random_balance", f"with e as {CP}, s as (select cast({sql_h32('vid', '42')} % 16 as integer) as pid, count(*) as n from {V} group by 1) select count(*) as partitions, max(n) as largest, round(max(n) / avg(n), 6) as imbalance from s")(lambda spark, d: M.balance(M.partition_random(G.vertices(G.copurchase(spark, d)), 16)))

_SIZES = f"with e as materialized {SW}, n as (select {_pid('vid', 16)} as pid, count(*) as vertices from {V} group by 1), m as (select {_pid('src', 16)} as pid, count(*) as edges from e group by 1), s as (select pid, vertices, coalesce(edges, 0) as edges, 16 * vertices + 8 * coalesce(edges, 0) as bytes from n left join m using (pid))"


@query("partition_granularity", f"{_SIZES} select * from s")
def partition_granularity(spark, d):
    e = Scratch(spark).keep(G.smallworld(spark, d))
    return M.partition_sizes(hashed(e, 16), M.partition_hash(G.vertices(e), 16))


@query("disk_io_model", f"{_SIZES} select pid, bytes as read, 2 * greatest(bytes + 16 * edges - {MEMORY}, 0) as spilled, bytes + 16 * edges <= {MEMORY} as fits from s")
def disk_io_model(spark, d):
    return M.disk_io(partition_granularity(spark, d), MEMORY)


@query("io_timeline", "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:00') as start, cast(user_id % 8 as integer) as mid, cast(sum(cast(floor(value * 1000) as bigint)) as bigint) as bytes from events group by 1, 2")
def io_timeline(spark, d):
    e = G.load(spark, d, "events").select("ts", (F.col("user_id") % 8).cast("int").alias("mid"), F.floor(F.col("value") * 1000).cast("long").alias("bytes"))
    return M.io_timeline(e).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:00"))


@query("run_summary", "select event_type, count(*) as runs, round(avg(value::decimal(18, 6)), 4) as mean, min(value) as least, max(value) as most from events group by 1")
def run_summary(spark, d):
    e = G.load(spark, d, "events").select("event_type", "value")
    return M.summarize_runs(e, "value", "event_type").withColumn("mean", F.round("mean", 4))


# --- topology ---------------------------------------------------------------------------------------
_PODS = "with l as (select distinct least(user_id % 8, event_id % 8)::integer as a, greatest(user_id % 8, event_id % 8)::integer as b from events where user_id % 8 <> event_id % 8)"


@query("contention_fair", _PODS + " select a, b, 125.0::double / case when a // 4 = b // 4 then 1 else (select count(*) from l where a // 4 <> b // 4) end as mbps from l")
def contention_fair(spark, d):
    """The links of events on two pods of four machines: those over the upper switch share it evenly."""
    even = Scratch(spark).keep(N.links_from_events(G.load(spark, d, "events"), 8).select("a", "b", F.lit(N.CAP).alias("mbps")))
    over = even.where(F.floor(F.col("a") / 4) != F.floor(F.col("b") / 4)).select("a", "b")
    flows = over.join(F.broadcast(over.agg(F.count("*").alias("flows"))))
    return N.effective_bandwidth(even, flows).select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), "mbps")


# --- mapping upkeep -----------------------------------------------------------------------------------
@query("movement_plan", "select * from (values (0, 0, 1, 10), (1, 1, 0, 20)) t(pid, from_mid, to_mid, bytes)")
def movement_plan(spark, d):
    return rows(spark, T.movement_plan([0, 1, 2, 3], [1, 0, 2, 3], [10, 20, 30, 40]), "pid int, from_mid int, to_mid int, bytes int")


_CASES = f"(select c.range::integer as c, p.range::integer as p, ((p.range * 3 + c.range) % 8)::integer as mid, (p.range * 7 + c.range * 13) % 99 + 1 as size from range(5) c, range(8) p)"


@query("remap_min_traffic", f"with cur as {_CASES}, m as ({_ALL_MAPPINGS}), t as (select cur.c, m.s, sum(case when m.mid = cur.mid then 0 else size end) as bytes, sum(case when m.mid = cur.mid then 0 when m.mid // 4 = cur.mid // 4 then size / 125.0::double else size / 31.25::double end) as secs from m join cur using (p) group by 1, 2) select c as case_no, cast(min(bytes) as bigint) as least_bytes, round(min(secs), 9) as least_seconds from t group by c")
def remap_min_traffic(spark, d):
    """For five placements of partitions of uneven size: the fewest bytes that any mapping to two pods moves, and the least seconds on its links."""
    bw = X.matrix(N.topology_tree(spark, [4, 4]), 8)
    tree, out = T.build_mtree(bw), []
    for c in range(5):
        current, size = [(p * 3 + c) % 8 for p in range(8)], [float((p * 7 + c * 13) % 99 + 1) for p in range(8)]
        out.append((c, int(T.remap(3, tree, current, size)[1]), round(T.remap(3, tree, current, size, bw=bw)[1], 9)))
    return rows(spark, out, "case_no int, least_bytes long, least_seconds double")


@query("retarget_machines", "select n as machines, true as all_used, true as contiguous from (values (3), (6), (8), (16)) t(n)")
def retarget_machines(spark, d):
    """A stored bisection tree of sixteen leaves on other machine sets: only the machine tree and the mapping are made anew."""
    out = []
    for n in (3, 6, 8, 16):
        placed = T.map_trees(4, T.build_mtree(X.matrix(N.topology_flat(spark, n), n)))
        out.append((n, set(placed) == set(range(n)), T.colocated(placed)))
    return rows(spark, out, "machines int, all_used boolean, contiguous boolean")


@query("colocation", f"with p as (select distinct {_pid('l_partkey', 16)} as pid from lineitem) select (pid // 2)::integer as mid, count(*) as partitions, max(pid) - min(pid) + 1 = count(*) as contiguous from p group by 1")
def colocation(spark, d):
    """The partitions that hold parts of lineitem, on the machines that the trees' mapping gives them."""
    placed = T.map_trees(4, T.build_mtree(X.matrix(N.topology_tree(spark, [4, 4]), 8)))
    held = M.partition_hash(G.load(spark, d, "lineitem").select(F.col("l_partkey").alias("vid")).distinct(), 16).select("pid").distinct()
    return M.colocated_partitions(held.join(F.broadcast(rows(spark, list(enumerate(placed)), "pid int, mid int")), "pid"))


query("schedule_order", "select (p // 2)::integer as mid, (p % 2)::integer as turn, p::integer as pid from range(16) t(p)")(lambda spark, d: rows(spark, T.schedule_order(_placed(16, 8)), "mid int, turn int, pid int"))


@query("best_placement", "select 'tree' as found, true as within_even_cost, true as not_worse_than_mapping")
def best_placement(spark, d):
    """Best of all placements of four partitions on two pods, beside the mapping by trees: of the cut of a bisected graph."""
    cut, bw = np.zeros((4, 4)), X.matrix(N.topology_tree(spark, [2, 2]), 4)
    lab = M.label_edges(G.smallworld(spark, d), partitioned(spark, d).withColumn("pid", F.shiftright("pid", 1)))
    for r in M.cut_matrix(lab).collect():  # P * P rows
        cut[r["pi"], r["pj"]] = r["c"]
    cost = lambda p: sum(cut[i, j] / bw[p[i], p[j]] for i in range(4) for j in range(4) if i != j)
    _, least = T.best_placement_exhaustive(cut, bw)
    mapped = cost(T.map_trees(2, T.build_mtree(bw)))
    return rows(spark, [("tree", least <= cut.sum() / bw[0, 2], least <= mapped + 1e-9)], "found string, within_even_cost boolean, not_worse_than_mapping boolean")


@query("design_principles")
def design_principles(spark, d):
    """The three design checks for a bisected graph on eight machines of two pods, with the figures behind them."""
    levels, n = 3, 8
    bw, e = X.matrix(N.topology_tree(spark, [4, 4]), n), Scratch(spark).keep(G.smallworld(spark, d))
    a = partitioned(spark, d, levels=3)
    lab = Scratch(spark).keep(M.label_edges(e, a))
    placed = T.map_trees(levels, T.build_mtree(bw))
    by = {r["lca"]: r["mean_c"] for r in M.cut_by_lca_level(lab, levels).collect()}  # a row a level
    lca = lambda i, j: levels - (i ^ j).bit_length()
    speed = {h: np.mean([bw[placed[i], placed[j]] for i in range(n) for j in range(n) if i != j and lca(i, j) == h]) for h in by}
    near, far = min(speed.values()), max(speed.values())
    fit = float(np.corrcoef([by[h] for h in sorted(by)], [speed[h] for h in sorted(by)])[0, 1]) if len(by) > 1 and near < far else 0.0
    sizes = M.partition_sizes(lab, a).agg(F.count("*").alias("p"), F.max("bytes").alias("b")).first()
    together = M.colocated_partitions(rows(spark, list(enumerate(placed)), "pid int, mid int")).where("not contiguous").count()
    return rows(spark, [("cut follows bandwidth", round(fit, 6), fit >= 0), ("partitions fit", float(sizes["b"]), sizes["p"] >= n), ("near partitions on near machines", float(together), together == 0)], "principle string, figure double, holds boolean")


# --- applications, storage -----------------------------------------------------------------------------
@query("tc_clustering", f"with e as materialized {CP}, g as (select vid, count(*) as degree from (select unnest([src, dst]) as vid from e) group by 1), t as (select unnest([x.src, x.dst, y.dst]) as vid from e x join e y on x.dst = y.src join e z on z.src = x.src and z.dst = y.dst), n as (select vid, count(*) as triangles from t group by 1) select vid, degree, case when degree > 1 then round(2 * coalesce(triangles, 0) / (degree * (degree - 1)), 6) else 0.0 end as coefficient from g left join n using (vid)")
def tc_clustering(spark, d):
    e = Scratch(spark).keep(G.copurchase(spark, d))
    degrees = G.both_ways(e).groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"))
    return M.clustering_coefficient(A.triangles(e, True), degrees)


@query("edge_formats", f"with e as {G.SQL['dialog']} select f as fmt, count(*) as edges, cast(sum(src) as bigint) as src, cast(sum(dst) as bigint) as dst from e, (values {', '.join(repr((f,)).replace(',', '') for f in FORMATS)}) t(f) group by 1".replace("with e as", "with e as materialized"))
def edge_formats(spark, d):
    """The same edges written and read back in every format."""
    scratch, out = Scratch(spark), None
    e = scratch.keep(G.dialog(spark, d))
    for f in FORMATS:
        where = scratch.path()
        W.write_edges(e, where, f)
        got = W.read_edges(spark, where, f).agg(F.lit(f).alias("fmt"), F.count("*").alias("edges"), F.sum("src").alias("src"), F.sum("dst").alias("dst"))
        out = got if out is None else out.unionByName(got)
    return out


def _stored(spark, d) -> tuple[str, DataFrame]:
    scratch = Scratch(spark)
    e = scratch.keep(G.copurchase(spark, d))
    enc = scratch.keep(I.encode_ids(M.partition_hash(G.vertices(e), 16)))
    where = scratch.path()
    W.write_graph(I.encode_edges(e, enc), where, 16)
    return where, enc


@query("store_pruned", f"with e as {CP} select {_pid('src', 16)} as pid, count(*) as edges, cast(sum(w) as bigint) as w from e where {_pid('src', 16)} in (3, 5) group by 1")
def store_pruned(spark, d):
    """Two partitions of a stored graph: the other folders aren't read."""
    where, _ = _stored(spark, d)
    return W.read_graph(spark, where, [3, 5]).groupBy(F.col("pid").cast("int").alias("pid")).agg(F.count("*").alias("edges"), F.sum("w").alias("w"))


@query("bucketed_degrees", f"select src, count(*) as degree, cast(sum(w) as bigint) as w from {CP} group by 1")
def bucketed_degrees(spark, d):
    """Out-degrees from a bucketed table: the aggregate runs without an exchange."""
    e = G.copurchase(spark, d)
    t = W.save_bucketed(e, f"placegraph_edges_{uuid.uuid4().hex}", Scratch(spark).path(), 16)
    return t.groupBy("src").agg(F.count("*").alias("degree"), F.sum("w").alias("w"))


# --- generator, SQL surface, variants of the partitioner, pod sizes --------------------------------------
query("generated_smallworld", f"select src, dst, 1::bigint as w from (select src, case when {sql_h32('src', 'step', '43')} * 100 < 5::bigint * 4294967296 then {sql_h32('src', 'step', '42')} % n else src - src % 50 + (src + step) % 50 end as dst from (select o_orderkey as src from orders), (select max(o_orderkey) + 1 as n from orders), range(1, 4) b(step)) where src <> dst")(lambda spark, d: G.smallworld_of(o := G.load(spark, d, "orders").select(F.col("o_orderkey").alias("src")), o.agg(F.max("src")).first()[0] + 1, 50))


@query("sql_measures", f"with e as materialized {SW} select {_pid('src', 16)} as pi, count(*) as edges, count(*) filter ({_pid('src', 16)} = {_pid('dst', 16)}) as inner_edges from e group by 1")
def sql_measures(spark, d):
    """Inner edges of each partition in plain SQL over the registered views."""
    e = Scratch(spark).keep(G.smallworld(spark, d))
    G.register_views(e, M.partition_hash(G.vertices(e), 16))
    return spark.sql("select pi, count(*) as edges, count_if(pi = pj) as inner_edges from g_edges group by pi")


@query("level_live_edges", f"with l as materialized (select {_pid('src', 16)} as a, {_pid('dst', 16)} as b from {SW}) select h::integer as level, count(*) filter ((a >> (4 - h)::integer) = (b >> (4 - h)::integer)) as live, count(*) filter ((a >> (4 - h)::integer) <> (b >> (4 - h)::integer)) as settled from l, range(5) t(h) group by 1")
def level_live_edges(spark, d):
    return M.live_edges(hashed(G.smallworld(spark, d), 16), 4)


@query("coarsen_once")
def coarsen_once(spark, d):
    """Inner edge ratio and balance of both ways of coarsening, for eight partitions."""
    scratch, out = Scratch(spark), []
    e = scratch.keep(G.smallworld(spark, d))
    for name, a in (("per_level", scratch.keep(P.partition_graph(e, 3, scratch))), ("once", scratch.keep(P.partition_graph_once(e, 3, scratch)))):
        b, r = M.balance(a).first(), M.inner_edge_ratio(M.label_edges(e, a)).first()
        out.append((name, r["edges"], r["ier"], b["imbalance"]))
    return rows(spark, out, "coarsening string, edges long, ier double, imbalance double")


@query("proportional_split")
def proportional_split(spark, d):
    """Data split like three machines, two of them in the first half: that half's share of the vertices."""
    scratch = Scratch(spark)
    e = scratch.keep(G.smallworld(spark, d))
    a = P.partition_graph(e, 1, scratch, share={1: 2 / 3})
    return a.groupBy("pid").agg(F.count("*").alias("vertices"))
