"""Bisection on the small-world graph, storage, supersteps and recovery of results."""

import random
import time

import numpy as np
from pyspark.sql import functions as F

from placegraph.functions import ids as I
from placegraph.operators import apps as A
from placegraph.operators import measures as M
from placegraph.operators import partition as P
from placegraph.operators.bsp import VertexProgram, run_bsp
from placegraph.operators.components import connected_components
from placegraph.operators.storage import load_catalog, read_edges, read_graph, save_catalog, write_graph
from placegraph.plans import trees as T
from placegraph.session import Scratch
from placegraph.sources import graphs as G

SF = "/root/testdata/sf0.01"


def test_bisection_beats_hash(spark):
    scratch = Scratch(spark)
    e = scratch.keep(G.smallworld(spark, SF))
    a = P.partition_graph(e, 2, scratch)
    assert a.count() == G.vertices(e).count() == a.select("vid").distinct().count()
    ier = M.inner_edge_ratio(M.label_edges(e, a)).first()["ier"]
    assert ier > 0.85 and M.balance(a).first()["imbalance"] < 1.5
    tree = P.bisection_tree(M.label_edges(e, a), a, 2).collect()
    assert sum(r["cut"] for r in tree) == M.level_cut_profile(M.label_edges(e, a), 2).where("level = 2").first()["cut"]


def test_store_round_trip_and_pruning(spark, tmp_path):
    e = G.smallworld(spark, "/root/testdata/sf0.001")
    enc = I.encode_ids(M.partition_hash(G.vertices(e), 4))
    full = I.encode_edges(e, enc)
    write_graph(full, str(tmp_path / "g"), 4)
    back = read_graph(spark, str(tmp_path / "g")).select("src", "dst", "w")
    assert back.exceptAll(full).count() == full.exceptAll(back).count() == 0
    assert {r["pid"] for r in read_graph(spark, str(tmp_path / "g"), [1]).select("pid").distinct().collect()} == {1}
    tree = T.build_mtree(__import__("numpy").ones((4, 4)))
    save_catalog(spark, str(tmp_path / "g"), T.map_trees(2, tree), tree.rows())
    assert load_catalog(spark, str(tmp_path / "g"))[0].count() == 4


def test_adjacency_text(spark, tmp_path):
    (tmp_path / "a.txt").write_text("1 2 2 3\n2 0\n3 1 1\n")
    got = {(r["src"], r["dst"]) for r in read_edges(spark, str(tmp_path / "a.txt"), "adjacency").collect()}
    assert got == {(1, 2), (1, 3), (3, 1)}


def test_components_edge_cases(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (5, 5), (7, 8), (8, 7), (None, 4), (100, 3)], "src long, dst long")
    got = {r["vid"]: r["component"] for r in connected_components(e).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 100: 1, 7: 7, 8: 7}
    assert connected_components(spark.createDataFrame([], "src long, dst long")).count() == 0


def test_lines_of_many_owners_link(spark, tmp_path):
    rows = [(i, f"the same line in every one of them\nonly {i}") for i in range(30)] + [(30, "alone"), (31, "short"), (32, " short "), (33, None)]
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = {(r["src"], r["dst"]) for r in G.nearcopy_links(spark, str(tmp_path)).collect()}
    assert got == {(0, i) for i in range(1, 30)} | {(31, 32)}


def test_superstep_log_and_halt(spark):
    e = spark.createDataFrame([(i, i + 1, 1) for i in range(6)], "src long, dst long, w long")
    p = VertexProgram(F.col("vid"), F.col("state"), F.least("old", F.coalesce("msg", "old")), "min", always_send=False)
    state, log = run_bsp(e, G.vertices(e), p, 20)
    assert {r["state"] for r in state.collect()} == {0} and log[-1]["changed"] == 0


def test_runs_to_the_fixed_point(spark):
    e = spark.createDataFrame([(i, i + 1, 1) for i in range(5)], "src long, dst long, w long").coalesce(1)
    one = spark.createDataFrame([(0,)], "vid long").coalesce(1)
    assert A.recommend(e, 100, seeds=one, most_rounds=2).count() == 6
    assert A.bfs_levels(e, 0, None).agg(F.max("hops")).first()[0] == 5
    p = VertexProgram(F.col("vid"), F.col("state"), F.least("old", F.coalesce("msg", "old")), "min", always_send=False)
    assert {r["state"] for r in run_bsp(e, G.vertices(e), p, None)[0].collect()} == {0}


def test_checkpointed_ranking_restarts_equal(spark):
    e = G.both_ways(G.dialog(spark, "/root/testdata/sf0.001"))
    a = {r["vid"]: r["rank"] for r in A.network_ranking(e, 4, checkpoint_every=2).collect()}
    assert a == {r["vid"]: r["rank"] for r in A.network_ranking(e, 4, checkpoint_every=100).collect()}


def test_local_partitioner_takes_graphs_beyond_a_task(spark):
    e = _rings(spark, 10, 50)
    a = P.partition_coarse(e, 2, most=100)
    sizes = [r["count"] for r in a.groupBy("pid").count().collect()]
    assert sum(sizes) == a.select("vid").distinct().count() == 500 and len(sizes) == 4 and max(sizes) < 200


def test_ranges_are_exact(spark):
    ids = [7 + 3 * k * k for k in range(20_011)]
    v = spark.createDataFrame([(i,) for i in ids], "vid long")
    assert M.ids_of_ranks(v, 16) == [ids[-(-k * len(ids) // 16) - 1] for k in range(1, 16)]
    assert max(r["count"] for r in M.partition_range(v, 16).groupBy("pid").count().collect()) == -(-len(ids) // 16)
    assert M.ids_of_ranks(v.where("false"), 16) == [] and M.ids_of_ranks(v.where("vid = 7"), 4) == [7, 7, 7]


def test_machines_of_large_data_count_once():
    halved = [(1, 2, "joint"), (2, 1, "joint"), (3, 1, "local"), (4, 1, "local"), (5, 1, "local")]
    assert P.Layout(None, [0, 0, 0, 0, 1, 1, 1, 1], None, 3, halved).local_machines() == {0, 1}
    assert P.Layout(None, [0] * 8, None, 3, [(n, 1, "local") for n in range(4, 8)]).local_machines() == {0}


def test_wedges_in_parts(spark, monkeypatch):
    from placegraph.operators import mapreduce as R

    e = _rings(spark, 4, 12)
    whole, seen = A.triangles(e).first()[0], []
    monkeypatch.setattr(R, "WEDGES", 40)
    monkeypatch.setattr(Scratch, "settle", lambda self: seen.append(1))
    assert R.mr_tc(e).first()[0] == whole > 0 and len(seen) > 1


def test_two_hop_variants(spark):
    e = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (3, 4, 1)], "src long, dst long, w long")
    every = {r["vid"]: r["friends"] for r in A.two_hop(e, 100, as_list=True).collect()}
    assert every == {1: [2, 3], 2: [1, 3, 4], 3: [1, 2, 4], 4: [2, 3]}
    assert {r["vid"]: r["friends"] for r in A.two_hop(e, 100, exclude_direct=True).collect()} == {1: 1, 2: 1, 3: 1, 4: 1}


def test_two_hop_lists_move_lists_not_pairs(spark):
    draw = random.Random(1)
    e = spark.createDataFrame(list({(min(p), max(p), 1) for p in (draw.sample(range(3000), 2) for _ in range(60000))}), "src long, dst long, w long")
    e = Scratch(spark).keep(e)
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    ids = A.two_hop(e, 100, as_list=True).selectExpr("sum(size(friends))").first()[0]
    time.sleep(1)  # figures are brought up to date now and then
    assert ids > 10**6 and 0 < written() - before < ids  # a byte an id, where a row of a pair takes several


def test_two_hop_lists_in_blocks(spark, monkeypatch):
    from placegraph.operators import twohop

    far = [-(1 << 62), -7, 0, 1 << 62, (1 << 63) - 1]
    pairs = [(far[i], far[j]) for i, j in ((0, 1), (1, 0), (1, 2), (2, 3), (3, 4), (2, 2), (2, 3))]
    pairs += [(100, x) for x in range(101, 160)] + [(x, x + 1) for x in range(100, 200)]  # a hub, and a line
    near: dict = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    two = {v: {x for m in n for x in near[m]} - {v} for v, n in near.items()}
    e = spark.createDataFrame([(a, b, 1) for a, b in pairs], "src long, dst long, w long")
    for part, found in ((1 << 21, 1 << 23), (64, 50), (16, 1)):
        monkeypatch.setattr(twohop, "PAIRS", part)
        monkeypatch.setattr(twohop, "FOUND", found)
        get = lambda **k: {r["vid"]: r["friends"] for r in A.two_hop(e, 100, as_list=True, **k).collect()}
        assert get() == {v: sorted(two[v] | near[v]) for v in near}
        assert get(exclude_direct=True) == {v: sorted(two[v] - near[v]) for v in near if two[v] - near[v]}
    assert A.two_hop(e.limit(0), 100, as_list=True).count() == A.two_hop(e, 0, as_list=True).count() == 0


def test_two_hop_lists_of_every_vertex(spark):
    from placegraph.workloads.registry import QUERIES

    every = G.vertices(G.copurchase(spark, SF))
    assert QUERIES["tfl_list"](spark, SF).select("vid").exceptAll(every).count() == 0 == every.exceptAll(QUERIES["tfl_list"](spark, SF).select("vid")).count()


def test_blocks_of_shared_lists_are_put_together(spark, monkeypatch):
    from placegraph.operators import twohop

    e = Scratch(spark).keep(_rings(spark, 4, 12))
    monkeypatch.setattr(twohop, "FOUND", 120)
    lists = Scratch(spark).keep(twohop.neighbour_lists(e, 100, 42, 3))
    sizes = {m: (len(i), set(i.tolist())) for row in twohop._lists(lists.toArrow().to_batches()) for m, i in zip(row[0].tolist(), np.split(row[2], np.cumsum(row[1])[:-1]), strict=True)}
    starts, ids = twohop.block_starts(lists), sorted(sizes)
    asked = lambda lo, hi: sum(n for n, i in sizes.values() if any(lo <= x < hi for x in i))
    ends = [*starts[1:], ids[-1] + 1]
    assert starts[0] == ids[0] and all(asked(lo, hi) <= 120 for lo, hi in zip(starts, ends, strict=True))
    assert len(starts) < sum(n * n for n, _ in sizes.values()) / 120 / 2  # blocks by the lists of each vertex would be more


def test_coarsening_once_keeps_cut_quality(spark):
    scratch = Scratch(spark)
    e = scratch.keep(G.smallworld(spark, SF))
    a = P.partition_graph_once(e, 2, scratch)
    assert a.count() == G.vertices(e).count() == a.select("vid").distinct().count()
    assert {r["pid"] for r in a.select("pid").distinct().collect()} == {0, 1, 2, 3}
    assert M.inner_edge_ratio(M.label_edges(e, a)).first()["ier"] > 0.85 and M.balance(a).first()["imbalance"] < 1.5


def test_data_split_like_uneven_machine_halves(spark):
    scratch = Scratch(spark)
    e = scratch.keep(G.smallworld(spark, SF))
    n = {r["pid"]: r["count"] for r in P.partition_graph(e, 1, scratch, share={1: 2 / 3}).groupBy("pid").count().collect()}
    assert 0.6 < n[0] / (n[0] + n[1]) < 0.73


def test_bucketed_table_needs_no_exchange(spark, tmp_path):
    from placegraph.operators.storage import save_bucketed

    t = save_bucketed(G.trade(spark, "/root/testdata/sf0.001"), "bucketed_test_edges", str(tmp_path / "b"), 4)
    plan = t.groupBy("src").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("drop table bucketed_test_edges")


def test_disk_io_counts_what_does_not_fit(spark):
    sizes = spark.createDataFrame([(0, 10, 0, 160), (1, 10, 100, 960)], "pid int, vertices long, edges long, bytes long")
    got = {r["pid"]: (r["read"], r["spilled"], r["fits"]) for r in M.disk_io(sizes, 1000).collect()}
    assert got == {0: (160, 0, True), 1: (960, 2 * (960 + 1600 - 1000), False)}


def test_clustering_of_a_triangle_with_a_tail(spark):
    e = spark.createDataFrame([(1, 2, 1), (1, 3, 1), (2, 3, 1), (3, 4, 1)], "src long, dst long, w long")
    degrees = G.both_ways(e).groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"))
    got = {r["vid"]: r["coefficient"] for r in M.clustering_coefficient(A.triangles(e, True), degrees).collect()}
    assert got == {1: 1.0, 2: 1.0, 3: 0.333333, 4: 0.0}


def _rings(spark, rings=20, size=100, shift=0):
    e = G.generate_smallworld(spark, rings, size)
    return P.undirected(e.select((F.col("src") + shift).alias("src"), (F.col("dst") + shift).alias("dst"), "w"))


def test_distributed_rounds_with_large_ids(spark):
    """Coarsening, projection and histogram refinement forced on a small graph; ids beyond 2**53."""
    scratch = Scratch(spark)
    e = scratch.keep(_rings(spark, shift=(1 << 60) + 1))
    a = scratch.keep(P.partition_graph(e, 2, scratch, coarse=150))
    assert a.count() == a.select("vid").distinct().count() == 2000 and a.agg(F.min("vid")).first()[0] == (1 << 60) + 1
    assert M.inner_edge_ratio(M.label_edges(e, a)).first()["ier"] > 0.75 and M.balance(a).first()["imbalance"] < 1.4


def test_hubs_coarsen_by_two_hops(spark):
    scratch = Scratch(spark)
    e = scratch.keep(spark.range(1, 3000).select((F.col("id") % 3).alias("src"), (F.col("id") + 10).alias("dst"), F.lit(1).cast("long").alias("w")))
    a = P.partition_graph(e, 1, scratch, coarse=200)
    assert a.count() == G.vertices(e).count() and M.balance(a).first()["imbalance"] < 1.3


def test_coarsening_that_stalls_is_refused(spark):
    import pytest

    lone = spark.range(5000).select(F.col("id").alias("vid"), F.lit(1.0).alias("vw"))
    none = spark.createDataFrame([], "src long, dst long, w long")
    with pytest.raises(RuntimeError, match="stalls"):
        P.coarsened(none, lone, 1, Scratch(spark), 100, 100)


def test_refinement_lowers_the_cut(spark):
    scratch = Scratch(spark)
    e = scratch.keep(_rings(spark, 4, 100))
    labels = scratch.keep(G.vertices(e).select("vid", F.lit(1).cast("long").alias("node"), ((F.col("vid") >= 200).cast("int") + F.expr("cast(vid % 10 = 0 as int)")).alias("side")).withColumn("side", F.col("side") % 2))
    cut = lambda lab: M.inner_edge_ratio(M.label_edges(e, lab.select("vid", F.col("side").alias("pid")))).first()["inner_edges"]
    out = P.refine(e, labels, 4, scratch)
    sides = {r["side"]: r["count"] for r in out.groupBy("side").count().collect()}
    assert cut(out) > cut(labels) and abs(sides[0] - sides[1]) <= 40


def test_co_bisect_with_one_and_three_machines_and_store(spark, tmp_path):
    import numpy as np

    scratch = Scratch(spark)
    e = scratch.keep(_rings(spark, 10, 50))
    one = P.co_bisect(e, np.ones((1, 1)), 8, scratch)
    assert one.placement == [0] * 8 and [s[2] for s in one.steps] == ["local"] and one.assign.select("pid").distinct().count() == 8
    big = P.co_bisect(e, np.ones((1, 1)), 4, scratch, coarse=100)  # too large for one task: split by levels
    assert {s[2] for s in big.steps} >= {"joint"} and big.assign.count() == 500
    bw = np.array([[0, 1, 9], [1, 0, 1], [9, 1, 0]], float)
    three = P.co_bisect(e, bw, 4, scratch, proportional=True)
    assert three.placement == [0, 2, 1, 1]  # the fast pair shares the first half
    share = {r["pid"]: r["count"] for r in three.assign.groupBy("pid").count().collect()}
    assert 0.6 < (share[0] + share[1]) / 500 < 0.73
    three.store(e, str(tmp_path / "g"))
    assert read_graph(spark, str(tmp_path / "g")).count() == e.count() and [r["mid"] for r in load_catalog(spark, str(tmp_path / "g"))[0].orderBy("pid").collect()] == [0, 2, 1, 1]
    import pytest

    with pytest.raises(ValueError):
        P.co_bisect(e, np.ones((4, 4)), 2, scratch)
    with pytest.raises(ValueError):
        P.partition_local(e, 2, scratch, most=100)


def test_sets_merge_exactly(spark):
    """Lists that overlap: every transfer carries the distinct elements that have met by then."""
    from placegraph.operators import combining as C

    held = spark.createDataFrame([(7, 0, m, x) for m, xs in ((1, "ab"), (2, "bc"), (3, "cd"), (4, "a"), (5, "ae"), (7, "e")) for x in xs], "dst long, md int, m int, x string")
    part = held.groupBy("dst", "md", "m").agg(F.lit(1).cast("long").alias("n"), F.count("*").alias("size"))
    flows = {(r["stage"], r["a"], r["b"]): r["bytes"] for df in C.merge_up(part, "set", 3, (2, 1), "present", elements=held) for r in df.collect()}
    assert flows == {(2, 3, 2): 32, (2, 5, 4): 32, (1, 7, 4): 24, (-1, 1, 0): 32, (-1, 2, 0): 40, (-1, 4, 0): 32}


def test_skewed_join_equals_plain_join(spark):
    from placegraph.operators.joins import skew_join

    big = spark.range(5000).select(F.when(F.col("id") % 3 == 0, 1).otherwise(F.col("id") % 50).alias("k"), "id")
    small_side = spark.range(40).select(F.col("id").alias("k"), (F.col("id") * 2).alias("v")).unionByName(spark.createDataFrame([(1, 99)], "k long, v long"))
    got, want = skew_join(big, small_side, "k", hot_from=100), big.join(small_side, "k")
    assert got.select("k", "id", "v").exceptAll(want.select("k", "id", "v")).count() == 0 and got.count() == want.count()


def _dense(spark, n=3000, m=60000):
    draw = random.Random(2)
    e = spark.createDataFrame(list({(min(p), max(p), 1) for p in (draw.sample(range(n), 2) for _ in range(m))}), "src long, dst long, w long")
    return Scratch(spark).keep(e)


def _written(spark, f):
    total = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before, out = total(), f()
    time.sleep(1)  # figures are brought up to date now and then
    return out, total() - before


def test_wedges_move_packed(spark, monkeypatch):
    from placegraph.operators import mapreduce as R

    e = _dense(spark, 1200, 100000)
    wedges = Scratch(spark).keep(A.oriented(e)).groupBy("a").count().selectExpr("sum(count * (count - 1) div 2)").first()[0]
    whole = A.triangles(e).first()[0]
    monkeypatch.setattr(R, "EDGES", 20000)
    monkeypatch.setattr(R, "MADE", 1000)
    got, written = _written(spark, lambda: R.mr_tc(e).first()[0])
    assert got == whole > 0 and written < wedges * 0.7  # a row of a wedge takes several bytes


def test_two_hop_counts_move_packed(spark, monkeypatch):
    from placegraph.operators import mapreduce as R
    from placegraph.operators import twohop

    e = _dense(spark)
    want = {r["vid"]: len(r["friends"]) for r in A.two_hop(e, 100, as_list=True).collect()}
    pairs = sum(want.values())
    for f in (lambda: A.two_hop(e, 100, simple=True), lambda: R.mr_tfl(e, 100)):
        got, written = _written(spark, lambda: {r["vid"]: r["friends"] for r in f().collect()})  # noqa: B023
        assert got == want and written < 2 * pairs
    monkeypatch.setattr(R, "ASKED", 500_000)
    monkeypatch.setattr(twohop, "FOUND", 100_000)
    assert {r["vid"]: r["friends"] for r in R.mr_tfl(e, 100).collect()} == want
