"""Multilevel bisection and its recursive forms over a machine tree, level by level for all nodes at once.

Large graphs are coarsened and refined in DataFrame rounds on all live nodes of a level together, until
a node's coarse graph has at most ``COARSE`` vertices and ``COARSE_EDGES`` edges; such graphs are split by the local
partitioner, one task a node (the same multilevel scheme in numpy). Ids stay 64-bit integers throughout.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions.hashing import h32
from placegraph.plans import trees as T
from placegraph.session import Scratch
from placegraph.sources.graphs import both_ways, vertices

#: Vertices and edges a node's graph may have when one task splits it; refinement rounds; slack of the halves' weights.
COARSE, COARSE_EDGES, REFINE, EPS = 20_000, 2_000_000, 2, 0.05
#: Vertices at which the local partitioner stops coarsening.
LEAST = 120


def proposals(edges: DataFrame, weights: DataFrame, cap: float, seed: int) -> DataFrame:
    """(src, dst, a): the best neighbour of each vertex by w / (weight * weight), and the vertex's own weight."""
    e = both_ways(edges).join(weights.select(F.col("vid").alias("src"), F.col("vw").alias("a")), "src").join(weights.select(F.col("vid").alias("dst"), F.col("vw").alias("b")), "dst")
    e = e.where(F.col("a") + F.col("b") <= cap)
    tie = F.xxhash64(F.least("src", "dst"), F.greatest("src", "dst"), F.lit(seed))
    return e.groupBy("src").agg(F.max_by("dst", F.struct(F.col("w") / (F.col("a") * F.col("b")), tie, F.least("src", "dst"))).alias("dst"), F.first("a").alias("a"))


def mutual_pairs(pick: DataFrame) -> DataFrame:
    """(vid, cid): ends that propose each other merge."""
    back = pick.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return pick.select("src", "dst").join(back, ["src", "dst"]).where("src < dst").select(F.col("dst").alias("vid"), F.col("src").alias("cid"))


def two_hop_pairs(pick: DataFrame, pairs: DataFrame, cap: float, seed: int) -> DataFrame:
    """(vid, cid): light vertices that found no partner merge with others that proposed the same neighbour (leaves of a hub).

    A target's proposers are dealt to buckets of about two by a hash; counts are partially aggregated, so no hub's
    leaves meet in one task.
    """
    matched = pairs.select(F.explode(F.array("vid", "cid")).alias("src"))
    free = pick.where(F.col("a") <= cap / 4).join(matched, "src", "left_anti")
    many = free.groupBy("dst").agg(F.count("*").alias("m")).where("m > 1")
    dealt = free.join(many, "dst").withColumn("k", F.pmod(F.xxhash64("src", F.lit(seed)), F.ceil(F.col("m") / 2)))
    least = dealt.groupBy("dst", "k").agg(F.min("src").alias("cid"))
    return dealt.join(least, ["dst", "k"]).where("src <> cid").select(F.col("src").alias("vid"), "cid")


def coarsen_round(edges: DataFrame, weights: DataFrame, cap: float, seed: int, scratch: Scratch) -> DataFrame:
    """(vid, cid): heavy-edge matching by mutual proposals, and two-hop merging of what is left."""
    pick = scratch.keep(proposals(edges, weights, cap, seed))
    pairs = scratch.keep(mutual_pairs(pick))
    pairs = pairs.unionByName(two_hop_pairs(pick, pairs, cap, seed))
    return weights.join(pairs, "vid", "left").select("vid", F.coalesce("cid", "vid").alias("cid"))


def contract(edges: DataFrame, cids: DataFrame) -> DataFrame:
    a, b = cids.select(F.col("vid").alias("src"), F.col("cid").alias("x")), cids.select(F.col("vid").alias("dst"), F.col("cid").alias("y"))
    e = edges.join(a, "src").join(b, "dst").where("x <> y")
    return e.groupBy(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst")).agg(F.sum("w").alias("w"))


def _grown(n: int, a: np.ndarray, b: np.ndarray, w: np.ndarray, weight: np.ndarray, share: float, tries: int = 4, passes: int = 6) -> np.ndarray:
    """Sides (0/1) of a small graph: grow one side from several starts, then move single vertices while that pays; least cut wins."""
    total = weight.sum()
    nbr: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for i, j, x in zip(a.tolist(), b.tolist(), w.tolist(), strict=True):
        nbr[i].append((j, x))
        nbr[j].append((i, x))
    goal, slack = total * share, max(total * EPS, float(weight.max(initial=0)))
    best, best_cut = np.ones(n, np.int8), np.inf
    for t in range(tries):
        side = np.ones(n, np.int8)
        pull, grown, start = np.zeros(n), 0.0, (t * n) // tries
        while grown < goal:
            out = np.flatnonzero(side == 1)
            if not len(out):
                break
            v = start if side[start] == 1 and grown == 0 else int(out[np.argmax(pull[out])])
            if grown + weight[v] > goal + slack / 2 and grown > 0:
                break
            side[v] = 0
            grown += weight[v]
            for u, x in nbr[v]:
                pull[u] += x
        for _ in range(passes):
            moved = 0
            for v in range(n):
                gain = sum(x if side[u] != side[v] else -x for u, x in nbr[v])
                after = grown + (weight[v] if side[v] else -weight[v])
                if (gain > 0 and abs(after - goal) <= slack) or (gain == 0 and abs(after - goal) < abs(grown - goal)):
                    grown, moved = after, moved + 1
                    side[v] ^= 1
            if not moved:
                break
        cut = w[side[a] != side[b]].sum() + 1e6 * max(0.0, abs(grown - goal) - slack) / max(total, 1)
        if cut < best_cut:
            best, best_cut = side, cut
    return best


def _matched(n: int, a: np.ndarray, b: np.ndarray, w: np.ndarray, weight: np.ndarray, cap: float, seed: int) -> np.ndarray:
    """Cluster of each vertex: mutual heaviest proposals, then two by two those with one target, then the lone ones."""
    up = np.arange(n)
    ok = weight[a] + weight[b] <= cap
    s, d, x = np.concatenate((a[ok], b[ok])), np.concatenate((b[ok], a[ok])), np.concatenate((w[ok], w[ok]))
    noise = np.random.default_rng(seed).permutation(n)
    order = np.lexsort((np.minimum(noise[s], noise[d]), x / (weight[s] * weight[d]), s))
    s, d = s[order], d[order]
    last = np.flatnonzero(np.append(s[1:] != s[:-1], True)) if len(s) else np.zeros(0, np.int64)
    pick = np.full(n, -1)
    pick[s[last]] = d[last]
    both = np.flatnonzero((pick >= 0) & (pick[pick] == up) & (up < pick))
    up[pick[both]] = both
    free = np.ones(n, bool)
    free[both], free[pick[both]] = False, False
    rest = np.flatnonzero(free & (weight <= cap / 4))
    rest = rest[np.argsort(pick[rest], kind="stable")]  # those without a neighbour (pick -1) come first
    i = 0
    first, second = rest[:-1], rest[1:]
    same = np.flatnonzero(pick[first] == pick[second])
    taken = -1
    for i in same.tolist():
        if i > taken:
            up[second[i]], taken = first[i], i + 1
    return up


def _moved(a: np.ndarray, b: np.ndarray, w: np.ndarray, weight: np.ndarray, side: np.ndarray, share: float, passes: int = 8) -> np.ndarray:
    """Move vertices of positive gain while the cut falls and the halves' weights stay within the slack; undo a pass that doesn't pay."""
    total = weight.sum()
    goal, slack = total * share, max(total * EPS, float(weight.max(initial=0)))
    rng, cut = np.random.default_rng(5), w[side[a] != side[b]].sum()
    for _ in range(passes):
        x = np.where(side[a] != side[b], w, -w)
        gain = np.bincount(a, x, len(side)) + np.bincount(b, x, len(side))
        room = (weight[side == 0].sum() - goal, slack)  # what the first half has too much, or too little
        best = None
        for part in (1.0, 0.5):  # all candidates at once may undo each other; a random half seldom does
            new = side.copy()
            cand = np.flatnonzero((gain > 0) & (rng.random(len(side)) < part))
            cand = cand[np.argsort(-gain[cand], kind="stable")]
            over = room[0] + np.cumsum(np.where(side[cand] == 0, -weight[cand], weight[cand]))
            fits = np.flatnonzero(np.abs(over) <= slack)
            if not len(fits):
                continue
            cand = cand[: fits[-1] + 1]
            new[cand] ^= 1
            now = w[new[a] != new[b]].sum()
            if now < cut and (best is None or now < best[0]):
                best = (now, new)
        if best is None:
            break
        cut, side = best
    return side


def local_bisect(a: np.ndarray, b: np.ndarray, w: np.ndarray, weight: np.ndarray, share: float = 0.5) -> np.ndarray:
    """Sides (0/1) of the vertices 0 .. n - 1 of a graph in memory: coarsen, split, move back and improve at every level."""
    chain, cap = [], max(2.0, weight.sum() / 12)
    while len(weight) > LEAST:
        up = _matched(len(weight), a, b, w, weight, cap, len(chain))
        roots, cid = np.unique(up, return_inverse=True)
        if len(roots) > 0.98 * len(weight):
            break
        chain.append((a, b, w, weight, cid))
        weight = np.bincount(cid, weight, len(roots))
        x, y = np.minimum(cid[a], cid[b]), np.maximum(cid[a], cid[b])
        key, at = np.unique((x * len(roots) + y)[x != y], return_inverse=True)
        w = np.bincount(at, w[x != y], len(key))
        a, b = key // len(roots), key % len(roots)
    side = _moved(a, b, w, weight, _grown(len(weight), a, b, w, weight, share), share)
    for a, b, w, weight, cid in reversed(chain):
        side = _moved(a, b, w, weight, side[cid], share)
    return side


def local_parts(ids: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray, levels: int, weight: np.ndarray | None = None, share: float = 0.5) -> np.ndarray:
    """Part (0 .. 2**levels - 1) of each vertex of ``ids`` (ascending, any 64-bit integers) by recursive bisection in memory."""
    out = np.zeros(len(ids), np.int64)
    weight = np.ones(len(ids)) if weight is None else weight
    queue = [(np.arange(len(ids)), np.searchsorted(ids, src), np.searchsorted(ids, dst), w, levels)]
    while queue:
        own, a, b, x, left = queue.pop()
        if not left or not len(own):
            continue
        side = local_bisect(a, b, x.astype(float), weight[own], share) if len(own) > 1 else np.zeros(len(own), np.int8)
        out[own] = 2 * out[own] + side
        for s in (0, 1):
            mine = side == s
            place = np.cumsum(mine) - 1
            keep = mine[a] & mine[b]
            queue.append((own[mine], place[a[keep]], place[b[keep]], x[keep], left - 1))
    return out


def refine(edges: DataFrame, labels: DataFrame, rounds: int, scratch: Scratch, seed: int = 0) -> DataFrame:
    """Improve (vid, node, side) by balanced exchanges: in each node about as many vertices of positive gain leave either side.

    A histogram of gains (a few dozen rows a side) gives the least gain that still moves, and the part of its
    bucket that does, picked by a hash: no side's candidates are ever sorted in one task. A round that doesn't
    lower a node's cut is undone for that node.
    """
    from pyspark.sql import Window

    e = both_ways(edges)
    for r in range(rounds):
        a = labels.select(F.col("vid").alias("src"), F.col("side").alias("sa"), "node")
        b = labels.select(F.col("vid").alias("dst"), F.col("side").alias("sb"))
        gain = e.join(a, "src").join(b, "dst").groupBy(F.col("src").alias("vid"), "node", F.col("sa").alias("side")).agg(F.sum(F.when(F.col("sa") != F.col("sb"), F.col("w")).otherwise(-F.col("w"))).alias("gain"))
        cand = gain.where((F.col("gain") > 0) & (h32("vid", seed, r) % 2 == 0)).withColumn("bucket", F.floor(4 * F.log2("gain")).cast("int"))
        cand = scratch.keep(cand.select("vid", "node", "side", "bucket"))
        hist = cand.groupBy("node", "side", "bucket").agg(F.count("*").alias("n"))
        sides = hist.groupBy("node").agg(F.coalesce(F.sum(F.when(F.col("side") == 0, F.col("n"))), F.lit(0)).alias("n0"), F.coalesce(F.sum(F.when(F.col("side") == 1, F.col("n"))), F.lit(0)).alias("n1"))
        above = F.coalesce(F.sum("n").over(Window.partitionBy("node", "side").orderBy(F.desc("bucket")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        quota = hist.withColumn("above", above).join(sides, "node").select("node", "side", "bucket", ((F.least("n0", "n1") - F.col("above")) / F.col("n")).alias("part")).where("part > 0")
        picked = h32("vid", seed, r, 7) < F.col("part") * F.lit(float(1 << 32))
        movers = cand.join(F.broadcast(quota), ["node", "side", "bucket"]).where(picked).select("vid", F.lit(1).alias("mv"))  # a few dozen rows a node
        new = scratch.keep(labels.join(movers, "vid", "left").select("vid", "node", F.col("side").alias("old"), F.when(F.col("mv").isNotNull(), 1 - F.col("side")).otherwise(F.col("side")).alias("side")))
        x = new.select(F.col("vid").alias("src"), "node", F.col("old").alias("oa"), F.col("side").alias("sa"))
        y = new.select(F.col("vid").alias("dst"), F.col("old").alias("ob"), F.col("side").alias("sb"))
        cuts = edges.join(x, "src").join(y, "dst").groupBy("node").agg(F.sum(F.when(F.col("oa") != F.col("ob"), F.col("w")).otherwise(0)).alias("was"), F.sum(F.when(F.col("sa") != F.col("sb"), F.col("w")).otherwise(0)).alias("now"))
        good = F.broadcast(cuts.where("now < was").select("node", F.lit(1).alias("ok")))  # a row a node
        labels = scratch.keep(new.join(good, "node", "left").select("vid", "node", F.when(F.col("ok").isNotNull(), F.col("side")).otherwise(F.col("old")).alias("side")))
    return labels


def live_edges(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """The edges whose ends are in one node: all that the next level works on."""
    a = labels.select(F.col("vid").alias("src"), F.col("node").alias("na"))
    b = labels.select(F.col("vid").alias("dst"), F.col("node").alias("nb"))
    return edges.select("src", "dst", "w").join(a, "src").join(b, "dst").where("na = nb").select("src", "dst", "w")


def coarsened(edges: DataFrame, weights: DataFrame, nodes: int, scratch: Scratch, coarse: int, coarse_edges: int) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """Coarse edges and weights, and the (vid, cid) of each round, until the bound of vertices and edges a node holds.

    A graph that can't be brought under it raises: nothing of unbounded size is handed to one task.
    """
    size = lambda: (weights.agg(F.count("*"), F.sum("vw")).first(), edges.count())
    (n, total), m = size()
    cap = max(2.0, (total or 0.0) / nodes / 12)
    chain: list[DataFrame] = []
    while n > coarse * nodes or m > coarse_edges * nodes:
        cids = scratch.keep(coarsen_round(edges, weights, cap, len(chain), scratch))
        weights = scratch.keep(weights.join(cids, "vid").groupBy(F.col("cid").alias("vid")).agg(F.sum("vw").alias("vw")))
        edges, before = scratch.keep(contract(edges, cids)), n
        chain.append(cids)
        (n, _), m = size()
        if n > 0.98 * before and (n > 4 * coarse * nodes or m > 4 * coarse_edges * nodes):
            raise RuntimeError(f"coarsening stalls at {n} vertices and {m} edges for {nodes} nodes")
        if n > 0.98 * before:
            break
    return edges, weights, chain


def bisect_level(edges: DataFrame, labels: DataFrame, scratch: Scratch, coarse: int = COARSE, refine_rounds: int = REFINE, share: dict[int, float] | None = None, weights: DataFrame | None = None, coarse_edges: int = COARSE_EDGES) -> DataFrame:
    """Split every node of (vid, node) in two: (vid, node) with node numbers 2 * node and 2 * node + 1 (heap numbering).

    ``share``: the first half's share of a node's weight (half if not given); ``weights``: (vid, vw), 1 each if not given.
    """
    live = scratch.keep(live_edges(edges, labels))
    nodes = max(1, labels.agg(F.count_distinct("node")).first()[0])
    weights = labels.select("vid", F.lit(1.0).alias("vw")) if weights is None else weights
    e, weights, chain = coarsened(live, weights, nodes, scratch, coarse, coarse_edges)
    where = labels.select(F.col("vid").alias("v0"), "node")
    for cids in chain:
        where = where.join(cids.withColumnRenamed("vid", "v0"), "v0").select(F.col("cid").alias("v0"), "node")
    tops = where.select(F.col("v0").alias("vid"), "node").distinct() if chain else labels.select("vid", "node")
    tops = scratch.keep(tops.join(weights, "vid"))
    sides = split_nodes(tops, e, 1, share or {}).withColumnRenamed("part", "side")
    for cids in reversed(chain):
        sides = cids.join(sides.withColumnRenamed("vid", "cid"), "cid").select("vid", "node", "side")
    sides = scratch.keep(sides.select("vid", "node", F.col("side").cast("int").alias("side")))
    if refine_rounds and chain:  # graphs that one task split were improved there
        sides = refine(live, sides, refine_rounds, scratch)
    return scratch.keep(sides.select("vid", (F.col("node") * 2 + F.col("side")).alias("node")))


def split_nodes(tops: DataFrame, edges: DataFrame, levels: int, share: dict[int, float] | None = None) -> DataFrame:
    """(vid, node, part): the local partitioner on each node's graph, one task a node, in 2**levels parts.

    ``tops``: vid, node, vw; the callers see to it that a node's graph fits a task.
    """
    import pyarrow as pa

    share = share or {}
    e = edges.join(tops.select(F.col("vid").alias("src"), "node"), "src")
    own = tops.select("node", F.col("vid").alias("a"), F.lit(None).cast("long").alias("b"), F.col("vw").cast("double").alias("x"))
    rows = own.unionByName(e.select("node", F.col("src").alias("a"), F.col("dst").alias("b"), F.col("w").cast("double").alias("x")))

    def of(key: tuple, table: pa.Table) -> pa.Table:
        node = key[0].as_py()
        lone = table.column("b").is_null().combine_chunks().to_numpy(zero_copy_only=False)
        a, x = table.column("a").to_numpy(), table.column("x").to_numpy()
        b = table.column("b").fill_null(0).to_numpy()
        order = np.argsort(a[lone])
        ids, weight = a[lone][order], x[lone][order]
        src, dst, w = a[~lone], b[~lone], x[~lone]
        order = np.lexsort((dst, src))
        part = local_parts(ids, src[order], dst[order], w[order], levels, weight, share.get(int(node), 0.5))
        return pa.table({"vid": pa.array(ids, pa.int64()), "node": pa.array(np.full(len(ids), node), pa.int64()), "part": pa.array(part, pa.int64())})

    return rows.groupBy("node").applyInArrow(of, "vid long, node long, part long")


def undirected(edges: DataFrame) -> DataFrame:
    """Each pair once, with its summed weight; no loops."""
    return edges.where("src <> dst").groupBy(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).agg(F.sum("w").alias("w"))


def partition_graph(edges: DataFrame, levels: int, scratch: Scratch | None = None, refine_rounds: int = REFINE, share: dict[int, float] | None = None, coarse: int = COARSE, coarse_edges: int = COARSE_EDGES) -> DataFrame:
    """(vid, pid) of 2**levels partitions by recursive bisection; pid is the leaf number of the bisection tree.

    With ``share`` (node: part of its weight for the first half) data may follow uneven machine halves.
    """
    scratch = scratch or Scratch(edges.sparkSession)
    every = vertices(edges).withColumn("node", F.lit(1).cast("long"))
    edges, labels = scratch.keep(undirected(edges)), scratch.keep(every)
    for _ in range(levels):
        labels = bisect_level(edges, labels, scratch, coarse, refine_rounds, share, None, coarse_edges)
    return labels.select("vid", (F.col("node") - (1 << levels)).cast("int").alias("pid"))


def partition_local(edges: DataFrame, levels: int, scratch: Scratch | None = None, most: int = COARSE, most_edges: int = COARSE_EDGES) -> DataFrame:
    """(vid, pid) by the local partitioner alone, in one task; a graph beyond its bounds is refused."""
    scratch = scratch or Scratch(edges.sparkSession)
    every = scratch.keep(vertices(edges).select("vid", F.lit(1).cast("long").alias("node"), F.lit(1.0).alias("vw")))
    edges = scratch.keep(undirected(edges))
    if every.count() > most or edges.count() > most_edges:
        raise ValueError("too large for one machine: use partition_graph or co_bisect")
    return split_nodes(every, edges, levels).select("vid", F.col("part").cast("int").alias("pid"))


def partition_coarse(edges: DataFrame, levels: int, scratch: Scratch | None = None, most: int = COARSE, most_edges: int = COARSE_EDGES) -> DataFrame:
    """(vid, pid) by the local partitioner in one task; a graph beyond its bounds is coarsened to them first."""
    scratch = scratch or Scratch(edges.sparkSession)
    labels = scratch.keep(vertices(edges).select("vid", F.lit(1).cast("long").alias("node")))
    return split_coarse(scratch.keep(undirected(edges)), labels, levels, scratch, most, most_edges).select("vid", F.col("part").cast("int").alias("pid"))


def split_coarse(edges: DataFrame, labels: DataFrame, levels: int, scratch: Scratch, most: int = COARSE, most_edges: int = COARSE_EDGES) -> DataFrame:
    """(vid, node, part): like :func:`split_nodes` for nodes (vid, node) of any size, coarsened together to ``most`` vertices a node on average.

    Edges between nodes must be left out.
    """
    nodes = max(1, labels.agg(F.count_distinct("node")).first()[0])
    e, weights, chain = coarsened(edges, labels.select("vid", F.lit(1.0).alias("vw")), nodes, scratch, most, most_edges)
    parts = split_nodes(scratch.keep(weights.join(labels, "vid")), e, levels)  # a cluster is named by one of its vertices
    for cids in reversed(chain):
        parts = cids.join(parts.withColumnRenamed("vid", "cid"), "cid").select("vid", "node", "part")
    return scratch.keep(parts)


def partition_graph_once(edges: DataFrame, levels: int, scratch: Scratch | None = None, coarse: int = COARSE, refine_rounds: int = REFINE) -> DataFrame:
    """(vid, pid) like ``partition_graph``, but the graph is coarsened one time for all levels.

    The coarse graph is bisected recursively, labels go back to the vertices at once, and the last
    level's halves are refined: rounds over the whole graph don't multiply with the levels.
    """
    scratch = scratch or Scratch(edges.sparkSession)
    weights = scratch.keep(vertices(edges).withColumn("vw", F.lit(1.0)))
    edges = scratch.keep(undirected(edges))
    e, weights, chain = coarsened(edges, weights, 1 << levels, scratch, coarse, COARSE_EDGES)
    labels = scratch.keep(weights.select("vid", F.lit(1).cast("long").alias("node")))
    for _ in range(levels):
        labels = bisect_level(e, labels, scratch, refine_rounds=0, weights=weights)
    for cids in reversed(chain):
        labels = cids.join(labels.withColumnRenamed("vid", "cid"), "cid").select("vid", "node")
    labels = scratch.keep(labels)
    if refine_rounds and levels and chain:
        sides = labels.select("vid", F.shiftright("node", 1).alias("node"), (F.col("node") % 2).cast("int").alias("side"))
        live = scratch.keep(live_edges(edges, sides))
        labels = refine(live, scratch.keep(sides), refine_rounds, scratch).select("vid", (F.col("node") * 2 + F.col("side")).alias("node"))
    return labels.select("vid", (F.col("node") - (1 << levels)).cast("int").alias("pid"))


@dataclass
class Layout:
    """Data and machines split together: (vid, pid), the machine of each partition, the machine tree, and how nodes were split."""

    assign: DataFrame
    placement: list[int]
    mtree: T.Node
    levels: int
    #: (data node, machines, how): ``joint`` with several machines, ``local`` in one task, ``joint`` again if too large for one.
    steps: list[tuple[int, int, str]]

    def local_machines(self) -> set[int]:
        """Machines whose data the local partitioner finished, at once or after halvings; a data node's first leaf tells its machine."""
        leaf = lambda node: (node << self.levels - (node.bit_length() - 1)) - (1 << self.levels)
        return {self.placement[leaf(node)] for node, _, how in self.steps if how == "local"}

    def store(self, edges: DataFrame, path: str) -> None:
        """Write the graph with encoded ids, partition by partition, and the catalog of trees and placement."""
        from placegraph.functions import ids as I
        from placegraph.operators.storage import save_catalog, write_graph

        write_graph(I.encode_edges(edges, I.encode_ids(self.assign)), path, 1 << self.levels)
        save_catalog(edges.sparkSession, path, self.placement, self.mtree.rows())


def co_bisect(edges: DataFrame, machines: np.ndarray | T.Node, parts: int, scratch: Scratch | None = None, refine_rounds: int = REFINE, proportional: bool = False, coarse: int = COARSE, coarse_edges: int = COARSE_EDGES) -> Layout:
    """Split the data graph and the machine graph (its bandwidths, or a ready tree) together, level by level.

    A data node belongs to a machine node. While that has several machines, both are halved (the data of all
    nodes of a level in one set of jobs) and their halves paired; once it is a single machine, the rest of the data
    node's levels are made at once by the local partitioner in one task, or as before if its graph is too large for
    that. ``proportional``: data follow the number of machines in each half.
    """
    levels = parts.bit_length() - 1
    tree = machines if isinstance(machines, T.Node) else T.build_mtree(machines)
    if parts != 1 << levels or parts < len(tree.members):
        raise ValueError("partitions must be a power of two, at least one for each machine")
    scratch = scratch or Scratch(edges.sparkSession)
    every = vertices(edges).withColumn("node", F.lit(1).cast("long"))
    live, labels = scratch.keep(undirected(edges)), scratch.keep(every)
    at, done, steps = {1: tree}, [], []
    for level in range(levels):
        lone = [n for n, m in at.items() if m.left is None]
        if lone:
            own = labels.where(F.col("node").isin(lone))  # at most as many as machines
            inside = live_edges(live, own).join(own.select(F.col("vid").alias("src"), "node"), "src")
            few = own.groupBy("node").agg(F.count("*").alias("n")).join(inside.groupBy("node").agg(F.count("*").alias("m")), "node", "left")
            lone = [r["node"] for r in few.where((F.col("n") <= coarse) & (F.coalesce("m", F.lit(0)) <= coarse_edges)).select("node").collect()]
        if lone:
            own = scratch.keep(labels.where(F.col("node").isin(lone)).withColumn("vw", F.lit(1.0)))
            split = split_nodes(own, live_edges(live, own), levels - level)
            done.append(scratch.keep(split.select("vid", (F.shiftleft("node", levels - level) + F.col("part")).alias("node"))))
            steps += [(n, 1, "local") for n in lone]
            at = {n: m for n, m in at.items() if n not in set(lone)}
            labels = scratch.keep(labels.where(~F.col("node").isin(lone)))
        if not at:
            break
        share = {n: len(m.left.members) / len(m.members) for n, m in at.items() if m.left} if proportional else None
        labels = bisect_level(live, labels, scratch, coarse, refine_rounds, share, None, coarse_edges)
        live = scratch.keep(live_edges(live, labels))
        steps += [(n, len(m.members), "joint") for n, m in at.items()]
        at = {2 * n + s: (m.left, m.right)[s] or m for n, m in at.items() for s in (0, 1)}
    for part in done:
        labels = labels.unionByName(part)  # what was split by levels to the end (nothing, if every node went to one task), and the rest
    assign = labels.select("vid", (F.col("node") - (1 << levels)).cast("int").alias("pid"))
    return Layout(scratch.keep(assign), T.map_trees(levels, tree), tree, levels, steps)


def partition_blind(edges: DataFrame, machines: list[int], parts: int, seed: int = 42, scratch: Scratch | None = None) -> Layout:
    """The baseline: the same cuts of the data, machines drawn at random at each step."""
    return co_bisect(edges, T.random_mtree(machines, seed), parts, scratch)


def bisection_tree(labelled: DataFrame, assign: DataFrame, levels: int) -> DataFrame:
    """(level, node, size, cut) of a bisection tree from its leaves, in one pass over edges and one over vertices."""
    path = lambda c: F.expr(f"transform(sequence(0, {levels}), h -> named_struct('level', h, 'node', shiftright({c}, {levels} - h) + shiftleft(1, h)))")
    sizes = assign.select(F.explode(path("pid")).alias("x")).groupBy("x.level", "x.node").agg(F.count("*").alias("size"))
    cut = labelled.where("pi <> pj").select("w", F.expr(f"{levels} - length(bin(pi ^ pj))").alias("h"), "pi")
    cuts = cut.select(F.col("h").cast("int").alias("level"), F.expr(f"shiftright(pi, {levels} - h) + shiftleft(1, cast(h as int))").alias("node"), "w").groupBy("level", "node").agg(F.sum("w").alias("cut"))
    return sizes.join(cuts, ["level", "node"], "left").select("level", "node", "size", F.coalesce("cut", F.lit(0)).alias("cut"))


def partitioning_cost(tree: list[tuple[int, int, int, int]], sets: dict[int, list[int]], bw: np.ndarray, touches: int = 3, record: int = 16) -> dict[str, float]:
    """Modelled seconds of a recursive bisection: each node's records travel its machine set's links several times.

    ``tree``: (level, node, size, cut); ``sets``: machines of a node. A set exchanges all-to-all, so its records
    take the mean of its pairs' seconds a byte; single machines exchange nothing. ``total`` sums the transfers of all
    nodes; ``elapsed`` lets machines of a set work side by side and halves go on independently: the dearest path
    from the root.
    """
    total, path = 0.0, {0: 0.0}
    for _, node, size, cut in sorted(tree):
        m, secs = sets.get(node, []), 0.0
        if len(m) > 1:
            pair = [1 / bw[a, b] for i, a in enumerate(m) for b in m[i + 1 :]]
            secs = touches * record * (size + cut) / 1e6 * (sum(pair) / len(pair)) * (len(m) - 1) / len(m)
        total += secs
        path[node] = path.get(node >> 1, 0.0) + secs / max(1, len(m))
    return {"total": total, "elapsed": max(path.values())}


def machine_sets(mtree: T.Node, levels: int) -> dict[int, list[int]]:
    """Machines of each data node when data tree and machine tree are walked together."""
    out: dict[int, list[int]] = {}

    def walk(node: int, m: T.Node, depth: int) -> None:
        out[node] = m.leaves()
        if depth < levels:
            walk(2 * node, m.left or m, depth + 1)
            walk(2 * node + 1, m.right or m, depth + 1)

    walk(1, mtree, 0)
    return out


def kary_path(leaf: int, arity: int, levels: int) -> list[int]:
    """The nodes (number within their level) from the root to a leaf of a tree in which each split has ``arity`` parts."""
    return [leaf // arity ** (levels - h) for h in range(levels + 1)]


def kary_tree(labelled: DataFrame, assign: DataFrame, arity: int, levels: int) -> DataFrame:
    """(level, node, size, cut) of a k-section tree from its leaves: ``cut`` is the weight between the parts of a node."""
    width = [arity ** (levels - h) for h in range(levels + 1)]
    node = lambda c, h: F.floor(F.col(c) / width[h]).cast("long")
    sizes = assign.select(F.explode(F.array(*(F.struct(F.lit(h).alias("level"), node("pid", h).alias("node")) for h in range(levels + 1)))).alias("x")).groupBy("x.level", "x.node").agg(F.count("*").alias("size"))
    h = F.coalesce(*(F.when(node("pi", h) != node("pj", h), F.lit(h - 1)) for h in range(1, levels + 1)))
    cut = labelled.where("pi <> pj").withColumn("level", h)
    at = F.coalesce(*(F.when(F.col("level") == h, node("pi", h)) for h in range(levels + 1)))
    cuts = cut.groupBy("level", at.alias("node")).agg(F.sum("w").alias("cut"))
    return sizes.join(cuts, ["level", "node"], "left").select("level", "node", "size", F.coalesce("cut", F.lit(0)).cast("long").alias("cut"))
