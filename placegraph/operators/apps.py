"""Graph applications as DataFrame programs; each takes edges (src, dst, w) and returns exact integers."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions.hashing import coin, h32
from placegraph.operators.twohop import two_hop_lists
from placegraph.session import Scratch
from placegraph.sources.graphs import both_ways, vertices

#: Fixed-point unit of ranks, and damping in percent.
ONE, DAMPING = 10**9, 85


def network_ranking(edges: DataFrame, iterations: int = 1, weighted: bool = False, checkpoint_every: int = 5, start: DataFrame | None = None, dangling: bool = False, seeds: DataFrame | None = None) -> DataFrame:
    """(vid, rank): damped shares summed over links; whole numbers in units of 1e-9.

    ``edges`` are directed. Ranks of vertices without out-links are not passed on, or with ``dangling`` shared by
    all vertices. With ``seeds`` (vid) the undamped part goes to these vertices alone, which also start with all the
    rank (personalised). ``start`` continues from earlier ranks, as after a failure.
    """
    scratch = Scratch(edges.sparkSession)
    edges = scratch.stored(edges)  # read by every superstep
    degree = edges.groupBy(F.col("src").alias("vid")).agg((F.sum("w") if weighted else F.count("*")).alias("degree"))
    v = vertices(edges).join(degree, "vid", "left")
    if seeds is None:
        v = v.withColumn("own", F.lit(ONE).cast("long"))
    else:
        v = v.join(seeds.select("vid", F.lit(ONE).cast("long").alias("own")).distinct(), "vid", "left").withColumn("own", F.coalesce("own", F.lit(0)))
    v = scratch.keep(v)
    rank = v.select("vid", "degree", F.col("own").alias("rank")) if start is None else v.join(start, "vid").select("vid", "degree", "rank")
    base = F.expr(f"{100 - DAMPING} * own div 100")
    n = v.count() if dangling else 0
    for i in range(iterations):
        # what a vertex sends is made once a vertex; edges only carry it (a weight makes it the edge's own)
        sent = rank.where("degree is not null").select(F.col("vid").alias("src"), *(("rank", "degree") if weighted else (F.expr("rank div degree").alias("s"),)))
        got = edges.join(sent, "src").select(F.col("dst").alias("vid"), F.expr("rank * w div degree").alias("s") if weighted else "s").groupBy("vid").agg(F.sum("s").alias("s"))
        more = (rank.where("degree is null").agg(F.sum("rank")).first()[0] or 0) // n if n else 0  # one number a step
        new = (base + F.expr(f"{DAMPING} * (coalesce(s, 0) + {more}L) div 100")).cast("long").alias("rank")
        rank = v.join(got, "vid", "left").select("vid", "degree", new)
        if (i + 1) % checkpoint_every == 0 and i + 1 < iterations:
            rank = scratch.keep(rank)
    return rank.select("vid", "rank")


def ranking_of(into: DataFrame, degrees: DataFrame, rank: DataFrame, some: DataFrame) -> DataFrame:
    """(vid, rank) after one step of the vertices ``some`` alone: ``into`` holds the edges that end there, ``rank`` all ranks before."""
    sent = into.join(degrees, "src").join(rank.withColumnRenamed("vid", "src"), "src").select(F.col("dst").alias("vid"), F.expr("rank div degree").alias("s"))
    got = sent.groupBy("vid").agg(F.sum("s").alias("s"))
    return some.join(got, "vid", "left").select("vid", (F.lit(ONE * (100 - DAMPING) // 100) + F.expr(f"{DAMPING} * coalesce(s, 0) div 100")).cast("long").alias("rank"))


def recommend(edges: DataFrame, p_percent: int = 50, iterations: int | None = None, seed: int = 42, seeds: DataFrame | None = None, per_round: bool = False, most_rounds: int = 100, simple: bool = False) -> DataFrame:
    """(vid, round) of users of a product: seeds at round 0; friends of new users adopt by a coin. Only the frontier sends.

    ``simple``: the edges hold each pair once, as the store's do, so none is looked for.

    ``per_round``: a refused friend is asked again with a new coin while friends keep recommending.
    Without ``iterations`` it ends when nobody new adopts; with ``per_round`` after ``most_rounds``.
    """
    scratch = Scratch(edges.sparkSession)
    e = both_ways(edges).select("src", "dst")
    e = scratch.keep(e if simple else e.distinct())
    users = front = scratch.keep((seeds if seeds is not None else e.select(F.col("src").alias("vid")).distinct().where(h32("vid", seed) % 100 == 0).select("vid")).withColumn("round", F.lit(0)))
    step, last = 0, most_rounds if iterations is None and per_round else iterations
    while last is None or step < last:
        step += 1
        asking = users if per_round else front
        heard = asking.select(F.col("vid").alias("src")).join(e, "src").select(F.col("dst").alias("vid")).distinct()
        flip = coin(p_percent, "vid", seed + 1, step) if per_round else coin(p_percent, "vid", seed + 1)
        front = scratch.keep(heard.where(flip).join(users.select("vid"), "vid", "left_anti").withColumn("round", F.lit(step)))
        if last is None and front.isEmpty():
            break
        users = users.unionByName(front)  # the rounds' own files, never written again
    return users


def oriented(edges: DataFrame) -> DataFrame:
    """(a, b): each undirected edge from the end of smaller (degree, id), so that no vertex has many successors."""
    e = Scratch(edges.sparkSession).keep(edges.select("src", "dst").distinct())
    deg = both_ways(e.withColumn("w", F.lit(1))).groupBy("src").agg(F.count("*").alias("d"))
    x = e.join(deg.select("src", F.col("d").alias("ds")), "src").join(deg.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst")
    first = (F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst")))
    return x.select(F.when(first, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(first, F.col("dst")).otherwise(F.col("src")).alias("b"))


def triangles(edges: DataFrame, per_vertex: bool = False) -> DataFrame:
    """(triangles) or (vid, triangles): neighbour lists meet along each oriented edge."""
    o = Scratch(edges.sparkSession).keep(oriented(edges))
    lists = o.groupBy("a").agg(F.collect_list("b").alias("l"))
    found = o.join(lists, "a").join(lists.select(F.col("a").alias("b"), F.col("l").alias("m")), "b").select("a", "b", F.array_intersect("l", "m").alias("c"))
    if not per_vertex:
        return found.agg(F.coalesce(F.sum(F.size("c")), F.lit(0)).cast("long").alias("triangles"))
    corners = found.select(F.explode(F.expr("transform(c, x -> array(a, b, x))")).alias("t")).select(F.explode("t").alias("vid"))
    return corners.groupBy("vid").agg(F.count("*").alias("triangles"))


def degree_distribution(edges: DataFrame, mode: str = "out") -> DataFrame:
    """(degree, n): vertices of each degree, those without any included."""
    ends = {"out": F.array("src"), "in": F.array("dst"), "total": F.array("src", "dst")}[mode]
    deg = edges.select(F.explode(ends).alias("vid")).groupBy("vid").agg(F.count("*").alias("degree"))
    every = vertices(edges).join(deg, "vid", "left").select(F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))
    return every.groupBy("degree").agg(F.count("*").alias("n"))


def reverse_links(edges: DataFrame, as_lists: bool = False) -> DataFrame:
    """Edges turned round, or (vid, sources) with sorted incoming lists."""
    if as_lists:
        return edges.groupBy(F.col("dst").alias("vid")).agg(F.sort_array(F.collect_set("src")).alias("sources"))
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def two_hop(edges: DataFrame, fraction_percent: int = 10, exclude_direct: bool = False, as_list: bool = False, approx: bool = False, seed: int = 42, simple: bool = False) -> DataFrame:
    """(vid, friends) of a sample: distinct vertices within two hops (count or list). The sample is applied before any expansion.

    ``simple``: the edges hold each pair once, as the store's do, so none is looked for. All but the approximate
    counts come from packed neighbour lists.
    """
    if not approx:
        return two_hop_lists(edges, fraction_percent, exclude_direct, seed, not as_list)
    e = both_ways(edges).select("src", "dst")
    e = e if simple else Scratch(edges.sparkSession).keep(e.distinct())
    first = e.where(h32("src", seed) * 100 < F.lit(fraction_percent) * F.lit(1 << 32)).select(F.col("src").alias("vid"), F.col("dst").alias("mid"))
    far = first.join(e.select(F.col("src").alias("mid"), F.col("dst").alias("x")), "mid").select("vid", "x").where("vid <> x")
    near = first.select("vid", F.col("mid").alias("x"))
    return far.unionByName(near).groupBy("vid").agg(F.approx_count_distinct("x", 0.02).alias("friends"))


def bfs_levels(edges: DataFrame, source: int, most: int | None = None) -> DataFrame:
    """(vid, hops) from a source over undirected edges, to all it reaches or ``most`` hops far; the frontier alone is expanded."""
    scratch = Scratch(edges.sparkSession)
    e = scratch.keep(both_ways(edges).select("src", "dst").distinct())
    seen = scratch.keep(edges.sparkSession.range(source, source + 1).select(F.col("id").alias("vid"), F.lit(0).alias("hops")))
    front = seen
    for step in count(1) if most is None else range(1, most + 1):
        new = front.select(F.col("vid").alias("src")).join(e, "src").select(F.col("dst").alias("vid")).distinct()
        new = scratch.keep(new.join(seen.select("vid"), "vid", "left_anti").withColumn("hops", F.lit(step)))
        if new.isEmpty():
            break
        seen, front = scratch.keep(seen.unionByName(new)), new
    return seen


def label_propagation(edges: DataFrame, iterations: int = 3) -> DataFrame:
    """(vid, label): each vertex takes its neighbours' most frequent label, ties to the least."""
    e = both_ways(edges).select("src", "dst", "w")
    labels = vertices(edges).withColumn("label", F.col("vid"))
    for _ in range(iterations):
        votes = e.join(labels.withColumnRenamed("vid", "src"), "src").groupBy("dst", "label").agg(F.sum("w").alias("n"))
        labels = votes.groupBy(F.col("dst").alias("vid")).agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("label"))
    return labels
