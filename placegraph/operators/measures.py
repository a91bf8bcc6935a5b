"""Cost and accuracy measures over edges (src, dst, w) and an assignment (vid, pid)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.session import Scratch

from placegraph.functions.hashing import h32

#: Bytes of a message's head, and of an element of a list it carries.
MESSAGE, ELEMENT = 16, 8


def partition_hash(vertices: DataFrame, parts: int) -> DataFrame:
    """(vid, pid) by a uniform hash: no shuffle."""
    return vertices.withColumn("pid", F.shiftright(h32("vid") * parts, 32).cast("int"))


def partition_random(vertices: DataFrame, parts: int, seed: int = 42) -> DataFrame:
    return vertices.withColumn("pid", (h32("vid", seed) % parts).cast("int"))


def ids_of_ranks(vertices: DataFrame, parts: int, bits: int = 12) -> list[int]:
    """The ids of ranks ceil(i * n / parts), i from 1 to parts - 1, by counting ``bits`` bits of the ids at a time.

    Only ids that share a wanted one's higher bits are counted on; the driver sees at most parts * 2**bits counts a pass.
    """
    vertices = Scratch(vertices.sparkSession).stored(vertices)
    low, high, n = vertices.agg(F.min("vid"), F.max("vid"), F.count("vid")).first()
    if not n:
        return []
    shift = -(-(high - low).bit_length() // bits) * bits
    found = [(0, -(-i * n // parts)) for i in range(1, parts)]  # higher bits, and the rank among the ids that have them
    at = F.col("vid") - F.lit(low)
    while shift:
        some = F.shiftright(at, shift).isin(sorted({p for p, _ in found})) if shift < 63 else F.lit(True)
        shift -= bits
        counts = sorted(map(tuple, vertices.where(some).groupBy(F.shiftright(at, shift).alias("p")).count().collect()))
        new = []
        for head, rank in found:
            for p, c in counts:
                if p >> bits == head:
                    if rank <= c:
                        new.append((p, rank))
                        break
                    rank -= c
        found = new
    return [low + p for p, _ in found]


def partition_range(vertices: DataFrame, parts: int) -> DataFrame:
    """Contiguous ranges of ids by exact quantiles: the bounds are the ids of ranks ceil(i * n / parts)."""
    bounds = ids_of_ranks(vertices, parts)
    pid: Column = F.lit(0)
    for b in bounds:
        pid = pid + (F.col("vid") > b).cast("int")
    return vertices.withColumn("pid", pid.cast("int"))


def label_edges(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """Edges with pi and pj, the partitions of their ends."""
    a = assign.select(F.col("vid").alias("src"), F.col("pid").alias("pi"))
    b = assign.select(F.col("vid").alias("dst"), F.col("pid").alias("pj"))
    return edges.join(a, "src").join(b, "dst")


def cut_matrix(labelled: DataFrame) -> DataFrame:
    """(pi, pj, c): edges between each ordered pair of different partitions."""
    return labelled.where("pi <> pj").groupBy("pi", "pj").agg(F.sum("w").alias("c"))


def inner_edge_ratio(labelled: DataFrame) -> DataFrame:
    """One row: edges, inner, ier."""
    out = labelled.agg(F.count("*").alias("edges"), F.count(F.when(F.col("pi") == F.col("pj"), 1)).alias("inner_edges"))
    return out.withColumn("ier", F.round(F.col("inner_edges") / F.col("edges"), 6))


def level_cut_profile(labelled: DataFrame, levels: int) -> DataFrame:
    """(level, cut): edges between different nodes at each level of the bisection tree, in one pass."""
    sums = [F.sum(F.when(F.shiftright("pi", levels - h) != F.shiftright("pj", levels - h), F.col("w")).otherwise(0)).alias(f"l{h}") for h in range(levels + 1)]
    pairs = ", ".join(f"{h}, l{h}" for h in range(levels + 1))
    return labelled.agg(*sums).select(F.expr(f"stack({levels + 1}, {pairs}) as (level, cut)"))


def lca_level(a: Column, b: Column, levels: int) -> Column:
    """Depth of the lowest common ancestor of two leaves (root 0; equal leaves: ``levels``)."""
    x = a.bitwiseXOR(b)
    return F.when(x == 0, levels).otherwise(levels - F.length(F.bin(x))).cast("int")


def cut_by_lca_level(labelled: DataFrame, levels: int) -> DataFrame:
    """Mean cross edges of partition pairs by the level of their lowest common ancestor (all pairs count)."""
    by = labelled.where("pi <> pj").groupBy(lca_level(F.col("pi"), F.col("pj"), levels).alias("lca")).agg(F.sum("w").alias("c"))
    pairs = F.expr(f"shiftleft(1L, {2 * levels} - lca - 1)")  # ordered pairs at a level: 2^lca * 2 * (2^(L-lca-1))^2
    return by.select("lca", F.col("c").cast("long").alias("c"), F.round(F.col("c") / pairs, 6).alias("mean_c"))


def balance(assign: DataFrame) -> DataFrame:
    """One row: partitions, largest, mean and their ratio."""
    s = assign.groupBy("pid").agg(F.count("*").alias("n"))
    return s.agg(F.count("*").alias("partitions"), F.max("n").alias("largest"), F.round(F.max("n") / F.avg("n"), 6).alias("imbalance"))


def pair_transfer_time(cut: DataFrame, placement: DataFrame, bandwidth: DataFrame, bytes_per_edge: int) -> DataFrame:
    """(pi, pj, secs): bytes over the bandwidth (MB/s) between the machines; 0 on one machine. ``bandwidth``: a, b in both orders."""
    a = placement.select(F.col("pid").alias("pi"), F.col("mid").alias("a"))
    b = placement.select(F.col("pid").alias("pj"), F.col("mid").alias("b"))
    j = cut.join(F.broadcast(a), "pi").join(F.broadcast(b), "pj").join(F.broadcast(bandwidth), ["a", "b"], "left")  # a row a partition, a machine pair
    return j.select("pi", "pj", F.when(F.col("a") == F.col("b"), 0.0).otherwise(F.col("c") * bytes_per_edge / (F.col("mbps") * 1e6)).alias("secs"))


def improvement(base: Column, ours: Column) -> Column:
    """Percent saved against the base."""
    return F.when(base == 0, 0.0).otherwise(F.round((base - ours) * 100.0 / base, 4))


def speedup(baseline: Column, ours: Column) -> Column:
    """Times faster than the baseline (baseline over ours)."""
    return F.round(baseline / ours, 4)


def shuffled_bytes(spark) -> int:
    """Bytes that all executors of the session have written to shuffles so far."""
    every = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(every.apply(i).totalShuffleWrite() for i in range(every.size()))


def summarize_runs(runs: DataFrame, value: str, *keys: str) -> DataFrame:
    """Mean and range of repeated runs."""
    return runs.groupBy(*keys).agg(F.count("*").alias("runs"), F.round(F.avg(value), 6).alias("mean"), F.min(value).alias("least"), F.max(value).alias("most"))


def replay_transfers(transfers: DataFrame) -> DataFrame:
    """FIFO links: transfers (eid, link, arrival, service in whole microseconds) with their finish times.

    finish = work so far + the largest wait that any earlier arrival imposes: two windows, no loop.
    """
    order = Window.partitionBy("link").orderBy("arrival", "eid")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    s = transfers.withColumn("work", F.sum("service").over(upto))
    s = s.withColumn("finish", F.col("work") + F.max(F.col("arrival") - (F.col("work") - F.col("service"))).over(upto))
    return s.select("eid", "link", "arrival", "service", "finish", (F.col("finish") - F.col("arrival") - F.col("service")).alias("delay"))


def io_timeline(transfers: DataFrame, width: str = "1 hour") -> DataFrame:
    """Bytes a second of each machine in tumbling windows."""
    w = transfers.groupBy(F.window("ts", width).start.alias("start"), "mid").agg(F.sum("bytes").alias("bytes"))
    return w


def machines_of(labelled: DataFrame, placement: DataFrame) -> DataFrame:
    """Edges with ms and md, the machines of their ends."""
    a = placement.select(F.col("pid").alias("pi"), F.col("mid").alias("ms"))
    b = placement.select(F.col("pid").alias("pj"), F.col("mid").alias("md"))
    return labelled.join(F.broadcast(a), "pi").join(F.broadcast(b), "pj")


def transfers_by_level(messages: DataFrame, levels: int, combining: str) -> DataFrame:
    """(level, records): transfers whose machines' lowest common ancestor is at the level.

    ``messages``: dst, ms, md, with machines numbered by leaf of the machine tree. ``raw`` counts every
    message between machines, ``local`` one for each (machine, target), ``hier`` merges partial results
    at each ancestor before they go on: at a node they cross once if both its sides hold some, so the
    number at a level is a difference of distinct counts.
    """
    cross = messages.where("ms <> md")
    if combining == "raw":
        return cross.groupBy(lca_level(F.col("ms"), F.col("md"), levels).alias("level")).agg(F.count("*").alias("records"))
    pairs = cross.select("dst", "ms", "md").distinct()
    if combining == "local":
        return pairs.groupBy(lca_level(F.col("ms"), F.col("md"), levels).alias("level")).agg(F.count("*").alias("records"))
    holders = pairs.select("dst", F.explode(F.array("ms", "md")).alias("m")).distinct()
    out = None
    for h in range(levels - 1, -1, -1):
        up = holders.groupBy("dst", F.shiftright("m", 1).alias("p")).agg(F.count("*").alias("n"))
        step = up.agg(F.sum(F.col("n") - 1).alias("records")).select(F.lit(h).alias("level"), F.coalesce("records", F.lit(0)).alias("records"))
        out = step if out is None else out.unionByName(step)
        holders = up.select("dst", F.col("p").alias("m"))
    return out.where("records > 0")


def partition_sizes(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """(pid, vertices, edges, bytes) of the adjacency form: an id and a degree for each vertex, an id for each edge.

    ``edges`` have pi, the partition of their source; ``vertices`` have pid.
    """
    n = vertices.groupBy("pid").agg(F.count("*").alias("vertices"))
    m = edges.groupBy(F.col("pi").alias("pid")).agg(F.count("*").alias("edges"))
    both = n.join(m, "pid", "left").select("pid", "vertices", F.coalesce("edges", F.lit(0)).cast("long").alias("edges"))
    return both.withColumn("bytes", 2 * ELEMENT * F.col("vertices") + ELEMENT * F.col("edges"))


def disk_io(sizes: DataFrame, memory_bytes: int, message_bytes: int = MESSAGE) -> DataFrame:
    """(pid, read, spilled, fits): a superstep reads each partition once; what doesn't fit beside its messages is written and read again."""
    need = F.col("bytes") + F.col("edges") * message_bytes
    over = F.greatest(need - F.lit(memory_bytes), F.lit(0)).cast("long")
    return sizes.select("pid", F.col("bytes").alias("read"), (2 * over).alias("spilled"), (over == 0).alias("fits"))


def colocated_partitions(placement: DataFrame) -> DataFrame:
    """(mid, partitions, contiguous): whether a machine's partitions are one range of leaves, so their ancestor is theirs alone."""
    s = placement.groupBy("mid").agg(F.count("*").alias("partitions"), F.min("pid").alias("lo"), F.max("pid").alias("hi"))
    return s.select("mid", "partitions", (F.col("hi") - F.col("lo") + 1 == F.col("partitions")).alias("contiguous"))


def clustering_coefficient(triangles: DataFrame, degrees: DataFrame) -> DataFrame:
    """(vid, degree, coefficient): closed share of each vertex's neighbour pairs; 0 below two neighbours.

    ``triangles``: vid, triangles; ``degrees``: vid, degree (undirected, without repeats).
    """
    j = degrees.join(triangles, "vid", "left")
    pairs = F.col("degree") * (F.col("degree") - 1)
    return j.select("vid", "degree", F.when(pairs > 0, F.round(2 * F.coalesce("triangles", F.lit(0)) / pairs, 6)).otherwise(0.0).alias("coefficient"))


def live_edges(labelled: DataFrame, levels: int) -> DataFrame:
    """(level, live, settled): edges inside one node of a level, which deeper levels still work on, and those cut before.

    Settled edges join nodes that no longer exchange anything: live never grows with the level.
    """
    shared = F.when(F.col("pi") == F.col("pj"), levels).otherwise(lca_level(F.col("pi"), F.col("pj"), levels))
    sums = [F.coalesce(F.sum((shared >= h).cast("long")), F.lit(0)).alias(f"l{h}") for h in range(levels + 1)]
    pairs = ", ".join(f"{h}, l{h}, n - l{h}" for h in range(levels + 1))
    return labelled.agg(F.count("*").alias("n"), *sums).select(F.expr(f"stack({levels + 1}, {pairs}) as (level, live, settled)"))
