"""The experiments: simulated machines, exactly counted transfers, modelled times."""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.functions.hashing import h32
from placegraph.operators import combining as C
from placegraph.operators import measures as M
from placegraph.operators import network as N
from placegraph.plans import trees as T
from placegraph.session import Scratch

APPS = ("vdd", "rs", "nr", "rlg", "tc", "tfl")
#: Model of a machine: records it handles and bytes its disk moves in a second.
RECORDS_S, DISK_S = 20e6, 100e6


def matrix(bandwidth: DataFrame, n: int) -> np.ndarray:
    return T.bandwidth_matrix([(r["a"], r["b"], r["mbps"]) for r in bandwidth.collect()], n)  # N * N numbers


def topologies(spark: SparkSession, n: int = 8) -> dict[str, DataFrame]:
    q = n // 4
    return {
        "t1": N.topology_flat(spark, n),
        "t2_2_1": N.topology_tree(spark, [n // 2] * 2, 1),
        "t2_4_1": N.topology_tree(spark, [q] * 4, 1),
        "t2_4_2": N.topology_tree(spark, [q] * 4, 2),
        "t3": N.topology_halfspeed(spark, n, n // 4),
    }


def placements(bw: np.ndarray, levels: int, seed: int = 42) -> dict[str, list[int]]:
    """Machine of each partition: blind (dealt at random, equally many to each), aware (machine tree: siblings share a machine), and by number."""
    n, parts = len(bw), 1 << levels
    blind = [0] * parts
    for k, p in enumerate(np.random.default_rng(seed).permutation(parts).tolist()):
        blind[p] = k % n
    return {"blind": blind, "aware": T.map_trees(levels, T.build_mtree(bw)), "number": [p % n for p in range(parts)]}


def app_messages(app: str, edges: DataFrame, labelled: DataFrame, parts: int) -> DataFrame:
    """(src, dst, pi, pj, d): the messages of one superstep of an application, with the number of elements each carries."""
    if app == "vdd":  # vertices report their degree to the owner of the bucket
        deg = edges.groupBy("src").agg(F.count("*").alias("d")).join(labelled.select("src", "pi").distinct(), "src")
        return deg.select("src", F.col("d").alias("dst"), "pi", (F.col("d") % parts).cast("int").alias("pj"), F.lit(1).cast("long").alias("d"))
    ends = labelled.select("src", "dst", "pi", "pj")
    both = ends if app == "rlg" else ends.unionByName(ends.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("pj").alias("pi"), F.col("pi").alias("pj")))
    m = both.join(both.groupBy("src").agg(F.count("*").alias("d")), "src")
    if app == "rs":
        return m.where(h32("src", 42) % 100 == 0)
    if app == "tfl":
        return m.where(h32("dst", 42) * 100 < F.lit(10) * F.lit(1 << 32))
    return m


def neighbour_lists(labelled: DataFrame) -> DataFrame:
    """(src, x): what a two-hop message carries."""
    return labelled.select("src", F.col("dst").alias("x")).unionByName(labelled.select(F.col("dst").alias("src"), F.col("src").alias("x"))).distinct()


def _raw(messages: DataFrame, kind: str) -> DataFrame:
    """(a, b, records, bytes) of messages sent one by one, those inside a machine included."""
    one = "16 + 8 * d" if kind in ("lists", "set") else "16"
    sent = messages.select(F.col("ms").alias("a"), F.col("md").alias("b"), F.expr(one).cast("long").alias("bytes"))
    return sent.groupBy("a", "b").agg(F.count("*").alias("records"), F.sum("bytes").alias("bytes"))


def _merged(held: DataFrame, kind: str) -> DataFrame:
    sent = held.select(F.col("m").alias("a"), F.col("md").alias("b"), F.expr(C.SIZES[kind]).cast("long").alias("bytes"))
    return sent.groupBy("a", "b").agg(F.count("*").alias("records"), F.sum("bytes").alias("bytes"))


def flows(messages: DataFrame, app: str, placement: list[int], combining: str, lists: DataFrame | None = None) -> list[tuple[int, int, int, int]]:
    """(a, b, records, bytes) between all machines (a = b: stays there), a row for each pair.

    ``combining``: raw, local (by machine) or partition (each partition by itself).
    """
    kind = C.CARRIES[app]
    on = C.on_machines(messages, placement)
    rows = _raw(on, kind) if combining == "raw" else _merged(C.partials(on, kind, "partition" if combining == "partition" else "machine", lists), kind)
    return [(r["a"], r["b"], r["records"], r["bytes"]) for r in rows.collect()]


def hier_flows(messages: DataFrame, app: str, placement: list[int], tree: T.Node, stages: tuple[int, ...], how: str = "present", bw: np.ndarray | None = None, lists: DataFrame | None = None, scratch: Scratch | None = None) -> list[tuple[int, int, int, int, int]]:
    """(stage, a, b, records, bytes) of merging up the machine tree at the given depths; machines by their own numbers."""
    leaves, kind = tree.leaves(), C.CARRIES[app]
    levels = max(1, (len(leaves) - 1).bit_length())
    turn = {m: i for i, m in enumerate(leaves)}
    on = C.on_machines(messages, [turn[m] for m in placement]).where("ms <> md")
    elements = scratch.keep(C.elements_of(on, lists)) if kind == "set" else None
    held = C.partials(on, kind, "machine", lists)
    held = scratch.keep(held) if scratch else held
    links = None if bw is None else bw[np.ix_(leaves, leaves)]
    out = functools.reduce(DataFrame.unionByName, C.merge_up(held, kind, levels, stages, how, links, elements, scratch))
    return [(r["stage"], leaves[r["a"]], leaves[r["b"]], r["records"], r["bytes"]) for r in out.collect()]  # a row for each stage and pair


def prices(sent: list[tuple[int, int, int, int]], bw: np.ndarray, at_rest: list[tuple[int, int]] | None = None, stored: list[tuple[int, int, int]] = ()) -> dict:
    """Records and bytes between machines; seconds of transfer, of the slowest machine and of all; bytes on disks.

    ``sent``: (a, b, records, bytes); ``at_rest``: (machine, bytes of its partitions); ``stored``: (machine, records,
    bytes) of messages that it writes and reads again before they leave or are used.
    """
    n = len(bw)
    send, work, disk = np.zeros(n), np.zeros(n), np.zeros(n)
    records = volume = 0
    for a, b, k, x in sent:
        if a != b:
            send[a] += x / (bw[a, b] * 1e6)
            records, volume = records + k, volume + x
    for m, x in at_rest or ():
        disk[m] += x
    for m, k, x in stored:
        work[m] += k / RECORDS_S
        disk[m] += 2 * x
    each = send + work + disk / DISK_S
    return {"records": int(records), "bytes": int(volume), "transfer_s": float(send.sum()), "response_s": float(each.max(initial=0)), "machine_s": float(each.sum()), "disk": int(disk.sum())}


OPTIONS = {"o1": ("blind", "raw"), "o2": ("aware", "raw"), "o3": ("blind", "local"), "o4": ("aware", "local"), "full": ("aware", "hier")}


def best_merging(messages: DataFrame, app: str, placement: list[int], tree: T.Node, bw: np.ndarray, lists: DataFrame | None, scratch: Scratch, how: str = "present") -> tuple[tuple[int, ...], list[tuple[int, int, int, int]]]:
    """The stages of least transfer time among the choices (none is one of them), and their flows: the plan by the cost model."""
    leaves = tree.leaves()
    levels = max(1, (len(leaves) - 1).bit_length())
    priced = []
    for stages in C.choices(bw, leaves, levels):
        sent = [x[1:] for x in hier_flows(messages, app, placement, tree, stages, how, bw, lists, scratch)]
        priced.append((prices(sent, bw)["transfer_s"], len(stages), stages, sent))
    _, _, stages, sent = min(priced, key=lambda x: x[:3])
    return stages, sent


def run_costs(spark: SparkSession, edges: DataFrame, assign: DataFrame, levels: int, bandwidth: dict[str, np.ndarray], apps=APPS, options=tuple(OPTIONS)) -> list[tuple]:
    """Rows as in ``COSTS`` of every combination of application, topology and option."""
    scratch = Scratch(spark)
    labelled = scratch.keep(M.label_edges(edges, assign))
    sizes = [(r["pid"], r["bytes"]) for r in M.partition_sizes(labelled, assign).collect()]  # a row for each partition
    lists = scratch.keep(neighbour_lists(labelled)) if "tfl" in apps else None
    out = []
    for app in apps:
        msg = scratch.keep(app_messages(app, edges, labelled, 1 << levels))
        for name, bw in bandwidth.items():
            tree, place = T.build_mtree(bw), placements(bw, levels)
            for opt in options:
                where, how = OPTIONS[opt]
                at_rest = [(place[where][p], b) for p, b in sizes]
                own = flows(msg, app, place[where], "raw" if how == "raw" else "local", lists)
                stages, sent = best_merging(msg, app, place[where], tree, bw, lists, scratch) if how == "hier" else ((), own)
                c = prices(sent, bw, at_rest, [(a, k, x) for a, _, k, x in own])
                out.append((app, name, opt, c["records"], c["bytes"], round(c["transfer_s"], 9), round(c["response_s"], 9), round(c["machine_s"], 9), c["disk"], ",".join(map(str, stages))))
    return out


COSTS = "app string, topology string, opt string, records long, bytes long, transfer_s double, response_s double, machine_s double, disk_bytes long, stages string"
