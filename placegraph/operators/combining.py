"""Merging of messages on their way: by partition, by machine, and up the machine tree through representatives.

Machines are numbered by leaf of a machine tree of ``levels`` levels below its root. ``partials`` are what the
machines hold for targets elsewhere: dst, md (the target's machine), m (the holder), n (messages merged into it)
and size (elements of its lists together). Every move is counted with the size of what is moved, whose lists
have grown by the merges below.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bytes of a message's head with its first value, and of a further list element.
HEAD, ELEMENT = 16, 8
#: What one message, or one of n merged messages with lists of ``size`` elements together, occupies.
SIZES = {
    "number": "16", "ids": "16 + 8 * (n - 1)", "lists": "16 + 8 * size", "set": "16 + 8 * size",
}
#: Applications by what their messages carry.
CARRIES = {"nr": "number", "rs": "number", "vdd": "number", "rlg": "ids", "tc": "lists", "tfl": "set"}


def on_machines(messages: DataFrame, placement: Sequence[int]) -> DataFrame:
    """Messages (src, dst, pi, pj, d) with ms and md, the machines of their ends."""
    at = F.lit(list(placement))
    return messages.withColumn("ms", F.element_at(at, F.col("pi") + 1)).withColumn("md", F.element_at(at, F.col("pj") + 1))


def partials(messages: DataFrame, kind: str, scope: str = "machine", lists: DataFrame | None = None) -> DataFrame:
    """(dst, md, m, n, size): one record for each target of a machine, or (``scope`` partition) of each of its partitions.

    ``messages``: src, dst, pi, ms, md, d. For sets ``lists`` (src, x) holds what each sender's message carries, and
    equal elements count once.
    """
    if scope not in ("machine", "partition"):
        raise ValueError("messages are merged by machine or by partition")
    own = ["pi"] if scope == "partition" else []
    keys = ["dst", "md", "ms", *own]
    if kind == "set":
        each = messages.join(lists, "src").select(*keys, "x").distinct()
        out = each.groupBy(*keys).agg(F.lit(1).cast("long").alias("n"), F.count("*").alias("size"))
    else:
        out = messages.groupBy(*keys).agg(F.count("*").alias("n"), F.sum("d").alias("size"))
    return out.select("dst", "md", F.col("ms").alias("m"), "n", "size")


def _representative(how: str, node: Column, depth: int, levels: int, bw: np.ndarray | None) -> Column:
    """Of a subtree that doesn't hold the target, as an aggregate over its holders."""
    if how == "static":  # the lowest leaf, whether it holds something or not
        return F.first(F.shiftleft(node, levels - depth)).cast("int")
    if how == "present":
        return F.min("m")
    if how == "best":  # the holder with the best link to the target
        at = F.lit([[float(x) for x in r] for r in bw])
        return F.max_by("m", F.struct(F.element_at(F.element_at(at, F.col("m") + 1), F.col("md") + 1), -F.col("m")))
    raise ValueError(how)


def merge_up(held: DataFrame, kind: str, levels: int, stages: Sequence[int], how: str = "present", bw: np.ndarray | None = None, elements: DataFrame | None = None, scratch=None) -> list[DataFrame]:
    """(stage, a, b, records, bytes): what each machine sends to each other one, stage by stage.

    ``stages``: depths of the subtrees that merge, deepest first. All holders in such a subtree send to one of
    them, unless the target is in the subtree: then nothing is merged there any more, and holders send to the
    target at the end, which is stage -1. For sets ``elements`` (dst, md, m, x) are merged along.
    """
    out = []
    keep = scratch.keep if scratch else (lambda df: df)
    for depth in stages:
        up = levels - depth
        node = F.shiftright("m", up)
        rows = held.withColumn("node", node).withColumn("home", F.shiftright("md", up) == F.col("node"))
        to = rows.where("not home").groupBy("dst", "md", "node").agg(_representative(how, F.col("node"), depth, levels, bw).alias("rep"))
        rows = keep(rows.join(to, ["dst", "md", "node"], "left").withColumn("rep", F.coalesce("rep", "m")))
        out.append(_flows(rows.where("m <> rep"), "rep", kind, depth))
        if kind == "set":
            elements = keep(elements.join(rows.select("dst", "md", "m", "rep"), ["dst", "md", "m"]).select("dst", "md", F.col("rep").alias("m"), "x").distinct())
            held = elements.groupBy("dst", "md", "m").agg(F.lit(1).cast("long").alias("n"), F.count("*").alias("size"))
        else:
            held = rows.groupBy("dst", "md", F.col("rep").alias("m")).agg(F.sum("n").alias("n"), F.sum("size").alias("size"))
        held = keep(held)
    return [*out, _flows(held.where("m <> md"), "md", kind, -1)]


def _flows(rows: DataFrame, to: str, kind: str, stage: int) -> DataFrame:
    sent = rows.select(F.col("m").alias("a"), F.col(to).alias("b"), F.expr(SIZES[kind]).cast("long").alias("bytes"))
    return sent.groupBy("a", "b").agg(F.count("*").alias("records"), F.sum("bytes").alias("bytes")).withColumn("stage", F.lit(stage))


def elements_of(messages: DataFrame, lists: DataFrame) -> DataFrame:
    """(dst, md, m, x): what the senders' machines hold for each target, equal elements once."""
    return messages.join(lists, "src").select("dst", "md", F.col("ms").alias("m"), "x").distinct()


def slower_levels(bw: np.ndarray, leaves: Sequence[int], levels: int) -> list[int]:
    """Depths (deepest first) of the subtrees whose machines reach each other faster, in the mean, than those outside."""
    out = []
    for depth in range(levels - 1, 0, -1):
        width, pairs = 1 << (levels - depth), {True: [], False: []}
        for i, a in enumerate(leaves):
            for j, b in enumerate(leaves):
                if i < j:
                    pairs[i // width == j // width].append(1 / bw[a, b])
        if pairs[True] and pairs[False] and np.mean(pairs[True]) < np.mean(pairs[False]) * (1 - 1e-9):
            out.append(depth)
    return out


def choices(bw: np.ndarray, leaves: Sequence[int], levels: int, most: int = 3) -> list[tuple[int, ...]]:
    """Sets of stages worth pricing: those at the boundaries where bandwidth falls most, and none (merging by machine alone)."""
    depths = slower_levels(bw, leaves, levels)
    falls = {}
    for d in depths:
        width = 1 << (levels - d)
        across = [1 / bw[leaves[i], leaves[j]] for i in range(len(leaves)) for j in range(i + 1, len(leaves)) if i // width != j // width and i // (2 * width) == j // (2 * width)]
        inside = [1 / bw[leaves[i], leaves[j]] for i in range(len(leaves)) for j in range(i + 1, len(leaves)) if i // width == j // width]
        falls[d] = np.mean(across) / np.mean(inside) if across and inside else 0.0
    best = sorted(sorted(falls, key=lambda d: -falls[d])[:most], reverse=True)
    return [c for k in range(len(best) + 1) for c in combinations(best, k)]
