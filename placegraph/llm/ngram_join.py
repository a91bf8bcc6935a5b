"""Exact n-gram Jaccard self-join by T-occurrence search.

A document's set holds its distinct word shingles as 64-bit hashes; documents with equal sets are
one node (the hash of the set), so groups of exact copies cost one search. Two nodes link when
100 * intersection >= percent * union, which asks them to share T shingles.

1. *Common shingles.* One pass over the text yields each document's node; a second one counts the
   shingles that would lead the sets in the order of hashes. The most common ones (a bounded list)
   are put last in the order of shingles. Any order gives exact results; this one keeps widely
   shared passages from bringing unrelated documents together.
2. *Candidates.* A node that links to another must share one of its first n - T + 1 shingles in
   that order with it. These postings are dealt by key in packed rows. Pairs are counted in short lists and
   kept if they share as many first shingles as a link needs at least; nodes of a long list are chained in
   order of size. The components of these edges hold every pair that can link.
3. *T-occurrence search.* Each component (dealt to cells of bounded size) gets the texts of its nodes.
   A search visits its nodes: the inverted lists of the node's shingles are split by DivideSkip's
   rule into short ones, merged with a heap, and the longest, probed by binary search until T is
   reached or out of reach. Nodes that are found leave the lists, so that a group of thousands of
   near copies takes about as many searches of its small rest, not all its pairs.
4. Components of the verified links give the classes.

Null or empty text, or text without words: empty set, linked with nothing. Very long texts are hashed in
blocks. Every row is a document of its own: rows of one ``doc_id`` and different texts are linked by their
texts alone, repeated rows are in one class. Ties and extra columns, whatever their names, don't matter;
an empty table has no classes; rows with a null ``doc_id`` take part in no group and are returned with
``component_id`` null. A 64-bit collision of two sets or shingles is possible and ignored (about
n * n / 2**65 for n of them).
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections.abc import Callable, Iterator
from heapq import merge

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.postings import EDGES, FLUSH, PACKED, Packer, buckets_for, candidate_edges, cells, share_needed
from placegraph.llm.tables import fresh, row_key, small
from placegraph.llm.textkit import as_bytes, runs, shingle_sets, text_slices, tidy, tidy_group
from placegraph.operators.components import connected_components
from placegraph.session import Scratch

#: Shingles kept in the list of common ones (8 bytes each, broadcast), and nodes that must share one; they bear on speed alone.
MOST_COMMON, COMMON_FROM = 1 << 20, 3
#: Nodes in a block of a candidate group; a cell holds two blocks.
CELL_BLOCK = 2048
#: Documents of one node beyond which it counts as hot.
HOT_NODE = 4096
#: Node ids broadcast to pick texts; beyond that an ordinary join.
MOST_BROADCAST = 1 << 20
#: Nodes a task remembers as done.
SEEN = 200_000
#: DivideSkip: long lists number T / (MU * log2(longest) + 1).
MU = 0.0085


def node_of(s: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63)


def _sets(batch: pa.RecordBatch, size: int) -> list[np.ndarray]:
    return shingle_sets([t.lower() for t in as_bytes(batch.column("text"))], size)


def _first_pass(size: int) -> Callable:
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                sets = _sets(part, size)
                nodes = [node_of(s) if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("row"), pa.array(list(map(len, sets)), pa.int64()), pa.array(nodes, pa.int64())], names=["doc_id", "row", "n", "node"])

    return tidy(of)


def _leading(size: int, percent: int, n_buckets: int) -> Callable:
    """Packed counts of the shingles that would lead their sets in plain order."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, seen, held, rows = Packer(n_buckets), set(), [], 0

        def counted() -> Iterator[pa.RecordBatch]:
            if held:
                keys, times = np.unique(np.concatenate(held), return_counts=True)
                yield from out.add(keys, np.zeros(len(keys)), times)

        for batch in batches:
            for part in text_slices(batch):
                for s in _sets(part, size):
                    if len(s) and (node := node_of(s)) not in seen:
                        seen.add(node)
                        held.append(s[: len(s) - share_needed(len(s), percent) + 1])
                        rows += len(held[-1])
            if rows > FLUSH:
                yield from counted()
                held, rows = [], 0
            if len(seen) > SEEN:
                seen.clear()
        yield from counted()
        yield from out.flush()

    return tidy(of)


def _common(table: pa.Table) -> pa.Table:
    """Keys of a bucket that many nodes have, with their number."""
    k = np.frombuffer(b"".join(table.column("keys").to_pylist()), np.uint64)
    c = np.frombuffer(b"".join(table.column("sizes").to_pylist()), np.int32).astype(np.int64)
    order = np.argsort(k, kind="stable")
    k, c = k[order], c[order]
    first = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1]))) if len(k) else np.zeros(0, np.int64)
    times = np.add.reduceat(c, first) if len(k) else c
    some = times >= COMMON_FROM
    return pa.table({"key": pa.array(k[first][some].view(np.int64)), "times": pa.array(times[some], pa.int64())})


def _second_pass(size: int, percent: int, n_buckets: int, common: np.ndarray) -> Callable:
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, seen = Packer(n_buckets), set()
        for batch in batches:
            for part in text_slices(batch):
                for s in _sets(part, size):
                    n = len(s)
                    if not n or (node := node_of(s)) in seen:
                        continue
                    seen.add(node)
                    keep = n - share_needed(n, percent) + 1
                    if len(common):
                        last = common[np.minimum(np.searchsorted(common, s), len(common) - 1)] == s
                        s = np.concatenate((s[~last], s[last]))
                    yield from out.add(s[:keep], np.full(keep, node), np.full(keep, n))
            if len(seen) > SEEN:
                seen.clear()
        yield from out.flush()

    return tidy(of)


class Lists:
    """Inverted lists over the nodes of a cell that have not been found yet."""

    def __init__(self, sets: list[np.ndarray], alive: np.ndarray):
        self.nodes = np.flatnonzero(alive)
        keys = np.concatenate([sets[i] for i in self.nodes]) if len(self.nodes) else np.zeros(0, np.uint64)
        owner = np.repeat(self.nodes, [len(sets[i]) for i in self.nodes])
        order = np.argsort(keys, kind="stable")
        self.owner, keys = owner[order], keys[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
        self.keys, self.bounds = keys[first], np.append(first, len(keys))

    def of(self, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bounds of the lists of the given shingles, without those that have none."""
        if not len(self.keys):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(self.keys, s), len(self.keys) - 1)
        at = at[self.keys[at] == s]
        return self.bounds[at], self.bounds[at + 1]


def t_occurrence(lists: Lists, s: np.ndarray, n_of: np.ndarray, percent: int, alive: np.ndarray) -> list[int]:
    """Living nodes whose sets link to ``s``: merge the short lists, probe the long ones (DivideSkip)."""
    lo, hi = lists.of(s)
    n = len(s)
    least = share_needed(n, percent)
    if len(lo) < least:
        return []
    sizes = hi - lo
    order = np.argsort(sizes, kind="stable")
    n_long = min(int(least / (MU * math.log2(max(2, int(sizes.max()))) + 1)), least - 1, len(lo))
    cut = len(lo) - n_long
    short, long = order[:cut], order[cut:]
    owner = lists.owner
    counts: dict[int, int] = {}
    if int(sizes[short].sum()) <= 4096:
        for i in merge(*(owner[lo[k] : hi[k]].tolist() for k in short)):
            counts[i] = counts.get(i, 0) + 1
    else:  # the same merge for long inputs: equal ids meet by sorting blocks
        ids, times = np.unique(np.concatenate([owner[lo[k] : hi[k]] for k in short]), return_counts=True)
        counts = dict(zip(ids.tolist(), times.tolist(), strict=True))
    probes = [(int(lo[k]), int(hi[k])) for k in long]
    found = []
    for i, c in counts.items():
        if not alive[i]:
            continue
        m = int(n_of[i])
        need = -(-percent * (n + m) // (100 + percent))
        if min(n, m) < need or c + len(probes) < need:
            continue
        left = len(probes)
        for a, b in probes:
            if c >= need or c + left < need:
                break
            left -= 1
            at = bisect_left(owner, i, a, b)
            c += at < b and owner[at] == i
        if c >= need:
            found.append(i)
    return found


def linked_pairs(sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Links that join the same nodes as all links of these sets (a spanning forest)."""
    n_of = np.fromiter(map(len, sets), np.int64, len(sets))
    alive = n_of > 0
    lists, built = Lists(sets, alive), int(alive.sum())
    out = []
    for root in range(len(sets)):
        if not alive[root]:
            continue
        alive[root] = False
        queue = [root]
        while queue:
            at = queue.pop()
            left = int(alive.sum())
            if not left:
                break
            if left * 2 < built:
                lists, built = Lists(sets, alive), left
            for other in t_occurrence(lists, sets[at], n_of, percent, alive):
                alive[other] = False
                out.append((at, other))
                queue.append(other)
    return out


def _search(size: int, percent: int) -> Callable:
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in runs(batches, "cell", 1024):
            sets: list[np.ndarray] = []
            for batch in table.select(["text"]).to_batches():
                for part in text_slices(batch):
                    sets += _sets(part, size)
            nodes = np.array([node_of(s) for s in sets], np.int64)  # of the text at hand: ids may repeat
            cell = table.column("cell").to_numpy()
            bounds = [0, *(np.flatnonzero(cell[1:] != cell[:-1]) + 1).tolist(), len(cell)]
            pairs = [(lo + a, lo + b) for lo, hi in zip(bounds, bounds[1:], strict=False) for a, b in linked_pairs(sets[lo:hi], percent)]
            a, b = np.array(pairs, np.int64).reshape(-1, 2).T
            yield pa.RecordBatch.from_arrays([pa.array(nodes[a], pa.int64()), pa.array(nodes[b], pa.int64())], schema=schema)

    return tidy(of)


def _classes(docs: DataFrame, size: int, percent: int, scratch: Scratch) -> DataFrame:
    """doc_id, row (its key), n and root (of the class; null without words) of each row, and the root's least doc_id."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key("doc_id", "text").alias("row"), F.col("text").cast("string").alias("text"))
    own = scratch.keep(docs.mapInArrow(_first_pass(size), "doc_id long, row long, n long, node long"))
    total = own.agg(F.sum("n")).first()[0] or 0
    n_buckets = buckets_for(total * (100 - percent) // 100, 2 * spark.sparkContext.defaultParallelism)
    heavy = docs.mapInArrow(_leading(size, percent, n_buckets), PACKED).groupBy("bucket").applyInArrow(tidy_group(_common), "key long, times long")
    heavy = heavy.orderBy(F.desc("times"), "key").limit(MOST_COMMON).select("key").toArrow().column(0).to_numpy()
    common = np.sort(heavy.astype(np.int64).view(np.uint64))
    scratch.settle()
    packed = docs.mapInArrow(_second_pass(size, percent, n_buckets, common), PACKED)
    groups = connected_components(candidate_edges(packed, percent), scratch=scratch)
    groups = scratch.keep(groups.select(F.col("vid").alias("node"), F.col("component").alias("grp")))
    scratch.settle()
    reps = own.where("node is not null and doc_id is not null").groupBy("node").agg(F.min("row").alias("row")).join(groups, "node")
    reps = scratch.keep(reps)
    dealt, _ = small(cells(reps, CELL_BLOCK).select("row", "cell"), MOST_BROADCAST)
    texts = docs.join(dealt, "row").select("cell", "text")
    links = texts.repartition("cell").sortWithinPartitions("cell").mapInArrow(_search(size, percent), EDGES)
    classes = connected_components(links, scratch=scratch)
    scratch.settle()
    nodes = own.where("node is not null").groupBy("node").agg(F.min("doc_id").alias("least"))
    named = nodes.join(classes.withColumnRenamed("vid", "node"), "node", "left").withColumn("root", F.coalesce("component", "node"))
    least = named.where("component is not null").groupBy("root").agg(F.min("least").alias("of_all"))  # the rest are alone
    merged = named.join(least, "root", "left").select("node", "root", F.coalesce("of_all", "least").alias("least"))
    # copies of one text may be a large part of all rows; such nodes are few and their rows aren't dealt by node
    hot, _ = small(scratch.keep(own.where("node is not null").groupBy("node").agg(F.count("*").alias("times")).where(F.col("times") > HOT_NODE).select("node")), MOST_BROADCAST)
    merged = scratch.keep(merged)
    few, _ = small(scratch.keep(merged.join(hot, "node", "left_semi")), MOST_BROADCAST)
    back = [own.join(few, "node"), own.join(hot, "node", "left_anti").join(merged, "node", "left")]
    return back[0].select("doc_id", "row", "n", "root", "least").unionByName(back[1].select("doc_id", "row", "n", "root", "least"))


def ngram_jaccard_classes(docs: DataFrame, size: int = 5, percent: int = 75, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id): the class of each document under links of ``percent`` Jaccard or more.

    ``docs`` needs ``doc_id`` and ``text``. See the module's text for the method and the edge cases.
    """
    out = _classes(docs, size, percent, scratch or Scratch(docs.sparkSession))
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("least", "doc_id")).alias("component_id"))


def keep_one_of_each(docs: DataFrame, size: int = 5, percent: int = 75) -> DataFrame:
    """``docs`` with one row of each class, the first by doc_id (and contents).

    Rows without words or without an id stay. Of rows that repeat (id and text) one stays.
    """
    scratch, key = Scratch(docs.sparkSession), fresh(docs, "row")
    own = scratch.keep(_classes(docs, size, percent, scratch).where("doc_id is not null and root is not null"))
    first = own.groupBy("root").agg(F.min(F.struct("doc_id", "row")).alias("first")).select(F.col("first.row").alias("row"))
    gone, _ = small(scratch.keep(own.select("row").distinct().join(first, "row", "left_anti").withColumnRenamed("row", key)), MOST_BROADCAST)
    out = docs.withColumn(key, row_key("doc_id", "text")).join(gone, key, "left_anti")
    again, n = small(scratch.keep(own.groupBy("row").agg(F.count("*").alias("times")).where("times > 1").select(F.col("row").alias(key))), MOST_BROADCAST)
    if n:  # rows that are there more than once
        out = out.join(again, key, "left_anti").unionByName(out.join(again, key, "left_semi").dropDuplicates([key]))
    return out.select(docs.columns)
