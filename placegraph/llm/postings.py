"""Packed inverted lists: (key, node) pairs grouped by key with few, large shuffle rows.

A task keeps its postings in numpy arrays and hands them on as byte strings, one row for each
bucket of the key space; a bucket's task sorts them once. Thousands of postings make one row, so
neither the shuffle nor the sort works on single postings.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.tables import small
from placegraph.llm.textkit import tidy, tidy_group

#: A task hands its postings on whenever it holds so many.
FLUSH = 1_000_000
#: Postings that a bucket should hold on average.
PER_BUCKET = 1_000_000
#: Groups of several blocks whose sizes are broadcast; beyond that an ordinary join.
MOST_GROUPS = 1 << 18
#: Entries of a list that are compared in pairs; longer ones are dealt by parts of their signatures first.
LONG = 2048
#: Lists whose pairs are counted: the first bound at which a posting makes ``PAIRS_EACH`` pairs at most (on average), or the last one; rows of a batch of pairs.
SHORT, PAIRS_EACH, ROWS = (256, 128, 64, 32), 16, 1 << 18
PACKED = "bucket int, keys binary, nodes binary, sizes binary"
_ARROW = pa.schema([("bucket", pa.int32()), ("keys", pa.binary()), ("nodes", pa.binary()), ("sizes", pa.binary())])
EDGES = "src long, dst long"
_EDGES = pa.schema([("src", pa.int64()), ("dst", pa.int64())])


def buckets_for(n_postings: int, least: int) -> int:
    return max(least, -(-n_postings // PER_BUCKET))


class Packer:
    """Collects postings in a task and turns them into packed rows."""

    def __init__(self, n_buckets: int):
        self.n, self.held, self.rows = n_buckets, [], 0

    def add(self, keys: np.ndarray, nodes: np.ndarray, sizes: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.held.append((keys.astype(np.uint64), nodes.astype(np.int64), sizes.astype(np.int32)))
        self.rows += len(keys)
        if self.rows >= FLUSH:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self.rows:
            return
        k, d, s = (np.concatenate(x) for x in zip(*self.held, strict=True))
        self.held, self.rows = [], 0
        b = (k >> np.uint64(24)) % np.uint64(self.n)
        order = np.argsort(b, kind="stable")
        at, where = np.unique(b[order], return_index=True)
        ends = [*where[1:].tolist(), len(order)]
        rows = [(int(x), k[order[i:j]].tobytes(), d[order[i:j]].tobytes(), s[order[i:j]].tobytes()) for x, i, j in zip(at, where.tolist(), ends, strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _ARROW.types, strict=True)], schema=_ARROW)


def share_needed(n: int, percent: int) -> int:
    """The least overlap of a set of n with any partner."""
    return -(-percent * n // 100)


def counted_pairs(percent: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For a bucket: (src, dst, c, least) of pairs of nodes that share keys of it, and how many they must share in all buckets.

    The keys of a node are the first n - T + 1 of its set, in one order for all nodes (T: :func:`share_needed`). Of two sets,
    let the first part of x end earlier: what they share up to there is in both first parts, and beyond it x has T - 1 keys.
    So sets that link share c of their first keys with c + T - 1 >= the overlap a link asks for, where T is that of the larger set.

    Pairs are counted in lists of up to ``SHORT`` nodes (shorter ones where these make too many pairs). Longer lists are
    chained in order of size (:func:`chained`), with nothing to reach: no pair is lost, and a list of m nodes makes m - 1 edges at most.
    """

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [tuple(np.frombuffer(b"".join(b.column(c).to_pylist()), t) for c, t in (("keys", np.uint64), ("nodes", np.int64), ("sizes", np.int32))) for b in batches]
        k, d, s = (np.concatenate(c) for c in zip(*held, strict=True))
        del held
        order = np.argsort(k, kind="stable")
        same = np.concatenate(([False], k[order][1:] == k[order][:-1], [False]))
        order = order[same[1:] | same[:-1]]
        k, d, s = k[order], d[order], s[order].astype(np.int64)
        order = np.lexsort((d, s, k))
        k, d, s = k[order], d[order], s[order]
        new = np.concatenate(([True], (k[1:] != k[:-1]) | (d[1:] != d[:-1])))[: len(k)]  # several tasks may have sent a node
        k, d, s = k[new], d[new], s[new]
        number = np.cumsum(np.concatenate(([True], k[1:] != k[:-1]))[: len(k)]) - 1
        sizes = np.bincount(number, minlength=1)
        most = next(m for m in SHORT if m == SHORT[-1] or (sizes[sizes <= m] * (sizes[sizes <= m] - 1) // 2).sum() <= PAIRS_EACH * len(k))
        few = sizes[number] <= most
        pair = chained(k[~few], d[~few], s[~few], percent)
        if len(pair):
            yield _pair_rows(pair[:, 0], pair[:, 1], np.zeros(len(pair), np.int64), np.zeros(len(pair), np.int64))
        number, s = number[few], s[few]
        ids, x = np.unique(d[few], return_inverse=True)
        size_of = np.zeros(len(ids), np.int64)
        size_of[x] = s
        keys, times, more, n = np.zeros(0, np.int64), np.zeros(0, np.int64), [], 0

        def summed() -> tuple[np.ndarray, np.ndarray]:
            every, at = np.unique(np.concatenate([keys, *more]), return_inverse=True)
            return every, np.bincount(at, np.concatenate([times, np.ones(n, np.int64)]), len(every)).astype(np.int64)

        def rows() -> Iterator[pa.RecordBatch]:
            for i in range(0, len(keys), ROWS):
                a, b = keys[i : i + ROWS] // len(ids), keys[i : i + ROWS] % len(ids)
                low, high = np.minimum(size_of[a], size_of[b]), np.maximum(size_of[a], size_of[b])
                least = -(-percent * (low + high) // (100 + percent)) - share_needed(high, percent) + 1
                yield _pair_rows(ids[a], ids[b], times[i : i + ROWS], least)

        at, step = np.arange(len(number)), 1
        while True:
            at = at[at < len(number) - step]
            at = at[(number[at] == number[at + step]) & (s[at] * 100 >= s[at + step] * percent)]  # sizes ascend: later ones are too large as well
            if not len(at):
                break
            a, b = x[at], x[at + step]
            more.append(np.minimum(a, b) * len(ids) + np.maximum(a, b))
            n += len(at)
            step += 1
            if n > FLUSH:
                keys, times = summed()
                more, n = [], 0
                if len(keys) > 2 * FLUSH:
                    yield from rows()
                    keys, times = keys[:0], times[:0]
        if n:
            keys, times = summed()
        yield from rows()

    return of


def _pair_rows(a: np.ndarray, b: np.ndarray, c: np.ndarray, least: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c.astype(np.int32)), pa.array(least.astype(np.int32))], names=["src", "dst", "c", "least"])


def chained(k: np.ndarray, d: np.ndarray, s: np.ndarray, percent: int) -> np.ndarray:
    """(node, node) edges that chain the nodes of each list (equal ``k``, ascending, then by size ``s``).

    Two nodes of one list whose sizes allow a link (the smaller at least ``percent`` of the larger) are joined by a path of
    these edges, so that their components hold every pair that can be linked.
    """
    near = (k[1:] == k[:-1]) & (s[:-1] * 100 >= s[1:] * percent)
    pair = np.stack((np.minimum(d[:-1], d[1:])[near], np.maximum(d[:-1], d[1:])[near]), 1)
    return forest(np.unique(pair, axis=0)) if len(pair) else pair


def _edge_table(pair: np.ndarray) -> pa.Table:
    pair = forest(np.unique(pair, axis=0)) if len(pair) else pair.reshape(-1, 2)
    return pa.table({"src": pa.array(pair[:, 0], pa.int64()), "dst": pa.array(pair[:, 1], pa.int64())}, schema=_EDGES)


def _near_in_lists(k: np.ndarray, d: np.ndarray, s: np.ndarray, most_bits: int) -> list[np.ndarray]:
    """(node, node) of the pairs within a list (equal ``k``, ascending) that pass the test of :func:`near_pairs`; takes as long as there are pairs."""
    out, at, step = [], np.arange(len(k)), 1
    while True:
        at = at[at < len(k) - step]
        at = at[k[at] == k[at + step]]
        if not len(at):
            return out
        x, y = s[at], s[at + step]
        ok = ((x | y) & 1 > 0) & (np.bitwise_count((x ^ y) >> 1) <= most_bits) & (d[at] != d[at + step])
        if ok.any():
            out.append(np.stack((d[at[ok]], d[at[ok] + step]), 1))
        step += 1


def near_pairs(most_bits: int) -> Callable[[pa.Table], pa.Table]:
    """For a bucket: edges between the nodes of a list whose signatures differ in ``most_bits`` bits at most.

    ``sizes`` hold 31 bits of signature above the bit that marks index entries; one of a pair must be such an entry.
    Lists of more than ``LONG`` entries are dealt by each of ``most_bits`` + 1 parts of the signature (one of
    them is equal in every pair that passes); what is still longer is chained, so that no pair is lost.
    """
    width = -(-31 // (most_bits + 1))

    def of(table: pa.Table) -> pa.Table:
        k = np.frombuffer(b"".join(table.column("keys").to_pylist()), np.uint64)
        d = np.frombuffer(b"".join(table.column("nodes").to_pylist()), np.int64)
        s = np.frombuffer(b"".join(table.column("sizes").to_pylist()), np.uint32)
        order = np.lexsort((d, k))
        k, d, s = k[order], d[order], s[order]
        new = np.concatenate(([True], (k[1:] != k[:-1]) | (d[1:] != d[:-1]))) if len(k) else np.zeros(0, bool)
        # a line that several tasks sent is one entry; it is an index entry if any of these is
        s = np.bitwise_or.reduceat(s, np.flatnonzero(new)) if len(k) else s
        k, d = k[new], d[new]
        _, number, size = np.unique(k, return_inverse=True, return_counts=True)
        size = size[number]
        few = size <= LONG
        pairs = _near_in_lists(number[few], d[few], s[few], most_bits)
        number, d, s = number[~few], d[~few], s[~few]
        for part in range(most_bits + 1) if len(d) else ():
            sub = number << width | (s.astype(np.int64) >> (1 + part * width) & ((1 << width) - 1))
            order = np.argsort(sub, kind="stable")
            _, again, size = np.unique(sub[order], return_inverse=True, return_counts=True)
            few = size[again] <= LONG
            pairs += _near_in_lists(again[few], d[order][few], s[order][few], most_bits)
            again, rest = again[~few], d[order][~few]
            near = again[1:] == again[:-1]
            pairs.append(np.stack((rest[:-1][near], rest[1:][near]), 1))
        return _edge_table(np.concatenate(pairs) if pairs else np.zeros((0, 2), np.int64))

    return of


def forest(pairs: np.ndarray) -> np.ndarray:
    """(node, root) rows that join the same nodes as the given pairs; the root of a tree is its least node."""
    ids, at = np.unique(pairs, return_inverse=True)
    at = at.reshape(pairs.shape)
    up = np.arange(len(ids))
    a, b = at[:, 0], at[:, 1]
    while len(a):
        np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
        while True:
            jump = up[up]
            if np.array_equal(jump, up):
                break
            up = jump
        a, b = up[a], up[b]
        a, b = a[a != b], b[a != b]
    moved = np.flatnonzero(up != np.arange(len(ids)))
    return np.stack((ids[up[moved]], ids[moved]), 1)


def candidate_edges(packed: DataFrame, percent: int) -> DataFrame:
    """(src, dst) of the pairs that share enough of their first keys, and chain edges of long lists; see :func:`counted_pairs`."""
    pairs = packed.groupBy("bucket").applyInArrow(tidy(counted_pairs(percent)), f"{EDGES}, c int, least int")
    return pairs.groupBy("src", "dst").agg(F.sum("c").alias("c"), F.min("least").alias("least")).where("c >= least").select("src", "dst")


def near_edges(packed: DataFrame, most_bits: int) -> DataFrame:
    """(src, dst) edges between entries of near signatures of all lists; see :func:`near_pairs`."""
    return packed.groupBy("bucket").applyInArrow(tidy_group(near_pairs(most_bits)), EDGES)


def cells(groups: DataFrame, block: int) -> DataFrame:
    """Deal the nodes of each group (node, grp) to cells of at most about two blocks of ``block`` nodes.

    A group of m nodes is cut by a hash into ceil(m / block) blocks; each pair of blocks is a cell,
    so that every pair of nodes of a group meets in a cell and no task holds a whole large group.
    Adds cell (long). Only groups of several blocks (at most one for ``block`` nodes) are joined, so no
    large group meets in the join's task unless there are more than ``MOST_GROUPS`` of them.
    """
    sizes = groups.groupBy("grp").agg(F.count("*").alias("m")).where(F.col("m") > block)
    sizes, _ = small(sizes.select("grp", F.ceil(F.col("m") / F.lit(block)).cast("int").alias("blocks")), MOST_GROUPS)
    g = groups.join(sizes, "grp", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    g = g.withColumn("own", F.expr("cast(pmod(xxhash64(node), blocks) as int)"))
    g = g.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)")))
    return g.withColumn("cell", F.xxhash64("grp", F.least("own", "other"), F.greatest("own", "other"))).drop("own", "other", "blocks")
