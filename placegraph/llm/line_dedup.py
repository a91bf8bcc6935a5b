"""Removal of repeated and nearly repeated lines: segment-partition edit join over distinct lines.

A line is a ``\\n``-separated piece of a text; what is compared is the piece without white space at
its ends. A line goes if an equal line, or one within ``threshold`` edits (insertions, deletions,
substitutions of code points), occurs earlier: in a document with a smaller id, or above it in the
same one. Lines of fewer than ``min_chars`` code points stay as they are and take no part, unless
``scaled``: then every line that isn't blank takes part, and a pair whose longer line has n <
``min_chars`` code points may differ by n * threshold // min_chars edits (none: equal lines only).

1. Distinct lines with their first places, by hash (64 bits).
2. *Segment-partition join.* A line is cut into t + 1 even segments, t being the edits allowed; a line
   within t edits must contain one of them, at a place that the multi-match-aware windows give
   for each pair of lengths. Segments and the windows' substrings are dealt by hash in packed rows
   with a signature of the line: for each of 31 classes of code points, whether their number is odd. An
   edit turns two bits at most, so only pairs of a list that differ in 2 t bits or fewer are linked, and
   components of these links, which hold every pair that can match, don't grow together with the input.
3. In each component (cells of bounded size) lines are probed in order of first place against an index
   of segments by length, and verified with a banded bit-parallel edit distance; the first hit ends it.
4. Dropped places are gathered by document and cut out of the texts, everything else stays byte for byte.
   Lines that stand in very many places (``hot``) are a bounded list and never dealt by line.

Null text stays null, and an empty text or one of blank lines stays as it is; rows with a null ``doc_id`` stay
untouched. A document is a row's id and text: rows of one ``doc_id`` with different texts are documents of
their own (ordered by a hash of the text), rows that are equal in both are treated alike. Very long texts are
split once a pass. Extra columns are kept, whatever their names; an empty table stays empty. A document
that loses all its lines goes if ``drop_emptied``.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.postings import PACKED, Packer, buckets_for, cells, near_edges
from placegraph.llm.tables import fresh, row_key
from placegraph.llm.textkit import mixed, runs, span_hashes, text_slices, tidy
from placegraph.operators.components import connected_components
from placegraph.session import Scratch

CELL_BLOCK = 1024
#: Rows and line numbers that are sent to the tasks in flat arrays (4 or 8 bytes each); beyond that the texts are joined.
MOST_BROADCAST = 10_000_000
#: Lines a task remembers as sent.
SEEN = 300_000
#: A line of more places than these, and than this part of all, is hot: at most so many lines are.
HOT_PLACES, HOT_PART = 1024, 1 << 16
#: What is stripped from the ends of a line before comparing.
BLANK = " \t\r\x0b\x0c"


def line_key(line: str) -> int:
    return xxhash.xxh64_intdigest(line.encode("utf-8", "surrogatepass")) - (1 << 63)


def segments(length: int, parts: int) -> list[tuple[int, int]]:
    """(start, size) of the even segments; the later ones take what is left over."""
    size, extra = divmod(length, parts)
    out, at = [], 0
    for i in range(parts):
        n = size + (i >= parts - extra)
        out.append((at, n))
        at += n
    return out


def probes(length: int, other: int, threshold: int) -> list[tuple[int, int, int]]:
    """(segment number, start, size) of the substrings of a line of ``length`` to look up among segments of lines of length ``other``."""
    out, shift = [], length - other
    for i, (p, n) in enumerate(segments(other, threshold + 1)):
        lo = max(0, p - i, p + shift - (threshold - i))
        hi = min(length - n, p + i, p + shift + (threshold - i))
        out += [(i, at, n) for at in range(lo, hi + 1)]
    return out


def allowed(length: int, threshold: int, full: int = 1) -> int:
    """Edits allowed to a pair whose longer line has ``length`` code points: all from ``full`` on, in proportion below."""
    return min(threshold, length * threshold // full)


def own_cuts(length: int, threshold: int, full: int) -> set[int]:
    """The edits t for which a line is cut into t + 1 segments, by the lengths of the longer lines it can be paired with."""
    every = ((j, allowed(length + j, threshold, full)) for j in range(threshold + 1))
    return {t for j, t in every if j <= t < length and (t or not threshold)}


def lookups(length: int, threshold: int, full: int) -> list[tuple[int, int, int, int, int, bool]]:
    """(start, size, indexed length, segment, edits, whether it is the line's own segment) of a line's postings."""
    out: dict[tuple[int, int, int, int, int], bool] = {}
    t = allowed(length, threshold, full)
    for other in range(length, length - t - 1, -1):
        if other > t and (t or not threshold):
            out |= dict.fromkeys(((p, z, other, i, t) for i, p, z in probes(length, other, t)), False)
    for t in own_cuts(length, threshold, full):
        out |= dict.fromkeys(((p, z, length, i, t) for i, (p, z) in enumerate(segments(length, t + 1))), True)
    return [(*k, own) for k, own in out.items()]


def edit_distance_within(a: str, b: str, threshold: int) -> bool:
    """Whether a and b are within ``threshold`` edits: one bit-vector of 2 * threshold + 1 diagonals for each number of edits."""
    if abs(len(a) - len(b)) > threshold:
        return False
    while a and b and a[0] == b[0]:  # cheap for the usual long common ends
        k = 1
        while k < min(len(a), len(b)) and a[:k] == b[:k]:
            k *= 2
        k = k // 2 if a[:k] != b[:k] else k
        a, b = a[max(k, 1) :], b[max(k, 1) :]
    if len(a) > len(b):
        a, b = b, a
    n, m = len(a), len(b)
    if not n:
        return m <= threshold
    # bit d of the row for e edits: prefix of a of length i, prefix of b of length i + d - threshold match within e edits
    width = 2 * threshold + 1
    full = (1 << width) - 1
    rows = [0] * (threshold + 1)
    for e in range(threshold + 1):
        for d in range(-e, e + 1):
            if d >= 0:
                rows[e] |= 1 << (d + threshold)
    for i, ch in enumerate(a, 1):
        eq = 0
        for d in range(width):
            j = i + d - threshold
            if 1 <= j <= m and b[j - 1] == ch:
                eq |= 1 << d
        new, above_old, above_new = [], 0, 0
        for e in range(threshold + 1):
            r = rows[e] & eq  # match
            if e:
                r |= above_old  # substitution
                r |= (above_old >> 1)  # deletion of a's character
                r |= (above_new << 1) & full  # insertion of b's character
            new.append(r)
            above_old, above_new = rows[e], r
        rows = new
        if not rows[threshold]:
            return False
    return bool(rows[threshold] >> (m - n + threshold) & 1)


def _lines(batch: pa.RecordBatch, min_chars: int) -> Iterator[tuple[int, int, str]]:
    """(row number, line number, stripped line) of each line that takes part."""
    for r, text in enumerate(batch.column("text").to_pylist()):
        if text:
            for k, line in enumerate(text.split("\n")):
                line = line.strip(BLANK)
                if len(line) >= min_chars:
                    yield r, k, line


def _places(min_chars: int) -> Callable:
    names = ["node", "doc_id", "row", "line"]

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                rows = [(line_key(x), r, k) for r, k, x in _lines(part, min_chars)]
                if rows:
                    node, r, k = zip(*rows, strict=True)
                    r = pa.array(r, pa.int32())
                    yield pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), part.column("doc_id").take(r), part.column("row").take(r), pa.array(k, pa.int32())], names=names)

    return tidy(of)


class Places:
    """Line numbers by row, in flat sorted arrays that are sent to the tasks once."""

    def __init__(self, table: pa.Table):
        rows, lists = table.column(0).to_numpy(), table.column(1).combine_chunks()
        order = np.argsort(rows, kind="stable")
        lists = lists.take(pa.array(order))
        self.rows, self.ends, self.lines = rows[order], lists.offsets.to_numpy(), lists.values.to_numpy()

    def of(self, rows: pa.Array) -> pa.Array:
        """The lists of the given rows, null where there is none."""
        want = rows.fill_null(0).to_numpy(zero_copy_only=False)
        at = np.minimum(np.searchsorted(self.rows, want), max(0, len(self.rows) - 1))
        has = (self.rows[at] == want if len(self.rows) else np.zeros(len(want), bool)) & rows.is_valid().to_numpy(zero_copy_only=False)
        parts = [self.lines[self.ends[i] : self.ends[i + 1]] for i in at[has].tolist()]
        ends = np.append(0, np.cumsum(np.where(has, np.diff(self.ends)[at] if len(self.rows) else 0, 0))).astype(np.int32)
        values = pa.array(np.concatenate(parts) if parts else np.zeros(0, np.int32), pa.int32())
        return pa.ListArray.from_arrays(pa.array(ends), values, mask=pa.array(~has))


def with_places(docs: DataFrame, places: DataFrame, key: str, most: int, f: Callable, schema: object, *, every: bool) -> DataFrame:
    """mapInArrow of ``f`` over ``docs`` with a last column of line numbers from ``places`` (key, array of int) instead of ``key``.

    Rows that have none get null (``every``) or are left out. Up to ``most`` numbers are sent to the tasks; with more, the rows are joined.
    """
    name = places.columns[1]
    n = places.agg(F.coalesce(F.sum(F.size(name) + 1), F.lit(0))).first()[0]
    columns = [c for c in docs.columns if c != key]
    if n > most:
        return docs.join(places, key, "left" if every else "inner").select(*columns, name).mapInArrow(tidy(f), schema)
    sent = docs.sparkSession.sparkContext.broadcast(Places(places.toArrow()))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def looked_up() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                found = sent.value.of(batch.column(key))
                batch = batch.drop_columns([key]).append_column(name, found)
                yield batch if every else batch.filter(found.is_valid())

        yield from f(looked_up())

    return docs.mapInArrow(tidy(of), schema)


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """node and stripped text of the lines that are asked for (``asked``: line numbers)."""
    for batch in batches:
        for part in text_slices(batch):
            texts = []
            for text, asked in zip(part.column("text").to_pylist(), part.column("asked").to_pylist(), strict=True):
                lines = text.split("\n")
                texts += [lines[k].strip(BLANK) for k in asked]
            yield pa.RecordBatch.from_arrays([pa.array(map(line_key, texts), pa.int64()), pa.array(texts, pa.string())], names=["node", "text"])


def signatures(chars: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """31 bits for each of several lines laid end to end: whether the number of code points of a class is odd."""
    kind = chars % np.uint32(31)  # the letters of an alphabet are in classes of their own
    return np.bitwise_xor.reduceat(np.uint32(1) << kind, starts)


def _postings(min_chars: int, threshold: int, n_buckets: int, full: int) -> Callable:
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, seen = Packer(n_buckets), set()
        plans: dict[int, np.ndarray] = {}
        for batch in batches:
            for part in text_slices(batch):
                spans, nodes, starts, at, texts = [], [], [], 0, []
                for _, _, line in _lines(part, min_chars):
                    node = line_key(line)
                    if node in seen:
                        continue
                    seen.add(node)
                    n = len(line)
                    plan = plans.get(n)
                    if plan is None:
                        plan = np.array(lookups(n, threshold, full), np.int64).reshape(-1, 6)
                        if len(plans) < 20_000:
                            plans[n] = plan
                    if not len(plan):
                        continue
                    shifted = plan.copy()
                    shifted[:, 0] += at
                    spans.append(shifted)
                    nodes.append(node)
                    starts.append(at)
                    texts.append(line)
                    at += n
                if texts:
                    chars = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
                    # bytes stand for code points; the high parts are folded in so that different characters differ
                    folded = ((chars ^ (chars >> 8) * 131 ^ (chars >> 16) * 31) & 255).astype(np.uint8)
                    s, line = np.concatenate(spans), np.repeat(np.arange(len(spans)), [len(x) for x in spans])
                    order = np.argsort(s[:, 0], kind="stable")
                    s, line = s[order], line[order]
                    h = span_hashes(folded, s[:, 0], s[:, 0] + s[:, 1])
                    h = mixed(h ^ ((s[:, 2] * 64 + s[:, 3]) * 64 + s[:, 4]).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
                    sign = signatures(chars, np.array(starts)) << np.uint32(1)
                    yield from out.add(h, np.array(nodes, np.int64)[line], (sign[line] | s[:, 5].astype(np.uint32)).view(np.int32))
            if len(seen) > SEEN:
                seen.clear()
        yield from out.flush()

    return tidy(of)


def later_copies(lines: list[str], nodes: list[int], threshold: int, full: int = 1) -> list[int]:
    """Nodes of lines (in order of first place) that are within the allowed edits of an earlier one."""
    index: dict[tuple[int, int, int, str], list[int]] = {}
    out = []
    plans: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    have: set[int] = set()
    for k, line in enumerate(lines):
        n, tried, hit = len(line), set(), False
        for other in range(n - threshold, n + threshold + 1):
            t = allowed(max(n, other), threshold, full)
            if other not in have or abs(n - other) > t or (threshold and not t):
                continue
            plan = plans.get((n, other))
            if plan is None:
                plan = plans[n, other] = probes(n, other, t)
            for i, p, z in plan:
                for r in index.get((other, t, i, line[p : p + z]), ()):
                    if r not in tried:
                        tried.add(r)
                        if edit_distance_within(lines[r], line, t):
                            hit = True
                            break
                if hit:
                    break
            if hit:
                break
        if hit:
            out.append(nodes[k])
        have.add(n)
        for t in own_cuts(n, threshold, full):
            for i, (p, z) in enumerate(segments(n, t + 1)):
                index.setdefault((n, t, i, line[p : p + z]), []).append(k)
    return out


def _verify(threshold: int, full: int) -> Callable:
    schema = pa.schema([("node", pa.int64())])

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in runs(batches, "cell", 256):
            cell = table.column("cell").to_numpy()
            nodes, texts = table.column("node").to_pylist(), table.column("text").to_pylist()
            bounds = [0, *(np.flatnonzero(cell[1:] != cell[:-1]) + 1).tolist(), len(cell)]
            found = [x for lo, hi in zip(bounds, bounds[1:], strict=False) for x in later_copies(texts[lo:hi], nodes[lo:hi], threshold, full)]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.int64())], schema=schema)

    return tidy(of)


def dropped_lines(docs: DataFrame, threshold: int = 2, min_chars: int = 20, scratch: Scratch | None = None, scaled: bool = False) -> DataFrame:
    """(row, drops): numbers (from 0) of the lines of each document that go; documents that keep all are absent.

    ``row`` is the document's key, ``row_key("doc_id", "text")``.
    """
    if min_chars <= threshold:
        raise ValueError("min_chars must exceed the threshold")
    least, full = (1, min_chars) if scaled else (min_chars, 1)
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key("doc_id", "text").alias("row"), F.col("text").cast("string").alias("text"))
    docs = docs.where("doc_id is not null and text is not null")
    places = scratch.keep(docs.mapInArrow(_places(least), "node long, doc_id long, row long, line int"))
    nodes = scratch.keep(places.groupBy("node").agg(F.min(F.struct("doc_id", "row", "line")).alias("first"), F.count("*").alias("times")))
    n_nodes, n_places = nodes.agg(F.count("*"), F.coalesce(F.sum("times"), F.lit(0))).first()
    n_buckets = buckets_for(n_nodes * 4 * (threshold + 1), 2 * spark.sparkContext.defaultParallelism)
    packed = docs.mapInArrow(_postings(least, threshold, n_buckets, full), PACKED)
    groups = connected_components(near_edges(packed, 2 * threshold), scratch=scratch)
    scratch.settle()
    groups = groups.select(F.col("vid").alias("node"), F.col("component").alias("grp"))
    held = scratch.keep(groups.join(nodes, "node").select("node", "grp", "first"))
    asked = scratch.keep(held.groupBy(F.col("first.row").alias("row")).agg(F.collect_list("first.line").alias("asked")))
    texts = with_places(docs.select("text", "row"), asked, "row", MOST_BROADCAST, _texts, "node long, text string", every=False)
    texts = scratch.keep(texts.dropDuplicates(["node"]))
    dealt = cells(held, CELL_BLOCK).join(texts, "node").select("cell", "node", "first", "text")
    dealt = dealt.repartition("cell").sortWithinPartitions("cell", "first", "node")
    near = dealt.select("cell", "node", "text").mapInArrow(_verify(threshold, full), "node long").distinct().withColumn("near", F.lit(True))
    marked = scratch.keep(nodes.join(near, "node", "left").where("times > 1 or near").select("node", "first", F.coalesce("near", F.lit(False)).alias("near"), "times"))
    hot = F.col("times") > max(HOT_PLACES, n_places // HOT_PART)
    few = F.broadcast(marked.where(hot).drop("times"))  # at most HOT_PART rows
    goes = F.col("near") | (F.struct("doc_id", "row", "line") != F.col("first"))
    drops = places.join(few, "node").where(goes).unionByName(places.join(few, "node", "left_anti").join(marked.where(~hot).drop("times"), "node").where(goes), allowMissingColumns=True)
    return drops.groupBy("row").agg(F.collect_set("line").alias("drops"))


def _cut(drop_emptied: bool, drops: str) -> Callable:
    """Rows (with their numbers of dropped lines in the last column, ``drops``) without these lines, and without that column."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            gone, at = batch.column(drops), batch.schema.get_field_index("text")
            batch = batch.drop_columns([drops])
            some = gone.is_valid().to_numpy(zero_copy_only=False).nonzero()[0].tolist()
            if some:
                texts, keep = batch.column(at).to_pylist(), np.ones(batch.num_rows, bool)
                for i in some:
                    numbers = set(gone[i].as_py())
                    texts[i] = "\n".join([x for k, x in enumerate(texts[i].split("\n")) if k not in numbers])
                    # what is left must hold something: blank lines alone don't make a document
                    keep[i] = not drop_emptied or bool(texts[i].strip(BLANK + "\n"))
                batch = batch.set_column(at, batch.schema.field(at), pa.array(texts, batch.schema.field(at).type))
                if (n := batch.schema.get_field_index("n_chars")) >= 0:
                    sizes = batch.column(n).to_pylist()
                    for i in some:
                        sizes[i] = len(texts[i])
                    batch = batch.set_column(n, batch.schema.field(n), pa.array(sizes, batch.schema.field(n).type))
                batch = batch.filter(pa.array(keep))
            yield batch

    return of


def without_repeated_lines(docs: DataFrame, threshold: int = 2, min_chars: int = 20, drop_emptied: bool = True, scratch: Scratch | None = None, scaled: bool = False) -> DataFrame:
    """``docs`` with the dropped lines cut out of ``text``; ``n_chars``, if there, follows the new text."""
    scratch, within = scratch or Scratch(docs.sparkSession), Scratch(docs.sparkSession)
    key, name = fresh(docs, "row"), fresh(docs, "drops")
    drops = scratch.keep(dropped_lines(docs, threshold, min_chars, within, scaled).select(F.col("row").alias(key), F.col("drops").alias(name)))
    within.drop()
    scratch.settle()
    keyed = docs.withColumn(key, F.when(F.col("doc_id").isNotNull(), row_key("doc_id", "text")))
    return with_places(keyed, drops, key, MOST_BROADCAST, _cut(drop_emptied, name), docs.schema, every=True)
