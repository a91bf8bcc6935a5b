"""Bounded-space online packing of token sequences.

Each task packs its documents as they come. Of a document, whole windows' worth of ids become
sequences of their own; what is left goes to the open window that it fits best (the one with the
least room that holds it). If none does, a new window opens while there are fewer than
``open_windows``; otherwise the fullest is topped up with the head of the piece and emitted, and the
rest is placed again. So memory is bounded by the open windows and every emitted sequence is full.
At its end a task joins its open windows into full sequences and one remainder; remainders are
merged over groups of tasks in a second step, and only the last one of a group is padded. A sequence
whose length is a power of two counts as unpadded.

Null text counts as empty: its sequence is the end id alone. Rows are packed one by one: repeated
rows, null ids, ties and extra columns need no care; an empty table gives no sequence. Sequence ids
are unique and depend on the partitioning only, so a task that runs again gives the same ones.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.encoder import encoder
from placegraph.llm.textkit import as_bytes, text_slices, tidy
from placegraph.session import Scratch

WINDOW, OPEN_WINDOWS, MERGE = 2048, 32, 256
PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_PIECE = [pa.int64()] * 7
_NAMES = [x.split()[0] for x in PIECE.split(", ")]

#: A piece in the making: document, start, ids as little-endian 32-bit bytes, tokens of the document.
Piece = tuple[int, int, bytes, int]


def _cut(p: Piece, n: int) -> tuple[Piece, Piece]:
    doc, start, ids, total = p
    return (doc, start, ids[: 4 * n], total), (doc, start + n, ids[4 * n :], total)


class Windows:
    """The open windows of a task; ``done`` collects finished sequences as lists of pieces."""

    def __init__(self, size: int, most: int):
        self.size, self.most = size, most
        self.open: list[tuple[int, list[Piece]]] = []  # (room, pieces)
        self.done: list[list[Piece]] = []

    def add(self, p: Piece) -> None:
        n = len(p[2]) // 4
        while n >= self.size:
            head, p = _cut(p, self.size)
            self.done.append([head])
            n -= self.size
        while n:
            fits = [(room, i) for i, (room, _) in enumerate(self.open) if room >= n]
            if fits:
                room, i = min(fits)
                pieces = self.open[i][1]
                pieces.append(p)
                if room == n:
                    self.done.append(pieces)
                    del self.open[i]
                else:
                    self.open[i] = (room - n, pieces)
                return
            if len(self.open) < self.most:
                self.open.append((self.size - n, [p]))
                return
            room, i = min((room, i) for i, (room, _) in enumerate(self.open))
            head, p = _cut(p, room)
            self.done.append([*self.open[i][1], head])
            del self.open[i]
            n -= room

    def join(self) -> list[Piece]:
        """Join the open windows into full sequences; what is left over (less than a window) is returned."""
        held = [p for _, pieces in sorted(self.open, key=lambda x: x[0]) for p in pieces]
        self.open, left, room = [], [], self.size
        for p in held:
            while (n := len(p[2]) // 4) >= room:
                head, p = _cut(p, room)
                self.done.append([*left, head])
                left, room = [], self.size
            if n:
                left.append(p)
                room -= n
        return left


def _rows(done: list[list[Piece]], first: int) -> list[tuple]:
    out = []
    for k, pieces in enumerate(done):
        at = 0
        for doc, start, ids, total in pieces:
            out.append((doc, start, len(ids) // 4, zlib.crc32(ids), total, first + k, at, ids))
            at += len(ids) // 4
    return out


def _batch(rows: list[tuple], kind: str, with_ids: bool, task: int) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 8
    arrays = [pa.array(c, t) for c, t in zip(cols[:7], _PIECE, strict=True)]
    ids = pa.array(cols[7], pa.binary()) if with_ids or kind == "left" else pa.nulls(len(rows), pa.binary())
    return pa.RecordBatch.from_arrays([*arrays, ids, pa.array([kind] * len(rows), pa.string()), pa.array([task] * len(rows), pa.int64())], names=[*_NAMES, "ids", "kind", "task"])


def packed(docs: DataFrame, tokenizer: str, split: str | None = "word", end_id: int = 1, window: int = WINDOW, open_windows: int = OPEN_WINDOWS, with_ids: bool = False, scratch: Scratch | None = None) -> DataFrame:
    """One row for each piece of each sequence: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids)."""
    scratch = scratch or Scratch(docs.sparkSession)
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get().partitionId()
        enc, w, n = encoder(tokenizer, split), Windows(window, open_windows), 0
        for batch in batches:
            for part in text_slices(batch):
                ids, at = enc.flat(as_bytes(part.column("text")), end_id)
                ids, at = ids.astype("<u4").tobytes(), at.tolist()
                for doc, x, y in zip(part.column("doc_id").to_pylist(), at, at[1:], strict=False):
                    w.add((doc, 0, ids[4 * x : 4 * y], y - x))
                yield _batch(_rows(w.done, (task << 32) + n), "full", with_ids, task)
                n += len(w.done)
                w.done = []
        left = w.join()
        yield _batch(_rows(w.done, (task << 32) + n), "full", with_ids, task)
        yield _batch(_rows([left], 0), "left", True, task)

    def merge(key: tuple, table: pa.Table) -> pa.Table:
        group = key[0].as_py()
        w = Windows(window, max(1, open_windows))
        table = table.sort_by([("task", "ascending"), ("offset", "ascending"), ("doc_id", "ascending"), ("start", "ascending")])
        w.open = [(0, [p]) for p in zip(*(table.column(c).to_pylist() for c in ("doc_id", "start", "ids", "doc_tokens")), strict=True)]
        last = w.join()
        return pa.Table.from_batches([_batch(_rows([*w.done, *([last] if last else [])], (1 << 62) + (group << 32)), "full", with_ids, 0)])

    schema = f"{PIECE}, ids binary, kind string, task long"
    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    made = scratch.keep(narrow.mapInArrow(tidy(pack), schema))
    left = made.where("kind = 'left'").withColumn("grp", F.expr(f"task div {MERGE}"))
    merged = left.groupBy("grp").applyInArrow(merge, schema)
    out = made.where("kind = 'full'").unionByName(merged)
    return out.select(*_NAMES, *(["ids"] if with_ids else []))


def padding(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """One row: sequences, tokens, and padding tokens (none for a sequence whose length is a power of two)."""
    s = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.expr("n & (n - 1)") == 0, 0).otherwise(window - F.col("n"))
    return s.agg(F.count("*").alias("sequences"), F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.coalesce(F.sum(pad), F.lit(0)).alias("padding"))
