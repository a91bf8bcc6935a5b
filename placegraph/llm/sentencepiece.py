"""Unigram encoding and decoding with the pieces of a SentencePiece model file.

The pieces and scores of a model file are read from its protobuf bytes (public format). A text becomes a
marker and the text with spaces as markers; among all ways to write it as pieces, Viterbi over a
double-array trie of the pieces' UTF-8 bytes finds the one of the largest sum of scores. A character
that no piece covers costs less than any piece and is written as its bytes' pieces. Files of merge
models score pieces by minus their rank; those scores are turned to logarithms of a Zipf law, so that
longer common pieces win over many short ones (``zipf``), while unigram files keep their own.

Exactness: of equal sums the one with the longest last piece wins, and so on to the front. A marker
after another character always begins a piece if no piece holds one inside (checked for the model), so
texts are cut there. Segments met before are looked up (a bounded memory of flat arrays, 64-bit keys); the
others of a batch go through Viterbi together, a position of all of them at a time.

A marker character in the text itself is written as bytes, so that decoding gives back every text
exactly. Null text counts as empty and has no pieces; an empty table gives none. Of a very long text only
a segment is in the Viterbi arrays at a time. Rows are independent: repeated rows, ties, null
ids and extra columns, whatever their names, need no care.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.textkit import SpanTable, as_bytes, short_keys, text_slices, tidy

MARK = "▁"
#: Segments in the memory; bytes of those that Viterbi takes together, and how many at a time.
MOST, LONGEST, TOGETHER = 1 << 20, 64, 8192
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _fields(b: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(number, value) of each field of a protobuf message."""
    at = 0

    def varint() -> int:
        nonlocal at
        out = shift = 0
        while True:
            x = b[at]
            at += 1
            out |= (x & 127) << shift
            shift += 7
            if x < 128:
                return out

    while at < len(b):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        else:
            n = varint() if kind == 2 else 8 if kind == 1 else 4
            yield tag >> 3, b[at : at + n]
            at += n


def read_pieces(path: str) -> tuple[list[tuple[str, float, int]], bool]:
    """(piece, score, kind) of each id, and whether the file is of a unigram model."""
    with open(path, "rb") as f:
        raw = f.read()
    pieces, unigram = [], True
    for number, value in _fields(raw):
        if number == 1:
            piece, score, kind = "", 0.0, NORMAL
            for k, v in _fields(value):
                if k == 1:
                    piece = v.decode()
                elif k == 2:
                    score = float(np.frombuffer(v, "<f4")[0])
                elif k == 3:
                    kind = v
            pieces.append((piece, score, kind))
        elif number == 2:
            unigram = all(v == 1 for k, v in _fields(value) if k == 3)
    return pieces, unigram


def double_array(keys: list[tuple[bytes, int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """base, check and value arrays of a trie: the child of s by byte c is base[s] + c + 1 where check holds s."""
    keys = sorted(keys)
    size = 1 << 16
    base, check, value = [0] * size, [-1] * size, [-1] * size
    check[0] = 0
    free, wide = 2, 1
    queue = [(0, 0, len(keys), 0)]
    for state, lo, hi, depth in queue:
        if lo < hi and len(keys[lo][0]) == depth:
            value[state] = keys[lo][1]
            lo += 1
        groups, i = [], lo
        while i < hi:
            c, j = keys[i][0][depth], i
            while j < hi and keys[j][0][depth] == c:
                j += 1
            groups.append((c, i, j))
            i = j
        if not groups:
            continue
        if len(groups) == 1:  # most states: the first free place
            while check[free] >= 0 or free - groups[0][0] < 2:
                free += 1
            b = free - groups[0][0] - 1
        else:  # wide states look on from where the last one went, so that no stretch is searched twice
            b = max(1, wide)
            while any(b + c + 1 < len(check) and check[b + c + 1] >= 0 for c, _, _ in groups):
                b += 1
            wide = b - 32
        while len(check) <= b + 257:
            base += [0] * size
            check += [-1] * size
            value += [-1] * size
        base[state] = b
        for c, i, j in groups:
            check[b + c + 1] = state
            queue.append((b + c + 1, i, j, depth + 1))
    return np.array(base, np.int32), np.array(check, np.int32), np.array(value, np.int32)


@dataclass
class Pieces:
    """A model ready to encode: plain lists for fast scalar access."""

    base: list[int]
    check: list[int]
    value: list[int]
    score: list[int]
    names: list[str]
    kinds: list[int]
    byte_ids: list[int]
    unknown: int

    def __post_init__(self) -> None:
        self.memory = SpanTable(MOST, np.dtype("<i4"))
        inside = any(re.search(f"[^{MARK}]{MARK}", p) for p, k in zip(self.names, self.kinds, strict=True) if k in (NORMAL, USER))
        self.cut = None if inside else re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
        self.of_byte = {i: bytes([b]) for b, i in enumerate(self.byte_ids)}
        written = [self.of_byte.get(i, p.replace(MARK, " ").encode()) for i, p in enumerate(self.names)]
        self.written, self.written_size = np.frombuffer(b"".join(written), np.uint8), np.array(list(map(len, written)), np.int64)
        self.arrays = [np.array(x, np.int64) for x in (self.base, self.check, self.value, self.score, self.byte_ids)]
        self.mark = np.frombuffer(MARK.encode(), np.uint8)

    def viterbi(self, text: str) -> list[int]:
        """Ids of the best way to write ``text`` (with markers for spaces, and \\0-marked literal markers kept apart)."""
        b = text.encode("utf-8", "surrogatepass")
        n = len(b)
        low = -(1 << 62)
        best, last, frm = [low] * (n + 1), [-1] * (n + 1), [0] * (n + 1)
        best[0] = 0
        base, check, value, score = self.base, self.check, self.value, self.score
        for i in range(n):
            here = best[i]
            if here == low or b[i] & 0xC0 == 0x80:
                continue
            state, j = 0, i
            while j < n:
                nxt = base[state] + b[j] + 1
                if check[nxt] != state:
                    break
                state = nxt
                j += 1
                v = value[state]
                if v >= 0 and (s := here + score[v]) > best[j]:
                    best[j], last[j], frm[j] = s, v, i
            w = 1 if b[i] < 0x80 else 2 if b[i] < 0xE0 else 3 if b[i] < 0xF0 else 4
            if (s := here + self.unknown) > best[i + w]:
                best[i + w], last[i + w], frm[i + w] = s, -1, i
        out, at = [], n
        while at:
            i = frm[at]
            if last[at] >= 0:
                out.append(last[at])
            else:
                out += [self.byte_ids[x] for x in reversed(b[i:at])]
            at = i
        return out[::-1]

    def together(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of short texts (with markers) one after another, and how many each has: ``viterbi`` of all of them at once."""
        base, check, value, score, byte_ids = self.arrays
        sizes = np.array(list(map(len, texts)), np.int64)
        n, width = len(texts), int(sizes.max())
        b = np.frombuffer(b"".join(t.ljust(width, b"\0") for t in texts), np.uint8).reshape(n, width).astype(np.int64)
        low = -(1 << 62)
        best = np.full((n, width + 1), low)
        last, came = np.full((n, width + 1), -1, np.int32), np.zeros((n, width + 1), np.int32)
        best[:, 0] = 0
        for i in range(width):
            rows = np.flatnonzero((best[:, i] > low) & (sizes > i) & (b[:, i] & 0xC0 != 0x80))
            begun, state, j = rows, np.zeros(len(rows), np.int64), i
            while len(rows):
                nxt = base[state] + b[rows, j] + 1
                on = check[nxt] == state
                rows, state, j = rows[on], nxt[on], j + 1
                v = value[state]
                s = best[rows, i] + score[v]
                better = (v >= 0) & (s > best[rows, j])
                r = rows[better]
                best[r, j], last[r, j], came[r, j] = s[better], v[better], i
                more = sizes[rows] > j
                rows, state = rows[more], state[more]
            c = b[begun, i]
            to = i + 1 + (c >= 0x80) + (c >= 0xE0) + (c >= 0xF0)
            s = best[begun, i] + self.unknown
            better = s > best[begun, to]
            r, to = begun[better], to[better]
            best[r, to], last[r, to], came[r, to] = s[better], -1, i
        ids = np.full((n, width + 1), -1, np.int32)
        rows, at = np.arange(n), sizes.copy()
        while len(rows):
            v, to = last[rows, at], came[rows, at]
            ids[rows[v >= 0], at[v >= 0]] = v[v >= 0]
            for k in range(4):  # the bytes of a character that no piece covers
                raw = (v < 0) & (at - k > to)
                ids[rows[raw], at[raw] - k] = byte_ids[b[rows[raw], at[raw] - k - 1]]
            rows, at = rows[to > 0], to[to > 0].astype(np.int64)
        return ids[ids >= 0], (ids >= 0).sum(1)

    def _new(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of segments (spaces for markers), and how many each has; those of like length are taken together."""
        texts = [t.replace(b" ", MARK.encode()) for t in texts]
        order = sorted(range(len(texts)), key=lambda i: len(texts[i]))
        short = sum(len(t) <= 2 * LONGEST for t in texts)
        parts: list[np.ndarray] = [np.zeros(0, np.int32)] * len(texts)
        for lo in range(0, short, TOGETHER):
            some = order[lo : min(short, lo + TOGETHER)]
            ids, sizes = self.together([texts[i] for i in some])
            for i, x in zip(some, np.split(ids, np.cumsum(sizes)[:-1]), strict=True):
                parts[i] = x
        for i in order[short:]:
            parts[i] = np.array(self.viterbi(texts[i].decode("utf-8", "surrogatepass")), np.int32)
        return np.concatenate(parts) if parts else np.zeros(0, np.int32), np.array(list(map(len, parts)), np.int64)

    def flat(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (UTF-8) one after another, and where each text's begin (with the total)."""
        plain = [self.cut is not None and t != b"" and b"\0" not in t and MARK.encode() not in t for t in texts]
        ids, at = self._plain([t for t, p in zip(texts, plain, strict=True) if p])
        if all(plain):
            return ids, at
        fast = (ids[x:y] for x, y in zip(at.tolist(), at[1:].tolist(), strict=False))
        parts = [next(fast) if p else np.frombuffer(self.encode(t.decode("utf-8", "surrogatepass")), "<i4") for t, p in zip(texts, plain, strict=True)]
        return np.concatenate([ids[:0], *parts]), np.concatenate(([0], np.cumsum(list(map(len, parts)), dtype=np.int64)))

    def _plain(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The same for texts that are neither empty nor hold a marker or a zero byte."""
        if not texts:
            return np.zeros(0, np.int32), np.zeros(1, np.int64)
        joined = b"".join(b" " + t + b"\0" for t in texts)  # the leading marker, and a zero byte at the end of each
        a = np.frombuffer(joined, np.uint8)
        begins = a == 32
        begins[1:] &= a[:-1] != 32
        ends = a == 0
        start = np.flatnonzero(begins | ends)
        stop, last = np.append(start[1:], len(a)), ends[start]

        def make(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            return self._new([joined[x:y] for x, y in zip(start[rows].tolist(), stop[rows].tolist(), strict=True)])

        ids, sizes = self.memory.resolve(short_keys(joined, start, stop), stop - start <= LONGEST, last, np.zeros(0, np.int32), make)
        bounds = np.concatenate(([0], np.cumsum(sizes)))
        return ids, bounds[np.concatenate(([0], np.flatnonzero(last) + 1))]

    def encode(self, text: str) -> bytes:
        """Ids of one text as little-endian 32-bit integers."""
        if not text:
            return b""
        raw = np.array([self.byte_ids[x] for x in MARK.encode()], "<i4").tobytes()
        first, *rest = (x.replace(" ", MARK) for x in text.split(MARK))  # literal markers: written as bytes between the parts
        return raw.join(map(self._marked, [MARK + first, *rest]))

    def _marked(self, text: str) -> bytes:
        return np.array([i for p in (self.cut.findall(text) if self.cut else [text]) for i in self.viterbi(p)], "<i4").tobytes()

    def texts(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The texts (UTF-8) of ids: byte pieces are joined, markers become spaces, the leading one goes."""
        sizes = self.written_size[ids]
        ends = np.cumsum(sizes)
        first = (np.cumsum(self.written_size) - self.written_size)[ids]
        raw = self.written[np.repeat(first - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)].tobytes()
        bounds = np.concatenate(([0], ends))[at].tolist()
        return [raw[x + 1 : y] for x, y in zip(bounds, bounds[1:], strict=False)]

    def decode(self, ids: bytes) -> str:
        """The text of one text's ids."""
        n = np.frombuffer(ids, "<i4")
        return self.texts(n, np.array([0, len(n)]))[0].decode("utf-8", "surrogatepass")


def load(path: str, zipf: bool = True) -> Pieces:
    """A model file's pieces, trie and scores."""
    rows, unigram = read_pieces(path)
    usable = [i for i, (p, _, k) in enumerate(rows) if k in (NORMAL, USER) and p]
    score = [s for _, s, _ in rows]
    if zipf and not unigram:
        norm = math.log(sum(1 / (r + 1) for r in range(len(usable))))
        order = sorted(usable, key=lambda i: -score[i])
        for rank, i in enumerate(order):
            score[i] = -math.log(rank + 1) - norm
    names = [p for p, _, _ in rows]
    byte_ids = [0] * 256
    for i, (p, _, k) in enumerate(rows):
        if k == BYTE:
            byte_ids[int(p[1:-1], 16)] = i
    base, check, value = double_array([(names[i].encode(), i) for i in usable])
    # whole numbers, so that sums and ties don't depend on where a text is cut
    score = [round(x * (1 << 20)) for x in score]
    unknown = min(score[i] for i in usable) - 10 * (1 << 20)
    return Pieces(base.tolist(), check.tolist(), value.tolist(), score, names, [k for _, _, k in rows], byte_ids, unknown)


_loaded: dict[tuple[str, bool], Pieces] = {}


def pieces(path: str, zipf: bool = True) -> Pieces:
    """One model for each process and file."""
    if (path, zipf) not in _loaded:
        _loaded[path, zipf] = load(path, zipf)
    return _loaded[path, zipf]


def encoded(docs: DataFrame, model: str, zipf: bool = True) -> DataFrame:
    """doc_id and the ids (binary, little-endian 32-bit) of each row's text."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = pieces(model, zipf)
        for batch in batches:
            for part in text_slices(batch):
                ids, at = m.flat(as_bytes(part.column("text")))
                ids, at = ids.astype("<i4").tobytes(), (4 * at).tolist()
                ids = [ids[x:y] for x, y in zip(at, at[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(ids, pa.binary())], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(tidy(of), "doc_id long, ids binary")


def decoded(ids: DataFrame, model: str, zipf: bool = True) -> DataFrame:
    """doc_id and text of rows of doc_id and ids."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = pieces(model, zipf)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([m.decode(x) for x in batch.column("ids").to_pylist()], pa.string())], names=["doc_id", "text"])

    return ids.select("doc_id", "ids").mapInArrow(of, "doc_id long, text string")


def round_trip(docs: DataFrame, model: str, zipf: bool = True) -> DataFrame:
    """doc_id, n_pieces, n_bytes_pieces, ids_crc32, text_crc32 of the decoded text and whether it equals the text."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = pieces(model, zipf)
        is_byte = np.array([k == BYTE for k in m.kinds])
        for batch in batches:
            for part in text_slices(batch):
                texts = as_bytes(part.column("text"))
                ids, at = m.flat(texts)
                back, raw = m.texts(ids, at), ids.astype("<i4").tobytes()
                bytes_before = np.concatenate(([0], np.cumsum(is_byte[ids])))
                crcs = [zlib.crc32(raw[4 * x : 4 * y]) for x, y in zip(at.tolist(), at[1:].tolist(), strict=False)]
                cols = [pa.array(np.diff(at), pa.int64()), pa.array(np.diff(bytes_before[at]), pa.int64()), pa.array(crcs, pa.int64()), pa.array(list(map(zlib.crc32, back)), pa.int64()), pa.array([x == y for x, y in zip(texts, back, strict=True)], pa.bool_())]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *cols], names=["doc_id", "n_pieces", "n_byte_pieces", "ids_crc32", "text_crc32", "same"])

    schema = "doc_id long, n_pieces long, n_byte_pieces long, ids_crc32 long, text_crc32 long, same boolean"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(tidy(of), schema)
