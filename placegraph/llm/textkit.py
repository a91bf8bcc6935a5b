"""Vectorised text helpers that run inside Arrow-batched tasks (numpy, no per-character Python)."""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
#: Bytes of text handled at once; longer single texts are hashed in blocks of this size.
BLOCK = 1 << 20


@functools.cache
def _libc() -> ctypes.CDLL | None:
    """The C library, told once a process to map large blocks apart, so that they go back when they are freed."""
    try:
        libc = ctypes.CDLL(None)
        libc.mallopt(-3, 1 << 22)  # M_MMAP_THRESHOLD
        libc.malloc_trim
    except (OSError, AttributeError):  # another C library: nothing to tune
        return None
    pa.set_memory_pool(pa.system_memory_pool())
    return libc


def hand_back() -> None:
    """Return free heap to the system: workers live on between tasks and stages."""
    if libc := _libc():
        libc.malloc_trim(0)


def tidy(of: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A task's function that leaves no free heap behind."""

    @functools.wraps(of)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _libc()
        try:
            yield from of(batches)
        finally:
            hand_back()

    return run


def tidy_group(of: Callable[[pa.Table], pa.Table]) -> Callable[[pa.Table], pa.Table]:
    """The same for a function of a whole group."""

    @functools.wraps(of)
    def run(table: pa.Table) -> pa.Table:
        _libc()
        try:
            return of(table)
        finally:
            hand_back()

    return run


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer: every input bit reaches every output bit."""
    x = x.astype(U, copy=True)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> U(shift)
        x *= U(factor)
    x ^= x >> U(31)
    return x


_TABLE = mixed(np.arange(1, 257, dtype=U) * U(0x9E3779B97F4A7C15))
_BASE = 0x5851F42D4C957F2D
_INVERSE = pow(_BASE, -1, 1 << 64)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept per process."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(n, BLOCK + 4096)
        have = np.full(size, U(base))
        have[0] = 1
        have = np.multiply.accumulate(have)
        if size <= 4 * BLOCK:
            _powers[base] = have
    return have[:n]


def span_hashes(a: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte spans [start, end) of ``a`` (ascending starts): equal bytes, equal hash."""
    out = np.zeros(len(starts), U)
    i = 0
    while i < len(starts):
        lo = int(starts[i])
        j = max(i + 1, int(np.searchsorted(starts, lo + BLOCK, "left")))
        hi = int(ends[i:j].max())
        s = np.empty(hi - lo + 1, U)
        s[0] = 0
        np.cumsum(_TABLE[a[lo:hi]] * _power(_BASE, hi - lo), out=s[1:])
        b, e = starts[i:j] - lo, ends[i:j] - lo
        out[i:j] = (s[e] - s[b]) * _power(_INVERSE, hi - lo + 1)[b] + (e - b).astype(U)
        i = j
    return mixed(out)


class Words:
    """The words (runs without ASCII white space) of several UTF-8 texts, as flat arrays."""

    def __init__(self, texts: list[bytes]):
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        self.n_docs = len(texts)
        self.base = np.concatenate(([0], np.cumsum(sizes + 1)))
        self.bytes = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
        space = _SPACE[self.bytes]
        turn = np.flatnonzero(space[1:] != space[:-1]) + 1
        if not space[0]:
            turn = np.concatenate(([0], turn))
        self.starts, self.ends = turn[0::2], turn[1::2]
        self.starts = self.starts[: len(self.ends)]
        self.first = np.searchsorted(self.starts, self.base)  # index of each document's first word, then the total
        self.doc = np.repeat(np.arange(self.n_docs), np.diff(self.first))

    def hashes(self) -> np.ndarray:
        return span_hashes(self.bytes, self.starts, self.ends)


def windows(h: np.ndarray, size: int) -> np.ndarray:
    """Hashes of each run of ``size`` consecutive word hashes; entry i starts at word i."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(0, U)
    out = np.zeros(n, U)
    for k in range(size):
        out += h[k : k + n] * U((2 * k + 3) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF | 1)
    return mixed(out)


def shingle_sets(texts: list[bytes], size: int = 5) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text; a shorter text has one for its whole sequence, none without words."""
    w = Words(texts)
    h = w.hashes()
    g = windows(h, size)
    out = []
    for lo, hi in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        n = hi - lo
        if n >= size:
            out.append(np.unique(g[lo : hi - size + 1]))
        elif n:
            out.append(windows(h[lo:hi], n) ^ U(n))
        else:
            out.append(np.zeros(0, U))
    return out


def chunks(sizes: list[int], most: int = 2 * BLOCK) -> Iterator[slice]:
    """Slices of consecutive rows whose sizes add up to ``most`` at most (a single larger row stands alone)."""
    lo = total = 0
    for i, n in enumerate(sizes):
        if i > lo and total + n > most:
            yield slice(lo, i)
            lo, total = i, 0
        total += n
    if lo < len(sizes):
        yield slice(lo, len(sizes))


def text_slices(batch: pa.RecordBatch, column: str = "text", most: int = 2 * BLOCK) -> Iterator[pa.RecordBatch]:
    """The batch in slices of bounded text size, so that working arrays stay small whatever the batch size."""
    at = batch.schema.get_field_index(column)
    sizes = pc.fill_null(pc.binary_length(batch.column(at)), 0).to_pylist()
    for s in chunks(sizes, most):
        yield batch.slice(s.start, s.stop - s.start)


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text; null counts as empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def runs(batches: Iterator[pa.RecordBatch], key: str, most: int = 0) -> Iterator[pa.Table]:
    """Whole runs of equal ``key`` from batches sorted by it, several short runs to a table (``most`` rows or more)."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        k = batch.column(batch.schema.get_field_index(key)).to_numpy(zero_copy_only=False)
        turn = np.flatnonzero(k[1:] != k[:-1])
        if held and held[-1].column(held[-1].schema.get_field_index(key))[-1].as_py() != k[0] and rows >= most:
            yield pa.Table.from_batches(held)
            held, rows = [], 0
        cut = int(turn[-1]) + 1 if len(turn) else 0
        if cut and rows + cut >= most:
            yield pa.Table.from_batches([*held, batch.slice(0, cut)])
            held, rows = [batch.slice(cut)], batch.num_rows - cut
        else:
            held.append(batch)
            rows += batch.num_rows
    if held:
        yield pa.Table.from_batches(held)


def short_keys(raw: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit keys of the byte spans [start, end): of their bytes if they have 64 or fewer, else of place and first bytes."""
    words = np.ndarray((len(raw) + 1,), "<u8", raw + bytes(16), strides=(1,))  # the eight bytes from each place on
    sizes = ends - starts
    out = sizes.astype(U) * U(0x9E3779B97F4A7C15)
    rows = None
    for at in range(0, 64, 8):
        if at:
            rows = np.flatnonzero(sizes > at) if rows is None else rows[sizes[rows] > at]
            if not len(rows):
                break
        n = sizes if rows is None else sizes[rows]
        w = words[(starts if rows is None else starts[rows]) + at] & _LOW[np.minimum(n - at, 8)]
        h = out if rows is None else out[rows]
        h = (h ^ w) * U(0xBF58476D1CE4E5B9)
        h ^= h >> U(29)
        if rows is None:
            out = h
        else:
            out[rows] = h
    out *= U(0x94D049BB133111EB)
    out ^= out >> U(32)
    return out


_LOW = np.array([(1 << 8 * n) - 1 for n in range(9)], U)


class SpanTable:
    """A bounded map of 64-bit keys to short arrays, in flat arrays (open addressing, all keys of a call at once)."""

    def __init__(self, most: int, dtype: np.dtype):
        self.most, self.dtype = most, np.dtype(dtype)
        self.mask = (1 << (2 * most - 1).bit_length()) - 1
        self.clear()

    def clear(self) -> None:
        self.slots = np.full(self.mask + 1, -1, np.int32)
        self.n = self.used = 0
        self.keys, self.first, self.size = np.zeros(1024, U), np.zeros(1024, np.int32), np.zeros(1024, np.int32)
        self.bank = np.zeros(4096, self.dtype)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Number of the entry of each key, -1 where there is none."""
        at = (keys & U(self.mask)).astype(np.int64)
        out = self.slots[at]
        wrong = np.flatnonzero((out >= 0) & (self.keys[out] != keys))
        while len(wrong):
            at[wrong] = (at[wrong] + 1) & self.mask
            out[wrong] = here = self.slots[at[wrong]]
            wrong = wrong[(here >= 0) & (self.keys[here] != keys[wrong])]
        return out

    def add(self, keys: np.ndarray, values: np.ndarray, sizes: np.ndarray) -> None:
        """Enter distinct new keys with their arrays (one after another in ``values``)."""
        if self.n + len(keys) > self.most:
            self.clear()
            if len(keys) > self.most:  # nothing of so large a batch is kept
                return
        n, used = self.n + len(keys), self.used + len(values)
        grown = lambda x, size: x if len(x) >= size else np.concatenate((x, np.zeros(max(size, 2 * len(x)) - len(x), x.dtype)))
        self.keys, self.first, self.size, self.bank = grown(self.keys, n), grown(self.first, n), grown(self.size, n), grown(self.bank, used)
        self.keys[self.n : n], self.size[self.n : n] = keys, sizes
        self.first[self.n : n] = self.used + np.cumsum(sizes) - sizes
        self.bank[self.used : used] = values
        at, entry = (keys & U(self.mask)).astype(np.int64), np.arange(self.n, n, dtype=np.int32)
        self.n, self.used = n, used
        while len(at):
            free = self.slots[at] < 0
            self.slots[at[free]] = entry[free]
            left = self.slots[at] != entry  # taken before, or by another of these
            at, entry = (at[left] + 1) & self.mask, entry[left]

    def resolve(self, keys: np.ndarray, cached: np.ndarray, fixed: np.ndarray, value: np.ndarray, make) -> tuple[np.ndarray, np.ndarray]:
        """The arrays of all keys one after another, and their sizes.

        ``fixed`` keys have ``value``; others that aren't known are made, equal ``cached`` ones once:
        ``make`` gets rows and returns their arrays, one after another, and the sizes.
        """
        at = np.where(cached & ~fixed, self.find(keys), -1)
        missing = np.flatnonzero((at < 0) & ~fixed)
        extra, extra_size = np.zeros(0, self.dtype), np.zeros(0, np.int64)
        where = np.full(len(keys), -1, np.int64)  # of keys made now: their place among these
        if len(missing):
            again = missing[cached[missing]]
            new, row, back = np.unique(keys[again], return_index=True, return_inverse=True)
            alone = missing[~cached[missing]]
            extra, extra_size = make(np.concatenate((again[row], alone)))
            where[again], where[alone] = back, len(new) + np.arange(len(alone))
        known = at >= 0
        sizes = np.where(known, self.size[at], len(value)).astype(np.int64)
        first = np.where(known, self.first[at], self.used + len(extra)).astype(np.int64)
        made = where >= 0
        extra_first = np.cumsum(extra_size) - extra_size
        sizes[made], first[made] = extra_size[where[made]], self.used + extra_first[where[made]]
        bank = np.concatenate((self.bank[: self.used], extra.astype(self.dtype), value.astype(self.dtype)))
        ends = np.cumsum(sizes)
        out = bank[np.repeat(first - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)]
        if len(missing):
            kept = int(extra_size[: len(new)].sum())
            self.add(new, extra[:kept], extra_size[: len(new)])
        return out, sizes
