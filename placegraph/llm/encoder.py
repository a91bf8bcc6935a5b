"""Exact fast encoding with a tokenizer file of the tokenizers library.

The library splits a text into pieces and encodes each piece on its own, so equal pieces have equal
ids. Texts of the Latin range are split here, all texts of a call at once, by character classes in numpy;
pieces meet the ids of known ones in a hash table (64-bit keys; a bounded memory of flat arrays), and the
library encodes only those that aren't there. Any other text, or one that might hold a special token,
goes to the library whole. Results are the library's, which the tests check.
"""

from __future__ import annotations

import os

import numpy as np

from placegraph.llm.textkit import SpanTable, short_keys

LETTER, DIGIT, OTHER, SPACE, END = range(5)
_CLASS = np.full(256, OTHER, np.uint8)
_CLASS[[*range(65, 91), *range(97, 123), *range(128, 256)]] = LETTER  # two-byte letters only: see UNSURE
_CLASS[48:58] = DIGIT
_CLASS[[9, 10, 11, 12, 13, 32]] = SPACE
_CLASS[0] = END
#: Second letters of the fixed contractions (after an apostrophe), and both letters of the longer ones.
_SHORT, _LONG = b"stmd", (b"re", b"ve", b"ll")
#: Bytes of texts that go to the library: some controls, U+0080 to U+00BF, U+0240 and above. Other characters up to U+023F are letters but for three.
_UNSURE = np.zeros(256, bool)
_UNSURE[[0, 28, 29, 30, 31, 0xC2, *range(0xC9, 256)]] = True
_NO_LETTERS = ("×".encode(), "÷".encode(), "İ".encode(), b"<|")


def _sure(raw: bytes) -> bool:
    """Whether the rules here and the library's agree on all characters of a text (UTF-8), or of several."""
    return not any(x in raw for x in _NO_LETTERS) and not _UNSURE[np.frombuffer(raw, np.uint8)].any()


def piece_starts(a: np.ndarray, words: bool) -> np.ndarray:
    """Which bytes begin a piece. Texts end with a zero byte each, a piece of its own.

    Pieces are runs of letters, of digits or of other characters, and contractions after an apostrophe that
    begins a piece. ``words``: every digit is a piece, and white space is dropped by the caller. Else a run
    takes a single blank before it along, and other white space before a run leaves its last character
    as a piece of its own.
    """
    kind = _CLASS[a]
    start = np.empty(len(a), bool)
    start[0] = True
    np.not_equal(kind[1:], kind[:-1], out=start[1:])
    start |= kind == END
    if words:
        start |= kind == DIGIT
    else:
        after = np.flatnonzero(start[1:] & (kind[:-1] == SPACE) & (kind[1:] != END)) + 1
        start[after - 1] = True
        start[after[a[after - 1] == 32]] = False
    at = np.flatnonzero((a == 39) & start)
    at = at[kind[at + 1] == LETTER]  # a zero byte ends the array, so there is a next one, and one after a letter
    one, two = a[at + 1], a[at + 2]
    short, long = np.isin(one, np.frombuffer(_SHORT, np.uint8)), np.zeros(len(at), bool)
    for x, y in _LONG:
        long |= (one == x) & (two == y)
    start[at[short | long] + 1] = False
    start[at[short] + 2] = True
    start[at[long] + 3] = True
    return start


class Encoder:
    """Ids of texts as little-endian integers (two bytes an id if the vocabulary allows, else four)."""

    def __init__(self, path: str, split: str | None = None, most: int = 1 << 20, longest: int = 64):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.library.get_vocab_size() <= 1 << 16 else "<u4")
        self.split, self.words = split, split == "word"
        self.mark, self.apart = (b" 0 ", DIGIT) if self.words else (b"\n", SPACE)
        self.mark_id = int(self._library([self.mark.decode()])[0][0]) if split else None
        self.most, self.longest = most, longest
        self.known = SpanTable(most, self.dtype)

    def _library(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(x.ids, self.dtype) for x in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _pieces(self, pieces: list[bytes], apart: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces, and how many each has. Many stand in one text between marks, as a mark's id comes from the mark alone."""
        ids, sizes = [np.zeros(0, self.dtype)], [np.zeros(0, np.int64)]
        for i in range(0, len(pieces), 500):
            part = pieces[i : i + 500]
            if apart[i : i + 500].any():
                each = self._library([p.decode() for p in part])
                ids += each
                sizes.append(np.fromiter(map(len, each), np.int64, len(each)))
                continue
            own = self._library([self.mark.join(part).decode()])[0]
            marks = own == self.mark_id
            sizes.append(np.diff(np.concatenate(([-1], np.flatnonzero(marks), [len(own)]))) - 1)
            ids.append(own[~marks])
        return np.concatenate(ids), np.concatenate(sizes)

    def _fast(self, raw: list[bytes], end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts that are cut here, ``end`` after each, and where each text's begin (with the total)."""
        joined = b"\0".join(raw) + b"\0"
        if self.words:
            joined = joined.decode().lower().encode()
        a = np.frombuffer(joined, np.uint8)
        start = np.flatnonzero(piece_starts(a, self.words))
        stop = np.append(start[1:], len(a))
        if self.words:
            real = _CLASS[a[start]] != SPACE
            start, stop = start[real], stop[real]
        ends = a[start] == 0

        def find(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            x, y = start[rows], stop[rows]
            return self._pieces([joined[i:j] for i, j in zip(x.tolist(), y.tolist(), strict=True)], _CLASS[a[y - 1]] == self.apart)

        ids, sizes = self.known.resolve(short_keys(joined, start, stop), stop - start <= self.longest, ends, end, find)
        bounds = np.concatenate(([0], np.cumsum(sizes)))
        return ids, bounds[np.concatenate(([0], np.flatnonzero(ends) + 1))]

    def flat(self, texts: list[bytes], end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (UTF-8) one after another, ``end_id`` (if given) after each, and where each text's begin (with the total)."""
        end = np.array([] if end_id is None else [end_id], self.dtype)
        if not texts:
            return end[:0], np.zeros(1, np.int64)
        if self.split and _sure(b" ".join(texts)):
            return self._fast(texts, end)
        sure = [self.split is not None and _sure(t) for t in texts]
        ids, at = self._fast([t for t, s in zip(texts, sure, strict=True) if s], end) if any(sure) else (end[:0], np.zeros(1, np.int64))
        slow = iter(self._library([t.decode() for t, s in zip(texts, sure, strict=True) if not s]))
        fast = (ids[x:y] for x, y in zip(at.tolist(), at[1:].tolist(), strict=False))
        parts = [next(fast) if s else np.concatenate((next(slow), end)) for s in sure]
        return np.concatenate(parts), np.concatenate(([0], np.cumsum(list(map(len, parts)))))

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as bytes."""
        ids, at = self.flat([t.encode() for t in texts])
        return [ids[x:y].tobytes() for x, y in zip(at.tolist(), at[1:].tolist(), strict=False)]


_made: dict[tuple, Encoder] = {}


def encoder(path: str, split: str | None) -> Encoder:
    """One encoder for each process and file."""
    if (path, split) not in _made:
        _made[path, split] = Encoder(path, split)
    return _made[path, split]
