"""Secret scans: base patterns, and strings whose novelty under a primed compressor gives them away.

Base spans come from three fixed patterns. The method adds spans of kind ``novel``: a candidate is an
unbroken token-like string that no base span covers whole, with a sensitive word close before it on
its line. Its novelty is what it adds to the size of a zstandard frame: the compressor is primed with a
dictionary of identifiers common in code and of the words that stand most often around candidates of
the whole table (``known_words``: a first pass over all rows, a list of bounded length), compresses the
surrounding text with and without the candidate, and the difference in bytes is set against the candidate's
length. Random strings add close to their entropy, identifiers and paths next to nothing; ratios of
``ratio`` or more are reported.

Null text counts as empty; an empty table gives none, and a dictionary of the fixed identifiers alone. Very
long texts and candidates are measured whole. Positions are code points, ends exclusive. Given the
dictionary rows are independent: repeated rows, ties, a null ``doc_id`` and extra columns, whatever
their names, need no care.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Callable, Iterator
from hashlib import sha256

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.textkit import text_slices, tidy

# The base patterns and their least lengths.
_any = lambda word: "".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in word)
ASSIGN = re.compile(f"({_any('password')}|{_any('passwd')}|{_any('secret')}|{_any('token')}|{_any('api')}_?{_any('key')})" + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
LEAST_ASSIGN = 12
KINDS = ("assign", "access", "hex", "novel")
#: Words that make what follows them sensitive.
SENSITIVE = re.compile(r"(?:passw(?:or)?d|passphrase|pwd|secret|token|api[_-]?key|access[_-]?key|private[_-]?key|credential|bearer|authorization|auth|signature|salt|session)[^\n]{0,48}?[\s:='\"(]$", re.I | re.A)
#: What a lower-cased text must hold for a sensitive word, or a key of an assignment, to be in it.
STEMS = ("passw", "passphrase", "pwd", "secret", "token", "key", "credential", "bearer", "auth", "signature", "salt", "session")
CANDIDATE = re.compile(r"(?<![A-Za-z0-9+/_=.-])[A-Za-z0-9+/_=.-]{16,}(?![A-Za-z0-9+/_=.-])")
#: Identifiers that prime the compressor (fixed values).
IDENTIFIERS = (
    "public static final private protected class interface import return function const string number boolean default value index length result response request client server config settings "
    "username password secret token api_key access_key private_key credential authorization bearer session cookie header content type application json http https www com org net example localhost "
    "get set add remove delete update create insert select from where table column database connection host port path file directory name user group admin root home bin usr local etc var tmp log "
    "self this init main args kwargs list dict array object map filter reduce for while if else try except raise throw catch error exception message status code data model view controller service "
    "abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 the and that with this from have not are was for you your which their will would there been more when"
)
CONTEXT, RATIO = 256, 0.55
#: Words that enter the dictionary: how they look, the fewest places, and how many at most.
WORD, PLACES, MOST_WORDS = re.compile(r"[A-Za-z][a-z]{3,23}"), 3, 4096
#: Distinct words that a task counts before it hands them on.
COUNTED = 100_000


class Novelty:
    """Marginal compressed bytes of a string in its surroundings."""

    def __init__(self, words: list[str] | None = None) -> None:
        """``words``: the most frequent last, where the compressor finds them most cheaply."""
        primed = zstandard.ZstdCompressionDict(" ".join([*(words or []), IDENTIFIERS]).encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        primed.precompute_compress(level=6)
        self.compress = zstandard.ZstdCompressor(level=6, dict_data=primed, write_content_size=False, write_checksum=False).compress

    def ratio(self, text: str, start: int, end: int) -> float:
        before, after = text[max(0, start - CONTEXT) : start], text[end : end + CONTEXT]
        with_it = len(self.compress((before + text[start:end] + after).encode("utf-8", "replace")))
        return (with_it - len(self.compress((before + after).encode("utf-8", "replace")))) / (end - start)


def has_stem(text: str) -> bool:
    low = text.lower()
    return any(x in low for x in STEMS)


def base_spans(text: str, stem: bool = True) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the base patterns; without a ``stem`` no assignment can match."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN] if stem else []
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def candidates(text: str) -> Iterator[tuple[int, int]]:
    """Spans of token-like strings with a sensitive word close before them on their line."""
    for m in CANDIDATE.finditer(text):
        a, b = m.span()
        line = text.rfind("\n", max(0, a - 64), a) + 1
        if SENSITIVE.search(text[max(line, a - 64, 0) : a]):
            yield a, b


def all_spans(text: str, novelty: Novelty, ratio: float = RATIO) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """Base spans, and all spans with the novel ones."""
    stem = has_stem(text)
    base = base_spans(text, stem)
    more, i, reach = [], 0, 0  # reach: furthest end of the base spans that begin at the candidate or before it
    for a, b in candidates(text) if stem else ():
        while i < len(base) and base[i][0] <= a:
            reach = max(reach, base[i][2])
            i += 1
        if b > reach and novelty.ratio(text, a, b) >= ratio:
            more.append((a, 3, b))
    return base, sorted(base + more)


def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts: Counter = Counter()

    def handed() -> pa.RecordBatch:
        out = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
        counts.clear()
        return out

    for batch in batches:
        for text in batch.column("text").to_pylist():
            if text and has_stem(text):
                for a, b in candidates(text):
                    counts.update(set(WORD.findall(text[max(0, a - CONTEXT) : b + CONTEXT])))
        if len(counts) > COUNTED:
            yield handed()
    yield handed()


def known_words(docs: DataFrame, most: int = MOST_WORDS) -> list[str]:
    """The words that stand around most candidates (and in them) of all rows, the most frequent last; at most ``most``."""
    counted = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(tidy(_count_words), "word string, n long")
    words = counted.groupBy("word").agg(F.sum("n").alias("n")).where(F.col("n") >= PLACES)
    return [r["word"] for r in words.orderBy(F.desc("n"), "word").limit(most).collect()][::-1]


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def _scan(ratio: float, words: list[str]) -> Callable:
    names = ["doc_id", "n_assign", "n_access", "n_hex", "n_novel", "base_sha256", "spans"]

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        novelty = Novelty(words)
        for batch in batches:
            for part in text_slices(batch):
                rows = []
                for text in part.column("text").to_pylist():
                    base, every = all_spans(text or "", novelty, ratio)
                    kinds = [k for _, k, _ in every]
                    rows.append((*(kinds.count(k) for k in range(4)), sha256(written(base).encode()).hexdigest(), written(every)))
                cols = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), [pa.int64()] * 4 + [pa.string()] * 2, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *cols], names=names)

    return tidy(of)


def secret_spans(docs: DataFrame, ratio: float = RATIO, words: list[str] | None = None) -> DataFrame:
    """doc_id, counts by kind, digest of the base spans and all spans of each row (``words``: those of ``docs`` if not given)."""
    words = known_words(docs) if words is None else words
    narrow = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return narrow.mapInArrow(_scan(ratio, words), "doc_id long, n_assign long, n_access long, n_hex long, n_novel long, base_sha256 string, spans string")


def redacted(text: str | None, novelty: Novelty, ratio: float = RATIO, mask: str = "[SECRET]") -> str | None:
    """The text with each run of overlapping spans replaced by the mask."""
    if not text:
        return text
    out, at, to = [], 0, -1
    for a, _, b in all_spans(text, novelty, ratio)[1]:
        if a >= to:
            out += [text[max(at, 0) : a], mask]
        to = max(to, b)
        at = to
    return "".join([*out, text[at:]])


def without_secrets(docs: DataFrame, ratio: float = RATIO, words: list[str] | None = None) -> DataFrame:
    """``docs`` with secrets masked in ``text`` (``n_chars``, if there, follows); all rows and columns stay."""
    words = known_words(docs) if words is None else words

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        novelty = Novelty(words)
        for batch in batches:
            for part in text_slices(batch):
                at = part.schema.get_field_index("text")
                clean = pa.array([redacted(t, novelty, ratio) for t in part.column(at).to_pylist()], part.schema.field(at).type)
                part = part.set_column(at, part.schema.field(at), clean)
                if (n := part.schema.get_field_index("n_chars")) >= 0:
                    sizes = [None if t is None else len(t) for t in clean.to_pylist()]
                    part = part.set_column(n, part.schema.field(n), pa.array(sizes, part.schema.field(n).type))
                yield part

    return docs.mapInArrow(tidy(of), docs.schema)
