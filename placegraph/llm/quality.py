"""Quality rules with adaptive thresholds from mergeable quantile sketches.

Each document gets exact counts (one vectorised pass). Documents that pass the two base rules feed
integer histograms with 16 buckets an octave (relative error under 1/16), one for each measure,
language and source; such sketches merge by adding counts, so partial aggregation builds them and a
group of fewer than ``min_group`` documents is judged by the merged sketch of its language, or of
everything. Fences lie ``spread`` quartile ranges, and a fixed slack, outside the quartiles; they
replace fixed cutoffs. The fences (one row for each language and source) are joined back, and a
document outside any of them is rejected.

Null text counts as empty; null language and source form groups of their own; very long texts are counted
in blocks. Every row is judged by itself: a null or repeated ``doc_id``, ties, repeated rows and extra
columns, whatever their names, don't matter. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm.tables import fresh, row_key, small
from placegraph.llm.textkit import Words, as_bytes, mixed, text_slices, tidy, windows
from placegraph.session import Scratch

#: Fixed values of the base rules.
MIN_WORDS, MAX_REPEAT_PERCENT, WINDOW, SYMBOLS = 10, 20, 5, b"#*$%&|<>"
#: Fixed values of the adaptive rules: measure, whether it is fenced below as well, slack outside the fence.
MEASURES = (("mean_chars", True, 150), ("symbol_rate", False, 60), ("dup_line_rate", False, 300), ("repeat_rate", False, 60))
SPREAD, MIN_GROUP = 4, 100
#: Ids broadcast to filter rows; beyond that an ordinary join.
MOST_BROADCAST = 1 << 20
#: What a row's verdict depends on, and its id.
ROW = ("doc_id", "text", "lang", "source")
KEEP = ("doc_id", "lang", "source", "row")
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(SYMBOLS)] = True


def counts_of(texts: list[bytes]) -> dict[str, np.ndarray]:
    """The six counts of each text."""
    if not texts:
        return {k: np.zeros(0, np.int64) for k in COUNTS}
    w = Words(texts)
    base, n = w.base[:-1], np.diff(w.first)
    in_word = np.zeros(len(w.bytes) + 1, np.int8)
    in_word[w.starts] += 1
    in_word[w.ends] -= 1
    inside = np.cumsum(in_word[:-1], dtype=np.int8).astype(bool)
    lead = (w.bytes & 0xC0) != 0x80
    out = {"n_words": n, "word_chars": np.add.reduceat((lead & inside).astype(np.int64), base), "n_symbols": np.add.reduceat(_SYMBOL[w.bytes].astype(np.int64), base)}
    dups, lines = [], []
    for t in texts:
        real = [x for x in t.split(b"\n") if x and not x.isspace()]
        lines.append(len(real))
        dups.append(len(real) - len(set(real)))
    out |= {"n_dup_lines": np.array(dups, np.int64), "n_lines": np.array(lines, np.int64)}
    g = windows(w.hashes(), WINDOW)
    covered = np.zeros(len(w.starts) + 1, np.int32)
    if len(g):
        at = np.flatnonzero(w.doc[: len(g)] == w.doc[WINDOW - 1 :])
        key = g[at] ^ mixed(w.doc[at].astype(np.uint64) + np.uint64(1))
        order = np.argsort(key)
        k = key[order]
        same = np.concatenate(([False], k[1:] == k[:-1], [False]))
        twice = at[order[same[1:] | same[:-1]]]
        np.add.at(covered, twice, 1)
        np.add.at(covered, twice + WINDOW, -1)
    hit = np.concatenate(([0], np.cumsum(np.cumsum(covered[:-1]) > 0)))
    out["n_repeat_words"] = hit[w.first[1:]] - hit[w.first[:-1]]
    return out


def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in text_slices(batch):
            c = counts_of(as_bytes(part.column("text")))
            yield pa.RecordBatch.from_arrays([*(part.column(k) for k in KEEP), *(pa.array(c[k], pa.int64()) for k in COUNTS)], names=[*KEEP, *COUNTS])


def document_counts(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, a key of the row's contents and the six counts of each row."""
    narrow = docs.select(F.col("doc_id").cast("long"), F.col("lang").cast("string"), F.col("source").cast("string"), row_key(*ROW).alias("row"), F.col("text").cast("string"))
    return narrow.mapInArrow(tidy(_count_batches), "doc_id long, lang string, source string, row long, " + ", ".join(f"{k} long" for k in COUNTS))


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def _measures() -> dict[str, Column]:
    per = lambda k, of, by: F.expr(f"coalesce({k} * {of} div nullif({by}, 0), 0)")
    return {"mean_chars": per(100, "word_chars", "n_words"), "symbol_rate": per(1000, "n_symbols", "n_words"), "dup_line_rate": per(1000, "n_dup_lines", "n_lines"), "repeat_rate": per(1000, "n_repeat_words", "n_words")}


def bucket(v: str) -> Column:
    """Bucket of a non-negative integer: itself under 32, then 16 buckets an octave."""
    return F.expr(f"case when {v} < 32 then {v} else 16 * (length(bin({v})) - 4) + shiftright({v}, length(bin({v})) - 5) - 16 end")


def bucket_floor(b: str) -> Column:
    """The least integer of a bucket."""
    return F.expr(f"case when {b} < 32 then {b} else shiftleft({b} % 16 + 16, cast({b} div 16 - 1 as int)) end")


def sketches(counts: DataFrame) -> DataFrame:
    """(lang, source, measure, bucket, n): the histograms of the documents that pass the base rules."""
    m = _measures()
    rows = counts.where(~base_failed()).select("lang", "source", F.explode(F.array(*(F.struct(F.lit(k).alias("measure"), c.alias("v")) for k, c in m.items()))).alias("m"))
    rows = rows.select("lang", "source", "m.measure", "m.v").withColumn("bucket", bucket("v"))
    return rows.groupBy("lang", "source", "measure", "bucket").agg(F.count("*").alias("n"))


def merge_sketches(sketch: DataFrame, *keys: str) -> DataFrame:
    """Sketches of coarser groups: counts of equal buckets add up."""
    return sketch.groupBy(*keys, "measure", "bucket").agg(F.sum("n").alias("n"))


def _quartiles(sketch: DataFrame, *keys: str) -> DataFrame:
    """One row for each group: its documents, and lo_ and hi_ fences of every measure."""
    group = Window.partitionBy(*keys, "measure")
    s = sketch.withColumn("upto", F.sum("n").over(group.orderBy("bucket"))).withColumn("total", F.sum("n").over(group))
    at = lambda p: F.min(F.when(100 * F.col("upto") >= p * F.col("total"), F.col("bucket")))
    q = s.groupBy(*keys, "measure").agg(F.max("total").alias("total"), at(25).alias("b1"), at(75).alias("b3"))
    q = q.withColumn("q1", bucket_floor("b1")).withColumn("q3", bucket_floor("b3"))
    fences = []
    for name, below, slack in MEASURES:
        pick = F.col("measure") == name
        gap = SPREAD * (F.col("q3") - F.col("q1")) + slack
        fences.append(F.max(F.when(pick, F.col("q3") + gap)).alias(f"hi_{name}"))
        if below:
            fences.append(F.max(F.when(pick, F.col("q1") - gap)).alias(f"lo_{name}"))
    return q.groupBy(*keys).agg(F.max("total").alias("docs"), *fences)


def thresholds(sketch: DataFrame, groups: DataFrame) -> DataFrame:
    """Fences of each (lang, source) of ``groups``, from the finest sketch of enough documents."""
    names = [f"hi_{m}" for m, _, _ in MEASURES] + [f"lo_{m}" for m, below, _ in MEASURES if below]
    tag = lambda df, t: df.select(*(c for c in df.columns if c in ("lang", "source", "one")), F.col("docs").alias(f"docs_{t}"), *(F.col(c).alias(f"{c}_{t}") for c in names))
    own = tag(_quartiles(sketch, "lang", "source"), "own").withColumnsRenamed({"lang": "l", "source": "s"})
    lang = tag(_quartiles(merge_sketches(sketch, "lang"), "lang"), "lang").withColumnsRenamed({"lang": "l2"})
    every = _quartiles(merge_sketches(sketch.withColumn("one", F.lit(1)), "one"), "one").first()  # one row
    g = groups.join(own, F.col("lang").eqNullSafe(F.col("l")) & F.col("source").eqNullSafe(F.col("s")), "left")
    g = g.join(lang, F.col("lang").eqNullSafe(F.col("l2")), "left")
    pick = lambda c: F.when(F.col("docs_own") >= MIN_GROUP, F.col(f"{c}_own")).when(F.col("docs_lang") >= MIN_GROUP, F.col(f"{c}_lang")).otherwise(F.lit(every[c] if every else None).cast("long"))
    return g.select("lang", "source", *(pick(c).alias(c) for c in names))


def judged(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, the row's key, the counts, base_failed and kept of each row of ``docs`` (doc_id, text, lang, source)."""
    scratch = scratch or Scratch(docs.sparkSession)
    counts = scratch.keep(document_counts(docs))
    groups = counts.select("lang", "source").distinct()
    fences = thresholds(sketches(counts), groups).withColumnsRenamed({"lang": "l", "source": "s"})
    m = counts.withColumns(_measures()).join(fences, F.col("lang").eqNullSafe(F.col("l")) & F.col("source").eqNullSafe(F.col("s")), "left")
    outside = F.lit(False)
    for name, below, _ in MEASURES:
        outside = outside | (F.col(name) > F.col(f"hi_{name}"))
        if below:
            outside = outside | (F.col(name) < F.col(f"lo_{name}"))
    return m.select("doc_id", "row", *COUNTS[:5], base_failed().alias("base_failed"), (~base_failed() & ~F.coalesce(outside, F.lit(False))).alias("kept"))


def keep_good(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """The rows of ``docs`` that the rules keep, unchanged."""
    scratch = scratch or Scratch(docs.sparkSession)
    key = fresh(docs, "row")
    bad, _ = small(scratch.keep(judged(docs, scratch).where("not kept").select(F.col("row").alias(key)).distinct()), MOST_BROADCAST)
    return docs.withColumn(key, row_key(*ROW)).join(bad, key, "left_anti").select(docs.columns)
