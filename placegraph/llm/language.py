"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Features are hashed n-grams of one to three code points of the lower-cased text; a term's weight is its
share of the text's n-grams times its inverse document frequency in the training rows. Weights are
learned with follow-the-regularised-leader steps (per-coordinate rates, elastic-net penalty: the L1 part
keeps the model sparse); then one temperature is fitted to calibration rows, and softmax scores are
divided by it.

Training rows: non-null text (of ``longest`` code points at most) and language; of each language the same
number, the first by a hash of the id over the whole table: ``per_language``, or fewer so that there are at most
``most`` in all (which also bounds the languages, the most frequent ones). These are the documented bounds of
the classifier's sample. Prediction reads whole texts of all rows, however long. Null text, or text
without a letter: ``und`` with score 0; so is everything if nothing could be learned (an empty table).
Ties go to the first language by name. Null ids, repeated rows and extra columns, whatever their names,
need no care.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm.textkit import text_slices, tidy

BITS, ORDERS = 15, (1, 2, 3)
PER_LANGUAGE, MOST, LONGEST = 400, 4000, 1 << 15
#: Step size, its offset, L1 and L2 penalties, passes over the rows.
ALPHA, BETA, L1, L2, PASSES = 2.0, 1.0, 2e-4, 1e-4, 3


def grams(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all n-grams of the texts, and where each text's begin (with the total)."""
    raw = [t.encode("utf-32-le", "surrogatepass") for t in texts]
    sizes = np.array([len(r) // 4 for r in raw], np.int64)
    c = np.frombuffer(b"".join(raw), np.uint32)
    base = np.concatenate(([0], np.cumsum(sizes)))
    doc = np.repeat(np.arange(len(texts), dtype=np.int32), sizes)
    parts, owners, h = [], [], np.zeros(len(c), np.uint32)
    for order in ORDERS:
        n = len(c) - order + 1
        if n <= 0:
            break
        h = h[:n] * np.uint32(0x9E3779B1) + c[order - 1 :] + np.uint32(order)
        x = h ^ (h >> np.uint32(15))
        x = (x * np.uint32(0x85EBCA6B)) >> np.uint32(32 - BITS)
        inside = doc[:n] == doc[order - 1 :]
        parts.append(x[inside])
        owners.append(doc[:n][inside])
    if not parts:
        return np.zeros(0, np.uint32), np.zeros(len(texts) + 1, np.int64)
    feature, owner = np.concatenate(parts), np.concatenate(owners)
    order = np.argsort(owner, kind="stable")
    return feature[order], np.searchsorted(owner[order], np.arange(len(texts) + 1))


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


@dataclass
class Model:
    languages: list[str]
    weights: np.ndarray  # feature x language, float32, with the inverse document frequency multiplied in
    bias: np.ndarray
    temperature: float = 1.0

    def logits(self, texts: list[str]) -> np.ndarray:
        out = np.tile(self.bias, (len(texts), 1))
        f, at = grams(texts)
        n = np.diff(at)
        some = n > 0
        if some.any():
            out[some] += np.add.reduceat(self.weights[f], at[:-1][some], axis=0, dtype=np.float64) / n[some][:, None]
        return out

    def probabilities(self, texts: list[str]) -> np.ndarray:
        z = self.logits(texts) / self.temperature
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)


def fit(texts: list[str], labels: list[str], calibrate: list[bool]) -> Model | None:
    """Learn from rows that aren't for calibration, and fit the temperature to those that are."""
    languages = sorted({x for x, c in zip(labels, calibrate, strict=True) if not c}) or sorted(set(labels))
    if not languages:
        return None
    k, dim = len(languages), 1 << BITS
    number = {x: i for i, x in enumerate(languages)}
    rows = [i for i, c in enumerate(calibrate) if not c] or list(range(len(texts)))
    sparse, df = [], np.zeros(dim)
    for i in rows:
        f, _ = grams([texts[i].lower()])
        u, c = np.unique(f, return_counts=True)
        df[u] += 1
        sparse.append((u, c / max(1, len(f)), number[labels[i]]))
    idf = np.log((1 + len(rows)) / (1 + df)) + 1
    z, n, w = np.zeros((dim + 1, k)), np.zeros((dim + 1, k)), np.zeros((dim + 1, k))
    rng = np.random.default_rng(7)
    for _ in range(PASSES):
        for i in rng.permutation(len(sparse)):
            u, tf, y = sparse[i]
            u, x = np.append(u, dim), np.append(tf * idf[u], 0.1)  # the last row is the bias
            zi, ni = z[u], n[u]
            lam = np.where(u == dim, 0.0, L1)[:, None]
            wi = np.where(np.abs(zi) <= lam, 0.0, -(zi - np.sign(zi) * lam) / ((BETA + np.sqrt(ni)) / ALPHA + L2))
            s = x @ wi
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1
            g = x[:, None] * p
            z[u] = zi + g - (np.sqrt(ni + g * g) - np.sqrt(ni)) / ALPHA * wi
            n[u] = ni + g * g
    lam = np.full((dim + 1, 1), L1)
    lam[dim] = 0
    w = np.where(np.abs(z) <= lam, 0.0, -(z - np.sign(z) * lam) / ((BETA + np.sqrt(n)) / ALPHA + L2))
    model = Model(languages, (w[:dim] * idf[:, None]).astype(np.float32), 0.1 * w[dim])
    held = [i for i, c in enumerate(calibrate) if c and labels[i] in number] or rows
    s = model.logits([texts[i].lower() for i in held])
    y = np.array([number[labels[i]] for i in held])

    def loss(t: float) -> float:
        v = s / t
        v = v - v.max(1, keepdims=True)
        return float(-(v[np.arange(len(y)), y] - np.log(np.exp(v).sum(1))).mean())

    model.temperature = min(np.geomspace(0.02, 20, 121).tolist(), key=loss)
    return model


def training_rows(docs: DataFrame, usable: Column, per_language: int = PER_LANGUAGE, most: int = MOST, key: str = "doc_id", longest: int = LONGEST) -> list:
    """(text, lang, calibrate) of the bounded sample: one count by language, then one filtered scan."""
    scale = 1 << 30
    rows = docs.select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"), F.pmod(F.xxhash64(key), F.lit(scale)).alias("draw"), usable.alias("usable"))
    rows = rows.where(F.col("usable") & F.col("lang").isNotNull() & (F.length("text") <= longest)).drop("usable")
    counts = rows.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(most).collect()
    if not counts:
        return []
    each = max(1, min(per_language, most // len(counts)))
    # a rare language's rows all pass; of a frequent one some more than are needed, before they are ranked
    share = docs.sparkSession.createDataFrame([(r["lang"], min(scale, int(scale * (1.5 * each + 50) / r["n"]) + 1)) for r in counts], "lang string, share long")
    picked = rows.join(F.broadcast(share), "lang").where("draw < share")  # at most ``most`` rows are broadcast
    order = F.row_number().over(Window.partitionBy("lang").orderBy("draw", "text"))
    picked = picked.withColumn("place", order).where(F.col("place") <= each).collect()
    return [(r["text"], r["lang"], r["draw"] % 5 == 0) for r in sorted(picked, key=lambda r: (r["draw"], r["lang"], r["text"]))]


def trained(docs: DataFrame, usable: Column, per_language: int = PER_LANGUAGE, most: int = MOST, key: str = "doc_id", longest: int = LONGEST) -> Model | None:
    rows = training_rows(docs, usable, per_language, most, key, longest)
    return fit([r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows]) if rows else None


def predicted(docs: DataFrame, model: Model | None, *keep: str) -> DataFrame:
    """The columns ``keep`` of ``docs`` with lang_pred and score."""
    narrow = docs.select(*keep, F.col("text").cast("string").alias("text"))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, most=1 << 19):
                texts = [(t or "").lower() for t in part.column("text").to_pylist()]
                known = np.array([model is not None and has_letter(t) for t in texts], bool)
                best, score = ["und"] * len(texts), np.zeros(len(texts))
                if known.any():
                    p = model.probabilities([t for t, k in zip(texts, known, strict=True) if k])
                    at = np.flatnonzero(known)
                    score[at] = p.max(1)
                    for i, b in zip(at.tolist(), p.argmax(1).tolist(), strict=True):
                        best[i] = model.languages[b]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(best, pa.string()), pa.array(score, pa.float64())], names=[*keep, "lang_pred", "score"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in narrow.schema if f.name in keep)
    return narrow.mapInArrow(tidy(of), f"{schema}, lang_pred string, score double")
