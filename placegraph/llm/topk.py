"""Exact top-k search by exhaustive term-at-a-time accumulation.

Vectors are scaled to integers (floor of scale times each component); a component that isn't zero is a
posting (dimension, weight). Queries and candidates are dealt to blocks; a cell pairs one block of
queries with one of candidates. There the candidates' postings are taken dimension by dimension, and
each query's weighted postings are added to its row of a dense score array (a band of queries at a time,
in the narrowest integers that hold every sum); a partition selection keeps the k best of each query,
and the cells' lists are merged by query.

Every row is a query (if picked) and a candidate of its own, also among rows of one id; a query's own row is
its only row that is left out. Rows whose vector is null or holds a null or non-finite component, and rows
with a null id, take part in nothing. Vectors of different lengths meet on their common dimensions, an
empty vector scores 0 with all; long vectors only make the cells' arrays wider. Scores that leave 64 bits
are held at its ends. Ties go to the smaller id; a query with fewer than k candidates gets all. Extra
columns are ignored, whatever their names; an empty table, or one without a query, gives no row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm.tables import fresh
from placegraph.llm.textkit import hand_back
from placegraph.session import Scratch

QUERY_BLOCK, VECTOR_BLOCK, LEAST_GROUPS = 2048, 4096, 24
#: Queries whose score rows are dense at the same time.
BAND = 128
RESULT = "query long, query_id long, vec_id long, score long"
_RESULT = pa.schema([("query", pa.int64()), ("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])


def usable(vector: Column) -> Column:
    d = vector.cast("array<double>")
    return vector.isNotNull() & F.forall(d, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    """The vectors as rows, padded with zeros."""
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    values, sizes = lists.flatten().to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy())
    width = int(sizes.max(initial=0))
    if (sizes == width).all():
        return values.reshape(len(sizes), width)
    out = np.zeros((len(sizes), width))
    out[np.arange(width)[None, :] < sizes[:, None]] = values
    return out


def integers(queries: np.ndarray, vectors: np.ndarray, scale: int) -> tuple[np.ndarray, np.ndarray]:
    """Both scaled to whole numbers, of the narrowest kind that holds every sum."""
    q, v = np.floor(queries * scale), np.floor(vectors * scale)
    most = float(np.abs(q).max(initial=0)) * float(np.abs(v).max(initial=0)) * max(1, min(q.shape[1], v.shape[1]))
    if most >= 2**62:
        return tuple(np.array([[int(x) for x in r] for r in m], object).reshape(m.shape) for m in (q, v))
    kind = np.int32 if most < 2**31 else np.int64
    return q.astype(kind), v.astype(kind)


def accumulate(q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Scores (query x vector) of integer vectors, one dimension's postings after the other."""
    scores = np.zeros((len(q), len(v)), q.dtype)
    part = np.empty_like(scores)
    for d in range(min(q.shape[1], v.shape[1])):
        weights, asked = np.ascontiguousarray(v[:, d]), np.flatnonzero(q[:, d] != 0)
        rows = np.flatnonzero(weights != 0)
        if 2 * len(rows) >= len(v) and 2 * len(asked) >= len(q):  # postings of most: the whole rows are scattered to
            np.multiply(q[:, d][:, None], weights[None, :], out=part)
            scores += part
        elif len(rows) and len(asked):
            scores[np.ix_(asked, rows)] += q[asked, d][:, None] * weights[rows][None, :]
    return np.clip(scores, -(2**63), 2**63 - 1).astype(np.int64) if scores.dtype == object else scores


def best(scores: np.ndarray, own: np.ndarray, keys: np.ndarray, ids: np.ndarray, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """For each query its number and the places of its k best, by descending score and ascending id; its own row left out."""
    for i, row in enumerate(scores):
        at = np.flatnonzero(keys != own[i])
        if len(at) > k:
            s = row[at]
            at = at[s >= np.partition(s, len(s) - k)[len(s) - k]]
        yield i, at[np.lexsort((ids[at], ~row[at]))[:k]]


def _cell(k: int, scale: int):
    def of(queries: pa.Table, rows: pa.Table) -> pa.Table:
        if not queries.num_rows or not rows.num_rows:
            return _RESULT.empty_table()
        q, v = integers(_matrix(queries.column("v")), _matrix(rows.column("v")), scale)
        own, query_ids = queries.column("row").to_numpy(), queries.column("vec_id").to_numpy()
        keys, ids = rows.column("row").to_numpy(), rows.column("vec_id").to_numpy()
        parts = []
        for lo in range(0, len(q), BAND):
            scores = accumulate(q[lo : lo + BAND], v)
            for i, at in best(scores, own[lo : lo + BAND], keys, ids, k):
                parts.append((np.full(len(at), own[lo + i]), np.full(len(at), query_ids[lo + i]), ids[at], scores[i][at]))
        out = pa.table([pa.array(np.concatenate(x).astype(np.int64)) for x in zip(*parts, strict=True)], schema=_RESULT)
        hand_back()
        return out

    return of


def top_k(vectors: DataFrame, is_query: Column, k: int = 10, scale: int = 1024, vec_id: str = "vec_id", embedding: str = "embedding", scratch: Scratch | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best of each row that ``is_query`` (of the table's columns) picks, against all other rows."""
    spark = vectors.sparkSession
    scratch = scratch or Scratch(spark)
    picked = fresh(vectors, "picked")
    v = vectors.withColumn(picked, F.coalesce(is_query, F.lit(False)))
    v = v.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).cast("array<double>").alias("v"), F.col(picked).alias("picked"))
    v = v.where(F.col("vec_id").isNotNull() & usable(F.col("v")))
    v = scratch.keep(v.withColumn("row", F.monotonically_increasing_id()))  # written once, so that a row's number stays
    n, n_queries = v.agg(F.count("*"), F.count(F.when(F.col("picked"), 1))).first()
    groups = max(LEAST_GROUPS, spark.sparkContext.defaultParallelism, -(-n // VECTOR_BLOCK))
    blocks = max(1, -(-n_queries // QUERY_BLOCK))
    numbers = lambda to: F.explode(F.sequence(F.lit(0), F.lit(to - 1)))
    dealt = lambda to, seed: F.pmod(F.xxhash64("row", F.lit(seed)), F.lit(to)).cast("int")
    asked = v.where("picked").withColumn("q", dealt(blocks, 1)).withColumn("c", numbers(groups))
    every = v.withColumn("c", dealt(groups, 0)).withColumn("q", numbers(blocks))
    found = asked.groupBy("q", "c").cogroup(every.groupBy("q", "c")).applyInArrow(_cell(k, scale), RESULT)
    order = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
