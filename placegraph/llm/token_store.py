"""Content-addressed store of token ids.

Each document's ids (with the end id) are cut where a rolling hash of the last ``ROLL`` ids has its
nine high bits at zero, so that equal passages give equal chunks wherever they stand; cuts come at least
``LEAST`` and at most ``MOST`` ids apart. A chunk is named by a digest of its ids and stored once.

Layout under a folder:
* ``store/kind=chunk``: hash (16 bytes), n, ids (little-endian, ``width`` bytes an id);
* ``recipes``: part files in ascending doc_id order: part, place, doc_id, start (ids of all documents
  before it), n_tokens, root, and the hashes of its chunks in order;
* ``manifest``: for each part the number of documents and ids and the Merkle root of its documents (a
  document's root is the Merkle root of its chunks; its leaf adds doc_id, start and n_tokens);
* ``head``: one row: bytes an id, parts, documents, ids, and the Merkle root of the parts' roots.

Every read first checks the recipes against the manifest, and the manifest against the head: a part that is
missing or too many, recipes that are swapped or changed, or a changed manifest row raise ``ValueError``. Then
every digest is recomputed: a chunk must match its name, a document its root. Documents are read
back whole by ``read_documents``; ``read_digests`` reads every stored chunk once and combines the
checksums of the chunks of a document, without moving ids through a shuffle.

Null text counts as empty: one id, the end id. Very long texts become many chunks; a recipe holds 16 bytes
for each. Documents of equal doc_id are ordered by root (equal ones, being the same, either way); null ids
come first. Extra columns are ignored, whatever their names; an empty table gives an empty store.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from placegraph.llm.encoder import encoder
from placegraph.llm.textkit import as_bytes, mixed, runs, text_slices, tidy
from placegraph.session import Scratch

ROLL, LEAST, MOST = 16, 128, 4096
#: Digests a task remembers of chunks that it has sent already.
SEEN = 200_000
ROWS = "kind string, hash binary, n long, ids binary, doc_id long, root binary, chunks array<binary>"
RECIPE = "doc_id long, n_tokens long, root binary, chunks array<binary>, part int, place long, start long"
PART = "part int, documents long, ids long, root binary"
#: Hashes of ids (of their low 16 bits) for the rolling sum.
_ID_HASH = (mixed(np.arange(1, 1 + (1 << 16), dtype=np.uint64)) >> np.uint64(32)).astype(np.uint32)


def digest(b: bytes) -> bytes:
    return blake2b(b, digest_size=16).digest()


def merkle_root(leaves: list[bytes]) -> bytes:
    """Root of the binary tree over the leaves; a single node at the end of a level moves up unchanged."""
    if not leaves:
        return digest(b"")
    while len(leaves) > 1:
        pairs = [digest(b"\x01" + a + b) for a, b in zip(leaves[0::2], leaves[1::2], strict=False)]
        leaves = pairs + leaves[-1:] * (len(leaves) % 2)
    return leaves[0]


def document_leaf(doc_id: int | None, start: int, n_tokens: int, root: bytes) -> bytes:
    return digest(struct.pack("<?qqq", doc_id is None, doc_id or 0, start, n_tokens) + root)


def _marks(ids: np.ndarray) -> np.ndarray:
    """Places after which the rolling hash asks for a cut."""
    h, span = _ID_HASH[ids & 0xFFFF] if ids.itemsize > 2 else _ID_HASH[ids], 1
    while span < ROLL:  # after each step h[i] covers the last 2 * span ids
        h[span:] += h[:-span] * np.uint32(pow(0x9E3779B1, span, 1 << 32))
        span *= 2
    return np.flatnonzero(h >> np.uint32(23) == 0) + 1  # the high bits depend on all of them


def _ends(marks: list[int], last: int, end: int) -> list[int]:
    """Ends of the chunks of the ids from ``last`` to ``end``, marks among them given."""
    out = []
    for m in [*marks, end]:
        while m - last > MOST:
            last += MOST
            out.append(last)
        if m - last >= LEAST or m == end:
            out.append(m)
            last = m
    return out


def all_cut_points(ids: np.ndarray, at: np.ndarray) -> list[list[int]]:
    """Ends of the chunks of each of several sequences that begin at ``at`` (with the total).

    A cut is at least ``LEAST`` ids from a sequence's start, further than the hash looks back, so the
    sequences before don't matter.
    """
    marks = _marks(ids)
    where = np.searchsorted(marks, at, "right").tolist()
    marks, at = marks.tolist(), at.tolist()
    return [_ends(marks[i:j], x, y) for i, j, x, y in zip(where, where[1:], at, at[1:], strict=False)]


def cut_points(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of an id sequence."""
    return all_cut_points(ids, np.array([0, len(ids)]))[0]


def _write_rows(tokenizer: str, split: str | None, end_id: int) -> Callable:
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, seen = encoder(tokenizer, split), set()
        width = enc.dtype.itemsize
        for batch in batches:
            for part in text_slices(batch):
                ids, at = enc.flat(as_bytes(part.column("text")), end_id)
                raw = ids.tobytes()
                names, sizes, chunks, roots, lists = [], [], [], [], []
                for first, ends in zip(at.tolist(), all_cut_points(ids, at), strict=False):
                    hashes = []
                    for to in ends:
                        chunk = raw[first * width : to * width]
                        h = digest(chunk)
                        hashes.append(h)
                        if h not in seen:
                            seen.add(h)
                            names.append(h)
                            sizes.append(to - first)
                            chunks.append(chunk)
                        first = to
                    roots.append(merkle_root(hashes))
                    lists.append(hashes)
                c, d = len(names), len(roots)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(["chunk"] * c + ["recipe"] * d, pa.string()), pa.array(names + [None] * d, pa.binary()),
                        pa.array(np.concatenate((np.array(sizes, np.int64), np.diff(at)))), pa.array(chunks + [None] * d, pa.binary()),
                        pa.concat_arrays([pa.nulls(c, pa.int64()), part.column("doc_id")]), pa.array([None] * c + roots, pa.binary()), pa.array([None] * c + lists, pa.list_(pa.binary())),
                    ],
                    names=["kind", "hash", "n", "ids", "doc_id", "root", "chunks"],
                )
                if len(seen) > SEEN:
                    seen.clear()

    return tidy(of)


def _once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows without chunks that came before."""
    seen: set[bytes] = set()
    for batch in batches:
        keep = [h is None or (h not in seen and not seen.add(h)) for h in batch.column("hash").to_pylist()]
        yield batch.filter(pa.array(keep, pa.bool_()))


def _by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for table in runs(batches, "part"):
        for part in np.unique(table.column("part").to_numpy()):
            own = table.filter(pc.equal(table.column("part"), pa.scalar(int(part), pa.int32())))
            rows = [own.column(c).to_pylist() for c in ("doc_id", "start", "n_tokens", "root")]
            root = merkle_root([document_leaf(*x) for x in zip(*rows, strict=True)])
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([own.num_rows], pa.int64()), pa.array([sum(rows[2])], pa.int64()), pa.array([root], pa.binary())], names=["part", "documents", "ids", "root"])


def _parts(recipes: DataFrame) -> DataFrame:
    """The manifest rows that the recipes ask for."""
    n = int(recipes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    narrow = recipes.select("part", "place", "doc_id", "start", "n_tokens", "root")
    return narrow.repartition(n, "part").sortWithinPartitions("part", "place").mapInArrow(_by_part, PART)


def _summary(manifest: DataFrame) -> tuple[int, int, int, bytes]:
    """Parts, documents, ids and root of the parts (16 bytes of each part file reach the driver)."""
    rows = manifest.orderBy("part").collect()
    return len(rows), sum(r["documents"] for r in rows), sum(r["ids"] for r in rows), merkle_root([bytes(r["root"]) for r in rows])


def write_store(docs: DataFrame, path: str, tokenizer: str, split: str | None = "byte", end_id: int = 0) -> None:
    """Encode and store the documents. One shuffle carries each task's new chunks to the place of their hash."""
    spark = docs.sparkSession
    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = narrow.mapInArrow(_write_rows(tokenizer, split, end_id), ROWS)
    # recipes are dealt by root and id, chunks by hash; equal chunks of a task's shuffle partition become one
    parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = rows.repartition(parts, F.when(F.col("hash").isNotNull(), F.xxhash64("hash")).otherwise(F.xxhash64("root", "doc_id")))
    dealt.mapInArrow(_once, ROWS).write.option("compression", "zstd").partitionBy("kind").parquet(f"{path}/store")
    recipes = _store(spark, path, "recipe").select("doc_id", F.col("n").alias("n_tokens"), "root", "chunks")
    ordered = recipes.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "root").withColumn("part", F.spark_partition_id())
    ordered.withColumn("place", F.monotonically_increasing_id()).write.parquet(f"{path}/ordered")
    ordered = spark.read.schema(RECIPE.removesuffix(", start long")).parquet(f"{path}/ordered")
    sums = ordered.groupBy("part").agg(F.sum("n_tokens").alias("here"))
    before = F.coalesce(F.sum("here").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = F.broadcast(sums.select("part", before.alias("before")))  # one row for each part file
    inside = F.coalesce(F.sum("n_tokens").over(Window.partitionBy("part").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = ordered.join(sums, "part").withColumn("start", F.col("before") + inside).drop("before")
    placed.write.parquet(f"{path}/recipes")
    _parts(read_recipes(spark, path)).write.parquet(f"{path}/manifest")
    n, documents, ids, root = _summary(_manifest(spark, path))
    head = spark.createDataFrame([Row(width=encoder(tokenizer, split).dtype.itemsize, parts=n, documents=documents, ids=ids, root=root)], "width int, parts long, documents long, ids long, root binary")
    head.coalesce(1).write.parquet(f"{path}/head")


def _store(spark: SparkSession, path: str, kind: str) -> DataFrame:
    return spark.read.schema(ROWS.removeprefix("kind string, ") + ", kind string").parquet(f"{path}/store").where(F.col("kind") == kind)


def _manifest(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(PART).parquet(f"{path}/manifest")


def read_recipes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(RECIPE).parquet(f"{path}/recipes")


def verified(spark: SparkSession, path: str) -> np.dtype:
    """Check recipes, manifest and head of a store against each other; the type of its ids."""
    head = spark.read.parquet(f"{path}/head").collect()
    if len(head) != 1:
        raise ValueError("a store has one head")
    want, manifest = head[0], _manifest(spark, path)
    if _summary(manifest) != (want["parts"], want["documents"], want["ids"], bytes(want["root"])):
        raise ValueError("the manifest doesn't match the head")
    have = _parts(read_recipes(spark, path)).withColumnsRenamed({"documents": "d", "ids": "i", "root": "r"})
    both = manifest.join(have, "part", "full")
    wrong = both.where(~(F.col("documents").eqNullSafe(F.col("d")) & F.col("ids").eqNullSafe(F.col("i")) & F.col("root").eqNullSafe(F.col("r"))))
    if bad := wrong.select("part").head():
        raise ValueError(f"the recipes of part {bad['part']} don't match the manifest")
    return np.dtype(f"<u{want['width']}")


def crc32_of_join(a: int, b: int, size: int, steps: dict[int, list[int]] = {}) -> int:  # noqa: B006  (kept on purpose: a table for each size)
    """crc32 of x + y from the checksums of x and y and the size of y: a's bits pass through size zero bytes, a linear map."""
    if not a:
        return b
    rows = steps.get(size)
    if rows is None:
        zero = zlib.crc32(b"\0" * size)
        rows = steps[size] = [zlib.crc32(b"\0" * size, 1 << i) ^ zero for i in range(32)]
        if len(steps) > 8192:
            steps.pop(next(iter(steps)))
    i = 0
    while a:
        if a & 1:
            b ^= rows[i]
        a >>= 1
        i += 1
    return b


def _checked(dtype: np.dtype) -> Callable:
    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            crcs = []
            for h, ids in zip(batch.column("hash").to_pylist(), batch.column("ids").to_pylist(), strict=True):
                if digest(ids) != h:
                    raise ValueError(f"chunk {h.hex()} doesn't match its name")
                crcs.append(zlib.crc32(np.frombuffer(ids, dtype).astype("<u4")))
            yield pa.RecordBatch.from_arrays([batch.column("hash"), batch.column("n"), pa.array(crcs, pa.int64())], names=["hash", "n", "crc"])

    return tidy(of)


def _check_document(hashes: list[bytes | None], sizes: list[int | None], n_tokens: int, root: bytes) -> None:
    if None in sizes or sum(sizes) != n_tokens or merkle_root(hashes) != root:
        raise ValueError("a document doesn't match its root")


def _combined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        crcs = []
        for root, total, parts in zip(batch.column("root").to_pylist(), batch.column("n_tokens").to_pylist(), batch.column("parts").to_pylist(), strict=True):
            _check_document([x["hash"] for x in parts], [x["n"] for x in parts], total, root)
            crc = 0
            for x in parts:
                crc = crc32_of_join(crc, x["crc"], 4 * x["n"])
            crcs.append(crc)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), batch.column("n_tokens"), pa.array(crcs, pa.int64()), batch.column("n_chunks")], names=["doc_id", "start", "n_tokens", "ids_crc32", "n_chunks"])


def _with_parts(spark: SparkSession, path: str, chunks: DataFrame, *columns: str) -> DataFrame:
    """The recipes with ``parts``: position, hash and the given columns of each of a document's chunks, in order."""
    recipes = read_recipes(spark, path)
    refs = recipes.select("part", "place", F.posexplode("chunks").alias("pos", "hash"))
    parts = refs.join(chunks, "hash", "left").groupBy("part", "place").agg(F.sort_array(F.collect_list(F.struct("pos", "hash", *columns))).alias("parts"))
    return recipes.withColumn("n_chunks", F.size("chunks").cast("long")).drop("chunks").join(parts, ["part", "place"])


def read_digests(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 (of the ids as 32-bit integers) and n_chunks of every document, all verified."""
    dtype = verified(spark, path)
    chunks = _store(spark, path, "chunk").select("hash", "n", "ids").mapInArrow(_checked(dtype), "hash binary, n long, crc long")
    whole = _with_parts(spark, path, chunks, "n", "crc")
    return whole.select("doc_id", "start", "n_tokens", "root", "n_chunks", "parts").mapInArrow(_combined, "doc_id long, start long, n_tokens long, ids_crc32 long, n_chunks long")


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start and ids (array<long>) of every document, all verified."""
    dtype = verified(spark, path)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for root, total, parts in zip(batch.column("root").to_pylist(), batch.column("n_tokens").to_pylist(), batch.column("parts").to_pylist(), strict=True):
                _check_document([x["hash"] for x in parts], [None if x["ids"] is None else len(x["ids"]) // dtype.itemsize for x in parts], total, root)
                if any(digest(x["ids"]) != x["hash"] for x in parts):
                    raise ValueError("a chunk doesn't match its name")
                out.append(np.frombuffer(b"".join(x["ids"] for x in parts), dtype).astype(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), pa.array(out, pa.list_(pa.int64()))], names=["doc_id", "start", "ids"])

    chunks = _store(spark, path, "chunk").select("hash", "ids")
    whole = _with_parts(spark, path, chunks, "ids")
    return whole.select("doc_id", "start", "n_tokens", "root", "parts").mapInArrow(tidy(of), "doc_id long, start long, ids array<long>")


def stored_digests(docs: DataFrame, tokenizer: str, split: str | None = "byte", end_id: int = 0, scratch: Scratch | None = None) -> DataFrame:
    """Write a store to the shared folder and read its digests back."""
    scratch = scratch or Scratch(docs.sparkSession)
    path = scratch.path()
    write_store(docs, path, tokenizer, split, end_id)
    return read_digests(docs.sparkSession, path)
