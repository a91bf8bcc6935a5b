"""Sharding by a permutation-filled lookup table (DataFrame functions only on the main path).

Every shard has a preference order of the slots of a prime-sized table, given by two hashes of its name:
slot of its j-th choice = (offset + j * skip) mod size. Shards take turns; each claims the first slot of
its order that is free, until all are taken. Shards so get equal shares of the slots (within one), and a
change of the shard set moves few slots. A row's key is hashed to a slot, and a broadcast join finds the
slot's shard in constant time; nothing is shuffled. The table's size is a fixed parameter, so what is
broadcast (12 bytes a slot) doesn't grow with the data.

Keys are hashed as text, however long; a null key is placed as the empty text. Rows are placed one by one:
repeated rows go together, ties don't arise, an empty table stays empty. Extra columns are kept as they
are; where one has a new column's name, the new one takes underscores (``slot_``, ``shard_``).
"""

from __future__ import annotations

from hashlib import md5

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.llm.tables import fresh

SIZE = 4099


def hash32(text: str) -> int:
    return int(md5(text.encode()).hexdigest()[:8], 16)


def hash32_column(c: Column) -> Column:
    return F.conv(F.substring(F.md5(F.coalesce(c.cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long")


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def fill(shards: list[str], size: int = SIZE) -> list[int]:
    """The shard number of every slot. Driver-side: the work depends on the table's size alone."""
    if not is_prime(size):
        raise ValueError("the table's size must be prime")
    if not 0 < len(shards) <= size or len(set(shards)) < len(shards):
        raise ValueError("between one shard and one for each slot, with names of their own")
    offset = [hash32(f"{s}:offset") % size for s in shards]
    skip = [hash32(f"{s}:skip") % (size - 1) + 1 for s in shards]
    out, nxt, left = [-1] * size, [0] * len(shards), size
    while left:
        for i in range(len(shards)):
            if not left:
                break
            while out[slot := (offset[i] + nxt[i] * skip[i]) % size] >= 0:
                nxt[i] += 1
            out[slot] = i
            nxt[i] += 1
            left -= 1
    return out


def lookup_table(spark: SparkSession, shards: list[str], size: int = SIZE) -> DataFrame:
    """(slot, shard) as a small local relation."""
    rows = ", ".join(f"({slot}, {shard})" for slot, shard in enumerate(fill(shards, size)))
    return spark.sql(f"select * from values {rows} as t(slot, shard)")


def placed(df: DataFrame, key: str, shards: list[str], size: int = SIZE) -> DataFrame:
    """``df`` with ``slot`` and ``shard`` (its number), or names that ``df`` has not."""
    slot, shard = fresh(df, "slot"), fresh(df, "shard")
    table = F.broadcast(lookup_table(df.sparkSession, shards, size).toDF(slot, shard))  # ``size`` rows, a parameter
    slotted = df.withColumn(slot, F.pmod(hash32_column(F.col(key)), F.lit(size)).cast("int"))
    return slotted.join(table, slot).select(*df.columns, slot, shard)


def write_sharded(df: DataFrame, key: str, shards: list[str], path: str, files_per_shard: int = 1, size: int = SIZE) -> None:
    """Write ``df`` in one folder for each shard; rows of a shard are spread over its files by a hash of the rows."""
    slot, shard = fresh(df, "slot"), fresh(df, "shard")
    out = placed(df, key, shards, size).drop(slot)
    file = fresh(out, "file")
    out = out.withColumn(file, F.pmod(F.xxhash64(*df.columns), F.lit(files_per_shard)))
    out.repartition(len(shards) * files_per_shard, shard, file).drop(file).write.partitionBy(shard).parquet(path)


def moved_slots(before: list[str], after: list[str], size: int = SIZE) -> int:
    """Slots whose shard (by name) differs between two shard sets."""
    return sum(before[a] != after[b] for a, b in zip(fill(before, size), fill(after, size), strict=True))
