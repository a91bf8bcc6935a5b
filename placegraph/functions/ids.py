"""Vertex ids that carry their partition: high bits partition, low bits offset."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

OFFSET_BITS = 41


def encode_vid(pid: Column, offset: Column) -> Column:
    return F.shiftleft(pid.cast("long"), OFFSET_BITS).bitwiseOR(offset)


def pid_of(vid: Column) -> Column:
    return F.shiftrightunsigned(vid, OFFSET_BITS).cast("int")


def offset_of(vid: Column) -> Column:
    return vid.bitwiseAND(F.lit((1 << OFFSET_BITS) - 1))


def encode_ids(assign: DataFrame) -> DataFrame:
    """(vid, pid) → (vid, pid, eid): numbered inside each partition in order of vid."""
    place = F.row_number().over(Window.partitionBy("pid").orderBy("vid")).cast("long") - 1
    return assign.withColumn("eid", encode_vid(F.col("pid"), place))


def encode_edges(edges: DataFrame, encoded: DataFrame) -> DataFrame:
    """Edges (src, dst, w) rewritten to encoded ids; afterwards no measure needs a join."""
    a = encoded.select(F.col("vid").alias("src"), F.col("eid").alias("s"))
    b = encoded.select(F.col("vid").alias("dst"), F.col("eid").alias("d"))
    return edges.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "w")
