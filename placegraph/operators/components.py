"""Connected components by alternating star contractions (distributed, logarithmic rounds)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.session import Scratch


def _large_star(both: DataFrame) -> DataFrame:
    """``both``: every edge in both directions. Larger neighbours of u are hung on the least of u and its neighbours."""
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(down: DataFrame) -> DataFrame:
    """``down``: edges with v < u. The smaller neighbours of u, and u, are hung on the least of them."""
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v")))


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", scratch: Scratch | None = None, max_rounds: int = 60) -> DataFrame:
    """(vid, component) for every vertex that has an edge to another one; component is the least id.

    Each round is two aggregations and two joins on rows that never outnumber the edges; partial
    aggregation handles hubs, and the joins are plain equi-joins that AQE may split when skewed.
    Rows with a null end and self loops are ignored; repeated edges are folded. The driver sees one
    count and one checksum a round.
    """
    scratch = scratch or Scratch(edges.sparkSession)
    e = edges.select(F.greatest(src, dst).alias("u"), F.least(src, dst).alias("v"))
    e = scratch.keep(e.where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col("u") != F.col("v"))).distinct())
    seen = None
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        nxt = scratch.keep(_small_star(_large_star(both).where("u <> v").distinct()).where("u <> v").distinct())
        now = nxt.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        scratch.free(e)
        e = nxt
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = e.select(F.col("v").alias("vid")).distinct().withColumn("component", F.col("vid"))
    return e.select(F.col("u").alias("vid"), F.col("v").alias("component")).unionByName(roots)
