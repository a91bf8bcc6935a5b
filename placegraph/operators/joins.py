"""Joins and filters around the graph operators: skewed keys, placements side by side, subgraphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def skew_join(big: DataFrame, small: DataFrame, key: str, hot_from: int = 100_000, most_hot: int = 1 << 18) -> DataFrame:
    """Inner join on ``key`` where single keys may hold a large part of ``big``.

    Keys of more than ``hot_from`` rows are counted first (partial aggregation); their rows are spread over
    ceil(rows / hot_from) salts, and the other side's rows of these keys are repeated for each salt. All other
    keys are joined as they are. The list of hot keys is broadcast while it has ``most_hot`` rows or fewer.
    """
    hot = big.groupBy(key).agg(F.count("*").alias("rows")).where(F.col("rows") > hot_from)
    hot = hot.select(key, F.ceil(F.col("rows") / F.lit(hot_from)).cast("int").alias("salts"))
    hot = F.broadcast(hot) if hot.count() <= most_hot else hot
    salt = F.pmod(F.xxhash64(*big.columns, F.monotonically_increasing_id()), F.col("salts")).cast("int")
    left = big.join(hot, key).withColumn("salt", salt).drop("salts")
    right = small.join(hot, key).withColumn("salt", F.explode(F.expr("sequence(0, salts - 1)"))).drop("salts")
    rest = big.join(hot, key, "left_anti").join(small, key)
    return left.join(right, [key, "salt"]).drop("salt").unionByName(rest)


def placement_changes(old: DataFrame, new: DataFrame) -> DataFrame:
    """(pid, from_mid, to_mid) of partitions that moved, appeared (from null) or went (to null): a full outer join."""
    a, b = old.select("pid", F.col("mid").alias("from_mid")), new.select("pid", F.col("mid").alias("to_mid"))
    return a.join(b, "pid", "full").where(~F.col("from_mid").eqNullSafe(F.col("to_mid")))


def dominated_links(bandwidth: DataFrame, factor: float = 2.0) -> DataFrame:
    """(a, b, faster): for each pair of machines the pairs at least ``factor`` times as fast, by a range (theta) join of N * N rows."""
    other = F.broadcast(bandwidth.select(F.col("mbps").alias("m2")))  # pairs of machines only
    return bandwidth.join(other, F.col("m2") >= factor * F.col("mbps"), "left").groupBy("a", "b").agg(F.count("m2").alias("faster"))


def filter_edges(edges: DataFrame, predicate: Column) -> DataFrame:
    return edges.where(predicate)


def select_vertices(vertices: DataFrame, predicate: Column) -> DataFrame:
    return vertices.where(predicate).select("vid")


def induced_subgraph(edges: DataFrame, vids: DataFrame) -> DataFrame:
    """Edges with both ends among ``vids``."""
    e = edges.join(vids.select(F.col("vid").alias("src")), "src", "left_semi")
    return e.join(vids.select(F.col("vid").alias("dst")), "dst", "left_semi").select("src", "dst", "w")


def min_degree(edges: DataFrame, least: int) -> DataFrame:
    """(vid, degree) of vertices with at least ``least`` edges at either end."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("vid"))
    return ends.groupBy("vid").agg(F.count("*").alias("degree")).where(F.col("degree") >= least)
