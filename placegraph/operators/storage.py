"""Partitioned graph store: one folder a partition, edges sorted by source, and a catalog of trees and placement."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.functions.ids import pid_of


def write_graph(edges: DataFrame, path: str, parts: int) -> None:
    """Encoded edges by source partition. The partition id is the shuffle's target, so a task writes one folder."""
    e = edges.withColumn("pid", pid_of(F.col("src")))
    e.repartitionById(parts, "pid").sortWithinPartitions("pid", "src", "dst").write.partitionBy("pid").parquet(f"{path}/edges")


def read_graph(spark: SparkSession, path: str, pids: list[int] | None = None) -> DataFrame:
    """All edges, or those of some partitions (folders are pruned)."""
    e = spark.read.parquet(f"{path}/edges")
    return e if pids is None else e.where(F.col("pid").isin(pids))


def save_catalog(spark: SparkSession, path: str, placement: list[int], tree: list[tuple], version: int = 0) -> None:
    """Placement and tree as small tables of a version, so that a repeated write of one version changes nothing."""
    spark.createDataFrame(list(enumerate(placement)), "pid int, mid int").write.mode("overwrite").parquet(f"{path}/catalog/v={version}/placement")
    spark.createDataFrame(tree, "level int, node int, size long, cut double, members string").write.mode("overwrite").parquet(f"{path}/catalog/v={version}/tree")


def load_catalog(spark: SparkSession, path: str, version: int = 0) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/catalog/v={version}/placement"), spark.read.parquet(f"{path}/catalog/v={version}/tree")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t") -> DataFrame:
    """Edge lists in csv/tsv, json, orc or parquet, or adjacency text ``id degree n0 n1 …``."""
    schema = "src long, dst long, w long"
    if fmt == "adjacency":
        t = spark.read.text(path).select(F.transform(F.split("value", " "), lambda x: x.cast("long")).alias("v"))
        return t.select(F.expr("v[0]").alias("src"), F.explode(F.expr("slice(v, 3, greatest(0, size(v) - 2))")).alias("dst"), F.lit(1).cast("long").alias("w"))
    reader = spark.read.schema(schema)
    e = reader.option("sep", sep).csv(path) if fmt == "csv" else reader.format(fmt).load(path)
    return e.withColumn("w", F.coalesce("w", F.lit(1)))


def write_edges(edges: DataFrame, path: str, fmt: str = "csv", sep: str = "\t") -> None:
    """Edge lists in the formats that ``read_edges`` reads; adjacency text leaves weights out."""
    if fmt == "adjacency":
        lists = edges.groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("n"))
        lists.select(F.concat_ws(" ", F.col("src").cast("string"), F.size("n").cast("string"), F.col("n").cast("array<string>")).alias("value")).write.text(path)
    elif fmt == "csv":
        edges.select("src", "dst", "w").write.option("sep", sep).csv(path)
    else:
        edges.select("src", "dst", "w").write.format(fmt).save(path)


def save_bucketed(edges: DataFrame, table: str, path: str, buckets: int) -> DataFrame:
    """Edges as a catalog table bucketed and sorted by source: joins and aggregates on the source need no exchange."""
    edges.write.bucketBy(buckets, "src").sortBy("src").option("path", path).saveAsTable(table)
    return edges.sparkSession.table(table)
