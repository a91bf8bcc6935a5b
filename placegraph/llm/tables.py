"""Reading the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small(df: DataFrame, most: int, size: Column | None = None) -> tuple[DataFrame, int]:
    """``df`` with a broadcast hint if it has ``most`` rows or fewer, else unchanged (an ordinary join follows); and its count.

    For rows of any length ``size`` gives each one's, and their sum is held against ``most``.
    """
    n = df.agg(F.coalesce(F.sum(F.lit(1) if size is None else size), F.lit(0))).first()[0]
    return (F.broadcast(df) if n <= most else df), n


def fresh(df: DataFrame, name: str) -> str:
    """``name`` with as many underscores after it as no column of ``df`` has (names differ by more than case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def row_key(*columns: str) -> Column:
    """A 64-bit key of a row's id and contents, so that rows of one id stay apart unless they are equal."""
    return F.xxhash64(*(F.col(c).cast("long" if c == "doc_id" else "string") for c in columns))
