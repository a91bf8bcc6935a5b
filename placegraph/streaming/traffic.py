"""Bandwidth upkeep and traffic measures on streams (ts, user_id, value, …)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.session import Scratch

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parquet*")


def window_traffic(events: DataFrame, machines: int = 16, width: str = "1 hour", late: str = "2 hours", slide: str | None = None) -> DataFrame:
    """(start, mid, n, cents): traffic of each machine in tumbling or sliding windows; later rows than ``late`` are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    g = events.withWatermark("ts", late).groupBy(w.alias("w"), (F.col("user_id") % machines).cast("int").alias("mid"))
    return g.agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(F.col("w.start").alias("start"), "mid", "n", "cents")


def sessions(events: DataFrame, gap: str = "15 minutes", late: str = "2 hours") -> DataFrame:
    """(mid, start, end, n): bursts of a user's transfers."""
    g = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def degree_counts(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id").agg(F.count("*").alias("n"))


def with_regions(events: DataFrame, nation: DataFrame, machines: int = 25) -> DataFrame:
    """Stream-static join: each transfer with its machine's pod (the table of machines is small and broadcast)."""
    pods = F.broadcast(nation.select(F.col("n_nationkey").alias("mid"), F.col("n_regionkey").alias("pod")))
    return events.select("event_id", (F.col("user_id") % machines).cast("int").alias("mid")).join(pods, "mid")


def requests_answered(events: DataFrame, ask: str, answer: str, within: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Stream-stream join: events of one type with those of another of the same user that follow within a time; both sides' state is bounded by the watermark."""
    a = events.where(F.col("event_type") == ask).withWatermark("ts", late).select(F.col("event_id").alias("asked"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"))
    b = events.where(F.col("event_type") == answer).withWatermark("ts", late).select(F.col("event_id").alias("answered"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    return a.join(b, (F.col("u1") == F.col("u2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {within}"))).select("asked", "answered")


def without_repeats(events: DataFrame, late: str = "10 days") -> DataFrame:
    """Transfers that were logged more than once, once each; ids older than the watermark are forgotten."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def ema_stream(events: DataFrame, alpha: float = 0.1, machines: int = 8) -> DataFrame:
    """(a, b, ema, n) of each pair of machines after each batch: state is the average and the number of samples.

    Rows of a batch come to a key sorted by (ts, event_id) and are folded one Arrow chunk after the other, so that no
    key's batch is held whole.
    """
    import pandas as pd

    def step(key, batches, state):
        ema, n = state.get if state.exists else (None, 0)
        rows = []
        for part in batches:
            rows.append(part[["ts", "event_id", "value"]])
        for x in pd.concat(rows).sort_values(["ts", "event_id"])["value"]:
            ema = float(x) if ema is None else (1 - alpha) * ema + alpha * float(x)
            n += 1
        state.update((ema, n))
        yield pd.DataFrame({"a": [key[0]], "b": [key[1]], "ema": [ema], "n": [n]})

    end = F.col("event_id") % machines
    keyed = events.select((F.col("user_id") % machines).cast("int").alias("x"), end.cast("int").alias("y"), "ts", "event_id", "value").where("x <> y")
    keyed = keyed.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "ts", "event_id", "value")
    return keyed.groupBy("a", "b").applyInPandasWithState(step, "a int, b int, ema double, n long", "ema double, n long", "update", "NoTimeout")


def run_to_files(stream: DataFrame, mode: str = "append", keys: tuple[str, ...] = ()) -> DataFrame:
    """Run over what is there (``availableNow``) into files of the shared folder and read the result.

    ``append``: all rows; ``complete``: the last batch's table; ``update``: the last row of each key. A batch that
    runs again overwrites its own folder, so each counts once.
    """
    spark = stream.sparkSession
    scratch = Scratch(spark)
    out, state = scratch.path(), scratch.path()

    def keep(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/batch={batch}")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in stream.schema)
    every = spark.read.schema(f"{schema}, batch int").parquet(out)
    if mode == "complete":
        last = every.agg(F.max("batch").alias("batch"))
        return every.join(F.broadcast(last), "batch").drop("batch")
    if mode == "update":
        rest = [c for c in stream.columns if c not in keys]
        newest = every.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("last"))
        return newest.select(*keys, *(F.col(f"last.{c}").alias(c) for c in rest)).select(stream.columns)
    return every.drop("batch")


def remap_on_change(stream: DataFrame, levels: int, machines: int, alpha: float = 0.1, threshold: float = 0.01, base: float = 50.0) -> list[tuple]:
    """(batch, drift, moved, version): each batch of (m, value) rows updates the bandwidths, and a drift beyond the threshold remaps.

    The driver holds the N x N averages and the placement; a batch reaches it as one mean for each machine. A batch that is run
    again finds its number and changes nothing.
    """
    import numpy as np

    from placegraph.plans import trees as T

    scratch = Scratch(stream.sparkSession)
    held = {"bw": np.full((machines, machines), base), "placed": None, "version": 0, "log": {}}

    def take(df: DataFrame, batch: int) -> None:
        if batch in held["log"]:
            return
        v = {r["m"]: r["v"] for r in df.groupBy("m").agg(F.avg("value").alias("v")).collect()}  # a row for each machine
        old = held["bw"]
        new = np.array([[(1 - alpha) * old[a, b] + alpha * min(v.get(a, base), v.get(b, base)) for b in range(machines)] for a in range(machines)])
        drift, moved = float(abs(new.sum() - old.sum()) / old.sum()), 0
        if held["placed"] is None or drift > threshold:
            tree = T.build_mtree(new)
            held["placed"], moved = T.remap(levels, tree, held["placed"] or T.map_trees(levels, T.build_mtree(old)))
            held["version"] += 1
        held["bw"], held["log"][batch] = new, (batch, round(drift, 6), int(moved), held["version"])

    q = stream.writeStream.foreachBatch(take).option("checkpointLocation", scratch.path()).trigger(availableNow=True).start()
    q.awaitTermination()
    return [held["log"][b] for b in sorted(held["log"])]
