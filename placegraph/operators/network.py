"""Machine graphs: topologies, calibration, upkeep and bandwidth statistics.

``bandwidth`` frames hold (a, b, mbps) with a < b; machine counts are small (pairs are N * N).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from placegraph.functions.hashing import h32

#: Full link of a machine (MB/s, one Gb/s), and how much of it is left for each level of switches crossed.
CAP, PER_LEVEL = 125.0, 4.0


def _pairs(spark: SparkSession, n: int) -> DataFrame:
    a = spark.range(n).select(F.col("id").cast("int").alias("a"))
    return a.select("a", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("b")).where("a < b")


def topology_flat(spark: SparkSession, n: int, cap: float = CAP) -> DataFrame:
    return _pairs(spark, n).withColumn("mbps", F.lit(cap))


def topology_tree(spark: SparkSession, sizes: list[int], levels: int = 1, cap: float = CAP, per_level: float = PER_LEVEL) -> DataFrame:
    """Pods of the given sizes; with two levels, pods pair up under upper switches. Crossing a level divides by ``per_level``."""
    pod_of = [p for p, s in enumerate(sizes) for _ in range(s)]
    pod = lambda c: F.element_at(F.lit(pod_of), c + 1)
    crossed = (pod(F.col("a")) != pod(F.col("b"))).cast("int")
    if levels > 1:
        half = max(1, len(sizes) // 2)
        crossed = crossed + (F.floor(pod(F.col("a")) / half) != F.floor(pod(F.col("b")) / half)).cast("int")
    return _pairs(spark, len(pod_of)).withColumn("mbps", F.lit(cap) / F.pow(F.lit(per_level), crossed))


def topology_halfspeed(spark: SparkSession, n: int, q: int, seed: int = 42, cap: float = CAP) -> DataFrame:
    """One pod; the q machines of the least hash have half the bandwidth; a pair has the slower end's."""
    slow = {r["m"] for r in spark.range(n).select(F.col("id").alias("m"), h32("id", seed).alias("h")).orderBy("h", "m").limit(q).collect()}
    at = F.lit([cap / 2 if m in slow else cap for m in range(n)])
    return _pairs(spark, n).withColumn("mbps", F.least(F.element_at(at, F.col("a") + 1), F.element_at(at, F.col("b") + 1)))


def topology_sampled(spark: SparkSession, n: int, mean: float = 112.8, sd: float = 37.5, colocated_permille: int = 2, seed: int = 42) -> DataFrame:
    """Pairs of a public cloud: hashed draws close to normal (sum of twelve uniforms), few co-located pairs above 500 MB/s."""
    u = sum((h32("a", "b", seed, i) / F.lit(float(1 << 32)) for i in range(12)), F.lit(0.0))
    share, above = colocated_permille / 1000, 500.0  # what co-located pairs add to mean and variance is taken off the rest
    draw = F.greatest(F.lit(1.0), F.lit(mean - share * above) + F.lit(max(1.0, sd * sd - share * above * above) ** 0.5) * (u - 6))
    near = h32("a", "b", seed, 99) * 1000 < F.lit(colocated_permille) * F.lit(1 << 32)
    return _pairs(spark, n).withColumn("mbps", F.when(near, F.lit(500.0) + draw).otherwise(draw))


def topology_from_regions(nation: DataFrame, cap: float = CAP, per_level: float = PER_LEVEL) -> DataFrame:
    """Nations as machines, regions as pods."""
    a = nation.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra"))
    b = nation.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.join(F.broadcast(b), F.col("a") < F.col("b")).select("a", "b", F.when(F.col("ra") == F.col("rb"), cap).otherwise(cap / per_level).alias("mbps"))


def links_from_events(events: DataFrame, n: int) -> DataFrame:
    """Events as measured transfers between ``n`` machines (of user and event): the links, with the mean of their values (MB/s)."""
    x, y = F.col("user_id") % n, F.col("event_id") % n
    e = events.where(x != y).select(F.least(x, y).cast("int").alias("a"), F.greatest(x, y).cast("int").alias("b"), F.round(F.col("value") * 100).cast("long").alias("cents"))
    return e.groupBy("a", "b").agg((F.sum("cents") / F.count("*") / 100).alias("mbps"))


def effective_bandwidth(bandwidth: DataFrame, flows: DataFrame) -> DataFrame:
    """Fair sharing: a pair's bandwidth over the number of flows (a, b, flows) that share its narrowest link."""
    return bandwidth.join(flows, ["a", "b"], "left").select("a", "b", (F.col("mbps") / F.greatest(F.coalesce("flows", F.lit(1)), F.lit(1))).alias("mbps"))


def calibration_rounds(pairs: DataFrame, n: int) -> DataFrame:
    """(round, a, b): each of the pairs once, disjoint pairs in a round; at most n - 1 rounds for even n, n for odd."""
    p = pairs.select("a", "b")
    if n % 2:
        return p.select(((F.col("a") + F.col("b")) % n).cast("int").alias("round"), "a", "b")
    m = n - 1
    return p.select(F.when(F.col("b") == m, (2 * F.col("a")) % m).otherwise((F.col("a") + F.col("b")) % m).cast("int").alias("round"), "a", "b")


def samples_from_orders(orders: DataFrame, lineitem: DataFrame, customer: DataFrame, supplier: DataFrame) -> DataFrame:
    """(a, b, mbps, okey, line): lines between nations as bandwidth samples; quantity stands for MB/s."""
    li = lineitem.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    j = li.join(orders.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    j = j.join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(supplier.select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    j = j.where("c_nationkey <> s_nationkey")
    return j.select(F.least("c_nationkey", "s_nationkey").alias("a"), F.greatest("c_nationkey", "s_nationkey").alias("b"), F.col("l_quantity").alias("mbps"), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")


def calibrate(samples: DataFrame, order: list[str], repeats: int = 20) -> DataFrame:
    """Mean of each pair's first ``repeats`` samples."""
    n = F.row_number().over(Window.partitionBy("a", "b").orderBy(*order))
    first = samples.withColumn("n", n).where(F.col("n") <= repeats)
    return first.groupBy("a", "b").agg(F.count("*").alias("samples"), F.round(F.avg("mbps"), 6).alias("mbps"))


def machine_graph(bandwidth: DataFrame) -> DataFrame:
    """Undirected: mean of both directions."""
    g = bandwidth.groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return g.agg(F.avg("mbps").alias("mbps"))


def validate_complete(bandwidth: DataFrame, n: int) -> bool:
    return bandwidth.where("a < b").select("a", "b").distinct().count() == n * (n - 1) // 2


def ema_bandwidth(old: DataFrame, samples: DataFrame, alpha: float, order: list[str], span: int = 4096) -> DataFrame:
    """Exponential average of each pair: the old value, then its samples in order.

    Samples are folded in spans of the first order column (a whole number): inside a span the newest of n has weight alpha and each
    older one (1 - alpha) times its successor's, so a span is one partial sum, and a pair's spans are folded in turn. No
    pair's samples are gathered.
    """
    part = Window.partitionBy("a", "b", "span")
    s = samples.withColumn("span", F.floor(F.col(order[0]) / span))
    s = s.withColumn("at", F.row_number().over(part.orderBy(*order, "mbps"))).withColumn("n", F.count("*").over(part))
    s = s.groupBy("a", "b", "span").agg(F.first("n").alias("n"), F.sum(F.pow(F.lit(1 - alpha), F.col("n") - F.col("at")) * alpha * F.col("mbps")).alias("x"))
    spans = s.groupBy("a", "b").agg(F.array_sort(F.collect_list(F.struct("span", "n", "x"))).alias("spans"))  # a row for each span of the order
    fold = F.aggregate("spans", F.col("mbps").cast("double"), lambda acc, x: acc * F.pow(F.lit(1 - alpha), x["n"]) + x["x"])
    return old.join(spans, ["a", "b"], "left").select("a", "b", F.round(F.when(F.col("spans").isNull(), F.col("mbps")).otherwise(fold), 6).alias("mbps"))


def bandwidth_stats(bandwidth: DataFrame) -> DataFrame:
    return bandwidth.agg(F.count("*").alias("pairs"), F.round(F.avg("mbps"), 4).alias("mean"), F.round(F.stddev_samp("mbps"), 4).alias("sd"), F.round(F.min("mbps"), 4).alias("least"), F.round(F.max("mbps"), 4).alias("most"))


def bandwidth_histogram(bandwidth: DataFrame, bins: int = 10, cap: float = 300.0) -> DataFrame:
    """(bin, pairs) of equal width up to the display cap; larger values fall into the last one."""
    b: Column = F.least(F.floor(F.least("mbps", F.lit(cap)) * bins / cap), F.lit(bins - 1)).cast("int")
    return bandwidth.groupBy(b.alias("bin")).agg(F.count("*").alias("pairs"))


def bandwidth_stability(samples: DataFrame, width: str = "1 day") -> DataFrame:
    """(start, key, n, cv): variation of each key inside windows of time."""
    g = samples.groupBy(F.window("ts", width).start.alias("start"), "key").agg(F.count("*").alias("n"), F.avg("mbps").alias("m"), F.stddev_pop("mbps").alias("s"))
    return g.where("n > 1 and m > 0").select("start", "key", "n", F.round(F.col("s") / F.col("m"), 6).alias("cv"))


def both_orders(bandwidth: DataFrame) -> DataFrame:
    return bandwidth.select("a", "b", "mbps").unionByName(bandwidth.select(F.col("b").alias("a"), F.col("a").alias("b"), "mbps"))


def needs_adjustment(old: DataFrame, new: DataFrame, threshold: float = 0.2) -> DataFrame:
    """One row: change of total bandwidth, whether the machine set changed, and whether to adjust."""
    total = lambda df, name: df.agg(F.coalesce(F.sum("mbps"), F.lit(0.0)).alias(name), F.coalesce(F.sort_array(F.array_union(F.collect_set("a"), F.collect_set("b"))), F.array()).alias(f"m_{name}"))
    o, n = total(old, "old").first(), total(new, "new").first()
    drift = abs(n["new"] - o["old"]) / o["old"] if o["old"] else 1.0
    changed = list(o["m_old"]) != list(n["m_new"])
    return old.sparkSession.range(1).select(F.round(F.lit(float(drift)), 6).alias("drift"), F.lit(changed).alias("machines_changed"), F.lit(drift > threshold or changed).alias("adjust"))
