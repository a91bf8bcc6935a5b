"""Data graphs from the given tables: (src, dst, w), ids long; self loops and null ends are left out."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from placegraph.functions.hashing import h32, sql_h32
from placegraph.session import Scratch

#: Ids of suppliers and of page targets begin here, apart from customers and pages.
SUPPLIERS, TARGETS = 10**9, 1 << 33


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    zoned = {f.name: F.col(f.name).cast("timestamp") for f in df.schema if f.dataType.typeName() == "timestamp_ntz"}
    return df.withColumns(zoned) if zoned else df


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer → supplier through orders and lineitem; w counts lines."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("src"))
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_suppkey") + SUPPLIERS).alias("dst"))
    return li.join(o, "l_orderkey").groupBy("src", "dst").agg(F.count("*").alias("w"))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of one order, src < dst; w counts orders. An order's parts are few, so pairs stay linear in orders."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    parts = li.groupBy("l_orderkey").agg(F.sort_array(F.collect_set("l_partkey")).alias("p")).where(F.size("p") > 1)
    pairs = parts.select(F.posexplode("p").alias("i", "src"), "p").select("src", F.explode(F.slice("p", F.col("i") + 2, F.size("p"))).alias("dst"))
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("w"))


def weblink(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page → path it refers to; the path's id is a hash."""
    p = load(spark, sf_dir, "pages").select(F.col("page_id").alias("src"), F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)")).alias("path"))
    return p.select("src", (h32("path") + TARGETS).alias("dst")).groupBy("src", "dst").agg(F.count("*").alias("w"))


def transition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User → user of the next event in (ts, event_id) order. Hours are ordered apart and joined at their ends."""
    e = load(spark, sf_dir, "events").select("ts", "event_id", F.col("user_id").alias("src"), F.date_trunc("hour", "ts").alias("hour"))
    inside = e.withColumn("dst", F.lead("src").over(Window.partitionBy("hour").orderBy("ts", "event_id")))
    heads = e.groupBy("hour").agg(F.min_by("src", F.struct("ts", "event_id")).alias("head"))
    heads = heads.withColumn("nxt", F.lead("head").over(Window.orderBy("hour"))).select("hour", "nxt")  # one row an hour
    full = inside.join(heads, "hour").select("src", F.coalesce("dst", "nxt").alias("dst"))
    return full.where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.count("*").alias("w"))


def nearcopy(spark: SparkSession, sf_dir: str, most: int = 20) -> DataFrame:
    """Documents that share a trimmed line of more than 20 characters; w counts lines.

    The owners of a line are linked in pairs; a line of more than ``most`` owners links each to its least one (a star),
    so every line keeps its owners together and no line makes more than a bounded number of edges an owner.
    """
    d = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    lines = d.select("doc_id", F.xxhash64(F.trim("line")).alias("h"), F.length(F.trim("line")).alias("n")).where("n > 20").select("doc_id", "h").distinct()
    owners = lines.groupBy("h").agg(F.count("*").alias("n"), F.min("doc_id").alias("least")).where("n > 1")
    docs = lines.join(owners.where(F.col("n") <= most).select("h"), "h").groupBy("h").agg(F.sort_array(F.collect_list("doc_id")).alias("p"))  # ``most`` at most
    pairs = docs.select(F.posexplode("p").alias("i", "src"), "p").select("src", F.explode(F.slice("p", F.col("i") + 2, F.size("p"))).alias("dst"))
    star = lines.join(owners.where(F.col("n") > most).select("h", F.col("least").alias("src")), "h").where("doc_id <> src").select("src", F.col("doc_id").alias("dst"))
    return pairs.unionByName(star).groupBy("src", "dst").agg(F.count("*").alias("w"))


def nearcopy_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every shared line that isn't blank, with any number of owners: each owner is linked to the least one (m - 1 edges a line).

    Has the components of the graph of all pairs; w counts the lines that gave the link, not those shared.
    """
    d = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    lines = d.select("doc_id", F.trim("line").alias("line")).where("doc_id is not null and line <> ''").select("doc_id", F.xxhash64("line").alias("h"))
    least = lines.groupBy("h").agg(F.min("doc_id").alias("src"), F.max("doc_id").alias("last")).where("src < last").select("h", "src")
    return lines.distinct().join(least, "h").where("doc_id <> src").groupBy("src", F.col("doc_id").alias("dst")).agg(F.count("*").alias("w"))


def smallworld(spark: SparkSession, sf_dir: str, k: int = 6, rewire_percent: int = 5, seed: int = 42) -> DataFrame:
    """Parts on rings by brand, k ring neighbours each, a part of the edges rewired to anywhere by a hash."""
    p = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    ring = Window.partitionBy("p_brand")
    at = p.withColumn("i", F.row_number().over(ring.orderBy("p_partkey")) - 1).withColumn("n", F.count("*").over(ring))
    n, low = p.agg(F.count("*"), F.min("p_partkey")).first()
    hops = at.withColumn("step", F.explode(F.sequence(F.lit(1), F.lit(k // 2)))).withColumn("j", (F.col("i") + F.col("step")) % F.col("n"))
    ends = at.select("p_brand", F.col("i").alias("j"), F.col("p_partkey").alias("near"))
    e = hops.join(ends, ["p_brand", "j"]).withColumn("far", h32("p_partkey", "step", seed) % n + low)
    moved = h32("p_partkey", "step", seed + 1) * 100 < F.lit(rewire_percent) * F.lit(1 << 32)
    e = e.select(F.col("p_partkey").alias("a"), F.when(moved, F.col("far")).otherwise(F.col("near")).alias("b")).where("a <> b")
    return e.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct().withColumn("w", F.lit(1).cast("long"))


def dialog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn → next turn of a conversation; a vertex is conv_id * 1000 + turn."""
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn")
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    e = c.withColumn("nxt", nxt).where("nxt is not null")
    return e.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), (F.col("conv_id") * 1000 + F.col("nxt")).alias("dst")).groupBy("src", "dst").agg(F.count("*").alias("w"))


def knn(spark: SparkSession, sf_dir: str, k: int = 5, block: int = 1 << 15) -> DataFrame:
    """k nearest by cosine of components floored at 1/1024. Blocks of vectors are packed, meet in pairs, and are multiplied in numpy.

    A pair of blocks keeps each vector's nearest there, with all that could equal the last of them after rounding; the
    rounded cosines are made and ranked in Spark. Products are exact while sums stay below 2**53.
    """
    scratch = Scratch(spark)
    v = load(spark, sf_dir, "embeddings").where("embedding is not null").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 1024)).alias("v"))
    n = v.count()
    blocks = max(1, -(-n // block), min(8, -(-n // 1024)))

    def pack(key: tuple, table: pa.Table) -> pa.Table:
        ids, x = table.column("vec_id").to_numpy(), table.column("v").combine_chunks().flatten().to_numpy()
        return pa.table({"b": pa.array([key[0].as_py()], pa.int32()), "ids": pa.array([ids.tobytes()], pa.binary()), "x": pa.array([x.tobytes()], pa.binary())})

    packed = scratch.keep(v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).groupBy("b").applyInArrow(pack, "b int, ids binary, x binary"))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    mine, other = packed.withColumn("c", every), packed.select(F.col("b").alias("c"), F.col("ids").alias("ids2"), F.col("x").alias("x2"), every.alias("b"))

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                get = lambda c, kind: np.frombuffer(batch.column(c)[r].as_py(), kind)  # noqa: B023, E731
                ids, ids2 = get("ids", np.int64), get("ids2", np.int64)
                x, y = (get(c, np.int64).reshape(len(i), -1).astype(float) for c, i in (("x", ids), ("x2", ids2)))
                nn, n2 = (x * x).sum(1), (y * y).sum(1)
                for at in range(0, len(ids), 256):
                    to = slice(at, at + 256)
                    dot = x[to] @ y.T
                    with np.errstate(divide="ignore", invalid="ignore"):
                        cos = np.nan_to_num(dot / np.sqrt(nn[to, None] * n2), nan=-np.inf)
                    own = ids[to, None] == ids2
                    cos[own] = -np.inf
                    last = np.partition(cos, max(0, cos.shape[1] - k), 1)[:, max(0, cos.shape[1] - k), None]
                    i, j = np.nonzero((cos >= last - 2e-9) & ~own)
                    out = (ids[to][i], ids2[j], dot[i, j].astype(np.int64), nn[to][i].astype(np.int64), n2[j].astype(np.int64))
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["vec_id", "dst", "dot", "nn", "n2"])

    s = mine.join(other, ["b", "c"]).select("ids", "x", "ids2", "x2").mapInArrow(nearest, "vec_id long, dst long, dot long, nn long, n2 long")
    s = s.withColumn("cos", F.round(F.col("dot") / F.sqrt(F.col("nn").cast("double") * F.col("n2").cast("double")), 9))
    best = F.row_number().over(Window.partitionBy("vec_id").orderBy(F.desc("cos"), "dst"))
    return s.withColumn("r", best).where(F.col("r") <= k).select(F.col("vec_id").alias("src"), "dst", F.lit(1).cast("long").alias("w"))


def both_ways(edges: DataFrame) -> DataFrame:
    """Each undirected edge in both directions."""
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def vertices(edges: DataFrame) -> DataFrame:
    """(vid) of both ends."""
    return edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()


def adjacency(edges: DataFrame) -> DataFrame:
    """(vid, degree, neighbors): distinct out-neighbours, sorted."""
    return edges.groupBy(F.col("src").alias("vid")).agg(F.sort_array(F.collect_set("dst")).alias("neighbors")).select("vid", F.size("neighbors").alias("degree"), "neighbors")


def from_adjacency(adj: DataFrame) -> DataFrame:
    return adj.select(F.col("vid").alias("src"), F.explode("neighbors").alias("dst"))


_SW = """
 ring as (select p_partkey, p_brand, row_number() over (partition by p_brand order by p_partkey) - 1 as i, count(*) over (partition by p_brand) as n from part),
 hop as (select a.p_partkey, s.step, b.p_partkey as near from ring a, (select unnest([{steps}]) as step) s join ring b on b.p_brand = a.p_brand and b.i = (a.i + s.step) % a.n),
 re as (select p_partkey as a, case when {h2} * 100 < {p} * 4294967296 then {h1} % (select count(*) from part) + (select min(p_partkey) from part) else near end as b from hop)
"""


def smallworld_sql(k: int = 6, rewire_percent: int = 5, seed: int = 42) -> str:
    ctes = _SW.format(steps=", ".join(str(i) for i in range(1, k // 2 + 1)), p=rewire_percent, h1=sql_h32("p_partkey", "step", str(seed)), h2=sql_h32("p_partkey", "step", str(seed + 1)))
    return f"(with {ctes} select distinct least(a, b) as src, greatest(a, b) as dst, 1::bigint as w from re where a <> b)"


#: The same graphs as DuckDB subqueries.
SQL = {
    "trade": f"(select o_custkey as src, l_suppkey + {SUPPLIERS} as dst, count(*) as w from lineitem join orders on o_orderkey = l_orderkey group by 1, 2)",
    "copurchase": "(with d as (select distinct l_orderkey as o, l_partkey as p from lineitem) select a.p as src, b.p as dst, count(*) as w from d a join d b on a.o = b.o and a.p < b.p group by 1, 2)",
    "weblink": f"(select page_id as src, {TARGETS} + {sql_h32('path')} as dst, count(*) as w from (select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as path from pages) group by 1, 2)",
    "transition": "(select src, dst, count(*) as w from (select user_id as src, lead(user_id) over (order by ts, event_id) as dst from events) where dst is not null and src <> dst group by 1, 2)",
    "nearcopy": "(with l as (select distinct doc_id, trim(x, ' ') as t from (select doc_id, unnest(string_split(text, chr(10))) as x from documents) where length(trim(x, ' ')) > 20), o as (select t, count(*) as n, min(doc_id) as least from l group by t having count(*) > 1), j as (select l.*, o.n from l join o using (t) where n <= 20) select src, dst, count(*) as w from (select a.doc_id as src, b.doc_id as dst from j a join j b on a.t = b.t and a.doc_id < b.doc_id union all select o.least, l.doc_id from l join o using (t) where o.n > 20 and l.doc_id <> o.least) group by 1, 2)",
    "smallworld": smallworld_sql(),
    "dialog": "(select conv_id * 1000 + turn as src, conv_id * 1000 + nxt as dst, count(*) as w from (select conv_id, turn, lead(turn) over (partition by conv_id order by turn) as nxt from conversations) where nxt is not null group by 1, 2)",
    "knn": "(with v as (select vec_id, list_transform(embedding, lambda x: floor(x::double * 1024)) as v from embeddings where embedding is not null), n as (select *, list_dot_product(v, v) as nn from v), s as (select a.vec_id as src, b.vec_id as dst, round(list_dot_product(a.v, b.v) / sqrt(a.nn * b.nn), 9) as c from n a join n b on a.vec_id <> b.vec_id) select src, dst, 1::bigint as w from (select *, row_number() over (partition by src order by c desc, dst) as r from s) where r <= 5)",
}


def generate_smallworld(spark: SparkSession, rings: int, size: int, k: int = 6, rewire_percent: int = 5, seed: int = 42) -> DataFrame:
    """(src, dst, w): rings of ``size`` vertices, k ring neighbours each, a part of the edges rewired to anywhere.

    Arithmetic on ``range`` alone: any size without input, shuffle or driver work. Pairs may repeat and point either way.
    """
    return smallworld_of(spark.range(rings * size).select(F.col("id").alias("src")), rings * size, size, k, rewire_percent, seed)


def smallworld_of(ids: DataFrame, n: int, size: int, k: int = 6, rewire_percent: int = 5, seed: int = 42) -> DataFrame:
    """The edges that the vertices ``ids`` (src) send: ids below ``n`` lie on rings of ``size``, and rewired edges end anywhere below ``n``."""
    hops = ids.select("src", F.explode(F.sequence(F.lit(1), F.lit(k // 2))).alias("step"))
    near = F.expr(f"src - src % {size} + (src + step) % {size}")
    moved = h32("src", "step", seed + 1) * 100 < F.lit(rewire_percent) * F.lit(1 << 32)
    ends = hops.select("src", F.when(moved, h32("src", "step", seed) % n).otherwise(near).cast("long").alias("dst"))
    return ends.where("src <> dst").withColumn("w", F.lit(1).cast("long"))


def generated_sql(rings: int, size: int, k: int = 6, rewire_percent: int = 5, seed: int = 42) -> str:
    n, one, two = rings * size, sql_h32("src", "step", str(seed)), sql_h32("src", "step", str(seed + 1))
    far = f"case when {two} * 100 < {rewire_percent}::bigint * 4294967296 then {one} % {n} else src - src % {size} + (src + step) % {size} end"
    return f"(select src, dst, 1::bigint as w from (select src, {far} as dst from range({n}) a(src), range(1, {k // 2 + 1}) b(step)) where src <> dst)"


def register_views(edges: DataFrame, assign: DataFrame, placement: DataFrame | None = None, bandwidth: DataFrame | None = None, tree: DataFrame | None = None) -> None:
    """Temporary views g_edges (with pi and pj), g_vertices, g_placement, g_bandwidth and g_tree, for measures in plain SQL."""
    from placegraph.operators.measures import label_edges

    label_edges(edges, assign).createOrReplaceTempView("g_edges")
    assign.createOrReplaceTempView("g_vertices")
    for name, df in (("g_placement", placement), ("g_bandwidth", bandwidth), ("g_tree", tree)):
        if df is not None:
            df.createOrReplaceTempView(name)
