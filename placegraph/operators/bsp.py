"""Vertex-centric supersteps on DataFrames, with counted transfers under each way of combining."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.session import Scratch

#: Combiners that are associative and commutative, as built-in aggregates (so partial aggregation applies).
COMBINERS = {"sum": F.sum, "min": F.min, "max": F.max, "or": F.max, "count": F.sum}


@dataclass
class VertexProgram:
    """A program of column expressions over ``state`` (a column of vertices) and messages.

    init: state at the start; send: value sent along an edge (null: nothing), over state and w;
    combine: name of a combiner, or None for programs whose messages may not be merged on the way
    (they are then gathered in a sorted list); apply: the new state over state and msg (null if none).
    """

    init: Column
    send: Column
    apply: Column
    combine: str | None = "sum"
    always_send: bool = True


def run_bsp(edges: DataFrame, vertices: DataFrame, program: VertexProgram, most_steps: int | None = 10, halt_when_stable: bool = True, checkpoint_every: int = 1) -> tuple[DataFrame, list[dict]]:
    """(vid, state) at the end, and for each superstep the messages sent and states changed (two counts on the driver).

    Without ``most_steps`` (None) it runs until no state changes.
    """
    scratch = Scratch(edges.sparkSession)
    state = scratch.keep(vertices.select("vid").withColumn("state", program.init).withColumn("changed", F.lit(True)))
    log = []
    for step in count() if most_steps is None else range(most_steps):
        source = state if program.always_send else state.where("changed")
        sent = edges.join(source.select(F.col("vid").alias("src"), "state"), "src").select("dst", program.send.alias("value")).where("value is not null")
        merge = COMBINERS[program.combine]("value") if program.combine else F.sort_array(F.collect_list("value"))
        got = sent.groupBy(F.col("dst").alias("vid")).agg(merge.alias("msg"), F.count("*").alias("n"))
        nxt = state.select("vid", "state").join(got, "vid", "left").select("vid", F.col("state").alias("old"), program.apply.alias("state"), F.coalesce("n", F.lit(0)).alias("n"))
        state = scratch.keep(nxt.select("vid", "state", (~F.col("old").eqNullSafe(F.col("state"))).alias("changed"), "n"))
        r = state.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.when(F.col("changed"), 1)).alias("c")).first()
        log.append({"superstep": step, "messages": r["n"], "changed": r["c"]})
        state = state.select("vid", "state", "changed")
        if halt_when_stable and (r["c"] == 0 or r["n"] == 0):
            break
    return state.select("vid", "state"), log


def combined(messages: DataFrame, kind: str, how: str, levels: int = 0, combine: Callable[[str], Column] = F.sum) -> DataFrame:
    """(dst, value): the messages (dst, ms, value) merged raw, by machine first, or up the machine tree. All give one result.

    A program whose combiner isn't associative and commutative must use ``raw``.
    """
    if kind not in COMBINERS and how != "raw":
        raise ValueError("only associative and commutative combiners may be applied on the way")
    agg = COMBINERS.get(kind, combine)
    if how == "raw":
        return messages.groupBy("dst").agg(agg("value").alias("value"))
    part = messages.groupBy("dst", "ms").agg(agg("value").alias("value"))
    if how == "hier":
        for _ in range(levels):
            part = part.groupBy("dst", F.shiftright("ms", 1).alias("ms")).agg(agg("value").alias("value"))
    return part.groupBy("dst").agg(agg("value").alias("value"))
