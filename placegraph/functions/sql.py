"""The engine's functions for plain SQL: scalar and table functions that the optimizer inlines (no Python at run time)."""

from __future__ import annotations

from pyspark.sql import SparkSession

from placegraph.functions.ids import OFFSET_BITS

FUNCTIONS = {
    "g_h32": "(x string) returns bigint return cast(conv(substring(md5(x), 1, 8), 16, 10) as bigint)",
    "g_hash_pid": "(vid bigint, parts int) returns int return cast(shiftright(cast(conv(substring(md5(cast(vid as string)), 1, 8), 16, 10) as bigint) * parts, 32) as int)",
    "g_pid": f"(eid bigint) returns int return cast(shiftrightunsigned(eid, {OFFSET_BITS}) as int)",
    "g_offset": f"(eid bigint) returns bigint return eid & {(1 << OFFSET_BITS) - 1}",
    "g_lca": "(a int, b int, levels int) returns int return case when a = b then levels else levels - length(bin(a ^ b)) end",
    "g_tree_path": "(leaf int, levels int) returns table (level int, node bigint) return select h as level, cast(shiftright(leaf, levels - h) + shiftleft(1, h) as bigint) as node from (select explode(sequence(0, levels)) as h)",
}


def register_functions(spark: SparkSession) -> None:
    """Temporary functions of the session: g_h32, g_hash_pid, g_pid, g_offset, g_lca, and the table function g_tree_path."""
    for name, text in FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {name}{text}")
