"""Functions and table functions for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """Make parse_tree, io_plan, ts_text and ts_contains available in SQL.

    parse_tree(text) and io_plan(pages, memory) are table functions; the others are SQL
    functions that the optimizer sees through.
    """
    from ..plans.cost import ceil_div
    from ..sources.markup import parse

    @F.udtf(returnType="node_id long, parent_id long, depth int, pos long, type string, label string, value string")
    class ParseTree:
        def eval(self, text: str):
            for node_id, parent, depth, pos, kind, label, value, _, _ in parse(text or ""):
                yield node_id, parent, depth, pos, kind, label, value

    @F.udtf(returnType="level int, runs_before long, runs_after long, pages_moved long")
    class IoPlan:
        def eval(self, tree_pages: int, mem_pages: int):
            runs = max(1, ceil_div(tree_pages, 2 * (mem_pages - 1)))
            level = 0
            while runs > 1:
                level, after = level + 1, ceil_div(runs, mem_pages - 1)
                yield level, runs, after, 2 * tree_pages
                runs = after

    spark.udtf.register("parse_tree", ParseTree)
    spark.udtf.register("io_plan", IoPlan)
    kind = "array<struct<from_v:int,to_v:int>>"
    spark.sql(
        f"create or replace temporary function ts_text(s {kind}) returns string return array_join(transform(s, i -> concat(i.from_v, '-', coalesce(cast(i.to_v as string), ''))), ',')"
    )
    spark.sql(f"create or replace temporary function ts_contains(s {kind}, v int) returns boolean return exists(s, i -> i.from_v <= v and (i.to_v is null or i.to_v >= v))")
