"""Functions for SQL: edit distance and bounds on trees and vectors, and a table function for branches.

Use them for convenience; searches keep filters and verification apart, which a single WHERE may not.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import matching, ted
from .functions.branches import factor
from .shipping import ship
from .sources.markup import parse_brackets, parse_html, parse_xml


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """tree_edit_distance(label, size, depth, label, size, depth), positional_distance(b, pre, post, b, pre, post, range),
    optimistic_bound(b, pre, post, b, pre, post), branch_distance(tok, tok), tree_height(depth); and tables
    tree_branches(label, size, depth), parse_html(text), parse_xml(text), parse_brackets(text)."""
    ship(spark)

    def distance(*cols: pa.Array) -> pa.Array:
        return pa.array([ted.edit_distance(r[:3], r[3:]) for r in zip(*(c.to_pylist() for c in cols), strict=True)], pa.int32())

    def positional(*cols: pa.Array) -> pa.Array:
        rows = zip(*(c.to_pylist() for c in cols), strict=True)
        return pa.array([matching.positional_distance(matching.groups(*r[:3]), len(r[0]), matching.groups(*r[3:6]), len(r[3]), r[6]) for r in rows], pa.int32())

    def optimistic(*cols: pa.Array) -> pa.Array:
        rows = zip(*(c.to_pylist() for c in cols), strict=True)
        return pa.array([matching.optimistic(matching.groups(*r[:3]), len(r[0]), matching.groups(*r[3:]), len(r[3]), factor(2)) for r in rows], pa.int32())

    spark.udf.register("tree_edit_distance", F.arrow_udf(_six(distance), "int"))
    spark.udf.register("positional_distance", F.arrow_udf(_seven(positional), "int"))
    spark.udf.register("optimistic_bound", F.arrow_udf(_six(optimistic), "int"))

    @F.udtf(returnType="pre int, l0 string, l1 string, l2 string")
    class TreeBranches:
        def eval(self, label: list, size: list, depth: list):
            for i, (x, s, d) in enumerate(zip(label, size, depth, strict=True)):
                after = i + s
                sibling = label[after] if after < len(label) and depth[after] == d else ""
                yield i + 1, x, label[i + 1] if s > 1 else "", sibling

    spark.udtf.register("tree_branches", TreeBranches)
    for name, parse in (("parse_html", parse_html), ("parse_xml", parse_xml), ("parse_brackets", parse_brackets)):
        spark.udtf.register(name, F.udtf(_parser(parse), returnType="pre int, depth int, label string"))
    for n in ("branch_distance", "tree_height"):
        spark.sql(f"DROP TEMPORARY FUNCTION IF EXISTS {n}")
    spark.sql("CREATE TEMPORARY FUNCTION branch_distance(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT RETURN size(a) + size(b) - 2 * size(array_intersect(a, b))")
    spark.sql("CREATE TEMPORARY FUNCTION tree_height(depth ARRAY<INT>) RETURNS INT RETURN array_max(depth)")
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)


def _parser(parse):
    class Parse:
        def eval(self, text: str):
            for i, (label, depth) in enumerate(zip(*parse(text), strict=True)):
                yield i + 1, depth, label

    return Parse


def _six(f):
    def run(a: pa.Array, b: pa.Array, c: pa.Array, d: pa.Array, e: pa.Array, g: pa.Array) -> pa.Array:
        return f(a, b, c, d, e, g)

    return run


def _seven(f):
    def run(a: pa.Array, b: pa.Array, c: pa.Array, d: pa.Array, e: pa.Array, g: pa.Array, h: pa.Array) -> pa.Array:
        return f(a, b, c, d, e, g, h)

    return run
