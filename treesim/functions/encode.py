"""The compact tree: preorder arrays, and native columns made from them.

TREE: tree_id bigint, n int, label array<string>, parent array<int>, size array<int>, depth array<int>;
preorder, 0-based, parent of the root -1. Postorder has a closed form, so numbering needs no traversal.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

TREE = T.StructType(
    [
        T.StructField("tree_id", T.LongType()),
        T.StructField("n", T.IntegerType()),
        T.StructField("label", T.ArrayType(T.StringType())),
        T.StructField("parent", T.ArrayType(T.IntegerType())),
        T.StructField("size", T.ArrayType(T.IntegerType())),
        T.StructField("depth", T.ArrayType(T.IntegerType())),
    ]
)
TREE_DDL = "tree_id bigint, n int, label array<string>, parent array<int>, size array<int>, depth array<int>"
FILLER = ""


def safe_label(label: Column) -> Column:
    """A label that is never the filler: null and empty labels become a visible mark."""
    return F.when(label.isNull() | (label == FILLER), F.lit("∅")).otherwise(label)


def first_child() -> Column:
    """For each node the index of its first child, -1 without one."""
    return F.transform("size", lambda s, i: F.when(s > 1, i + 1).otherwise(-1))


def next_sibling() -> Column:
    def of(s: Column, i: Column) -> Column:
        p = F.get("parent", i)
        end = p + F.get("size", p)
        return F.when((p >= 0) & (i + s < end), i + s).otherwise(-1)

    return F.transform("size", of)


def postorder() -> Column:
    """1-based postorder numbers, in preorder: pre + size - 1 - depth."""
    return F.transform("size", lambda s, i: i + s - F.get("depth", i))


def binary_links(trees: DataFrame) -> DataFrame:
    """tree_id, label, left (first child), right (next sibling); no shuffle."""
    return trees.select("tree_id", "label", first_child().alias("left"), next_sibling().alias("right"))


def number_nodes(trees: DataFrame) -> DataFrame:
    """NODE rows: tree_id, pre, post, parent_pre, depth, size, label; pre and post from 1."""
    nodes = F.arrays_zip("label", "parent", "size", "depth")
    rows = trees.select("tree_id", F.posexplode(nodes).alias("i", "x"))
    return rows.select(
        "tree_id",
        (F.col("i") + 1).alias("pre"),
        (F.col("i") + F.col("x.size") - F.col("x.depth")).alias("post"),
        (F.col("x.parent") + 1).alias("parent_pre"),
        F.col("x.depth").alias("depth"),
        F.col("x.size").alias("size"),
        F.col("x.label").alias("label"),
    )


def binary_links_window(nodes: DataFrame) -> DataFrame:
    """NODE rows with first_child and next_sibling labels (filler without one), by windows over node rows."""
    siblings = W.partitionBy("tree_id", "parent_pre").orderBy("pre")
    with_next = nodes.withColumn("next_sibling", F.coalesce(F.lead("label").over(siblings), F.lit(FILLER)))
    first = nodes.groupBy(F.col("tree_id").alias("_t"), F.col("parent_pre").alias("_p")).agg(F.min_by("label", "pre").alias("first_child"))
    both = with_next.join(first, (F.col("tree_id") == F.col("_t")) & (F.col("pre") == F.col("_p")), "left")
    return both.drop("_t", "_p").withColumn("first_child", F.coalesce("first_child", F.lit(FILLER)))


def pack(nodes: DataFrame) -> DataFrame:
    """Compact trees from NODE rows; one shuffle by tree_id."""
    rows = F.array_sort(F.collect_list(F.struct("pre", "label", (F.col("parent_pre") - 1).alias("parent"), "size", "depth")))
    packed = nodes.groupBy("tree_id").agg(rows.alias("x"))
    return packed.select("tree_id", F.size("x").alias("n"), *[F.transform("x", _getter(c)).alias(c) for c in ("label", "parent", "size", "depth")])


def _getter(name: str):
    return lambda x: x[name]


def number_paths(paths: DataFrame) -> DataFrame:
    """NODE rows from (tree_id, path array<int>, label): path holds the child numbers from the root, which has an empty one.

    Preorder is the order of the paths; a node's subtree ends before the next path that isn't below it.
    """
    in_tree = W.partitionBy("tree_id").orderBy("path")
    rows = paths.withColumn("pre", F.row_number().over(in_tree)).withColumn("depth", F.size("path"))
    packed = rows.groupBy("tree_id").agg(F.array_sort(F.collect_list(F.struct("pre", "label", "depth"))).alias("x"))
    shaped = from_depths(packed.select("tree_id", F.transform("x", _getter("label")).alias("label"), F.transform("x", _getter("depth")).alias("depth")))
    return number_nodes(shaped)


def from_depths(df: DataFrame) -> DataFrame:
    """Compact trees from tree_id, label and depth arrays in preorder; sizes and parents by one pass in Arrow batches."""
    import pyarrow as pa

    def run(it):
        for batch in it:
            out = {f.name: [] for f in TREE}
            for tree_id, labels, depths in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                row = shape(tree_id, labels, depths)
                for k, v in zip(out, row, strict=True):
                    out[k].append(v)
            yield pa.RecordBatch.from_pydict(out, schema=ARROW_TREE())

    return df.select("tree_id", "label", "depth").mapInArrow(run, TREE_DDL)


def ARROW_TREE():  # noqa: N802
    import pyarrow as pa

    ints = pa.list_(pa.int32())
    return pa.schema([("tree_id", pa.int64()), ("n", pa.int32()), ("label", pa.list_(pa.string())), ("parent", ints), ("size", ints), ("depth", ints)])


def shape(tree_id: int, labels: list[str], depths: list[int]) -> tuple:
    """A TREE row from labels and depths in preorder."""
    n = len(labels)
    parent, size, above = [-1] * n, [1] * n, []
    for i, d in enumerate(depths):
        del above[d:]
        if above:
            parent[i] = above[-1]
        above.append(i)
    for i in range(n - 1, 0, -1):
        size[parent[i]] += size[i]
    return tree_id, n, labels, parent, size, list(depths)


def grown(df: DataFrame, tree_id: str, root: Column, children: Column) -> DataFrame:
    """Compact trees of at most three levels, natively: children is array<struct<label, leaves array<string>>>."""
    d = df.select(F.col(tree_id).cast("long").alias("tree_id"), safe_label(root).alias("_r"), children.alias("_c"))
    flat = lambda f: F.flatten(F.transform("_c", f))
    ones = lambda c, v: F.array_repeat(F.lit(v), F.size(c["leaves"]))
    label = F.concat(F.array("_r"), flat(lambda c: F.concat(F.array(safe_label(c["label"])), F.transform(c["leaves"], safe_label))))
    depth = F.concat(F.array(F.lit(0)), flat(lambda c: F.concat(F.array(F.lit(1)), ones(c, 2))))
    size = F.concat(F.array(F.lit(0)), flat(lambda c: F.concat(F.array(1 + F.size(c["leaves"])), ones(c, 1))))
    back = F.concat(F.array(F.lit(0)), flat(lambda c: F.concat(F.array(F.lit(0)), F.transform(c["leaves"], lambda _, j: j + 1))))
    d = d.select("tree_id", label.alias("label"), depth.alias("depth"), size.alias("size"), back.alias("_b"))
    n = F.size("label")
    parent = F.transform("_b", lambda b, i: F.when(i == 0, -1).when(F.get("depth", i) == 1, 0).otherwise(i - b))
    return d.select("tree_id", n.alias("n"), "label", parent.alias("parent"), F.transform("size", lambda s, i: F.when(i == 0, n).otherwise(s)).alias("size"), "depth")
