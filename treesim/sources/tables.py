"""Trees from the given tables. Every builder is one shuffle by tree id at most, natively.

Siblings need a total order; lines of an order may repeat their number, so all their columns decide. Rows
equal in all of them give equal subtrees, whose order doesn't matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.encode import grown
from ..plans.scratch import by_id, dealt

LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate", "l_returnflag", "l_linestatus")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per order with lines: tree_id, lines (structs in order)."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", *LINE_ORDER)
    orders = table(spark, sf_dir, "orders").select("o_orderkey")
    kept = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    return kept.groupBy(F.col("l_orderkey").alias("tree_id")).agg(F.array_sort(F.collect_list(F.struct(*LINE_ORDER))).alias("lines"))


def order_trees(spark: SparkSession, sf_dir: str, detail: int = 1, quantity_step: int = 10) -> DataFrame:
    """order -> line -> the first ``detail`` of return flag, line status, quantity class."""

    def line(x: Column) -> Column:
        quantity = F.concat(F.lit("q"), F.floor(x["l_quantity"] / quantity_step).cast("string"))
        leaves = [x["l_returnflag"], x["l_linestatus"], quantity][:detail]
        return F.struct(F.lit("line").alias("label"), F.array(*leaves).alias("leaves"))

    return grown(_lines(spark, sf_dir), "tree_id", F.lit("order"), F.transform("lines", line))


def line_code(flag: Column, status: Column) -> Column:
    """One letter for a line: a to f by return flag A, N, R and status F, O."""
    place = F.when(flag == "A", 0).when(flag == "N", 2).otherwise(4) + F.when(status == "F", 0).otherwise(1)
    return F.substring(F.lit("abcdef"), place + 1, F.lit(1))


def _order_letters(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key and code, sorted by key: 0 for the order, then a letter for each line. Orders without lines, and lines without order, are left out."""

    def strings(keys: np.ndarray, codes: np.ndarray) -> pa.RecordBatch:
        start = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
        marks = np.add.reduceat(codes == 0, start) if len(start) else start  # an order may be there more than once
        length = np.diff(np.append(start, len(keys))) - marks
        kept = (marks > 0) & (length > 0)
        ends = np.concatenate([[0], np.cumsum(length[kept])]).astype(np.int32)
        letters = codes[np.repeat(kept, length + marks) & (codes > 0)].astype(np.uint8)
        s = pa.StringArray.from_buffers(int(kept.sum()), pa.py_buffer(ends), pa.py_buffer(letters))
        return pa.RecordBatch.from_arrays([pa.array(keys[start[kept]], pa.int64()), s], names=["tree_id", "s"])

    keys, codes = np.zeros(0, np.int64), np.zeros(0, np.int32)
    for batch in it:
        keys = np.concatenate([keys, np.asarray(batch.column(0))])
        codes = np.concatenate([codes, np.asarray(batch.column(1))])
        whole = int(np.searchsorted(keys, keys[-1])) if len(keys) else 0  # the last order may go on
        if whole:
            yield strings(keys[:whole], codes[:whole])
            keys, codes = keys[whole:], codes[whole:]
    yield strings(keys, codes)


def flat_order_letters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tree_id, s: the letters of an order's lines in order. One shuffle and one sort of lines and orders together; no lists of lines."""
    lines = table(spark, sf_dir, "lineitem")
    code = F.ascii(line_code(F.col("l_returnflag"), F.col("l_linestatus"))).cast("int")
    lines = lines.select(F.col("l_orderkey").cast("long").alias("key"), code.alias("code"), *LINE_ORDER)
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("key"), F.lit(0).alias("code"))
    rows = lines.unionByName(orders, allowMissingColumns=True).filter(F.col("key").isNotNull())
    rows = rows.repartition("key").sortWithinPartitions("key", F.col("code") > 0, *LINE_ORDER)
    return rows.select("key", "code").mapInArrow(_order_letters, "tree_id bigint, s string")


def flat_trees(letters: DataFrame, root: str = "O") -> DataFrame:
    """The root -> the letters of s: the edit distance is the Levenshtein distance of the letters."""
    leaf = lambda x: F.struct(x.alias("label"), F.array().cast("array<string>").alias("leaves"))
    return grown(letters, "tree_id", F.lit(root), F.transform(F.split("s", ""), leaf))


def flat_order_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """O -> a letter for each line."""
    return flat_trees(flat_order_letters(spark, sf_dir))


def _two_levels(rows: DataFrame, tree: str, root: Column, middle: Column, order: Column, leaves: Column) -> DataFrame:
    """rows: one per middle node, with its array of leaves."""
    packed = rows.groupBy(F.col(tree).cast("long").alias("tree_id")).agg(F.array_sort(F.collect_list(F.struct(order.alias("o"), middle.alias("label"), leaves.alias("leaves")))).alias("c"))
    return grown(packed, "tree_id", root, F.transform("c", lambda x: F.struct(x["label"].alias("label"), x["leaves"].alias("leaves"))))


def conversation_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conversation -> turn (its role) -> a leaf for each line, by its length class."""
    c = table(spark, sf_dir, "conversations")
    leaves = F.transform(F.split(F.coalesce("text", F.lit("")), "\n"), lambda x: F.concat(F.lit("l"), F.floor(F.char_length(x) / 40).cast("string")))
    return _two_levels(c, "conv_id", F.lit("conversation"), F.coalesce("role", F.lit("?")), F.struct("turn", "role", F.xxhash64("text")), leaves)


#: Bytes of text that are worked on at a time.
TEXT_AT_ONCE = 1 << 23


def _word_digits(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """An id and a text without null -> the id and, for each word, a digit (its length in steps of 3, up to 5), with the line ends of the text."""
    blank = np.zeros(256, bool)
    blank[[9, 10, 11, 12, 13, 32]] = True

    def digits(ids: pa.Array, text: pa.Array) -> pa.RecordBatch:
        ends = np.frombuffer(text.buffers()[1], np.int32)[text.offset : text.offset + len(text) + 1].astype(np.int64)
        data = np.frombuffer(text.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]
        ends -= ends[0]
        space = blank[data]
        edge = np.zeros(len(data) + 1, bool)
        edge[ends] = True  # a text begins or ends
        before = np.concatenate([[True], space[:-1]]) if len(data) else space
        after = np.concatenate([space[1:], [True]]) if len(data) else space
        first, last = np.flatnonzero(~space & (before | edge[:-1])), np.flatnonzero(~space & (after | edge[1:]))
        chars = np.cumsum((data & 0xC0) != 0x80)  # as bytes that go on with a character aren't counted
        length = chars[last] - chars[first] + 1
        out = np.where(data == 10, data, 0)
        out[first] = 48 + np.minimum(length // 3, 5)
        at = np.flatnonzero(out)
        offsets = np.searchsorted(at, ends).astype(np.int32)
        return pa.RecordBatch.from_arrays([ids, pa.StringArray.from_buffers(len(text), pa.py_buffer(offsets), pa.py_buffer(out[at]))], names=["tree_id", "s"])

    for batch in it:
        text = batch.column(1).cast(pa.string())
        held = np.cumsum(np.diff(np.frombuffer(text.buffers()[1], np.int32)[text.offset : text.offset + len(text) + 1]).astype(np.int64)) // TEXT_AT_ONCE
        cuts = [0, *(np.flatnonzero(np.diff(held)) + 1), len(text)]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            yield digits(batch.column(0).slice(i, j - i), text.slice(i, j - i))


def document_codes(spark: SparkSession, sf_dir: str, line_words: int = 400) -> DataFrame:
    """tree_id, s: document trees as text, in preorder without the root: a line end for each line, a digit for each word. Equal
    texts are equal trees; a word takes a byte until its tree is grown."""

    def cut(s: Column, i: Column) -> Column:
        last = F.greatest(F.floor((F.char_length(s) - 1) / line_words), F.lit(0)).cast("int")
        return F.transform(F.sequence(F.lit(0), last), lambda j: F.struct(i.alias("i"), j.alias("j"), F.substring(s, j * line_words + 1, F.lit(line_words)).alias("s")))

    d = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")))
    d = d.mapInArrow(_word_digits, "tree_id bigint, s string").select("tree_id", F.flatten(F.transform(F.split("s", "\n"), cut)).alias("c"))
    packed = d.groupBy("tree_id").agg(F.array_sort(F.flatten(F.collect_list("c"))).alias("c"))  # an id may be there more than once
    return packed.select("tree_id", F.array_join(F.transform("c", lambda x: F.concat(F.lit("\n"), x["s"])), "").alias("s"))


def coded_trees(codes: DataFrame) -> DataFrame:
    """document -> line -> a leaf for each word, w and its digit."""
    leaves = lambda s: F.when(s == "", F.array().cast("array<string>")).otherwise(F.transform(F.split(s, ""), lambda x: F.concat(F.lit("w"), x)))
    lines = F.slice(F.split("s", "\n"), 2, F.greatest(F.size(F.split("s", "\n")) - 1, F.lit(0)))
    return grown(codes, "tree_id", F.lit("document"), F.transform(lines, lambda s: F.struct(F.lit("line").alias("label"), leaves(s).alias("leaves"))))


def document_trees(spark: SparkSession, sf_dir: str, line_words: int = 400) -> DataFrame:
    """document -> line -> a leaf for each word, by the class of its length; lines are cut every ``line_words`` words."""
    return coded_trees(by_id(document_codes(spark, sf_dir, line_words)))


def document_letters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tree_id, s: a letter for each line of a whole text, by its length in steps of 40 characters, up to z."""
    place = lambda x: F.least(F.floor(F.char_length(x) / 40), F.lit(25)).cast("int") + 1
    letter = lambda x: F.substring(F.lit("abcdefghijklmnopqrstuvwxyz"), place(x), F.lit(1))
    lines = F.split(F.coalesce("text", F.lit("")), "\n")
    return table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("tree_id"), F.array_join(F.transform(lines, letter), "").alias("s"))


def document_outlines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """document -> a letter for each line: flat trees of whole texts."""
    return flat_trees(document_letters(spark, sf_dir), "document")


def user_day_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user -> day -> event types in the order of time."""
    e = table(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    days = e.groupBy("user_id", "day").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return _two_levels(days, "user_id", F.lit("user"), F.concat(F.lit("day"), F.dayofweek("day").cast("string")), F.col("day"), F.transform("e", lambda x: x["event_type"]))


def nation_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region -> nation -> a leaf for each customer (its segment) and supplier: few, very large trees."""
    nation = table(spark, sf_dir, "nation")
    people = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k"), F.lit(0).alias("kind"), F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("leaf"))
    people = people.unionByName(table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"), F.lit(1).alias("kind"), F.col("s_suppkey").alias("id"), F.lit("supplier").alias("leaf")))
    per = people.groupBy("k").agg(F.array_sort(F.collect_list(F.struct("kind", "id", "leaf"))).alias("e"))
    rows = nation.join(per, nation["n_nationkey"] == per["k"], "left")
    leaves = F.coalesce(F.transform("e", lambda x: x["leaf"]), F.array().cast("array<string>"))
    return _two_levels(rows, "n_regionkey", F.lit("region"), F.col("n_name"), F.col("n_nationkey"), leaves)


def part_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size -> type -> brands and words of the names of its parts."""
    p = table(spark, sf_dir, "part")
    per = p.groupBy("p_size", "p_type").agg(F.array_sort(F.collect_list(F.struct("p_partkey", "p_brand", "p_name"))).alias("e"))
    leaves = F.flatten(F.transform("e", lambda x: F.concat(F.array(x["p_brand"]), F.split(x["p_name"], " "))))
    return _two_levels(per, "p_size", F.concat(F.lit("size")), F.col("p_type"), F.col("p_type"), leaves)


def json_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """object -> key -> value, of the JSON in events.props; natively."""
    e = table(spark, sf_dir, "events").select("event_id", F.from_json("props", "map<string,string>").alias("m"))
    entries = F.array_sort(F.map_entries(F.coalesce("m", F.create_map().cast("map<string,string>"))))
    return grown(e, "event_id", F.lit("object"), F.transform(entries, lambda x: F.struct(x["key"].alias("label"), F.array(F.coalesce(x["value"], F.lit("null"))).alias("leaves"))))


def sample(df: DataFrame, count: int, seed: int = 7, key: str = "tree_id") -> DataFrame:
    """A fixed sample: the smallest hashes, dealt out again as a limit leaves one partition."""
    return dealt(df.orderBy(F.xxhash64(F.col(key), F.lit(seed)), key).limit(count))
