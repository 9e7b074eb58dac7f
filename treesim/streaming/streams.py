"""Structured Streaming around the searches: matching arrivals, standing queries, session trees, index appends."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.encode import grown
from ..operators.index import append_index, branch_rows, inverted_file
from ..operators.bounds import pairs, profiles
from ..operators.search import bounded, range_search, verified

GAP = "6 hours"


def session_trees(events: DataFrame, gap: str = GAP, late: str | None = None) -> DataFrame:
    """user_id, session and its tree: session -> a node for each event, in the order of time. A stream needs ``late``,
    how long a session may be waited for; events behind the watermark are dropped."""
    e = events.withWatermark("ts", late) if late else events
    leaf = F.collect_list(F.struct("ts", "event_id", "event_type"))
    s = e.groupBy("user_id", F.session_window("ts", gap).alias("session")).agg(F.array_sort(leaf).alias("e"))
    s = s.withColumn("session_id", F.xxhash64("user_id", F.col("session.start")))
    children = F.transform("e", lambda x: F.struct(x["event_type"].alias("label"), F.array().cast("array<string>").alias("leaves")))
    return grown(s, "session_id", F.lit("session"), children)


def sessions_batch(events: DataFrame, gap_seconds: int = 6 * 3600) -> DataFrame:
    """The same sessions by gaps and islands: user_id, session, start, n_events."""
    at = W.partitionBy("user_id").orderBy("ts", "event_id")
    before = F.lag("ts").over(at)
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    fresh = (before.isNull() | (micros(F.col("ts")) - micros(before) >= gap_seconds * 1_000_000)).cast("int")
    marked = events.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(at.rowsBetween(W.unboundedPreceding, 0)))
    return marked.groupBy("user_id", "session").agg(F.min("ts").alias("start"), F.count("*").alias("n_events"))


def drop_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str | None = None) -> DataFrame:
    """Vocabulary drift: how often each event type comes in each window."""
    e = events.withWatermark("ts", late) if late else events
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("start"), "event_type", "cnt")


def follow_ups(events: DataFrame, first: str = "view", then: str = "purchase", within: str = "1 hour", late: str | None = None) -> DataFrame:
    """first events with a later ``then`` event of the same user within an interval: an interval join."""
    side = lambda kind, p: (events.withWatermark("ts", late) if late else events).filter(F.col("event_type") == kind).select(F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts"), F.col("event_id").alias(f"{p}_id"))
    a, b = side(first, "a"), side(then, "b")
    near = (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within}"))
    return a.join(b, near).select(F.col("a_user").alias("user_id"), "a_id", "b_id")


def match_stream(arrivals: DataFrame, index: DataFrame, tau: int, sink: Callable[[DataFrame, int], None], q: int = 2):
    """A writer that matches every micro-batch of arriving TREE rows against a static index of profiles, within tau.
    The batch is the query set; sink(result, batch_id) should be idempotent."""

    def each(batch: DataFrame, batch_id: int) -> None:
        sink(range_search(profiles(batch, q), index, tau, "positional", q), batch_id)

    return arrivals.writeStream.foreachBatch(each)


def merge_nearest(state: DataFrame | None, queries: DataFrame, batch: DataFrame, k: int, q: int = 2) -> DataFrame:
    """Standing queries: the k nearest of all trees so far, from the k nearest before and a new batch."""
    asked, limit = queries, None
    if state is not None:  # a query that has its k needs no tree beyond the last of them
        radius = state.groupBy("query_id").agg(F.when(F.count("*") >= k, F.max("dist")).alias("radius"))
        asked = queries.join(radius, queries["tree_id"] == F.col("query_id"), "left").drop("query_id")
    near = pairs(asked, profiles(batch, q))
    if state is not None:
        limit = F.coalesce(F.col("q.radius"), F.greatest("q.n", "t.n") * 2)
        near = bounded(near, limit, "optimistic", q)
    fresh = verified(near, limit)
    both = fresh if state is None else state.select("query_id", "tree_id", "dist").unionByName(fresh)
    near = W.partitionBy("query_id").orderBy("dist", "tree_id")
    return both.dropDuplicates(["query_id", "tree_id"]).withColumn("rank", F.row_number().over(near)).filter(F.col("rank") <= k)


def append_stream(arrivals: DataFrame, path: str, q: int = 2):
    """A writer that adds the postings of every micro-batch to a stored inverted file, once each."""
    return arrivals.writeStream.foreachBatch(lambda batch, i: append_index(inverted_file(branch_rows(batch, q)), path, i))
