"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.scratch import dealt
from .bounds import bound_column, branch_bound, counted_profiles, edit_distance, pairs, profiles


def accessed_pct(candidates: DataFrame, queries: DataFrame, size: int) -> DataFrame:
    """query_id, accessed, pct: candidates are rows with query_id; queries without any count as 0."""
    counted = candidates.groupBy("query_id").agg(F.count("*").alias("accessed"))
    every = queries.select(F.col("tree_id").alias("query_id")).join(counted, "query_id", "left")
    return every.select("query_id", F.coalesce("accessed", F.lit(0).cast("long")).alias("accessed")).withColumn("pct", 100 * F.col("accessed") / size)


def result_pct(result: DataFrame, queries: DataFrame, size: int) -> DataFrame:
    return accessed_pct(result, queries, size).withColumnRenamed("accessed", "result")


def relative_access(a: DataFrame, b: DataFrame) -> DataFrame:
    """The mean accessed share of one method over that of another."""
    return a.agg(F.avg("pct").alias("x")).crossJoin(b.agg(F.avg("pct").alias("y"))).select((F.col("x") / F.col("y")).alias("ratio"))


def precision(candidates: DataFrame, result: DataFrame) -> DataFrame:
    c, r = candidates.agg(F.count("*").alias("c")), result.agg(F.count("*").alias("r"))
    return c.crossJoin(r).select((F.col("r") / F.col("c")).alias("precision"))


def recall(result: DataFrame, truth: DataFrame) -> DataFrame:
    """The share of true answers that are found: 1 for every sound bound."""
    keys = ["query_id", "tree_id"]
    found = truth.select(*keys).join(result.select(*keys, F.lit(1).alias("hit")), keys, "left")
    return found.agg(F.coalesce(F.avg(F.coalesce("hit", F.lit(0))), F.lit(1.0)).alias("recall"))


def mean_distance(trees: DataFrame, sample: DataFrame) -> float:
    """The mean exact distance of a sample to the trees, each with itself left out."""
    p = dealt(pairs(sample, trees).filter(F.col("q.tree_id") != F.col("t.tree_id")))
    return p.agg(F.avg(edit_distance())).first()[0] or 0.0


def distance_distribution(queries: DataFrame, trees: DataFrame, levels: tuple[int, ...] = (2, 3, 4)) -> DataFrame:
    """measure, distance, share: cumulative share of pairs by exact distance and by each bound.

    queries, trees: plain TREE rows. If both have a column ``copies``, a pair counts as often as their product says."""
    counted = "copies" in queries.columns and "copies" in trees.columns
    profiled = counted_profiles if counted else profiles
    times = (F.col("q.copies") * F.col("t.copies") if counted else F.lit(1)).cast("long").alias("times")
    frames = []
    for q in levels:
        p = pairs(profiled(queries, q), profiled(trees, q))
        frames.append(p.select(F.lit(f"branch_q{q}").alias("measure"), branch_bound(q).alias("distance"), times))
    p = pairs(profiled(queries), profiled(trees))
    frames.append(p.select(F.lit("histogram").alias("measure"), bound_column("histogram").alias("distance"), times))
    frames.append(dealt(p).select(F.lit("edit").alias("measure"), edit_distance().alias("distance"), times))
    union = frames[0]
    for f in frames[1:]:
        union = union.unionByName(f)
    return cumulative(union)


def cumulative(rows: DataFrame) -> DataFrame:
    """measure, distance, times -> the share of rows up to each distance."""
    counted = rows.groupBy("measure", "distance").agg(F.sum("times").alias("n"))
    upto = W.partitionBy("measure").orderBy("distance").rowsBetween(W.unboundedPreceding, 0)
    return counted.select("measure", "distance", (F.sum("n").over(upto) / F.sum("n").over(W.partitionBy("measure"))).alias("share"))


def tightness(pairs_: DataFrame, kinds: tuple[str, ...] = ("size", "branch", "histogram", "optimistic"), q: int = 2) -> DataFrame:
    """The mean of each bound over the mean distance."""
    rows = pairs_.select(*[bound_column(k, q).alias(k) for k in kinds], edit_distance().alias("dist"))
    return rows.agg(*[(F.avg(k) / F.avg("dist")).alias(k) for k in kinds])


def tree_stats(trees: DataFrame) -> DataFrame:
    """Trees, nodes, mean size, depth, fanout of inner nodes and number of labels."""
    d = trees.select("n", F.array_max("depth").alias("height"), F.size(F.filter("size", lambda s: s > 1)).alias("inner"))
    labels = trees.select(F.explode("label").alias("x")).agg(F.count_distinct("x").alias("labels"))
    return d.agg(F.count("*").alias("trees"), F.sum("n").alias("nodes"), F.round(F.avg("n"), 6).alias("mean_n"), F.round(F.avg("height"), 6).alias("mean_depth"), F.round(F.sum(F.col("n") - 1) / F.sum("inner"), 6).alias("mean_fanout")).crossJoin(labels)


def timed(action: Callable[[], object]) -> tuple[object, float]:
    """What an action gives, and its wall time."""
    start = time.perf_counter()
    return action(), time.perf_counter() - start


def task_seconds(spark: SparkSession, action: Callable[[], object]) -> tuple[object, float]:
    """What an action gives, and the run time of all its tasks together: each keeps a core busy, in the JVM or in its
    Python worker, so this is the processor time of the whole cluster, whatever the number of cores."""
    before = _run_time(spark)
    out = action()
    return out, _run_time(spark) - before


def _run_time(spark: SparkSession) -> float:
    sc = spark.sparkContext
    gateway = sc._gateway
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    nothing = gateway.jvm.java.util.ArrayList()
    stages = sc._jsc.sc().statusStore().stageList(nothing, False, False, gateway.new_array(gateway.jvm.double, 0), nothing)
    return sum(stages.apply(i).executorRunTime() for i in range(stages.size())) / 1000


def bound_seconds(queries: DataFrame, trees: DataFrame, bound: str, q: int = 2, mode: str = "relaxed") -> tuple[float, float]:
    """Task seconds of evaluating a bound on all pairs, and of the exact distance on all pairs."""
    p, spark = pairs(queries, trees), trees.sparkSession
    _, filter_s = task_seconds(spark, lambda: p.agg(F.sum(bound_column(bound, q, mode))).first())
    _, exact_s = task_seconds(spark, lambda: dealt(p).agg(F.sum(edit_distance())).first())
    return filter_s, exact_s


def refine_cpu(pairs_: DataFrame, limit: int | None = None) -> DataFrame:
    """pairs, cpu_s: how many exact distances, and the processor time spent inside them on all workers."""
    import pyarrow as pa

    from ..functions import ted

    def run(it):
        for batch in it:
            cols = [batch.column(i).to_pylist() for i in range(6)]
            start = time.process_time_ns()
            ted.edit_distances([(r[:3], r[3:]) for r in zip(*cols, strict=True)], limits=[limit] * batch.num_rows)
            yield pa.RecordBatch.from_pydict({"pairs": [batch.num_rows], "cpu_s": [(time.process_time_ns() - start) / 1e9]})

    shape = [f"{s}.{c}" for s in "qt" for c in ("label", "size", "depth")]
    d = dealt(pairs_).select(*[F.col(c).alias(c.replace(".", "_")) for c in shape])
    return d.mapInArrow(run, "pairs bigint, cpu_s double").agg(F.sum("pairs").alias("pairs"), F.sum("cpu_s").alias("cpu_s"))


def bound_share(queries: DataFrame, trees: DataFrame, bound: str, q: int = 2) -> float:
    """Task seconds of the bounds as a share of those of sequential search."""
    filter_s, exact_s = bound_seconds(queries, trees, bound, q)
    return filter_s / exact_s


def vector_stats(vectors: DataFrame) -> DataFrame:
    """The mean number of non-zero dimensions of branch vectors, and of branches."""
    return vectors.agg(F.round(F.avg(F.size(F.array_distinct("b"))), 6).alias("mean_nonzero"), F.round(F.avg("n"), 6).alias("mean_branches"))
