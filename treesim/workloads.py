"""The experiments: sweeps over fanout, size and labels, and runs over order and page trees.

Parameters are in SWEEPS and the keyword arguments; a small run differs from a full one (2000 trees, 100
queries) in its counts only. T1 to T6 are W1 to W6 on the given tables: order trees by their number of lines, page trees and
user-day trees by size, order trees by the step of their quantity labels. Without ``n_trees``, W7 to W9 take all trees of their
tables and the queries whose id is divisible by EVERY; equal trees are then worked on once and counted as often as they
occur, by ``copies``. Every run gives a row per dataset, method and query:
workload, dataset, method, k_or_tau, query_id, accessed (by a search one after the other in the order of bounds),
result, trees, and for all queries together the task seconds of filter, refinement and sequential search. Those of
sequential search are measured on SEQUENTIAL queries and multiplied. All methods find the same answers, so these are worked out
once, by the first method, and the others' accessed trees counted against them; ``time_all`` has each method search by itself. A query is a tree of the data and finds itself;
``result`` and ``accessed`` count it, ``figure`` can leave it out.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .functions.histograms import fold_budget
from .operators import search
from .operators.join import representatives
from .operators.bounds import counted_profiles, pairs
from .operators.metrics import distance_distribution, mean_distance, task_seconds
from .plans.scratch import dealt, mark, materialise, release
from .sources.markup import page_trees
from .sources.synthetic import Shape, synthetic_trees
from .sources.tables import order_trees, sample, user_day_trees

FANOUT = {f"fanout{f}": Shape(fanout=f) for f in (2, 4, 6, 8)}
SIZE = {f"size{s}": Shape(size=s) for s in (25, 50, 75, 125)}
LABELS = {f"labels{n}": Shape(labels=n) for n in (8, 16, 32, 64)}
SWEEPS: dict[str, tuple[str, dict[str, Shape]]] = {"W1": ("range", FANOUT), "W2": ("knn", FANOUT), "W3": ("range", SIZE), "W4": ("knn", SIZE), "W5": ("range", LABELS), "W6": ("knn", LABELS)}
EVERY, SEQUENTIAL = 50, 4
#: Queries whose distances to all trees give the mean distance.
DISTANCES = 5
KS, TAUS = (5, 10, 15, 20), (1, 2, 3, 5, 7, 10)
SCHEMA = "workload string, dataset string, method string, k_or_tau int, query_id bigint, accessed bigint, result bigint, trees bigint, filter_s double, refine_s double, sequential_s double"
BOUND = {"positional": ("positional", "optimistic"), "branch": ("branch", "branch"), "histogram": ("histogram", "histogram"), "folded": ("histogram", "histogram"), "size": ("size", "size")}


def _datasets(spark: SparkSession, sf_dir: str, workload: str, n_trees: int | None, seed: int) -> dict[str, Callable[[], DataFrame]]:
    if workload in SWEEPS:
        if n_trees is None:
            raise ValueError(f"{workload} is on generated trees: their number must be given")
        return {name: (lambda s=s: synthetic_trees(spark, s, n_trees, max(4, n_trees // 200), seed)) for name, s in SWEEPS[workload][1].items()}
    if workload.startswith("T"):
        if n_trees is None:
            raise ValueError("T1 to T6 sample their tables: the number of trees must be given")
        lines = (F.col("n") - 1) / 2
        orders = lambda low, high: sample(order_trees(spark, sf_dir, 1).filter(lines.between(low, high)), n_trees, seed)
        if workload in ("T1", "T2"):
            return {f"lines{a}to{b}": (lambda a=a, b=b: orders(a, b)) for a, b in ((1, 2), (3, 4), (5, 6), (7, 99))}
        if workload in ("T3", "T4"):
            pages = lambda low, high: sample(page_trees(spark, sf_dir).filter(F.col("n").between(low, high)), n_trees, seed)
            return {"pages_to_31": lambda: pages(1, 31), "pages_32_to_47": lambda: pages(32, 47), "pages_from_48": lambda: pages(48, 1 << 30), "user_days": lambda: sample(user_day_trees(spark, sf_dir), n_trees, seed)}
        return {f"quantity{s}": (lambda s=s: sample(order_trees(spark, sf_dir, 3, s), n_trees, seed)) for s in (25, 10, 5, 1)}
    some = lambda t: t if n_trees is None else sample(t, n_trees, seed)
    return {"orders": lambda: some(order_trees(spark, sf_dir, 1)), "pages": lambda: some(page_trees(spark, sf_dir))}


def _kinds(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(one tree of each kind with its number of copies, query_id and rep of the stated queries)."""
    reps, members = representatives(trees)
    members = materialise(members, "members")
    copies = members.groupBy(F.col("rep").alias("tree_id")).agg(F.count("*").alias("copies"))
    return materialise(dealt(reps.join(copies, "tree_id")), "kinds"), members.filter(F.col("tree_id") % EVERY == 0).toDF("query_id", "rep")


def run(workload: str, spark: SparkSession, sf_dir: str, n_trees: int | None = 2000, n_queries: int = 100, methods: tuple[str, ...] = ("positional", "branch", "histogram", "folded"), seed: int = 7, sequential: bool = True, time_all: bool = False) -> DataFrame:
    if workload == "W9":
        if n_trees is None:
            trees, asked_ids = _kinds(materialise(dealt(order_trees(spark, sf_dir, 1)), "w9"))
            times = asked_ids.groupBy(F.col("rep").alias("tree_id")).agg(F.count("*").alias("copies"))
            return distance_distribution(trees.drop("copies").join(times, "tree_id"), trees)
        trees = materialise(sample(order_trees(spark, sf_dir, 1), n_trees, seed), "w9")
        return distance_distribution(sample(trees, n_queries, seed + 1), trees)
    kind = SWEEPS["W" + workload[1:]][0] if "W" + workload[1:] in SWEEPS else {"W7": "knn", "W8": "range"}[workload]
    frames: list[DataFrame] = []
    for name, build in _datasets(spark, sf_dir, workload, n_trees, seed).items():
        begin = mark()
        trees = materialise(dealt(build()), f"{workload}-{name}")
        size = trees.count()
        if n_trees is None:
            trees, asked_ids = _kinds(trees)
            choose = lambda d, ids=asked_ids: dealt(d.join(ids.select("rep").distinct(), d["tree_id"] == F.col("rep"), "left_semi"))
        else:
            trees = trees.withColumn("copies", F.lit(1).cast("long"))
            choose = lambda d: sample(d, n_queries, seed + 1)
        plain = materialise(counted_profiles(trees), "profiles")
        queries = materialise(choose(plain), "queries")
        asked_count = queries.count()
        every = asked_ids if n_trees is None else queries.select(F.col("tree_id").alias("query_id"), F.col("tree_id").alias("rep"))
        seq_s = 0.0
        if sequential:
            few = materialise(sample(queries, SEQUENTIAL, seed), "few")
            _, seq_s = task_seconds(spark, lambda: search.verified(pairs(few, plain)).agg(F.sum("dist")).first())
            seq_s *= asked_count / max(1, few.count())
        if kind == "knn" and not workload.startswith("W7"):
            params = [max(1, math.ceil(0.0025 * size))]
        elif workload in ("W7", "W8"):
            params = list(KS if kind == "knn" else TAUS)
        else:
            params = [max(1, round(mean_distance(plain, sample(queries, DISTANCES, seed)) / 5))]
        made, known = [], {}
        for method in methods:
            data, asked = plain, queries
            if method == "folded":
                stats = plain.agg((F.sum(F.size(F.array_distinct("b")) * F.col("copies")) / F.sum("copies")).alias("b"), (F.sum(F.col("n") * F.col("copies")) / F.sum("copies")).alias("n")).first()
                bins = fold_budget(stats["b"], stats["n"])
                data = materialise(counted_profiles(trees, 2, bins), "folded")
                asked = materialise(choose(data), "queries")
            for p in params:
                own = {} if time_all else known
                rows = _measure(spark, kind, asked, data, every, p, BOUND[method], own).select(F.lit(workload).alias("workload"), F.lit(name).alias("dataset"), F.lit(method).alias("method"), F.lit(p).alias("k_or_tau"), "query_id", "accessed", "result", F.lit(size).cast("long").alias("trees"), "filter_s", "refine_s", F.lit(seq_s).alias("sequential_s"))
                made.append(rows)
        frames.append(materialise(reduce(DataFrame.unionByName, made), "rows"))
        release(spark, begin, frames[-1])
    return reduce(DataFrame.unionByName, frames)


def _measure(spark: SparkSession, kind: str, queries: DataFrame, trees: DataFrame, every: DataFrame, p: int, bound: tuple[str, str], known: dict) -> DataFrame:
    """every: query_id, rep. Trees and results count by their copies. known: what another method has found for a parameter."""
    copies = trees.select("tree_id", "copies")
    filter_s = refine_s = 0.0
    if kind == "range":
        found, filter_s = task_seconds(spark, lambda: materialise(search.range_candidates(queries, trees, p, bound[0]), "candidates"))
        if p not in known:
            result, refine_s = task_seconds(spark, lambda: materialise(search.verified(found, p).filter(F.col("dist") <= p), "result"))
            known[p] = result.join(copies, "tree_id").groupBy(F.col("query_id").alias("rep")).agg(F.sum("copies").alias("result"))
        accessed, counted = found.groupBy(F.col("q.tree_id").alias("rep")).agg(F.sum("t.copies").alias("accessed")), known[p]
    else:
        if p not in known:
            (answers, done), all_s = task_seconds(spark, lambda: [materialise(d, "knn") for d in search.knn_rounds(queries, trees, p, bound[1])])
            # the same pairs verified once more are the refinement; the rest of the search is the filter
            q, t = (d.select(F.col("tree_id").alias(i), F.struct(*d.columns).alias(c)) for d, i, c in ((queries, "query_id", "q"), (trees, "tree_id", "t")))
            again = materialise(done.select("query_id", "tree_id").join(q, "query_id").join(t, "tree_id"), "done")
            _, refine_s = task_seconds(spark, lambda: search.verified(again).agg(F.sum("dist")).first())
            filter_s = max(0.0, all_s - refine_s)
            upto = W.partitionBy("query_id").orderBy("dist", "tree_id").rowsBetween(W.unboundedPreceding, 0)
            met = answers.join(copies, "tree_id").withColumn("met", F.sum("copies").over(upto))
            kth = met.groupBy("query_id").agg(F.coalesce(F.min(F.when(F.col("met") >= p, F.col("dist"))), F.max("dist")).alias("kth"), F.least(F.max("met"), F.lit(p)).cast("long").alias("result"))
            known[p] = materialise(kth, "kth")
        some = queries.join(F.broadcast(known[p].select("query_id", "kth")), queries["tree_id"] == F.col("query_id")).drop("query_id")
        within = search.bounded(pairs(some, trees), F.col("q.kth"), bound[1])
        accessed = within.groupBy(F.col("q.tree_id").alias("rep")).agg(F.sum("t.copies").alias("accessed"))
        counted = known[p].select(F.col("query_id").alias("rep"), "result")
    zero = F.lit(0).cast("long")
    out = every.join(accessed, "rep", "left").join(counted, "rep", "left").select("query_id", F.coalesce("accessed", zero).alias("accessed"), F.coalesce("result", zero).alias("result"))
    return materialise(out, "measured").withColumns({"filter_s": F.lit(filter_s), "refine_s": F.lit(refine_s)})


def figure(rows: DataFrame, without_itself: bool = False) -> DataFrame:
    """Means over queries, a column for each method: accessed per cent by workload, dataset and parameter; the share of
    filter in sequential time, and of filter and refinement together."""
    less = 1 if without_itself else 0
    share = lambda c: 100 * (F.col(c) - less) / (F.col("trees") - less)
    keys = ["workload", "dataset", "k_or_tau"]
    shares = rows.groupBy(*keys).agg(F.round(F.avg(share("result")), 3).alias("result_pct"))
    return rows.withColumn("pct", share("accessed")).groupBy(*keys).pivot("method").agg(F.round(F.avg("pct"), 3)).join(shares, keys)


def times(rows: DataFrame) -> DataFrame:
    """By workload, dataset, parameter and method: task seconds over those of sequential search, for the filter alone and with refinement."""
    by = rows.groupBy("workload", "dataset", "k_or_tau", "method").agg(*[F.first(c).alias(c) for c in ("filter_s", "refine_s", "sequential_s")])
    whole = F.when(F.col("sequential_s") > 0, F.col("sequential_s"))
    return by.select("workload", "dataset", "k_or_tau", "method", F.round(F.col("filter_s") / whole, 4).alias("filter_share"), F.round((F.col("filter_s") + F.col("refine_s")) / whole, 4).alias("total_share"))


def summary(rows: DataFrame) -> DataFrame:
    """The mean share accessed for every combination of workload, dataset and method, and all totals above them."""
    pct = rows.withColumn("pct", 100 * F.col("accessed") / F.col("trees"))
    return pct.cube("workload", "dataset", "method").agg(F.round(F.avg("pct"), 6).alias("accessed_pct"), F.count("*").alias("queries"))
