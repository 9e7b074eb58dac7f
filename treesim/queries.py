"""The driver's queries for trees, each over its whole tables, and their SQL where SQL can say the same.

Searches take as queries every tree whose id is divisible by 50, against all trees. Distances of all such pairs
come out as counts for each query and value.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import workloads
from .functions import branches as br
from .functions import histograms
from .functions.encode import binary_links_window, number_nodes
from .operators import apps, bounds, flat, index, join, metrics, relational, search, strings
from .plans import cascade
from .plans.scratch import dealt, materialise
from .sources import markup, tables
from .sources.tables import table
from .streaming import streams

EVERY = workloads.EVERY
Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def _query(sql: str | None = None, name: str | None = None):
    def put(f: Query) -> Query:
        key = name or f.__name__
        _QUERIES[key] = f
        if sql:
            _SQL[key] = sql
        return f

    return put


def asked(trees: DataFrame) -> DataFrame:
    """The stated query set."""
    return trees.filter(F.col("tree_id") % EVERY == 0)


# Order trees in SQL: lines in order, nodes by arithmetic, branches by self-joins.
LINES = """lines AS (
  SELECT l_orderkey AS tree_id, l_returnflag AS f, l_linestatus AS s, 'q' || CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR) AS q,
         row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate, l_returnflag, l_linestatus) AS r,
         count(*) OVER (PARTITION BY l_orderkey) AS nl
  FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders)
)"""


def nodes_sql(detail: int) -> str:
    step = detail + 1
    leaves = "".join(f" UNION ALL SELECT tree_id, 2 + (r - 1) * {step} + {j + 1}, 2 + (r - 1) * {step}, 2, 1, {'fsq'[j]} FROM lines" for j in range(detail))
    return f"""{LINES},
raw AS MATERIALIZED (
  SELECT DISTINCT tree_id, 1 AS pre, 0 AS parent_pre, 0 AS depth, 1 + nl * {step} AS size, 'order' AS label FROM lines
  UNION ALL SELECT tree_id, 2 + (r - 1) * {step}, 1, 1, {step}, 'line' FROM lines{leaves}
),
nodes AS (
  SELECT tree_id, CAST(pre AS INT) AS pre, CAST(pre + size - 1 - depth AS INT) AS post, CAST(parent_pre AS INT) AS parent_pre, CAST(depth AS INT) AS depth, CAST(size AS INT) AS size, label FROM raw
)"""


def links_sql(detail: int) -> str:
    return f"""{nodes_sql(detail)},
links AS MATERIALIZED (
  SELECT n.*, CASE WHEN n.size > 1 THEN n.pre + 1 END AS lft, CASE WHEN n.pre + n.size < p.pre + p.size THEN n.pre + n.size END AS rgt
  FROM nodes n LEFT JOIN nodes p ON n.tree_id = p.tree_id AND n.parent_pre = p.pre
),
b1 AS (SELECT tree_id, pre, post, lft, rgt, length(label) || ':' || label AS b FROM links)"""


def branches_sql(detail: int, q: int) -> str:
    """CTEs up to bq: tree_id, pre, post, b (canonical string)."""
    out = links_sql(detail)
    for level in range(2, q + 1):
        block = "|".join(["0:"] * (2 ** (level - 1) - 1))
        out += f""",
b{level} AS (
  SELECT o.tree_id, o.pre, o.post, o.lft, o.rgt, o.b || '|' || coalesce(x.b, '{block}') || '|' || coalesce(y.b, '{block}') AS b
  FROM b1 o LEFT JOIN b{level - 1} x ON o.tree_id = x.tree_id AND o.lft = x.pre LEFT JOIN b{level - 1} y ON o.tree_id = y.tree_id AND o.rgt = y.pre
)"""
    return out


@_query(f"WITH {nodes_sql(1)} SELECT * FROM nodes")
def order_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return number_nodes(tables.order_trees(spark, sf_dir, 1))


@_query(f"""WITH {links_sql(1)} SELECT l.tree_id, l.pre, l.label, coalesce(x.label, '') AS first_child, coalesce(y.label, '') AS next_sibling
FROM links l LEFT JOIN nodes x ON l.tree_id = x.tree_id AND l.lft = x.pre LEFT JOIN nodes y ON l.tree_id = y.tree_id AND l.rgt = y.pre""")
def order_binary_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binary_links_window(number_nodes(tables.order_trees(spark, sf_dir, 1))).select("tree_id", "pre", "label", "first_child", "next_sibling")


def _branches(q: int) -> None:
    @_query(f"WITH {branches_sql(2, q)} SELECT b AS branch, pre, post, count(*) AS trees FROM b{q} GROUP BY ALL", f"order_branches_q{q}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """How many trees have a branch at a place."""
        rows = index.branch_rows(tables.order_trees(spark, sf_dir, 2), q)
        return rows.groupBy("branch", "pre", "post").agg(F.count("*").alias("trees"))


for _q in (1, 2, 3, 4):
    _branches(_q)


@_query(f"WITH {branches_sql(3, 2)}, v AS (SELECT b, tree_id, count(*) AS c FROM b2 GROUP BY b, tree_id) SELECT b AS branch, count(*) AS doc_freq, CAST(sum(c) AS BIGINT) AS total_cnt FROM v GROUP BY b")
def branch_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.branch_dictionary(index.branch_rows(tables.order_trees(spark, sf_dir, 3)))


@_query(f"WITH {branches_sql(3, 2)}, v AS (SELECT b, tree_id, count(*) AS c FROM b2 GROUP BY b, tree_id), d AS (SELECT DISTINCT b FROM v) SELECT b AS branch, row_number() OVER (ORDER BY b) AS branch_id FROM d")
def branch_alphabet(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.branch_dictionary(index.branch_rows(tables.order_trees(spark, sf_dir, 3)), with_ids=True).select("branch", "branch_id")


@_query(f"WITH {branches_sql(1, 2)} SELECT tree_id, b AS branch, count(*) AS cnt FROM b2 GROUP BY tree_id, b")
def branch_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = index.vectors_from_postings(index.inverted_file(index.branch_rows(tables.order_trees(spark, sf_dir, 1))))
    return vectors.select("tree_id", F.inline("vector")).select("tree_id", "branch", "cnt")


@_query(f"WITH {branches_sql(1, 2)} SELECT b AS branch, tree_id, count(*) AS cnt, string_agg(CAST(pre AS VARCHAR), ',' ORDER BY pre) AS pre, string_agg(CAST(post AS VARCHAR), ',' ORDER BY pre) AS post FROM b2 GROUP BY b, tree_id")
def inverted_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = index.inverted_file(index.branch_rows(tables.order_trees(spark, sf_dir, 1)))
    joined = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)
    return p.select("branch", "tree_id", "cnt", joined("pre"), joined("post"))


@_query(f"WITH {branches_sql(1, 2)}, u AS (SELECT tree_id, lft AS x FROM links WHERE lft IS NOT NULL UNION ALL SELECT tree_id, rgt FROM links WHERE rgt IS NOT NULL UNION ALL SELECT tree_id, pre FROM links), c AS (SELECT tree_id, x, count(*) AS n FROM u GROUP BY tree_id, x) SELECT n AS branches, count(*) AS nodes FROM c GROUP BY n")
def branches_per_node(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In how many branches a node occurs: one that it heads, and one at most as a child or sibling."""
    t = tables.order_trees(spark, sf_dir, 1)
    from .functions.encode import first_child, next_sibling

    links = t.select("tree_id", F.explode(F.concat(F.sequence(F.lit(0), F.col("n") - 1), F.filter(F.concat(first_child(), next_sibling()), lambda x: x >= 0))).alias("x"))
    per = links.groupBy("tree_id", "x").agg(F.count("*").alias("branches"))
    return per.groupBy("branches").agg(F.count("*").alias("nodes"))


def overlap_sql(detail: int, q: int, key: str = "b") -> str:
    """CTE d: query_id, tree_id, dist (bag distance of what ``key`` says) of every query with every tree."""
    return f"""{branches_sql(detail, q)},
v AS (SELECT tree_id, {key} AS k, count(*) AS c FROM b{q} GROUP BY ALL),
n AS (SELECT tree_id, max(size) AS n FROM nodes GROUP BY tree_id),
o AS (SELECT x.tree_id AS query_id, y.tree_id, sum(least(x.c, y.c)) AS common FROM v x JOIN v y ON x.k = y.k WHERE x.tree_id % {EVERY} = 0 GROUP BY ALL),
d AS (SELECT a.tree_id AS query_id, b.tree_id, a.n + b.n - 2 * coalesce(common, 0) AS dist, abs(a.n - b.n) AS gap FROM n a JOIN n b ON a.tree_id % {EVERY} = 0 LEFT JOIN o ON o.query_id = a.tree_id AND o.tree_id = b.tree_id)"""


def _distances(q: int) -> None:
    c = br.factor(q)
    _query(f"WITH {overlap_sql(1, q)} SELECT query_id, CAST(dist AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL", f"branch_distance_q{q}")(_by_kind(bounds.branch_distance, q))
    _query(f"WITH {overlap_sql(1, q)} SELECT query_id, CAST(ceil(dist / {c}.0) AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL", f"branch_bound_q{q}")(_by_kind(lambda: bounds.branch_bound(q), q))


def _kinds(t: DataFrame, profiled: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(kinds that are asked for, one profiled tree of each kind with its ``copies``, members tree_id -> rep)."""
    reps, members = join.representatives(materialise(t, "trees"))
    members = materialise(members, "members")
    copies = members.groupBy(F.col("rep").alias("tree_id")).agg(F.count("*").alias("copies"))
    reps = materialise(dealt(profiled(reps).join(copies, "tree_id")), "reps")  # small partitions would be put together, but pairs cost much
    some = members.filter(F.col("tree_id") % EVERY == 0).select("rep").distinct()
    return reps.join(some, reps["tree_id"] == some["rep"], "left_semi"), reps, members


def _rep_pairs(t: DataFrame, profiled: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, DataFrame]:
    """Pairs of one query and one tree of each kind."""
    some, reps, members = _kinds(t, profiled)
    return bounds.pairs(some, reps), members


def _expanded(pairs: DataFrame, value: Column, members: DataFrame) -> DataFrame:
    """pairs of kinds. Counts by query and value over all trees."""
    per = pairs.groupBy(F.col("q.tree_id").alias("q"), value.cast("long").alias("value")).agg(F.sum("t.copies").alias("pairs"))
    queries = members.filter(F.col("tree_id") % EVERY == 0).select(F.col("tree_id").alias("query_id"), F.col("rep").alias("q"))
    return queries.join(per, "q").select("query_id", "value", "pairs")


def _by_kind(value: Callable[[], Column], q: int = 2, trees: Callable[[SparkSession, str], DataFrame] = tables.order_trees) -> Query:
    """Counts by query and value, worked out once for trees of one kind."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        pairs, members = _rep_pairs(trees(spark, sf_dir), lambda t: bounds.profiles(t, q))
        return _expanded(pairs, value(), members)

    return run


for _q in (1, 2, 3, 4):
    _distances(_q)
_query(f"WITH {overlap_sql(1, 2, 'b || pre || chr(47) || post')} SELECT query_id, CAST(dist AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL", "positional_distance_range0")(_by_kind(bounds.identical_positions_distance))
_query(f"WITH {overlap_sql(1, 2)} SELECT query_id, CAST(dist AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL", "positional_distance_unlimited")(_by_kind(lambda: bounds.positional_distance(1 << 30)))
for _mode in ("pre", "post", "relaxed", "exact"):
    _query(None, f"positional_distance_range1_{_mode}")(_by_kind(lambda mode=_mode: bounds.positional_distance(1, mode)))
_query(None, "optimistic_bound")(_by_kind(lambda: bounds.optimistic_bound()))
_query(None, "optimistic_bound_scan")(_by_kind(lambda: bounds.optimistic_bound(search="scan")))
_query(None, "traversal_bound")(_by_kind(lambda: bounds.traversal_bound()))
_query(f"WITH {nodes_sql(1)}, n AS (SELECT tree_id, max(size) AS n FROM nodes GROUP BY tree_id) SELECT a.tree_id AS query_id, CAST(abs(a.n - b.n) AS BIGINT) AS value, count(*) AS pairs FROM n a JOIN n b ON a.tree_id % {EVERY} = 0 GROUP BY ALL", "size_bound")(_by_kind(bounds.size_bound))

# Histograms: height by depth arithmetic (all leaves of order trees lie equally deep), fanout by counting.
HISTOGRAMS = f"""{nodes_sql(2)},
kids AS (SELECT tree_id, parent_pre, count(*) AS c FROM nodes WHERE depth > 0 GROUP BY ALL),
h AS (SELECT n.tree_id, 2 - n.depth AS height, coalesce(c, 0) AS fanout, n.label, n.size, n.depth FROM nodes n LEFT JOIN kids k ON n.tree_id = k.tree_id AND n.pre = k.parent_pre)"""


def _histogram(kind: str, sql_value: str, kind_sql: str) -> None:
    @_query(f"WITH {HISTOGRAMS} SELECT tree_id, CAST({sql_value} AS {kind_sql}) AS value, count(*) AS cnt FROM h GROUP BY ALL", f"histogram_{kind}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = histograms.histogram_rows(tables.order_trees(spark, sf_dir, 2))
        return rows.groupBy("tree_id", F.col(kind).alias("value")).agg(F.count("*").alias("cnt"))


_histogram("height", "height", "INT")
_histogram("fanout", "fanout", "INT")
_histogram("label", "label", "VARCHAR")


def _common_sql(kind: str) -> str:
    return f"""v_{kind} AS (SELECT tree_id, {kind} AS k, count(*) AS c FROM h GROUP BY ALL),
o_{kind} AS (SELECT x.tree_id AS query_id, y.tree_id, sum(least(x.c, y.c)) AS common FROM v_{kind} x JOIN v_{kind} y ON x.k = y.k WHERE x.tree_id % {EVERY} = 0 GROUP BY ALL)"""


HISTOGRAM_BOUND = f"""{HISTOGRAMS.replace(nodes_sql(2), nodes_sql(1)).replace("2 - n.depth", "2 - n.depth")},
n AS (SELECT tree_id, max(size) AS n FROM nodes GROUP BY tree_id), {_common_sql("height")}, {_common_sql("fanout")}, {_common_sql("label")},
d AS (SELECT a.tree_id AS query_id, b.tree_id, greatest(ceil((a.n + b.n - 2 * coalesce(oh.common, 0)) / 1.0), ceil((a.n + b.n - 2 * coalesce(of.common, 0)) / 3.0), ceil((a.n + b.n - 2 * coalesce(ol.common, 0)) / 2.0)) AS bound
  FROM n a JOIN n b ON a.tree_id % {EVERY} = 0
  LEFT JOIN o_height oh ON oh.query_id = a.tree_id AND oh.tree_id = b.tree_id LEFT JOIN o_fanout of ON of.query_id = a.tree_id AND of.tree_id = b.tree_id LEFT JOIN o_label ol ON ol.query_id = a.tree_id AND ol.tree_id = b.tree_id)"""
_query(f"WITH {HISTOGRAM_BOUND} SELECT query_id, CAST(bound AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL", "histogram_bound")(_by_kind(histograms.bound))


FOLDED_BOUND = HISTOGRAM_BOUND.replace(
    "SELECT n.tree_id, 2 - n.depth AS height, coalesce(c, 0) AS fanout, n.label, n.size, n.depth FROM nodes n",
    "SELECT n.tree_id, least(2 - n.depth, bins - 1) AS height, least(coalesce(c, 0), bins - 1) AS fanout, CAST('0x' || substr(md5(n.label), 1, 8) AS BIGINT) % bins AS label, n.size, n.depth FROM fold CROSS JOIN nodes n",
).replace(nodes_sql(1), f"""{branches_sql(1, 2)},
fold AS (SELECT CAST(greatest(1, round(((SELECT avg(c) FROM (SELECT count(DISTINCT b) AS c FROM b2 GROUP BY tree_id)) + 2 * (SELECT avg(size) FROM nodes WHERE depth = 0)) / 3)) AS BIGINT) AS bins)""")


@_query(f"WITH {FOLDED_BOUND} SELECT query_id, CAST(bound AS BIGINT) AS value, count(*) AS pairs FROM d GROUP BY ALL")
def histogram_bound_folded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As histogram_bound, folded to the space of a branch vector."""
    t = tables.order_trees(spark, sf_dir, 1)
    stats = br.vectors(t).agg(F.avg(F.size(F.array_distinct("b"))).alias("b"), F.avg("n").alias("n")).first()
    bins = histograms.fold_budget(stats["b"], stats["n"])
    pairs, members = _rep_pairs(t, lambda reps: bounds.profiles(reps, 2, bins))
    return _expanded(pairs, histograms.bound(), members)


# Positional matching in SQL: per branch, two pointers walk over the places of both trees.
USER_DAYS = """e AS (SELECT user_id, CAST(ts AS DATE) AS day, event_type, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS r, count(*) OVER (PARTITION BY user_id, CAST(ts AS DATE)) AS c FROM events),
d AS (SELECT user_id, day, 'day' || CAST(dayofweek(day) + 1 AS VARCHAR) AS label, max(c) AS c, sum(max(c) + 1) OVER (PARTITION BY user_id ORDER BY day) - (max(c) + 1) AS before FROM e GROUP BY user_id, day),
nodes AS MATERIALIZED (
  SELECT user_id AS tree_id, 1 AS pre, 0 AS depth, 1 + sum(c + 1) AS size, 'user' AS label, min_by(label, day) AS child, '' AS sibling FROM d GROUP BY user_id
  UNION ALL SELECT d.user_id, 2 + before, 1, 1 + d.c, d.label, e.event_type, coalesce(lead(d.label) OVER (PARTITION BY d.user_id ORDER BY d.day), '') FROM d JOIN e ON e.user_id = d.user_id AND e.day = d.day AND e.r = 1
  UNION ALL SELECT e.user_id, 2 + before + r, 2, 1, event_type, '', coalesce(lead(event_type) OVER (PARTITION BY e.user_id, e.day ORDER BY r), '') FROM e JOIN d ON e.user_id = d.user_id AND e.day = d.day
)"""
CONVERSATIONS = """t AS (SELECT conv_id, turn, coalesce(role, '?') AS label, string_split(coalesce(text, ''), chr(10)) AS x FROM conversations),
d AS (SELECT conv_id, turn, label, len(x) AS c, x, sum(len(x) + 1) OVER (PARTITION BY conv_id ORDER BY turn) - (len(x) + 1) AS before FROM t),
e AS (SELECT conv_id, turn, before, r, 'l' || CAST(CAST(floor(length(x[r]) / 40) AS BIGINT) AS VARCHAR) AS label FROM (SELECT *, unnest(generate_series(1, len(x))) AS r FROM d)),
nodes AS MATERIALIZED (
  SELECT conv_id AS tree_id, 1 AS pre, 0 AS depth, 1 + sum(c + 1) AS size, 'conversation' AS label, min_by(label, turn) AS child, '' AS sibling FROM d GROUP BY conv_id
  UNION ALL SELECT d.conv_id, 2 + d.before, 1, 1 + c, d.label, e.label, coalesce(lead(d.label) OVER (PARTITION BY d.conv_id ORDER BY d.turn), '') FROM d JOIN e ON d.conv_id = e.conv_id AND d.turn = e.turn AND r = 1
  UNION ALL SELECT conv_id, 2 + before + r, 2, 1, label, '', coalesce(lead(label) OVER (PARTITION BY conv_id, turn ORDER BY r), '') FROM e
)"""
ORDER_KINDS = f"""{LINES},
sig AS (SELECT tree_id, string_agg(f, '' ORDER BY r) AS s FROM lines GROUP BY tree_id),
kinds AS (SELECT s, min(tree_id) AS rep, count(*) AS c FROM sig GROUP BY s),
asked AS (SELECT DISTINCT rep FROM sig JOIN kinds USING (s) WHERE tree_id % {EVERY} = 0),
nodes AS MATERIALIZED (
  SELECT DISTINCT tree_id, 1 AS pre, 0 AS depth, 1 + 2 * nl AS size, 'order' AS label, 'line' AS child, '' AS sibling FROM lines JOIN kinds ON tree_id = rep
  UNION ALL SELECT tree_id, 2 * r, 1, 2, 'line', f, CASE WHEN r < nl THEN 'line' ELSE '' END FROM lines JOIN kinds ON tree_id = rep
  UNION ALL SELECT tree_id, 2 * r + 1, 2, 1, f, '', '' FROM lines JOIN kinds ON tree_id = rep
)"""


def matching_sql(trees: str, pairs: str, mode: str) -> str:
    """CTE p: query_id, tree_id, reach, dist (positional distance) of ``pairs`` (query_id, tree_id, reach, n1, n2)."""

    def walk(order: str) -> str:
        at = "pre" if order == "pre" else "pre + size - 1 - depth"
        return f"""g_{order} AS (SELECT tree_id, label || '|' || child || '|' || sibling AS b, list({at} ORDER BY {at}) AS at FROM nodes GROUP BY ALL),
s_{order}(query_id, tree_id, b, reach, xs, ys, i, j, m) AS (
  SELECT x.tree_id, y.tree_id, x.b, reach, x.at, y.at, 1, 1, 0 FROM pairs p JOIN g_{order} x ON p.query_id = x.tree_id JOIN g_{order} y ON p.tree_id = y.tree_id AND x.b = y.b
  UNION ALL SELECT query_id, tree_id, b, reach, xs, ys, CASE WHEN xs[i] - ys[j] > reach THEN i ELSE i + 1 END, CASE WHEN ys[j] - xs[i] > reach THEN j ELSE j + 1 END, m + CASE WHEN abs(xs[i] - ys[j]) <= reach THEN 1 ELSE 0 END
  FROM s_{order} WHERE i <= len(xs) AND j <= len(ys)
),
m_{order} AS (SELECT query_id, tree_id, b, reach, max(m) AS m FROM s_{order} GROUP BY ALL)"""

    orders = ("pre", "post") if mode == "relaxed" else (mode,)
    rows = "m_pre a JOIN m_post c USING (query_id, tree_id, b, reach)" if mode == "relaxed" else f"m_{mode}"
    return f"""WITH RECURSIVE {trees},
n AS (SELECT tree_id, max(size) AS n FROM nodes GROUP BY tree_id),
pairs AS MATERIALIZED ({pairs}),
{", ".join(map(walk, orders))},
m AS (SELECT query_id, tree_id, reach, sum({"least(a.m, c.m)" if mode == "relaxed" else "m"}) AS m FROM {rows} GROUP BY ALL),
p AS (SELECT pairs.query_id, pairs.tree_id, pairs.reach, n1 + n2 - 2 * coalesce(m.m, 0) AS dist FROM pairs LEFT JOIN m ON m.query_id = pairs.query_id AND m.tree_id = pairs.tree_id AND m.reach = pairs.reach)"""


_ASKED_PAIRS = f"SELECT a.tree_id AS query_id, b.tree_id, 1 AS reach, a.n AS n1, b.n AS n2 FROM n a JOIN n b ON a.tree_id % {EVERY} = 0"
_ALL_RANGES = f"SELECT a.tree_id AS query_id, b.tree_id, unnest(generate_series(CAST(abs(a.n - b.n) AS BIGINT), CAST(greatest(a.n, b.n) AS BIGINT))) AS reach, a.n AS n1, b.n AS n2 FROM n a JOIN n b ON a.tree_id % {EVERY} = 0"


def _user_positional(mode: str) -> None:
    sql = matching_sql(USER_DAYS, _ASKED_PAIRS, mode) + " SELECT query_id, CAST(dist AS BIGINT) AS value, count(*) AS pairs FROM p GROUP BY ALL"

    @_query(sql, f"user_positional_range1_{mode}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Counts by query and positional distance, worked out once for trees of one kind."""
        some, reps, members = _kinds(tables.user_day_trees(spark, sf_dir), bounds.profiles)
        queries = asked(members).select(F.col("tree_id").alias("query_id"), F.col("rep").alias("q"))
        return queries.join(bounds.positional_counts(some, reps, 1, mode).toDF("q", "value", "pairs"), "q").select("query_id", "value", "pairs")


for _mode in ("pre", "post", "relaxed"):
    _user_positional(_mode)


def _conversation_bound(how: str) -> None:
    name = "conversation_optimistic_bound" + ("" if how == "bisect" else f"_{how}")

    @_query(matching_sql(CONVERSATIONS, _ALL_RANGES, "relaxed") + " SELECT query_id, tree_id, CAST(min(reach) AS INT) AS bound FROM p WHERE dist <= 5 * reach GROUP BY ALL", name)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The first range that the positional distance allows, from the asked conversations to all."""
        t = materialise(dealt(bounds.profiles(tables.conversation_trees(spark, sf_dir))), "conversations")
        return bounds.pairs(asked(t), t).select(F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id"), bounds.optimistic_bound(search=how).alias("bound"))


for _how in ("bisect", "scan"):
    _conversation_bound(_how)


# Flat trees: the edit distance is the Levenshtein distance of the leaf letters.
FLAT = f"""{LINES},
flat AS (SELECT tree_id, string_agg(substr('abcdef', 1 + CASE f WHEN 'A' THEN 0 WHEN 'N' THEN 2 ELSE 4 END + CASE s WHEN 'F' THEN 0 ELSE 1 END, 1), '' ORDER BY r) AS s FROM lines GROUP BY tree_id),
kinds AS (SELECT s, count(*) AS c, min(tree_id) AS rep FROM flat GROUP BY s),
dist AS (SELECT a.s AS qs, b.s AS ts, levenshtein(a.s, b.s) AS dist, b.c FROM (SELECT DISTINCT s FROM flat WHERE tree_id % {EVERY} = 0) a CROSS JOIN kinds b)"""


def _nearest_members(found: DataFrame, members: DataFrame, k: int, queries: DataFrame | None = None) -> DataFrame:
    """found: query_id, tree_id (of the k nearest kinds), dist -> the k nearest trees of all queries of those kinds. Of a kind
    only the k smallest ids can be among them, and queries of a kind have the same answer. queries: as members, if they aren't among these."""
    by_id = W.partitionBy("rep").orderBy("tree_id")
    trees = members.withColumn("nth", F.row_number().over(by_id)).filter(F.col("nth") <= k).select("tree_id", F.col("rep").alias("t"))
    near = W.partitionBy("q").orderBy("dist", "tree_id")
    answers = found.toDF("q", "t", "dist").join(trees, "t").withColumn("rank", F.row_number().over(near)).filter(F.col("rank") <= k)
    queries = (asked(members) if queries is None else queries).select(F.col("tree_id").alias("query_id"), F.col("rep").alias("q"))
    return answers.join(queries, "q").select("query_id", "tree_id", "dist", "rank")


def _flat_letters(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(tree_id, s of all orders; s, tree_id, copies of each kind)."""
    letters = materialise(tables.flat_order_letters(spark, sf_dir), "letters")
    return letters, materialise(letters.groupBy("s").agg(F.min("tree_id").alias("tree_id"), F.count("*").alias("copies")), "kinds")


def _flat_kinds(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """As ``_kinds``; trees of one kind have equal letters, and only one of each kind is grown."""
    letters, kinds = _flat_letters(spark, sf_dir)
    reps = materialise(dealt(bounds.profiles(tables.flat_trees(kinds)).join(kinds.select("tree_id", "copies"), "tree_id")), "reps")
    members = letters.join(kinds.select("s", F.col("tree_id").alias("rep")), "s").select("tree_id", "rep")
    some = asked(members).select("rep").distinct()
    return reps.join(some, reps["tree_id"] == some["rep"], "left_semi"), reps, members


@_query(f"WITH {FLAT} SELECT f.tree_id AS query_id, CAST(dist AS BIGINT) AS value, CAST(sum(c) AS BIGINT) AS pairs FROM flat f JOIN dist d ON f.s = d.qs WHERE f.tree_id % {EVERY} = 0 GROUP BY ALL")
def flat_edit_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    some, reps, members = _flat_kinds(spark, sf_dir)
    narrow = flat.flat(some, reps, keep=("copies",))
    if narrow and flat.few_nodes(narrow):
        queries = asked(members).select(F.col("tree_id").alias("query_id"), F.col("rep").alias("q"))
        return queries.join(flat.query_counts(narrow, "copies").toDF("q", "value", "pairs"), "q").select("query_id", "value", "pairs")
    if narrow:
        return _expanded(narrow.pairs(), flat.distance(), members)
    return _expanded(dealt(bounds.pairs(some, reps)), bounds.edit_distance(), members)  # no trees at all


def _ranges(tau: int, bound: str) -> None:
    name = f"flat_range_tau{tau}" + ("" if bound == "positional" else f"_{bound}")

    @_query(f"WITH {FLAT} SELECT a.tree_id AS query_id, k.rep, d.c AS copies, CAST(d.dist AS INT) AS dist FROM dist d JOIN flat a ON a.s = d.qs JOIN kinds k ON k.s = d.ts WHERE a.tree_id % {EVERY} = 0 AND d.dist <= {tau}", name)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """For each query the kinds of trees in range: the smallest id of a kind and how many trees are of it."""
        some, reps, members = _flat_kinds(spark, sf_dir)
        found = cascade.lower_bound_pushdown(some, reps, tau) if bound == "positional" else search.range_search(some, reps, tau, bound)
        queries = materialise(asked(members).select(F.col("tree_id").alias("query_id"), F.col("rep").alias("q")), "asked")  # few: what is found stays where it is
        copies = reps.select(F.col("tree_id").alias("rep"), "copies")
        return found.toDF("q", "rep", "dist").join(queries, "q").join(copies, "rep").select("query_id", "rep", "copies", "dist")


for _tau, _bound in ((1, "positional"), (2, "positional"), (1, "histogram"), (1, "branch"), (1, "optimistic"), (1, "max_rule"), (1, "size"), (1, "none")):
    _ranges(_tau, _bound)


def _nearest(k: int, bound: str) -> None:
    name = f"flat_knn_k{k}" + ("" if bound == "optimistic" else f"_{bound}")
    sql = f"""WITH {FLAT}, r AS (SELECT a.tree_id AS query_id, b.tree_id, d.dist, row_number() OVER (PARTITION BY a.tree_id ORDER BY d.dist, b.tree_id) AS rank
FROM dist d JOIN flat a ON a.s = d.qs JOIN flat b ON b.s = d.ts WHERE a.tree_id % {EVERY} = 0) SELECT query_id, tree_id, CAST(dist AS INT) AS dist, CAST(rank AS INT) AS rank FROM r WHERE rank <= {k}"""

    @_query(sql, name)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        some, reps, members = _flat_kinds(spark, sf_dir)
        if bound == "none":
            found = search.sequential_knn(some, reps, k)
        else:
            found = search.knn_search(some, reps, k, bound)
        return _nearest_members(found.select("query_id", "tree_id", "dist"), members, k)


for _k, _bound in ((5, "optimistic"), (20, "optimistic"), (5, "histogram"), (5, "branch"), (5, "none")):
    _nearest(_k, _bound)


@_query(f"WITH {FLAT}, l AS (SELECT a.s, sum(b.c) - 1 AS n FROM kinds a JOIN kinds b ON abs(length(a.s) - length(b.s)) <= 1 AND levenshtein(a.s, b.s) <= 1 GROUP BY a.s) SELECT f.tree_id, CAST(l.n AS BIGINT) AS n_links FROM flat f JOIN l USING (s)")
def flat_self_join_tau1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The number of other trees within one edit of each."""
    _, reps, members = _flat_kinds(spark, sf_dir)
    close = join.self_join(reps.drop("copies"), 1, expand=False).select("a", "b")
    sizes = members.groupBy("rep").agg(F.count("*").alias("c"))
    both = close.union(close.select("b", "a")).toDF("rep", "other").union(sizes.select("rep", F.col("rep").alias("other")))
    links = both.join(sizes.toDF("other", "c"), "other").groupBy("rep").agg((F.sum("c") - 1).alias("n_links"))
    return members.join(links, "rep").select("tree_id", "n_links")


@_query(f"WITH {FLAT}, e AS (SELECT dist AS distance, sum(d.c) AS n FROM flat f JOIN dist d ON f.s = d.qs WHERE f.tree_id % {EVERY} = 0 GROUP BY ALL) SELECT 'edit' AS measure, CAST(distance AS BIGINT) AS distance, round(sum(n) OVER (ORDER BY distance) / sum(n) OVER (), 6) AS share FROM e")
def flat_distance_distribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    letters, kinds = _flat_letters(spark, sf_dir)
    some = asked(letters).groupBy("s").agg(F.count("*").alias("held"))
    rows = flat.distance_counts(some, kinds.select("s", F.col("copies").alias("held"))).withColumnRenamed("pairs", "n")
    upto = W.orderBy("value").rowsBetween(W.unboundedPreceding, 0)
    return rows.select(F.lit("edit").alias("measure"), F.col("value").alias("distance"), F.round(F.sum("n").over(upto) / F.sum("n").over(W.partitionBy()), 6).alias("share"))


@_query(f"WITH {FLAT} SELECT f.tree_id AS query_id, CAST(sum(CASE WHEN dist <= 2 THEN d.c ELSE 0 END) AS BIGINT) AS result, round(100.0 * sum(CASE WHEN dist <= 2 THEN d.c ELSE 0 END) / sum(d.c), 6) AS pct FROM flat f JOIN dist d ON f.s = d.qs WHERE f.tree_id % {EVERY} = 0 GROUP BY ALL")
def flat_result_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = flat_edit_distance(spark, sf_dir)
    inside = F.sum(F.when(F.col("value") <= 2, F.col("pairs")).otherwise(0))
    return counted.groupBy("query_id").agg(inside.alias("result"), F.round(100 * inside / F.sum("pairs"), 6).alias("pct"))


def _accessed(name: str, bound: str) -> None:
    sqls = {
        "branch": f"WITH {overlap_sql(1, 2)} SELECT query_id, CAST(sum((dist <= 10 AND gap <= 2)::INT) AS BIGINT) AS accessed, round(100.0 * sum((dist <= 10 AND gap <= 2)::INT) / count(*), 6) AS pct FROM d GROUP BY query_id",
        "positional": matching_sql(ORDER_KINDS, "SELECT a.tree_id AS query_id, b.tree_id, 2 AS reach, a.n AS n1, b.n AS n2 FROM n a JOIN asked ON a.tree_id = asked.rep JOIN n b ON abs(a.n - b.n) <= 2", "relaxed")
        + f", k AS (SELECT p.query_id AS rep, sum(kinds.c) AS c FROM p JOIN kinds ON p.tree_id = kinds.rep WHERE dist <= 10 GROUP BY ALL) SELECT sig.tree_id AS query_id, CAST(coalesce(k.c, 0) AS BIGINT) AS accessed, round(100.0 * coalesce(k.c, 0) / (SELECT count(*) FROM sig), 6) AS pct FROM sig JOIN kinds USING (s) LEFT JOIN k ON k.rep = kinds.rep WHERE sig.tree_id % {EVERY} = 0",
        "histogram": f"WITH {HISTOGRAM_BOUND} SELECT query_id, CAST(sum((bound <= 2)::INT) AS BIGINT) AS accessed, round(100.0 * sum((bound <= 2)::INT) / count(*), 6) AS pct FROM d GROUP BY query_id",
    }

    @_query(sqls.get(bound), f"order_accessed_{name}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        some, reps, members = _kinds(tables.order_trees(spark, sf_dir), bounds.profiles)
        found = search.range_candidates(some, reps, 2, bound)
        total = members.count()
        every = members.filter(F.col("tree_id") % EVERY == 0).select(F.col("tree_id").alias("query_id"))
        counted = every.join(_expanded(found, F.lit(1), members), "query_id", "left").select("query_id", F.coalesce("pairs", F.lit(0).cast("long")).alias("accessed"))
        return counted.withColumn("pct", F.round(100 * F.col("accessed") / total, 6))


_accessed("branch", "branch")
_accessed("histogram", "histogram")
_accessed("positional", "positional")


# Statistics of the builders.
@_query(f"""WITH {nodes_sql(3)}, t AS (SELECT tree_id, count(*) AS n, max(depth) AS h, sum((size > 1)::INT) AS i FROM nodes GROUP BY tree_id)
SELECT count(*) AS trees, CAST(sum(n) AS BIGINT) AS nodes, round(avg(n), 6) AS mean_n, round(avg(h), 6) AS mean_depth, round(sum(n - 1) / sum(i), 6) AS mean_fanout, (SELECT count(DISTINCT label) FROM nodes) AS labels FROM t""")
def tree_stats_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.tree_stats(tables.order_trees(spark, sf_dir, 3))


@_query("SELECT user_id AS tree_id, CAST(1 + count(DISTINCT CAST(ts AS DATE)) + count(*) AS INT) AS n FROM events GROUP BY user_id")
def user_day_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.user_day_trees(spark, sf_dir).select("tree_id", "n")


@_query("SELECT CAST(n_regionkey AS BIGINT) AS tree_id, CAST(1 + count(*) + sum((SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) + (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey)) AS INT) AS n FROM nation GROUP BY n_regionkey")
def nation_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.nation_trees(spark, sf_dir).select("tree_id", "n")


@_query(r"SELECT conv_id AS tree_id, CAST(1 + count(*) + sum(1 + length(coalesce(text, '')) - length(replace(coalesce(text, ''), chr(10), ''))) AS INT) AS n FROM conversations GROUP BY conv_id")
def conversation_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.conversation_trees(spark, sf_dir).select("tree_id", "n")


@_query("WITH p AS (SELECT p_size, p_type, sum(2 + length(p_name) - length(replace(p_name, ' ', ''))) AS c FROM part GROUP BY ALL) SELECT CAST(p_size AS BIGINT) AS tree_id, CAST(1 + count(*) + sum(c) AS INT) AS n FROM p GROUP BY p_size")
def part_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.part_trees(spark, sf_dir).select("tree_id", "n")


@_query("SELECT event_id AS tree_id, CAST(1 + 2 * len(json_keys(props)) AS INT) AS n FROM events")
def json_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.json_trees(spark, sf_dir).select("tree_id", "n")


@_query()
def document_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.document_trees(spark, sf_dir).select("tree_id", "n")


@_query()
def page_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return markup.page_trees(spark, sf_dir).select("tree_id", "n")


# Strings and dense vectors.
def _parts(positional: bool) -> None:
    @_query("SELECT a.p_partkey AS a, b.p_partkey AS b, CAST(levenshtein(a.p_name, b.p_name) AS INT) AS dist FROM part a JOIN part b ON a.p_partkey < b.p_partkey AND abs(length(a.p_name) - length(b.p_name)) <= 2 AND levenshtein(a.p_name, b.p_name) <= 2", "qgram_positional_parts" if positional else "qgram_filter_parts")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return strings.within(table(spark, sf_dir, "part"), "p_partkey", "p_name", 2, 3, positional)


_parts(False)
_parts(True)


@_query(f"""WITH q AS (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings WHERE vec_id % {EVERY} = 0), v AS (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings),
d AS (SELECT q.vec_id AS query_id, v.vec_id AS id, round(sum(abs(CAST(q.x AS DOUBLE) - CAST(v.x AS DOUBLE))), 6) AS dist FROM q JOIN v USING (i) GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS rank FROM d) SELECT query_id, id, dist, CAST(rank AS INT) AS rank FROM r WHERE rank <= 5""")
def embedding_l1_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "embeddings")
    return apps.l1_knn(v, v.filter(F.col("vec_id") % EVERY == 0), 5)


# Sessions and windows.
@_query("""WITH g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n_events FROM s GROUP BY ALL""")
def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.sessions_batch(table(spark, sf_dir, "events")).drop("start")


@_query("""WITH g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM g), c AS (SELECT user_id, session, count(*) AS n FROM s GROUP BY ALL)
SELECT CAST(n + 1 AS INT) AS n, count(*) AS sessions FROM c GROUP BY n""")
def session_tree_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.session_trees(table(spark, sf_dir, "events")).groupBy("n").agg(F.count("*").alias("sessions"))


@_query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS cnt FROM events GROUP BY ALL")
def windowed_event_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.windowed_counts(table(spark, sf_dir, "events")).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "cnt")


@_query("SELECT a.user_id, a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def follow_up_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.follow_ups(table(spark, sf_dir, "events"))


# Relational operators.
@_query(f"WITH {LINES}, t AS (SELECT DISTINCT tree_id, 1 + 2 * nl AS n FROM lines), c AS (SELECT n, count(*) AS c FROM t GROUP BY n) SELECT CAST(a.n AS INT) AS n, CAST(sum(b.c) AS BIGINT) AS near FROM c a JOIN c b ON abs(a.n - b.n) <= 3 GROUP BY a.n")
def size_band_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each size the number of trees with at most three nodes more or less."""
    sizes = tables.order_trees(spark, sf_dir, 1).groupBy("n").agg(F.count("*").alias("c"))
    return relational.band_join(sizes.select("n"), sizes.toDF("m", "c"), "n", "m", 3).groupBy("n").agg(F.sum("c").alias("near"))


@_query("""WITH v AS (SELECT user_id, ts, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY ALL)
SELECT p.event_id, v.view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN v ON p.user_id = v.user_id AND p.ts >= v.ts""")
def last_view_before_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    views = e.filter("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view"))
    return relational.as_of_join(e.filter("event_type = 'purchase'").drop("event_type"), views, "user_id", "ts", "view", "view_id").select("event_id", "view_id")


_BAGS = "WITH x AS (SELECT CAST(floor(l_quantity) AS INT) AS i, count(*) AS c FROM lineitem WHERE l_returnflag = 'A' GROUP BY ALL), y AS (SELECT CAST(floor(l_quantity) AS INT) AS i, count(*) AS c FROM lineitem WHERE l_returnflag = 'R' GROUP BY ALL) SELECT CAST(sum(abs(coalesce(x.c, 0) - coalesce(y.c, 0))) AS BIGINT) AS dist FROM x FULL JOIN y ON x.i = y.i"


def _bags(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    lines = table(spark, sf_dir, "lineitem")
    return [lines.filter(F.col("l_returnflag") == f).select(F.floor("l_quantity").cast("int").alias("i")) for f in "AR"]


@_query(_BAGS)
def bag_distance_full_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.bag_distance_outer(*_bags(spark, sf_dir), "i")


@_query(_BAGS)
def bag_distance_except_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.bag_distance_sets(*_bags(spark, sf_dir))


@_query(f"WITH {LINES}, t AS (SELECT DISTINCT tree_id, 1 + 2 * nl AS n FROM lines) SELECT tree_id, CAST(n AS INT) AS n, CAST(ntile(8) OVER (ORDER BY n, tree_id) AS INT) AS band, round(cume_dist() OVER (ORDER BY n), 6) AS upto FROM t")
def tree_size_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.size_bands(tables.order_trees(spark, sf_dir, 1), 8)


@_query("SELECT event_type, CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS cnt, grouping(event_type) AS all_types, grouping(CAST(date_trunc('day', ts) AS DATE)) AS all_days FROM events GROUP BY CUBE (event_type, CAST(date_trunc('day', ts) AS DATE))")
def event_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    return e.cube("event_type", "day").agg(F.count("*").alias("cnt"), F.grouping("event_type").cast("long").alias("all_types"), F.grouping("day").cast("long").alias("all_days"))


@_query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def line_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0)


@_query("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def orders_without_a_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey")
    return table(spark, sf_dir, "orders").select("o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@_query()
def alphabet_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.alphabet_estimate(index.branch_rows(tables.order_trees(spark, sf_dir, 3), 3), "branch")


# Parsed texts and applications.
@_query()
def page_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = materialise(dealt(bounds.profiles(markup.page_trees(spark, sf_dir))), "pages")
    return search.range_search(asked(t), t, 5)


@_query()
def page_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = materialise(dealt(bounds.profiles(markup.page_trees(spark, sf_dir))), "pages")
    return search.knn_search(asked(t), t, 5)


@_query()
def conversation_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = materialise(dealt(bounds.profiles(tables.conversation_trees(spark, sf_dir))), "conversations")
    return search.knn_search(asked(t), t, 5)


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Codes of trees: texts are split once, and only what meets in the join becomes trees and vectors."""
    return materialise(tables.document_codes(spark, sf_dir), "documents")


@_query()
def document_near_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of documents whose line and word-length trees are within one edit."""
    return apps.groups_of(_documents(spark, sf_dir), 1, grow=tables.coded_trees)


@_query()
def page_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = materialise(dealt(bounds.profiles(markup.page_trees(spark, sf_dir))), "pages")
    return apps.groups_of(t, 2)


@_query()
def document_cleansing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that stay when of each group of near-equal trees one is kept, and how they are labelled."""
    kept = apps.deduplicate(_documents(spark, sf_dir), 1, grow=tables.coded_trees).select(F.col("tree_id").alias("doc_id"))
    return kept.join(table(spark, sf_dir, "labels").dropDuplicates(["doc_id"]).select("doc_id", "quality"), "doc_id", "left")


@_query()
def knn_classify_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language in the address of a page, from the nearest trees."""
    t = materialise(dealt(bounds.profiles(markup.page_trees(spark, sf_dir))), "pages")
    y = table(spark, sf_dir, "pages").select(F.col("page_id").alias("tree_id"), F.regexp_extract("url", "://[^/]*/([a-z]+)/", 1).alias("y"))
    return apps.knn_classify(t.filter(F.col("tree_id") % EVERY != 0), y, asked(t), 5)


@_query(f"""WITH y AS (SELECT doc_id, max(quality) AS y FROM labels GROUP BY doc_id),
f AS (SELECT doc_id, y.y, array_to_string(list_transform(string_split(coalesce(text, ''), chr(10)), lambda x: substr('abcdefghijklmnopqrstuvwxyz', CAST(least(floor(length(x) / 40), 25) AS INT) + 1, 1)), '') AS s FROM documents JOIN y USING (doc_id)),
r AS (SELECT a.doc_id AS query_id, b.y, row_number() OVER (PARTITION BY a.doc_id ORDER BY levenshtein(a.s, b.s), b.doc_id) AS k FROM f a JOIN f b ON a.doc_id % {EVERY} = 0 AND b.doc_id % {EVERY} <> 0),
v AS (SELECT query_id, y, count(*) AS votes FROM r WHERE k <= 5 GROUP BY ALL)
SELECT query_id, y AS predicted, votes FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY votes DESC, y) AS k FROM v) WHERE k = 1""")
def knn_classify_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quality label of the asked documents, from the nearest outlines of the other labelled ones."""
    y = table(spark, sf_dir, "labels").groupBy(F.col("doc_id").alias("tree_id")).agg(F.max("quality").alias("y"))
    letters = materialise(tables.document_letters(spark, sf_dir).join(y.select("tree_id"), "tree_id", "left_semi"), "letters")
    sides = []
    for d in (asked(letters), letters.filter(F.col("tree_id") % EVERY != 0)):
        kinds = materialise(d.groupBy("s").agg(F.min("tree_id").alias("tree_id")), "kinds")
        reps = materialise(dealt(br.vectors(tables.flat_trees(kinds, "document"))), "reps")
        sides.append((reps, d.join(kinds.select("s", F.col("tree_id").alias("rep")), "s").select("tree_id", "rep")))
    (some, queries), (reps, members) = sides
    found = search.knn_search(some, reps, 5).select("query_id", "tree_id", "dist")
    return apps.majority(_nearest_members(found, members, 5, queries), y)


@_query("SELECT l_returnflag, l_linestatus, count(*) AS cnt, grouping_id(l_returnflag, l_linestatus) AS level FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def line_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus")
    return rows.agg(F.count("*").alias("cnt"), F.grouping_id().cast("long").alias("level"))


@_query("SELECT CAST(sum(least(x.c, y.c)) AS BIGINT) AS common FROM (SELECT CAST(floor(l_quantity) AS INT) AS i, count(*) AS c FROM lineitem WHERE l_returnflag = 'A' GROUP BY ALL) x JOIN (SELECT CAST(floor(l_quantity) AS INT) AS i, count(*) AS c FROM lineitem WHERE l_returnflag = 'R' GROUP BY ALL) y USING (i)")
def bag_overlap_intersect_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _bags(spark, sf_dir)
    return a.intersectAll(b).agg(F.count("*").alias("common"))


def _workload(name: str) -> None:
    @_query(None, f"workload_{name.lower()}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """W1 to W6 in their full size; W7 to W9 over the whole tables."""
        rows = workloads.run(name, spark, sf_dir) if name in workloads.SWEEPS else workloads.run(name, spark, sf_dir, n_trees=None)
        return rows if name == "W9" else workloads.figure(rows)


for _w in ("W1", "W2", "W3", "W4", "W5", "W6", "W7", "W8", "W9"):
    _workload(_w)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range search on flat order trees."""
    return _QUERIES["flat_range_tau2"](spark, sf_dir)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
