"""URL filter: rules first, then gradient-boosted trees on lexical features. Native.

Features of a URL: length, path depth, digit ratio, entropy of its characters, number of parameters, hyphens,
labels of the host, and suffix statistics: the smoothed share of blocked URLs among labelled ones with the
same last label of the host, last two labels, and first part of the path. Labelled URLs are those that a rule
decides. Every expression is built in: features are cut into quantile bins, labelled rows are counted by bin
combination, and trees are grown on these counts; the model is a sum of CASE expressions.

Bound, as a parameter: ``max_examples`` labelled URLs (smallest hash first) are learned from, which bounds the
suffix tables, the counts and what is broadcast.

Defined results: null URLs and URLs without ``://`` have an empty host and path, fit no rule and are judged by
the model as an empty URL. With no labelled URL, or of one verdict only, the model gives that share of blocked
(allow without any). Repeated rows give repeated rows, URLs of any length are read whole. Columns of any name are kept;
columns named as those that ``judge`` makes give way to them. Empty tables give empty results.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii, materialise, unused

#: Fixed values: (verdict, host, path).
RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]
STATS = ("tld", "domain", "first")
NUMBERS = ("length", "depth", "digits", "entropy", "params", "hyphens", "labels")
MADE = ("host", "path", "rule", "p_block", "verdict")
SMOOTH = 5.0


def parts(url: Column) -> tuple[Column, Column]:
    """Host and path."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.char_length(url))).otherwise("")
    rest = F.coalesce(rest, F.lit(""))
    return lower_ascii(F.regexp_extract(rest, r"^([^/?#]*)", 1)), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_columns(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; null without one."""
    by_length = sorted(rules, key=lambda r: -len(r[1] + r[2]))
    fits = [((host == h) | host.endswith(f".{h}")) & path.startswith(p) for _, h, p in by_length]
    pick = lambda of: F.coalesce(*[F.when(f, F.lit(of(r))) for f, r in zip(fits, by_length, strict=True)])
    return pick(lambda r: r[1] + r[2]), pick(lambda r: r[0])


def featured(pages: DataFrame, url_col: str, rules=RULES) -> DataFrame:
    """The columns of pages with _host, _path, _rule, _by_rule, the numbers and the suffix keys."""
    host, path = parts(F.col(url_col))
    d = pages.withColumns({"_host": host, "_path": path})
    rule, verdict = rule_columns(F.col("_host"), F.col("_path"), rules)
    url = F.coalesce(F.col(url_col), F.lit(""))
    n = F.greatest(F.char_length(url), F.lit(1)).cast("double")
    share = lambda c: (F.char_length(url) - F.char_length(F.replace(url, c, F.lit("")))) / n
    entropy = F.aggregate(F.array_distinct(F.filter(F.split(url, ""), lambda c: c != "")), F.lit(0.0), lambda a, c: a - share(c) * F.log2(share(c)))
    labels = F.split("_host", r"\.")
    query = F.regexp_extract(url, r"\?([^#]*)", 1)
    count = lambda x, c: (F.char_length(x) - F.char_length(F.replace(x, F.lit(c), F.lit("")))).cast("double")
    return d.withColumns(
        {
            "_rule": rule,
            "_by_rule": verdict,
            "length": n,
            "depth": F.size(F.filter(F.split("_path", "/"), lambda x: x != "")).cast("double"),
            "digits": F.char_length(F.regexp_replace(url, r"[^0-9]", "")) / n,
            "entropy": F.round(entropy, 6),
            "params": F.when(query == "", 0.0).otherwise(count(query, "&") + 1),
            "hyphens": count(url, "-"),
            "labels": F.size(labels).cast("double"),
            "tld": F.element_at(labels, -1),
            "domain": F.array_join(F.slice(labels, F.greatest(F.size(labels) - 1, F.lit(1)), F.lit(2)), "."),
            "first": F.regexp_extract("_path", r"^/*([^/]*)", 1),
        }
    )


def _grow(rows: list[tuple[list[int], float, float]], where: list[int], depth: int, bins: int, shrink: float, least: float) -> tuple:
    """A regression tree on gradients: ('leaf', value) or (feature, bin, left, right), left for bins up to it."""
    g, h = sum(rows[i][1] for i in where), sum(rows[i][2] for i in where)
    leaf = ("leaf", shrink * g / (h + 1.0))
    if depth == 0:
        return leaf
    best, own = (1e-6, 0, 0), g * g / (h + 1.0)
    for f in range(len(rows[where[0]][0]) if where else 0):
        gs, hs = [0.0] * bins, [0.0] * bins
        for i in where:
            b = rows[i][0][f]
            gs[b] += rows[i][1]
            hs[b] += rows[i][2]
        a = c = 0.0
        for b in range(bins - 1):
            a, c = a + gs[b], c + hs[b]
            if c >= least and h - c >= least:
                gain = a * a / (c + 1.0) + (g - a) ** 2 / (h - c + 1.0) - own
                if gain > best[0] + 1e-12:
                    best = (gain, f, b)
    if best[0] <= 1e-6:
        return leaf
    _, f, b = best
    left, right = [i for i in where if rows[i][0][f] <= b], [i for i in where if rows[i][0][f] > b]
    return (f, b, _grow(rows, left, depth - 1, bins, shrink, least), _grow(rows, right, depth - 1, bins, shrink, least))


def _value(tree: tuple, x: list[int]) -> float:
    while tree[0] != "leaf":
        tree = tree[2] if x[tree[0]] <= tree[1] else tree[3]
    return tree[1]


def boost(counts: list[tuple[list[int], float, float]], bins: int, trees: int = 20, depth: int = 3, shrink: float = 0.3) -> tuple[float, list[tuple]]:
    """counts: (bins, rows, blocked rows). Log-odds to begin with, and the trees."""
    total, blocked = sum(n for _, n, _ in counts), sum(y for _, _, y in counts)
    first = math.log((blocked + 0.5) / (total - blocked + 0.5)) if total else -1.0
    if not 0 < blocked < total:
        return first, []
    score, grown = [first] * len(counts), []
    for _ in range(trees):
        p = [1 / (1 + math.exp(-s)) for s in score]
        rows = [(x, y - n * q, n * q * (1 - q)) for (x, n, y), q in zip(counts, p, strict=True)]
        tree = _grow(rows, list(range(len(rows))), depth, bins, shrink, 1.0)
        grown.append(tree)
        score = [s + _value(tree, x) for s, (x, _, _) in zip(score, counts, strict=True)]
    return first, grown


def judge(pages: DataFrame, url_col: str = "url", rules=RULES, max_examples: int = 20_000, bins: int = 16, **options) -> DataFrame:
    """The columns of pages with host, path, rule, p_block (the model's), verdict; these five take the place of columns of their name."""
    own, whole = [c for c in pages.columns if c not in MADE], unused("_row", pages)
    rows = pages.select(F.col(f"`{url_col}`").alias("_url"), F.struct(*[F.col(f"`{c}`").alias(c) for c in own]).alias(whole))
    d = featured(rows, "_url", rules)
    labelled = d.filter(F.col("_by_rule").isNotNull()).select(*NUMBERS, *STATS, (F.col("_by_rule") == "block").cast("double").alias("y"), F.xxhash64("_url").alias("k"), F.col("_url").alias("u"))
    sample = materialise(labelled.orderBy("k", "u").limit(max_examples), "labelled")
    shares = {}
    for s in STATS:  # at most max_examples rows each, as is the sample
        smoothed = (F.sum("y") + SMOOTH / 2) / (F.count("*") + SMOOTH)
        shares[s] = sample.groupBy(F.col(s).alias(f"_{s}")).agg(smoothed.alias(f"{s}_share"))

    def joined(x: DataFrame) -> DataFrame:
        for s, t in shares.items():
            x = x.join(F.broadcast(t), F.col(s) == F.col(f"_{s}"), "left").drop(f"_{s}").withColumn(f"{s}_share", F.coalesce(f"{s}_share", F.lit(0.5)))
        return x

    names = [*NUMBERS, *[f"{s}_share" for s in STATS]]
    trained = joined(sample).select(*names, "y")
    cuts = trained.agg(*[F.percentile_approx(n, [i / bins for i in range(1, bins)], 1000).alias(n) for n in names]).first()
    edges = {n: sorted(set(cuts[n] or [])) for n in names}
    binned = [reduce(lambda a, b: a + b, [(F.col(n) > e).cast("int") for e in edges[n]], F.lit(0)).alias(n) for n in names]
    counted = trained.select(*binned, "y").groupBy(*names).agg(F.count("*").alias("_n"), F.sum("y").alias("_y")).collect()
    first, trees = boost(sorted([([r[n] for n in names], float(r["_n"]), float(r["_y"])) for r in counted]), bins, **options)

    def column(tree: tuple) -> Column:
        if tree[0] == "leaf":
            return F.lit(tree[1])
        name = names[tree[0]]
        return F.when(F.col(name) <= edges[name][tree[1]], column(tree[2])).otherwise(column(tree[3])) if tree[1] < len(edges[name]) else column(tree[2])

    log_odds = reduce(lambda a, b: a + b, map(column, trees), F.lit(first))
    out = joined(d).withColumn("_p", F.round(1 / (1 + F.exp(-log_odds)), 6))
    model = F.when(F.col("_p") >= 0.5, "block").otherwise("allow")
    return out.select(*[F.col(whole)[c].alias(c) for c in own], F.col("_host").alias("host"), F.col("_path").alias("path"), F.col("_rule").alias("rule"), F.col("_p").alias("p_block"), F.coalesce("_by_rule", model).alias("verdict"))
