"""q-gram filters for strings, the analogue on sequences: strings within k edits share many padded grams.

Padding each string by q - 1 fillers on both sides makes max(len) - (k - 1) q - 1 a lower limit on the number of
common grams. Grams that can pair stand at most k places apart.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.scratch import materialise

PAD = "\u0001"


def grams(df: DataFrame, id_col: str, text_col: str, q: int) -> DataFrame:
    """id, len, pos, gram."""
    padded = F.concat(F.lit(PAD * (q - 1)), F.col(text_col), F.lit(PAD * (q - 1)))
    d = df.select(F.col(id_col).alias("id"), F.char_length(text_col).alias("len"), padded.alias("s")).filter(F.col("len") > 0)
    d = d.select("id", "len", "s", F.explode(F.sequence(F.lit(1), F.char_length("s") - (q - 1))).alias("pos"))
    return d.select("id", "len", "pos", F.substring("s", F.col("pos"), F.lit(q)).alias("gram"))


def qgram_candidates(df: DataFrame, id_col: str, text_col: str, k: int, q: int = 2, positional: bool = False) -> DataFrame:
    """a < b and common: pairs of strings that share enough grams to be within k edits.

    Occurrences of a gram are numbered, so common grams are the overlap of bags. k edits touch k * q grams at most, so that the
    k * q + 1 rarest of one string meet those of the other; strings meet by these and by length, a pair where its first
    common one is, and whole bags are compared at once. The positional rule then counts grams of a that b has at
    most k places away. Pairs so short that they need share no gram aren't found by a join on grams;
    ``short_pairs`` has them.
    """
    g = grams(df, id_col, text_col, q)
    nth = F.row_number().over(W.partitionBy("id", "gram").orderBy("pos"))
    rows = g.withColumn("t", F.xxhash64("gram", nth))
    counts = rows.groupBy("t").agg(F.count("*").alias("df"))
    ranked = rows.join(counts, "t").groupBy("id", "len").agg(F.array_sort(F.collect_list(F.struct("df", "t", "pos", "gram"))).alias("r"))
    tokens = F.transform("r", lambda x: x["t"])
    p = materialise(ranked.select("id", "len", tokens.alias("all"), F.slice(tokens, 1, k * q + 1).alias("prefix"), F.transform("r", lambda x: F.struct(x["gram"].alias("g"), x["pos"].alias("p"))).alias("at")), "grams")
    a = p.select(F.col("id").alias("a"), F.col("len").alias("len_a"), F.col("all").alias("all_a"), F.col("prefix").alias("prefix_a"), F.col("at").alias("at_a"), F.explode("prefix").alias("t"))
    a = a.withColumn("len_b", F.explode(F.sequence(F.greatest(F.col("len_a") - k, F.lit(1)), F.col("len_a") + k)))
    b = p.select(F.col("id").alias("b"), F.col("len").alias("len_b"), F.col("all").alias("all_b"), F.col("prefix").alias("prefix_b"), F.col("at").alias("at_b"), F.explode("prefix").alias("t"))
    first = F.get(F.array_intersect("prefix_a", "prefix_b"), F.lit(0)) == F.col("t")
    least = F.greatest("len_a", "len_b") - (k - 1) * q - 1
    common = F.size(F.array_intersect("all_a", "all_b"))
    met = a.join(b, ["t", "len_b"]).filter((F.col("a") < F.col("b")) & first & (common >= least))
    if positional:
        near = F.size(F.filter("at_a", lambda x: F.exists("at_b", lambda y: (y["g"] == x["g"]) & (F.abs(y["p"] - x["p"]) <= k))))
        return met.filter(near >= least).select("a", "b", near.alias("common"))
    return met.select("a", "b", common.alias("common"))


def short_pairs(df: DataFrame, id_col: str, text_col: str, k: int, q: int = 2) -> DataFrame:
    """a < b: pairs for which the count filter asks for no common gram."""
    d = df.select(F.col(id_col).alias("id"), F.char_length(text_col).alias("len")).filter(F.col("len") <= (k - 1) * q + 1)
    near = d.select(F.col("id").alias("a"), F.explode(F.sequence(F.col("len") - k, F.col("len") + k)).alias("n"))
    return near.join(d.toDF("b", "n"), "n").filter("a < b").select("a", "b")


def within(df: DataFrame, id_col: str, text_col: str, k: int, q: int = 2, positional: bool = False) -> DataFrame:
    """a < b and dist of all pairs of strings within k edits."""
    kinds = df.filter(F.col(text_col).isNotNull()).groupBy(F.col(text_col).alias("s")).agg(F.min(id_col).alias("rep"))
    kinds = materialise(kinds, "strings")  # equal strings are one
    pairs = qgram_candidates(kinds, "rep", "s", k, q, positional).select("a", "b").union(short_pairs(kinds, "rep", "s", k, q))
    one, two = kinds.select(F.col("rep").alias("a"), F.col("s").alias("x")), kinds.select(F.col("rep").alias("b"), F.col("s").alias("y"))
    close = pairs.distinct().join(one, "a").join(two, "b").select("x", "y", F.levenshtein("x", "y", k).alias("dist")).filter("dist >= 0")
    both = close.union(kinds.select("s", "s", F.lit(0)))
    left = df.select(F.col(id_col).alias("a"), F.col(text_col).alias("x"))
    right = df.select(F.col(id_col).alias("b"), F.col(text_col).alias("y"))
    # rows of equal strings compress so well that Spark takes them for small and broadcasts all of them twice: they are merged
    found = both.join(left.hint("merge"), "x").join(right.hint("merge"), "y").filter((F.col("x") != F.col("y")) | (F.col("a") < F.col("b")))
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "dist")
