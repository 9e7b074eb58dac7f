"""Benchmark decontamination: a prefix-filtered join of item windows with documents. Native.

A window is ``width`` consecutive words of an item (an item of fewer words is one window). A document holds
a window only if it holds every word of it, so a prefix of one token is enough for full containment: the
window's rarest word, by its count over all documents. Documents' words are joined with the rarest words
alone; the position of the word inside the window gives the one possible start (positional bound), starts
that don't leave room for the window are dropped (length bound), and the window is compared word by word.
Windows with a word that no document has are left out beforehand.

The windows are broadcast only while there are at most ``broadcast_windows`` of them; beyond that the words
that survive the rarest-word join travel with their surroundings through a shuffled join.

Defined results: null and empty texts have no words and no hits; an item without words matches nothing. Items
that repeat a text are all counted. A null item id makes hits but is no item. Repeated document rows each get
their own row. Empty tables give no rows, or rows without hits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_hash, without, words

KEY = ["id", "hash", "n_words"]


def item_windows(items: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """One row per distinct window: win, items."""
    w = items.select(F.col(id_col).alias("item"), words(F.col(text_col)).alias("w")).filter(F.size("w") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - (width - 1), F.lit(1)))
    one = w.select("item", "w", F.explode(starts).alias("s")).select("item", F.slice("w", F.col("s"), F.lit(width)).alias("win"))
    return one.groupBy("win").agg(F.collect_set("item").alias("items"))


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).alias("id"), text_hash(text).alias("hash"), words(text).alias("w")).withColumn("n_words", F.size("w").cast("long"))


def _covered(spans: Column) -> Column:
    """Number of positions inside any of the (start, end) spans, which are sorted here."""
    step = lambda acc, s: F.struct(
        (acc["n"] + F.greatest(s["end"] - F.greatest(s["start"], acc["to"]), F.lit(0))).alias("n"), F.greatest(acc["to"], s["end"]).alias("to")
    )
    return F.aggregate(F.array_sort(spans), F.struct(F.lit(0).alias("n"), F.lit(0).alias("to")), step)["n"].cast("long")


def hits(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = 10, broadcast_windows: int = 200_000) -> DataFrame:
    """One row per occurrence of a window: id, hash, n_words, start, end (exclusive), items."""
    wins = item_windows(items, item_id, item_text, width)
    small = wins.count() <= broadcast_windows
    bounded = F.broadcast if small else (lambda x: x)
    keyed = _keyed(docs, id_col, text_col)
    vocabulary = wins.select(F.explode("win").alias("word")).distinct()
    counts = keyed.select(F.explode("w").alias("word")).join(bounded(vocabulary), "word").groupBy("word").count()

    each = wins.select("win", "items", F.posexplode("win").alias("rel", "word")).join(bounded(counts), "word", "left")
    rarest = F.min(F.struct(F.coalesce("count", F.lit(0)).alias("count"), F.col("word").alias("word"), F.col("rel").alias("rel"))).alias("r")
    index = each.groupBy("win").agg(rarest, F.first("items").alias("items")).filter("r.count > 0").select(F.col("r.word").alias("anchor"), F.col("r.rel").alias("rel"), "win", "items")

    at = keyed.select(*KEY, "w", F.posexplode("w").alias("pos", "word"))
    start = F.col("pos") - F.col("rel")
    fits = (start >= 0) & (start + F.size("win") <= F.col("n_words"))
    if small:
        same = F.slice("w", F.greatest(start, F.lit(0)) + 1, F.size("win")) == F.col("win")
        found = at.join(F.broadcast(index), (F.col("word") == F.col("anchor")) & fits & same)
    else:
        near = at.join(index.select("anchor").distinct(), F.col("word") == F.col("anchor"), "left_semi")
        low = F.greatest(F.col("pos") - (width - 1), F.lit(0))
        near = near.select(*KEY, "pos", "word", low.alias("low"), F.slice("w", low + 1, F.lit(2 * width - 1)).alias("around"))
        same = F.slice("around", F.greatest(start - F.col("low"), F.lit(0)) + 1, F.size("win")) == F.col("win")
        found = near.join(index, (F.col("word") == F.col("anchor")) & fits & same)
    return found.select(*KEY, start.alias("start"), (start + F.size("win")).alias("end"), "items")


def report(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row per document: id, n_words, n_hit, n_items, items (sorted strings), contaminated."""
    found = hits(docs, items, id_col, text_col, **options)
    spans = F.collect_set(F.struct("start", "end"))
    by_doc = found.groupBy(*KEY).agg(spans.alias("spans"), F.flatten(F.collect_set("items")).alias("items"))
    by_doc = by_doc.select(*[F.col(k).alias(f"_{k}") for k in KEY], _covered(F.col("spans")).alias("n_hit"), F.array_distinct("items").alias("items"))
    joined = _keyed(docs, id_col, text_col).select(*KEY).join(by_doc, F.col("id").eqNullSafe(F.col("_id")) & (F.col("hash") == F.col("_hash")) & (F.col("n_words") == F.col("_n_words")), "left")
    n_hit = F.coalesce("n_hit", F.lit(0).cast("long"))
    items_ = F.coalesce(F.sort_array(F.transform("items", lambda x: x.cast("string"))), F.array().cast("array<string>"))
    return joined.select(F.col("id").alias(id_col), "n_words", n_hit.alias("n_hit"), F.size(items_).cast("long").alias("n_items"), items_.alias("items"), (n_hit > 0).alias("contaminated"))


def drop_contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The documents without any hit, with all their columns."""
    return without(docs, hits(docs, items, id_col, text_col, **options).select("id", "hash"), id_col, text_col)
