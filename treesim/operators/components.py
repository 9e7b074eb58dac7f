"""Connected components by the smallest label, with pointer jumping; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import mark, materialise, release


def components(links: DataFrame) -> DataFrame:
    """links: a, b. One row per node that has a link: node, label (the smallest node of its component)."""
    begin = mark()
    both = materialise(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = both.groupBy(F.col("a").alias("node")).agg(F.least(F.first("a"), F.min("b")).alias("label"))
    while True:
        labels = materialise(labels.select("node", "label"), "labels")
        met = both.join(labels, F.col("b") == F.col("node")).groupBy("a").agg(F.min("label").alias("met"))
        nearer = labels.join(met, F.col("node") == F.col("a")).select("node", F.col("label").alias("old"), F.least("label", "met").alias("label"))
        jump = labels.select(F.col("node").alias("at"), F.col("label").alias("further"))
        new = materialise(nearer.join(jump, F.col("label") == F.col("at")).select("node", "old", F.least("label", "further").alias("label")), "labels")
        if new.filter("label < old").limit(1).count() == 0:
            out = materialise(new.select("node", "label"), "components")
            release(out.sparkSession, begin, out)
            return out
        labels = new
