"""A training-data pipeline: toxicity, exact dedup, near duplicates, decontamination, tokens.

Every stage works on all that the one before kept and takes effect: toxic documents go (score of 0.7 or more),
of exact copies the longest row stays, of each group of near duplicates that with the smallest id, documents
with a benchmark window go, and what is left is encoded. All stages but the last return the columns of
documents; the last returns doc_id, n_tokens, token_ids. Null texts count as empty and pass as such; an empty
table passes through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesim.llm import decontaminate, exact_dedup, near_duplicates, sentence_pieces, toxicity
from treesim.llm.common import materialise, table, text_hash, without
from treesim.llm.queries import held_out
from treesim.plans.scratch import mark, release

REJECTED_FROM = 0.7


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").filter(~held_out(F.col("doc_id")))
    texts = docs.select(F.col("doc_id").alias("id"), F.col("text").alias("body"), text_hash(F.col("text")).alias("hash"))
    scored = toxicity.score(texts, toxicity.fit(docs, labels), "id", "body")
    return without(docs, scored.filter(F.col("score") >= REJECTED_FROM), "doc_id", "text")


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_duplicates.keep_one(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sentence_pieces.encode(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_exact_copies),
    ("ngram_jaccard_join", keep_one_of_near_copies),
    ("benchmark_decontamination", drop_contaminated),
    ("sentence_pieces", encode),
]

#: SQL can't express the fitted toxicity score; the pipeline is tested against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        begin = mark()
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
        release(spark, begin, docs)  # what only this stage needed
    return docs
