"""The driver's queries for the operators of this subpackage, and their SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, exact_dedup, licenses, near_duplicates, secrets, sentence_pieces, token_counts, toxicity, url_filter, warc
from .common import table

#: Fixed: the SQL twins split words alike.
_SQL_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


def op1_sentence_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentence_pieces.round_trip(table(spark, sf_dir, "documents"))


def held_out(doc_id) -> "F.Column":
    """Labels of these rows are never learned from."""
    return F.crc32(doc_id.cast("string")) % 3 == 1


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.filter(~held_out(F.col("doc_id"))))
    scored = toxicity.score(docs.select("doc_id", "text"), model)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"), "neighbours", "nearest", "cosines", "terms")


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = secrets.scan(docs, identifiers=secrets.learned_identifiers(docs))
    number = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    listed = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return found.select(
        "doc_id",
        *[number(k).alias(f"n_{k}") for k in ("assign", "access", "hex")],
        F.sha2(listed(F.filter("spans", lambda s: s["kind"] != "novel")), 256).alias("base_sha256"),
        listed(F.col("spans")).alias("spans"),
        number("novel").alias("n_novel"),
    )


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id",
        "n_words",
        F.size("base_places").cast("long").alias("n_base"),
        F.array_min("base_places").cast("long").alias("first_word"),
        F.array_max("base_places").cast("long").alias("last_word"),
        F.array_join("base_labels", ",").alias("base_labels"),
        F.array_join("labels", ",").alias("labels"),
        "score",
    )


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "p_block")


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.report(table(spark, sf_dir, "documents")).drop("verified")


OP6_SQL = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS chars, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS digest FROM documents
), k AS (
  SELECT digest, count(*) AS group_size, first(doc_id ORDER BY chars DESC, doc_id) AS keep_id FROM d GROUP BY digest
)
SELECT d.doc_id, k.keep_id, k.group_size, d.doc_id = k.keep_id AS kept, d.digest AS text_sha256 FROM d JOIN k USING (digest)
"""


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


OP7_SQL = rf"""
WITH dw AS (SELECT doc_id, {_SQL_WORDS} AS w FROM documents),
iw AS (SELECT item_id, {_SQL_WORDS} AS w FROM benchmark),
wins AS (
  SELECT DISTINCT item_id, array_to_string(list_slice(w, s, s + 9), ' ') AS win, least(len(w), 10) AS n
  FROM (SELECT item_id, w, unnest(generate_series(1, greatest(len(w) - 9, 1))) AS s FROM iw WHERE len(w) > 0)
),
grams AS (
  SELECT doc_id, p, l.n, array_to_string(list_slice(w, p, p + l.n - 1), ' ') AS win
  FROM (SELECT doc_id, w, unnest(generate_series(1, len(w))) AS p FROM dw) CROSS JOIN (SELECT DISTINCT n FROM wins) l
  WHERE p + l.n - 1 <= len(w)
),
found AS (SELECT g.doc_id, g.p, g.n, w.item_id FROM grams g JOIN wins w ON g.win = w.win AND g.n = w.n),
covered AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(generate_series(p, p + n - 1)) AS q FROM found) GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM found) GROUP BY doc_id)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN covered USING (doc_id) LEFT JOIN named USING (doc_id)
"""


def op8_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates.classify(table(spark, sf_dir, "documents"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = warc.write(table(spark, sf_dir, "pages"))
    return warc.read(manifest).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "intact")


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = token_counts.count_tokens(table(spark, sf_dir, "documents"))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 512).alias("over_limit"), "chars_in_budget")


def _op4_sql() -> str:
    """From the templates: places of phrases by list comparison, shares of template words at those places."""
    quoted = lambda ws: "[" + ", ".join(f"'{w}'" for w in ws) + "]"
    rows = ", ".join(f"({k}, '{label}', {quoted(t)}, {quoted(p)}, {int(base)}, {lead})" for k, (label, t, p, lead, base) in enumerate(licenses.Index().templates))
    return rf"""
WITH phrases(k, label, template, phrase, base, lead) AS (VALUES {rows}),
dw AS (SELECT doc_id, {_SQL_WORDS} AS w FROM documents),
pos AS (SELECT doc_id, w, unnest(generate_series(1, len(w))) AS p FROM dw),
places AS (SELECT doc_id, w, p, k, label, template, base, lead FROM pos JOIN phrases ON w[p] = phrase[1] AND list_slice(w, p, p + len(phrase) - 1) = phrase),
met AS (SELECT doc_id, k, p, len(template) AS n, template[j] = w[p - lead + j - 1] AND p - lead + j - 1 >= 1 AS same FROM (SELECT *, unnest(generate_series(1, len(template))) AS j FROM places)),
shares AS (SELECT doc_id, k, p, sum(coalesce(same, false)::INT) / max(n)::DOUBLE AS share FROM met GROUP BY ALL),
kept AS (SELECT places.*, share FROM places JOIN shares USING (doc_id, k, p) WHERE base = 1 OR share >= {licenses.LEAST} - 1e-9),
sums AS (
  SELECT doc_id, count(*) FILTER (base = 1) AS n_base, min(p - 1) FILTER (base = 1) AS first_word, max(p - 1) FILTER (base = 1) AS last_word,
         array_to_string(list_sort(list_distinct(list(label) FILTER (base = 1))), ',') AS base_labels, array_to_string(list_sort(list_distinct(list(label))), ',') AS labels, max(share) AS score
  FROM kept GROUP BY doc_id
)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0) AS score
FROM dw LEFT JOIN sums USING (doc_id)
"""


def queries() -> dict:
    return {f.__name__: f for f in (op1_sentence_pieces, op2_toxicity, op3_secrets, op4_license_scan, op5_url_filter, op6_exact_dedup, op7_decontamination, op8_ngram_jaccard_join, op9_warc, op10_token_counts)}


def oracle_sql() -> dict[str, str]:
    return {"op4_license_scan": _op4_sql(), "op6_exact_dedup": OP6_SQL, "op7_decontamination": OP7_SQL}
