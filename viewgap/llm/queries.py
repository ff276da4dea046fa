"""Registered queries of the text operators and their SQL, where SQL can express one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from viewgap.llm import exact_dedup, html_text, media, mixing, ngram_join, packing, pii, quality_cnn, substring_dedup, toxicity
from viewgap.llm.common import table


def op1_signature_tree_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.group(table(spark, sf_dir, "documents").select("doc_id", "text"), width=3, pct=90)


def op4_pivotal_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    units = mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    # one output row for each input row; a unit of very many rows is unfolded in two steps
    steps = units.withColumn("step", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("rows") - 1) / 4096))))
    last = F.least(F.lit(4096).cast("long"), F.col("rows") - F.col("step") * 4096)
    return steps.withColumn("row", F.explode(F.sequence(F.lit(1).cast("long"), last))).select(
        "doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken")
    )


def op5_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality_cnn.classify(docs, table(spark, sf_dir, "labels"))


def op6_toxicity_ftrl(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return toxicity.classify(docs, table(spark, sf_dir, "labels"))


def op2_local_descriptors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """No table holds images, so every vector of ``embeddings`` is drawn, and each fifth also as an edited copy."""
    # a row takes milliseconds here, so even a small table is dealt out widely
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").repartition(64)
    drawn = media.pictures(vectors)
    return media.group(drawn)


#: A key for the registered query; real runs take theirs from a secret store.
DEMO_KEY = "viewgap-demo-key"


def op3_layout_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages")).select("page_id", "url", "title", "text", "n_lines")


def op7_feistel_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    shown = F.transform("pii", lambda x: F.struct(x["kind"].alias("kind"), x["value"].alias("value")))
    return pii.pseudonymise(docs, DEMO_KEY).select("doc_id", "text", F.size("pii").cast("long").alias("n_pii"), shown.alias("pii"))


def op8_super_kmer_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return substring_dedup.dedup_words(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")


def vocabulary() -> str:
    from viewgap import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op9_best_two_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), vocabulary())


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP10_SQL = r"""
WITH texts AS (
    SELECT doc_id, length(coalesce(text, '')) AS n_code,
           sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256
    FROM documents
), ranked AS (
    SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n_code DESC, doc_id) AS keep_id,
           count(*) OVER (PARTITION BY text_sha256) AS group_size
    FROM texts
)
SELECT doc_id, keep_id, group_size, keep_id = doc_id AS kept, text_sha256 FROM ranked
"""

#: Windows as texts: words have no spaces, so words joined by one space tell windows apart.
OP8_SQL = r"""
WITH texts AS (
    SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), windows AS (
    SELECT doc_id, unnest(list_transform(range(1, len(ws) - 11),
           lambda i: {'pos': i, 'words': array_to_string(ws[i:i + 12], ' ')})) AS w FROM texts
), marked AS (
    SELECT doc_id, w.pos AS pos, doc_id > min(doc_id) OVER (PARTITION BY w.words) AS again FROM windows
), gone AS (
    SELECT DISTINCT doc_id, unnest(range(pos, pos + 13)) AS place FROM marked WHERE again
), words AS (
    SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS place FROM texts
), kept AS (
    SELECT doc_id, count(*) FILTER (WHERE g.place IS NOT NULL) AS n_removed,
           string_agg(word, ' ' ORDER BY w.place) FILTER (WHERE g.place IS NULL) AS text
    FROM words w LEFT JOIN gone g USING (doc_id, place) GROUP BY doc_id
)
SELECT t.doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed,
       sha256(coalesce(k.text, '')) AS kept_sha256
FROM texts t LEFT JOIN kept k USING (doc_id)
"""

QUERIES = {
    "op1_signature_tree_join": op1_signature_tree_join,
    "op2_local_descriptors": op2_local_descriptors,
    "op4_pivotal_mix": op4_pivotal_mix,
    "op5_quality_cnn": op5_quality_cnn,
    "op6_toxicity_ftrl": op6_toxicity_ftrl,
    "op3_layout_text": op3_layout_text,
    "op7_feistel_pii": op7_feistel_pii,
    "op8_super_kmer_dedup": op8_super_kmer_dedup,
    "op9_best_two_fit": op9_best_two_fit,
    "op10_exact_dedup": op10_exact_dedup,
}
ORACLE_SQL = {"op8_super_kmer_dedup": OP8_SQL, "op10_exact_dedup": OP10_SQL}
