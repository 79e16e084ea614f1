"""Corpus preparation as a chain of stages, each written as Parquet and read again by the next.

1. language_id: texts without a letter (``und``) go; a missing language label is filled in by the prediction.
2. ngram_jaccard_join: of texts whose sets of 5-word shingles are linked at a similarity of 0.8 or more, the one of the
   smallest id stays.
3. pii: spans of personal data are replaced by their kind; ``n_chars`` follows the text.
4. packing: all texts are packed into windows of 2048 ids; one row per piece.

Null texts count as empty texts: they have no letter and go in the first stage. An empty table passes through as such.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binflow.llm import jaccard_join, language_id, packing, pii
from binflow.llm.common import cut, discard, table, tokenizer_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    docs = docs.select(*COLUMNS)
    model = language_id.train(docs.where(~language_id.held_out()))
    found = language_id.identify(docs, model, keep=["text", "lang", "source", "n_chars"]).where("lang_pred <> 'und'")
    return found.withColumn("lang", F.coalesce("lang", "lang_pred")).select(*COLUMNS)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.keep_one(docs.select(*COLUMNS))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    docs = docs.select(*COLUMNS)
    found = pii.tag(docs, pii.train(docs), redact=True, keep=["lang", "source", "n_chars"])
    changed = F.col("spans") != ""
    return found.select("doc_id", F.col("redacted").alias("text"), "lang", "source", F.when(changed, F.char_length("redacted").cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs.select("doc_id", "text"), tokenizer_path("byte_bpe_50k.json"))


STAGES = [("language_id", language_stage), ("ngram_jaccard_join", near_duplicate_stage), ("pii", pii_stage), ("packing", packing_stage)]
ORACLE_SQL = None  # the language stage is a trained model: tests compare with a plain chain of the operators


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        before, docs = docs, stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = cut(docs)
            discard(before)
    return docs
