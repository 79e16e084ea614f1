"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from . import bit_sliced, jaccard_join, language_id, lattice_dedup, packing, pii, secret_scan, tokens, warc
from . import oracles
from .common import table, tokenizer_path


def op1_min_slack_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_path("byte_bpe_50k.json"))


def op2_ngram_jaccard_join(spark, sf_dir):
    return jaccard_join.join(table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_bit_sliced_topk(spark, sf_dir):
    return bit_sliced.top_k(table(spark, sf_dir, "embeddings", "vec_id", "embedding"))


def op4_secret_scan(spark, sf_dir):
    return secret_scan.scan(table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_byte_bpe_roundtrip(spark, sf_dir):
    return tokens.encode_digests(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_path("byte_bpe_50k.tiktoken"))


def op6_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    model = language_id.train(docs.where(~language_id.held_out()))
    return language_id.identify(docs, model).withColumn("held_out", language_id.held_out()).select("doc_id", "held_out", "lang_pred", "score")


def op7_warc_derivatives(spark, sf_dir):
    pages = table(spark, sf_dir, "pages", "page_id", "url", "html")
    return warc.derive(warc.responses_of_pages(pages))


def op8_lattice_near_dedup(spark, sf_dir):
    return lattice_dedup.dedup(table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


def op9_pii_tagger(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return pii.tag(docs, pii.train(docs))


def op10_token_counts(spark, sf_dir):
    return tokens.count_tokens(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_path("byte_bpe_50k.json"))


QUERIES = {f.__name__: f for f in (op1_min_slack_packing, op2_ngram_jaccard_join, op3_bit_sliced_topk, op4_secret_scan, op5_byte_bpe_roundtrip, op6_language_id, op7_warc_derivatives, op8_lattice_near_dedup, op9_pii_tagger, op10_token_counts)}
ORACLES: dict[str, str] = oracles.ORACLES
__all__ = ["ORACLES", "QUERIES"]
