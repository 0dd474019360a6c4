"""Registered queries: each operator over its whole table, with production parameters."""

from __future__ import annotations

from pyspark.sql import functions as F

from .chat import format_chats
from .common import table
from .embedding_dedup import embedding_links
from .exact_dedup import exact_groups
from . import language_id
from .line_dedup import drop_common_lines
from .minhash import near_duplicates
from .mixing import mix_sources
from .pieces import Vocabulary, encode_pieces
from .pii import find_pii
from .toxicity import FOLD_COUNT, fit_toxicity, score_toxicity


def op1_embedding_near_dedup(spark, sf_dir):
    return embedding_links(table(spark, sf_dir, "embeddings"))


def op2_chat_formatting(spark, sf_dir):
    return format_chats(table(spark, sf_dir, "conversations"))


def op3_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = language_id.fit_language(docs)
    held_out = F.crc32(F.col("doc_id").cast("string")) % language_id.FOLD_COUNT == language_id.HELD_OUT
    return language_id.identify_language(docs.select("doc_id", "text"), model).select(
        "doc_id", held_out.alias("held_out"), "lang_pred", "score"
    )


def op4_mixing_sources(spark, sf_dir):
    return mix_sources(table(spark, sf_dir, "documents"))


def op5_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model, score_col="score").select(
        "doc_id",
        (F.crc32(F.col("doc_id").cast("string")) % FOLD_COUNT == 0).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
    )


def op6_exact_dedup(spark, sf_dir):
    return exact_groups(table(spark, sf_dir, "documents"))


def op7_minhash_near_dedup(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"))


def op8_pii(spark, sf_dir):
    found = find_pii(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added")


def op9_line_dedup(spark, sf_dir):
    clean = drop_common_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return clean.select("doc_id", "n_lines", "n_dropped", F.sha2(F.encode("text", "utf-8"), 256).alias("kept_sha256"))


def op10_sentencepiece(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    coded = encode_pieces(docs, Vocabulary.load(), exact_col="round_trip")
    return coded.select("doc_id", F.size("piece_ids").alias("n_pieces"), "round_trip", "piece_ids")


QUERIES = {
    f.__name__: f
    for f in (op1_embedding_near_dedup, op2_chat_formatting, op3_language_id, op4_mixing_sources, op5_toxicity, op6_exact_dedup, op7_minhash_near_dedup, op8_pii, op9_line_dedup, op10_sentencepiece)
}
