"""Corpus preparation as successive stages over ``documents``."""

from __future__ import annotations

from pathmetric.llm.common import Scratch, table
from pathmetric.llm.exact_dedup import drop_copies
from pathmetric.llm.minhash import drop_near_copies
from pathmetric.llm.mixing import mix_sources
from pathmetric.llm.pieces import Vocabulary, encode_pieces
from pathmetric.llm.toxicity import drop_toxic


def toxicity(spark, docs, sf_dir):
    """Rejects what scores 0.5 or more for toxicity."""
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def exact_dedup(spark, docs, sf_dir):
    """Of equal texts the smallest id stays."""
    return drop_copies(docs)


def near_dedup(spark, docs, sf_dir):
    """Of each group of near copies the smallest id stays."""
    return drop_near_copies(docs)


def mixing(spark, docs, sf_dir):
    """Every source comes to the same expected number of rows; documents repeat or go accordingly."""
    return mix_sources(docs, replica_col=None)


def sentencepiece(spark, docs, sf_dir):
    """Adds ``piece_ids``."""
    return encode_pieces(docs, Vocabulary.load())


STAGES = [
    ("toxicity", toxicity),
    ("exact_dedup", exact_dedup),
    ("near_dedup", near_dedup),
    ("mixing", mixing),
    ("sentencepiece", sentencepiece),
]

#: Learned scores and piece segmentation have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs, scratch = table(spark, sf_dir, "documents"), Scratch(spark)
    for _, stage in STAGES[:-1]:
        docs = scratch.save(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
