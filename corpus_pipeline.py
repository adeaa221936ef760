"""Corpus pipeline over ``documents``: each stage reads what the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from minimax_cuts.llm.common import Scratch, table
from minimax_cuts.llm.exact_dedup import drop_copies
from minimax_cuts.llm.mixing import mixed_texts
from minimax_cuts.llm.packing import pack
from minimax_cuts.llm.simhash import drop_similar
from minimax_cuts.llm.toxicity import drop_toxic, train

#: SQL has no fingerprints, trained scores or tokenizers; the tests hold every stage against a brute-force form.
ORACLE_SQL = None


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents below a score of a half, by the grammar learned from all labelled rows of the stage's input."""
    return drop_toxic(docs, train(docs, table(spark, sf_dir, "labels")))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_copies(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class that shares four fifths of its five-word shingles; SimHash finds the candidates."""
    return drop_similar(docs, words=5, similarity=0.8)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixed_texts(docs)


def cost_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from minimax_cuts import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("toxicity", toxicity),
    ("exact_dedup", exact_dedup),
    ("near_dedup", near_dedup),
    ("source_mix", source_mix),
    ("cost_packing", cost_packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; what a stage returns is written to the shared folder and reread by the next."""
    docs, scratch = table(spark, sf_dir, "documents"), Scratch(spark, "pipeline")
    for _, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
