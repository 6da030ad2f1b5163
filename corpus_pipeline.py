"""A corpus pipeline over ``documents``: toxic texts go, near copies go, benchmark passages and personal data are
replaced, and what is left is encoded in pieces. Every stage is written to the shared folder and read again."""

from __future__ import annotations

from subsetaqp import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from subsetaqp.llm import decontam, ngram_join, pii, sp_dropout, toxicity
from subsetaqp.llm._base import clean, named, table, written

SEED, KEY = 2024, "a key of the user's own"


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose probability of a toxic grade is below one half, by the ordinal regression fitted on ``labels``."""
    return toxicity.reject(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of every group linked by 5-word shingles at a similarity of 0.8."""
    return ngram_join.keep_one(docs)


def remove_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages of ``benchmark``; those that are mostly passages go."""
    return decontam.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def replace_private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with surrogates for personal data."""
    return pii.pseudonymise(docs, KEY)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang and source with the piece ids of the whole text under seeded merge-dropout."""
    keep = [c for c in ("doc_id", "lang", "source") if c in docs.columns]
    return sp_dropout.encode(docs, _tokenizer_assets.path("piece_bpe_32k.model"), keep, seed=SEED)


STAGES = [
    ("toxicity", reject_toxic),
    ("ngram_jaccard_join", drop_near_copies),
    ("decontamination", remove_benchmark),
    ("pii", replace_private),
    ("sentencepiece", encode_pieces),
]

#: No SQL can say the stages; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; what a stage wrote on its way goes once its result is written, its results stay."""
    docs, results = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES:
        since = len(named())
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
        results.append(named()[-1])
        clean(spark, since, tuple(results))
    return docs
