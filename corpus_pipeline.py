"""A corpus pipeline of five stages, each of which calls one operator of nnfactor.llm.

Stages take (spark, docs, sf_dir); all but the last return the columns of docs.
What a stage rejects is gone for the next. Nothing is shuffled with its text:
stages decide on slim rows and filter the documents where they lie, unless what
they would have to broadcast for that is over its limit.

Nulls in any column, empty and very long texts, ties, repeated rows and empty
tables are treated as the operators' docstrings say: null and empty texts go
with the first stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.llm import bpe, language, mixing, near_dedup, quality
from nnfactor.llm.durable import checkpoint, load



def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects texts in which no learned language can be recognised, as the scores of the labelled rows of like length show."""
    profiles = language.learn(docs.where(~language.held_out(docs)))
    lang, score = (next(f"{n}{i}" for i in range(len(docs.columns) + 1) if f"{n}{i}" not in docs.columns) for n in ("lang_pred", "score"))
    profiles = checkpoint(profiles)
    least = language.least_score(docs, profiles)
    return language.annotate(docs, profiles, names=(lang, score)).where((F.col(lang) != "und") & (F.col(score) >= least)).select(*docs.columns)


def apply_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects what the risk-controlled rules reject in its language."""
    return quality.keep(docs, load(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies (five-word shingles, similarity 0.8)."""
    return near_dedup.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes each document as often as the mix of sources asks for."""
    return mixing.resample(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, with their count and digests."""
    return bpe.encode_decode(docs)


STAGES = [
    ("language ID", identify_language),
    ("quality rules", apply_quality_rules),
    ("MinHash near-dedup", drop_near_duplicates),
    ("mixing sources to target weights", mix_sources),
    ("byte-level BPE encoding and decoding", encode),
]
#: Language ranks, tested thresholds and MinHash have no SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
