"""A corpus pipeline of five stages; each works on all documents that the one before kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from seqlattice.llm import langid, mixing, near_copies, secret_scan, wfst
from seqlattice.llm.common import shared_home
from seqlattice.llm.queries import tokenizer


def identify_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is known and holds at least half of their letters stay.

    Rejected are texts without letters (und) and those with no language in the majority.
    """
    return langid.keep_identified(docs, least=0.5, cache_words=150_000)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: the one of smallest doc_id.

    Near copies share at least 0.8 of all their five-word shingles, or are linked by such pairs.
    SimHash fingerprints find the close ones, looking up shingles the others.
    """
    return near_copies.keep_one_of_each(docs)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets become a mark in the text; every document stays."""
    return secret_scan.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents drawn so that source, language and topic shares meet their targets where the documents reach."""
    return mixing.sample_mix(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_pieces, n_byte_pieces, ids_sha256, round_trip of each document that is left."""
    return wfst.encode_documents(docs, tokenizer("piece_bpe_32k.model"), cache_size=150_000)


STAGES = [
    ("language_id", identify_languages),
    ("simhash_near_dedup", drop_near_duplicates),
    ("secret_scan", redact_secrets),
    ("mixing", mix_sources),
    ("sentencepiece", encode_pieces),
]

#: The language and Markov models cannot be stated in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the table documents; each stage's rows are written and read again.

    The tables between stages go to the shared folder of spark.checkpoint.dir.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    home = f"{shared_home(spark)}/pipeline-{uuid.uuid4().hex}"
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs.write.parquet(f"{home}/{i}-{name}")
            docs = spark.read.parquet(f"{home}/{i}-{name}")
    return docs
