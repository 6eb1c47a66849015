"""Corpus pipeline: toxic documents go, repeated lines go, one of each near-duplicate group stays, benchmark passages go, tokens come out.

Every stage works on all that its predecessor kept and returns the columns of documents (the last one a row of
digests a document). Defined results: null and empty texts pass all filters (an empty text holds no lexicon word, is
no near-duplicate and has no words); rows of one id are judged one by one, but count as one document among lines and
share a near-duplicate component if their sets are equal; rows with a null id count as the smallest id. An empty table
gives an empty result, and without labels of both classes or without benchmark items nothing is rejected for them.
Extra columns pass through, whatever they are called.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm import bpe, decontaminate, line_dedup, near_dedup, toxicity
from orgspan.llm.common import free_name, read, stored


def civil(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the lexicon of these documents' labels does not reject."""
    return toxicity.keep_civil(docs, toxicity.learn(docs, read(spark, sf_dir, "labels")))


def fresh_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that at least three of them share; the largest id keeps them."""
    lines, dropped = free_name(docs, "_lines"), free_name(docs, "_dropped")
    return line_dedup.dedup_lines(docs, lines_out=lines, dropped_out=dropped).drop(lines, dropped)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: five-word shingles, similarity of 0.8 or more."""
    return near_dedup.keep_one(docs)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a contaminating share of benchmark windows."""
    return decontaminate.clean(docs, read(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per document: number of tokens, digests of the ids and of the decoded bytes."""
    out = bpe.round_trip(docs, bpe.Vocabulary(spark))
    return out.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("bytes", 256).alias("decoded_sha256"))


STAGES = [("toxicity", civil), ("line_dedup", fresh_lines), ("near_dedup", one_of_each), ("decontaminate", uncontaminated), ("bpe", tokens)]

#: The toxicity stage learns its lexicon, which SQL cannot express; tests/llm/test_pipeline.py holds run() and its stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = stored(docs)
    return docs
