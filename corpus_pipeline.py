"""A pipeline over `documents`: each stage works on what the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from setdist.llm.byte_bpe import encode_documents
from setdist.llm.common import table
from setdist.llm.decontaminate import without_contamination
from setdist.llm.exact_dedup import without_exact_duplicates
from setdist.llm.langid import accepted_languages, learn
from setdist.llm.shingle_join import one_of_similar
from setdist.runtime import Scratch

#: The least margin between the two best languages. Measured at sf0.1: all clean texts but exact ties are above 0.016;
#: random letters are under it in 7 of 10 texts of 200 characters and in 99 of 100 of 1,000, other scripts always.
LANGUAGE_MARGIN = 0.015


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return accepted_languages(docs, learn(docs), LANGUAGE_MARGIN)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without_exact_duplicates(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return one_of_similar(docs)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without_contamination(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from setdist import _tokenizer_assets

    return encode_documents(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [("language", language), ("exact_dedup", exact), ("near_dedup", near), ("decontamination", leaks), ("byte_bpe", tokens)]

#: Compression, fingerprints and BPE have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch, docs = Scratch(spark, "pipeline"), table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = scratch.put(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
