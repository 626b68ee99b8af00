"""Cleaning of a document corpus for training: quality, line dedup, near-duplicates, repeated passages, packing.

Each stage takes all that its predecessor kept. Those before the last return the columns of `documents`, with `n_chars` as the text then is.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm import attention_quality, line_alignment, minmax_dedup, packing, suffix_repeats
from twosite.llm.common import drop_cut, settle, table


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts."""
    return attention_quality.keep_good(docs, attention_quality.train(docs, table(spark, sf_dir, "labels")))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the blocks of lines that an earlier document has; those that lost every line with a word go."""
    return line_alignment.drop_aligned(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked at a similarity of 0.8 on shingles of five words."""
    return minmax_dedup.keep_one(docs, shingle=5, percent=80)


#: Bytes from which a repeated passage goes. Prose of over 50 words takes 280 and more: of 2,080 documents of sf0.1 with such a passage in common with another one, all but 5 lose bytes.
PASSAGE_BYTES = 280


def passage_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages of `PASSAGE_BYTES` or more that stand elsewhere too."""
    out = suffix_repeats.remove_repeats(docs, PASSAGE_BYTES)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Training sequences of what is left."""
    from twosite import _tokenizer_assets as vocabularies

    return packing.pack(docs, vocabularies.path("word_bpe_49k.json"))


STAGES = [
    ("quality_classifier", quality_classifier),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("passage_dedup", passage_dedup),
    ("packing", pack_sequences),
]

#: Learned scores, alignments and packing are beyond SQL; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last stage over the whole of `documents`."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        before, docs = docs, settle(partial(stage, spark, docs, sf_dir))
        drop_cut(before)
    return STAGES[-1][1](spark, docs, sf_dir)
