"""The corpus pipeline: classify, drop exact copies, drop near copies, remove repeated passages, pack.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written and read back as the next stage's docs.
Stages keep all columns of ``docs``, whatever else the table has; an empty table passes through every stage. A stage that starts
deletes the scratch tables of the one before, whose result is written by then.
"""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recallfirst.llm.common import Scope, documents, keep_table, table
from recallfirst.llm.exact_dedup import keep_first_copies
from recallfirst.llm.ngram_join import keep_one_of_each
from recallfirst.llm.packing import pack
from recallfirst.llm.quality_classifier import keep_scored, train
from recallfirst.llm.suffix_dedup import cut_repeats

LEAST_SCORE = 0.3
_scratch = Scope()


def staged(stage):
    @wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        _scratch.clear(spark)
        with _scratch:
            return stage(spark, docs, sf_dir)

    return run_stage


@staged
def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a quality score of at least LEAST_SCORE; trained on the labelled documents of the stage's own input.

    Null and empty texts are scored by their zero statistics; without labels every score is 0.5 and all stay; repeated rows
    get one score; ties at the threshold stay."""
    return keep_scored(docs, train(docs, table(spark, sf_dir, "labels")), LEAST_SCORE)


@staged
def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each set of equal texts (white space aside): most code points, then least doc_id, null ids last.

    Null counts as empty, and empty texts are equal; of wholly repeated rows one stays."""
    return keep_first_copies(docs)


@staged
def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, of the least doc_id, of each group linked by five-word shingles at 0.75.

    Texts without a word link with nothing and stay; rows of a doc_id are one document and stay or go together; a group without any
    doc_id keeps the row whose text has the least hash."""
    return keep_one_of_each(docs)


@staged
def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the bytes of 200-byte strings that start more than once; n_chars, if there, follows the text.

    Null texts stay null; rows that repeat a text count as occurrences and lose the same bytes."""
    return cut_repeats(docs)


@staged
def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every piece of every document with its place in a sequence of at most 4096 tokens.

    A null or empty text is its end id alone; equal pieces are interchangeable."""
    from recallfirst import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality_classifier", classify), ("exact_dedup", exact), ("ngram_join", near), ("suffix_dedup", passages), ("packing", sequences)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = keep_table(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs


#: The classifier and the tokenizer cannot be expressed in SQL; tests hold every stage against a brute-force version.
ORACLE_SQL = None
