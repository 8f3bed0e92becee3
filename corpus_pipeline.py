"""A training corpus from raw documents: five stages, each over all that the one before kept.

Toxic documents go; one document of each near-duplicate group (five-word shingles, similarity of 0.8 or more) stays; documents that hold benchmark
passages go; personal data gives way to placeholders; what is left is packed into sequences.

Cases: a null text is kept as null until packing, where it is one piece with the end id alone, as is an empty one; neither is toxic, a copy, or
contaminated.  Rows with null ids have no copies and stay; rows that share an id stay or go together as copies.  Repeated rows are one
document in the second stage, where all rows of the kept id stay.  Without labels nothing is toxic, without benchmark nothing is
contaminated, and no documents give no rows.  All columns of documents go through, whatever their names; n_chars follows the redacted text.

Each stage has the session send batches of about two megabytes to Python workers, unless the session names a size.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from bandspark.llm.common import light_batches, saved, table
from bandspark.llm.decontamination import decontaminated
from bandspark.llm.ngram_join import first_of_each
from bandspark.llm.packing import pack
from bandspark.llm.pii import redacted
from bandspark.llm.toxicity import without_toxic


Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def light(stage: Stage) -> Stage:
    @wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        light_batches(spark)  # stays set, as the stage's rows are made when its frame is read
        return stage(spark, docs, sf_dir)

    return run


@light
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without_toxic(docs, table(spark, sf_dir, "labels"))


@light
def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return first_of_each(docs, width=5, part=80)


@light
def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminated(docs, table(spark, sf_dir, "benchmark"))


@light
def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return redacted(docs)


@light
def into_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from bandspark import _tokenizer_assets

    return pack(docs, str(_tokenizer_assets.path("word_bpe_49k.json")))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("pii", redact),
    ("packing", into_sequences),
]

#: SQL expresses none of the stages before the last; tests/llm checks them against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = saved(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
