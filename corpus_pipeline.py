"""From raw documents to packed sequences: five stages, each over everything its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankweave.llm import factor_machine
from rankweave.llm.dart_minhash import one_of_each_class
from rankweave.llm.decontaminate import clean_documents
from rankweave.llm.genetic_packing import pack_documents
from rankweave.llm.shared import small_batches, stored, table, work_folder
from rankweave.llm.suffix_dedup import remove_repeats
from rankweave.plans.session import ship_package


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts."""
    model = factor_machine.train(docs, table(spark, sf_dir, "labels"))
    return factor_machine.score(docs, model, keep=docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each near-duplicate class."""
    return one_of_each_class(docs)


def repeated_strings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without bytes that repeat an earlier 100-byte string; n_chars follows the text."""
    return remove_repeats(docs, keep=docs.columns)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of the benchmark."""
    return clean_documents(docs, table(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every piece of every document in its sequence."""
    return pack_documents(docs)


def _ready(stage):
    return lambda spark, docs, sf_dir: stage(small_batches(ship_package(spark)), docs, sf_dir)


STAGES = [
    ("quality classifier", _ready(quality)),
    ("near-duplicates", _ready(near_duplicates)),
    ("suffix-array dedup", _ready(repeated_strings)),
    ("decontamination", _ready(decontaminated)),
    ("packing", _ready(packed)),
]

#: Hashing, training and packing have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table; each stage's result is written and read again."""
    folder = work_folder(spark)
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES[:-1]):
        docs = stored(stage(spark, docs, sf_dir), folder, f"stage{i}")
    return STAGES[-1][1](spark, docs, sf_dir)
