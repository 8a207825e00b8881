"""The queries of this subpackage and, where SQL can state a result, its DuckDB text."""

from __future__ import annotations

from importlib import import_module

from pyspark.sql import functions as F

from . import factor_machine, toxic_segments
from .dart_minhash import CLASSES_SQL, classes
from .decontaminate import CONTAMINATION_SQL, find_contamination
from .extendible_shards import assign_shards, shards_sql
from .genetic_packing import pack_documents
from .robust_outliers import judge
from .shared import small_batches, table
from .suffix_dedup import remove_repeats
from .token_attribution import count_tokens
from .warc_store import ROUND_TRIP_SQL, round_trip

_QUERIES = {
    "pipeline": lambda spark, d: import_module("corpus_pipeline").run(spark, d),
    "op1_decontamination": lambda spark, d: find_contamination(table(spark, d, "documents"), table(spark, d, "benchmark")),
    "op2_suffix_dedup": lambda spark, d: remove_repeats(table(spark, d, "documents")),
    "op3_robust_outliers": lambda spark, d: judge(table(spark, d, "documents")),
    "op4_extendible_shards": lambda spark, d: assign_shards(table(spark, d, "documents")),
    "op5_token_attribution": lambda spark, d: count_tokens(table(spark, d, "documents")),
    "op6_genetic_packing": lambda spark, d: pack_documents(table(spark, d, "documents")),
    "op7_dart_minhash": lambda spark, d: classes(table(spark, d, "documents")),
    "op8_toxic_segments": lambda spark, d: toxic_segments.classify(table(spark, d, "documents"), table(spark, d, "labels")),
    "op9_factor_machine": lambda spark, d: factor_machine.classify(table(spark, d, "documents"), table(spark, d, "labels")),
    "op10_warc_round_trip": lambda spark, d: round_trip(table(spark, d, "pages")),
    # the same operators where buckets are split, and where every payload comes twice
    "shards_of_20_kb": lambda spark, d: assign_shards(table(spark, d, "documents"), 20_000),
    "warc_round_trip_of_copies": lambda spark, d: round_trip(table(spark, d, "pages").unionByName(table(spark, d, "pages").withColumn("page_id", F.col("page_id") + 1_000_000_000))),
}

QUERIES = {name: (lambda spark, d, f=f: f(small_batches(spark), d)) for name, f in _QUERIES.items()}

ORACLES = {
    "op1_decontamination": CONTAMINATION_SQL,
    "op4_extendible_shards": shards_sql(),
    "op7_dart_minhash": CLASSES_SQL,
    "op10_warc_round_trip": ROUND_TRIP_SQL,
    "shards_of_20_kb": shards_sql(20_000),
    "warc_round_trip_of_copies": ROUND_TRIP_SQL.replace("FROM pages)", "FROM (SELECT page_id, html FROM pages UNION ALL SELECT page_id + 1000000000, html FROM pages))"),
}
