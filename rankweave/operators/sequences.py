"""Rows as sorted label sequences, label positions, and run-length form."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def to_sequences(cells: DataFrame) -> DataFrame:
    """row_id and the column names of its measurements in ascending order (ties by column, then replicate)."""
    return cells.groupBy("row_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("value", "col_id", "rep"))), lambda x: x["col_id"]).alias("labels"))


def positions_long(cells: DataFrame, ties: str = "strict") -> DataFrame:
    """row_id, col_id, rep, pos: equal values share a position under ``strict``, and are told apart under ``break``."""
    if ties == "strict":
        rank = F.dense_rank().over(Window.partitionBy("row_id").orderBy("value"))
    else:
        rank = F.row_number().over(Window.partitionBy("row_id").orderBy("value", "col_id", "rep"))
    return cells.select("row_id", "col_id", "rep", rank.alias("pos"))


def to_positions(cells: DataFrame, ties: str = "strict") -> DataFrame:
    """row_id, col_id, ascending positions and their number."""
    return positions_long(cells, ties).groupBy("row_id", "col_id").agg(F.array_sort(F.collect_list("pos")).alias("pos"), F.count("*").cast("int").alias("r"))


def compress_runs(cells: DataFrame, ties: str = "strict") -> DataFrame:
    """row_id, run number, col_id, weight and first position of maximal runs of one label.

    Under ``strict``, measurements that share a value with another column belong to no longer run: merging across
    them would order equal values.
    """
    placed = positions_long(cells, ties)
    if ties == "strict":
        mixed = F.min("col_id").over(Window.partitionBy("row_id", "pos")) != F.max("col_id").over(Window.partitionBy("row_id", "pos"))
        placed = placed.withColumn("mixed", mixed)
    else:
        placed = placed.withColumn("mixed", F.lit(False))
    order = Window.partitionBy("row_id").orderBy("pos", "col_id", "rep")
    same = (F.lag("col_id").over(order) == F.col("col_id")) & (
        (~F.col("mixed") & ~F.lag("mixed").over(order)) | (F.lag("pos").over(order) == F.col("pos"))
    )
    starts = placed.withColumn("starts", F.when(same, 0).otherwise(1))
    runs = starts.withColumn("run", F.sum("starts").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return runs.groupBy("row_id", "run", "col_id").agg(F.count("*").cast("int").alias("w"), F.min("pos").alias("pos"))


def expand_runs(runs: DataFrame) -> DataFrame:
    """The label sequence that ``compress_runs`` came from (ties in column order)."""
    listed = runs.groupBy("row_id").agg(F.array_sort(F.collect_list(F.struct("run", "col_id", "w"))).alias("r"))
    return listed.select("row_id", F.flatten(F.transform("r", lambda x: F.array_repeat(x["col_id"], x["w"]))).alias("labels"))
