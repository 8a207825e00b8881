"""Replicated matrices: long cells (row_id, col_id, rep, value), their dictionary, and the packed form kernels read."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

CELLS = "row_id string, col_id string, rep int, value double"
RAGGED = ("complete", "row")


def cells_from(table: DataFrame, row: Column, col: Column, value: Column, order: list, cap: int | None = None) -> DataFrame:
    """Cells of a table: measurements of one (row, column) are numbered in the total order ``order``.

    Null and NaN measurements, and rows or columns without a name, are dropped. With ``cap``, only the first ``cap``
    replicates of a cell stay. One shuffle, on (row, column).
    """
    named = table.select(row.cast("string").alias("row_id"), col.cast("string").alias("col_id"), value.cast("double").alias("value"), *[F.col(o).alias(f"order_{i}") if isinstance(o, str) else o.alias(f"order_{i}") for i, o in enumerate(order)])
    known = named.filter(F.col("row_id").isNotNull() & F.col("col_id").isNotNull() & F.col("value").isNotNull() & ~F.isnan("value"))
    numbered = known.withColumn("rep", F.row_number().over(Window.partitionBy("row_id", "col_id").orderBy(*[f"order_{i}" for i in range(len(order))])))
    kept = numbered.filter(F.col("rep") <= cap) if cap else numbered
    return kept.select("row_id", "col_id", "rep", "value")


def column_dictionary(cells: DataFrame) -> DataFrame:
    """col_id, its index in name order, and the most replicates of any of its cells."""
    found = cells.groupBy("col_id").agg(F.max("rep").alias("replicates"))
    return found.select(F.col("col_id"), (F.row_number().over(Window.orderBy("col_id")) - 1).alias("col_idx"), "replicates")


def regularise(cells: DataFrame, policy: str = "complete", replicates: int | None = None) -> DataFrame:
    """``complete``: rows in which every column has all its replicates; ``row``: all rows, each with the counts it has."""
    if policy not in RAGGED:
        raise ValueError(f"policy must be one of {RAGGED}")
    if policy == "row":
        return cells
    need = column_dictionary(cells)
    wanted = need.agg(F.sum("replicates" if replicates is None else F.lit(replicates)).alias("wanted"))
    full = cells.filter(F.col("rep") <= replicates) if replicates else cells
    have = full.groupBy("row_id").agg(F.count("*").alias("have")).join(F.broadcast(wanted), F.col("have") == F.col("wanted")).select("row_id")
    return full.join(have, "row_id", "left_semi")


def summarised(cells: DataFrame, summary: str | tuple) -> DataFrame:
    """Single-valued cells: ``("rep", x)`` takes replicate x, ``avg`` the mean, ``med`` the exact median."""
    if isinstance(summary, tuple):
        return cells.filter(F.col("rep") == summary[1]).select("row_id", "col_id", F.lit(1).alias("rep"), "value")
    value = {"avg": F.avg("value"), "med": F.median("value")}[summary]
    return cells.groupBy("row_id", "col_id").agg(value.alias("value")).select("row_id", "col_id", F.lit(1).alias("rep"), "value")


def gathered_rows(cells: DataFrame) -> DataFrame:
    """row_id and ``cells``: col_id, the last replicate and the values by replicate, in name order. One shuffle, on the row."""
    by_cell = cells.groupBy("row_id", "col_id").agg(F.array_sort(F.collect_list(F.struct("rep", "value"))).alias("v"))
    one = F.struct("col_id", F.element_at("v", -1)["rep"].alias("last"), F.col("v.value").alias("v"))
    return by_cell.select("row_id", one.alias("cell")).groupBy("row_id").agg(F.array_sort(F.collect_list("cell")).alias("cells"))


def complete_rows(gathered: DataFrame, replicates: dict[str, int]) -> DataFrame:
    """row_id and ``values``, column after column, of gathered rows in which every column has all its replicates."""
    if not replicates:
        return gathered.select("row_id", F.array().cast("array<double>").alias("values")).limit(0)
    full = F.transform("cells", lambda x: F.struct(x["col_id"].alias("c"), F.size(x["v"]).alias("n"))) == F.array(*[F.struct(F.lit(c).alias("c"), F.lit(n).alias("n")) for c, n in sorted(replicates.items(), key=lambda x: x[0].encode())])
    return gathered.filter(full).select("row_id", F.flatten("cells.v").alias("values"))


def packed_rows(cells: DataFrame, columns: list[str], replicates: int) -> DataFrame:
    """row_id and one flat array of columns x replicates: values ascending within a cell, NaN where there is none."""
    name = F.array(*[F.lit(c) for c in columns])
    index = cells.withColumn("c", F.array_position(name, F.col("col_id")).cast("int") - 1).filter("c >= 0")
    by_cell = index.groupBy("row_id", "c").agg(F.array_sort(F.collect_list("value")).alias("v"))
    padded = by_cell.withColumn("v", F.slice(F.concat("v", F.array_repeat(F.lit(float("nan")), replicates)), 1, replicates))
    by_row = padded.groupBy("row_id").agg(F.map_from_entries(F.collect_list(F.struct("c", "v"))).alias("m"))
    gap = F.array_repeat(F.lit(float("nan")), replicates)
    values = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(len(columns) - 1)), lambda c: F.coalesce(F.element_at("m", c.cast("int")), gap)))
    return by_row.select("row_id", values.alias("values"))
