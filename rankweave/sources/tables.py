"""Reading and writing matrices and the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankweave.operators.matrix import CELLS

FORMATS = ("parquet", "csv", "json", "orc")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_matrix(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Long cells in any of the formats, with the fixed schema; null and NaN measurements are dropped."""
    if fmt not in FORMATS:
        raise ValueError(f"fmt must be one of {FORMATS}")
    reader = spark.read.schema(CELLS)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.format(fmt).load(path).filter(F.col("value").isNotNull() & ~F.isnan("value"))


def write_matrix(cells: DataFrame, path: str, fmt: str = "parquet") -> None:
    writer = cells.select("row_id", "col_id", "rep", "value").write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def save_matrix(cells: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """Cells as a table bucketed and sorted by row, so that joins and aggregations on the row need no shuffle."""
    writer = cells.select("row_id", "col_id", "rep", "value").write.mode("overwrite").bucketBy(buckets, "row_id").sortBy("row_id")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def from_wide(wide: DataFrame, row: str, columns: dict[str, tuple[str, int]]) -> DataFrame:
    """Cells of a wide table; ``columns`` maps each of its columns to (col_id, replicate)."""
    long = wide.unpivot([row], list(columns), "name", "value")
    named = F.create_map(*[x for n, (c, r) in columns.items() for x in (F.lit(n), F.struct(F.lit(c).alias("col_id"), F.lit(r).alias("rep")))])
    at = F.element_at(named, F.col("name"))
    return long.select(F.col(row).cast("string").alias("row_id"), at["col_id"].alias("col_id"), at["rep"].alias("rep"), F.col("value").cast("double").alias("value")).filter("value IS NOT NULL")


def to_wide(cells: DataFrame, names: list[str]) -> DataFrame:
    """One row per row_id, one column per (col_id, replicate) named like a_1; the names are metadata and given."""
    return cells.groupBy("row_id").pivot("label", names).agg(F.first("value")) if "label" in cells.columns else cells.withColumn("label", F.concat_ws("_", "col_id", "rep")).groupBy("row_id").pivot("label", names).agg(F.first("value"))


def write_patterns(patterns: DataFrame, path: str) -> None:
    """Mined patterns, one folder per length."""
    patterns.write.mode("overwrite").partitionBy("len").parquet(path)
