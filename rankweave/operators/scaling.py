"""Growing a replicated matrix by Gaussians fitted to its cells.

Draws depend on (seed, row, column, replicate) alone, through md5, so a rerun, another partitioning or another engine
gives the same values (but for the last bits of the fitted moments). A cell without variance repeats its mean.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankweave.functions.statistics import hash_pick, normal_draw


def cell_models(cells: DataFrame) -> DataFrame:
    return cells.groupBy("row_id", "col_id").agg(F.avg("value").alias("mean"), F.sqrt(F.coalesce(F.var_samp("value"), F.lit(0.0))).alias("sd"), F.max("rep").alias("r"))


def _key(seed: int, row: Column, col: Column, rep: Column) -> Column:
    return F.concat_ws("|", F.lit(str(seed)), row, col, rep.cast("string"))


def _drawn(models: DataFrame, seed: int) -> DataFrame:
    """``models``: row_id, col_id, rep, mean, sd."""
    value = F.col("mean") + F.col("sd") * normal_draw(_key(seed, F.col("row_id"), F.col("col_id"), F.col("rep")))
    return models.select("row_id", "col_id", "rep", value.alias("value"))


def scale_replicates(cells: DataFrame, replicates: int, seed: int) -> DataFrame:
    """Keeps the measurements and adds drawn ones up to ``replicates`` per cell."""
    new = cell_models(cells).filter(F.col("r") < replicates).select("row_id", "col_id", F.explode(F.sequence(F.col("r") + 1, F.lit(replicates))).alias("rep"), "mean", "sd")
    return cells.select("row_id", "col_id", "rep", "value").filter(F.col("rep") <= replicates).unionByName(_drawn(new, seed))


def _numbered(names: DataFrame, name: str) -> DataFrame:
    return names.distinct().select(F.col(name).alias("template"), (F.row_number().over(Window.orderBy(name)) - 1).cast("long").alias("at"))


def scale_columns(cells: DataFrame, columns: int, seed: int) -> DataFrame:
    """Adds columns x<number> up to ``columns`` in all, each drawn from the cells of an existing column picked by a hash.

    Every existing column stays, also where there are more than ``columns``.
    """
    known = _numbered(cells.select("col_id"), "col_id")
    m = known.count()
    if columns <= m:
        return cells.select("row_id", "col_id", "rep", "value")
    new = cells.sparkSession.range(m, columns).select(F.concat(F.lit("x"), F.lpad(F.col("id").cast("string"), 4, "0")).alias("name"))
    picked = new.withColumn("at", hash_pick(F.concat_ws("|", F.lit(str(seed)), F.lit("column"), "name"), F.lit(m))).join(F.broadcast(known), "at")
    models = cell_models(cells).join(F.broadcast(picked.select(F.col("template").alias("col_id"), "name")), "col_id")
    drawn = models.select("row_id", F.col("name").alias("col_id"), F.explode(F.sequence(F.lit(1), F.col("r"))).alias("rep"), "mean", "sd")
    return cells.select("row_id", "col_id", "rep", "value").unionByName(_drawn(drawn, seed))


def scale_rows(cells: DataFrame, rows: int, seed: int) -> DataFrame:
    """Adds rows y<number> up to ``rows`` in all, each drawn from the cells of an existing row picked by a hash.

    Every existing row stays, also where there are more than ``rows``.
    """
    ids = cells.select("row_id")
    known = _numbered(ids, "row_id")
    n = known.count()
    if rows <= n:
        return cells.select("row_id", "col_id", "rep", "value")
    new = cells.sparkSession.range(n, rows).select(F.concat(F.lit("y"), F.lpad(F.col("id").cast("string"), 9, "0")).alias("name"))
    picked = new.withColumn("at", hash_pick(F.concat_ws("|", F.lit(str(seed)), F.lit("row"), "name"), F.lit(n))).join(known, "at").select(F.col("template").alias("row_id"), "name")
    models = picked.join(cell_models(cells), "row_id")
    drawn = models.select(F.col("name").alias("row_id"), "col_id", F.explode(F.sequence(F.lit(1), F.col("r"))).alias("rep"), "mean", "sd")
    return cells.select("row_id", "col_id", "rep", "value").unionByName(_drawn(drawn, seed))


def scale_matrix(cells: DataFrame, rows: int, columns: int, replicates: int, seed: int = 1) -> DataFrame:
    """Replicates first, then columns, then rows, as the larger draws then follow the fitted cells.

    ``rows`` and ``columns`` are lower bounds: all of the base stays.
    """
    return scale_rows(scale_columns(scale_replicates(cells, replicates, seed), columns, seed), rows, seed)
