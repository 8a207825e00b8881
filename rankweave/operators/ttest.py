"""Ordering by statistical tests: a column precedes another in a row if its values are significantly smaller."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankweave.functions.statistics import student_two_sided
from rankweave.sources.work import written


def significant_pairs(cells: DataFrame, alpha: float | None = None) -> DataFrame:
    """row_id, a, b, t, p for pairs with mean(a) < mean(b); with ``alpha``, only p below it.

    Pooled variance, two-sided. Zero pooled variance: p is 0 where the means differ. Cells of one value have no
    variance, which is an error.
    """
    stats = cells.groupBy("row_id", "col_id").agg(F.count("*").alias("n"), F.avg("value").alias("mean"), F.var_samp("value").alias("var"))
    stats = stats.withColumn("var", F.when(F.col("n") < 2, F.raise_error(F.lit("the t-test model needs two replicates per cell"))).otherwise(F.col("var")))
    a = stats.select("row_id", *[F.col(c).alias(f"{c}_a") for c in ("col_id", "n", "mean", "var")])
    b = stats.select("row_id", *[F.col(c).alias(f"{c}_b") for c in ("col_id", "n", "mean", "var")])
    pairs = a.join(b, "row_id").filter("mean_a < mean_b")
    freedom = F.col("n_a") + F.col("n_b") - 2
    pooled = ((F.col("n_a") - 1) * F.col("var_a") + (F.col("n_b") - 1) * F.col("var_b")) / freedom
    t = (F.col("mean_b") - F.col("mean_a")) / F.sqrt(pooled * (1 / F.col("n_a") + 1 / F.col("n_b")))
    judged = pairs.withColumn("t", F.when(pooled > 0, t)).withColumn("p", F.when(pooled > 0, student_two_sided(t, freedom)).otherwise(F.lit(0.0)))
    out = judged.select("row_id", F.col("col_id_a").alias("a"), F.col("col_id_b").alias("b"), "t", "p")
    return out.filter(F.col("p") < alpha) if alpha is not None else out


def anova_f(cells: DataFrame) -> DataFrame:
    """row_id, a, b, f: one-way analysis of variance of each pair of columns a < b, from between- and within-group squares."""
    stats = cells.groupBy("row_id", "col_id").agg(F.count("*").alias("n"), F.sum("value").alias("s"), F.avg("value").alias("mean"), F.var_samp("value").alias("var"))
    a = stats.select("row_id", *[F.col(c).alias(f"{c}_a") for c in ("col_id", "n", "s", "mean", "var")])
    b = stats.select("row_id", *[F.col(c).alias(f"{c}_b") for c in ("col_id", "n", "s", "mean", "var")])
    pairs = a.join(b, "row_id").filter("col_id_a < col_id_b")
    grand = (F.col("s_a") + F.col("s_b")) / (F.col("n_a") + F.col("n_b"))
    between = F.col("n_a") * F.pow(F.col("mean_a") - grand, F.lit(2)) + F.col("n_b") * F.pow(F.col("mean_b") - grand, F.lit(2))
    within = ((F.col("n_a") - 1) * F.col("var_a") + (F.col("n_b") - 1) * F.col("var_b")) / (F.col("n_a") + F.col("n_b") - 2)
    return pairs.select("row_id", F.col("col_id_a").alias("a"), F.col("col_id_b").alias("b"), (between / within).alias("f"))


def mine_ttest(cells: DataFrame, least_rows: int, alpha: float, max_len: int | None = None) -> DataFrame:
    """len, pattern (a<b<c), rows: patterns whose every neighbouring pair is significant in at least ``least_rows`` rows.

    The rows of a pattern are those its head and its tail share, so levels extend by a join on row and core. Every level is
    written before the next one reads it. Without ``max_len`` they go on to the last frequent one.
    """
    return mined_ttest(cells, least_rows, alpha, max_len).groupBy("len", "pattern").agg(F.count("*").alias("rows"))


def mined_ttest(cells: DataFrame, least_rows: int, alpha: float, max_len: int | None = None) -> DataFrame:
    """len, pattern (a<b<c), row_id of the same patterns and all their rows."""
    max_len = max_len or cells.select("col_id").distinct().count()
    level = written(significant_pairs(cells, alpha).select("row_id", F.array("a", "b").alias("pattern")))
    parts = []
    for k in range(2, max_len + 1):
        often = level.groupBy("pattern").agg(F.count("*").alias("rows")).filter(F.col("rows") >= least_rows).select("pattern")
        kept = written(level.join(often, "pattern", "left_semi"))
        parts.append(kept.select(F.lit(k).alias("len"), F.concat_ws("<", "pattern").alias("pattern"), "row_id"))
        if k == max_len or kept.isEmpty():
            break
        head = kept.select("row_id", F.col("pattern").alias("head"), F.slice("pattern", 2, k - 1).alias("core"))
        tail = kept.select("row_id", F.element_at("pattern", -1).alias("end"), F.slice("pattern", 1, k - 1).alias("core"))
        level = written(head.join(tail, ["row_id", "core"]).filter(~F.array_contains("head", F.col("end"))).select("row_id", F.concat("head", F.array("end")).alias("pattern")))
    return reduce(DataFrame.unionByName, parts)
