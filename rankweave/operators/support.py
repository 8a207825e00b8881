"""Support of order patterns as DataFrame plans: brute force, counting arrays, head and tail arrays."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankweave.functions.order import extend_counts, hits_of, seed_counts
from rankweave.operators.sequences import to_positions


class Threshold:
    """A support threshold, absolute or as a share of the rows; compared exactly."""

    def __init__(self, value: Fraction, relative: bool):
        self.value, self.relative = value, relative

    @staticmethod
    def absolute(x) -> Threshold:
        return Threshold(Fraction(str(x)), False)

    @staticmethod
    def share(x) -> Threshold:
        return Threshold(Fraction(str(x)), True)

    def of_rows(self, n_rows: int) -> Fraction:
        return self.value * n_rows if self.relative else self.value

    def reached(self, hits: int, combos: int, n_rows: int) -> bool:
        return Fraction(int(hits), int(combos)) >= self.of_rows(n_rows)


def crisp_rows(cells: DataFrame, pattern: list[str]) -> DataFrame:
    """Rows whose (single) values ascend along the pattern."""
    wide = cells.filter(F.col("col_id").isin(pattern)).groupBy("row_id").pivot("col_id", list(pattern)).agg(F.first("value"))
    ascending = reduce(lambda x, y: x & y, [F.col(f"`{a}`") < F.col(f"`{b}`") for a, b in zip(pattern, pattern[1:], strict=False)])
    return wide.filter(ascending).select("row_id")


def support_naive(cells: DataFrame, pattern: list[str]) -> DataFrame:
    """row_id, hits, combos by joining all combinations of replicates: an equi-join on the row with ascending values."""
    parts = [cells.filter(F.col("col_id") == c).select("row_id", F.col("value").alias(f"v{i}")) for i, c in enumerate(pattern)]
    joined = parts[0]
    for i, part in enumerate(parts[1:], 1):
        joined = joined.join(part, "row_id").filter(F.col(f"v{i - 1}") < F.col(f"v{i}"))
    hits = joined.groupBy("row_id").agg(F.count("*").alias("hits"))
    counted = cells.filter(F.col("col_id").isin(pattern)).groupBy("row_id", "col_id").agg(F.count("*").alias("r"))
    combos = counted.groupBy("row_id").agg(F.when(F.count("*") == len(pattern), F.expr("aggregate(collect_list(r), 1L, (s, x) -> s * x)")).otherwise(F.lit(0)).cast("long").alias("combos"))
    return combos.join(hits, "row_id", "left").select("row_id", F.coalesce("hits", F.lit(0)).alias("hits"), "combos")


def count_pattern(cells: DataFrame, pattern: list[str], ties: str = "strict") -> DataFrame:
    """row_id, hits, combos through counting arrays, label by label from the last."""
    places = to_positions(cells.filter(F.col("col_id").isin(pattern)), ties)
    held = places.groupBy("row_id").agg(F.map_from_entries(F.collect_list(F.struct("col_id", "pos"))).alias("m"))
    at = lambda c: F.coalesce(F.element_at("m", F.lit(c)), F.array().cast("array<int>"))
    counts = reduce(lambda tail, c: extend_counts(at(c), tail), reversed(pattern[:-1]), seed_counts(at(pattern[-1])))
    combos = reduce(lambda x, y: x * y, [F.size(at(c)).cast("decimal(38,0)") for c in pattern])
    return held.select("row_id", hits_of(counts).cast("decimal(38,0)").alias("hits"), combos.cast("decimal(38,0)").alias("combos"))


# ---- state of one level: row_id, pattern (array of names), counts (counting array) ------------------------------------


def seed_state(places: DataFrame) -> DataFrame:
    return places.select("row_id", F.array("col_id").alias("pattern"), seed_counts(F.col("pos")).alias("counts"))


def extend_state(places: DataFrame, state: DataFrame, candidates: DataFrame) -> DataFrame:
    """State of the candidates (column ``pattern``) from that of their tails; rows without a match leave the state.

    The candidate table travels to the state's partitions while Spark finds it small enough to broadcast; state and
    positions are joined on the row.
    """
    wanted = candidates.select(F.col("pattern").alias("candidate"), F.slice("pattern", 2, F.size("pattern") - 1).alias("tail"), F.element_at("pattern", 1).alias("first"))
    tails = state.select("row_id", F.col("pattern").alias("tail"), "counts").join(wanted, "tail")
    firsts = places.select("row_id", F.col("col_id").alias("first"), "pos")
    counted = tails.join(firsts, ["row_id", "first"]).select("row_id", F.col("candidate").alias("pattern"), extend_counts(F.col("pos"), F.col("counts")).alias("counts"))
    return counted.filter(hits_of(F.col("counts")) > 0)


def total_support(state: DataFrame) -> DataFrame:
    """pattern, hits summed over rows, and rows touched."""
    return state.groupBy("pattern").agg(F.sum(hits_of(F.col("counts"))).cast("decimal(38,0)").alias("hits"), F.count("*").alias("rows_touched"))


# ---- head and tail arrays ---------------------------------------------------------------------------------------


def head_tail_arrays(cells: DataFrame, pattern: list[str]) -> DataFrame:
    """row_id, head array H and tail array T (patterns of three labels or more).

    H: for each occurrence of the first label, the core matches after it. T: for each core match, in the order of
    its positions, the last label's occurrences after it. Core matches are enumerated: for small inputs.
    """
    places = to_positions(cells.filter(F.col("col_id").isin(pattern)))
    one = lambda c, name: places.filter(F.col("col_id") == c).select("row_id", F.explode("pos").alias(name))
    core = pattern[1:-1]
    match = one(core[0], "c0")
    for i, c in enumerate(core[1:], 1):
        match = match.join(one(c, f"c{i}"), "row_id").filter(F.col(f"c{i - 1}") < F.col(f"c{i}"))
    names = [f"c{i}" for i in range(len(core))]
    match = match.select("row_id", F.array(*names).alias("at"))
    last = places.filter(F.col("col_id") == pattern[-1]).select("row_id", F.col("pos").alias("last"))
    first = places.filter(F.col("col_id") == pattern[0]).select("row_id", F.col("pos").alias("first"))
    held = match.groupBy("row_id").agg(F.array_sort(F.collect_list("at")).alias("matches"))
    rows = first.join(last, "row_id").join(held, "row_id", "left").withColumn("matches", F.coalesce("matches", F.array().cast("array<array<int>>")))
    h = F.transform("first", lambda p: F.size(F.filter("matches", lambda m: F.element_at(m, 1) > p)).cast("bigint"))
    t = F.transform("matches", lambda m: F.size(F.filter("last", lambda q: q > F.element_at(m, -1))).cast("bigint"))
    return rows.select("row_id", h.alias("h"), t.alias("t"))
