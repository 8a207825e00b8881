"""Candidate patterns from frequent ones."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def ordered_pairs(columns: DataFrame) -> DataFrame:
    """All patterns of two different columns. ``columns``: col_id (few rows)."""
    a, b = columns.select(F.col("col_id").alias("x")), columns.select(F.col("col_id").alias("y"))
    return a.join(b, F.col("x") != F.col("y")).select(F.array("x", "y").alias("pattern"))


def generate(frequent: DataFrame, full_check: bool = False) -> DataFrame:
    """Patterns one longer whose head and tail are both frequent: an equi-join on their shared core.

    With ``full_check``, every pattern left by deleting one inner column must be frequent too.
    """
    k = F.size("pattern")
    head = frequent.select(F.col("pattern").alias("head"), F.slice("pattern", 2, k - 1).alias("core"))
    tail = frequent.select(F.col("pattern").alias("tail"), F.slice("pattern", 1, k - 1).alias("core"))
    joined = head.join(tail, "core").filter(F.element_at("head", 1) != F.element_at("tail", -1))
    found = joined.select(F.concat(F.slice("head", 1, 1), F.col("tail")).alias("pattern"), "head", "tail", "core")
    if not full_check:
        return found
    deletions = found.select("pattern", F.explode(F.sequence(F.lit(2), F.size("pattern") - 1)).alias("i")).select(
        "pattern", F.expr("filter(pattern, (x, j) -> j <> i - 1)").alias("part")
    )
    held = deletions.join(frequent.select(F.col("pattern").alias("part")), "part", "left_semi").groupBy("pattern").agg(F.count("*").alias("n"))
    return found.join(held.filter(F.col("n") == F.size("pattern") - 2).select("pattern"), "pattern", "left_semi")


def joined_patterns(frequent: list[tuple[int, ...]]) -> Iterator[tuple[tuple[int, ...], int, int]]:
    """The same join on a level held by the driver: candidates in order, one by one, with the places of head and tail."""
    by_core: dict[tuple[int, ...], list[int]] = {}
    for i, p in enumerate(frequent):
        by_core.setdefault(p[:-1], []).append(i)
    for h, p in enumerate(frequent):
        for t in by_core.get(p[1:], []):
            if frequent[t][-1] != p[0]:
                yield (p[0], *frequent[t]), h, t


def passes_full_check(pattern: tuple[int, ...], frequent: set[tuple[int, ...]]) -> bool:
    return all(pattern[:i] + pattern[i + 1 :] in frequent for i in range(1, len(pattern) - 1))


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns that no pattern one longer extends by a column anywhere."""
    shorter = patterns.select(F.explode(F.transform(F.sequence(F.lit(0), F.size("pattern") - 1), lambda i: F.filter("pattern", lambda x, j: j != i))).alias("pattern")).distinct()
    return patterns.join(shorter, "pattern", "left_anti")


def top_patterns(patterns: DataFrame, k: int) -> DataFrame:
    """The k longest patterns, by support within a length."""
    return patterns.orderBy(F.col("len").desc(), F.col("support").desc(), F.col("pattern")).limit(k)


class Trie:
    """Prefix tree of patterns on the driver; leaves hold the pattern's place."""

    def __init__(self, patterns: list[tuple[int, ...]]):
        self.root: dict = {}
        for i, p in enumerate(patterns):
            node = reduce(lambda n, c: n.setdefault(c, {}), p, self.root)
            node[None] = i
