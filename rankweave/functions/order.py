"""Column expressions and SQL functions of the method: counting arrays, head and tail arrays, and support bounds."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

COUNTS = "array<struct<pos:int,cnt:decimal(38,0)>>"


def seed_counts(positions: Column) -> Column:
    """Counting array of a single label: at each position, the occurrences from there on."""
    n = F.size(positions)
    return F.transform(positions, lambda p, i: F.struct(p.cast("int").alias("pos"), (n - i).cast("decimal(38,0)").alias("cnt"))).cast(COUNTS)


def extend_counts(first: Column, tail: Column, weights: Column | None = None) -> Column:
    """Counting array of a label put before a pattern whose array is ``tail`` (both ascending).

    At every position, from the last to the first, the matches that begin there are those of the tail after it,
    found as the tail's entry with the least later position; the array keeps running totals. With ``weights``, a
    position stands for that many occurrences of the label.
    """
    pairs = F.reverse(F.arrays_zip(first.alias("p"), (weights if weights is not None else F.transform(first, lambda x: F.lit(1))).alias("w")))
    zero = F.lit(0).cast("decimal(38,0)")

    def step(done: Column, x: Column) -> Column:
        later = F.get(F.filter(tail, lambda e: e["pos"] > x["p"]), 0)["cnt"]
        total = (F.coalesce(F.get(done, 0)["cnt"], zero) + F.coalesce(later, zero) * x["w"]).cast("decimal(38,0)")
        return F.concat(F.array(F.struct(x["p"].cast("int").alias("pos"), total.alias("cnt"))), done)

    return F.aggregate(pairs, F.array().cast(COUNTS), step)


def hits_of(counts: Column) -> Column:
    return F.coalesce(F.get(counts, 0)["cnt"], F.lit(0).cast("decimal(38,0)"))


def ht_sum(head: Column, tail: Column) -> Column:
    """Matches from head and tail arrays: each head entry takes the last so many tail entries."""
    total = lambda a: F.aggregate(a, F.lit(0).cast("bigint"), lambda s, x: s + x)
    last = lambda h: F.when(h > 0, total(F.slice(tail, F.size(tail) - h.cast("int") + 1, h.cast("int")))).otherwise(F.lit(0).cast("bigint"))
    return total(F.transform(head, last))


def suffix_sums(tail: Column) -> Column:
    """Entry i: sum of the last i + 1 entries."""
    step = lambda done, x: F.concat(done, F.array(F.coalesce(F.element_at(done, -1), F.lit(0).cast("bigint")) + x))
    return F.aggregate(F.reverse(tail), F.array().cast("array<bigint>"), lambda done, x: F.when(F.size(done) == 0, F.array(x.cast("bigint"))).otherwise(step(done, x)))


def ht_sum_cumulative(head: Column, tail: Column) -> Column:
    """The same through one lookup per head entry."""
    sums = suffix_sums(tail)
    return F.aggregate(head, F.lit(0).cast("bigint"), lambda s, h: s + F.when(h > 0, F.get(sums, h.cast("int") - 1)).otherwise(F.lit(0).cast("bigint")))


# ---- bounds on a row's matches, in matches (divide by the pattern's combinations for a support) --------------------


def min_bound(head: Column, tail: Column, r_first: Column, r_last: Column) -> Column:
    return F.least(head * r_last, tail * r_first)


def ht_bound_integer(head: Column, tail: Column, core: Column) -> Column:
    """Bound by the extremal integer arrays: as many full head entries and full tail entries as the sums allow."""
    h1, h2 = (F.floor(head / core), F.pmod(head, core))
    t1, t2 = (F.floor(tail / core), F.pmod(tail, core))
    cross = F.when(h2 <= t2, h2 * (t1 + 1)).otherwise(t2 * (t1 + 1) + (h2 - t2) * t1)
    return F.when(core > 0, h1 * tail + cross).otherwise(F.lit(0))


def ht_bound(head: Column, tail: Column, core: Column) -> Column:
    """The tighter bound: head and tail sums in inverse order cannot exceed their product over the core's matches."""
    return F.when(core > 0, head.cast("double") * tail / core).otherwise(F.lit(0.0))


# ---- teaching helpers on plain lists -----------------------------------------------------------------------------


def h_star(total: int, ceiling: int, length: int) -> list[int]:
    """The head array most concentrated to the front: full entries, then the rest, then zeros."""
    full, rest = divmod(total, ceiling) if ceiling else (0, 0)
    return ([ceiling] * full + ([rest] if rest else []) + [0] * length)[:length]


def t_star(total: int, length: int) -> list[int]:
    """The tail array most even, larger entries last."""
    base, more = divmod(total, length) if length else (0, 0)
    return [base] * (length - more) + [base + 1] * more


def interval_averages(tail: list[float], groups: list[int]) -> list[float]:
    """Each interval of the tail array replaced by its mean."""
    out, at = [], 0
    for size in groups:
        part = tail[at : at + size]
        out += [sum(part) / size] * size if size else []
        at += size
    return out


def push(values: list[float], source: int, target: int, amount: float) -> list[float]:
    """Moves ``amount`` from one entry to another."""
    out = list(values)
    out[source] -= amount
    out[target] += amount
    return out


# ---- SQL surface ---------------------------------------------------------------------------------------------------


def register(spark: SparkSession) -> None:
    """Temporary SQL functions for the bounds and a table function that counts matches."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION min_bound(h DOUBLE, t DOUBLE, r_first DOUBLE, r_last DOUBLE) RETURNS DOUBLE RETURN least(h * r_last, t * r_first)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ht_bound(h DOUBLE, t DOUBLE, c DOUBLE) RETURNS DOUBLE RETURN if(c > 0, h * t / c, 0D)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION order_support(hits DOUBLE, combos DOUBLE) RETURNS DOUBLE RETURN hits / combos")
    spark.udtf.register("pattern_hits", F.udtf(PatternHits, returnType="hits bigint, combos bigint"))


class PatternHits:
    """Table function: matches and combinations of one row. ``positions``: for each label of the pattern, its positions."""

    def eval(self, positions: list) -> Iterator[tuple[int, int]]:
        counts, combos = None, 1
        for own in reversed(positions):
            combos *= len(own)
            if counts is None:
                counts = [(p, 1) for p in sorted(own)]
            else:
                counts = [(p, sum(n for q, n in counts if q > p)) for p in sorted(own)]
        yield sum(n for _, n in counts or []), combos
