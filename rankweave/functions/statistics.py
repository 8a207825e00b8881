"""Closed forms of the tests as column expressions: Student's t, Fisher's upper tail, log factorials, seeded normals."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def log_factorial(n: Column) -> Column:
    """ln n!: exact up to 20, else Stirling's series (error below 1e-12)."""
    x = F.greatest(n.cast("double"), F.lit(1.0))
    series = (x + 0.5) * F.log(x) - x + 0.5 * math.log(2 * math.pi) + 1 / (12 * x) - 1 / (360 * x * x * x) + 1 / (1260 * F.pow(x, F.lit(5)))
    return F.when(n <= 20, F.log(F.factorial(F.least(n, F.lit(20)).cast("int")).cast("double"))).otherwise(series)


def _log_choose(n: Column, k: Column) -> Column:
    return log_factorial(n) - log_factorial(k) - log_factorial(n - k)


def fisher_upper(total: Column, marked: Column, drawn: Column, observed: Column) -> Column:
    """P(at least ``observed`` marked among ``drawn`` of ``total``).

    Terms are summed within twelve standard deviations and 60 of the mode, or of ``observed`` where that is above it: the
    others together are below 1e-30 of the sum, and there may be as many as rows or pairs.
    """
    low, high = F.greatest(observed, marked + drawn - total, F.lit(0)).cast("long"), F.least(marked, drawn).cast("long")
    share = marked / F.greatest(total, F.lit(1)).cast("double")
    mode = F.floor((drawn + 1) * ((marked + 1) / (total + 2).cast("double"))).cast("long")
    spread = F.sqrt(F.greatest(drawn * share * (1 - share) * (total - drawn) / F.greatest(total - 1, F.lit(1)), F.lit(0.0)))
    reach = F.ceil(12 * spread).cast("long") + 60
    least = F.greatest(low, F.least(mode - reach, high))
    most = F.least(high, F.greatest(low, mode) + reach)
    tails = F.transform(F.sequence(least, F.greatest(most, least)), lambda x: F.exp(_log_choose(marked, x) + _log_choose(total - marked, drawn - x) - _log_choose(total, drawn)))
    return F.when(low > high, F.lit(0.0)).otherwise(F.least(F.aggregate(tails, F.lit(0.0), lambda s, x: s + x), F.lit(1.0)))


def fisher_sql(total: str, marked: str, drawn: str, observed: str) -> str:
    lc = lambda n, k: f"(lgamma({n} + 1) - lgamma({k} + 1) - lgamma({n} - {k} + 1))"
    low, high = f"greatest({observed}, {marked} + {drawn} - {total}, 0)", f"least({marked}, {drawn})"
    term = f"exp({lc(f'({marked})', 'x')} + {lc(f'({total} - {marked})', f'({drawn} - x)')} - {lc(f'({total})', f'({drawn})')})"
    return f"CASE WHEN {low} > {high} THEN 0.0 ELSE least(list_sum(list_transform(range(({low})::BIGINT, ({high} + 1)::BIGINT), lambda x: {term})), 1.0) END"


def student_two_sided(t: Column, freedom: Column) -> Column:
    """Two-sided p of Student's t for a whole number of degrees of freedom, by the finite trigonometric sum."""
    angle = F.atan(F.abs(t) / F.sqrt(freedom))
    c2 = F.pow(F.cos(angle), F.lit(2))
    odd = freedom % 2 == 1
    first = F.when(odd, F.when(freedom > 1, F.cos(angle)).otherwise(F.lit(0.0))).otherwise(F.lit(1.0))
    steps = F.sequence(F.when(odd, 3).otherwise(2), F.greatest(freedom.cast("int"), F.when(odd, 3).otherwise(2)), F.lit(2))
    zero = F.struct(first.alias("term"), first.alias("sum"))

    def step(s: Column, j: Column) -> Column:
        term = F.when(j <= freedom - 2, s["term"] * c2 * (j - 1) / j).otherwise(F.lit(0.0))
        return F.struct(term.alias("term"), (s["sum"] + term).alias("sum"))

    total = F.aggregate(steps, zero, step, lambda s: s["sum"])
    return F.when(odd, 1 - 2 / math.pi * (angle + F.sin(angle) * total)).otherwise(1 - F.sin(angle) * total)


def student_sql(t: str, freedom: int) -> str:
    """The same sum written out for one number of degrees of freedom."""
    angle = f"atan(abs({t}) / sqrt({freedom}))"
    terms, term = [], None
    for j in range(1 if freedom % 2 else 0, freedom - 1, 2):
        term = (f"cos({angle})" if freedom % 2 else "1.0") if term is None else f"{term} * pow(cos({angle}), 2) * {j - 1} / {j}.0"
        terms.append(term)
    total = " + ".join(terms) or "0.0"
    return f"1 - 2 / pi() * ({angle} + sin({angle}) * ({total}))" if freedom % 2 else f"1 - sin({angle}) * ({total})"


def normal_draw(key: Column) -> Column:
    """A standard normal from the md5 of ``key``: two uniforms from its first and second 32 bits."""
    name = F.md5(key.cast("binary"))
    part = lambda at: (F.conv(F.substring(name, at, 8), 16, 10).cast("double") + 0.5) / 4294967296.0
    return F.sqrt(-2 * F.log(part(1))) * F.cos(2 * math.pi * part(9))


def normal_sql(key: str) -> str:
    part = lambda at: f"((('0x' || substr(md5({key}), {at}, 8))::UBIGINT)::DOUBLE + 0.5) / 4294967296.0"
    return f"sqrt(-2 * ln({part(1)})) * cos(2 * pi() * {part(9)})"


def hash_pick(key: Column, n: Column) -> Column:
    """A number below ``n`` from the md5 of ``key``."""
    return F.pmod(F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("long"), n)


def hash_pick_sql(key: str, n: str) -> str:
    return f"(('0x' || substr(md5({key}), 1, 8))::UBIGINT)::BIGINT % {n}"
