"""Independent DuckDB statements of mining results: a dynamic program that extends patterns at their end.

It runs opposite to the counting arrays: a row's state is the pattern so far, its last measurement, and the number of
ascending combinations that end there.
"""

from __future__ import annotations

from fractions import Fraction


def levels(cells: str, r: int, share: str | None, max_len: int, least: str | None = None, ties: str = "strict") -> str:
    """CTEs c, n, f1..fk (row_id, cols, last, rep, cnt of frequent patterns) and s2..sk (cols, hits)."""
    rho = Fraction(share or least)
    need = "n.n" if share else "1"
    above = "b.value > a.last" if ties == "strict" else "(b.value > a.last OR (b.value = a.last AND b.col_id > a.cols[-1]))"
    parts = [f"c AS MATERIALIZED ({cells})", "n AS (SELECT count(DISTINCT row_id)::HUGEINT AS n FROM c)", "f1 AS (SELECT row_id, [col_id] AS cols, value AS last, rep, 1::HUGEINT AS cnt FROM c)"]
    for k in range(2, max_len + 1):
        parts += [
            f"l{k} AS MATERIALIZED (SELECT a.row_id, list_append(a.cols, b.col_id) AS cols, b.value AS last, b.rep, sum(a.cnt)::HUGEINT AS cnt FROM f{k - 1} a JOIN c b ON a.row_id = b.row_id AND {above} AND NOT list_contains(a.cols, b.col_id) GROUP BY 1, 2, 3, 4)",
            f"s{k} AS MATERIALIZED (SELECT cols, hits FROM (SELECT cols, sum(cnt)::HUGEINT AS hits FROM l{k} GROUP BY cols), n WHERE hits * {rho.denominator} >= {rho.numerator}::HUGEINT * {need} * {r**k}::HUGEINT)",
            f"f{k} AS MATERIALIZED (SELECT l{k}.* FROM l{k} WHERE cols IN (SELECT cols FROM s{k}))",
        ]
    return ", ".join(parts)


def patterns(cells: str, r: int, share: str | None, max_len: int, least: str | None = None, ties: str = "strict") -> str:
    body = " UNION ALL ".join(f"SELECT {k}::INT AS len, array_to_string(cols, '<') AS pattern, hits::BIGINT AS hits, round(hits::DOUBLE / {r**k}, 9) AS support FROM s{k}" for k in range(2, max_len + 1))
    return f"WITH {levels(cells, r, share, max_len, least, ties)} {body}"


def ledger(cells: str, r: int, share: str, max_len: int, with_bounds: str = "none min ht_int ht") -> str:
    """bound, level, generated, kept and frequent, with bounds from the hits of heads, tails and cores.

    ``max_len`` is the number of columns, or the last level that may have candidates.
    """
    rho = Fraction(share)
    parts = [levels(cells, r, share, max_len), "h1 AS MATERIALIZED (SELECT row_id, cols, sum(cnt)::DOUBLE AS h FROM f1 GROUP BY 1, 2)"]
    rows = [f"SELECT b AS bound, 2 AS level, (SELECT m * (m - 1) FROM (SELECT count(DISTINCT col_id) AS m FROM c)) AS generated, (SELECT m * (m - 1) FROM (SELECT count(DISTINCT col_id) AS m FROM c)) AS kept, (SELECT count(*) FROM s2) AS frequent FROM bounds"]
    for k in range(3, max_len + 1):
        limit = f"n.n::DOUBLE * {rho.numerator} / {rho.denominator} * {float(r**k)} * (1 - 1e-9)"
        parts += [
            f"h{k - 1} AS MATERIALIZED (SELECT row_id, cols, sum(cnt)::DOUBLE AS h FROM f{k - 1} GROUP BY 1, 2)",
            f"g{k} AS MATERIALIZED (SELECT list_append(a.cols, b.cols[{k - 1}]) AS cols, a.cols AS head, b.cols AS tail, a.cols[2:] AS core FROM s{k - 1} a JOIN s{k - 1} b ON a.cols[2:] = b.cols[1:{k - 2}] AND a.cols[1] <> b.cols[{k - 1}])",
            # one join at a time, each on the whole pattern and the row
            f"x{k} AS MATERIALIZED (SELECT g.cols, g.tail, g.core, h.row_id, h.h AS x FROM g{k} g JOIN h{k - 1} h ON h.cols = g.head)",
            f"y{k} AS MATERIALIZED (SELECT a.cols, a.core, a.row_id, x, h.h AS y FROM x{k} a JOIN h{k - 1} h ON h.cols = a.tail AND h.row_id = a.row_id)",
            f"z{k} AS MATERIALIZED (SELECT a.cols, x, y, h.h AS z FROM y{k} a JOIN h{k - 2} h ON h.cols = a.core AND h.row_id = a.row_id)",
            f"q{k} AS MATERIALIZED (SELECT cols, sum(least(x, y) * {r}) AS min_sum, sum(floor(x / z) * y + CASE WHEN x % z <= y % z THEN (x % z) * (floor(y / z) + 1) ELSE (y % z) * (floor(y / z) + 1) + (x % z - y % z) * floor(y / z) END) AS ht_int_sum, sum(x * y / z) AS ht_sum FROM z{k} GROUP BY 1)",
        ]
        kept = f"CASE WHEN b = 'none' THEN (SELECT count(*) FROM g{k}) ELSE (SELECT count(*) FROM q{k}, n WHERE CASE b WHEN 'min' THEN min_sum WHEN 'ht_int' THEN ht_int_sum ELSE ht_sum END >= {limit}) END"
        rows.append(f"SELECT b, {k}, (SELECT count(*) FROM g{k}), {kept}, (SELECT count(*) FROM s{k}) FROM bounds WHERE (SELECT count(*) FROM s{k - 1}) > 0")
    parts.append(f"bounds AS (SELECT unnest({with_bounds.split()}) AS b)")
    text = ", ".join(parts)
    return f"WITH {text} SELECT bound, level::INT AS level, generated::BIGINT AS generated, kept::BIGINT AS kept, frequent::BIGINT AS frequent FROM ({' UNION ALL '.join(rows)})"


def members(cells: str, r: int, share: str, max_len: int, t: float) -> str:
    """len, pattern, row_id, fs."""
    body = " UNION ALL ".join(
        f"SELECT {k}::INT AS len, array_to_string(cols, '<') AS pattern, row_id, fs FROM (SELECT cols, row_id, sum(cnt)::DOUBLE / {r**k} AS fs FROM f{k} GROUP BY cols, row_id) WHERE fs >= {t} - 1e-12"
        for k in range(2, max_len + 1)
    )
    return f"WITH {levels(cells, r, share, max_len)} {body}"


def by_row(cells: str, share: str, max_len: int) -> str:
    """Rows with counts of their own: fractional supports summed."""
    parts = [f"c AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY row_id, col_id) AS r FROM ({cells}))", "n AS (SELECT count(DISTINCT row_id) AS n FROM c)", "f1 AS (SELECT row_id, [col_id] AS cols, value AS last, rep, 1.0::DOUBLE / r AS cnt FROM c)"]
    for k in range(2, max_len + 1):
        parts += [
            f"l{k} AS MATERIALIZED (SELECT a.row_id, list_append(a.cols, b.col_id) AS cols, b.value AS last, b.rep, sum(a.cnt) / any_value(b.r) AS cnt FROM f{k - 1} a JOIN c b ON a.row_id = b.row_id AND b.value > a.last AND NOT list_contains(a.cols, b.col_id) GROUP BY 1, 2, 3, 4)",
            f"s{k} AS MATERIALIZED (SELECT cols, fs FROM (SELECT cols, sum(cnt) AS fs FROM l{k} GROUP BY cols), n WHERE round(fs, 9) >= round({share} * n.n, 9))",
            f"f{k} AS MATERIALIZED (SELECT l{k}.* FROM l{k} WHERE cols IN (SELECT cols FROM s{k}))",
        ]
    body = " UNION ALL ".join(f"SELECT {k}::INT AS len, array_to_string(cols, '<') AS pattern, round(fs, 6) AS support FROM s{k}" for k in range(2, max_len + 1))
    return f"WITH {', '.join(parts)} {body}"


def summarised(cells: str, summary) -> str:
    if isinstance(summary, tuple):
        return f"SELECT row_id, col_id, 1 AS rep, value FROM ({cells}) WHERE rep = {summary[1]}"
    return f"SELECT row_id, col_id, 1 AS rep, {'avg' if summary == 'avg' else 'median'}(value) AS value FROM ({cells}) GROUP BY row_id, col_id"
