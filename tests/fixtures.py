"""The two literal matrices of the worked examples."""

# fixed values: worked examples, one measurement and three measurements per cell
SINGLE = {1: dict(a=[49], b=[38], c=[115], d=[82]), 2: dict(a=[67], b=[96], c=[124], d=[48]), 3: dict(a=[65], b=[67], c=[132], d=[95]), 4: dict(a=[81], b=[115], c=[133], d=[62])}
TRIPLE = {
    1: dict(a=[49, 55, 80], b=[38, 51, 81], c=[115, 101, 79], d=[82, 110, 50]),
    2: dict(a=[67, 54, 130], b=[96, 85, 82], c=[124, 92, 94], d=[48, 37, 32]),
    3: dict(a=[65, 49, 62], b=[67, 39, 28], c=[132, 119, 83], d=[95, 89, 64]),
    4: dict(a=[81, 83, 105], b=[115, 110, 87], c=[133, 108, 105], d=[62, 52, 51]),
}


def cells(spark, table):
    rows = [(str(i), c, k, float(v)) for i, own in table.items() for c, vs in own.items() for k, v in enumerate(vs, 1)]
    return spark.createDataFrame(rows, "row_id string, col_id string, rep int, value double")


def brute(table, pattern):
    """Hits per row by enumeration."""
    from itertools import product

    return {i: sum(all(x < y for x, y in zip(p, p[1:], strict=False)) for p in product(*[own[c] for c in pattern])) for i, own in table.items()}
