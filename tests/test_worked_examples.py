from __future__ import annotations

import random
from itertools import permutations

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankweave.functions import order as fo
from rankweave.operators import kernel, miner, support
from rankweave.operators.matrix import packed_rows, regularise, summarised
from rankweave.operators.miner import mine
from rankweave.operators.sequences import compress_runs, expand_runs, to_sequences
from rankweave.operators.support import Threshold
from tests.fixtures import SINGLE, TRIPLE, brute, cells


def test_single_valued_rows(spark):
    assert {r.row_id for r in support.crisp_rows(cells(spark, SINGLE), ["a", "b"]).collect()} == {"2", "3", "4"}
    moved = {**SINGLE, 3: {**SINGLE[3], "a": [69]}}
    assert "3" in {r.row_id for r in support.crisp_rows(cells(spark, moved), ["b", "a"]).collect()}


@pytest.mark.parametrize("pattern, row, hits", [("bc", "3", 9), ("ac", "2", 6), ("bc", "4", 5), ("cb", "4", 4), ("abd", "1", 8), ("ab", "1", 4), ("abc", "1", 9), ("bcd", "1", 7), ("abcd", "1", 6), ("dca", "2", 9)])
def test_row_supports(spark, pattern, row, hits):
    for counted in (support.support_naive, support.count_pattern):
        got = {r.row_id: int(r.hits) for r in counted(cells(spark, TRIPLE), list(pattern)).collect()}
        assert got[row] == hits
        assert got == {str(i): n for i, n in brute(TRIPLE, pattern).items()}


def test_sequence_and_runs(spark):
    c = cells(spark, TRIPLE)
    labels = {r.row_id: "".join(r.labels) for r in to_sequences(c).collect()}
    assert labels["1"] == "badbacabdcdc"
    runs = compress_runs(c).filter("row_id = '2'").orderBy("run").collect()
    assert [(r.col_id, r.w) for r in runs] == [("d", 3), ("a", 2), ("b", 2), ("c", 2), ("b", 1), ("c", 1), ("a", 1)]
    back = {r.row_id: "".join(r.labels) for r in expand_runs(compress_runs(c, "break")).collect()}
    assert back == labels


def test_counting_arrays_of_the_example(spark):
    row = spark.range(1).select(*[F.array(*[F.lit(x) for x in p]).alias(n) for n, p in dict(a=[3, 4, 5], b=[1, 6, 10], c=[2, 8, 11], d=[7, 9, 12]).items()])
    d = fo.seed_counts(F.col("d"))
    cd = fo.extend_counts(F.col("c"), d)
    bcd = fo.extend_counts(F.col("b"), cd)
    abcd = fo.extend_counts(F.col("a"), bcd)
    got = row.select(d.alias("of_d"), cd.alias("of_cd"), bcd.alias("of_bcd"), abcd.alias("of_abcd")).first()
    listed = {k: [(x.pos, int(x.cnt)) for x in got[f"of_{k}"]] for k in ("d", "cd", "bcd", "abcd")}
    assert listed == {"d": [(7, 3), (9, 2), (12, 1)], "cd": [(2, 6), (8, 3), (11, 1)], "bcd": [(1, 10), (6, 4), (10, 1)], "abcd": [(3, 12), (4, 8), (5, 4)]}


def test_head_and_tail_arrays(spark):
    got = support.head_tail_arrays(cells(spark, TRIPLE), list("abcd")).filter("row_id = '1'").select("h", "t", fo.ht_sum(F.col("h"), F.col("t")).alias("x"), fo.ht_sum_cumulative(F.col("h"), F.col("t")).alias("y")).first()
    assert (got.h, got.t, got.x, got.y) == ([5, 2, 2], [2, 1, 0, 2, 1, 0, 1, 0], 6, 6)
    assert fo.h_star(9, 8, 3) == [8, 1, 0] and fo.t_star(7, 8) == [0] + [1] * 7
    assert fo.interval_averages(got.t, [3, 3, 2]) == [1, 1, 1, 1, 1, 1, 0.5, 0.5]
    assert fo.push([5, 2, 2], 2, 0, 2) == [7, 2, 0]


def test_bounds_of_the_example(spark):
    h, t, c = F.lit(9), F.lit(7), F.lit(8)
    got = spark.range(1).select(fo.min_bound(h, t, F.lit(3), F.lit(3)), fo.ht_bound_integer(h, t, c), fo.ht_bound(h, t, c)).first()
    assert [float(x) for x in got] == [21, 8, 7.875]
    fo.register(spark)
    assert spark.sql("SELECT ht_bound(9, 7, 8) AS x").first().x == 7.875


def test_total_supports_and_ties(spark):
    c = cells(spark, TRIPLE)
    sums = {tuple(r.pattern): int(r.hits) for r in mine(c, Threshold.absolute("0.01")).patterns.collect()}
    expected = {"ab": 21, "ac": 31, "dc": 31, "bc": 29, "abc": 44, "dabc": 85, "abcd": 12}
    assert {k: sums[tuple(k)] for k in expected} == expected
    broken = {tuple(r.pattern): int(r.hits) for r in mine(c, Threshold.absolute("0.01"), ties="break", max_len=2).patterns.collect()}
    assert broken[("a", "c")] == 32


def _random_table(seed, rows=40, columns="abcde", r=3, ties=False):
    rng = random.Random(seed)
    value = (lambda: rng.randrange(8)) if ties else rng.random
    return {i: {c: [value() for _ in range(r)] for c in columns} for i in range(rows)}


@pytest.mark.parametrize("ties", [False, True])
def test_all_modes_agree_with_enumeration(spark, ties):
    table = _random_table(3 + ties, ties=ties)
    c = cells(spark, table).persist()
    share = "0.2"
    expected = {}
    for k in (2, 3, 4):
        for p in permutations("abcde", k):
            hits = sum(brute(table, p).values())
            if hits * 5 >= len(table) * 3**k:
                expected[p] = hits
    for bound, verify in [("none", "product"), ("min", "array"), ("ht_int", "tree"), ("ht", "runs"), ("ht", "naive"), ("ht", "product")]:
        got = mine(c, Threshold.share(share), bound=bound, verify=verify, max_len=4)
        assert {tuple(r.pattern): int(r.hits) for r in got.patterns.collect()} == expected, (bound, verify)


def test_bounds_are_ordered_and_safe(spark):
    c = cells(spark, _random_table(9, ties=True)).persist()
    kept = {}
    for bound in ("none", "min", "ht_int", "ht"):
        result = mine(c, Threshold.share("0.12"), bound=bound)
        kept[bound] = sum(r[2] for r in result.ledger_rows)
        frequent = sum(r[3] for r in result.ledger_rows)
    assert frequent <= kept["ht"] <= kept["ht_int"] <= kept["min"] <= kept["none"]


def test_orders_of_one_column_set_sum_to_rows(spark):
    table = _random_table(5, rows=20, columns="abc")
    result = mine(cells(spark, table), Threshold.absolute("0.000001"), max_len=3)
    assert sum(r.support for r in result.patterns.filter("len = 3").collect()) == pytest.approx(20)


def test_invariances(spark):
    table = _random_table(6, rows=20)
    base = {tuple(r.pattern): r.support for r in mine(cells(spark, table), Threshold.share("0.2"), max_len=3).patterns.collect()}
    bent = {i: {c: [v**3 * (i + 1) for v in vs] for c, vs in own.items()} for i, own in table.items()}
    turned = {i: {c: vs[::-1] for c, vs in own.items()} for i, own in table.items()}
    doubled = {i: {c: vs + vs for c, vs in own.items()} for i, own in table.items()}
    for other in (bent, turned, doubled):
        got = {tuple(r.pattern): r.support for r in mine(cells(spark, other).repartition(7), Threshold.share("0.2"), max_len=3).patterns.collect()}
        assert got.keys() == base.keys() and all(got[k] == pytest.approx(base[k]) for k in base)


def test_one_replicate_is_the_single_valued_model(spark):
    table = _random_table(7, r=1)
    result = mine(cells(spark, table), Threshold.share("0.2"))
    for r in result.patterns.collect():
        assert int(r.hits) == support.crisp_rows(cells(spark, table), r.pattern).count() if r.len == 2 else True
    crisp = mine(summarised(cells(spark, table), "avg"), Threshold.share("0.2"))
    assert crisp.patterns.count() == result.patterns.count()


def test_ragged_and_empty(spark):
    table = _random_table(8, rows=10)
    table[3]["b"] = table[3]["b"][:1]
    del table[4]["c"]
    c = cells(spark, table)
    assert mine(c, Threshold.share("0.1"), max_len=2).n_rows == 8
    rows = mine(c, Threshold.share("0.1"), ragged="row", max_len=3)
    expected = sum(brute(table, ("a", "b"))[i] / (3 * len(table[i]["b"])) for i in table)
    got = {tuple(r.pattern): r.support for r in rows.patterns.collect()}
    assert got[("a", "b")] == pytest.approx(expected)
    assert mine(c.limit(0), Threshold.share("0.1")).patterns.count() == 0
    with pytest.raises(ValueError):
        mine(c, Threshold.share("0.1"), bound="ht_int", ragged="row")


def test_wide_counts_are_exact(spark):
    """Counts beyond 53 bits: eleven columns in ascending order with sixteen replicates each."""
    table = {0: {c: [i * 100 + x for x in range(16)] for i, c in enumerate("abcdefghijkl")}}
    result = mine(cells(spark, table), Threshold.share("0.99"))
    longest = result.patterns.orderBy(F.col("len").desc()).first()
    assert longest.len == 12 and int(longest.hits) == 16**12


def test_packed_rows(spark):
    got = {r.row_id: r.values for r in packed_rows(regularise(cells(spark, TRIPLE)), list("abcd"), 3).collect()}
    assert got["1"] == [49, 55, 80, 38, 51, 81, 79, 101, 115, 50, 82, 110]


def test_parts_and_resumed_runs_give_the_same(spark, monkeypatch, tmp_path):
    c = cells(spark, _random_table(11)).persist()
    seen = lambda result: (sorted((tuple(r.pattern), int(r.hits)) for r in result.patterns.collect()), [row[:4] for row in result.ledger_rows])
    whole = seen(mine(c, Threshold.share("0.12")))
    folder = f"file://{tmp_path}/levels"
    mine(c, Threshold.share("0.12"), max_len=3, checkpoint=folder)
    monkeypatch.setattr(miner, "PART_CANDIDATES", 7)
    assert seen(mine(c, Threshold.share("0.12"))) == whole
    assert seen(mine(c, Threshold.share("0.12"), checkpoint=folder)) == whole  # goes on after level 3
    jobs = []
    monkeypatch.setattr(miner, "candidate_sums", lambda *a: jobs.append(a))
    assert seen(mine(c, Threshold.share("0.12"), checkpoint=folder)) == whole and not jobs  # nothing left to do


@pytest.mark.parametrize("ties", ["strict", "break"])
def test_runs_of_one_label_become_one_measurement(ties):
    """The merged measurements are those of the row's run-length sequence, for values with ties and without."""
    rng = np.random.default_rng(3)
    for values in (rng.random((20, 4, 3)), rng.integers(0, 8, (20, 4, 3)).astype(float)):
        values = np.sort(np.where(rng.random(values.shape) < 0.1, np.nan, values), axis=2)
        v, w = kernel.compressed(values, ties)
        for row in range(20):
            want = sorted((label, weight) for _, label, weight in kernel._merged(kernel._sequence(values[row], ties)))
            assert sorted((c, int(w[row, c, x])) for c, x in zip(*np.nonzero(~np.isnan(v[row])), strict=True)) == want
