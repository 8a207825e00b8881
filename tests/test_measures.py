from __future__ import annotations

import math
import random

import pytest
from pyspark.sql import functions as F

from rankweave.functions.statistics import fisher_upper, log_factorial, student_two_sided
from rankweave.operators import scaling, ttest, validation
from rankweave.operators.generate import generate, maximal
from rankweave.operators.support import Threshold
from rankweave.plans import workloads
from rankweave.sources.tables import from_wide, read_matrix, save_matrix, to_wide, write_matrix
from tests.fixtures import TRIPLE, cells


def test_closed_forms(spark):
    got = spark.createDataFrame([(10, 4, 5, 3), (200, 60, 50, 25), (20, 20, 5, 5)], "n long, k long, g long, o long").select(fisher_upper(*[F.col(c) for c in "nkgo"]).alias("p"), log_factorial(F.col("n")).alias("l"), "n", "k", "g", "o").collect()
    for r in got:
        p = sum(math.comb(r.k, x) * math.comb(r.n - r.k, r.g - x) for x in range(r.o, min(r.k, r.g) + 1) if r.g - x <= r.n - r.k) / math.comb(r.n, r.g)
        assert r.p == pytest.approx(p, abs=1e-9) and r.l == pytest.approx(math.lgamma(r.n + 1), abs=1e-9)
    t = spark.createDataFrame([(2.0, 1), (2.0, 2), (2.0, 4), (1.5, 7)], "t double, v int").select(student_two_sided(F.col("t"), F.col("v")).alias("p")).collect()
    assert [r.p for r in t] == pytest.approx([_student(x, v) for x, v in [(2.0, 1), (2.0, 2), (2.0, 4), (1.5, 7)]], abs=1e-7)


def _student(t, v, steps=20_000):
    """Two-sided p by Simpson's rule over the density."""
    scale = math.exp(math.lgamma((v + 1) / 2) - math.lgamma(v / 2)) / math.sqrt(v * math.pi)
    h = t / steps
    inner = sum((1 if i in (0, steps) else 4 if i % 2 else 2) * (1 + (i * h) ** 2 / v) ** (-(v + 1) / 2) for i in range(steps + 1)) * h / 3 * scale
    return 1 - 2 * inner


def test_f_equals_t_squared(spark):
    c = cells(spark, TRIPLE)
    t = {(r.row_id, *sorted((r.a, r.b))): r.t**2 for r in ttest.significant_pairs(c).collect()}
    f = {(r.row_id, r.a, r.b): r.f for r in ttest.anova_f(c).collect()}
    assert t and all(f[k] == pytest.approx(v) for k, v in t.items())


def test_relevance(spark):
    edges = spark.createDataFrame([("1", "2", 1), ("2", "3", 1), ("5", "6", 1)], "u string, v string, weight long")
    rows = spark.createDataFrame([(str(i),) for i in range(1, 9)], "row_id string")
    members = spark.createDataFrame([("p", "1"), ("p", "2"), ("p", "3"), ("q", "7")], "pattern string, row_id string")
    odds = {r.pattern: r.odds for r in validation.odds_ratios(members, edges, rows).collect()}
    assert odds["p"] == pytest.approx((2 / 3) / (3 / 28)) and odds["q"] is None
    cats = spark.createDataFrame([(str(i), "x" if i < 4 else "y") for i in range(1, 9)], "row_id string, category string")
    got = {(r.pattern, r.category): r for r in validation.category_enrichment(members, cats, rows).collect()}
    assert got["p", "x"].p == pytest.approx(1 / 56) and got["p", "x"].q >= got["p", "x"].p
    assert validation.sampled(members, 2).groupBy("pattern").count().collect()[0]["count"] == 2


def test_generate_and_maximal(spark):
    two = spark.createDataFrame([(["a", "b"],), (["b", "c"],), (["b", "a"],), (["a", "c"],)], "pattern array<string>")
    assert {"".join(r.pattern) for r in generate(two).collect()} == {"abc", "bac"}
    three = spark.createDataFrame([(["a", "b", "c"],), (["b", "c", "d"],)], "pattern array<string>")
    assert generate(three, True).count() == 0 and generate(three).count() == 1
    assert {"".join(r.pattern) for r in maximal(two.union(three)).collect()} == {"ba", "abc", "bcd"}


def test_scaling_is_deterministic_and_fits(spark):
    rng = random.Random(1)
    table = {i: {c: [rng.gauss(10 * k, 1 + k) for _ in range(4)] for k, c in enumerate("abc")} for i in range(5)}
    c = cells(spark, table)
    one = scaling.scale_matrix(c, 40, 6, 8, 3)
    two = scaling.scale_matrix(c.repartition(5), 40, 6, 8, 3)
    near = lambda df: df.withColumn("value", F.round("value", 6))  # noqa: E731  sums of doubles may differ in the last bit
    assert one.count() == 40 * 6 * 8 and near(one).exceptAll(near(two)).count() == 0
    many = scaling.scale_replicates(c, 3000, 5).filter("row_id = '0' and col_id = 'c'").agg(F.avg("value").alias("m"), F.stddev_samp("value").alias("s")).first()
    own = table[0]["c"]
    mean = sum(own) / 4
    sd = math.sqrt(sum((x - mean) ** 2 for x in own) / 3)
    assert many.m == pytest.approx(mean, abs=0.2) and many.s == pytest.approx(sd, rel=0.06)


def test_scaling_keeps_the_whole_base(spark):
    c = cells(spark, TRIPLE)
    for rows, columns in ((2, 2), (4, 4), (2, 6), (6, 2)):
        grown = scaling.scale_matrix(c, rows, columns, 3, 1)
        assert c.exceptAll(grown).count() == 0 and grown.count() == max(4, rows) * max(4, columns) * 3


def test_models_reach_the_longest_patterns(spark):
    c = cells(spark, {i: {name: [10.0 * k + x + i / 8 for x in (0, 1, 2)] for k, name in enumerate("abcde")} for i in range(4)})
    members = workloads.model_members(c, Threshold.share("0.5"), inclusion=(0.7,))
    found = {(r.model, r.len): r.n for r in members.groupBy("model", "len").agg(F.countDistinct("pattern").alias("n")).collect()}
    assert found == {(m, k): math.comb(5, k) for m in [name for name, _ in workloads.CRISP] + ["fractional-0.7"] for k in range(2, 6)}
    assert {r.len: r.n for r in ttest.mine_ttest(c, 3, 0.05).groupBy("len").agg(F.count("*").alias("n")).collect()} == {k: math.comb(5, k) for k in range(2, 6)}


@pytest.mark.parametrize("fmt", ["parquet", "csv", "json", "orc"])
def test_formats(spark, tmp_path, fmt):
    c = cells(spark, TRIPLE)
    write_matrix(c, str(tmp_path / "m"), fmt)
    assert read_matrix(spark, str(tmp_path / "m"), fmt).exceptAll(c).count() == 0


def test_wide_and_long(spark):
    names = {f"{c}_{k}": (c, k) for c in "abcd" for k in (1, 2, 3)}
    wide = to_wide(cells(spark, TRIPLE), list(names))
    assert from_wide(wide, "row_id", names).exceptAll(cells(spark, TRIPLE)).count() == 0


def test_stream_mines_its_batch(spark, sf_dir, tmp_path):
    from rankweave.operators.support import Threshold
    from rankweave.streaming.live import mine_stream

    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    found = []
    source = spark.readStream.schema(schema).parquet(f"{sf_dir}/event*.parquet")
    mine_stream(source, str(tmp_path / "c"), Threshold.share("0.1"), lambda r, n: found.append((r.n_rows, r.patterns.count())), max_len=2).awaitTermination()
    assert sum(n for n, _ in found) > 0 and sum(p for _, p in found) > 0


def test_stream_keeps_all_measurements_and_lengths(spark, tmp_path):
    from rankweave.streaming.live import mine_stream

    rows = [(100 * u + 10 * k + x, f"2024-01-01 10:0{x}:00", u, "abcde"[k], 10.0 * k + x) for u in (1, 2) for k in range(5) for x in range(6)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.expr("cast(ts as timestamp_ntz)"))
    events.write.parquet(str(tmp_path / "events"))
    found = []
    source = spark.readStream.schema(events.schema).parquet(str(tmp_path / "events"))
    mine_stream(source, str(tmp_path / "c"), Threshold.share("0.9"), lambda r, n: found.append((r.n_rows, r.replicates, [len(x.patterns) for x in r.levels]))).awaitTermination()
    assert [x for x in found if x[0]] == [(2, 6, [10, 10, 5, 1])]


def test_no_odds_without_interactions(spark):
    rows = spark.createDataFrame([("1",), ("2",)], "row_id string")
    members = spark.createDataFrame([("p", "1"), ("p", "2")], "pattern string, row_id string")
    none = spark.createDataFrame([], "u string, v string, weight long")
    assert [r.odds for r in validation.odds_ratios(members, none, rows).collect()] == [None]
    assert validation.background_probability(none, rows.limit(1)).first().background is None


def test_strongest_edges_are_a_share(spark):
    from rankweave.sources.matrices import strongest

    graph = spark.createDataFrame([(str(i), str(i + 1), w) for i, w in enumerate([1] * 70 + [2] * 20 + [3] * 8 + [9] * 2)], "u string, v string, weight long")
    assert [strongest(graph, s).count() for s in (0.01, 0.05, 0.1, 0.3, 1.0)] == [2, 2, 10, 30, 100]
    assert strongest(graph.limit(0), 0.1).count() == 0


def test_bucketed_table_needs_no_shuffle(spark, tmp_path):
    c = cells(spark, TRIPLE)
    save_matrix(c, "rankweave_bucketed", 4, str(tmp_path / "b"))
    grouped = spark.table("rankweave_bucketed").groupBy("row_id").agg(F.count("*").alias("n"))
    assert {r.n for r in grouped.collect()} == {12} and "Exchange" not in grouped._jdf.queryExecution().executedPlan().toString()
    spark.sql("DROP TABLE rankweave_bucketed")


def test_row_state_across_batches(spark, tmp_path):
    """Events in three batches, late ones with smaller ids: the state ends with the first two by id."""
    from rankweave.streaming.live import latest_row_pairs, row_pairs

    rows = [(10 * x + k, f"2024-01-01 10:0{x}:00", u, "abc"[k], float((7 * x + 3 * k + u) % 10)) for u in (1, 2) for k in range(3) for x in range(4)]
    rows = [(100 * u + i, t, u, e, v) for i, t, u, e, v in rows]
    schema = "event_id long, ts string, user_id long, event_type string, value double"
    timed = lambda part: spark.createDataFrame(part, schema).withColumn("ts", F.expr("cast(ts as timestamp_ntz)"))
    parts = [[r for r in rows if r[1][14:16] in minutes] for minutes in (("02", "03"), ("00",), ("01",))]
    for i, part in enumerate(parts):
        timed(part).coalesce(1).write.parquet(str(tmp_path / "events" / f"p{i}"))
    source = spark.readStream.schema(timed(rows).schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events" / "*"))
    row_pairs(source, 2).writeStream.outputMode("append").format("memory").queryName("rankweave_test_pairs").trigger(availableNow=True).start().awaitTermination()
    versions = spark.table("rankweave_test_pairs")
    assert versions.agg(F.max("version")).first()[0] > 1
    first = {(u, e): [v for _, _, _, _, v in sorted(r for r in rows if r[2] == u and r[3] == e)[:2]] for u in (1, 2) for e in "abc"}
    want = {(str(u), a, b): (sum(x < y for x in first[u, a] for y in first[u, b]), 4) for u in (1, 2) for a in "abc" for b in "abc" if a != b}
    assert {(r.row_id, r.a, r.b): (r.hits, r.combos) for r in latest_row_pairs(versions).collect()} == want


def _relevance_case(spark, seed=4):
    rng = random.Random(seed)
    c = cells(spark, {i: {name: [k + rng.gauss(0, 1.5) for _ in range(3)] for k, name in enumerate("abcde")} for i in range(60)})
    edges = spark.createDataFrame([(str(u), str(v), 1) for u in range(70) for v in range(u + 1, 70) if rng.random() < 0.02], "u string, v string, weight long")
    groups = spark.createDataFrame([(i, i * i % 9) for i in range(65)] + [(3, 1), (5, 7), (5, 7), (None, 2), (8, None), (90, 99)], "id long, group int")
    return c, edges, groups


def test_bits_agree_with_rows_of_members(spark, monkeypatch):
    """Odds and significance of edges and of groups (with repeated and null ids), against tables of members."""
    from rankweave.operators import packed
    from rankweave.sources.matrices import same_group

    monkeypatch.setattr(packed, "TASK_BYTES", 256)
    monkeypatch.setattr(packed, "HELD_BYTES", 600)
    monkeypatch.setattr(packed, "STEP_BYTES", 300)
    c, edges, groups = _relevance_case(spark)
    plain = {"edges": edges, "groups": same_group(groups)}
    got = workloads.grid({"x": c}, [0.05, 0.2], {"edges": edges, "groups": packed.Graph(groups=groups)}, [5, 20]).collect()
    rows = workloads.rows_of(c)
    want = {}
    for s in (0.05, 0.2):
        members = workloads.model_members(c, Threshold.share(s))
        for g, e in plain.items():
            want |= {(s, g, "odds", r.model, r.len): r.odds for r in workloads.odds_table(members, e, rows).collect()}
            for n in (5, 20):
                want |= {(s, g, f"significant@{n}", r.model, r.len): r.fraction for r in workloads.significance_table(members, e, rows, n).collect()}
    assert len(got) == len(want) > 50
    for r in got:
        known = want[r.rho, r.graph, r.measure, r.model, r.len]
        assert r.value == (None if known is None else pytest.approx(known, abs=1e-6))


def test_grid_and_odds_make_no_row_for_each_member(spark, monkeypatch):
    from rankweave.operators.miner import MiningResult
    from rankweave.operators.packed import Graph

    def refused(*_):
        raise AssertionError("a row for each pattern and member")

    monkeypatch.setattr(MiningResult, "members", refused)
    c, edges, groups = _relevance_case(spark)
    assert workloads.grid({"x": c}, [0.1], {"e": edges}, [5]).count() and workloads.packed_odds_table(workloads.packed_models(c, Threshold.share("0.1")), Graph(groups=groups)).count()
    none = workloads.packed_models(c, Threshold.absolute(1000))
    assert none.sizes().count() == none.odds(Graph(edges).stored()).count() == none.odds(Graph(groups=groups).stored()).count() == 0


def test_upper_tail_of_many_pairs(spark):
    """Three hundred million terms if all were summed; below, at and above what is expected, against the normal curve and small exact cases."""
    n, k, m = 1_800_000_000, 900_000_000, 600_000_000
    sd = math.sqrt(m * 0.25 * (n - m) / (n - 1))
    rows = [(n, k, m, int(m / 2 + z * sd)) for z in (-40, -1, 0, 2, 40)] + [(40, 10, 12, x) for x in range(13)] + [(5, 0, 3, 0), (5, 5, 3, 3), (1, 1, 1, 1)]
    df = spark.createDataFrame(rows, "n long, k long, m long, x long")
    got = [r.p for r in df.select(fisher_upper(F.col("n"), F.col("k"), F.col("m"), F.col("x")).alias("p")).collect()]
    normal = [0.5 * math.erfc(z / math.sqrt(2)) for z in (-40, -1, 0, 2, 40)]
    exact = [sum(math.comb(k, i) * math.comb(n - k, m - i) for i in range(x, min(k, m) + 1)) / math.comb(n, m) for n, k, m, x in rows[5:]]
    assert got[:5] == pytest.approx(normal, abs=1e-3) and got[5:] == pytest.approx(exact, abs=1e-9)


def test_models_share_one_table_and_one_job_a_level(spark):
    from rankweave.operators.matrix import regularise, summarised
    from rankweave.operators.miner import mine

    draw = random.Random(5)
    many = {i: {c: [draw.choice([draw.random(), 0.5]) for _ in range(2 if c == "b" else 3)] for c in "abcd"} for i in range(40)}
    del many[3]["c"], many[4]["a"][1]
    c, share = cells(spark, many).cache(), Threshold.share("0.1")
    context = spark.sparkContext
    context.setJobGroup("models", "")
    packed = workloads.packed_models(c, share)
    jobs = len(context.statusTracker().getJobIdsForGroup("models"))
    context.setJobGroup("other", "")
    assert len({id(result.rows) for result, _, _ in packed.spans}) == 1 and packed.n == 38 and jobs < 40
    wanted = {name: mine(summarised(regularise(c), summary), share) for name, summary in workloads.CRISP}
    wanted |= {name: mine(c, share) for name in ("fractional-0.7", "fractional-0.8")}
    thresholds = {"fractional-0.7": 0.7, "fractional-0.8": 0.8}
    assert [name for _, name, _ in packed.spans] == list(wanted)
    for result, name, _ in packed.spans:
        assert result.columns == wanted[name].columns and result.replicates == wanted[name].replicates and result.n_rows == wanted[name].n_rows
        assert [(x.length, x.patterns, x.sums) for x in result.levels] == [(x.length, x.patterns, x.sums) for x in wanted[name].levels]
        shown = lambda r, t: sorted(tuple(x) for x in r.members(t).collect())
        assert shown(result, thresholds.get(name, 1.0)) == shown(wanted[name], thresholds.get(name, 1.0))


def test_meetings_agree_with_their_edges(spark, monkeypatch):
    """Pairs that share a number of groups, for ids that are no rows, nulls and repeats too, without a row for each pair."""
    from rankweave.operators import packed
    from rankweave.plans import registry

    draw = random.Random(6)
    c = cells(spark, {i: {x: [draw.random() for _ in range(2)] for x in "abc"} for i in range(30)})
    met = [(draw.randrange(40), draw.randrange(25)) for _ in range(300)] + [(None, 1), (2, None)]
    held = {g: {i for i, x in met if x == g and i is not None} for g in range(25)}
    weight = {(u, v): sum(u in x and v in x for x in held.values()) for u in range(40) for v in range(u + 1, 40)}
    monkeypatch.setattr(packed, "TASK_MEETINGS", 500)
    monkeypatch.setattr(packed, "STEP_BYTES", 300)
    monkeypatch.setattr(packed, "HELD_BYTES", 100)
    members = workloads.packed_models(c, Threshold.share("0.1"))
    several = packed.Meetings(spark.createDataFrame(met, "id long, group long"))
    graphs = [packed.Graph(meetings=several, least=k).stored() for k in (1, 2, 4)]
    for graph in graphs:
        edges = [(str(u), str(v)) for (u, v), n in weight.items() if n >= graph.least]
        plain = packed.Graph(spark.createDataFrame(edges, "u string, v string")).stored()
        assert members.n_edges(graph) == len(edges) > 0
        shown = lambda df: sorted(tuple(x) for x in df.collect())
        assert shown(members.inner_edges(graph)) == shown(members.inner_edges(plain)) != []
        assert shown(members.ends(graph)) == shown(members.ends(plain))
    for name in ("e4", "e4_2", "e4_3"):
        assert registry.graph_of(spark, "/root/testdata/sf0.001", name).edges is None


def test_written_table_leaves_no_shuffle_files(spark):
    import time

    from rankweave.sources.work import discarded, written

    def shuffles():
        files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {files.apply(i).getName() for i in range(files.size()) if files.apply(i).getName().startswith("shuffle_")}

    before = shuffles()
    table = written(spark.range(1000).repartition(3, "id"))
    began = time.time()
    while shuffles() - before and time.time() - began < 20:
        time.sleep(0.2)
    assert not shuffles() - before and table.count() == 1000
    (path,) = {x.rpartition("/")[0].removeprefix("file://") for x in table.inputFiles()}
    discarded(table)
    from pathlib import Path

    assert not Path(path).exists()
