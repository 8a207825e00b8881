"""The experiments, on any matrix: quality of models, and cost against rows, columns, replicates and threshold."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankweave.operators.matrix import regularise, summarised
from rankweave.operators.miner import MiningResult, mine, mine_models
from rankweave.operators.packed import MARKS, Graph, PackedMembers
from rankweave.operators.scaling import scale_matrix
from rankweave.operators.support import Threshold
from rankweave.operators.ttest import mined_ttest
from rankweave.sources.work import written
from rankweave.operators.validation import category_enrichment, fraction_enriched, interaction_significance, odds_ratios, pattern_sample, sampled

CRISP = [("crisp-1", ("rep", 1)), ("crisp-2", ("rep", 2)), ("crisp-3", ("rep", 3)), ("crisp-avg", "avg"), ("crisp-med", "med")]
COST_COLUMNS = "rows long, columns int, replicates int, rho double, bound string, verify string, seconds double, verified long, frequent long, ratio double"


def mine_crisp(cells: DataFrame, threshold: Threshold, summary, max_len: int | None = None, regular: bool = True) -> MiningResult:
    """The single-valued model on one replicate, the means or the medians."""
    return mine(summarised(regularise(cells) if regular else cells, summary), threshold, max_len=max_len)


def model_members(cells: DataFrame, threshold: Threshold, max_len: int | None = None, inclusion: tuple[float, ...] = (0.7, 0.8)) -> DataFrame:
    """model, len, pattern, row_id of all crisp models and the fractional model at each inclusion threshold."""
    found = _models(cells, threshold, max_len, inclusion)
    return written(reduce(DataFrame.unionByName, [result.members(t).select(F.lit(name).alias("model"), "len", "pattern", "row_id") for result, t, name in found]))


def packed_models(cells: DataFrame, threshold: Threshold, max_len: int | None = None, inclusion: tuple[float, ...] = (0.7, 0.8)) -> PackedMembers:
    """The same members as bits of the rows."""
    return PackedMembers(_models(cells, threshold, max_len, inclusion))


def _models(cells: DataFrame, threshold: Threshold, max_len: int | None, inclusion: tuple[float, ...]) -> list[tuple[MiningResult, float, str]]:
    *crisp, (_, fractional) = mine_models(cells, threshold, [*CRISP, ("fractional", None)], max_len)
    return [(result, 1.0, name) for name, result in crisp] + [(fractional, t, f"fractional-{t}") for t in inclusion]


def _keyed(members: DataFrame) -> DataFrame:
    """One pattern name per model."""
    return members.select(F.concat_ws("|", "model", F.col("len").cast("string"), "pattern").alias("pattern"), "row_id")


def _by_model(judged: DataFrame) -> DataFrame:
    parts = F.split("pattern", "\\|")
    return judged.withColumn("model", parts[0]).withColumn("len", parts[1].cast("int"))


def odds_table(members: DataFrame, edges: DataFrame, rows: DataFrame) -> DataFrame:
    """model, len, patterns and average odds ratio."""
    judged = _by_model(odds_ratios(_keyed(members), edges, rows))
    return judged.groupBy("model", "len").agg(F.count("*").alias("patterns"), F.avg("odds").alias("odds"))


def packed_odds_table(packed: PackedMembers, graph: Graph) -> DataFrame:
    """The same from bits."""
    judged = packed.named(packed.odds(graph.stored()))
    return judged.groupBy("model", "len").agg(F.count("*").alias("patterns"), F.avg("odds").alias("odds"))


def significance_table(members: DataFrame, edges: DataFrame, rows: DataFrame, sample: int, cut: float = 0.01) -> DataFrame:
    """model, len, patterns with enough rows, and the fraction significant in equal-size samples."""
    judged = _by_model(interaction_significance(sampled(_keyed(members), sample), edges, rows))
    return judged.groupBy("model", "len").agg(F.count("*").alias("patterns"), F.avg(F.when(F.col("p") < cut, 1.0).otherwise(0.0)).alias("fraction"))


def enrichment_table(members: DataFrame, categories: DataFrame, rows: DataFrame, patterns: int = 10, cut: float = 0.01) -> DataFrame:
    """model, patterns judged and the fraction enriched, over sampled patterns of each model."""
    parts = []
    for (model,) in members.select("model").distinct().orderBy("model").collect():  # a handful of models
        picked = pattern_sample(_keyed(members.filter(F.col("model") == model)), patterns)
        parts.append(fraction_enriched(category_enrichment(picked, categories, rows), cut).withColumn("model", F.lit(model)))
    return reduce(DataFrame.unionByName, parts)


def rows_of(cells: DataFrame) -> DataFrame:
    return regularise(cells).select("row_id").distinct()


def vary_threshold(cells: DataFrame, edges: DataFrame, shares: list[float], max_len: int | None = None) -> DataFrame:
    parts = [odds_table(model_members(cells, Threshold.share(s), max_len), edges, rows_of(cells)).withColumn("rho", F.lit(s)) for s in shares]
    return reduce(DataFrame.unionByName, parts)


def grid(matrices: dict[str, DataFrame], shares: list[float], graphs: dict[str, DataFrame | Graph], samples: list[int], max_len: int | None = None) -> DataFrame:
    """matrix, rho, graph, model, len, measure, value: odds ratios, and significant fractions for each sample size, to six decimals.

    Mined once at the least share, as its patterns hold those of the others; all go through each measure together, as bits.
    """
    named = {g: (e if isinstance(e, Graph) else Graph(e)).stored() for g, e in graphs.items()}
    by = ["rho", "model", "len"]
    parts = []
    for m, cells in matrices.items():
        packed = packed_models(cells, Threshold.share(min(shares)), max_len)
        reaching = written(packed.named(packed.reaching(shares, Threshold.share)))
        sizes = written(packed.sizes())
        shown = lambda t, g, measure: t.select(F.lit(m).alias("matrix"), "rho", g.alias("graph"), "model", "len", measure.alias("measure"), "value")  # noqa: B023, E731
        for g, graph in named.items():
            odds = packed.odds(graph, sizes).join(reaching, "node").groupBy(*by).agg(F.avg("odds").alias("value"))
            parts.append(shown(odds, F.lit(g), F.lit("odds")))
        for at in range(0, len(named), MARKS):
            some = list(named)[at : at + MARKS]
            marked, n_marked = packed.marked_samples([named[g] for g in some], samples)
            # a row for each number of marked rows of a sample
            counted = written(marked.join(reaching, "node").groupBy(*by, "sample", "graph", "marked").agg(F.count("*").alias("n")))
            shares_ = packed.significant(counted, n_marked).groupBy(*by, "sample", "graph").agg((F.sum(F.col("share") * F.col("n")) / F.sum("n")).alias("value"))
            parts.append(shown(shares_, F.element_at(F.array(*[F.lit(g) for g in some]), F.col("graph") + 1), F.concat(F.lit("significant@"), F.col("sample").cast("string"))))
    return reduce(DataFrame.unionByName, parts).withColumn("value", F.round("value", 6))


def test_model_comparison(cells: DataFrame, edges: DataFrame, share: float, alphas: list[float], max_len: int | None = None) -> DataFrame:
    """model, len, patterns, odds: the t-test model at several levels beside the fractional one."""
    complete = written(regularise(cells))
    rows = complete.select("row_id").distinct()
    n = rows.count()
    members = [mine(complete, Threshold.share(share), max_len=max_len).members(0.7).select(F.lit("fractional-0.7").alias("model"), "len", "pattern", "row_id")]
    for alpha in alphas:
        found = mined_ttest(complete, -int(-n * share // 1), alpha, max_len)
        members.append(found.select(F.lit(f"t-test-{alpha}").alias("model"), "len", "pattern", "row_id"))
    return odds_table(written(reduce(DataFrame.unionByName, members)), edges, rows)


def cost(cells: DataFrame, share: float, bound: str, verify: str = "array", max_len: int | None = None) -> tuple:
    """One run: its size, seconds without start-up, candidates verified from length 3 on, frequent ones, their ratio."""
    began = time.perf_counter()
    result = mine(cells, Threshold.share(share), bound=bound, verify=verify, max_len=max_len)
    seconds = time.perf_counter() - began
    rows = [r for r in result.ledger_rows if r[0] > 2]
    return (result.n_rows, len(result.columns), result.replicates, share, bound, verify, seconds, sum(r[2] for r in rows), sum(r[3] for r in rows), result.ratio())


def cost_sweep(base: DataFrame, sizes: list[tuple[int, int, int, float]], bounds: tuple[str, ...] = ("none", "min", "ht"), verify: str = "array", seed: int = 1) -> DataFrame:
    """Runs of each competitor at each (rows, columns, replicates, share), on matrices grown from ``base``."""
    spark: SparkSession = base.sparkSession
    out = []
    for rows, columns, replicates, share in sizes:
        cells = written(scale_matrix(base, rows, columns, replicates, seed))
        out += [cost(cells, share, b, verify) for b in bounds]
    return spark.createDataFrame(out, COST_COLUMNS)
