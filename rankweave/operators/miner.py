"""Level-wise mining of order patterns on replicated matrices.

Row data are packed and written once and cached; each level is one job for the bound and one for the supports (one for both with
the product kernel, which needs the same counts for either), and only sums per candidate are shuffled. Frequent patterns and their sums are metadata (their number does not depend on the rows) and are
held by the driver; candidates are generated and judged in parts of at most ``PART_CANDIDATES``, so that neither the driver nor
a task holds more of them. With ``checkpoint``, every finished level is written there, and a run that finds levels
goes on after them. Supports are compared as integers or exact fractions, never as rounded numbers.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Iterator
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankweave.operators.generate import joined_patterns, passes_full_check
from rankweave.operators.kernel import BOUNDS, VERIFIERS, LevelPlan, View, candidate_sums, member_bits, member_rows, model_sums
from rankweave.operators.matrix import column_dictionary, complete_rows, gathered_rows, packed_rows, regularise
from rankweave.operators.support import Threshold
from rankweave.sources.work import discarded, written

PATTERNS = "len int, pattern array<string>, hits decimal(38,0), combos decimal(38,0), support double"
#: Candidates that are judged in one job.
PART_CANDIDATES = 200_000
#: Frequent patterns whose names are broadcast at most.
BROADCAST_PATTERNS = 500_000
LEDGER = "level int, generated long, kept long, frequent long, t_generate double, t_bound double, t_verify double, bound string, verify string"


@dataclass
class Level:
    length: int
    patterns: list[tuple[int, ...]] = field(default_factory=list)
    sums: list = field(default_factory=list)  # matches, or fractional supports where rows have their own counts


@dataclass
class MiningResult:
    spark: SparkSession
    columns: list[str]
    replicates: int
    n_rows: int
    by_row: bool
    ties: str
    levels: list[Level]
    ledger_rows: list[tuple]
    rows: DataFrame
    view: View | None = None

    def named(self, pattern: tuple[int, ...]) -> list[str]:
        return [self.columns[c] for c in pattern]

    @property
    def patterns(self) -> DataFrame:
        out = []
        for level in self.levels:
            combos = self.replicates**level.length
            for p, s in zip(level.patterns, level.sums, strict=True):
                out.append((level.length, self.named(p), None, None, float(s)) if self.by_row else (level.length, self.named(p), _decimal(s), _decimal(combos), int(s) / combos))
        return self.spark.createDataFrame(out, PATTERNS)

    @property
    def ledger(self) -> DataFrame:
        return self.spark.createDataFrame(self.ledger_rows, LEDGER)

    def reaching(self, threshold: Threshold) -> list[tuple[int, str]]:
        """Length and name of the patterns that reach a threshold no lower than that of the run."""
        need = threshold.of_rows(self.n_rows)
        enough = lambda s, k: round(s, 9) >= round(float(need), 9) if self.by_row else Fraction(int(s), self.replicates**k) >= need
        return [(x.length, "<".join(self.named(p))) for x in self.levels for p, s in zip(x.patterns, x.sums, strict=True) if enough(s, x.length)]

    def members(self, threshold: float, lengths: list[int] | None = None) -> DataFrame:
        """len, pattern (as a<b<c), row_id, fs: rows whose fractional support of a frequent pattern reaches ``threshold``."""
        names = [(level.length, k, "<".join(self.named(p))) for level in self.levels for k, p in enumerate(level.patterns)]
        # one row for each frequent pattern, which the driver holds as well
        table = self.spark.createDataFrame(names, "len int, node long, pattern string")
        found = member_rows(self.rows, self.plan(), threshold)
        if lengths is not None:
            found = found.filter(F.col("len").isin(lengths))
        return found.join(F.broadcast(table) if len(names) <= BROADCAST_PATTERNS else table, ["len", "node"]).select("len", "pattern", "row_id", "fs")

    def member_bits(self, thresholds: list[float]) -> DataFrame:
        """row_id and bits: for each threshold, from a byte of its own on, a bit for each frequent pattern in the order of the levels."""
        return member_bits(self.rows, [(self.plan(), thresholds)])

    def plan(self) -> LevelPlan:
        wide = not self.by_row and self.replicates ** (len(self.levels) + 1) >= 1 << 53
        return LevelPlan(len(self.columns), self.replicates, self.ties, self.by_row, wide, [x.patterns for x in self.levels], [], [], [], [], self.view)

    def ratio(self, from_level: int = 2) -> float:
        """Candidates that were verified over frequent patterns."""
        rows = [r for r in self.ledger_rows if r[0] >= from_level]
        return sum(r[2] for r in rows) / max(1, sum(r[3] for r in rows))


def _decimal(x):
    from decimal import Decimal

    return Decimal(int(x))


def mine(
    cells: DataFrame, threshold: Threshold, bound: str = "ht", verify: str = "product", ties: str = "strict", ragged: str = "complete",
    max_len: int | None = None, full_check: bool = False, replicates: int | None = None, checkpoint: str | None = None,
) -> MiningResult:
    """All patterns whose total fractional support reaches ``threshold``.

    ``bound``: none, min, ht_int or ht, applied to every candidate of three columns or more before it is verified;
    ``verify``: how matches are counted; all choices return the same patterns. ``replicates`` caps the measurements
    of a cell. Under ``ragged='complete'`` rows that lack a measurement are left out; under ``'row'`` every row counts
    with the combinations it has, and one without a measurement of some column of a pattern adds nothing to it.
    ``checkpoint``: a folder for the levels of this one run, with the same cells and options.
    """
    if bound not in BOUNDS or verify not in VERIFIERS:
        raise ValueError(f"bound must be one of {BOUNDS} and verify one of {VERIFIERS}")
    if ragged == "row" and bound == "ht_int":
        raise ValueError("the integer bound needs whole counts: use ht, min or none with ragged='row'")
    spark = cells.sparkSession
    if replicates:
        cells = cells.filter(F.col("rep") <= replicates)
    regular = regularise(cells, ragged, replicates if ragged == "complete" else None)
    dictionary = column_dictionary(regular).orderBy("col_idx").collect()  # one row per column
    columns, r = [x.col_id for x in dictionary], max([x.replicates for x in dictionary], default=1)
    by_row = ragged == "row"
    # written once, so that members read them later, and cached while levels come and go
    rows = written(packed_rows(regular, columns, r)).persist()
    n = rows.count()
    m = len(columns)
    need = threshold.of_rows(n)
    levels, ledger, ended = _resumed(spark, checkpoint, by_row)
    k = len(levels) + 2
    while not ended and n and k <= (max_len or m) and k <= m:
        wide = not by_row and r**k >= 1 << 40
        combos = 1 if by_row else r**k
        frequent: list[tuple[tuple[int, ...], object]] = []
        counts, times = [0, 0], [0.0, 0.0, 0.0]
        cores = ({p: i for i, p in enumerate(levels[-2].patterns)} if k > 3 else {(c,): c for c in range(m)}) if k > 2 else {}
        began = time.perf_counter()
        for joined in _parts(levels, m, full_check):
            plan = lambda keep: LevelPlan(m, r, ties, by_row, wide, [x.patterns for x in levels], [joined[i][0] for i in keep], [joined[i][1] for i in keep], [joined[i][2] for i in keep], [cores.get(joined[i][0][1:-1], 0) for i in keep])  # noqa: B023, E731
            keep = list(range(len(joined)))
            counts[0] += len(joined)
            times[0], began = times[0] + time.perf_counter() - began, time.perf_counter()
            settled = None
            if k > 2 and bound != "none":
                if r == 1 and not by_row:  # with one value per cell, bound and support agree
                    limits, _ = _collected(candidate_sums(rows, plan(keep), bound), len(keep), False)
                    settled = [round(s) for s in limits]
                elif verify == "product":  # one pass has both, as either needs all levels below
                    settled, limits = _collected(candidate_sums(rows, plan(keep), verify, bound), len(keep), not by_row)
                else:
                    limits, _ = _collected(candidate_sums(rows, plan(keep), bound), len(keep), False)
                least = float(need * combos) * (1 - 1e-9)
                keep = [i for i in keep if limits[i] >= least]
                settled = None if settled is None else [settled[i] for i in keep]
            counts[1] += len(keep)
            times[1], began = times[1] + time.perf_counter() - began, time.perf_counter()
            sums = settled if settled is not None else _collected(candidate_sums(rows, plan(keep), verify), len(keep), not by_row)[0] if keep else []
            frequent += [(joined[i][0], s) for i, s in zip(keep, sums, strict=True) if (round(s, 9) >= round(float(need), 9) if by_row else Fraction(int(s), combos) >= need)]
            times[2], began = times[2] + time.perf_counter() - began, time.perf_counter()
        frequent.sort(key=lambda x: x[0])
        ledger.append((k, *counts, len(frequent), *times, bound, verify))
        if frequent:
            levels.append(Level(k, [p for p, _ in frequent], [s for _, s in frequent]))
        _kept(spark, checkpoint, k, frequent, ledger[-1])
        if not frequent:
            break
        k += 1
    rows.unpersist()
    return MiningResult(spark, columns, r, n, by_row, ties, levels, ledger, rows)


def mine_models(cells: DataFrame, threshold: Threshold, models: list[tuple[str, object]], max_len: int | None = None) -> list[tuple[str, MiningResult]]:
    """What ``mine`` finds in complete rows for each model, a label and a summary (None: all replicates); one of a replicate that no column has is left out.

    All models are views of one table of rows, and every level is one job for all of them. As the product kernel settles
    every candidate in that pass, no bound comes before it. These results have no ledger.
    """
    spark = cells.sparkSession
    gathered = written(gathered_rows(cells))
    replicates = {x.col_id: x["last"] for x in gathered.select(F.explode("cells").alias("x")).groupBy("x.col_id").agg(F.max("x.last").alias("last")).collect()}  # one row per column
    rows = written(complete_rows(gathered, replicates))
    discarded(gathered)
    n = rows.count()
    names = sorted(replicates, key=str.encode) if n else []
    counts = tuple(replicates[c] for c in names)
    found: list[tuple[str, MiningResult]] = []
    for label, summary in models:
        kept = tuple(i for i, c in enumerate(counts) if not isinstance(summary, tuple) or c >= summary[1])
        if kept or not isinstance(summary, tuple):
            r = max(counts, default=1) if summary is None else 1
            found.append((label, MiningResult(spark, [names[i] for i in kept], r, n, False, "strict", [], [], rows, View(counts, kept, summary))))
    need, k = threshold.of_rows(n), 2
    going = [x for _, x in found if n]
    while going := [x for x in going if k <= min(max_len or k, len(x.columns))]:
        frequent: list[list[tuple[tuple[int, ...], object]]] = [[] for _ in going]
        todo = ((i, x) for i, result in enumerate(going) for x in _joined(result.levels, len(result.columns), False))
        while part := list(itertools.islice(todo, PART_CANDIDATES)):
            own = [(i, [x for _, x in some]) for i, some in itertools.groupby(part, key=lambda x: x[0])]
            plans = []
            for i, joined in own:
                x = going[i]
                plans.append(LevelPlan(len(x.columns), x.replicates, "strict", False, x.replicates**k >= 1 << 40, [y.patterns for y in x.levels], [j[0] for j in joined], [j[1] for j in joined], [j[2] for j in joined], [], x.view))
                plans[-1].candidates = []  # the product needs their places only
            sums = model_sums(rows, plans).groupBy("model", "candidate").agg(F.sum(F.col("total").cast("decimal(38,0)")).alias("total"))
            for batch in sums.toArrow().to_batches():
                for at, c, total in zip(*(batch.column(j).to_pylist() for j in range(3)), strict=True):
                    i, joined = own[at]
                    if Fraction(int(total), going[i].replicates**k) >= need:
                        frequent[i].append((joined[c][0], int(total)))
        for x, kept_ in zip(going, frequent, strict=True):
            if kept_:
                kept_.sort(key=lambda p: p[0])
                x.levels.append(Level(k, [p for p, _ in kept_], [s for _, s in kept_]))
        going = [x for x, kept_ in zip(going, frequent, strict=True) if kept_]
        k += 1
    return found


def _joined(levels: list[Level], m: int, full_check: bool) -> Iterator[tuple]:
    """Candidates of the next level, with the places of head and tail."""
    found = joined_patterns(levels[-1].patterns) if levels else (((a, b), a, b) for a in range(m) for b in range(m) if a != b)
    if full_check and levels:
        known = set(levels[-1].patterns)
        found = (x for x in found if passes_full_check(x[0], known))
    return found


def _parts(levels: list[Level], m: int, full_check: bool) -> Iterator[list[tuple]]:
    """The same, ``PART_CANDIDATES`` at a time."""
    found = _joined(levels, m, full_check)
    while part := list(itertools.islice(found, PART_CANDIDATES)):
        yield part


def _kept(spark: SparkSession, checkpoint: str | None, k: int, frequent: list[tuple], row: tuple) -> None:
    """Writes a finished level: its patterns (none where it ended the run), and its row of the ledger last."""
    if checkpoint:
        spark.createDataFrame([(list(p), str(s)) for p, s in frequent], "pattern array<int>, total string").write.mode("overwrite").parquet(f"{checkpoint}/level={k}")
        spark.createDataFrame([row], LEDGER).write.mode("overwrite").parquet(f"{checkpoint}/ledger={k}")


def _resumed(spark: SparkSession, checkpoint: str | None, by_row: bool) -> tuple[list[Level], list[tuple], bool]:
    """Levels and ledger of an earlier run, and whether it came to its end; a level counts once its ledger row is there."""
    levels: list[Level] = []
    ledger: list[tuple] = []
    while checkpoint:
        k = len(ledger) + 2
        try:
            row = spark.read.schema(LEDGER).parquet(f"{checkpoint}/ledger={k}").first()
        except AnalysisException:
            break
        ledger.append(tuple(row))
        held = sorted((tuple(r.pattern), r.total) for r in spark.read.schema("pattern array<int>, total string").parquet(f"{checkpoint}/level={k}").collect())
        if not held:
            return levels, ledger, True
        levels.append(Level(k, [p for p, _ in held], [float(s) if by_row else int(s) for _, s in held]))
    return levels, ledger, False


def _collected(sums: DataFrame, n: int, exact: bool) -> tuple[list, list]:
    """One number per candidate, and one bound where ``sums`` has them."""
    total = F.sum(F.col("total").cast("decimal(38,0)")) if exact else F.sum("total")
    out, limits = [0] * n, [0.0] * n
    bound = [F.sum("bound").alias("bound")] if "bound" in sums.columns else []
    for row in sums.groupBy("candidate").agg(total.alias("total"), *bound).collect():
        out[row.candidate] = int(row.total) if exact else row.total
        if bound:
            limits[row.candidate] = row.bound
    return out, limits


def supports_of(cells: DataFrame, patterns: list[list[str]], ties: str = "strict", ragged: str = "complete") -> DataFrame:
    """Total hits of given patterns by counting arrays in plain DataFrame operations."""
    from functools import reduce

    from rankweave.operators.support import count_pattern

    regular = regularise(cells, ragged)
    parts = [count_pattern(regular, p, ties).agg(F.sum("hits").alias("hits")).select(F.lit("<".join(p)).alias("pattern"), "hits") for p in patterns]
    return reduce(DataFrame.unionByName, parts)
