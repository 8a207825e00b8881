"""Quality rules by robust multivariate outliers.

Statistics of every whole text are turned into a vector of five transformed features. For each language and source, each
language, and everything, a minimum-covariance-determinant estimate of location and scatter is made: among all sets of
``H_SHARE`` of a scope's rows, the one whose covariance has the least determinant. From several starts (medians and
interquartile ranges, and small sets picked by a hash), rows are ranked by Mahalanobis distance to the current estimate,
and the next estimate is the mean and covariance of the nearest share; after ``TRIAL_STEPS`` the start with the least
determinant goes on until its determinant stands still. As most texts have no symbols, repeated lines or repeated
words, covariances are regularised by the fixed target ``TARGET``, in determinants and distances alike. Scatter is made
consistent with normal data. A small scope's estimate is pooled with that of the scope around it, which counts as much
as ``POOL`` rows of its own (and the whole with the wide spread ``PRIOR``), so estimates change smoothly with a scope's
size. A document is rejected when its squared distance to the estimate of its language and source passes the chi-square
quantile that one clean document in 1 / ``TAIL`` passes.

All steps cover all rows: features are fixed-point integers, each step is one aggregation by scope and distance bin
(map-side combined, so a source with a third of the rows costs no more than any other), and the nearest share is the run
of bins that holds it, the last one in proportion. A scope's sums fit 64 bits up to 2e9 rows in one bin.

Defined cases: null text has no words and fails the base rules; null lang or source is a value of its own; a
document that fails the base rules takes no part in the estimates; repeated rows count as often as they stand there.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import stored, work_folder
from .textkernel import Block, Words, blocks, coded_slices, mixed, owner, per_group, raw_texts, sliced

STATS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"
SYMBOL = np.zeros(256, bool)
SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
WINDOW = 5

#: Share of rows that an estimate concentrates on, starts, steps of each start, steps at most, and the rows of a small start.
H_SHARE, STARTS, TRIAL_STEPS, STEPS, START_ROWS = 0.75, 4, 2, 40, 40
#: A determinant stands still when its logarithm changes by less.
STILL = 1e-6
UNIT = 4096  # fixed-point steps of a feature
#: Standard deviations of the regularising target, which features that are mostly zero need to be invertible.
TARGET = (0.15, 0.05, 0.10, 0.35, 0.08)
#: Standard deviations that the estimate over everything is pooled with, and the rows that a pooled estimate counts for.
PRIOR, POOL = (1.5, 0.25, 0.3, 1.0, 0.25), 100
#: Chance of a clean document beyond the cutoff.
TAIL = 1e-5
BROADCAST_SCOPES = 20_000
D = len(TARGET)


def chi2_below(x: float, odd: int) -> float:
    """Distribution function of chi-square with an odd number of degrees of freedom."""
    term, total = 1.0, 0.0
    for k in range(1, odd, 2):
        total += term
        term *= x / (k + 2)
    return math.erf(math.sqrt(x / 2)) - math.sqrt(2 * x / math.pi) * math.exp(-x / 2) * total


def chi2_quantile(p: float, odd: int) -> float:
    low, high = 0.0, 1000.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_below(mid, odd) < p else (low, mid)
    return high


#: The covariance of the nearest share of normal rows is this much too small.
CONSISTENCY = H_SHARE / chi2_below(chi2_quantile(H_SHARE, D), D + 2)
CUTOFF = chi2_quantile(1 - TAIL, D)


# ---- statistics of texts ---------------------------------------------------------------------------------------


def _marked_repeats(codes: np.ndarray, first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Words of each text that lie in a five-word window found twice or more in that text."""
    text = owner(count)
    n = len(codes)
    if n < WINDOW:
        return np.zeros(len(count), np.int64)
    begin = np.flatnonzero(text[: n - WINDOW + 1] == text[WINDOW - 1 :])
    key = mixed(text[begin].astype(np.uint64))
    for k in range(WINDOW):
        key = mixed(key ^ codes[begin + k].astype(np.uint64)) + np.uint64(k)
    order = np.argsort(key, kind="stable")
    same = key[order[1:]] == key[order[:-1]]
    a, b = begin[order[1:][same]], begin[order[:-1][same]]
    equal = text[a] == text[b]
    for k in range(WINDOW):
        equal &= codes[a + k] == codes[b + k]
    if equal.all():
        hit = np.unique(np.concatenate([a, b]))
    else:  # two different windows share a hash: sort the windows themselves
        columns = [codes[begin + k] for k in range(WINDOW - 1, -1, -1)] + [text[begin]]
        order = np.lexsort(columns)
        same = np.logical_and.reduce([c[order[1:]] == c[order[:-1]] for c in columns])
        hit = np.unique(np.concatenate([begin[order[1:][same]], begin[order[:-1][same]]]))
    edge = np.zeros(n + 1, np.int64)
    edge[hit] += 1
    np.subtract.at(edge, hit + WINDOW, 1)
    return per_group(np.cumsum(edge[:n]) > 0, first, count)


def text_statistics(texts: list[bytes]) -> tuple[np.ndarray, ...]:
    """The five statistics of each text, in the order of ``STATS``."""
    block = Block(texts)
    words = Words(block)
    codes, _ = words.coded()
    chars = per_group(words.solid & ((block.buf & 0xC0) != 0x80), block.start, block.size)
    symbols = per_group(SYMBOL[block.buf], block.start, block.size)
    line_end = np.flatnonzero(block.buf == 0x0A) + 1
    line_start = np.append(0, line_end[:-1])
    line_codes, _ = coded_slices(block.buf, line_end - line_start)
    line_text = np.searchsorted(block.end, line_start)  # texts end at their gap, so empty texts own their one line
    filled = np.searchsorted(words.start, line_end) > np.searchsorted(words.start, line_start)
    key = (line_text[filled].astype(np.int64) << 32) | line_codes[filled]
    key.sort()
    again = np.flatnonzero(key[1:] == key[:-1]) + 1
    dup = np.bincount(key[again] >> 32, minlength=len(texts))
    return words.count, chars, symbols, dup, _marked_repeats(codes.astype(np.int64), words.first, words.count)


def with_statistics(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the statistics of every row."""

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts = raw_texts(batch.column("text"))
            parts = [text_statistics(texts[lo:hi]) for lo, hi in blocks(texts)] or [tuple(np.empty(0, np.int64) for _ in range(5))]
            stats = [pa.array(np.concatenate(c).astype(np.int64)) for c in zip(*parts, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("lang"), batch.column("source"), *stats], names=["doc_id", "lang", "source", *_names(STATS)])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(measure, f"doc_id long, lang string, source string, {STATS}")


def _names(schema: str) -> list[str]:
    return [c.split()[0] for c in schema.split(", ")]


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def features() -> list[Column]:
    """Transformed statistics as fixed-point integers. Rates carry a few words of prior, as those of short texts are noisy."""
    n = F.col("n_words")
    raw = [F.log1p(n), F.log1p((F.col("word_chars") + 150) / (n + 30)), F.sqrt(F.col("n_symbols") / (n + 10)), F.log1p("n_dup_lines"), F.sqrt(F.col("n_repeat_words") / (n + 50))]
    return [F.round(x * UNIT).cast("long").alias(f"x{i}") for i, x in enumerate(raw)]


# ---- estimates -------------------------------------------------------------------------------------------------


def _pairs() -> list[tuple[int, int]]:
    return [(i, j) for i in range(D) for j in range(i, D)]


#: Estimates of a scope: location m*, scatter c*_*, precision p*_* (all in units of the fixed point).
LOCATION = ", ".join(f"m{i} double" for i in range(D))
SCATTER = ", ".join(f"c{i}_{j} double" for i, j in _pairs())
PRECISION = ", ".join(f"p{i}_{j} double" for i, j in _pairs())
_SUMS = ["n", *(f"s{i}" for i in range(D)), *(f"q{i}_{j}" for i, j in _pairs())]


def _moments() -> list[Column]:
    """Exact sums of integers, named as in ``_SUMS``."""
    return [F.count("*").alias("n"), *(F.sum(f"x{i}").alias(f"s{i}") for i in range(D)), *(F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"q{i}_{j}") for i, j in _pairs())]


def _distance() -> Column:
    """Squared Mahalanobis distance of x* under m*, p*_*."""
    centred = [F.col(f"x{i}") - F.col(f"m{i}") for i in range(D)]
    total = F.lit(0.0)
    for i, j in _pairs():
        total = total + F.col(f"p{i}_{j}") * centred[i] * centred[j] * (1.0 if i == j else 2.0)
    return F.greatest(total, F.lit(0.0))


def _bin(distance: Column) -> Column:
    """32 bins to a doubling of the squared distance."""
    return F.greatest(F.lit(-320), F.least(F.lit(2000), F.floor(F.log2(distance + 1e-9) * 32))).cast("int")


def _joined(rows: DataFrame, parameters: DataFrame) -> DataFrame:
    return rows.join(F.broadcast(parameters) if parameters.count() <= BROADCAST_SCOPES else parameters, "scope")


def regularised(scatter: np.ndarray, spread: tuple = TARGET) -> np.ndarray:
    return CONSISTENCY * scatter + np.diag(np.square(np.array(spread) * UNIT))


def _matrix(row: dict, name: str) -> np.ndarray:
    out = np.zeros((D, D))
    for i, j in _pairs():
        out[i, j] = out[j, i] = row[f"{name}{i}_{j}"]
    return out


def _upper(matrix: np.ndarray) -> list[float]:
    return [float(matrix[i, j]) for i, j in _pairs()]


def _by_row(df: DataFrame, schema: str, solve) -> DataFrame:
    """``solve`` (dict to tuple) over the rows of a table of scopes."""
    fields = [c.split() for c in schema.split(", ")]
    kinds = {"string": pa.string(), "int": pa.int32(), "double": pa.float64(), "boolean": pa.bool_()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [solve(r) for r in batch.to_pylist()]
            columns = zip(*out, strict=True) if out else [[]] * len(fields)
            yield pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])

    return df.mapInArrow(run, schema)


_ESTIMATE = f"scope string, start int, logdet double, moving boolean, {LOCATION}, {SCATTER}, {PRECISION}"


def _estimated(sums: DataFrame) -> DataFrame:
    """One estimate for each scope and start. ``sums``: those of full bins, those of the last bin (last_*), its share, and the former logdet."""

    def solve(r: dict) -> tuple:
        full, last = (np.array([float(r[f"{p}{c}"] or 0) for c in _SUMS]) for p in ("", "last_"))
        total = full + (r["share"] or 0.0) * last
        mean = total[1 : D + 1] / total[0]
        scatter = np.zeros((D, D))
        for (i, j), q in zip(_pairs(), total[D + 1 :], strict=True):
            scatter[i, j] = scatter[j, i] = q / total[0] - mean[i] * mean[j]
        whole = regularised(scatter)
        logdet = float(np.linalg.slogdet(whole)[1])
        moving = r["logdet"] is None or abs(r["logdet"] - logdet) > STILL
        return (r["scope"], r["start"], logdet, moving, *mean.tolist(), *_upper(scatter), *_upper(np.linalg.inv(whole)))

    return _by_row(sums, _ESTIMATE, solve)


def _step(rows: DataFrame, parameters: DataFrame) -> DataFrame:
    """The estimates from the nearest share under ``parameters``."""
    binned = _joined(rows, parameters).groupBy("scope", "start", _bin(_distance()).alias("bin")).agg(*_moments())
    group = Window.partitionBy("scope", "start")
    run = group.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    near = binned.withColumn("before", F.coalesce(F.sum("n").over(run), F.lit(0))).withColumn("need", H_SHARE * F.sum("n").over(group)).filter("before < need")
    full = F.col("before") + F.col("n") <= F.col("need")
    whole = [F.sum(F.when(full, F.col(c).cast("decimal(38,0)"))).alias(c) for c in _SUMS]
    last = [F.sum(F.when(~full, F.col(c).cast("decimal(38,0)"))).alias(f"last_{c}") for c in _SUMS]
    chosen = near.groupBy("scope", "start").agg(*whole, *last, F.max(F.when(~full, (F.col("need") - F.col("before")) / F.col("n"))).alias("share"))
    return _estimated(chosen.join(parameters.select("scope", "start", "logdet"), ["scope", "start"]))


def _starts(rows: DataFrame, sizes: DataFrame) -> DataFrame:
    """First estimates: medians with interquartile ranges (mergeable sketches), and small sets of rows by a hash."""
    quantiles = rows.groupBy("scope").agg(*(F.percentile_approx(f"x{i}", [0.25, 0.5, 0.75], 2000).alias(f"q{i}") for i in range(D)))
    spread = [F.pow((F.col(f"q{i}")[2] - F.col(f"q{i}")[0]) / 1.349, F.lit(2)) for i in range(D)]
    location = [F.col(f"q{i}")[1].cast("double").alias(f"m{i}") for i in range(D)]
    scatter = [(spread[i] if i == j else F.lit(0.0)).alias(f"c{i}_{j}") for i, j in _pairs()]
    precision = [(1 / (spread[i] + (TARGET[i] * UNIT) ** 2) if i == j else F.lit(0.0)).alias(f"p{i}_{j}") for i, j in _pairs()]
    first = quantiles.select("scope", F.lit(0).alias("start"), F.lit(None).cast("double").alias("logdet"), F.lit(True).alias("moving"), *location, *scatter, *precision)
    tried = _joined(rows, sizes.select("scope", F.greatest(F.lit(1), F.floor(F.col("n_rows") / START_ROWS)).alias("parts"))).withColumn("start", F.explode(F.sequence(F.lit(1), F.lit(STARTS - 1))))
    picked = tried.filter(F.pmod(F.xxhash64("row", "start"), "parts") == 0).groupBy("scope", "start").agg(*_moments())
    nothing = [F.lit(None).cast("decimal(38,0)").alias(f"last_{c}") for c in _SUMS]
    return first.unionByName(_estimated(picked.select("*", *nothing, F.lit(0.0).alias("share"), F.lit(None).cast("double").alias("logdet"))))


def scoped(rows: DataFrame) -> DataFrame:
    """Each row once for each of its scopes, narrowest first; level 0 is language and source."""
    lang, source = (F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit("null")) for c in ("lang", "source"))
    names = F.array(F.to_json(F.struct(lang.alias("l"), source.alias("s"))), F.to_json(F.struct(lang.alias("l"))), F.lit("{}"))
    return rows.withColumn("scopes", names).select("*", F.posexplode("scopes").alias("level", "scope")).withColumn("parent", F.get("scopes", F.col("level") + 1)).drop("scopes")


def concentrated(rows: DataFrame, folder: str) -> DataFrame:
    """scope, level, parent, n_rows and the estimate of least determinant (logdet, m*, c*_*) of every scope. ``rows``: as of ``scoped``."""
    sizes = stored(rows.groupBy("scope", "level", "parent").agg(F.count("*").alias("n_rows")), folder, "sizes")
    now = stored(_starts(rows, sizes), folder, "starts")
    for step in range(TRIAL_STEPS):
        now = stored(_step(rows, now), folder, f"trial{step}")
    best = now.groupBy("scope").agg(F.min_by(F.struct(*now.columns[1:]), F.struct("logdet", "start")).alias("best"))
    now, done = stored(best.select("scope", "best.*"), folder, "best"), []
    for step in range(STEPS):
        moving = now.filter("moving")
        if moving.isEmpty():
            break
        done.append(now.filter("NOT moving"))
        now = stored(_step(rows, moving), folder, f"step{step}")
    settled = reduce(DataFrame.unionByName, [*done, now])
    return stored(settled.drop("start", "moving", *_names(PRECISION)).join(sizes, "scope"), folder, "settled")


def pooled(settled: DataFrame) -> DataFrame:
    """scope, m* and p*_* of every language and source, each pooled with its language and that with everything."""
    columns = [*_names(LOCATION), *_names(SCATTER)]
    wide = {f"c{i}_{j}": (PRIOR[i] * UNIT) ** 2 / CONSISTENCY if i == j else 0.0 for i, j in _pairs()}
    outer = None
    for level in (2, 1, 0):
        own = settled.filter(F.col("level") == level).withColumn("w", F.col("n_rows") / (F.col("n_rows") + POOL))
        if outer is None:
            own = own.select("*", *(F.col(f"m{i}").alias(f"outer_m{i}") for i in range(D)), *(F.lit(x).alias(f"outer_{c}") for c, x in wide.items()))
        else:
            own = own.join(outer.select(F.col("scope").alias("parent"), *(F.col(c).alias(f"outer_{c}") for c in columns)), "parent")
        w, v = F.col("w"), 1 - F.col("w")
        gap = [F.col(f"m{i}") - F.col(f"outer_m{i}") for i in range(D)]
        mixed_ = [(w * F.col(f"m{i}") + v * F.col(f"outer_m{i}")).alias(f"m{i}") for i in range(D)]
        mixed_ += [(w * F.col(f"c{i}_{j}") + v * F.col(f"outer_c{i}_{j}") + w * v * gap[i] * gap[j]).alias(f"c{i}_{j}") for i, j in _pairs()]
        outer = own.select("scope", *mixed_)
    solve = lambda r: (r["scope"], *(r[c] for c in _names(LOCATION)), *_upper(np.linalg.inv(regularised(_matrix(r, "c")))))
    return _by_row(outer, f"scope string, {LOCATION}, {PRECISION}", solve)


def judge(docs: DataFrame, cutoff: float = CUTOFF) -> DataFrame:
    """Statistics, base rule and verdict of every document; ``distance`` (squared) comes along."""
    folder = work_folder(docs.sparkSession)
    rows = stored(with_statistics(docs).withColumn("base_failed", base_failed()).select("*", *features()).withColumn("row", F.monotonically_increasing_id()), folder, "statistics")
    scopes = scoped(rows.filter(~F.col("base_failed")))
    fitted = stored(pooled(concentrated(scopes, folder)), folder, "fitted")
    # every document is judged in the one scope of its language and source, unless it failed already
    own = scoped(rows).filter("level = 0")
    distance = F.when(~F.col("base_failed"), _distance())
    held = own.join(F.broadcast(fitted) if fitted.count() <= BROADCAST_SCOPES else fitted, "scope", "left")
    return held.select("doc_id", *_names(STATS), "base_failed", (~F.col("base_failed") & (F.coalesce(distance, F.lit(0.0)) <= cutoff)).alias("kept"), distance.alias("distance"))
