"""Toxicity by maximum-scoring segments over token log-odds.

Training counts, in a fixed number of hash places, the toxic and other documents (of a bounded sample of labelled rows)
that hold each token and each of its heads of ``HEADS`` bytes. The share of toxic documents of a token has a Dirichlet
prior whose mean is that of its longest head, which has one around the next shorter head, and so on to the whole
sample. A token's score is the log-odds of its share against the sample's; a drift is taken off, so that an ordinary
text has a falling sum. In every document one linear scan finds the best segment, and where that is significant, a
second linear scan finds all maximal segments. Scores are put on the extreme-value scale lambda * S - ln(K * n): lambda
solves the moment equation on clean tokens, K is fitted to clean documents. The document's score is a logistic function
of its best segment on that scale, of how many significant segments it has, and of the sum of these on that scale.

Every labelled row serves counts and calibration: when a row of the sample is measured, its own document is first taken
out of the counts. Strengths of the priors and the drift, of ``GRID``, and then the chance at which a segment counts as
significant, of ``CHANCES``, are those with the least logistic loss so measured.

Defined cases: null or empty text has no tokens and takes the score of a text without any segment; with no usable
labels, or labels of one class only, every score is that class's share (0.5 with none); null ids are scored too.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import label_fold, labelled_sample, stored, work_folder
from .textkernel import Block, Words, blocks, owner, raw_texts, sliced, vocabulary_hash

WORD_PLACES, HEAD_PLACES, HEADS, SAMPLE = 1 << 18, 1 << 16, (4, 6, 8), 30_000
#: Places of each level of a token, from its shortest head to the token itself.
PLACES = (*(HEAD_PLACES for _ in HEADS), WORD_PLACES)
LEVELS = len(PLACES)
FIRST = np.concatenate([[0], np.cumsum(PLACES)])
FOLD_PARTS, HELD_OUT, THRESHOLD = 3, 1, 0.7
#: Strength of a token's prior, strength of the heads' priors, drift.
GRID = [(word, head, drift) for word in (1.0, 4.0, 16.0) for head in (1.0, 8.0) for drift in (0.1, 0.3, 0.8)]
#: Chances of a segment as good in a clean text at which segments may count as significant.
CHANCES = (0.01, 0.05, 0.2, 0.5)

#: Tokens are runs of letters a-z (text is lower-cased first), digits and bytes outside ASCII.
_SEPARATES = np.ones(256, bool)
_SEPARATES[48:58] = _SEPARATES[97:123] = _SEPARATES[128:] = False


def tokens(texts: list[bytes]) -> tuple[Block, Words, np.ndarray, np.ndarray]:
    """The block, its words, the code of every word, and for each code its places on all levels."""
    block = Block([t.decode("utf-8", "replace").lower().encode() for t in texts])
    words = Words(block, _SEPARATES)
    codes, vocabulary = words.coded()
    hashes = [*(vocabulary_hash(vocabulary, n) for n in HEADS), vocabulary_hash(vocabulary)]
    place = np.column_stack([(h % np.uint64(n)).astype(np.int64) + f for h, n, f in zip(hashes, PLACES, FIRST, strict=False)])
    return block, words, codes.astype(np.int64), place


def held_places(text: np.ndarray, codes: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, place) of all levels."""
    pairs = np.unique((text[:, None] * int(FIRST[-1]) + place[codes]).ravel()) if len(codes) else np.empty(0, np.int64)
    return pairs // int(FIRST[-1]), pairs % int(FIRST[-1])


def maximal_segments(scores: list[float]) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first, past-last, score) in one pass with a stack of candidates."""
    stack: list[list] = []  # first, past-last, sum before, sum after, index of the last candidate with a lower start sum
    total = 0.0
    for i, s in enumerate(scores):
        before, total = total, total + s
        if s <= 0:
            continue
        new = [i, i + 1, before, total]
        while True:
            j = len(stack) - 1
            while j >= 0 and stack[j][2] >= new[2]:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= new[3]:
                stack.append([*new, j])
                break
            new = [stack[j][0], new[1], stack[j][2], new[3]]
            del stack[j:]
    return [(first, last, after - before) for first, last, before, after, _ in stack]


def best_segments(scores: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The best segment's score of every text: rise of the running sum above its lowest point so far."""
    out = np.zeros(len(count))
    if not len(scores):
        return out
    text = owner(count)
    apart = text * (2 * np.abs(scores).sum() + 1.0)  # each text starts below all earlier ones
    after = np.cumsum(scores) - apart
    rise = after - np.minimum.accumulate(after - scores)
    full = np.flatnonzero(count)
    first = np.cumsum(count) - count
    out[full] = np.maximum(np.maximum.reduceat(rise, first[full]), 0)
    return out


@dataclass
class Model:
    """``counts``: other and toxic documents at each place; the rest is fitted after counting."""

    counts: np.ndarray
    share: float
    constant: float | None = None
    priors: tuple[float, float, float] = GRID[0]
    rate: float = 1.0
    k: float = 1.0
    chance: float = max(CHANCES)
    weights: np.ndarray = field(default_factory=lambda: np.array([0.0, 1.0, 0.0, 0.0]))

    def shares(self, place: np.ndarray, side: np.ndarray | None = None) -> np.ndarray:
        """Smoothed share of toxic documents. With ``side``, one document of that class is taken out of the counts."""
        q = np.full(len(place), self.share)
        for level in range(LEVELS):
            clean, toxic = self.counts[0][place[:, level]], self.counts[1][place[:, level]]
            if side is not None:
                clean, toxic = np.maximum(clean - (side == 0), 0), np.maximum(toxic - (side == 1), 0)
            strength = self.priors[0 if level == LEVELS - 1 else 1]
            q = (toxic + strength * q) / (clean + toxic + strength)
        return q

    def token_scores(self, codes: np.ndarray, place: np.ndarray, side: np.ndarray | None = None) -> np.ndarray:
        if side is None:
            q = self.shares(place)[codes]
        else:
            pairs, back = np.unique(codes * 2 + side, return_inverse=True)
            q = self.shares(place[pairs // 2], side=pairs % 2)[back]
        q = np.clip(q, 1e-9, 1 - 1e-9)
        return np.log(q / (1 - q)) - np.log(self.share / (1 - self.share)) - self.priors[2]

    def scale(self, best: np.ndarray, n: np.ndarray) -> np.ndarray:
        return self.rate * best - np.log(self.k * np.maximum(n, 1))

    def evidence(self, texts: list[bytes], labels: np.ndarray | None = None) -> tuple[np.ndarray, list[list[tuple[int, int, float]]]]:
        """Extreme-value scale of each text's best segment, and its significant segments as (first byte, past-last byte, scale)."""
        block, words, codes, place = tokens(texts)
        scores = self.token_scores(codes, place, None if labels is None else labels[owner(words.count)])
        level = self.scale(best_segments(scores, words.count), words.count)
        found: list[list[tuple[int, int, float]]] = [[] for _ in texts]
        floor = -np.log(self.chance)
        for t in np.flatnonzero(level >= floor):
            lo, n = words.first[t], words.count[t]
            for first, last, s in maximal_segments(scores[lo : lo + n].tolist()):
                x = float(self.rate * s - np.log(self.k * n))
                if x >= floor:
                    found[t].append((int(words.start[lo + first] - block.start[t]), int(words.end[lo + last - 1] - block.start[t]), x))
        return level, found

    def features(self, level: np.ndarray, found: list[list[tuple[int, int, float]]], chance: float | None = None) -> np.ndarray:
        floor = -np.log(chance or self.chance)
        held = [[x for _, _, x in f if x >= floor] for f in found]
        return np.column_stack([np.clip(level, -10, 40), np.log1p([float(len(x)) for x in held]), np.log1p([float(sum(x)) for x in held])])

    def probability(self, level: np.ndarray, found: list[list[tuple[int, int, float]]]) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(level), self.constant)
        z = self.weights[0] + self.features(level, found) @ self.weights[1:]
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def solved_rate(values: np.ndarray, weight: np.ndarray) -> float:
    """lambda > 0 with mean of exp(lambda * s) over clean tokens equal to one."""
    lo, hi = 1e-3, 20.0
    for _ in range(60):
        mid = (lo + hi) / 2
        if np.average(np.exp(np.minimum(mid * values, 600)), weights=weight) < 1:
            lo = mid
        else:
            hi = mid
    return float(np.clip(lo, 0.05, 5.0))


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, float]:
    """Weights by Newton steps with a small ridge, and the mean loss."""
    x = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(x.shape[1])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(len(w))
        w = w + np.linalg.solve(h, x.T @ (y - p) - 0.1 * w)
    p = np.clip(1 / (1 + np.exp(-np.clip(x @ w, -30, 30))), 1e-12, 1 - 1e-12)
    return w, float(-np.mean(y * np.log(p) + (1 - y) * np.log(1 - p)))


#: Token scores of clean documents are counted in eighths, from -BINS to BINS.
BINS = 160


def counted(texts: list[bytes], labels: np.ndarray) -> np.ndarray:
    """Documents of each class at each place."""
    _, words, codes, place = tokens(texts)
    text, at = held_places(owner(words.count), codes, place)
    return np.stack([np.bincount(at[labels[text] == c], minlength=int(FIRST[-1])) for c in (0, 1)])


def measured(model: Model, texts: list[bytes], labels: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Under every setting of the grid, best segments (setting by text) and clean token scores (setting by bin); sizes of texts."""
    _, words, codes, place = tokens(texts)
    side = labels[owner(words.count)]
    best, bins = [], []
    for priors in GRID:
        model.priors = priors
        scores = model.token_scores(codes, place, side)
        best.append(best_segments(scores, words.count))
        bins.append(np.bincount(np.clip(np.round(scores[side == 0] * 8), -BINS, BINS).astype(np.int64) + BINS, minlength=2 * BINS + 1))
    return np.array(best), np.array(bins), words.count


def calibrated(model: Model, y: np.ndarray, best: np.ndarray, bins: np.ndarray, n: np.ndarray) -> None:
    """Takes the setting of least loss, with its lambda and K."""
    calm = (y == 0) & (n > 0)
    tried = []
    for priors, own, histogram in zip(GRID, best, bins, strict=True):
        rate = solved_rate((np.arange(2 * BINS + 1) - BINS) / 8, histogram) if histogram.any() else 1.0
        # K from the median of the extreme-value law over clean documents (labels may err)
        k = float(np.exp(np.median(rate * own[calm] - np.log(n[calm])) + np.log(np.log(2.0)))) if calm.any() else 1.0
        _, loss = _logistic(np.clip(rate * own - np.log(k * np.maximum(n, 1)), -10, 40)[:, None], y)
        tried.append((loss, priors, rate, k))
    _, model.priors, model.rate, model.k = min(tried)


def weighed(model: Model, y: np.ndarray, x: np.ndarray) -> None:
    """Takes the chance of least loss, with its weights. ``x``: three features for each chance."""
    fits = [(*_logistic(x[:, 3 * i : 3 * i + 3], y), chance) for i, chance in enumerate(CHANCES)]
    model.weights, _, model.chance = min(fits, key=lambda fit: fit[1])


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", parts: int = FOLD_PARTS, held_out: int = HELD_OUT, sample: int = SAMPLE) -> bytes:
    """Counts, then the setting of the grid, then the weights: three passes over the bounded sample."""
    folder = work_folder(docs.sparkSession)
    rows = stored(labelled_sample(docs, labels, label, parts, held_out, sample), folder, "sample")

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[bytes], np.ndarray]]:
        for batch in sliced(batches):
            texts, side = raw_texts(batch.column("text")), (batch.column("label").to_numpy(zero_copy_only=False) > 0).astype(np.int64)
            for lo, hi in blocks(texts):
                yield texts[lo:hi], side[lo:hi]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, seen = np.zeros((2, int(FIRST[-1])), np.int64), np.zeros(2, np.int64)
        for texts, side in over(batches):
            held += counted(texts, side)
            seen += np.bincount(side, minlength=2)
        at = np.flatnonzero(held.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(held[0][at], seen[0])), pa.array(np.append(held[1][at], seen[1]))], names=["place", "clean", "toxic"])

    # at most as many rows as there are places, whatever the corpus
    totals = rows.mapInArrow(count, "place long, clean long, toxic long").groupBy("place").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic")).toPandas().set_index("place")
    seen = totals.loc[-1].to_numpy() if -1 in totals.index else np.zeros(2)
    totals = totals.drop(index=-1, errors="ignore")
    counts = np.zeros((2, int(FIRST[-1])), np.float32)
    counts[0, totals.index], counts[1, totals.index] = totals["clean"], totals["toxic"]
    model = Model(counts, float(seen[1] / max(seen.sum(), 1)))
    if not seen.all():
        model.constant = 0.5 if not seen.sum() else model.share
        return pickle.dumps(model)
    plain = pickle.dumps(model)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pickle.loads(plain)
        for texts, side in over(batches):
            parts_ = (side, *measured(own, texts, side))
            yield pa.RecordBatch.from_arrays([pa.array([np.ascontiguousarray(x).tobytes()], pa.binary()) for x in parts_], names=["label", "best", "bins", "count"])

    # a few numbers for each document of the bounded sample
    found = rows.mapInArrow(measure, "label binary, best binary, bins binary, count binary").collect()
    y, n = (np.concatenate([np.frombuffer(r[c], np.int64) for r in found]) for c in ("label", "count"))
    best = np.concatenate([np.frombuffer(r["best"], np.float64).reshape(len(GRID), -1) for r in found], axis=1)
    bins = np.sum([np.frombuffer(r["bins"], np.int64).reshape(len(GRID), -1) for r in found], axis=0)
    calibrated(model, y, best, bins, n)
    chosen = pickle.dumps(model)

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pickle.loads(chosen)
        for texts, side in over(batches):
            seen = own.evidence(texts, side)
            x = np.concatenate([own.features(*seen, chance) for chance in CHANCES], axis=1)
            yield pa.RecordBatch.from_arrays([pa.array([side.tobytes()], pa.binary()), pa.array([x.tobytes()], pa.binary())], names=["label", "features"])

    found = rows.mapInArrow(weigh, "label binary, features binary").collect()
    y = np.concatenate([np.frombuffer(r["label"], np.int64) for r in found])
    weighed(model, y, np.concatenate([np.frombuffer(r["features"], np.float64).reshape(-1, 3 * len(CHANCES)) for r in found]))
    return pickle.dumps(model)


def _evidence_rows(docs: DataFrame, model: bytes, schema: str, own: list, emit) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = pickle.loads(model)
        for batch in sliced(batches):
            texts = raw_texts(batch.column("text"))
            level, found = np.empty(0), []
            for lo, hi in blocks(texts):
                one, segments = scorer.evidence(texts[lo:hi]) if scorer.constant is None else (np.zeros(hi - lo), [[] for _ in range(hi - lo)])
                level, found = np.append(level, one), found + segments
            yield emit(scorer, batch, texts, level, found)

    return docs.select(*own, F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def score(docs: DataFrame, model: bytes, threshold: float = THRESHOLD, parts: int = FOLD_PARTS, held_out: int = HELD_OUT) -> DataFrame:
    """doc_id, held_out, score, predicted and the number of significant passages of every document."""

    def emit(scorer, batch, texts, level, found):
        p = scorer.probability(level, found)
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(p, pa.float64()), pa.array((p >= threshold).astype(np.int32)), pa.array([len(f) for f in found], pa.int32())], names=["doc_id", "held_out", "score", "predicted", "n_passages"])

    own = [F.col("doc_id").cast("long").alias("doc_id"), (label_fold(F.col("doc_id"), parts) == held_out).alias("held_out")]
    return _evidence_rows(docs, model, "doc_id long, held_out boolean, score double, predicted int, n_passages int", own, emit)


def passages(docs: DataFrame, model: bytes) -> DataFrame:
    """Every significant passage: doc_id, its text (lower-cased), first byte, past-last byte, and extreme-value scale."""

    def emit(scorer, batch, texts, level, found):
        ids = batch.column("doc_id").to_pylist()
        lowered = {i: texts[i].decode("utf-8", "replace").lower().encode() for i, f in enumerate(found) if f}
        rows = [(ids[i], a, b, lowered[i][a:b].decode("utf-8", "replace"), x) for i, f in enumerate(found) for a, b, x in f]
        columns = zip(*rows, strict=True) if rows else [[]] * 5
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.float64()), strict=True)], names=["doc_id", "first_byte", "last_byte", "passage", "level"])

    return _evidence_rows(docs, model, "doc_id long, first_byte long, last_byte long, passage string, level double", [F.col("doc_id").cast("long").alias("doc_id")], emit)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, train(docs, labels))
