"""Quality classifier: a factorisation machine over hashed words and structure statistics.

A document is a sparse vector: its words, each hashed to one of ``BUCKETS`` places and weighing ``WORD_MASS`` over
the number of words, and ``DENSE`` statistics of its structure. The score is the logistic of
bias + sum w_i x_i + sum over pairs <v_i, v_j> x_i x_j, where the pair sum is taken in linear time as half of
(sum v_i x_i)^2 - sum (v_i x_i)^2 per factor.

Training takes at most ``SAMPLE`` labelled documents (by a hash of their ids) in one task; the model has a fixed
size and travels to the scoring tasks as it is. Scoring reads whole texts and shuffles nothing.
Defined cases: null or empty text has no words and zero statistics, and is scored like any text; with no usable
labels, or labels of one class only, every score is that class's share (0.5 with none); null ids are scored too.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .robust_outliers import SYMBOL, _marked_repeats
from .shared import label_fold, labelled_sample
from .textkernel import Block, Words, blocks, owner, per_group, raw_texts, sliced, vocabulary_hash

BUCKETS, FACTORS, WORD_MASS, SAMPLE = 1 << 14, 6, 4.0, 12_000
EPOCHS, BATCH, RATE, SHRINK_W, SHRINK_V = 10, 256, 0.02, 1e-5, 1e-4
FOLD_PARTS, HELD_OUT, THRESHOLD = 5, 0, 0.3

_UPPER, _LOWER, _DIGIT, _MARK = (np.zeros(256, bool) for _ in range(4))
_UPPER[65:91] = _LOWER[97:123] = _DIGIT[48:58] = True
_MARK[[ord(c) for c in "!?"]] = True
DENSE = 14


def structure(block: Block, words: Words, codes: np.ndarray) -> np.ndarray:
    """``DENSE`` statistics of every text, each in a range of a few units."""
    buf, n = block.buf, words.count
    some = np.maximum(n, 1)
    by_text = lambda mask: per_group(mask, block.start, block.size)
    upper, lower, digits, marks, symbols = (by_text(t[buf]) for t in (_UPPER, _LOWER, _DIGIT, _MARK, SYMBOL))
    pipes, wide, lines = by_text(buf == 0x7C), by_text(buf >= 0xC0), by_text(buf == 0x0A)
    text = owner(n)
    stutter = np.zeros(len(codes), bool)
    stutter[1:] = (codes[1:] == codes[:-1]) & (text[1:] == text[:-1])
    repeats = _marked_repeats(codes.astype(np.int64), words.first, n)
    length = words.end - words.start
    letters = np.maximum(upper + lower, 1)
    columns = [
        np.log1p(n) / 4, per_group(length, words.first, n) / some / 6, upper / letters * 2, digits / some * 2, np.minimum(marks / some, 2) * 2,
        np.minimum(symbols / some, 2) * 2, np.minimum(pipes / some, 2) * 2, wide / some, per_group(stutter, words.first, n) / some * 3, repeats / some * 2,
        np.log1p(lines) / 3, np.minimum(some / (lines + 1), 200) / 100, per_group(length > 20, words.first, n) / some * 4, n == 0,
    ]
    return np.stack(columns, axis=1).astype(np.float32)


def vectors(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Dense statistics, the bucket of every word, and the number of words of every text."""
    block = Block(texts)
    words = Words(block)
    codes, vocabulary = words.coded()
    bucket = (vocabulary_hash(vocabulary) % np.uint64(BUCKETS)).astype(np.int64)
    return structure(block, words, codes), bucket[codes] if len(codes) else np.empty(0, np.int64), words.count


class Model:
    """Bias, weights and factors of words and statistics, and the statistics' scaling."""

    def __init__(self, state: dict[str, np.ndarray]):
        self.state = state

    def raw(self, dense: np.ndarray, bucket: np.ndarray, count: np.ndarray) -> np.ndarray:
        s = self.state
        x = np.clip((dense - s["mean"]) / s["scale"], -5, 5)
        share = (WORD_MASS / np.maximum(count, 1)).astype(np.float32)
        # one entry per text and bucket, as in training
        keys, times = np.unique(owner(count) * BUCKETS + bucket, return_counts=True)
        own, places = keys // BUCKETS, keys % BUCKETS
        value = (times * share[own]).astype(np.float32)
        entries = np.bincount(own, minlength=len(count))
        first = np.cumsum(entries) - entries
        linear = s["bias"][0] + x @ s["dense_w"] + _grouped((s["word_w"][places] * value)[:, None], first, entries)[:, 0]
        v = s["word_v"][places] * value[:, None]
        total = x @ s["dense_v"] + _grouped(v, first, entries)
        squares = np.square(x) @ np.square(s["dense_v"]) + _grouped(np.square(v), first, entries)
        return linear + 0.5 * (np.square(total) - squares).sum(axis=1)

    def score(self, *parts: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(*parts).astype(np.float64), -40, 40)))

    def dump(self) -> bytes:
        import io

        out = io.BytesIO()
        np.savez(out, **self.state)
        return out.getvalue()

    @staticmethod
    def load(data: bytes) -> Model:
        import io

        with np.load(io.BytesIO(data)) as held:
            return Model({k: held[k] for k in held.files})


def _grouped(values: np.ndarray, first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Row sums of consecutive groups; empty groups give zero."""
    out = np.zeros((len(count), values.shape[1]), np.float32)
    full = np.flatnonzero(count)
    if len(full):
        out[full] = np.add.reduceat(values, first[full], axis=0)
    return out


def trained(dense: np.ndarray, bucket: np.ndarray, count: np.ndarray, label: np.ndarray, seed: int = 7) -> Model:
    """Adam on the logistic loss with shrinkage; rows in the order given."""
    rng = np.random.default_rng(seed)
    state = {
        "bias": np.zeros(1, np.float32), "dense_w": np.zeros(DENSE, np.float32), "dense_v": rng.normal(0, 0.05, (DENSE, FACTORS)).astype(np.float32),
        "word_w": np.zeros(BUCKETS, np.float32), "word_v": rng.normal(0, 0.05, (BUCKETS, FACTORS)).astype(np.float32),
        "mean": dense.mean(axis=0) if len(dense) else np.zeros(DENSE, np.float32), "scale": dense.std(axis=0) + np.float32(0.05) if len(dense) else np.ones(DENSE, np.float32),
    }
    model = Model(state)
    share = label.mean() if len(label) else 0.5
    if not len(label) or not 0 < share < 1:
        state["bias"][0] = 0 if not len(label) else np.clip(np.log(max(share, 1e-9) / max(1 - share, 1e-9)), -20, 20)
        for name in ("dense_v", "word_v"):
            state[name][:] = 0
        return model
    state["bias"][0] = np.log(share / (1 - share))
    learnt = ("bias", "dense_w", "dense_v", "word_w", "word_v")
    first_moment = {k: np.zeros_like(state[k]) for k in learnt}
    second_moment = {k: np.zeros_like(state[k]) for k in learnt}
    begin = np.cumsum(count) - count
    x_all = np.clip((dense - state["mean"]) / state["scale"], -5, 5)
    step = 0
    for epoch in range(EPOCHS):
        order = rng.permutation(len(label))
        for at in range(0, len(order), BATCH):
            rows = order[at : at + BATCH]
            n = count[rows]
            own = owner(n)
            places = bucket[np.repeat(begin[rows] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]
            # one entry per text and bucket
            keys, times = np.unique(own * BUCKETS + places, return_counts=True)
            own, places = keys // BUCKETS, keys % BUCKETS
            value = (times * WORD_MASS / np.maximum(n, 1)[own]).astype(np.float32)
            x = x_all[rows]
            v = state["word_v"][places]
            entries, starts = np.bincount(own, minlength=len(rows)), np.searchsorted(own, np.arange(len(rows)))
            total = x @ state["dense_v"] + _grouped(v * value[:, None], starts, entries)
            squares = np.square(x) @ np.square(state["dense_v"]) + _grouped(np.square(v * value[:, None]), starts, entries)
            linear = state["bias"][0] + x @ state["dense_w"] + _grouped((state["word_w"][places] * value)[:, None], starts, entries)[:, 0]
            z = linear + 0.5 * (np.square(total) - squares).sum(axis=1)
            error = ((1 / (1 + np.exp(-np.clip(z, -40, 40))) - label[rows]) / len(rows)).astype(np.float32)
            pull = error[own] * value
            slope = pull[:, None] * (total[own] - v * value[:, None])
            gradient = {
                "bias": np.array([error.sum()], np.float32),
                "dense_w": error @ x + SHRINK_W * state["dense_w"],
                "dense_v": (x * error[:, None]).T @ total - (np.square(x) * error[:, None]).sum(axis=0)[:, None] * state["dense_v"] + SHRINK_V * state["dense_v"],
                "word_w": np.bincount(places, weights=pull, minlength=BUCKETS).astype(np.float32) + SHRINK_W * state["word_w"],
                "word_v": np.stack([np.bincount(places, weights=slope[:, f], minlength=BUCKETS) for f in range(FACTORS)], axis=1).astype(np.float32) + SHRINK_V * state["word_v"],
            }
            step += 1
            for k in learnt:
                first_moment[k] = 0.9 * first_moment[k] + 0.1 * gradient[k]
                second_moment[k] = 0.999 * second_moment[k] + 0.001 * np.square(gradient[k])
                state[k] = (state[k] - RATE * (first_moment[k] / (1 - 0.9**step)) / (np.sqrt(second_moment[k] / (1 - 0.999**step)) + 1e-6)).astype(np.float32)
    return model


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", parts: int = FOLD_PARTS, held_out: int = HELD_OUT, sample: int = SAMPLE) -> bytes:
    """Fit on a bounded sample of the labelled documents outside the held-out fold."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts = raw_texts(batch.column("text"))
            out = []
            for lo, hi in blocks(texts):
                dense, bucket, count = vectors(texts[lo:hi])
                begin = np.cumsum(count) - count
                out += [(dense[i].tobytes(), bucket[begin[i] : begin[i] + count[i]].astype("<u2").tobytes()) for i in range(hi - lo)]
            dense, bucket = zip(*out, strict=True) if out else ([], [])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("label"), pa.array(dense, pa.binary()), pa.array(bucket, pa.binary())], names=["doc_id", "label", "dense", "bucket"])

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = sorted((r["doc_id"], r["dense"], r["bucket"], r["label"]) for batch in batches for r in batch.to_pylist())
        dense = np.frombuffer(b"".join(r[1] for r in rows), np.float32).reshape(-1, DENSE)
        bucket = np.frombuffer(b"".join(r[2] for r in rows), "<u2").astype(np.int64)
        count = np.array([len(r[2]) // 2 for r in rows], np.int64)
        model = trained(dense, bucket, count, np.array([r[3] > 0 for r in rows], np.float32))
        yield pa.RecordBatch.from_arrays([pa.array([model.dump()], pa.binary())], names=["model"])

    encoded = labelled_sample(docs, labels, label, parts, held_out, sample).mapInArrow(encode, "doc_id long, label int, dense binary, bucket binary")
    return bytes(encoded.repartition(1).mapInArrow(learn, "model binary").collect()[0][0])


def score(docs: DataFrame, model: bytes, threshold: float = THRESHOLD, parts: int = FOLD_PARTS, held_out: int = HELD_OUT, keep: list[str] | None = None) -> DataFrame:
    """doc_id, held_out, score and predicted of every document; ``keep`` names columns to return as they are instead of doc_id."""
    kept = keep or []
    own = [F.col(c).alias(f"kept_{i}") for i, c in enumerate(kept)] or [F.col("doc_id").cast("long").alias("doc_id"), (label_fold(F.col("doc_id"), parts) == held_out).alias("held_out")]
    rows = docs.select(*own, F.col("text").cast("string").alias("scored_text"))
    names = rows.columns[:-1]

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = Model.load(model)
        for batch in sliced(batches):
            texts = raw_texts(batch.column("scored_text"))
            parts_ = [machine.score(*vectors(texts[lo:hi])) for lo, hi in blocks(texts)]
            scores = np.concatenate(parts_) if parts_ else np.empty(0)
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(scores, pa.float64())], names=[*names, "score"])

    scored = rows.mapInArrow(apply, rows.drop("scored_text").schema.add("score", "double"))
    if kept:
        return scored.filter(F.col("score") >= threshold).select(*(F.col(f"kept_{i}").alias(c) for i, c in enumerate(kept)))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, train(docs, labels))
