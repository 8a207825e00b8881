"""Arrow kernels over packed rows. Only sums per candidate leave an executor.

A batch of rows is a tensor rows x columns x replicates. For a label before a pattern, the matches that begin at each
of the label's measurements are a product of the 0/1 table "measurement of the label below measurement of the
pattern's first label" with the matches that begin at the latter. So

* all frequent patterns of a level follow from those one shorter (patterns that share a tail share its counts),
* the supports of all candidates with one first tail label are one matrix product, summed over rows on the way,
* the tighter head/tail bound of all candidates around one core is one matrix product as well.

``verify='array'`` keeps one counting array per candidate and row instead (suffix totals looked up by position), on rows
whose runs of one label are one measurement with a weight; ``tree`` walks a prefix tree of all candidates along each row's sorted sequence, ``runs`` does so on run-length
sequences, and ``naive`` enumerates replicate combinations; they are the slower comparators and give equal sums.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from rankweave.operators.generate import Trie

VERIFIERS = ("product", "array", "tree", "runs", "naive")
BOUNDS = ("none", "min", "ht_int", "ht")
#: Bytes that the counts of one level may take in a task; rows are processed in slices that fit.
STATE_BYTES = 96 << 20


@dataclass(frozen=True)
class View:
    """One model of rows that hold the measurements of every column, in the order of the replicates and without gaps.

    ``counts``: measurements of each column of the rows; ``kept``: the columns of the model; ``summary``: None for all
    measurements, ascending, or what ``summarised`` takes.
    """

    counts: tuple[int, ...]
    kept: tuple[int, ...]
    summary: object

    def of(self, flat: np.ndarray) -> np.ndarray:
        """Rows x columns x measurements, NaN where there is none."""
        starts, width = np.cumsum((0, *self.counts)), max(self.counts)
        table = flat.reshape(-1, starts[-1])
        v = np.full((len(table), len(self.kept), width), np.nan)
        for i, c in enumerate(self.kept):
            v[:, i, : self.counts[c]] = table[:, starts[c] : starts[c + 1]]
        if self.summary is None:
            return np.sort(v, axis=2)  # absent ones go last
        if isinstance(self.summary, tuple):
            return v[:, :, self.summary[1] - 1 : self.summary[1]]
        n = np.array([self.counts[c] for c in self.kept])[None, :, None]
        if self.summary == "avg":
            total = np.zeros((*v.shape[:2], 1))
            for x in range(width):  # one after the other, as a sum of doubles depends on the order
                total[:, :, 0] += np.where(x < n[:, :, 0], v[:, :, x], 0.0)
            return total / n
        ordered = np.sort(v, axis=2)
        low, high = (np.take_along_axis(ordered, np.broadcast_to(at, (*v.shape[:2], 1)), axis=2) for at in ((n - 1) // 2, n // 2))
        return np.where(low == high, low, 0.5 * low + 0.5 * high)


class LevelPlan:
    """What a task needs for one level: shape of the rows, the frequent patterns below, and the candidates."""

    def __init__(self, m: int, r: int, ties: str, by_row: bool, wide: bool, levels: list[list[tuple[int, ...]]], candidates: list[tuple[int, ...]], heads: list[int], tails: list[int], cores: list[int], view: View | None = None):
        self.m, self.r, self.ties, self.by_row, self.wide, self.view = m, r, ties, by_row, wide, view
        self.candidates = candidates
        self.first = np.array([c[0] for c in candidates], np.int64)
        self.last = np.array([c[-1] for c in candidates], np.int64)
        self.heads, self.tails, self.cores = (np.array(x, np.int64) for x in (heads, tails, cores))
        # nodes of level j: first label and place of the tail in the level below; level 1 is the columns
        self.nodes: list[tuple[np.ndarray, np.ndarray]] = [(np.arange(m), np.zeros(0, np.int64))]
        below = {(c,): c for c in range(m)}
        for level in levels:
            self.nodes.append((np.array([p[0] for p in level], np.int64), np.array([below[p[1:]] for p in level], np.int64)))
            below = {p: i for i, p in enumerate(level)}

    @property
    def kind(self):
        return object if self.wide else np.float64

    def slice_rows(self) -> int:
        widest = max([len(n[0]) for n in self.nodes] + [self.m * self.m * self.r])
        return int(max(16, min(4096, STATE_BYTES // (8 * self.r * widest))))


class RowBatch:
    """Rows x columns x measurements; ``compress`` merges runs of one label, as ``compressed`` does."""

    def __init__(self, values: np.ndarray, plan: LevelPlan, compress: bool = False):
        self.plan = plan
        counts = (~np.isnan(values)).sum(axis=2)
        self.v, self.weight = compressed(values, plan.ties) if compress else (values, None)
        self.there = ~np.isnan(self.v)
        self.scale = np.divide(1.0, counts, where=counts > 0, out=np.zeros(counts.shape)) if plan.by_row else None
        self._below: dict[tuple[int, int], np.ndarray] = {}

    def below(self, c: int, d: int) -> np.ndarray:
        """rows x replicates of c x replicates of d: whether c's measurement is below d's, scaled by c's share of combinations."""
        if (c, d) not in self._below:
            x, y = self.v[:, c, :, None], self.v[:, d, None, :]
            table = (x < y) | ((x == y) & (c < d)) if self.plan.ties == "break" else x < y
            table = table.astype(self.plan.kind)
            if self.scale is not None:
                table = table * self.scale[:, c, None, None]
            self._below[c, d] = table
        return self._below[c, d]

    def levels(self) -> list[np.ndarray]:
        """Matches that begin at each measurement: rows x patterns x replicates, for the columns and every level."""
        ones = (self.there if self.weight is None else self.weight).astype(self.plan.kind)
        out = [ones * self.scale[:, :, None] if self.scale is not None else ones]
        for j, (first, tail) in enumerate(self.plan.nodes[1:], 1):
            before, under = out[-1], self.plan.nodes[j - 1][0]
            now = np.zeros((len(self.v), len(first), self.v.shape[2]), self.plan.kind)
            for key, at in _groups(first * self.plan.m + under[tail]).items():
                table = self.below(key // self.plan.m, key % self.plan.m)
                now[:, at, :] = before[:, tail[at], :] @ table.transpose(0, 2, 1)
            if self.weight is not None:
                now *= self.weight[:, first, :].astype(self.plan.kind)
            out.append(now)
        return out

    # ---- verification of candidates -----------------------------------------------------------------------------

    def product(self, level: np.ndarray) -> np.ndarray:
        plan = self.plan
        under = plan.nodes[-1][0]
        out = np.zeros(len(plan.first), plan.kind)
        for d, at in _groups(under[plan.tails]).items():
            tails, tail_of = np.unique(plan.tails[at], return_inverse=True)
            firsts, first_of = np.unique(plan.first[at], return_inverse=True)
            starts = np.stack([self.below(c, d).sum(axis=1) for c in firsts]).reshape(len(firsts), -1)
            ends = level[:, tails, :].transpose(0, 2, 1).reshape(-1, len(tails))
            out[at] = (starts @ ends)[first_of, tail_of]
        return out

    def array(self, level: np.ndarray) -> np.ndarray:
        """One counting array at a time: suffix totals of the tail, looked up at each measurement of the first label."""
        plan = self.plan
        under, width = plan.nodes[-1][0], self.v.shape[2]
        totals = np.concatenate([np.cumsum(level[:, :, ::-1], axis=2)[:, :, ::-1], np.zeros((*level.shape[:2], 1), level.dtype)], axis=2)
        later: dict[tuple[int, int], np.ndarray] = {}
        out = np.zeros(len(plan.first), plan.kind)
        for i, (c, t) in enumerate(zip(plan.first.tolist(), plan.tails.tolist(), strict=True)):
            d = int(under[t])
            if (c, d) not in later:
                later[c, d] = width - (self.below(c, d) > 0).sum(axis=2)  # absent measurements stand first
            counts = np.take_along_axis(totals[:, t, :], later[c, d], axis=1) * self.weight[:, c, :].astype(plan.kind)
            if self.scale is not None:
                counts = counts * self.scale[:, c, None]
            out[i] = np.cumsum(counts[:, ::-1], axis=1)[:, -1].sum()
        return out

    def naive(self) -> np.ndarray:
        out = np.zeros(len(self.plan.candidates), self.plan.kind)
        for i, p in enumerate(self.plan.candidates):
            for pick in itertools.product(range(self.plan.r), repeat=len(p)):
                held = np.ones(len(self.v), bool)
                for (c, x), (d, y) in itertools.pairwise(zip(p, pick, strict=True)):
                    held &= self.below(c, d)[:, x, y] > 0
                weight = np.prod([self.scale[:, c] for c in p], axis=0) if self.scale is not None else 1
                out[i] += (held * weight).sum()
        return out

    def tree(self, runs: bool) -> np.ndarray:
        root, ties = Trie(self.plan.candidates).root, self.plan.ties
        out = [0.0 if self.scale is not None else 0] * len(self.plan.candidates)
        for row in range(len(self.v)):
            sequence = _sequence(self.v[row], ties)
            if runs:
                sequence = _merged(sequence)
            scale = self.scale[row] if self.scale is not None else None
            by_label: dict[int, list[tuple[int, float]]] = {}
            for place, label, weight in sequence:
                by_label.setdefault(label, []).append((place, weight * (scale[label] if scale is not None else 1)))
            _walk(root, by_label, -1, 1, out)
        return np.array(out, self.plan.kind)

    # ---- bounds on candidates -----------------------------------------------------------------------------------

    def bound(self, kind: str, levels: list[np.ndarray]) -> np.ndarray:
        plan = self.plan
        hits, core = levels[-1].sum(axis=2), levels[-2].sum(axis=2)
        out = np.zeros(len(plan.first))
        if kind == "ht":
            for c, at in _groups(plan.cores).items():
                inverse = np.divide(1.0, core[:, c].astype(float), where=core[:, c] > 0, out=np.zeros(len(core)))
                heads, head_of = np.unique(plan.heads[at], return_inverse=True)
                tails, tail_of = np.unique(plan.tails[at], return_inverse=True)
                out[at] = ((hits[:, heads].astype(float) * inverse[:, None]).T @ hits[:, tails].astype(float))[head_of, tail_of]
            return out
        width = max(1, (8 << 20) // (8 * max(1, len(hits))))
        whole = 1.0 if plan.by_row else float(plan.r)
        for lo in range(0, len(out), width):
            part = slice(lo, lo + width)
            h, t = hits[:, plan.heads[part]].astype(float), hits[:, plan.tails[part]].astype(float)
            if kind == "min":
                out[part] = (np.minimum(h, t) * whole).sum(axis=0)
            else:
                c = core[:, plan.cores[part]].astype(float)
                some = np.where(c > 0, c, 1)
                h1, t1 = np.floor(h / some), np.floor(t / some)
                h2, t2 = h - h1 * some, t - t1 * some
                cross = np.where(h2 <= t2, h2 * (t1 + 1), t2 * (t1 + 1) + (h2 - t2) * t1)
                out[part] = np.where(c > 0, h1 * t + cross, 0).sum(axis=0)
        return out


def _groups(keys: np.ndarray) -> dict[int, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    values, starts = np.unique(keys[order], return_index=True)
    return dict(zip(values.tolist(), np.split(order, starts[1:]), strict=True)) if len(keys) else {}


def compressed(values: np.ndarray, ties: str) -> tuple[np.ndarray, np.ndarray]:
    """Measurements with runs of one label merged into their first, and how many each stands for.

    Of a label's measurements those that remain ascend, and absent ones stand before them; the width is that of the
    label with most runs. A value that several labels share stays apart under ``strict``, as the labels do not precede
    each other there; under ``break`` the label of a lower number goes first.
    """
    n, m, r = values.shape
    label = np.broadcast_to(np.repeat(np.arange(m), r), (n, m * r))
    flat = values.reshape(n, m * r)
    order = np.lexsort((label, flat), axis=1)  # absent measurements go last
    v, own = np.take_along_axis(flat, order, axis=1), np.take_along_axis(label, order, axis=1)
    there = ~np.isnan(v)
    fresh = np.ones(v.shape, bool)
    fresh[:, 1:] = own[:, 1:] != own[:, :-1]
    if ties == "strict":
        tied = (v[:, 1:] == v[:, :-1]) & (own[:, 1:] != own[:, :-1])
        start = np.ones(v.shape, bool)
        start[:, 1:] = v[:, 1:] != v[:, :-1]
        place = np.cumsum(start, axis=1) - 1
        several = np.zeros((n, m * r), bool)
        rows, at = np.nonzero(tied)
        several[rows, place[rows, at]] = True
        apart = np.take_along_axis(several, place, axis=1)
        fresh[:, 1:] |= (apart[:, 1:] | apart[:, :-1]) & start[:, 1:]
    head = np.maximum.accumulate(np.where(fresh, np.arange(m * r), 0), axis=1)
    weight = np.zeros((n, m * r))
    np.add.at(weight, (np.arange(n)[:, None], head), there)
    kept = fresh & there
    number = np.zeros((n, m), np.int64)
    rows, at = np.nonzero(kept)
    np.add.at(number, (rows, own[rows, at]), 1)
    width = max(1, int(number.max())) if number.size else 1
    # the place of a run among those of its label: rows and labels are in order after a stable sort
    by_label = np.lexsort((at, own[rows, at], rows))
    rows, at = rows[by_label], at[by_label]
    group = rows * m + own[rows, at]
    first = np.searchsorted(group, group)
    slot = width - number[rows, own[rows, at]] + (np.arange(len(group)) - first)
    out, weights = np.full((n, m, width), np.nan), np.zeros((n, m, width))
    out[rows, own[rows, at], slot] = v[rows, at]
    weights[rows, own[rows, at], slot] = weight[rows, at]
    return out, weights


def _sequence(cells: np.ndarray, ties: str) -> list[tuple[int, int, int]]:
    """(place, label, 1) in ascending order; equal values share a place under ``strict``."""
    found = sorted((v, c, x) for c, own in enumerate(cells.tolist()) for x, v in enumerate(own) if v == v)
    out, place, before = [], 0, None
    for v, c, _ in found:
        place += ties == "break" or v != before
        before = v
        out.append((place, c, 1))
    return out


def _merged(sequence: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Runs of one label become one weighted entry; a place that several labels share stays apart."""
    labels: dict[int, set[int]] = {}
    for place, label, _ in sequence:
        labels.setdefault(place, set()).add(label)
    out: list[tuple[int, int, int]] = []
    for place, label, weight in sequence:
        if out and out[-1][1] == label and (out[-1][0] == place or (len(labels[place]) == 1 and len(labels[out[-1][0]]) == 1)):
            out[-1] = (out[-1][0], label, out[-1][2] + weight)
        else:
            out.append((place, label, weight))
    return out


def _walk(node: dict, by_label: dict, after: int, weight, out: list) -> None:
    for label, child in node.items():
        if label is None:
            out[child] += weight
            continue
        for place, own in by_label.get(label, ()):
            if place > after:
                _walk(child, by_label, place, weight * own, out)


def _slices(batches: Iterator[pa.RecordBatch], plan: LevelPlan, compress: bool = False) -> Iterator[tuple[pa.RecordBatch, RowBatch]]:
    step = plan.slice_rows()
    for batch in batches:
        for at in range(0, batch.num_rows, step):
            part = batch.slice(at, step)
            flat = part.column("values").flatten().to_numpy(zero_copy_only=False)
            yield part, RowBatch(plan.view.of(flat) if plan.view else flat.reshape(part.num_rows, plan.m, plan.r), plan, compress)


def candidate_sums(rows: DataFrame, plan: LevelPlan, what: str, bound: str | None = None) -> DataFrame:
    """candidate, total: partial sums of a bound (``what`` in BOUNDS) or of matches (``what`` in VERIFIERS), one row per task and candidate.

    With ``bound``, the sums of that bound come along as a column, from the same pass.
    """
    exact = what in VERIFIERS and not plan.by_row

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, limits = None, 0.0
        for _, rows_ in _slices(batches, plan, what == "array"):
            levels = rows_.levels() if what not in ("naive", "tree", "runs") or bound else []
            if what in BOUNDS:
                part = rows_.bound(what, levels)
            elif what in ("product", "array"):
                part = getattr(rows_, what)(levels[-1])
            else:
                part = rows_.naive() if what == "naive" else rows_.tree(what == "runs")
            if exact:
                part = np.array([int(x) for x in part.tolist()], object) if plan.wide else np.rint(part).astype(np.int64)
            total = part if total is None else total + part
            if bound:
                limits = limits + rows_.bound(bound, levels)
        if total is not None:
            values = pa.array([str(x) for x in total.tolist()], pa.string()) if exact else pa.array(total.astype(float))
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total))), values, *([pa.array(limits)] if bound else [])], names=["candidate", "total", *(["bound"] if bound else [])])

    return rows.mapInArrow(run, f"candidate long, total {'string' if exact else 'double'}{', bound double' if bound else ''}")


def model_sums(rows: DataFrame, plans: list[LevelPlan]) -> DataFrame:
    """model, candidate, total: matches of the candidates of several plans over the same rows, one row per task, plan and candidate."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals = [0] * len(plans)
        for batch in batches:
            for i, plan in enumerate(plans):
                for _, rows_ in _slices([batch], plan):
                    part = rows_.product(rows_.levels()[-1])
                    totals[i] = totals[i] + (np.array([int(x) for x in part.tolist()], object) if plan.wide else np.rint(part).astype(np.int64))
        for i, total in enumerate(totals):
            if not isinstance(total, int):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(total), i, np.int32)), pa.array(np.arange(len(total))), pa.array([str(x) for x in total.tolist()], pa.string())], names=["model", "candidate", "total"])

    return rows.mapInArrow(run, "model int, candidate long, total string")


def member_rows(rows: DataFrame, plan: LevelPlan, threshold: float) -> DataFrame:
    """len, node, row_id, fs of every frequent pattern of the plan's levels and row whose fractional support reaches the threshold, in one pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows_ in _slices(batches, plan):
            for k, state in enumerate(rows_.levels()[1:], 2):
                fs = state.sum(axis=2).astype(float) / (1.0 if plan.by_row else float(plan.r) ** k)
                at, node = np.nonzero((fs >= threshold - 1e-12) & (fs > 0))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k, np.int32)), pa.array(node), part.column("row_id").take(pa.array(at)), pa.array(fs[at, node])], names=["len", "node", "row_id", "fs"])

    return rows.mapInArrow(run, "len int, node long, row_id string, fs double")


def member_bits(rows: DataFrame, plans: list[tuple[LevelPlan, list[float]]]) -> DataFrame:
    """row_id and bits: for each plan and each of its thresholds, from a byte of its own on, one for each frequent pattern of the plan's levels, set as in ``member_rows``."""
    step = min(plan.slice_rows() for plan, _ in plans)

    def packed(part: pa.RecordBatch, plan: LevelPlan, thresholds: list[float]) -> Iterator[np.ndarray]:
        found = []
        for _, rows_ in _slices([part], plan):  # one slice, as ``step`` is the least
            found += [state.sum(axis=2).astype(float) / (1.0 if plan.by_row else float(plan.r) ** k) for k, state in enumerate(rows_.levels()[1:], 2)]
        for t in thresholds:
            yield np.packbits(np.concatenate([np.zeros((part.num_rows, 0), bool), *((fs >= t - 1e-12) & (fs > 0) for fs in found)], axis=1), axis=1, bitorder="little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, step):
                part = batch.slice(at, step)
                bits = np.concatenate([b for plan, thresholds in plans for b in packed(part, plan, thresholds)], axis=1)
                yield pa.RecordBatch.from_arrays([part.column("row_id"), pa.array([b.tobytes() for b in bits], pa.binary())], names=["row_id", "bits"])

    return rows.mapInArrow(run, "row_id string, bits binary")
