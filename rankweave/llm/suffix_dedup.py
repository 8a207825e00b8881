"""Removal of repeated byte strings by a hash-compared suffix sort.

Every string of ``LENGTH`` bytes that also starts earlier (in a document of smaller id, or earlier in the same one)
is removed; all strings are judged on the input.

1. Every window of ``LENGTH`` bytes is represented by the least hash among its ``GRAM``-byte strings. Equal windows have
   equal representatives at the same place, so neighbouring windows with one representative form a segment, and
   only segments whose representative occurs in more than one segment can hold repeats. Segments equal to an
   earlier one of the same block are settled there (hash equal, then bytes compared), which also keeps a frequent
   passage from sending more than one segment per block.
2. Single segments are dropped as narrow rows: those with a representative of their own in a block meet by it, those
   with company in the block need not, and only send one mark for all; so a frequent representative sends one row per
   block. The bytes of the others are fetched by a join on the document.
   Where a representative has more than ``HOT_BYTES`` of segments (a common string amid different text), these are split
   by the ``DEEPER`` least hashes of each window, with their places, which equal windows share as well.
3. Within a group, equal segments collapse; the windows of the rest are put in suffix order by a mergesort whose
   comparisons find the common extension of two suffixes by binary search over polynomial prefix hashes.
   Neighbours with an extension of ``LENGTH`` bytes are one string. The order is then verified byte by byte; where hashes
   have collided, the strings themselves are coded instead.
4. The removed spans of each document are merged and cut out.

Defined cases: null text is empty; a text shorter than ``LENGTH`` keeps all its bytes; matches never cross documents.
Null or repeated ids: rows are then ordered by id (null first) and by a hash of their text, and each is a document
of its own, so that the later of two equal rows is removed. Other columns are ignored or, on request, kept.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import ids_are_keys, parallelism, stored, with_keys, work_folder
from .textkernel import BASE, Block, blocks, coded_slices, mixed, owner, prefix_hash, ragged, raw_texts, sliced, slice_hash

LENGTH, GRAM = 100, 32
#: Text bytes whose segments are grouped in one task.
TASK_BYTES = 16 << 20
#: Segment bytes that one suffix sort holds.
SORT_BYTES = 1 << 20
#: Segment bytes of one representative beyond which its windows are told apart by more hashes, and how many.
HOT_BYTES, DEEPER = 8 << 20, 8
#: Representatives that are broadcast at most.
BROADCAST_HOT = 1_000_000
#: Set in a segment's ``b`` where its block holds another of the same representative; ``b`` of a mark for such a block.
COMPANY, MARK = 0x8000, -1


# ---- segments of a block of texts ------------------------------------------------------------------------------


def window_minima(key: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive keys, by doubling."""
    span = 1
    while 2 * span <= width:
        key = np.minimum(key[:-span], key[span:])
        span *= 2
    rest = width - span
    return np.minimum(key[: len(key) - rest], key[rest:]) if rest else key


def segments(block: Block, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Representative, text, first window, number of windows less one, and the representative's place from there."""
    long_enough = np.flatnonzero(block.size >= length)
    if not len(long_enough):
        return tuple(np.empty(0, t) for t in (np.uint64, np.int64, np.int64, np.int64, np.int64))
    prefix = prefix_hash(block.buf)
    n = len(block.buf) - gram + 1
    grams = mixed(slice_hash(prefix, np.arange(n), gram))
    key = (grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(n, dtype=np.uint64)
    counts = block.size[long_enough] - length + 1
    start = ragged(block.start[long_enough], counts)
    place = (window_minima(key, length - gram + 1)[start] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    edge = np.flatnonzero(np.append(True, place[1:] != place[:-1]))
    first = start[edge]
    more = np.diff(edge, append=len(start)) - 1
    return grams[place[edge]], long_enough[owner(counts)[edge]], first, more, place[edge] - first


def same_bytes(buf: np.ndarray, a: np.ndarray, b: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Whether buf[a : a + length] equals buf[b : b + length], for each pair."""
    out = np.ones(len(a), bool)
    at = 0
    while at < len(a):  # some MB at a time
        to = at + max(1, int(np.searchsorted(np.cumsum(length[at:]), 1 << 20)))
        differ = buf[ragged(a[at:to], length[at:to])] != buf[ragged(b[at:to], length[at:to])]
        ends = np.append(0, np.cumsum(length[at:to]))
        wrong = np.append(0, np.cumsum(differ))
        out[at:to] = wrong[ends[1:]] == wrong[ends[:-1]]
        at = to
    return out


def collapsed(buf: np.ndarray, prefix: np.ndarray, group: np.ndarray, begin: np.ndarray, length: np.ndarray, doc: np.ndarray, place: np.ndarray) -> np.ndarray:
    """True for segments equal to one of the same group that comes earlier by (doc, place)."""
    whole = slice_hash(prefix, begin, length)
    order = np.lexsort((place, doc, length, whole, group))
    g, w, n = group[order], whole[order], length[order]
    fresh = np.append(True, (g[1:] != g[:-1]) | (w[1:] != w[:-1]) | (n[1:] != n[:-1]))[: len(order)]
    leader = order[np.flatnonzero(fresh)[np.cumsum(fresh) - 1]] if len(order) else order
    later = ~fresh
    out = np.zeros(len(group), bool)
    out[order[later]] = same_bytes(buf, begin[order[later]], begin[leader[later]], n[later])
    return out


# ---- suffix order ------------------------------------------------------------------------------------------------


class SuffixOrder:
    """Order of the ``length``-byte suffix heads that start at given places, within given groups."""

    def __init__(self, buf: np.ndarray, prefix: np.ndarray, length: int = LENGTH):
        self.buf, self.prefix, self.length = buf, prefix, length

    def extension(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Common extension of suffixes, up to ``length``, by binary search over prefix hashes."""
        low, high = np.zeros(len(x), np.int64), np.full(len(x), self.length, np.int64)
        for _ in range(self.length.bit_length()):
            mid = (low + high + 1) >> 1
            equal = slice_hash(self.prefix, x, mid) == slice_hash(self.prefix, y, mid)
            low = np.where(equal, mid, low)
            high = np.where(equal, high, mid - 1)
        return low

    def below(self, x: np.ndarray, y: np.ndarray, or_equal: bool) -> np.ndarray:
        """Whether suffix x sorts before y (or equals it, if asked)."""
        n = self.extension(x, y)
        whole = n == self.length
        k = np.where(whole, 0, n)
        return np.where(whole, or_equal, self.buf[x + k] < self.buf[y + k])

    def sort(self, place: np.ndarray, group_first: np.ndarray, group_count: np.ndarray) -> np.ndarray:
        """A permutation that keeps groups together and sorts each by suffix: bottom-up merges of all groups at once."""
        order = np.arange(len(place))
        base, size = np.repeat(group_first, group_count), np.repeat(group_count, group_count)
        width = 1
        while width < (int(group_count.max()) if len(group_count) else 0):
            moving = np.flatnonzero(size > width)
            own = moving - base[moving]
            pair = own // (2 * width) * (2 * width)
            left = own - pair < width
            other_low = np.where(left, pair + width, pair)
            other_high = np.minimum(np.where(left, pair + 2 * width, pair + width), size[moving])
            there = other_low < other_high  # a run without a partner stays
            moving, own, pair, left = moving[there], own[there], pair[there], left[there]
            low, high = other_low[there].copy(), other_high[there].copy()
            start = low.copy()
            me, root = place[order[moving]], base[moving]
            searching = np.flatnonzero(low < high)
            while len(searching):
                mid = (low[searching] + high[searching]) >> 1
                other = place[order[root[searching] + mid]]
                # a left element goes before equal right ones, so it counts the strictly smaller
                mine_left = left[searching]
                smaller = np.where(mine_left, self.below(other, me[searching], False), self.below(other, me[searching], True))
                low[searching] = np.where(smaller, mid + 1, low[searching])
                high[searching] = np.where(smaller, high[searching], mid)
                searching = searching[low[searching] < high[searching]]
            run_index = np.where(left, own - pair, own - pair - width)
            target = root + pair + run_index + (low - start)
            merged = order.copy()
            merged[target] = order[moving]
            order = merged
            width *= 2
        return order


def repeated_windows(buf: np.ndarray, prefix: np.ndarray, place: np.ndarray, group: np.ndarray, doc: np.ndarray, at: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """True for windows (starting at ``place``) whose bytes start earlier, by (doc, at), within their group."""
    pre = np.argsort(group, kind="stable")
    bounds = np.flatnonzero(np.append(True, group[pre][1:] != group[pre][:-1])[: len(pre)])
    counts = np.diff(bounds, append=len(pre))
    suffix = SuffixOrder(buf, prefix, length)
    order = pre[suffix.sort(place[pre], bounds, counts)]
    near = np.flatnonzero(group[order[1:]] == group[order[:-1]])
    a, b = place[order[near]], place[order[near + 1]]
    # the order is verified on bytes: neighbours agree on their extension, and the earlier one is smaller after it
    extension = suffix.extension(a, b)
    equal = extension == length
    after = np.where(equal, 0, extension)
    verified = same_bytes(buf, a, b, extension) & (equal | (buf[a + after] < buf[b + after]))
    if verified.all():
        fresh = np.ones(len(order), bool)
        fresh[near[equal] + 1] = False
        name = np.empty(len(order), np.int64)
        name[order] = np.cumsum(fresh)
    else:  # a collision: name the strings by their bytes
        codes, _ = coded_slices(buf[ragged(place, np.full(len(place), length, np.int64))], np.full(len(place), length, np.int64))
        name = codes.astype(np.int64)
    order = np.lexsort((at, doc, name))
    later = np.append(False, name[order[1:]] == name[order[:-1]])[: len(order)]
    out = np.zeros(len(place), bool)
    out[order[later]] = True
    return out


def merged_spans(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Union of spans per document; spans that touch become one."""
    if not len(doc):
        return doc, start, end
    order = np.lexsort((start, doc))
    doc, start, end = doc[order], start[order], end[order]
    rank = np.cumsum(np.append(False, doc[1:] != doc[:-1]))
    apart = rank * (int(end.max()) + 2)
    reach = np.maximum.accumulate(end + apart)
    fresh = np.append(True, start[1:] + apart[1:] > reach[:-1])
    first = np.flatnonzero(fresh)
    return doc[first], start[first], np.append(reach[first[1:] - 1], reach[-1]) - apart[first]


# ---- distributed steps -------------------------------------------------------------------------------------------

_NARROW = "h long, key long, a long, b long"


def _batch(schema_names: list[str], arrays: list[np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x).astype(np.int64)) for x in arrays], names=schema_names)


def segment_rows(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """Live segments (a: first window, b: place of the representative and further windows) and settled spans (a < 0)."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, keys = raw_texts(batch.column("text")), batch.column("key").to_numpy()
            for lo, hi in blocks(texts):
                block = Block(texts[lo:hi], b"")
                own = keys[lo:hi]
                h, text, first, more, place = segments(block, length)
                if not len(h):
                    continue
                local = first - block.start[text]
                settled = collapsed(block.buf, prefix_hash(block.buf), h, first, more + length, own[text], local)
                key, start, end = merged_spans(own[text[settled]], local[settled], local[settled] + more[settled] + length)
                live = np.flatnonzero(~settled)
                kinds, kind, times = np.unique(h[live], return_inverse=True, return_counts=True)
                packed = place[live] << 16 | more[live] | np.where(times[kind] > 1, COMPANY, 0)
                mark = kinds[times > 1].view(np.int64)
                yield _batch(["h", "key", "a", "b"], [
                    np.concatenate([h[live].view(np.int64), mark, mixed(key.astype(np.uint64)).view(np.int64)]), np.concatenate([own[text[live]], np.zeros(len(mark), np.int64), key]),
                    np.concatenate([local[live], np.zeros(len(mark), np.int64), -1 - start]), np.concatenate([packed, np.full(len(mark), MARK), end]),
                ])

    return docs.select("key", "text").mapInArrow(cut, _NARROW)


def shared_segments(rows: DataFrame, tasks: int) -> DataFrame:
    """Keeps settled spans, and live segments whose representative has company."""

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[c.to_numpy() for c in batch.columns] for batch in batches]
        if not held:
            return
        h, key, a, b = (np.concatenate(c) for c in zip(*held, strict=True))
        mark = (a >= 0) & (b == MARK)
        keep = (a < 0) | (~mark & (b & COMPANY != 0))
        alone = np.flatnonzero(~keep)
        order = alone[np.argsort(h[alone], kind="stable")]
        same = h[order[1:]] == h[order[:-1]]
        keep[order[1:][same]] = keep[order[:-1][same]] = True
        keep &= ~mark
        yield _batch(["h", "key", "a", "b"], [h[keep], key[keep], a[keep], np.where(a < 0, b, b & ~COMPANY)[keep]])

    company = (F.col("a") >= 0) & (F.col("b") != MARK) & (F.col("b").bitwiseAND(F.lit(COMPANY)) != 0)
    return rows.repartition(tasks, F.when(company, F.xxhash64("key", "a")).otherwise(F.col("h"))).mapInArrow(meet, _NARROW)


def with_heat(found: DataFrame, length: int) -> DataFrame:
    """Live segments, with whether their representative has too many bytes to be sorted as one group."""
    live = found.filter("a >= 0")
    size = F.col("b").bitwiseAND(F.lit(0xFFFF)) + length
    hot = live.groupBy("h").agg(F.sum(size).alias("bytes")).filter(F.col("bytes") > HOT_BYTES).select("h", F.lit(True).alias("hot"))
    n = hot.count()
    if not n:
        return live.withColumn("hot", F.lit(False))
    return live.join(F.broadcast(hot) if n <= BROADCAST_HOT else hot, "h", "left").withColumn("hot", F.coalesce("hot", F.lit(False)))


def deeper_segments(data: np.ndarray, a: int, more: int, length: int, gram: int = GRAM, depth: int = DEEPER) -> tuple[np.ndarray, ...]:
    """Parts of one segment of a text whose windows share their ``depth`` least grams: group, first window, further windows, place.

    The group is a hash of these grams and their places, seen from the first of them, whose place is given.
    """
    prefix = prefix_hash(data[a : a + more + length])
    n, width = more + 1, length - gram + 1
    grams = mixed(slice_hash(prefix, np.arange(n + width - 1), gram))
    windows = np.lib.stride_tricks.sliding_window_view(grams, width)
    place = np.argsort(windows, axis=1, kind="stable")[:, :depth]
    label = np.zeros(n, np.uint64)
    for k in range(place.shape[1]):
        label = mixed(label * np.uint64(BASE) + mixed(windows[np.arange(n), place[:, k]]) + (place[:, k] - place[:, 0]).astype(np.uint64))
    absolute = place + np.arange(n)[:, None]
    first = np.flatnonzero(np.append(True, (absolute[1:] != absolute[:-1]).any(axis=1)))
    return label[first].view(np.int64), a + first, np.diff(first, append=n) - 1, place[first, 0]


def segment_bytes(docs: DataFrame, found: DataFrame, length: int = LENGTH) -> DataFrame:
    """The live segments with their bytes. Segments of one document are bounded by its length."""
    wanted = with_heat(found, length).groupBy("key").agg(F.collect_list(F.struct("h", "a", "b", "hot")).alias("parts"))

    def split(data: np.ndarray, h: np.ndarray, a: np.ndarray, b: np.ndarray, hot: np.ndarray) -> tuple[np.ndarray, ...]:
        parts = [(h[~hot], a[~hot], b[~hot])]
        for x, y in zip(a[hot].tolist(), b[hot].tolist(), strict=True):
            group, first, more, place = deeper_segments(data, x, y & 0xFFFF, length)
            parts.append((group, first, place << 16 | more))
        return tuple(np.concatenate(c) for c in zip(*parts, strict=True))

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, keys = raw_texts(batch.column("text")), batch.column("key").to_numpy()
            parts = batch.column("parts")
            for i, text in enumerate(texts):
                own = parts[i].values
                h, a, b, hot = (own.field(c).to_numpy(zero_copy_only=False) for c in ("h", "a", "b", "hot"))
                data = np.frombuffer(text, np.uint8)
                if hot.any():
                    h, a, b = split(data, h, a, b, hot)
                size = (b & 0xFFFF) + length
                for at in range(0, len(h), 4096):
                    to = min(at + 4096, len(h))
                    offsets = np.append(0, np.cumsum(size[at:to])).astype(np.int32)
                    packed = data[ragged(a[at:to], size[at:to])]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(h[at:to]), pa.array(np.full(to - at, keys[i])), pa.array(a[at:to]), pa.array(b[at:to]), pa.BinaryArray.from_buffers(pa.binary(), to - at, [None, pa.py_buffer(offsets), pa.py_buffer(packed)])],
                        names=["h", "key", "a", "b", "bytes"],
                    )

    return docs.join(wanted, "key").mapInArrow(fetch, f"{_NARROW}, bytes binary")


def sorted_repeats(rows: DataFrame, tasks: int, length: int = LENGTH) -> DataFrame:
    """Spans (key, start, end) that the suffix sort of each group finds repeated."""

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        h, key, a, b = (np.concatenate([x.column(c).to_numpy() for x in held]) for c in ("h", "key", "a", "b"))
        data = pa.concat_arrays([x.column("bytes") for x in held])
        del held
        order = np.argsort(h, kind="stable")
        size = (b & 0xFFFF) + length
        h_sorted = h[order]
        edge = np.flatnonzero(np.append(True, h_sorted[1:] != h_sorted[:-1]))
        reach = np.append(np.cumsum(size[order])[edge[1:] - 1], size.sum()) if len(edge) else np.empty(0)
        at = 0
        while at < len(edge):  # whole groups, some MB of bytes at a time
            done = reach[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(reach, done + SORT_BYTES, side="right")))
            rows_ = order[edge[at] : edge[to] if to < len(edge) else len(order)]
            yield _spans(h[rows_], key[rows_], a[rows_], b[rows_], data.take(pa.array(rows_)))
            at = to

    def _spans(h, key, a, b, data) -> pa.RecordBatch:
        more, rel = b & 0xFFFF, b >> 16
        buf = np.frombuffer(b"".join(data.to_pylist()), np.uint8)
        size = more + length
        begin = np.cumsum(size) - size
        prefix = prefix_hash(buf)
        equal = collapsed(buf, prefix, h, begin, size, key, a)
        # windows of what is left, where a group still has several segments
        rest = np.flatnonzero(~equal)
        rest = rest[np.argsort(h[rest], kind="stable")]
        fresh = np.append(True, h[rest][1:] != h[rest][:-1])[: len(rest)]
        group = np.cumsum(fresh)
        several = np.bincount(group, minlength=1)[group] > 1 if len(rest) else np.empty(0, bool)
        rest, group = rest[several], group[several]
        counts = more[rest] + 1
        step = ragged(np.zeros(len(rest), np.int64), counts)
        seg = np.repeat(rest, counts)
        gone = repeated_windows(buf, prefix, begin[seg] + step, np.repeat(group, counts) << 16 | (rel[seg] - step), key[seg], a[seg] + step, length) if len(seg) else np.empty(0, bool)
        start = np.concatenate([a[equal], (a[seg] + step)[gone]])
        end = np.concatenate([a[equal] + size[equal], (a[seg] + step)[gone] + length])
        return _batch(["key", "start", "end"], list(merged_spans(np.concatenate([key[equal], key[seg][gone]]), start, end)))

    return rows.repartition(tasks, "h").mapInArrow(sort, "key long, start long, end long")


def removed_spans(docs: DataFrame, folder: str, length: int = LENGTH) -> DataFrame:
    """All spans to remove, by ``key``. ``docs``: key and text; further columns only travel along."""
    spark = docs.sparkSession
    total = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    tasks = max(parallelism(spark), math.ceil(total / TASK_BYTES))
    found = stored(shared_segments(segment_rows(docs, length), tasks), folder, "segments")
    spans = sorted_repeats(segment_bytes(docs, found, length), tasks, length)
    return spans.unionByName(found.filter("a < 0").select("key", (-1 - F.col("a")).alias("start"), F.col("b").alias("end")))


def remove_repeats(documents: DataFrame, length: int = LENGTH, keep: list[str] | None = None) -> DataFrame:
    """Per document the bytes removed and a digest of the rest; with ``keep``, those columns with text (and n_chars) cut down.

    Cutting works on bytes; in the returned text, bytes of a character that was cut in two are left out.
    """
    folder = work_folder(documents.sparkSession)
    columns = [c for c in keep or [] if c != "text"]
    held = [f"kept_{i}" for i in range(len(columns))]
    text = F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")
    docs = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text, *(F.col(c).alias(h) for c, h in zip(columns, held, strict=True)))
    if ids_are_keys(docs):
        docs, shown = docs.withColumnRenamed("doc_id", "key"), "key"
    else:
        docs, shown = with_keys(docs, folder), "doc_id"
    docs = docs.filter("key IS NOT NULL")
    spans = removed_spans(docs, folder, length)
    listed = spans.groupBy("key").agg(F.collect_list(F.struct("start", "end")).alias("spans"))
    # the texts are dealt out by key once: this join and the one that fetches segments read one exchange
    joined = docs.join(listed, "key", "left").withColumnRenamed(shown, "doc_id").select("doc_id", "text", "spans", *held)
    schema = docs.select(*held).schema.add("text", "string") if keep else "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, spans_ = raw_texts(batch.column("text")), batch.column("spans")
            kept, removed, runs = [], [], []
            for i, text in enumerate(texts):
                own = spans_[i].values
                if own is None or not len(own):
                    kept.append(text)
                    removed.append(0)
                    runs.append(0)
                    continue
                start, end = own.field("start").to_numpy(), own.field("end").to_numpy()
                _, start, end = merged_spans(np.zeros(len(start), np.int64), start, end)
                edges = zip(np.append(0, end).tolist(), np.append(start, len(text)).tolist(), strict=True)
                kept.append(b"".join(text[x:y] for x, y in edges))
                removed.append(int((end - start).sum()))
                runs.append(len(start))
            if keep:
                arrays = [batch.column(c) for c in held] + [pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string())]
                yield pa.RecordBatch.from_arrays(arrays, names=[*held, "text"])
            else:
                arrays = [batch.column("doc_id").cast(pa.int64()), pa.array([len(t) for t in texts], pa.int64()), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    out = joined.mapInArrow(cut, schema)
    if not keep:
        return out
    named = {c: F.col(h).alias(c) for c, h in zip(columns, held, strict=True)} | {"text": F.col("text")}
    if "n_chars" in named:
        named["n_chars"] = F.length("text").cast(documents.schema["n_chars"].dataType).alias("n_chars")
    return out.select(*(named[c] for c in keep))
