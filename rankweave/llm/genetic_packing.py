"""Packing of token sequences by a grouping genetic algorithm on islands.

Pieces (whole documents, or 4096-token pieces of longer ones) are dealt by a hash of their row number into blocks
of bounded size. Every block evolves on several islands: a chromosome is a set of bins; crossover takes whole
well-filled bins of one parent into the other, drops the bins that would hold a document twice, and best-fits the
displaced documents. Between epochs each island's elite migrates to the next. A block whose best packing already
meets the lower bound is left alone. Bins that stay poorly filled are dissolved, and their pieces form the blocks
of the next level, so that a corpus pays for few part-filled bins, not one per block.

Defined cases: null or empty text is one piece holding the end token alone; null ids and repeated rows are packed
like any others (each input row is packed once); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import parallelism, stored, work_folder
from .textkernel import Block, blocks, raw_texts, sliced
from .tokens import word_cache, word_ids

CAPACITY, END_TOKEN, BLOCK_PIECES, ISLANDS, EPOCHS, GENERATIONS, POPULATION = 4096, 1, 8192, 3, 2, 12, 4
#: Text that is encoded at a time: the larger, the fewer distinct pieces are looked up.
ENCODE_BYTES = 4 << 20
#: A bin filled to this share is never dissolved.
FULL_ENOUGH = 0.98

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def default_tokenizer() -> str:
    from rankweave import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def token_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_token: int = END_TOKEN) -> DataFrame:
    """Encode every whole text and cut only what exceeds the capacity."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = word_cache(tokenizer_path)
        for batch in sliced(batches):
            texts, ids = raw_texts(batch.column("text")), batch.column("doc_id").to_pylist()
            rows: list[tuple] = []
            for lo, hi in blocks(texts, ENCODE_BYTES):
                flat, counts = word_ids(Block(texts[lo:hi]), cache)
                at = 0
                for i, n in zip(range(lo, hi), counts.tolist(), strict=True):
                    own = np.append(flat[at : at + n], np.uint32(end_token)).astype("<u4")
                    at += n
                    for piece, begin in enumerate(range(0, len(own), capacity)):
                        part = own[begin : begin + capacity]
                        rows.append((ids[i], piece, begin, len(part), zlib.crc32(part.tobytes())))
            columns = zip(*rows, strict=True) if rows else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])
        cache.clear()  # the worker process goes on to other work

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(encode, PIECES)


# ---- one block ------------------------------------------------------------------------------------------------


class Packing:
    """An assignment of items to bins numbered from 0, with the fill of each."""

    def __init__(self, bin_of: np.ndarray, lengths: np.ndarray):
        _, self.bin_of = np.unique(bin_of, return_inverse=True)
        self.fill = np.bincount(self.bin_of, weights=lengths).astype(np.int64)
        self.score = (len(self.fill), -float(np.square(self.fill).sum()))


def best_fit(items: np.ndarray, lengths: list[int], bin_of: np.ndarray, fill: list[int], capacity: int) -> None:
    """Put ``items``, in their order, where least room stays; opens bins as needed. Changes bin_of and fill."""
    by_room: dict[int, list[int]] = {}
    rooms = 0  # bit r is set while a bin with r free places exists
    for b, f in enumerate(fill):
        if f < capacity:
            by_room.setdefault(capacity - f, []).append(b)
            rooms |= 1 << (capacity - f)
    for i in items.tolist():
        need = lengths[i]
        fitting = rooms >> need
        if fitting:
            room = need + (fitting & -fitting).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms ^= 1 << room
            fill[b] += need
        else:
            b, room = len(fill), capacity
            fill.append(need)
        bin_of[i] = b
        if room > need:
            by_room.setdefault(room - need, []).append(b)
            rooms |= 1 << (room - need)


def seeded(lengths: np.ndarray, capacity: int, rng: np.random.Generator, noise: float) -> Packing:
    order = np.argsort(-lengths * (1 + noise * rng.random(len(lengths))), kind="stable")
    bin_of = np.full(len(lengths), -1, np.int64)
    best_fit(order, lengths.tolist(), bin_of, [], capacity)
    return Packing(bin_of, lengths)


def crossed(host: Packing, donor: Packing, lengths: np.ndarray, capacity: int, rng: np.random.Generator) -> Packing:
    """Whole well-filled bins of ``donor`` enter ``host``; what they displace is best-fitted again."""
    ranked = np.argsort(-donor.fill + rng.integers(0, max(2, capacity // 64), len(donor.fill)), kind="stable")
    given = np.zeros(len(donor.fill), bool)
    given[ranked[: max(1, int(len(ranked) * rng.uniform(0.2, 0.6)))]] = True
    injected = given[donor.bin_of]
    broken = np.zeros(len(host.fill), bool)
    broken[host.bin_of[injected]] = True
    # the host's worst bins give up their items as well, which lets the two parents' good bins close up
    broken[np.argsort(host.fill, kind="stable")[: max(1, len(host.fill) // 20)]] = True
    displaced = np.flatnonzero(broken[host.bin_of] & ~injected)
    bin_of = np.where(injected, donor.bin_of + len(host.fill), host.bin_of)
    bin_of[displaced] = -1
    settled = bin_of >= 0
    _, bin_of[settled] = np.unique(bin_of[settled], return_inverse=True)
    fill = np.bincount(bin_of[settled], weights=lengths[settled]).astype(np.int64).tolist()
    best_fit(displaced[np.argsort(-lengths[displaced], kind="stable")], lengths.tolist(), bin_of, fill, capacity)
    return Packing(bin_of, lengths)


def evolved(lengths: np.ndarray, population: list[Packing], capacity: int, rng: np.random.Generator, generations: int) -> list[Packing]:
    bound = math.ceil(int(lengths.sum()) / capacity)
    population = sorted(population, key=lambda p: p.score)
    for _ in range(generations):
        if population[0].score[0] <= bound or len(population) < 2:
            break
        a, b = rng.choice(len(population), 2, replace=False)
        child = crossed(population[min(a, b)], population[max(a, b)], lengths, capacity, rng)
        if child.score < population[-1].score:
            population = sorted([*population[:-1], child], key=lambda p: p.score)
    return population


# ---- all blocks -----------------------------------------------------------------------------------------------

STATE = "block long, island int, lengths array<int>, packings array<binary>, bins int, bound int, loss double"


def _state_rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.binary()), pa.int32(), pa.int32(), pa.float64())
    columns = zip(*rows, strict=True) if rows else [[]] * 7
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["block", "island", "lengths", "packings", "bins", "bound", "loss"])


def _row(block: int, island: int, lengths: np.ndarray, population: list[Packing], capacity: int) -> tuple:
    return (block, island, lengths.astype(np.int32), [p.bin_of.astype("<i4").tobytes() for p in population], population[0].score[0], math.ceil(int(lengths.sum()) / capacity), population[0].score[1])


def pack_blocks(rows: DataFrame, n_blocks: int, folder: str, name: str, capacity: int, islands: int = ISLANDS, epochs: int = EPOCHS, generations: int = GENERATIONS) -> DataFrame:
    """``rows``: block and its sorted items. Returns the items with bin, offset and the bin's fill."""

    def begin(batches):
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                lengths = np.array(row["lengths"], np.int64)
                rng = np.random.default_rng([row["block"] & 0xFFFFFFFF, row["island"]])
                first = seeded(lengths, capacity, rng, 0.0)
                population = [first] if first.score[0] <= math.ceil(int(lengths.sum()) / capacity) else [first, *(seeded(lengths, capacity, rng, 0.1 * (k + 1 + row["island"])) for k in range(POPULATION - 1))]
                out.append(_row(row["block"], row["island"], lengths, evolved(lengths, population, capacity, rng, 0), capacity))
            yield _state_rows(out)

    def evolve(batches):
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                lengths = np.array(row["lengths"], np.int64)
                rng = np.random.default_rng([row["block"] & 0xFFFFFFFF, row["island"], row["epoch"] + 1])
                population = [Packing(np.frombuffer(p, "<i4").astype(np.int64), lengths) for p in [*row["packings"], row["migrant"]]]
                out.append(_row(row["block"], row["island"], lengths, evolved(lengths, population, capacity, rng, generations)[:POPULATION], capacity))
            yield _state_rows(out)

    def place(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                items = batch.column("items")[k].values
                bin_of = np.frombuffer(batch.column("best")[k].as_py(), "<i4").astype(np.int64)
                lengths = items.field("length").to_numpy(zero_copy_only=False).astype(np.int64)
                order = np.argsort(bin_of, kind="stable")
                running = np.cumsum(lengths[order]) - lengths[order]
                first = np.searchsorted(bin_of[order], np.arange(bin_of.max() + 1))
                offset = np.empty(len(order), np.int64)
                offset[order] = running - running[first][bin_of[order]]
                fill = np.bincount(bin_of, weights=lengths).astype(np.int64)
                own = [items.field(c) for c in ("row", "doc_id", "piece", "start", "length", "ids_crc32")]
                yield pa.RecordBatch.from_arrays([*own, pa.array(np.full(len(order), batch.column("block")[k].as_py())), pa.array(bin_of), pa.array(offset), pa.array(fill[bin_of])], names=["row", "doc_id", "piece", "start", "length", "ids_crc32", "block", "bin", "offset", "fill"])

    numbered = rows.select("block", F.transform("items", lambda x: x["length"].cast("int")).alias("lengths"), F.explode(F.sequence(F.lit(0), F.lit(islands - 1))).alias("island"))
    # states are small in bytes and dear in time: tasks go by their number, not by their size
    tasks = lambda n: min(n * islands, 4 * parallelism(rows.sparkSession))
    place_of = (F.col("block") * islands + F.col("island")).cast("long")
    state = stored(numbered.repartitionById(tasks(n_blocks), F.pmod(place_of, F.lit(tasks(n_blocks))).cast("int")).mapInArrow(begin, STATE), folder, f"{name}_0")
    solved = []
    for epoch in range(epochs):
        hard = state.groupBy("block").agg(F.min(F.col("bins") - F.col("bound")).alias("gap")).filter("gap > 0").select("block")
        n_hard = hard.count()
        if not n_hard:
            break
        unsolved = state.join(hard, "block", "left_semi")
        solved.append(state.join(hard, "block", "left_anti"))
        migrants = unsolved.select("block", ((F.col("island") + 1) % islands).alias("island"), F.col("packings")[0].alias("migrant"))
        ready = unsolved.join(migrants, ["block", "island"]).withColumn("epoch", F.lit(epoch))
        state = stored(ready.repartition(tasks(n_hard), "block", "island").mapInArrow(evolve, STATE), folder, f"{name}_{epoch + 1}")
    everything = reduce(DataFrame.unionByName, [*solved, state])
    best = everything.groupBy("block").agg(F.min(F.struct("bins", "loss", "island", F.col("packings")[0].alias("packing"))).alias("s")).select("block", F.col("s.packing").alias("best"))
    kind = "row long, doc_id long, piece int, start long, length long, ids_crc32 long, block long, bin long, offset long, fill long"
    return rows.join(best, "block").mapInArrow(place, kind)


def pack(pieces: DataFrame, capacity: int = CAPACITY, block_pieces: int = BLOCK_PIECES) -> DataFrame:
    """Every piece with its sequence and its place there."""
    folder = work_folder(pieces.sparkSession)
    open_ = stored(pieces.withColumn("row", F.monotonically_increasing_id()), folder, "pieces")
    n, level, done = open_.count(), 0, []
    while n:
        n_blocks = math.ceil(n / block_pieces)
        dealt = open_.withColumn("block", F.pmod(F.xxhash64("row", F.lit(level)), F.lit(n_blocks)))
        # a block's items are bounded by the dealing, whatever ids or lengths repeat
        rows = stored(dealt.groupBy("block").agg(F.array_sort(F.collect_list(F.struct("length", "row", "doc_id", "piece", "start", "ids_crc32"))).alias("items")), folder, f"blocks{level}")
        packed = stored(pack_blocks(rows, n_blocks, folder, f"state{level}", capacity), folder, f"packed{level}").withColumn("sequence_id", F.lit(level << 56) + F.col("block") * (1 << 20) + F.col("bin"))
        poor = packed.filter(F.col("fill") < FULL_ENOUGH * capacity)
        left = 0 if n_blocks == 1 else poor.count()
        if left == 0 or left > 0.75 * n:
            done.append(packed)
            break
        done.append(packed.filter(F.col("fill") >= FULL_ENOUGH * capacity))
        open_ = poor.select("row", "doc_id", "piece", "start", "length", "ids_crc32")
        n, level = left, level + 1
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    if not done:
        return open_.select(*columns[:5], F.lit(0).cast("long").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return reduce(DataFrame.unionByName, [d.select(*columns) for d in done])


def pack_documents(docs: DataFrame, tokenizer_path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    return pack(token_pieces(docs, tokenizer_path or default_tokenizer(), capacity), capacity)
