"""Near-duplicate documents by dart-throwing minhash.

A document is a weighted set of five-word shingles; a shingle's weight is how often it stands in the document. On each
shingle's region (its weight by all ranks) darts fall by a hashed Poisson process: unit layers of weight doubling
upwards, and within a layer successive ranks whose gaps are exponential. A dart above the weight misses; one that hits
names one of ``COORDINATES`` coordinates, and each coordinate keeps the dart of least rank. A document draws only ranks
up to a limit that fills its coordinates with few darts in all (the limit doubles for the few documents with a
coordinate still empty), so signatures cost about the same for any length. Equal coordinates occur with the weighted
Jaccard similarity, the sum of the lesser weights over the sum of the greater ones.

Documents with equal words form one class at once. Their representatives meet in ``BANDS`` bands of ``ROWS`` coordinates,
and links are found in rounds, with the components of all links so far after each:

1. every representative is paired with one leader: of its buckets' most popular members, the most popular;
2. in each bucket that still holds several components, members outside the largest one are paired with its leader;
3. what still meets without being in one component is compared pair by pair: directly in buckets of up to ``SMALL``
   representatives, in blocks of signatures in larger ones, where tallies of the sets rule out what cannot be a link.

So a group of copies costs about one pair for each member, and no two that share a bucket stay uncompared unless links
already join them. Similarities are estimated from signatures, and exact weighted sets decide where the estimate is
near the threshold. Classes are the connected components.

A pair at similarity 0.8 shares none of 64 bands of eight with probability 8e-6.
Defined cases: a text of fewer than five words, but not none, is one shingle; a text without words is a class of its
own; null or repeated ids are told apart by row (class_id is then the least row key); other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import discarded, keyed_whole, parallelism, stored, work_folder
from .textkernel import Block, Words, blocks, mixed, owner, raw_texts, sliced, vocabulary_hash

WORDS, THRESHOLD, BANDS, ROWS, SMALL = 5, 0.8, 64, 8, 32
COORDINATES = BANDS * ROWS
#: Members of a bucket that are compared with its stragglers at a time, and keys that are broadcast at most.
BLOCK, BROADCAST_KEYS = 2048, 2_000_000
#: Partners of one component that a straggler is checked against in the first pass over large buckets; later passes widen.
WIDTH, WIDEN = 16, 64
#: Least places of a tally, and bytes of tallies that are compared at a time.
PLACES, TALLY_BYTES = 64, 4 << 20
#: Darts that are drawn at a time.
TURN_DARTS = 1 << 15
#: Standard errors of the signature estimate within which exact sets decide.
MARGIN = 4.0

_SEPARATES = np.ones(256, bool)
_SEPARATES[48:58] = _SEPARATES[65:91] = _SEPARATES[97:123] = _SEPARATES[128:] = False
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_EMPTY = np.uint64(0xFFFFFFFFFFFFFFFF)


def _mix_in(h: np.ndarray, x: np.ndarray) -> np.ndarray:
    return mixed(h * np.uint64(0x9E3779B97F4A7C15) + x)


def shingle_hashes(texts: list[bytes], size: int = WORDS) -> tuple[np.ndarray, np.ndarray, list[bytes | None]]:
    """Shingles of all texts in order, how many each has, and a digest of each text's words (None without words)."""
    block = Block(texts)
    block.buf = _FOLD[block.buf]
    words = Words(block, _SEPARATES)
    codes, vocabulary = words.coded()
    word = vocabulary_hash(vocabulary)[codes] if len(codes) else np.empty(0, np.uint64)
    n = words.count
    counts = np.where(n >= size, n - size + 1, np.minimum(n, 1))
    text = owner(counts)
    begin = words.first[text] + np.arange(len(text)) - (np.cumsum(counts) - counts)[text]
    length = np.minimum(n[text], size)
    h = length.astype(np.uint64)
    for k in range(size):
        h = np.where(k < length, _mix_in(h, word[np.minimum(begin + k, len(word) - 1)]), h) if len(word) else h
    order = word.tobytes()
    names = [hashlib.blake2b(order[8 * f : 8 * (f + c)], digest_size=16).digest() if c else None for f, c in zip(words.first.tolist(), n.tolist(), strict=True)]
    return h, counts, names


def bags(element: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct elements of every text in order of first occurrence, how often each occurs, and how many each text has."""
    text = owner(counts)
    _, first, times = np.unique(_mix_in(text.astype(np.uint64), element), return_index=True, return_counts=True)
    order = np.argsort(first)
    first = first[order]
    return element[first], times[order].astype(np.float64), np.bincount(text[first], minlength=len(counts))


def signatures(element: np.ndarray, counts: np.ndarray, weight: np.ndarray | None = None, coordinates: int = COORDINATES) -> np.ndarray:
    """Keys (rank, dart) per text and coordinate; a text without elements keeps the empty key."""
    out = np.full((len(counts), coordinates), _EMPTY, np.uint64)
    text = owner(counts)
    mass = np.bincount(text, weights=weight, minlength=len(counts)) if weight is not None else counts.astype(float)
    limit = coordinates * (np.log(coordinates) + 3) / np.maximum(mass, 1e-12)
    todo = mass > 0
    while todo.any():
        mine = np.flatnonzero(todo[text])
        _throw(out, element[mine], text[mine], None if weight is None else weight[mine], limit, coordinates)
        todo &= (out == _EMPTY).any(axis=1)
        limit = limit * 2
    return out


def _throw(out: np.ndarray, element: np.ndarray, text: np.ndarray, weight: np.ndarray | None, limit: np.ndarray, coordinates: int) -> None:
    flat = out.reshape(-1)
    low, layer = 0.0, 0
    while True:
        high = 1.0 if layer == 0 else 2 * low
        active = np.arange(len(element)) if weight is None else np.flatnonzero(weight > low)
        if not len(active) or (weight is None and layer):
            return
        rank = np.zeros(len(active))
        seed = _mix_in(element[active], np.uint64(layer + 1))
        bound = limit[text[active]]
        turn = 0
        while len(active):
            # of few elements, as short texts leave, many darts at a time
            expected = float((bound - rank).max()) * (high - low)
            turns = int(max(1, min(TURN_DARTS // len(active), expected + 4 * expected**0.5 + 4)))
            drawn = mixed(seed[:, None] + np.arange(turn + 1, turn + turns + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
            ranks = np.empty((len(active), turns + 1))
            ranks[:, 0] = rank
            ranks[:, 1:] = -np.log(((drawn >> np.uint64(11)).astype(np.float64) + 0.5) / 9007199254740992.0) / (high - low)
            ranks = np.cumsum(ranks, axis=1)[:, 1:]
            reached = ranks <= bound[:, None]
            thrower = active[np.nonzero(reached)[0]]
            dart, at_rank = mixed(drawn[reached] ^ np.uint64(0xA0761D6478BD642F)), ranks[reached]
            if weight is not None:
                # a layer that lies wholly below the weight is always hit
                partly = np.flatnonzero(weight[thrower] < high)
                if len(partly):
                    at = low + (high - low) * ((mixed(dart[partly]) >> np.uint64(11)).astype(np.float64) / 9007199254740992.0)
                    hit = np.ones(len(thrower), bool)
                    hit[partly] = at < weight[thrower[partly]]
                    thrower, dart, at_rank = thrower[hit], dart[hit], at_rank[hit]
            key = (at_rank.astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32)) | (dart & np.uint64(0xFFFFFFFF))
            upper = dart >> np.uint64(32)
            # the remainder by a power of two, without a division
            slot = upper & np.uint64(coordinates - 1) if coordinates & (coordinates - 1) == 0 else upper % np.uint64(coordinates)
            np.minimum.at(flat, text[thrower] * coordinates + slot.astype(np.int64), key)
            more = reached[:, -1]
            active, rank, seed, bound = active[more], ranks[more, -1], seed[more], bound[more]
            turn += turns
        low, layer = high, layer + 1


def band_hashes(signature: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    parts = signature.reshape(len(signature), bands, rows)
    h = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), parts.shape[:2]).copy()
    for r in range(rows):
        h = _mix_in(h, parts[:, :, r])
    return h


def signed(docs: DataFrame, coordinates: int = COORDINATES) -> DataFrame:
    """key, digest of the words, band hashes, and a byte of every coordinate. ``docs``: key and text."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, keys = raw_texts(batch.column("text")), batch.column("key")
            for lo, hi in blocks(texts, 1 << 18):
                element, counts, names = shingle_hashes(texts[lo:hi])
                element, weight, counts = bags(element, counts)
                signature = signatures(element, counts, weight, coordinates)
                bands = band_hashes(signature).view(np.int64)
                short = mixed(signature).astype(np.uint8)
                some = np.array([n is not None for n in names], bool)
                offsets = np.append(0, np.cumsum(np.where(some, BANDS, 0))).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [keys.slice(lo, hi - lo), pa.array(names, pa.binary()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(bands[some].ravel())), pa.array([s.tobytes() for s in short], pa.binary())],
                    names=["key", "name", "bands", "short"],
                )

    return docs.select("key", "text").mapInArrow(sign, "key long, name binary, bands array<long>, short binary")


def popular(shared: DataFrame) -> DataFrame:
    """Rows with the popularity of their keys: the members of all their buckets."""
    return shared.join(shared.groupBy("key").agg(F.sum("count").alias("popularity")), "key")


def first_pairs(shared: DataFrame) -> DataFrame:
    """One pair a < b for each representative: the most popular of its buckets' leaders. ``shared``: bucket, key, count."""
    rows = popular(shared)
    leaders = rows.groupBy("bucket").agg(F.max(F.struct("popularity", "key")).alias("leader"))
    led = rows.select("bucket", "key").join(leaders, "bucket").filter(F.col("key") != F.col("leader.key"))
    return _ordered(led.groupBy("key").agg(F.max("leader")["key"].alias("other")))


def opened(shared: DataFrame, roots: DataFrame) -> DataFrame:
    """bucket, key, count and root of all rows in buckets that hold more than one component."""
    placed = shared.join(roots.withColumnRenamed("node", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
    several = placed.groupBy("bucket").agg(F.min("root").alias("least"), F.max("root").alias("greatest")).filter("least < greatest")
    return placed.join(several.select("bucket"), "bucket")


def leader_pairs(rows: DataFrame) -> DataFrame:
    """Members outside a bucket's largest component with that component's most popular member. ``rows``: as of ``opened``."""
    sizes = popular(rows).groupBy("bucket", "root").agg(F.count("*").alias("n"), F.max(F.struct("popularity", "key"))["key"].alias("leader"))
    largest = sizes.groupBy("bucket").agg(F.max(F.struct("n", "root", "leader")).alias("most")).select("bucket", F.col("most.root").alias("main"), F.col("most.leader").alias("other"))
    return _ordered(rows.select("bucket", "key", "root").join(largest, "bucket").filter("root <> main"))


def small_pairs(rows: DataFrame) -> DataFrame:
    """All pairs across components in buckets of up to ``SMALL``, each from the first such bucket that both are in.

    So the join makes every pair once, in however many buckets it meets, and less than SMALL squared a bucket.
    """
    small = rows.filter(F.col("count") <= SMALL).select("bucket", "key", "root")
    # at most one bucket per band
    lists = small.groupBy("key").agg(F.collect_list("bucket").alias("buckets"))
    small = small.join(lists, "key")
    partners = small.select(*(F.col(c).alias(f"other_{c}") for c in small.columns))
    first = F.array_min(F.array_intersect("buckets", "other_buckets"))
    met = small.join(partners, (F.col("bucket") == F.col("other_bucket")) & (F.col("root") < F.col("other_root")) & (first == F.col("bucket")))
    return _ordered(met.withColumn("other", F.col("other_key")))


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("key", "other").alias("a"), F.greatest("key", "other").alias("b")).distinct()


def _similarity(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Estimated similarity from one byte of each coordinate, corrected for bytes that agree by chance."""
    # flags are bytes, added eight at a time; a byte counts to 64 at most, two added stay within 16 bits, four within the product
    flags = (x == y).view(np.uint64).reshape(-1, COORDINATES // 8).sum(axis=1)
    low = np.uint64(0x00FF00FF00FF00FF)
    total = (((flags & low) + ((flags >> np.uint64(8)) & low)) * np.uint64(0x0001000100010001)) >> np.uint64(48)
    return (total / COORDINATES - 1 / 256) / (1 - 1 / 256)


def _error(threshold: float) -> float:
    return MARGIN * (threshold * (1 - threshold) / COORDINATES) ** 0.5


def estimated(pairs: DataFrame, short: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Pairs that may reach the threshold, with their estimated similarity."""

    def estimate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, COORDINATES) for c in ("short_a", "short_b"))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(_similarity(x, y))], names=["a", "b", "similarity"])

    held = pairs.join(short.select(F.col("key").alias("a"), F.col("short").alias("short_a")), "a").join(short.select(F.col("key").alias("b"), F.col("short").alias("short_b")), "b")
    return held.select("a", "b", "short_a", "short_b").mapInArrow(estimate, "a long, b long, similarity double").filter(F.col("similarity") > threshold - _error(threshold))


def settled(guessed: DataFrame, docs: DataFrame, folder: str, name: str, threshold: float = THRESHOLD) -> DataFrame:
    """Links among estimated pairs: clear ones as they are, the others by exact sets."""
    guessed = stored(guessed, folder, f"{name}_estimated")
    error = _error(threshold)
    close = guessed.filter(F.col("similarity") <= threshold + error)
    needed = stored(close.select(F.explode(F.array("a", "b")).alias("key")).distinct(), folder, f"{name}_needed")
    # ids alone, broadcast while few, so that texts are not dealt out for the sake of some of them
    wanted = F.broadcast(needed) if needed.count() <= BROADCAST_KEYS else needed
    sets = docs.select("key", "text").join(wanted, "key").mapInArrow(_sets, "key long, shingles binary")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("set_a").to_pylist(), batch.column("set_b").to_pylist(), strict=True):
                keep.append(weighted_jaccard(*_unpacked(x), *_unpacked(y)) >= threshold - 1e-12)
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    exact = close.select("a", "b").join(sets.select(F.col("key").alias("a"), F.col("shingles").alias("set_a")), "a").join(sets.select(F.col("key").alias("b"), F.col("shingles").alias("set_b")), "b")
    checked = exact.select("a", "b", "set_a", "set_b").mapInArrow(compare, "a long, b long")
    return stored(guessed.filter(F.col("similarity") > threshold + error).select("a", "b").unionByName(checked), folder, f"{name}_links")


def weighted_jaccard(x: np.ndarray, x_weight: np.ndarray, y: np.ndarray, y_weight: np.ndarray) -> float:
    """Sum of lesser weights over sum of greater ones; elements are distinct on either side."""
    _, at, to = np.intersect1d(x, y, assume_unique=True, return_indices=True)
    common = np.minimum(x_weight[at], y_weight[to]).sum()
    return float(common / max(x_weight.sum() + y_weight.sum() - common, 1e-300))


def _unpacked(packed: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(packed) // 16
    return np.frombuffer(packed, np.uint64, n), np.frombuffer(packed, np.float64, n, 8 * n)


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Elements, then their weights, of each text."""
    for batch in sliced(batches):
        texts, keys = raw_texts(batch.column("text")), batch.column("key")
        for lo, hi in blocks(texts):
            element, counts, _ = shingle_hashes(texts[lo:hi])
            element, weight, counts = bags(element, counts)
            ends = np.cumsum(counts)
            sets = [element[e - c : e].tobytes() + weight[e - c : e].tobytes() for e, c in zip(ends.tolist(), counts.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([keys.slice(lo, hi - lo), pa.array(sets, pa.binary())], names=["key", "shingles"])


def tallied(element: np.ndarray, weight: np.ndarray, counts: np.ndarray) -> list[bytes]:
    """The weighted set of each text as its mass (8 bytes) and a byte for each of a power of two places, at least two an element:
    the weight of the elements that fall there, 255 for that or more."""
    places = 1 << np.ceil(np.log2(np.maximum(2 * counts, PLACES))).astype(np.int64)
    ends = np.cumsum(places)
    text = owner(counts)
    at = (element & (places[text] - 1).astype(np.uint64)).astype(np.int64) + (ends - places)[text]
    flat = np.minimum(np.bincount(at, weights=weight, minlength=int(ends[-1]) if len(ends) else 0), 255).astype(np.uint8)
    mass = np.bincount(text, weights=weight, minlength=len(counts))
    return [m.tobytes() + flat[e - p : e].tobytes() for m, e, p in zip(mass, ends.tolist(), places.tolist(), strict=True)]


def tallies(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """key and tally of the documents of some keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, own = raw_texts(batch.column("text")), batch.column("key")
            for lo, hi in blocks(texts):
                element, counts, _ = shingle_hashes(texts[lo:hi])
                element, weight, counts = bags(element, counts)
                yield pa.RecordBatch.from_arrays([own.slice(lo, hi - lo), pa.array(tallied(element, weight, counts), pa.binary())], names=["key", "tally"])

    # ids alone, broadcast while few, so that texts are not dealt out for the sake of some of them
    wanted = F.broadcast(keys) if keys.count() <= BROADCAST_KEYS else keys
    return docs.select("key", "text").join(wanted, "key").mapInArrow(run, "key long, tally binary")


class Tallies:
    """Tallies of a block of texts, as a table for each number of places."""

    def __init__(self, packed: list[bytes]):
        self.mass = np.array([np.frombuffer(p, np.float64, 1)[0] for p in packed])
        self.places = np.array([len(p) - 8 for p in packed], np.int64)
        self.row, self.tables = np.zeros(len(packed), np.int64), {}
        for w in np.unique(self.places).tolist():
            own = np.flatnonzero(self.places == w)
            self.row[own] = np.arange(len(own))
            self.tables[w] = np.frombuffer(b"".join(packed[i] for i in own.tolist()), np.uint8).reshape(-1, w + 8)[:, 8:]

    def _at(self, some: np.ndarray, places: int) -> np.ndarray:
        """Tallies of some texts of one number of places, folded to fewer."""
        held = int(self.places[some[0]])
        found = self.tables[held][self.row[some]]
        if held == places:
            return found
        return np.minimum(found.reshape(len(some), -1, places).sum(axis=1, dtype=np.int64), 255).astype(np.uint8)

    def at_most(self, x: int, others: np.ndarray) -> np.ndarray:
        """What the exact similarity of a text to each of others cannot exceed: two sets share no more than their tallies do at each place."""
        common = np.minimum(self.mass[x], self.mass[others])
        for w in np.unique(self.places[others]).tolist():
            own = np.flatnonzero(self.places[others] == w)
            places = min(w, int(self.places[x]))
            mine = self._at(np.array([x]), places)
            step = max(1, TALLY_BYTES // w)
            for lo in range(0, len(own), step):
                part = own[lo : lo + step]
                both = np.minimum(self._at(others[part], places), mine)
                total = both.sum(axis=1, dtype=np.int64).astype(float)
                total[(both == 255).any(axis=1)] = np.inf  # either has that or more
                common[part] = np.minimum(common[part], total)
        return common / np.maximum(self.mass[x] + self.mass[others] - common, 1e-300)


def straggler_pairs(rows: DataFrame, known: DataFrame, width: int = WIDTH, threshold: float = THRESHOLD) -> DataFrame:
    """Pairs across components in buckets above ``SMALL`` that may reach the threshold, and whether more were held back.

    Signatures are compared in blocks: a bucket's members are split by a hash into blocks of about ``BLOCK``, and the
    members outside its largest component, in blocks as well, are sent to each of them. Only pairs that may reach the
    threshold by signatures and by tallies leave a task, only from the first large bucket that both are in, and of one
    component only the ``width`` nearest of each member; ``more`` marks members that had others. So a group of texts
    that share a template but are no links is refuted in the tasks. ``rows``: as of ``opened``; ``known``: key, short, tally.
    """
    placed = rows.filter(F.col("count") > SMALL).select("bucket", "key", "root")
    sizes = placed.groupBy("bucket", "root").agg(F.count("*").alias("n"))
    main = sizes.groupBy("bucket").agg(F.max(F.struct("n", "root")).alias("most"), F.sum("n").alias("all"))
    blocks_of = lambda n: F.ceil(n / BLOCK).cast("int")
    main = main.select("bucket", F.col("most.root").alias("main"), blocks_of(F.col("all")).alias("blocks"), blocks_of(F.col("all") - F.col("most.n")).alias("outer_blocks"))
    # at most one bucket per band
    lists = placed.groupBy("key").agg(F.array_sort(F.collect_list("bucket")).alias("buckets"))
    known = lists.join(known, "key")
    held = placed.join(main, "bucket").join(known, "key").withColumn("mark", F.xxhash64("key", "bucket")).withColumn("apart", F.col("root") != F.col("main"))
    columns = ["apart", "key", "root", "short", "tally", "buckets"]
    inner = held.select("bucket", F.pmod("mark", "blocks").alias("block"), F.explode(F.sequence(F.lit(0), F.col("outer_blocks") - 1)).alias("outer"), F.lit(False).alias("sent"), *columns)
    outer = held.filter("apart").select("bucket", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - F.lit(1).cast("long"))).alias("block"), F.pmod("mark", "outer_blocks").cast("int").alias("outer"), F.lit(True).alias("sent"), *columns)
    floor = threshold - _error(threshold)

    def compare(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        group = pa.Table.from_batches(held).combine_chunks()
        sent, apart = group.column("sent").to_numpy(), group.column("apart").to_numpy()
        key, root = group.column("key").to_numpy(), group.column("root").to_numpy()
        bucket = group.column("bucket")[0].as_py()
        sign = np.frombuffer(b"".join(group.column("short").to_pylist()), np.uint8).reshape(-1, COORDINATES)
        tally = Tallies(group.column("tally").to_pylist())
        mine = np.flatnonzero(~sent)
        out = []
        for x in np.flatnonzero(sent):
            # two that are both apart meet twice, and are compared once
            other = mine[(root[mine] != root[x]) & (~apart[mine] | (key[mine] > key[x]))]
            s = _similarity(sign[other], sign[x])
            near = np.flatnonzero(s > floor)
            near = near[tally.at_most(int(x), other[near]) >= threshold - 1e-9]
            own = group.column("buckets")[int(x)].values.to_numpy()
            given: dict[int, int] = {}
            for y in near[np.argsort(-s[near], kind="stable")].tolist():
                theirs = group.column("buckets")[int(other[y])].values.to_numpy()
                if np.intersect1d(own, theirs, assume_unique=True)[0] != bucket:
                    continue
                to = int(root[other[y]])
                given[to] = given.get(to, 0) + 1
                if given[to] <= width:
                    out.append((min(key[x], key[other[y]]), max(key[x], key[other[y]]), s[y], False))
                elif out[-1][3] is False:
                    out[-1] = (*out[-1][:3], True)
        columns = zip(*out, strict=True) if out else ([], [], [], [])
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.float64(), pa.bool_()), strict=True)], names=["a", "b", "similarity", "more"])

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, at = [], None
        for batch in batches:
            names = list(zip(*(batch.column(c).to_pylist() for c in ("bucket", "block", "outer")), strict=True))
            begin = 0
            for i in range(1, len(names) + 1):
                if i == len(names) or names[i] != names[begin]:
                    if held and at != names[begin]:
                        yield compare(held)
                        held = []
                    at = names[begin]
                    held.append(batch.slice(begin, i - begin))
                    begin = i
        if held:
            yield compare(held)

    tasks = parallelism(rows.sparkSession)
    dealt = inner.unionByName(outer).repartition(tasks, "bucket", "block", "outer").sortWithinPartitions("bucket", "block", "outer")
    found = dealt.mapInArrow(walk, "a long, b long, similarity double, more boolean")
    return found.groupBy("a", "b").agg(F.max("similarity").alias("similarity"), F.max("more").alias("more"))


def near_duplicate_classes(docs: DataFrame, folder: str, threshold: float = THRESHOLD) -> DataFrame:
    """key and class_id (the least key of the class) of every document. ``docs``: unique key and text.

    All intermediate tables are in ``folder``; ``*_pairs`` are the candidates of each round.
    """
    spark = docs.sparkSession
    table = stored(signed(docs), folder, "signatures")
    first = table.filter("name IS NOT NULL").groupBy("name").agg(F.min("key").alias("rep"))
    membership = stored(table.select("key", "name").join(first, "name", "left").select("key", F.coalesce("rep", "key").alias("rep")), folder, "membership")
    reps = membership.filter("key = rep").select("key")
    placed = table.filter("name IS NOT NULL").join(reps, "key", "left_semi")
    rows = placed.select("key", F.explode("bands").alias("bucket"))
    company = rows.groupBy("bucket").agg(F.count("*").alias("count")).filter("count > 1")
    shared = stored(rows.join(company, "bucket"), folder, "shared")
    short = table.select("key", "short")

    tested = roots = None

    def judge(pairs: DataFrame, name: str) -> None:
        """Finds the links among pairs that were not tested before, and moves the components on if there are any."""
        nonlocal tested, roots
        fresh = stored(pairs if tested is None else pairs.join(tested, ["a", "b"], "left_anti"), folder, f"{name}_pairs")
        tested = fresh.select("a", "b") if tested is None else tested.unionByName(fresh.select("a", "b"))
        if roots is not None and fresh.isEmpty():
            return
        guessed = fresh if "similarity" in fresh.columns else estimated(fresh, short, threshold)
        links = settled(guessed.select("a", "b", "similarity"), docs, folder, name, threshold)
        if roots is None:
            roots = stored(components(links, folder, f"{name}_step"), folder, f"{name}_roots")
        elif not links.isEmpty():
            known = roots.filter("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b"))
            roots = stored(components(links.unionByName(known), folder, f"{name}_step"), folder, f"{name}_roots")

    judge(first_pairs(shared), "first")
    left = stored(opened(shared, roots), folder, "second_open")
    if not left.isEmpty():
        judge(leader_pairs(left), "second")
        left = stored(opened(shared, roots), folder, "third_open")
        judge(small_pairs(left), "third")
        large, width, turn = left.filter(F.col("count") > SMALL).drop("root"), WIDTH, 0
        more = not large.isEmpty()
        while more:
            turn += 1
            # written, as the pass reads it several times
            open_rows = stored(opened(large, roots), folder, f"late_{turn}_open")
            known = short.join(tallies(docs, open_rows.select("key").distinct()), "key")
            late = stored(straggler_pairs(open_rows, known, width, threshold), folder, f"late_{turn}")
            judge(late.select("a", "b", "similarity"), f"late_{turn}")
            more, width = not late.filter("more").isEmpty(), width * WIDEN
    discarded(spark, folder, "signatures", "shared", "second_open", "third_open")
    return membership.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("key", F.coalesce("root", "rep").alias("class_id"))


def classes(documents: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id and class_id of every document."""
    folder = work_folder(documents.sparkSession)
    docs = keyed_whole(documents, folder)
    return docs.select("key", "doc_id").join(near_duplicate_classes(docs, folder, threshold), "key").select("doc_id", "class_id")


def one_of_each_class(documents: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents as they are, with only the first of each class."""
    folder = work_folder(documents.sparkSession)
    docs = keyed_whole(documents, folder)
    later = near_duplicate_classes(docs, folder, threshold).filter("key <> class_id").select("key")
    return docs.join(later, "key", "left_anti").select("whole.*")


#: All pairs that share a shingle, by exact weights, and the least id reached from each document.
CLASSES_SQL = """
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
g AS (SELECT doc_id, array_to_string(w[i + 1 : i + 5], ' ') AS shingle FROM (SELECT doc_id, w, unnest(range(greatest(len(w) - 4, 1))) AS i FROM d WHERE len(w) > 0)),
b AS MATERIALIZED (SELECT doc_id, shingle, count(*) AS n FROM g GROUP BY 1, 2),
t AS (SELECT doc_id, sum(n) AS n FROM b GROUP BY 1),
c AS (SELECT x.doc_id AS a, y.doc_id AS z, sum(least(x.n, y.n)) AS n FROM b x JOIN b y ON x.shingle = y.shingle AND x.doc_id <> y.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT c.a, c.z FROM c JOIN t s ON c.a = s.doc_id JOIN t u ON c.z = u.doc_id WHERE 10 * c.n >= 8 * (s.n + u.n - c.n)),
r AS (SELECT doc_id, doc_id AS reached FROM d UNION SELECT r.doc_id, l.z FROM r JOIN l ON r.reached = l.a)
SELECT doc_id, min(reached) AS class_id FROM r GROUP BY 1
"""
