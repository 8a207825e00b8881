"""Members of patterns as one bit for each pattern and row, and measures of relevance straight from the bits.

A table of members has a row for each pattern and row, and a join with a graph one for each pattern and edge; here a row
of the matrix is one row of bits, an edge is the bits that both its ends have, and only sums per pattern leave a task.
A graph whose edges are all pairs within groups is judged from the groups, without its edges, and one whose edges are pairs that
share groups a number of times is counted inside the tasks, for all such numbers at once. A task holds the bits of
all rows for a part of the patterns, and streams edges past them; there are more parts where they would not fit.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankweave.functions.statistics import fisher_upper
from rankweave.operators.kernel import member_bits
from rankweave.operators.miner import MiningResult
from rankweave.sources.work import written

#: Bytes of bits that a task holds, bytes that are joined at a time, and bytes of work that make a task of its own.
HELD_BYTES, STEP_BYTES, TASK_BYTES = 48 << 20, 8 << 20, 256 << 20
#: Row names that are broadcast at most.
BROADCAST_ROWS = 200_000
#: Graphs whose marks are drawn in one pass: a bit of a byte each.
MARKS = 8
#: Meetings of two ids that make a task of its own, and such tasks at most, as each gets the groups and the rows.
TASK_MEETINGS, MEETING_TASKS = 8 << 20, 32


def bit_totals(bits: np.ndarray) -> np.ndarray:
    """How many rows of a table of bytes have each bit, lowest bit of a byte first; full adders turn three rows into two."""
    total, weight = np.zeros(8 * bits.shape[1], np.int64), 1
    while len(bits):
        carried = []
        while len(bits) >= 3:
            k = len(bits) // 3
            a, b, c = bits[:k], bits[k : 2 * k], bits[2 * k : 3 * k]
            x = a ^ b
            carried.append((a & b) | (x & c))
            bits = np.concatenate([x ^ c, bits[3 * k :]])
        total += weight * np.unpackbits(bits, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        bits, weight = np.concatenate(carried) if carried else bits[:0], 2 * weight
    return total


def _table(column: pa.Array, width: int) -> np.ndarray:
    """The bytes of a column of equally long values, where they lie."""
    if not len(column) or not width:
        return np.zeros((len(column), width), np.uint8)
    _, ends, held = column.buffers()
    begin = np.frombuffer(ends, np.int32)[column.offset]
    return np.frombuffer(held, np.uint8, len(column) * width, begin).reshape(len(column), width)


def _found(total: np.ndarray, first: int, name: str) -> pa.RecordBatch:
    node = np.flatnonzero(total)
    return pa.RecordBatch.from_arrays([pa.array(node + first), pa.array(total[node])], names=["node", name])


class Meetings:
    """Pairs of different ids that share groups, and in how many. ``table``: id, group; graphs ask for a least number each."""

    def __init__(self, table: DataFrame):
        self.table, self.least = table, set()
        self._stored: DataFrame | None = None
        self._judged: tuple[PackedMembers, frozenset[int], DataFrame] | None = None

    def stored(self) -> DataFrame:
        if self._stored is None:
            known = self.table.filter(F.col("id").isNotNull() & F.col("group").isNotNull())
            self._stored = written(known.select(F.col("id").cast("string").alias("id"), "group").distinct())
        return self._stored

    def judged(self, packed: PackedMembers) -> DataFrame:
        """What ``PackedMembers.meetings`` finds, computed once for all graphs of these meetings."""
        held = self._judged
        if held is None or held[0] is not packed or not held[1] >= self.least:
            self._judged = held = (packed, frozenset(self.least), written(packed.meetings(self.stored(), sorted(self.least))))
        return held[2]


@dataclass
class Graph:
    """Interactions: ``edges`` (u < v), ``groups`` (id, group), whose edges are all pairs of different ids of a group, or
    ``meetings``, whose edges are the pairs that share ``least`` groups."""

    edges: DataFrame | None = None
    groups: DataFrame | None = None
    meetings: Meetings | None = None
    least: int = 1

    def __post_init__(self):
        if self.meetings is not None:
            self.meetings.least.add(self.least)

    def stored(self) -> Graph:
        """The same, computed once."""
        if self.meetings is not None:
            self.meetings.stored()
            return self
        if self.groups is None:
            return Graph(written(self.edges.select("u", "v")))
        known = self.groups.filter(F.col("id").isNotNull() & F.col("group").isNotNull())
        return Graph(groups=written(known.groupBy(F.col("id").cast("string").alias("id"), F.to_json(F.struct("group")).alias("group")).agg(F.count("*").alias("times"))))

    def n_edges(self) -> int:
        if self.groups is None:
            return self.edges.count()
        pairs = self.groups.groupBy("group").agg(((F.sum("times") * F.sum("times") - F.sum(F.col("times") * F.col("times"))) / 2).cast("long").alias("n"))
        return pairs.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]

    def ends(self) -> DataFrame:
        """row_id of all rows that interact."""
        if self.groups is None:
            return self.edges.select(F.explode(F.array("u", "v")).alias("row_id")).filter("row_id IS NOT NULL").distinct()
        several = self.groups.groupBy("group").agg(F.count("*").alias("n")).filter("n > 1")
        return self.groups.join(several, "group").select(F.col("id").alias("row_id")).distinct()


class PackedMembers:
    """Rows as ``at``, ``row_id`` and ``bits``; ``spans`` says which bits are whose: result, label, its first bit."""

    def __init__(self, found: list[tuple[MiningResult, float, str]]):
        """``found``: a result, an inclusion threshold and a label; those of one result follow each other."""
        self.spark: SparkSession = found[0][0].spark
        self.spans, parts, self.width = [], [], 0
        for result, threshold, label in found:
            if not parts or parts[-1][0] is not result:
                parts.append((result, []))
            parts[-1][1].append(threshold)
            self.spans.append((result, label, 8 * self.width))
            self.width += (sum(len(x.patterns) for x in result.levels) + 7) // 8
        if all(result.rows is parts[0][0].rows for result, _ in parts):  # models of one table: a row has all its bits at once
            joined = member_bits(parts[0][0].rows, [(result.plan(), thresholds) for result, thresholds in parts])
        else:
            tables = [result.member_bits(thresholds).select(F.lit(i).alias("part"), "row_id", "bits") for i, (result, thresholds) in enumerate(parts)]
            together = reduce(DataFrame.unionByName, tables).groupBy("row_id").agg(F.array_sort(F.collect_list(F.struct("part", "bits"))).alias("parts"))
            joined = together.select("row_id", F.aggregate("parts", F.lit(b""), lambda s, x: F.concat(s, x["bits"])).alias("bits"))
        self.rows = written(joined.withColumn("at", F.monotonically_increasing_id()))
        self.n = self.rows.count()

    def labels(self) -> DataFrame:
        """first, last, model, len: the bits of each model and length."""
        out = []
        for result, label, at in self.spans:
            for level in result.levels:
                out.append((label, level.length, at, at + len(level.patterns) - 1))
                at += len(level.patterns)
        return self.spark.createDataFrame(out, "model string, len int, first long, last long")

    def named(self, judged: DataFrame) -> DataFrame:
        """``judged`` with the model and length of each node; the labels are a few rows."""
        labels = F.broadcast(self.labels())
        return judged.join(labels, F.col("node").between(F.col("first"), F.col("last"))).drop("first", "last")

    def nodes(self, nodes: list[tuple], schema: pa.Schema) -> DataFrame:
        columns = list(zip(*nodes, strict=True)) or [[] for _ in schema]
        return self.spark.createDataFrame(pa.table([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema))

    def reaching(self, shares: list[float], threshold) -> DataFrame:
        """rho, node of the patterns that reach each share."""
        out = []
        for s in shares:
            for result, _, at in self.spans:
                enough = {length: set(own) for length, own in _by_length(result.reaching(threshold(s))).items()}
                for level in result.levels:
                    held = enough.get(level.length, set())
                    out += [(s, at + i) for i, p in enumerate(level.patterns) if "<".join(result.named(p)) in held]
                    at += len(level.patterns)
        return self.nodes(out, pa.schema([("rho", pa.float64()), ("node", pa.int64())]))

    def patterns(self) -> DataFrame:
        """node, pattern."""
        out = []
        for result, _, at in self.spans:
            names = ["<".join(result.named(p)) for level in result.levels for p in level.patterns]
            out += [(at + i, p) for i, p in enumerate(names)]
        return self.nodes(out, pa.schema([("node", pa.int64()), ("pattern", pa.string())]))

    # ---- counts -----------------------------------------------------------------------------------------------------

    def sizes(self) -> DataFrame:
        """node and size, of patterns with members."""
        width = self.width

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros(8 * width, np.int64)
            for batch in batches:
                for part in _steps(_table(batch.column("bits"), width)):
                    total += bit_totals(part)
            yield _found(total, 0, "size")

        return self.rows.select("bits").mapInArrow(run, "node long, size long").groupBy("node").agg(F.sum("size").alias("size"))

    def inner_edges(self, graph: Graph) -> DataFrame:
        """node and inner_edges, of patterns with edges between members. ``graph``: as stored."""
        if graph.meetings is not None:
            found = self._of_meetings(graph).filter("node >= 0").select("node", F.col("n").alias("inner"))
        else:
            found = self._inner_of_edges(graph.edges) if graph.groups is None else self._inner_of_groups(graph.groups)
        return found.groupBy("node").agg(F.sum("inner").alias("inner_edges"))

    def n_edges(self, graph: Graph) -> int:
        if graph.meetings is None:
            return graph.n_edges()
        return self._of_meetings(graph).filter("node = -1").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]

    def ends(self, graph: Graph) -> DataFrame:
        """row_id of the rows that interact."""
        if graph.meetings is None:
            return graph.ends().join(self._few(self.rows.select("row_id")), "row_id", "left_semi")
        met = self._of_meetings(graph).filter("at IS NOT NULL").select("at").distinct()
        return self.rows.select("at", "row_id").join(self._few(met), "at", "left_semi").select("row_id")

    def _of_meetings(self, graph: Graph) -> DataFrame:
        return graph.meetings.judged(self).filter(F.col("least") == graph.least)

    def meetings(self, table: DataFrame, least: list[int]) -> DataFrame:
        """least, node, at, n, to be added up: edges between the members of a node, all edges (node -1), and ``at`` of rows that have one.

        ``table``: different ids and groups. A task has all groups and the bits of all rows for a part of the patterns,
        and counts for some ids how many groups each other one shares; a pair is an edge of the last of ``least`` it
        reaches, and of those before it.
        """
        width = self.width
        at = self._few(self.rows.select(F.col("row_id").alias("id"), "at"))
        ids = table.select("id").distinct().join(at, "id", "left")
        # ids that are no row of the matrix have numbers beyond those of rows
        keys = written(ids.select("id", F.coalesce("at", F.lit(1 << 62) + F.monotonically_increasing_id()).alias("key")))
        lists = written(table.join(keys.hint("merge"), "id").groupBy("group").agg(F.collect_list("key").alias("keys")).filter("size(keys) > 1").select("keys"))
        met = lists.agg(F.sum(F.size("keys").cast("double") * F.size("keys"))).first()[0] or 0
        tasks = int(min(int(self.spark.conf.get("spark.sql.shuffle.partitions")), MEETING_TASKS, met // TASK_MEETINGS + 1))
        step = max(1, HELD_BYTES // max(1, self.n))
        slices = max(1, -(-width // step))
        every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
        rows = self.rows.select("at", "bits", every(slices).alias("slice")).select("at", F.expr(f"substring(bits, slice * {step} + 1, {step})").alias("bits"), F.lit(None).cast("array<long>").alias("keys"), "slice", every(tasks).alias("task"))
        sent = lists.select(F.lit(None).cast("long").alias("at"), F.lit(None).cast("binary").alias("bits"), "keys", every(slices).alias("slice")).select("at", "bits", "keys", "slice", every(tasks).alias("task"))
        dealt = rows.unionByName(sent).repartitionById(slices * tasks, F.col("slice") * tasks + F.col("task"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names, held, keys_, lengths, place = [], [], [], [], None
            for batch in batches:
                if not batch.num_rows:
                    continue
                place = batch.column("slice")[0].as_py(), batch.column("task")[0].as_py()
                own = batch.filter(batch.column("at").is_valid())
                names.append(own.column("at").to_numpy())
                held += own.column("bits").to_pylist()
                groups_ = batch.filter(batch.column("at").is_null()).column("keys")
                keys_.append(groups_.flatten().to_numpy())
                lengths.append(np.diff(groups_.offsets.to_numpy()))
            if place is None:
                return
            slice_, task = place
            names, keys_, lengths = np.concatenate(names), np.concatenate(keys_), np.concatenate(lengths)
            bits = np.frombuffer(b"".join(held), np.uint8).reshape(len(names), -1) if held else np.zeros((0, 0), np.uint8)
            known, members = np.unique(keys_, return_inverse=True)
            begins = np.concatenate([[0], np.cumsum(lengths)])
            by_id = np.argsort(members, kind="stable")
            group_of, first = np.repeat(np.arange(len(lengths)), lengths)[by_id], np.searchsorted(members[by_id], np.arange(len(known) + 1))
            order = np.argsort(names)
            spot = np.minimum(np.searchsorted(names[order], known), max(0, len(names) - 1))
            row = np.where(names[order][spot] == known, order[spot], -1) if len(names) else np.full(len(known), -1)
            cuts = np.array(least)
            inner, n_edges = np.zeros((len(least), 8 * bits.shape[1]), np.int64), np.zeros(len(least), np.int64)
            met_, some, waiting = np.zeros((len(least), len(known)), bool), [], 0

            def judged() -> None:
                a, b, n = (np.concatenate(x) for x in zip(*some, strict=True))
                reached = np.searchsorted(cuts, n, side="right") - 1
                for j in range(len(cuts)):
                    u, v = a[reached == j], b[reached == j]
                    n_edges[j] += len(u)
                    met_[j, u] = met_[j, v] = True
                    u, v = row[u], row[v]
                    inside = (u >= 0) & (v >= 0)
                    u, v = u[inside], v[inside]
                    for lo, hi in _ranges(len(u), bits.shape[1]):
                        inner[j] += bit_totals(bits[u[lo:hi]] & bits[v[lo:hi]])

            for i in range(task, len(known), tasks):
                shared = np.concatenate([members[begins[g] : begins[g + 1]] for g in group_of[first[i] : first[i + 1]].tolist()])
                counts = np.bincount(shared, minlength=len(known))[i + 1 :]
                found = np.flatnonzero(counts >= cuts[0])
                some.append((np.full(len(found), i), found + (i + 1), counts[found]))
                waiting += len(found)
                if waiting * max(8, bits.shape[1]) > STEP_BYTES:
                    judged()
                    some, waiting = [], 0
            if some:
                judged()
            for j, k in enumerate(least):
                total = inner[j:].sum(axis=0)
                node = np.flatnonzero(total)
                ends = known[met_[j:].any(axis=0) & (row >= 0)] if not slice_ else known[:0]
                nodes = np.concatenate([node + 8 * step * slice_, [-1] if not slice_ else [], np.full(len(ends), -2)]).astype(np.int64)
                n = np.concatenate([total[node], [n_edges[j:].sum()] if not slice_ else [], np.ones(len(ends))]).astype(np.int64)
                where = pa.concat_arrays([pa.nulls(len(nodes) - len(ends), pa.int64()), pa.array(ends, pa.int64())])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(nodes), k, np.int32)), pa.array(nodes), where, pa.array(n)], names=["least", "node", "at", "n"])

        return dealt.mapInArrow(run, "least int, node long, at long, n long")

    def _few(self, table: DataFrame) -> DataFrame:
        """A table of at most one row a row of the matrix: broadcast where these are few, and never because its file is small."""
        return F.broadcast(table) if self.n <= BROADCAST_ROWS else table.hint("merge")

    def _inner_of_groups(self, groups: DataFrame) -> DataFrame:
        width = self.width
        placed = groups.join(self._few(self.rows.select(F.col("row_id").alias("id"), "at")), "id").select("at", "group", "times")
        tasks = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        dealt = self.rows.select("at", "bits").join(placed.hint("merge"), "at").select("group", "times", "bits").repartition(tasks, "group").sortWithinPartitions("group")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            inner, at = np.zeros(8 * width, np.int64), None
            once, twice = np.zeros(8 * width, np.int64), np.zeros(8 * width, np.int64)
            for batch in batches:
                names, times = np.array(batch.column("group").to_pylist(), object), batch.column("times").to_numpy()
                ends = [*(np.flatnonzero(names[1:] != names[:-1]) + 1).tolist(), len(names)] if len(names) else []
                bits, begin = _table(batch.column("bits"), width), 0
                for end in ends:
                    if names[begin] != at:
                        inner += (once * once - twice) // 2
                        once[:], twice[:], at = 0, 0, names[begin]
                    own = times[begin:end]
                    for t in np.unique(own).tolist():
                        total = sum(bit_totals(x) for x in _steps(bits[begin:end][own == t]))
                        once += t * total
                        twice += t * t * total
                    begin = end
            inner += (once * once - twice) // 2
            yield _found(inner, 0, "inner")

        return dealt.mapInArrow(run, "node long, inner long")

    def _parts(self, n_edges: int) -> tuple[int, int]:
        """Parts of the patterns and of the edges, so that tasks hold little, are enough, and little is sent to them."""
        tasks = min(int(self.spark.conf.get("spark.sql.shuffle.partitions")), -(-n_edges * self.width // TASK_BYTES) or 1)
        least, best = max(1, -(-self.n * self.width // HELD_BYTES)), None
        slices = least
        while slices <= max(tasks, least) and slices <= max(1, self.width):
            chunks = max(1, -(-tasks // slices))
            sent = self.n * (self.width + 16 * slices) * chunks + 16 * n_edges * slices
            if best is None or sent < best[0]:
                best = (sent, slices, chunks)
            slices *= 2
        return best[1:] if best else (max(1, self.width), 1)

    def _inner_of_edges(self, edges: DataFrame) -> DataFrame:
        end = lambda name, to: self._few(self.rows.select(F.col("row_id").alias(name), F.col("at").alias(to)))
        ends = written(edges.select("u", "v").join(end("u", "a"), "u").join(end("v", "b"), "v").select("a", "b"))
        slices, chunks = self._parts(ends.count())
        step = -(-self.width // slices)
        slices = -(-self.width // step) if step else 1
        every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
        rows = self.rows.select("at", "bits", every(slices).alias("slice")).select(F.col("at").alias("a"), F.lit(None).cast("long").alias("b"), F.expr(f"substring(bits, slice * {step} + 1, {step})").alias("bits"), "slice", every(chunks).alias("chunk"))
        sent = ends.select("a", "b", F.lit(None).cast("binary").alias("bits"), every(slices).alias("slice"), F.pmod(F.xxhash64("a"), F.lit(chunks)).cast("int").alias("chunk"))
        cell = rows.unionByName(sent).withColumn("cell", F.col("slice") * chunks + F.col("chunk")).drop("chunk")
        dealt = cell.repartitionById(slices * chunks, F.col("cell")).sortWithinPartitions(F.col("b").asc_nulls_first())

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names, held, bits, total, part = [], [], None, None, 0
            for batch in batches:
                own = batch.column("b").null_count
                if own:
                    part = batch.column("slice")[0].as_py()
                    names.append(batch.column("a").slice(0, own).to_numpy())
                    held.append(b"".join(batch.column("bits").slice(0, own).to_pylist()))
                if own == batch.num_rows:
                    continue
                if bits is None:
                    names = np.concatenate(names)
                    bits = np.frombuffer(b"".join(held), np.uint8).reshape(len(names), -1)
                    held = None
                    order = np.argsort(names)
                    names, total = names[order], np.zeros(8 * bits.shape[1], np.int64)
                a, b = (order[np.searchsorted(names, batch.column(c).slice(own).to_numpy())] for c in ("a", "b"))
                for lo, hi in _ranges(len(a), bits.shape[1]):
                    total += bit_totals(bits[a[lo:hi]] & bits[b[lo:hi]])
            if total is not None:
                yield _found(total, 8 * step * part, "inner")

        return dealt.select("a", "b", "bits", "slice").mapInArrow(run, "node long, inner long")

    # ---- measures ---------------------------------------------------------------------------------------------------

    def within(self, graph: Graph, sizes: DataFrame | None = None) -> DataFrame:
        """node, size, inner_edges of every pattern with members."""
        inner = self.inner_edges(graph)
        return (self.sizes() if sizes is None else sizes).join(inner, "node", "left").withColumn("inner_edges", F.coalesce("inner_edges", F.lit(0)))

    def odds(self, graph: Graph, sizes: DataFrame | None = None) -> DataFrame:
        """node, size and odds ratio, null where no rows interact or a pattern has one member."""
        n_edges, pairs = self.n_edges(graph), self.n * (self.n - 1) / 2
        found = self.within(graph, sizes).withColumn("within", F.when(F.col("size") > 1, F.col("inner_edges") / (F.col("size") * (F.col("size") - 1) / 2)))
        return found.select("node", "size", (F.col("within") / F.lit(n_edges / pairs) if n_edges and pairs else F.lit(None).cast("double")).alias("odds"))

    def pair_significance(self, graph: Graph) -> DataFrame:
        """node, size, inner_edges and the upper-tail p of as many interacting pairs among a pattern's pairs, against all pairs of rows."""
        found = self.within(graph).filter("size > 1").withColumn("pairs", (F.col("size") * (F.col("size") - 1) / 2).cast("long"))
        p = fisher_upper(F.lit(self.n * (self.n - 1) // 2), F.lit(self.n_edges(graph)), F.col("pairs"), F.col("inner_edges"))
        return found.select("node", "size", "inner_edges", p.alias("p"))

    def marked_samples(self, graphs: list[Graph], samples: list[int], seed: int = 1) -> tuple[DataFrame, list[int]]:
        """node, sample, graph (its place), marked: rows that interact among the first ``sample`` members by a hash of seed and row, of
        patterns that have as many; and the interacting rows of the matrix for each graph. Up to ``MARKS`` graphs."""
        width, most, counts, places = self.width, max(samples), list(samples), range(len(graphs))
        rows = self.rows.select("row_id", "bits")
        for g, graph in enumerate(graphs):
            ends = self.ends(graph).withColumn(f"mark_{g}", F.lit(1 << g))
            rows = rows.join(self._few(ends), "row_id", "left")
        mark = sum((F.coalesce(f"mark_{g}", F.lit(0)) for g in places), F.lit(0))
        drawn = [F.md5(F.concat_ws("|", F.lit(str(seed)), "row_id").cast("binary")), F.col("row_id")]
        marked = rows.select("row_id", "bits", mark.alias("mark"), drawn[0].alias("drawn"))
        tasks = int(min(int(self.spark.conf.get("spark.sql.shuffle.partitions")), self.n * self.width // STEP_BYTES + 1))
        ordered = marked.repartitionByRange(tasks, "drawn", "row_id").sortWithinPartitions("drawn", "row_id").select("bits", "mark", F.spark_partition_id().alias("part"))

        def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            size, marks, part = np.zeros(8 * width, np.int64), np.zeros((8 * width, most), np.uint8), 0
            for batch in batches:
                if not batch.num_rows:
                    continue
                part = batch.column("part")[0].as_py()
                bits, mark = _table(batch.column("bits"), width), batch.column("mark").to_numpy().astype(np.uint8)
                for lo, hi in _ranges(len(bits), 16 * width):
                    still = np.flatnonzero(size < most)
                    if len(still):
                        flags = np.unpackbits(bits[lo:hi], axis=1, bitorder="little")[:, still]
                        place = np.cumsum(flags, axis=0, dtype=np.int64) + (size[still] - 1)
                        row, at = np.nonzero((flags > 0) & (place < most))
                        marks[still[at], place[row, at]] = mark[lo:hi][row]
                    size += bit_totals(bits[lo:hi])
            node = np.flatnonzero(size)
            taken = np.minimum(size[node], most).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(np.full(len(node), part, np.int32)), pa.array(size[node]), pa.array([marks[i, :k].tobytes() for i, k in zip(node.tolist(), taken, strict=True)], pa.binary())], names=["node", "part", "size", "marks"])

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                node, size = batch.column("node").to_numpy(), batch.column("size").to_numpy()
                for n in counts:
                    enough = np.flatnonzero(size >= n)
                    held = np.frombuffer(b"".join(m[:n] for m in batch.column("marks").take(pa.array(enough)).to_pylist()), np.uint8).reshape(-1, n)
                    for g in places:
                        yield pa.RecordBatch.from_arrays([pa.array(node[enough]), pa.array(np.full(len(enough), n, np.int32)), pa.array(np.full(len(enough), g, np.int32)), pa.array(((held >> g) & 1).sum(axis=1, dtype=np.int64))], names=["node", "sample", "graph", "marked"])

        pieces = ordered.mapInArrow(first, "node long, part int, size long, marks binary")
        whole = pieces.groupBy("node").agg(F.sum("size").alias("size"), F.array_sort(F.collect_list(F.struct("part", "marks"))).alias("pieces"))
        joined = whole.select("node", "size", F.aggregate("pieces", F.lit(b""), lambda s, x: F.concat(s, x["marks"])).alias("marks"))
        totals = marked.agg(*[F.sum(F.shiftright("mark", g).bitwiseAND(F.lit(1))).alias(f"n_{g}") for g in places]).first()
        return joined.mapInArrow(count, "node long, sample int, graph int, marked long"), [t or 0 for t in totals]

    def significant(self, counted: DataFrame, n_marked: list[int], cut: float = 0.01) -> DataFrame:
        """``counted`` (sample, graph, marked, n patterns) with ``share`` 1 where the upper tail is below the cut: few rows, as a sample is small."""
        cases = counted.select("sample", "graph", "marked").distinct()
        known = self.spark.createDataFrame(list(enumerate(n_marked)), "graph int, n_marked long")
        p = fisher_upper(F.lit(self.n), F.col("n_marked"), F.col("sample"), F.col("marked"))
        return counted.join(F.broadcast(cases.join(F.broadcast(known), "graph").select("sample", "graph", "marked", F.when(p < cut, 1).otherwise(0).alias("share"))), ["sample", "graph", "marked"])


def _by_length(pairs: list[tuple[int, str]]) -> dict[int, list[str]]:
    out: dict[int, list[str]] = {}
    for length, name in pairs:
        out.setdefault(length, []).append(name)
    return out


def _ranges(n: int, width: int) -> Iterator[tuple[int, int]]:
    step = max(1, STEP_BYTES // max(1, width))
    for lo in range(0, n, step):
        yield lo, min(n, lo + step)


def _steps(table: np.ndarray) -> Iterator[np.ndarray]:
    for lo, hi in _ranges(len(table), table.shape[1]):
        yield table[lo:hi]
