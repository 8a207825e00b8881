"""Benchmark decontamination as a prefix-filtered set join, in DataFrame operations only.

Every item is a set of windows of ``WINDOW`` consecutive words (one window of all words where it has fewer), and a
window is an ordered set of shingles of ``SHINGLE`` words. Exact containment needs all of a window's shingles, so
its necessary prefix under any order is one shingle: the rarest, by counts over all documents. Documents are
joined to windows on that shingle alone; length and positional bounds and the comparison of the window's words
with the document's words at the same place are part of the join condition, inside generated code.

The benchmark's side is broadcast while it is small (its size is counted first); beyond ``BROADCAST_BYTES`` the join
is a shuffle on narrow rows, and candidates are verified against the documents by a second join.

Words are those of the text with A-Z lower-cased. Defined cases: null text has no words; a null item_id counts as
empty text; items without words have no windows; an empty benchmark leaves every document clean; repeated rows and
null ids are rows of their own; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import keyed_whole, stored, with_keys, work_folder

WINDOW, SHINGLE, BROADCAST_BYTES = 10, 3, 64 << 20
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.translate(F.coalesce(text.cast("string"), F.lit("")), _UPPER, _LOWER), F.lit(WORD), F.lit(0))


def _shingle(words: str, at: str, size: int) -> Column:
    """Hash of ``size`` words from place ``at`` (a SQL expression)."""
    return F.expr(f"xxhash64({size}, {', '.join(f'get({words}, {at} + {i})' for i in range(size))})")


def benchmark_windows(benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """Distinct windows with the items they come from."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), words_of(F.col("text")).alias("words")).filter(F.size("words") > 0)
    starts = F.explode(F.sequence(F.lit(0), F.greatest(F.size("words") - window, F.lit(0)))).alias("at")
    return items.select("item", "words", starts).select("item", F.slice("words", F.col("at") + 1, window).alias("win")).groupBy("win").agg(F.collect_set("item").alias("items"))


def _window_shingles(windows: DataFrame, shingle: int) -> DataFrame:
    """Each window with each of its shingles."""
    size = F.least(F.size("win"), F.lit(shingle))
    rows = windows.select("*", size.alias("s")).select("*", F.explode(F.sequence(F.lit(0), F.size("win") - F.col("s"))).alias("off"))
    key = reduce(lambda rest, k: F.when(F.col("s") == k, _shingle("win", "off", k)).otherwise(rest), range(1, shingle + 1), F.lit(None).cast("long"))
    return rows.withColumn("key", key)


def _places(docs: DataFrame, sizes: list[int], first: int) -> DataFrame:
    """Every place of every document from ``first`` with its shingle (of each size in use); -1 is a place without one."""
    k = len(sizes)
    rows = docs.select("row", "doc_id", "n", "words", F.explode(F.sequence(F.lit(first), F.greatest(F.col("n") * k - 1, F.lit(first)))).alias("ordinal"))
    at = "ordinal" if k == 1 else f"ordinal div {k}"
    rows = rows.withColumn("pos", F.expr(f"if(ordinal < 0, -1, cast({at} as int))"))
    key = F.lit(None).cast("long")
    for i, size in enumerate(sizes):
        key = F.when((F.col("pos") >= 0) & (F.col("pos") + size <= F.col("n")) & ((F.col("ordinal") % k == i) if k > 1 else F.lit(True)), _shingle("words", "pos", size)).otherwise(key)
    return rows.withColumn("key", key)


def prepared(keyed: DataFrame) -> DataFrame:
    """``keyed``: key (unique), doc_id and text."""
    return keyed.select(F.col("key").alias("row"), "doc_id", words_of(F.col("text")).alias("words")).withColumn("n", F.size("words"))


def anchored_windows(docs: DataFrame, benchmark: DataFrame, folder: str, window: int, shingle: int, bound: int) -> DataFrame | None:
    """Windows with their rarest shingle (``key`` at ``off``); those with a shingle that no document has are left out."""
    windows = stored(_window_shingles(benchmark_windows(benchmark, window), shingle), folder, "windows")
    sizes = sorted(r[0] for r in windows.select("s").distinct().collect())  # at most SHINGLE values
    if not sizes:
        return None
    keys = windows.select("key").distinct().withColumnRenamed("key", "wanted")
    small = keys.count() * 16 <= bound
    seen = _places(docs, sizes, 0).select("key").join(F.broadcast(keys) if small else keys, F.col("key") == F.col("wanted")).groupBy("key").agg(F.count("*").alias("frequency"))
    ranked = windows.join(seen, "key", "left").groupBy("win").agg(
        F.min(F.struct(F.coalesce("frequency", F.lit(0)).alias("frequency"), "off", "key", "s")).alias("rarest"), F.first("items").alias("items")
    )
    return stored(ranked.filter("rarest.frequency > 0").select("rarest.key", "rarest.off", "rarest.s", F.size("win").alias("len"), "win", "items"), folder, "anchors")


def find_contamination(documents: DataFrame, benchmark: DataFrame, window: int = WINDOW, shingle: int = SHINGLE, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    folder = work_folder(documents.sparkSession)
    keyed = with_keys(documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), folder)
    return _found(keyed, benchmark, folder, window, shingle, broadcast_bytes).drop("row")


def clean_documents(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents as they are, without those that hold a window of the benchmark."""
    folder = work_folder(documents.sparkSession)
    keyed = keyed_whole(documents, folder)
    dirty = _found(keyed, benchmark, folder, WINDOW, SHINGLE, BROADCAST_BYTES).filter("contaminated").select(F.col("row").alias("key"))
    return keyed.join(dirty, "key", "left_anti").select("whole.*")


def _found(keyed: DataFrame, benchmark: DataFrame, folder: str, window: int, shingle: int, broadcast_bytes: int) -> DataFrame:
    docs = prepared(keyed)
    anchors = anchored_windows(docs, benchmark, folder, window, shingle, broadcast_bytes)
    if anchors is None:
        found = docs.select("row", "doc_id", "n", F.lit(None).cast("int").alias("start"), F.lit(None).cast("int").alias("len"), F.array().cast("array<string>").alias("items"))
        return _summary(found)
    sizes = sorted(r[0] for r in anchors.select("s").distinct().collect()) or [shingle]
    bytes_ = anchors.agg(F.coalesce(F.sum(F.octet_length(F.concat_ws(" ", "win")) + F.octet_length(F.concat_ws(" ", "items")) + 200), F.lit(0))).first()[0]
    anchors = anchors.drop("s").withColumnRenamed("key", "anchor")
    start = F.col("pos") - F.col("off")
    bounds = (start >= 0) & (start + F.col("len") <= F.col("n"))
    equal = F.expr("slice(words, if(pos < off, 0, pos - off) + 1, len) = win")
    if bytes_ <= broadcast_bytes:
        # place -1 carries every document, hit or not, through the join
        hits = _places(docs, sizes, -1).join(F.broadcast(anchors), (F.col("key") == F.col("anchor")) & bounds & equal, "left").filter(F.col("win").isNotNull() | (F.col("pos") < 0))
        return _summary(hits.select("row", "doc_id", "n", F.when(F.col("win").isNotNull(), start).alias("start"), "len", "items"))
    candidates = _places(docs, sizes, 0).select("row", "doc_id", "n", "pos", "key").join(anchors, (F.col("key") == F.col("anchor")) & bounds)
    verified = candidates.join(docs.select("row", "words"), "row").filter(equal).select("row", "doc_id", "n", start.alias("start"), "len", "items")
    every = docs.select("row", "doc_id", "n", F.lit(None).cast("int").alias("start"), F.lit(None).cast("int").alias("len"), F.lit(None).cast("array<string>").alias("items"))
    return _summary(every.unionByName(verified))


def _summary(hits: DataFrame) -> DataFrame:
    """One row per document; the runs of one document are bounded by its own length."""
    runs = F.when(F.col("start").isNotNull(), F.struct(F.col("start").cast("long").alias("start"), F.col("len").cast("long").alias("len")))
    grouped = hits.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.max("n").alias("n"), F.collect_set(runs).alias("runs"), F.collect_set("items").alias("item_lists"))
    covered = F.expr(
        "aggregate(array_sort(runs), named_struct('n', 0L, 'until', 0L), (a, r) -> named_struct("
        "'n', a.n + greatest(0L, r.start + r.len - greatest(r.start, a.until)), 'until', greatest(a.until, r.start + r.len)), a -> a.n)"
    )
    named = grouped.select("row", "doc_id", F.col("n").cast("long").alias("n_words"), covered.alias("n_hit"), F.array_sort(F.array_distinct(F.flatten("item_lists"))).alias("items"))
    return named.select(
        "row", "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


CONTAMINATION_SQL = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT item_id::VARCHAR AS item, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item, least(len(w), {WINDOW}) AS n, array_to_string(w[i + 1 : i + least(len(w), {WINDOW})], ' ') AS win
  FROM (SELECT item, w, unnest(range(greatest(len(w) - {WINDOW}, 0) + 1)) AS i FROM b WHERE len(w) > 0)),
s AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, i, n, array_to_string(w[i + 1 : i + n], ' ') AS win
  FROM (SELECT doc_id, w, n, unnest(range(len(w) - n + 1)) AS i FROM d, s WHERE len(w) >= n)),
h AS (SELECT dw.doc_id, dw.i, dw.n, bw.item FROM dw JOIN bw ON dw.win = bw.win AND dw.n = bw.n),
c AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + n)) AS p FROM h) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM h) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(c.n_hit, 0)::BIGINT AS n_hit, coalesce(t.n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(t.items, '')) AS items_sha256, coalesce(c.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN t USING (doc_id)
"""
