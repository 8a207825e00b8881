"""Extendible hashing of documents into shards below a byte limit, in DataFrame operations only.

A document's key is 60 bits of the md5 of its id. The directory is indexed by the leading bits of the key. A
bucket that holds more bytes than the limit splits on its next bit; buckets within the limit never do. Bytes are
first summed per cell of ``STEP`` further bits (map-side combined), then the tree above those cells is folded up
and the shallowest prefix that fits is taken. Only cells still too large go on to the next ``STEP`` bits.

Defined cases: null text has no bytes; a null id is a key of its own. Rows with one key cannot be told apart by
hashing: a bucket that is one key, or one document above the limit, stays whole and is marked ``oversized``.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import stored, work_folder

BITS, STEP = 60, 12
#: Bytes of a shard in production use.
SHARD_BYTES = 64 << 20
#: A directory of so many cells is sent to all executors; a larger one is joined by a shuffle.
BROADCAST_CELLS = 1 << 17


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, 60-bit key and bytes of every row."""
    name = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")).cast("binary"))
    return docs.select(
        F.col("doc_id"), F.conv(F.substring(name, 1, 15), 16, 10).cast("long").alias("key"),
        F.coalesce(F.octet_length(F.col("text").cast("string")), F.lit(0)).cast("long").alias("n_bytes"),
    )


def directory(rows: DataFrame, limit: int, folder: str) -> DataFrame:
    """One row per cell: the cell, its depth, and depth, bytes and fit of the shard it belongs to."""
    levels, depth, open_rows = [], 0, rows
    while True:
        last = depth + STEP
        cells = open_rows.groupBy(F.shiftrightunsigned("key", BITS - last).alias("cell")).agg(F.sum("n_bytes").alias("bytes"), F.countDistinct("key").alias("keys")) if last == BITS else (
            open_rows.groupBy(F.shiftrightunsigned("key", BITS - last).alias("cell")).agg(F.sum("n_bytes").alias("bytes"))
        )
        cells = stored(cells, folder, f"cells{last}")
        # every prefix above the cells, from one bit longer than the last round's cells
        first = depth if depth == 0 else depth + 1
        tree = cells.select("*", F.explode(F.sequence(F.lit(first), F.lit(last))).alias("depth")).withColumn("prefix", F.expr(f"shiftrightunsigned(cell, {last} - depth)"))
        sums = tree.groupBy("depth", "prefix").agg(F.sum("bytes").alias("shard_bytes"))
        fits = tree.join(sums, ["depth", "prefix"]).filter((F.col("shard_bytes") <= limit) | (F.lit(last) == BITS) & (F.col("depth") == BITS))
        chosen = fits.groupBy("cell").agg(F.min(F.struct("depth", "prefix", "shard_bytes")).alias("s"))
        level = stored(
            cells.join(chosen, "cell", "left").select("cell", F.lit(last).alias("cell_depth"), F.col("s.depth").alias("local_depth"), F.col("s.prefix").alias("prefix"), F.col("s.shard_bytes").alias("shard_bytes")),
            folder, f"level{last}",
        )
        levels.append(level.filter("local_depth IS NOT NULL"))
        unresolved = level.filter("local_depth IS NULL").select("cell")
        if last == BITS or unresolved.isEmpty():
            return reduce(DataFrame.unionByName, levels)
        open_rows = stored(open_rows.join(unresolved.withColumnRenamed("cell", "open_cell"), F.shiftrightunsigned("key", BITS - last) == F.col("open_cell"), "left_semi"), folder, f"open{last}")
        depth = last


def assign_shards(docs: DataFrame, limit: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n_bytes, shard_id (its prefix bits), local_depth, shard_bytes and oversized for every row."""
    folder = work_folder(docs.sparkSession)
    rows = stored(keyed(docs), folder, "keys")
    cells = stored(directory(rows, limit, folder), folder, "directory")
    depths = [r[0] for r in cells.select("cell_depth").distinct().collect()]  # one value per round, five at most
    small = cells.count() <= BROADCAST_CELLS
    parts = []
    for depth in sorted(depths):
        level = cells.filter(F.col("cell_depth") == depth).drop("cell_depth")
        parts.append(rows.join(F.broadcast(level) if small else level, F.shiftrightunsigned("key", BITS - depth) == F.col("cell")))
    if not parts:
        return rows.select("doc_id", "n_bytes", F.lit("").alias("shard_id"), F.lit(0).alias("local_depth"), F.lit(0).cast("long").alias("shard_bytes"), F.lit(False).alias("oversized"))
    joined = reduce(DataFrame.unionByName, parts)
    name = F.when(F.col("local_depth") == 0, F.lit("")).otherwise(F.lpad(F.bin("prefix"), F.col("local_depth"), F.lit("0")))
    return joined.select("doc_id", "n_bytes", name.alias("shard_id"), "local_depth", "shard_bytes", (F.col("shard_bytes") > limit).alias("oversized"))


def write_shards(docs: DataFrame, path: str, limit: int = SHARD_BYTES) -> None:
    """Write ``docs`` with one folder per shard; each shard is one task's work, and its size is bounded by the limit."""
    shards = assign_shards(docs.select("doc_id", "text"), limit).select("doc_id", "shard_id").distinct()
    joined = docs.join(shards.withColumnRenamed("doc_id", "shard_doc"), F.col("doc_id").eqNullSafe(F.col("shard_doc")), "left").drop("shard_doc")
    joined.repartition("shard_id").write.partitionBy("shard_id").parquet(path)


def shards_sql(limit: int = SHARD_BYTES) -> str:
    return f"""
WITH k AS (SELECT doc_id, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 15))::BIGINT AS key,
  coalesce(octet_length(encode(text)), 0)::BIGINT AS n_bytes FROM documents),
t AS (SELECT k.*, g.d, key >> (60 - g.d)::INT AS prefix FROM k, (SELECT unnest(range(61)) AS d) g),
s AS (SELECT d, prefix, sum(n_bytes)::BIGINT AS shard_bytes FROM t GROUP BY d, prefix),
f AS (SELECT t.doc_id, t.key, t.n_bytes, t.d, t.prefix, s.shard_bytes,
  row_number() OVER (PARTITION BY t.doc_id, t.key, t.n_bytes ORDER BY t.d) AS rn
  FROM t JOIN s USING (d, prefix) WHERE s.shard_bytes <= {limit} OR t.d = 60)
SELECT doc_id, n_bytes, CASE WHEN d = 0 THEN '' ELSE lpad(bin(prefix), d::INT, '0') END AS shard_id,
  d::INT AS local_depth, shard_bytes, shard_bytes > {limit} AS oversized FROM f WHERE rn = 1
"""
