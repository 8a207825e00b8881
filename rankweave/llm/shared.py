"""Where intermediate tables live, and how results of a step are cut from their lineage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def work_folder(spark: SparkSession) -> str:
    """A fresh folder below ``spark.checkpoint.dir``, which driver and executors share.

    Only where that setting is absent and the master is local, as in tests, a folder of this machine takes its place.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set: intermediate tables need a folder that all machines share")
        base = f"file://{tempfile.gettempdir()}/rankweave-work"
    return f"{base.rstrip('/')}/rankweave/{uuid.uuid4().hex}"


#: Session setting under which an execution deletes its shuffle files when it ends.
_DROPS_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stored(df: DataFrame, folder: str, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: lineage ends here, and lost executors cost nothing.

    The shuffle files of the write go when it ends; the session's setting for that is left as it was.
    """
    path, conf = f"{folder}/{name}", df.sparkSession.conf
    before = conf.get(_DROPS_SHUFFLES, None)
    conf.set(_DROPS_SHUFFLES, "true")
    try:
        df.write.mode("overwrite").parquet(path)
    finally:
        conf.unset(_DROPS_SHUFFLES) if before is None else conf.set(_DROPS_SHUFFLES, before)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discarded(spark: SparkSession, folder: str, *names: str) -> None:
    """Delete intermediate tables that nothing reads any more."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for name in names:
        path = jvm.org.apache.hadoop.fs.Path(f"{folder}/{name}")
        path.getFileSystem(conf).delete(path, True)


#: Rows of an Arrow batch: whole texts are wide, and a batch is held by the JVM and by its Python worker at once.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> SparkSession:
    """Bounds the rows of Arrow batches in this session, a setting that may change at any time."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def label_fold(key: Column, parts: int) -> Column:
    """crc32 of the id written as decimal text, modulo ``parts``; a null id counts as empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % parts


def parallelism(spark: SparkSession) -> int:
    """The number of partitions that shuffles of this session use."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, parts: int, held_out: int, bound: int) -> DataFrame:
    """At most ``bound`` documents with a label outside the held-out fold, chosen by a hash of their ids.

    The ids, whose number is bounded, are sent to the scan of the documents, so no text is shuffled. A document
    with several labels takes the largest; null labels and null ids do not count.
    """
    known = labels.filter(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (label_fold(F.col("doc_id"), parts) != held_out))
    chosen = known.groupBy(F.col("doc_id").alias("labelled_id")).agg(F.max(label).cast("int").alias("label")).orderBy(F.xxhash64("labelled_id"), "labelled_id").limit(bound)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.join(F.broadcast(chosen), F.col("doc_id") == F.col("labelled_id")).select("doc_id", "text", "label")


def ids_are_keys(docs: DataFrame) -> bool:
    """Whether doc_id is unique and never null."""
    ids = docs.select(F.col("doc_id").cast("long").alias("key"))
    return ids.groupBy("key").agg(F.count("*").alias("n")).filter((F.col("n") > 1) | F.col("key").isNull()).isEmpty()


def keyed_whole(documents: DataFrame, folder: str) -> DataFrame:
    """key, doc_id, text, and ``whole``: the row as it is, whatever its columns are called."""
    return with_keys(documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.struct(*(F.col(c) for c in documents.columns)).alias("whole")), folder)


def with_keys(docs: DataFrame, folder: str) -> DataFrame:
    """Adds ``key``: unique, never null, in the order of the ids. Usually the id itself."""
    if ids_are_keys(docs):
        return docs.withColumn("key", F.col("doc_id").cast("long"))
    by = [F.col("doc_id").cast("long").asc_nulls_first(), F.xxhash64("text").asc()]
    ordered = docs.repartitionByRange(parallelism(docs.sparkSession), *by).sortWithinPartitions(*by)
    return stored(ordered.withColumn("key", F.monotonically_increasing_id()), folder, "keyed")
