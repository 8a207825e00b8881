"""Tables of intermediate results in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame

#: Session setting under which an execution deletes its shuffle files when it ends.
_DROPS_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame) -> DataFrame:
    """``df`` written as Parquet below ``spark.checkpoint.dir`` and read again, so that it is computed once and outlives executors.

    The shuffle files of the write go when it ends; the session's setting for that is left as it was.
    Only where that setting is absent and the master is local, as in tests, a folder of this machine takes its place.
    """
    spark = df.sparkSession
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set: intermediate tables need a folder that all machines share")
        base = f"file://{tempfile.gettempdir()}/rankweave-work"
    path = f"{base.rstrip('/')}/rankweave/{uuid.uuid4().hex}"
    before = spark.conf.get(_DROPS_SHUFFLES, None)
    spark.conf.set(_DROPS_SHUFFLES, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(_DROPS_SHUFFLES) if before is None else spark.conf.set(_DROPS_SHUFFLES, before)
    return spark.read.schema(df.schema).parquet(path)


def discarded(df: DataFrame) -> None:
    """Deletes a table that ``written`` returned and nothing reads any more."""
    context = df.sparkSession.sparkContext
    for folder in {x.rpartition("/")[0] for x in df.inputFiles()}:
        path = context._jvm.org.apache.hadoop.fs.Path(context._jvm.java.net.URI(folder))
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)
