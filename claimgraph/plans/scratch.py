"""Where intermediate tables go, and how lineage is cut.

Every iterative plan writes its state as Parquet below the folder named by ``spark.checkpoint.dir``, which all
executors share; a lost executor then costs a re-run of single tasks and never a lost block.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session. One is made only where none is set and all runs in this process (tests); a
    cluster must name its own."""
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isEmpty():
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise RuntimeError("spark.checkpoint.dir is not set: name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='claimgraph-')}")
    return jsc.getCheckpointDir().get().rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/claimgraph/{tag}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, tag: str, batch_rows: int | None = None) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: the new plan has no lineage.

    ``batch_rows``: rows that a Python worker gets at a time while this is written, for rows of long texts.
    """
    spark, key = df.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    path, before = new_path(spark, tag), spark.conf.get(key)
    try:
        if batch_rows:
            spark.conf.set(key, str(batch_rows))
        df.write.parquet(path)
    finally:
        if batch_rows:
            spark.conf.set(key, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch_path = path
    return back


def discard(df: DataFrame) -> None:
    """Delete a table that ``materialize`` wrote and that no pending plan reads any more."""
    path = getattr(df, "_scratch_path", None)
    if path:
        jvm = df.sparkSession.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
