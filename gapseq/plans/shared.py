"""Cutting lineage: tables in the folder that all executors share.

A session's tables lie in a folder of its own below the shared one; clear() removes them when nothing that was built on them is read any more.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Where a session names none, a temporary folder is set on a local master; elsewhere executors could not see it, so that is an error."""
    if named := spark.conf.get("spark.checkpoint.dir", None):
        return named
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if held.isEmpty():
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="gapseq-"))
        held = sc._jsc.sc().getCheckpointDir()
    return held.get()


def session_folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark).rstrip('/')}/gapseq-{spark.sparkContext.applicationId}"


def written(df: DataFrame, name: str) -> DataFrame:
    path = f"{session_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._gapseq_written = True
    return back


def settled(df: DataFrame, name: str) -> DataFrame:
    """df if reading it again costs no more than a scan: it is a table of written() or cached; else written."""
    return df if getattr(df, "_gapseq_written", False) or df.is_cached else written(df, name)


def clear(spark: SparkSession) -> None:
    """Removes the session's tables. Frames that still read them fail afterwards."""
    path = spark._jvm.org.apache.hadoop.fs.Path(session_folder(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
