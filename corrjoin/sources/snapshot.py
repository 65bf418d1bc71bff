"""Tables that end lineage: written once to the shared folder, read again, dropped when nothing needs them."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


#: Whether Spark removes a query's shuffle files when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Folders of sessions without a shared one, by application.
_local: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where it is unset a local folder in local mode, which has one machine; an error on a cluster."""
    there = spark.conf.get("spark.checkpoint.dir", None)
    if not there:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        app = spark.sparkContext.applicationId
        there = _local.setdefault(app, "") or "file://" + tempfile.mkdtemp(prefix="corrjoin-")
        _local[app] = there
    return there.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """df as a table in the shared folder: a lost executor loses nothing, and what made df runs once."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/corrjoin-{uuid.uuid4().hex}"
    # The table is all that is read again: what the plan shuffled goes when it is written.
    held = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if held is None else spark.conf.set(CLEANUP, held)
    out = spark.read.schema(df.schema).parquet(path)
    out._cut_path = path  # for drop()
    return out


def drop(*frames: DataFrame | None) -> None:
    """Removes tables written by cut() that no later step reads."""
    for df in frames:
        path = getattr(df, "_cut_path", None)
        if path:
            at = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(at, True)
