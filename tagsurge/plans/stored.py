"""Tables written once to the shared folder and read again: a cut in the lineage that survives lost executors."""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names. Where it is unset, a temporary one in local mode and an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = os.environ.setdefault("TAGSURGE_SCRATCH", "") or tempfile.mkdtemp(prefix="tagsurge-")
        os.environ["TAGSURGE_SCRATCH"] = found
    return found.rstrip("/")


def stored(df: DataFrame, label: str, by: str | None = None) -> DataFrame:
    """``df`` as a Parquet table of the shared folder, a folder for each value of the column ``by`` if given."""
    path = f"{shared_folder(df.sparkSession)}/tagsurge/{label}-{uuid.uuid4().hex}"
    writer = df.write.mode("overwrite")
    (writer.partitionBy(by) if by else writer).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_path = path
    return out


def drop_stored(*frames: DataFrame) -> None:
    """Delete tables of :func:`stored` that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_stored_path", None)
        if path:
            target = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)
