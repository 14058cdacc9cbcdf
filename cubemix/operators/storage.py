"""Intermediate results in the shared folder."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; only a local session may do without a configured one."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("cubemix.scratch.dir", None)
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='cubemix-')}"
        spark.conf.set("cubemix.scratch.dir", found)
    return found


def settled(df: DataFrame, name: str = "part") -> DataFrame:
    """``df`` written as Parquet into the shared folder and read back: lineage ends here."""
    path = f"{shared_dir(df.sparkSession)}/cubemix/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    found = df.sparkSession.read.schema(df.schema).parquet(path)
    found.settled_at = path
    return found


def discard(*frames: DataFrame) -> None:
    """Delete the folders of settled frames that no later plan reads."""
    for frame in frames:
        context = frame.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(frame.settled_at)
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)
