"""Shared helpers of the corpus operators."""

from __future__ import annotations

import ctypes
import glob
import os
import re
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.  Where none is configured, a local session has a temporary
    one; on a cluster that would be a folder that others don't see, so it is an error."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("cubemix.scratch.dir", None)
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='cubemix-')}"
        spark.conf.set("cubemix.scratch.dir", found)
    return found


_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"  # shuffle files go with the query that made them


_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def settle(df: DataFrame, *, name: str = "part", codec: str | None = None, batch: int | None = None) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: lineage is cut, and a lost
    executor costs a reread instead of a recomputation.  The shuffle files behind it go once it is written.
    ``batch``: rows that Arrow functions are handed at once."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cubemix/{name}-{uuid.uuid4().hex}"
    wanted = {_CLEANUP: "true"} | ({_BATCH: str(batch)} if batch else {})
    former = {k: spark.conf.get(k, None) for k in wanted if spark.conf.isModifiable(k)}
    for k in former:
        spark.conf.set(k, wanted[k])
    try:
        (df.write.option("compression", codec) if codec else df.write).parquet(path)
    finally:
        for k, v in former.items():
            spark.conf.set(k, v) if v is not None else spark.conf.unset(k)
    found = spark.read.schema(df.schema).parquet(path)
    found.settled_at = path
    return found


def discard(*frames: DataFrame) -> None:
    """Delete the folders of settled frames that no later plan reads."""
    for frame in frames:
        context = frame.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(frame.settled_at)
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)


def spare(df: DataFrame, name: str, *others: str) -> str:
    """A column name that ``df`` doesn't have, nor one of ``others``."""
    taken = {c.lower() for c in [*df.columns, *others]}
    while (name := f"_{name}") in taken:
        pass
    return name


def give_back() -> None:
    """Return freed memory to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def tidied(run):
    """``run`` for mapInArrow.  Workers outlive their tasks: what a task freed is given back when its rows are done,
    or later stages would pay for it."""

    def tidy(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return tidy


def hold_memory() -> None:
    """Take arrays of some MB from the heap, and let it keep what they free until ``give_back``: else each new array is mapped
    anew, page by page."""
    option = getattr(ctypes.CDLL(None), "mallopt", None)
    if option:
        for what, size in ((-3, 16 << 20), (-1, 32 << 20)):  # M_MMAP_THRESHOLD, M_TRIM_THRESHOLD
            option(what, size)


def one_thread() -> None:
    """Hold numpy's matrix products to the calling thread: tasks already use all cores, and for small products
    further threads of the library only wait in a loop."""
    for path in glob.glob(f"{os.path.dirname(np.__file__)}/../numpy.libs/*openblas*"):
        library = ctypes.CDLL(path)
        for name in ("scipy_openblas_set_num_threads64_", "openblas_set_num_threads64_", "openblas_set_num_threads"):
            if hasattr(library, name):
                getattr(library, name)(1)


def whole_text(column: str = "text"):
    """The text column with null read as the empty text."""
    return F.coalesce(F.col(column), F.lit(""))


def let(value, body):
    """``body(value)`` with ``value`` evaluated once per row: expressions inside lambdas are not shared."""
    return F.transform(F.array(value), body)[0]
