"""Cubes and models on storage: Parquet, with a JSON manifest written last."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubemix.operators.cube import Cube
from cubemix.operators.mixture import MixtureModel


def _manifest(spark: SparkSession, path: str, data: dict) -> None:
    spark.createDataFrame([(json.dumps(data),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def read_manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/manifest").first()[0])


def write_cube(cube: Cube, path: str, *, partition_by: str | int | None = None) -> None:
    """Cells (optionally partitioned by one dimension's code), dictionaries, manifest."""
    writer = cube.cells.write.mode("overwrite")
    if partition_by is not None:
        writer = writer.partitionBy(f"c{cube.axis(partition_by)}")
    writer.parquet(f"{path}/cells")
    for d, dictionary in enumerate(cube.dictionaries):
        dictionary.select("code", F.col("member").cast("string").alias("member")).write.mode("overwrite").parquet(f"{path}/dim={d}")
    _manifest(cube.spark, path, {"names": cube.names, "cards": cube.cards, "records": cube.records})


def read_cube(spark: SparkSession, path: str) -> Cube:
    data = read_manifest(spark, path)
    codes = [f"c{d}" for d in range(len(data["names"]))]
    cells = spark.read.parquet(f"{path}/cells").select(*[F.col(c).cast("int").alias(c) for c in codes], "n")
    dictionaries = tuple(spark.read.parquet(f"{path}/dim={d}") for d in range(len(codes)))
    return Cube(tuple(data["names"]), cells, dictionaries, tuple(data["cards"]), data["records"])


def write_model(spark: SparkSession, model: MixtureModel, path: str) -> None:
    model.long(spark).write.mode("overwrite").partitionBy("dim").parquet(f"{path}/factors")
    info = {k: v for k, v in model.info.items() if k in ("loglik", "iterations", "converged")}
    _manifest(spark, path, {"names": model.names, "cards": model.cards, "m": model.m, "info": info})


def read_model(spark: SparkSession, path: str) -> MixtureModel:
    data = read_manifest(spark, path)
    rows = spark.read.parquet(f"{path}/factors").select("dim", "code", "comp", "p").collect()  # model sized
    model = MixtureModel.from_long(rows, data["names"])
    model.info = data["info"]
    return model


def footprint(df: DataFrame) -> int:
    """Bytes of the files behind a DataFrame."""
    spark = df.sparkSession
    jvm = spark._jvm
    total = 0
    for name in df.inputFiles():
        path = jvm.org.apache.hadoop.fs.Path(name)
        total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
    return total
