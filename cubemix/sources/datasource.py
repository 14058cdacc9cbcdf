"""A Python data source: ``spark.read.format("cubemodel").option("json", ...)`` gives a model's rows."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from cubemix.operators.mixture import MixtureModel


def to_json(model: MixtureModel) -> str:
    return json.dumps(
        {"weights": model.weights.tolist(), "factors": [f.tolist() for f in model.factors], "names": list(model.names)}
    )


def from_json(text: str) -> MixtureModel:
    data = json.loads(text)
    return MixtureModel(
        np.array(data["weights"]), [np.array(f) for f in data["factors"]], tuple(data["names"])
    )


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.text = options["json"]

    def partitions(self):
        return [InputPartition(d) for d in range(-1, len(json.loads(self.text)["factors"]))]

    def read(self, partition):
        data = json.loads(self.text)
        d = partition.value
        if d < 0:
            yield from ((-1, 0, m, float(w)) for m, w in enumerate(data["weights"]))
        else:
            for code, row in enumerate(data["factors"][d]):
                yield from ((d, code, m, float(p)) for m, p in enumerate(row))


class CubeModelSource(DataSource):
    @classmethod
    def name(cls):
        return "cubemodel"

    def schema(self):
        return "dim int, code int, comp int, p double"

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CubeModelSource)
