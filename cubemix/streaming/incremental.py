"""Updating a model from new facts, in batches or from a stream."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.functions.columns import any_member
from cubemix.operators.cube import Cube
from cubemix.operators.mixture import MixtureModel, fit_pack, init_random, update_model
from cubemix.operators.storage import settled, shared_dir


BATCH_CELLS = 2_000_000  # non-empty cells of a micro-batch, which the driver holds


@dataclass
class Growing:
    """A model with append-only dictionaries: a member keeps its code for good."""

    names: tuple[str, ...]
    members: list[list[str]]
    model: MixtureModel | None = None
    mass: float = 0.0
    versions: int = 0

    def absorb(self, facts: DataFrame, *, m: int = 2, decay: float = 1.0, sweeps: int = 3, seed: int = 42) -> MixtureModel:
        """Count the new facts, add unseen members behind the known ones, and update the model."""
        cells = facts.groupBy(*[any_member(F.col(n)).alias(n) for n in self.names]).agg(F.count(F.lit(1)).alias("n"))
        rows = cells.limit(BATCH_CELLS + 1).collect()  # one row per non-empty cell of the batch
        if len(rows) > BATCH_CELLS:
            raise ValueError(f"a batch of more than {BATCH_CELLS} cells: let the stream read fewer files at a time")
        where = [{x: i for i, x in enumerate(ms)} for ms in self.members]
        for r in sorted(rows):
            for d, n in enumerate(self.names):
                if r[n] not in where[d]:
                    where[d][r[n]] = len(self.members[d])
                    self.members[d].append(r[n])
        if not rows:
            return self.model
        codes = np.array([[where[d][r[n]] for d, n in enumerate(self.names)] for r in rows], dtype=np.int64)
        n = np.array([float(r["n"]) for r in rows])
        cards = tuple(len(ms) for ms in self.members)
        delta = Cube(self.names, cells, (), cards, extra={"local": (codes, n)})
        delta.__dict__["totals"] = {"n": float(n.sum()), "nnz": len(n), "nlogn": float((n * np.log(n)).sum())}
        if self.model is None:
            starts = [init_random(cards, m, seed + k) for k in range(5)]
            self.model = max(fit_pack(delta, starts, max_iter=200, kernel="local"), key=lambda x: x.info["loglik"])
            self.mass = float(n.sum())
        else:
            self.model, self.mass = update_model(self.model, delta, mass=self.mass, decay=decay, sweeps=sweeps)
        self.versions += 1
        return self.model


def run_stream(stream: DataFrame, growing: Growing, *, checkpoint: str, m: int = 2):
    """A streaming query whose micro-batches update ``growing`` on the driver (cells, not facts, get there)."""
    return (
        stream.writeStream.foreachBatch(lambda batch, _: growing.absorb(batch, m=m))
        .option("checkpointLocation", checkpoint)
        .trigger(availableNow=True)
        .start()
    )


def grow(spark, sf: str, cube: Cube, *, m: int = 2) -> DataFrame:
    """season facts by order year: a growing model against one fit of all facts."""
    from cubemix.plans.workloads import WORKLOADS
    from cubemix.sources.tables import load

    li, o = load(spark, sf, "lineitem"), load(spark, sf, "orders")
    facts = settled(
        li.join(o, li.l_orderkey == o.o_orderkey).select(
            F.year("o_orderdate").alias("year"), F.month("o_orderdate").alias("order_month"),
            F.month("l_shipdate").alias("ship_month"), F.col("l_returnflag").alias("flag"),
        ),
        "facts",
    )
    growing = Growing(WORKLOADS["season"].dims, [[], [], []])
    rows = []
    for (year,) in sorted(tuple(r) for r in facts.select("year").distinct().collect()):
        growing.absorb(facts.where(F.col("year") == year), m=m)
        order = [[growing.members[d].index(str(x)) if str(x) in growing.members[d] else -1 for x in cube.members(d)] for d in range(3)]
        aligned = MixtureModel(
            growing.model.weights,
            [np.vstack([f, np.zeros((1, growing.model.m))])[at] for f, at in zip(growing.model.factors, order)],
        )
        codes, n = cube.local()
        s = np.maximum(aligned.at(codes), 1e-12)
        rows.append((int(year), growing.mass, float((n * np.log(s)).sum() / n.sum())))
    full = fit_pack(cube, [init_random(cube.cards, m, 42)], max_iter=200)[0]
    rows.append((None, float(cube.total), full.info["loglik"] / cube.total))
    return spark.createDataFrame(rows, "year int, mass double, loglik_per_record double")




def grow_from_stream(spark, sf: str, *, m: int = 2) -> DataFrame:
    """events as daily files, streamed file by file into a growing model: one row per version."""
    folder = f"{shared_dir(spark)}/cubemix/stream-{uuid.uuid4().hex}"
    _daily(spark, sf).repartition("day").write.partitionBy("day").parquet(f"{folder}/in")
    growing = Growing(("event_type", "hour", "value_band"), [[], [], []])
    rows: list[tuple] = []

    def absorb(batch: DataFrame, number: int) -> None:
        growing.absorb(batch, m=m)
        if growing.model is not None:
            rows.append((int(number), float(growing.mass), [float(w) for w in sorted(growing.model.weights)]))

    stream = (
        spark.readStream.schema("event_type string, hour int, value_band int, day date")
        .option("maxFilesPerTrigger", 10)
        .parquet(f"{folder}/in")
    )
    query = (
        stream.writeStream.foreachBatch(absorb).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    )
    query.awaitTermination()
    return spark.createDataFrame(rows, "batch int, mass double, weights array<double>")


def _daily(spark, sf: str) -> DataFrame:
    from cubemix.sources.tables import load

    value = F.when(F.col("value") < 10, 0).when(F.col("value") < 30, 1).when(F.col("value") < 70, 2).otherwise(3)
    return load(spark, sf, "events").select(
        "event_type", F.hour("ts").alias("hour"), value.alias("value_band"), F.to_date("ts").alias("day")
    )
