"""Models to compare with: independence, saturated, sampling, wavelets, maximum entropy."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.operators import measures
from cubemix.operators.cube import Cube, marginals
from cubemix.operators.loglinear import LogLinearModel, fit_loglinear
from cubemix.operators.mixture import MixtureModel


UNITS = 1_000_000  # of a cell in one row when a sample is drawn
MEMBERS = 10_000_000  # of all dimensions, whose shares the driver holds


def independence(cube: Cube) -> MixtureModel:
    """Product of the one-way marginals, from one pass of grouping sets: a mixture of one component."""
    dims = len(cube.names)
    if sum(cube.cards) > MEMBERS:
        raise ValueError(f"{sum(cube.cards)} members: use mixture.fit_tables(cube, 1), whose profiles stay tables")
    factors = [np.zeros((c, 1)) for c in cube.cards]
    for row in marginals(cube, [[d] for d in range(dims)]).collect():  # one row per member
        d = next(i for i in range(dims) if not row.grouping >> (dims - 1 - i) & 1)
        factors[d][row[f"c{d}"], 0] = row.n / cube.total
    model = MixtureModel(np.ones(1), factors, cube.names)
    model.info = {"f": sum(c - 1 for c in cube.cards)}
    return model


def independence_scores(cube: Cube) -> dict:
    model = independence(cube)
    g2 = measures.deviance(model, cube)
    return measures.scores(cube, kind="independence", f=model.info["f"], g2=g2)


@dataclass
class SaturatedModel:
    """The cells themselves."""

    cube: Cube
    kind = "saturated"

    def prob(self, cells: DataFrame) -> DataFrame:
        mine = self.cube.cells.withColumnRenamed("n", "__own")
        total = self.cube.total
        return cells.join(mine, self.cube.codes, "left").select(
            *cells.columns, (F.coalesce("__own", F.lit(0.0)) / total).alias("s")
        )

    def n_params(self, convention: str = "table") -> int:
        return self.cube.n_cells

    def df_resid(self) -> int:
        return 0

    def sum_of_squares(self) -> float:
        return self.cube.cells.agg(F.sum((F.col("n") / self.cube.total) ** 2)).first()[0] or 0.0

    def scores(self) -> dict:
        return measures.scores(self.cube, kind="saturated", f=self.cube.n_cells, g2=0.0)


@dataclass
class SampleModel:
    """A share of the facts, scaled up; with ``strata`` every group of a column is sampled by its own share."""

    cells: DataFrame
    codes: list[str]
    total: float
    kind = "sample"

    def prob(self, cells: DataFrame) -> DataFrame:
        mine = self.cells.withColumnRenamed("n", "__own")
        return cells.join(mine, self.codes, "left").select(
            *cells.columns, (F.coalesce("__own", F.lit(0.0)) / self.total).alias("s")
        )


def sample_model(cube: Cube, frac: float, *, strata: int | None = None, seed: int = 42) -> SampleModel:
    """Binomial thinning of the cells' counts is a sample of the facts; decided by a hash of cell and unit.  A cell's
    units come in blocks, so a large count is many rows of bounded size."""
    block = F.explode(F.sequence(F.lit(0), F.floor((F.col("n").cast("long") - 1) / UNITS)))
    last = F.least(F.col("n").cast("long"), (F.col("block") + 1) * UNITS)
    facts = cube.cells.where("n >= 1").withColumn("block", block)
    facts = facts.withColumn("unit", F.explode(F.sequence(F.col("block") * UNITS + 1, last))).drop("block")
    draw = (F.xxhash64(*cube.codes, "unit", F.lit(seed)) / F.lit(2.0**64)) + 0.5
    if strata is None:
        kept = facts.where(draw < frac).groupBy(*cube.codes).agg((F.count(F.lit(1)) / frac).alias("n"))
    else:
        sizes = cube.cells.groupBy(f"c{strata}").agg(F.sum("n").alias("size"))
        rate = F.least(F.lit(1.0), F.lit(frac) * cube.total / cube.cards[strata] / F.col("size"))
        kept = (
            facts.join(F.broadcast(sizes), f"c{strata}").withColumn("rate", rate).where(draw < F.col("rate"))
            .groupBy(*cube.codes).agg(F.sum(1 / F.col("rate")).alias("n"))
        )
    total = kept.agg(F.sum("n")).first()[0] or 1.0
    return SampleModel(kept, cube.codes, total)


class HaarModel:
    """The largest coefficients of the standard Haar transform of the dense cube."""

    kind = "haar"

    def __init__(self, cube: Cube, keep: int):
        self.cube = cube
        n = cube.dense() / cube.total
        shape = [1 << max(0, (c - 1).bit_length()) for c in n.shape]
        padded = np.zeros(shape)
        padded[tuple(slice(c) for c in n.shape)] = n
        w = padded
        for axis in range(w.ndim):
            w = np.apply_along_axis(haar, axis, w)
        flat = np.abs(w).reshape(-1)
        cut = np.argsort(-flat, kind="stable")[keep:]
        w.reshape(-1)[cut] = 0
        for axis in range(w.ndim):
            w = np.apply_along_axis(unhaar, axis, w)
        self.grid = w[tuple(slice(c) for c in n.shape)]
        self.keep = keep

    def dense(self) -> np.ndarray:
        return self.grid

    def n_params(self, convention: str = "table") -> int:
        return self.keep


def haar(v: np.ndarray) -> np.ndarray:
    out, n = v.astype(float).copy(), len(v)
    while n > 1:
        a, b = out[0:n:2].copy(), out[1:n:2].copy()
        out[: n // 2], out[n // 2 : n] = (a + b) / np.sqrt(2), (a - b) / np.sqrt(2)
        n //= 2
    return out


def unhaar(w: np.ndarray) -> np.ndarray:
    out, n = w.astype(float).copy(), 1
    while n < len(w):
        s, d = out[:n].copy(), out[n : 2 * n].copy()
        out[0 : 2 * n : 2], out[1 : 2 * n : 2] = (s + d) / np.sqrt(2), (s - d) / np.sqrt(2)
        n *= 2
    return out


def maxent_model(cube: Cube, margins: Sequence[Sequence[int]]) -> LogLinearModel:
    """The distribution of largest entropy with the given marginal tables: the log-linear model they generate."""
    return fit_loglinear(cube, [frozenset(m) for m in margins])
