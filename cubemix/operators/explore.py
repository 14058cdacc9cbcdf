"""Looking into a model: profiles, active members, clusters, sub-cubes, outliers."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from itertools import islice
from math import prod

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.functions.columns import ranges
from cubemix.operators.cube import MAX_CELLS, Cube, with_zeros
from cubemix.operators.loglinear import LogLinearModel, backward_eliminate
from cubemix.operators.mixture import MixtureModel
from cubemix.operators.storage import settled


def profiles(cube: Cube, model: MixtureModel) -> DataFrame:
    """comp, weight, dim, member, p, scaled: profiles, and the same with each largest entry at one."""
    rows = []
    for d, name in enumerate(cube.names):
        members = cube.members(d)
        for m in range(model.m):
            top = float(model.factors[d][:, m].max()) or 1.0
            rows += [
                (m, float(model.weights[m]), name, str(members[c]), float(p), float(p) / top)
                for c, p in enumerate(model.factors[d][:, m])
            ]
    return cube.spark.createDataFrame(
        rows, "comp int, weight double, dim string, member string, p double, scaled double"
    )


def active_members(cube: Cube, model: MixtureModel, eps: float = 1e-4, *, wide: bool = False) -> DataFrame:
    """The members that each component selects.  Wide: one row per dimension, one column per component, with
    "all" for a full list and numbers of the members as ranges."""
    rows = []
    for d, name in enumerate(cube.names):
        members = [str(m) for m in cube.members(d)]
        for m in range(model.m):
            on = [c for c in range(len(members)) if model.factors[d][c, m] > eps]
            text = "all" if len(on) == len(members) else ranges([c + 1 for c in on])
            rows.append((m, name, [members[c] for c in on], text))
    out = cube.spark.createDataFrame(rows, "comp int, dim string, members array<string>, codes string")
    if not wide:
        return out
    return out.groupBy("dim").pivot("comp", list(range(model.m))).agg(F.first("codes")).toDF(
        "dim", *[f"comp_{m + 1}" for m in range(model.m)]
    )


def topics(cube: Cube, model: MixtureModel, dim: int | str, k: int = 10) -> DataFrame:
    """comp, rank, member, p: the k heaviest members of one dimension per component."""
    d = cube.axis(dim)
    members = cube.members(d)
    rows = []
    for m in range(model.m):
        order = np.lexsort((np.arange(len(members)), -model.factors[d][:, m]))[:k]
        rows += [(m, r, str(members[c]), float(model.factors[d][c, m])) for r, c in enumerate(order, 1)]
    return cube.spark.createDataFrame(rows, "comp int, rank int, member string, p double")


def component_cube(cube: Cube, model: MixtureModel, m: int, eps: float = 0.0, *, max_cells: int = MAX_CELLS) -> DataFrame:
    """Expected cells of one component, over the product of its active members only, refused beyond ``max_cells``;
    over all components these sub-cubes add up to the model."""
    size = prod(int((f[:, m] > eps).sum()) for f in model.factors)
    if size > max_cells:
        raise ValueError(f"a sub-cube of {size} cells exceeds max_cells = {max_cells}")
    part = None
    spark = cube.spark
    for d in range(len(cube.cards)):
        on = [(c, float(p)) for c, p in enumerate(model.factors[d][:, m]) if p > eps]
        table = spark.createDataFrame(on, f"c{d} int, p{d} double")
        part = table if part is None else part.join(F.broadcast(table))
    e = F.lit(float(model.weights[m]) * cube.total)
    for d in range(len(cube.cards)):
        e = e * F.col(f"p{d}")
    return part.select(*cube.codes, e.alias("e"))


def subcube_loglinear(cube: Cube, model: MixtureModel, m: int, **how) -> tuple[LogLinearModel, list[dict]]:
    """Interactions inside one component: its hard-assigned cells as a cube, then backward elimination."""
    cells = settled(model.assign(cube.cells).where(F.col("comp") == m).select(*cube.codes, "n"), "subcube")
    return backward_eliminate(Cube(cube.names, cells, cube.dictionaries, cube.cards), **how)


def heaviest_cells(model: MixtureModel) -> Iterator[tuple[int, ...]]:
    """Codes of the grid's cells by falling probability, best first: a started cell is bounded by the largest
    entries of the dimensions still open."""
    tops = [np.ones(model.m)]
    for f in reversed(model.factors):
        tops.append(tops[-1] * f.max(axis=0))
    tops.reverse()
    heap = [(-float((model.weights * tops[0]).sum()), (), np.asarray(model.weights, dtype=float))]
    while heap:
        _, codes, share = heapq.heappop(heap)
        d = len(codes)
        if d == len(model.factors):
            yield codes
            continue
        shares = share * model.factors[d]
        for c, bound in enumerate((shares * tops[d + 1]).sum(axis=1)):
            if bound > 0:
                heapq.heappush(heap, (-float(bound), (*codes, c), shares[c]))


def empty_cells(cube: Cube, model: MixtureModel, k: int) -> DataFrame:
    """codes, n = 0: the k empty cells of the largest expected counts."""
    shape = ", ".join(f"{c} int" for c in cube.codes)
    walk, size = heaviest_cells(model), max(4 * k, 1000)
    found: list[tuple] = []
    while len(found) < k and (part := list(islice(walk, size))):
        asked = cube.spark.createDataFrame(part, shape)
        full = {tuple(r) for r in cube.cells.join(F.broadcast(asked), cube.codes, "left_semi").select(*cube.codes).collect()}
        found += [p for p in part if p not in full]
        size = min(2 * size, 100_000)
    return cube.spark.createDataFrame([(*p, 0.0) for p in found[:k]], f"{shape}, n double")


def outliers(cube: Cube, model, *, kind: str = "pearson", k: int = 20, max_cells: int = MAX_CELLS) -> DataFrame:
    """The k cells, empty ones included, that differ most from the model: codes, n, e, residual, by absolute
    residual.  Up to ``max_cells`` the whole grid is scored; beyond, the stored cells and the k empty cells with
    the largest expected counts, which the walk finds for mixtures (an empty cell's residual grows with it).

    ``kind``: pearson, deviance, adjusted (pearson over the square root of 1 - s)."""
    total = F.lit(cube.total)
    if cube.n_cells <= max_cells:
        scored = with_zeros(cube, max_cells=max_cells)
    else:
        stored = cube.cells.select(*cube.codes, F.col("n").cast("double").alias("n"))
        scored = stored.unionByName(empty_cells(cube, model, k))
    cells = model.prob(scored).withColumn("e", F.col("s") * total)
    n, e = F.col("n"), F.greatest(F.col("e"), F.lit(1e-300))
    pearson = (n - e) / F.sqrt(e)
    sign = F.when(n >= e, 1.0).otherwise(-1.0)
    residual = {
        "pearson": pearson,
        "deviance": sign * F.sqrt(F.greatest(2 * (F.when(n > 0, n * F.log(n / e)).otherwise(0.0) - (n - e)), F.lit(0.0))),
        "adjusted": pearson / F.sqrt(F.greatest(1 - F.col("s"), F.lit(1e-12))),
    }[kind]
    out = cells.withColumn("residual", residual).orderBy(F.desc(F.abs("residual")), *cube.codes).limit(k)
    return cube.decoded(out.drop("s")).orderBy(F.desc(F.abs("residual")))
