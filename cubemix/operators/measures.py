"""Cost and accuracy measures of models and of approximate answers."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from itertools import combinations
from math import log, prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.functions.chi2 import chi2_sf
from cubemix.functions.columns import deviance_term


def mixture_params(cards: Sequence[int], m: int, convention: str = "table") -> int:
    """Free parameters of a mixture; ``table`` counts the grand total as one, ``exact`` does not."""
    f = m * (sum(cards) - (len(cards) - 1))
    return f if convention == "table" else f - 1


def closure(generators: Iterable[Iterable[int]]) -> set[frozenset[int]]:
    """All non-empty terms of a hierarchical model."""
    out: set[frozenset[int]] = set()
    for g in generators:
        g = sorted(g)
        for k in range(1, len(g) + 1):
            out |= {frozenset(c) for c in combinations(g, k)}
    return out


def loglinear_params(cards: Sequence[int], generators: Iterable[Iterable[int]], convention: str = "table") -> int:
    """Effects of a hierarchical log-linear model; ``exact`` counts the constant too."""
    f = sum(prod(cards[d] - 1 for d in term) for term in closure(generators))
    return f if convention == "table" else f + 1


def degrees_of_freedom(n_cells: int, f: int, kind: str) -> int:
    """Mixtures: cells less f.  Log-linear and independence: the constant is one more parameter.  Saturated: 0."""
    if kind == "saturated":
        return 0
    return n_cells - f - (0 if kind == "mixture" else 1)


def aic(g2: float, df: float) -> float:
    return g2 - 2 * df


def bic(g2: float, df: float, n: float) -> float:
    return g2 - df * log(n) if n > 0 else g2


def compression_rate(f: int, n_cells: int) -> float:
    return 1 - f / n_cells


def p_value(g2: float, df: int) -> float:
    return chi2_sf(g2, df)


def log_likelihood(model, cube) -> float:
    """Sum of n ln s over the non-zero cells; it rises as a model improves, and is -inf where one has no chance."""
    s = model.prob(cube.cells)
    log_s = F.when(F.col("s") > 0, F.log("s")).otherwise(F.lit(float("-inf")))
    return s.agg(F.sum(F.when(F.col("n") > 0, F.col("n") * log_s))).first()[0] or 0.0


def neg_log_likelihood(model, cube) -> float:
    return -log_likelihood(model, cube)


def deviance(model, cube) -> float:
    """Twice the sum of n ln(n / e)."""
    t = model.prob(cube.cells).agg(F.sum(deviance_term(F.col("n"), F.col("s") * F.lit(cube.total)))).first()[0]
    return 2 * (t or 0.0)


def deviance_from(loglik: float, cube) -> float:
    """The deviance that follows from a log-likelihood, without another pass."""
    t = cube.totals
    return 2 * (t["nlogn"] - (t["n"] * log(t["n"]) if t["n"] > 0 else 0.0) - loglik)


def errors(model, cube) -> dict:
    """Mean squared and mean absolute error over all cells, and the mean expected count of empty cells,
    without the dense grid: sums over non-zero cells and the model's own sum of squares."""
    n_total, cells = cube.total, cube.n_cells
    e = F.col("s") * F.lit(n_total)
    row = (
        model.prob(cube.cells)
        .agg(
            F.sum(F.col("n") ** 2).alias("nn"), F.sum(F.col("n") * e).alias("ne"), F.sum(e * e).alias("ee"),
            F.sum(F.abs(F.col("n") - e)).alias("abs"), F.sum(e).alias("e"), F.count(F.lit(1)).alias("k"),
        )
        .first()
    )
    square = n_total**2 * model.sum_of_squares()
    empty = cells - row.k
    mean0 = (n_total - row.e) / empty if empty else None
    spread0 = max(0.0, (square - row.ee) / empty - mean0**2) ** 0.5 if empty else None
    return {
        "mse": (row.nn - 2 * row.ne + square) / cells, "mae": (row.abs - row.e + n_total) / cells,
        "empty_cells": empty, "mean_empty": mean0, "stdev_empty": spread0,
    }


def query_error(answer: DataFrame, exact: str = "exact", approx: str = "approx") -> DataFrame:
    """cells, m_e, d_e over all cells of an answer grid, and the same over its empty cells (null if none)."""
    err = F.abs(F.col(exact) - F.col(approx))
    zero = F.when(F.col(exact) == 0, err)
    return answer.agg(
        F.count(F.lit(1)).alias("cells"), F.avg(err).alias("m_e"), F.stddev_pop(err).alias("d_e"),
        F.count(zero).alias("zero_cells"), F.avg(zero).alias("m_e0"), F.stddev_pop(zero).alias("d_e0"),
    )


def scores(cube, *, kind: str, f: int, loglik: float | None = None, g2: float | None = None) -> dict:
    g2 = deviance_from(loglik, cube) if g2 is None else g2
    df = degrees_of_freedom(cube.n_cells, f, kind)
    return {
        "f": f, "df": df, "g2": g2, "aic": aic(g2, df), "bic": bic(g2, df, cube.n_records),
        "rc": compression_rate(f, cube.n_cells), "p": p_value(g2, df),
    }
