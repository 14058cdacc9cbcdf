"""Hierarchical log-linear models: fitting, effects, selection of interactions.

A model is its set of generators: dimension subsets whose marginal tables it reproduces.  Decomposable
models need those marginals only (cliques over separators), so their deviance costs one job at any cube
size and cells are expected without a grid.  Other models are fitted by proportional fitting or by
Newton-Raphson on a dense grid of checked size, or by proportional fitting on a DataFrame grid.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field
from itertools import combinations, product
from math import log

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.functions.chi2 import chi2_sf
from cubemix.operators import measures
from cubemix.operators.cube import Cube, MAX_CELLS, with_zeros
from cubemix.operators.storage import settled

Generators = list[frozenset[int]]


def maximal(sets: Iterable[Iterable[int]]) -> Generators:
    """The sets that no other one contains, in a fixed order."""
    unique = {frozenset(s) for s in sets}
    return sorted((s for s in unique if not any(s < t for t in unique)), key=lambda s: (-len(s), sorted(s)))


def parse_generators(text: str, names: Sequence[str]) -> Generators:
    """``{A*B, A*C}`` with dimension names."""
    inner = text.strip().removeprefix("{").removesuffix("}")
    return maximal([[list(names).index(n.strip()) for n in term.split("*")] for term in inner.split(",") if term.strip()])


def format_generators(generators: Generators, names: Sequence[str]) -> str:
    return "{" + ", ".join("*".join(names[d] for d in sorted(g)) for g in generators) + "}"


# ---- decomposable structure ---------------------------------------------------------------------------


def junction(generators: Generators, dims: int) -> tuple[Generators, list[frozenset[int]]] | None:
    """Cliques in running-intersection order and their separators, or None if the model is not decomposable."""
    generators = maximal([*generators, *[[d] for d in range(dims) if not any(d in g for g in generators)]])
    left = list(generators)
    order, separators, seen = [left.pop(0)], [], set(generators[0])
    while left:
        for g in sorted(left, key=lambda g: -len(g & seen)):
            shared = frozenset(g & seen)
            if any(shared <= c for c in order):
                left.remove(g)
                order.append(g)
                separators.append(shared)
                seen |= g
                break
        else:
            return None
    return order, separators


def is_decomposable(generators: Generators, dims: int) -> bool:
    """A greedy order can fail from one clique and not from another, so every clique is tried first."""
    return _junction_any(generators, dims) is not None


def _junction_any(generators: Generators, dims: int):
    full = maximal([*generators, *[[d] for d in range(dims) if not any(d in g for g in generators)]])
    for k in range(len(full)):
        found = junction([full[k], *full[:k], *full[k + 1 :]] if k else full, dims)
        if found:
            return found
    return None


class Marginals:
    """Sums of n ln n over marginal tables, each computed once; all that are asked for together in one pass."""

    def __init__(self, cube: Cube):
        self.cube = cube
        self.known: dict[frozenset[int], float] = {frozenset(): cube.total * log(cube.total) if cube.total else 0.0}
        self.known[frozenset(range(len(cube.names)))] = cube.totals["nlogn"]

    def prepare(self, sets: Iterable[frozenset[int]]) -> None:
        need = sorted({s for s in sets if s not in self.known}, key=sorted)
        if not need:
            return
        dims = len(self.cube.names)
        codes = ", ".join(self.cube.codes)
        view = f"cubemix_margins_{id(self)}"
        self.cube.cells.createOrReplaceTempView(view)
        grouping = ", ".join("(" + ", ".join(f"c{d}" for d in sorted(s)) + ")" for s in need)
        rows = self.cube.spark.sql(
            f"SELECT g, sum(n * ln(n)) AS t FROM (SELECT grouping_id({codes}) AS g, sum(n) AS n FROM {view} "
            f"GROUP BY {codes} GROUPING SETS ({grouping})) GROUP BY g"
        ).collect()
        for row in rows:
            self.known[frozenset(d for d in range(dims) if not row.g >> (dims - 1 - d) & 1)] = row.t

    def __getitem__(self, s: frozenset[int]) -> float:
        self.prepare([s])
        return self.known[s]


# ---- fits ---------------------------------------------------------------------------------------------


def fit_ipf(n: np.ndarray, generators: Generators, *, tol: float = 1e-8, max_iter: int = 2000) -> tuple[np.ndarray, int]:
    """Proportional fitting on a dense array: expected counts and sweeps."""
    dims = n.ndim
    e = np.full(n.shape, n.sum() / n.size)
    if not generators:
        return e, 0
    axes = [tuple(d for d in range(dims) if d not in g) for g in generators]
    targets = [n.sum(axis=a, keepdims=True) for a in axes]
    for sweep in range(1, max_iter + 1):
        worst = 0.0
        for a, t in zip(axes, targets):
            now = e.sum(axis=a, keepdims=True)
            worst = max(worst, float(np.abs(now - t).max()))
            e = e * np.divide(t, now, out=np.zeros_like(t), where=now > 0)
        if worst < tol and sweep > 1:
            break
    return e, sweep


def ipf_frames(cube: Cube, generators: Generators, sweeps: int, *, max_cells: int = MAX_CELLS) -> DataFrame:
    """Proportional fitting on DataFrames: code columns, n, e after the given number of sweeps.

    The grid is the support: cells whose generator marginals are all positive (others are fitted as zero)."""
    grid = with_zeros(cube, max_cells=max_cells)
    tables = []
    for g in generators:
        keys = [f"c{d}" for d in sorted(g)]
        table = settled(cube.cells.groupBy(*keys).agg(F.sum("n").alias("t")).where("t > 0"), "margin")
        tables.append((keys, table))
        grid = grid.join(table.select(*keys), keys, "left_semi")
    size = cube.n_cells
    grid = settled(grid.withColumn("e", F.lit(cube.total / size)), "grid")
    for sweep in range(sweeps):
        for keys, table in tables:
            now = grid.groupBy(*keys).agg(F.sum("e").alias("now"))
            grid = (
                grid.join(now.join(table, keys), keys)
                .withColumn("e", F.when(F.col("now") > 0, F.col("e") * F.col("t") / F.col("now")).otherwise(0.0))
                .select(*cube.codes, "n", "e")
            )
        grid = settled(grid, "grid")
    return grid


def _contrasts(card: int) -> np.ndarray:
    """Members x (card - 1): coordinates under which effects sum to zero."""
    return np.vstack([np.eye(card - 1), -np.ones((1, card - 1))])


def design(cards: Sequence[int], generators: Generators) -> tuple[np.ndarray, list[tuple]]:
    """Cells x parameters of the effect-coded model, and the parameters' terms."""
    codes = np.array(list(product(*[range(c) for c in cards])), dtype=np.int64)
    columns, names = [np.ones(len(codes))], [()]
    for term in sorted(measures.closure(generators), key=lambda t: (len(t), sorted(t))):
        dims = sorted(term)
        for at in product(*[range(cards[d] - 1) for d in dims]):
            column = np.ones(len(codes))
            for d, k in zip(dims, at):
                column = column * _contrasts(cards[d])[codes[:, d], k]
            columns.append(column)
            names.append((tuple(dims), at))
    return np.column_stack(columns), names


def fit_newton(n: np.ndarray, generators: Generators, *, tol: float = 1e-10, max_iter: int = 100) -> tuple[np.ndarray, np.ndarray, int]:
    """Newton-Raphson on the Poisson likelihood: coefficients, expected counts, iterations."""
    x, _ = design(n.shape, generators)
    y = n.reshape(-1)
    beta = np.linalg.lstsq(x, np.log(np.maximum(y, 0.5)), rcond=None)[0]
    before = -np.inf
    for turn in range(1, max_iter + 1):
        e = np.exp(np.clip(x @ beta, -60, 60))
        step = np.linalg.lstsq((x.T * e) @ x, x.T @ (y - e), rcond=1e-12)[0]
        scale = 1.0
        while True:  # the likelihood must not fall
            trial = beta + scale * step
            eta = np.clip(x @ trial, -60, 60)
            ll = float(y @ eta - np.exp(eta).sum())
            if ll >= before - 1e-9 or scale < 1e-6:
                break
            scale /= 2
        beta = trial
        if abs(ll - before) < tol * max(1.0, abs(ll)):
            break
        before = ll
    return beta, np.exp(np.clip(x @ beta, -60, 60)).reshape(n.shape), turn


def effects(e: np.ndarray, *, add: float = 0.0) -> dict[tuple[int, ...], np.ndarray]:
    """Effect tables of all terms under zero sums; expected counts must be positive, or ``add`` be so."""
    if (e + add <= 0).any():
        raise ValueError("an expected count is zero; give add > 0")
    logs = np.log(e + add)
    dims = range(e.ndim)
    means = {}
    for k in range(e.ndim + 1):
        for term in combinations(dims, k):
            means[term] = logs.mean(axis=tuple(d for d in dims if d not in term), keepdims=True)
    out = {}
    for term in means:
        total = 0.0
        for k in range(len(term) + 1):
            for sub in combinations(term, k):
                total = total + (-1) ** (len(term) - k) * means[sub]
        out[term] = np.asarray(total)
    return out


@dataclass
class LogLinearModel:
    """A fitted hierarchical model; ``dense`` is filled only where a grid was needed."""

    cube: Cube
    generators: Generators
    g2: float
    method: str
    expected_grid: np.ndarray | None = None
    tables: dict = field(default_factory=dict, repr=False)

    kind = "loglinear"

    @property
    def f(self) -> int:
        return self.n_params()

    def n_params(self, convention: str = "table") -> int:
        return measures.loglinear_params(self.cube.cards, self.generators, convention)

    def df_resid(self) -> int:
        return self.cube.n_cells - self.n_params("exact")

    def scores(self) -> dict:
        return measures.scores(self.cube, kind="loglinear", f=self.f, g2=self.g2)

    def p_value(self) -> float:
        return chi2_sf(self.g2, self.df_resid())

    def dense(self) -> np.ndarray:
        if self.expected_grid is None:
            order, separators = _junction_any(self.generators, len(self.cube.cards))
            n = self.cube.dense()
            keep = lambda s: n.sum(axis=tuple(d for d in range(n.ndim) if d not in s), keepdims=True)
            e = np.ones(n.shape)
            for c in order:
                e = e * keep(c)
            for s in separators:
                t = keep(s)
                e = np.divide(e, t, out=np.zeros_like(e), where=np.broadcast_to(t > 0, e.shape))
            self.expected_grid = e
        return self.expected_grid

    def prob(self, cells: DataFrame) -> DataFrame:
        """``cells`` with ``s``: marginal joins for decomposable models, else joins with the fitted grid."""
        structure = _junction_any(self.generators, len(self.cube.cards)) if self.method == "decomposable" else None
        columns = list(cells.columns)
        out, e = cells, F.lit(1.0)
        if structure is None:
            grid = self.dense()
            rows = [(*map(int, at), float(grid[at])) for at in np.ndindex(grid.shape) if grid[at] > 0]
            table = self.cube.spark.createDataFrame(rows, ", ".join(f"{c} int" for c in self.cube.codes) + ", fit double")
            return out.join(table, self.cube.codes, "left").select(
                *columns, (F.coalesce("fit", F.lit(0.0)) / self.cube.total).alias("s")
            )
        for k, part in enumerate([*structure[0], *structure[1]]):
            if not part:
                e = e / F.lit(self.cube.total)
                continue
            keys = [f"c{d}" for d in sorted(part)]
            name = f"t{k}"
            table = self.cube.cells.groupBy(*keys).agg(F.sum("n").alias(name))
            out = out.join(table, keys, "left")
            got = F.coalesce(F.col(name), F.lit(0.0))
            e = e * got if k < len(structure[0]) else F.when(got > 0, e / got).otherwise(0.0)
        return out.select(*columns, (e / F.lit(self.cube.total)).alias("s"))

    def sum_of_squares(self) -> float:
        return float(((self.dense() / self.cube.total) ** 2).sum())


def decomposable_g2(structure, margins: Marginals, cube: Cube) -> float:
    order, separators = structure
    margins.prepare([*order, *separators])
    return 2 * (cube.totals["nlogn"] - sum(margins[c] for c in order) + sum(margins[s] for s in separators))


def fit_loglinear(
    cube: Cube, generators: Generators | str, *, margins: Marginals | None = None, method: str = "auto"
) -> LogLinearModel:
    """``method``: auto (closed form where possible, else proportional fitting), ipf, newton."""
    if isinstance(generators, str):
        generators = parse_generators(generators, cube.names)
    generators = maximal([*generators, *[[d] for d in range(len(cube.cards)) if not any(d in g for g in generators)]])
    structure = _junction_any(generators, len(cube.cards))
    if method == "auto" and structure:
        g2 = decomposable_g2(structure, margins or Marginals(cube), cube)
        return LogLinearModel(cube, generators, max(0.0, g2), "decomposable")
    n = cube.dense()
    if method == "newton":
        _, e, _ = fit_newton(n, generators)
    else:
        e, _ = fit_ipf(n, generators)
    at = n > 0
    g2 = 2 * float((n[at] * np.log(n[at] / np.maximum(e[at], 1e-300))).sum())
    return LogLinearModel(cube, generators, max(0.0, g2), method if method != "auto" else "ipf", e)


# ---- selection ----------------------------------------------------------------------------------------


def without(generators: Generators, term: frozenset[int]) -> Generators:
    """The model with one generator replaced by its facets."""
    rest = [g for g in generators if g != term]
    return maximal([*rest, *[term - {d} for d in term]])


def _row(step: int, term, model: LogLinearModel, before: LogLinearModel | None, names) -> dict:
    d_g2 = abs(model.g2 - before.g2) if before else 0.0
    d_df = abs(model.df_resid() - before.df_resid()) if before else 0
    return {
        "step": step, "term": "*".join(names[d] for d in sorted(term)) if term else "",
        "model": format_generators(model.generators, names), "g2": model.g2, "df": model.df_resid(),
        "d_g2": d_g2, "d_df": d_df, "p": chi2_sf(d_g2, d_df),
    }


def backward_eliminate(
    cube: Cube, *, level: float = 0.95, criterion: str = "p", order: str = "greedy", start: Generators | None = None
) -> tuple[LogLinearModel, list[dict]]:
    """From the saturated (or a given) model drop interactions while that is not significant.

    ``criterion``: p drops the least significant term; aic and bic drop while the criterion falls.
    ``order``: greedy takes any generator; strict exhausts the highest order first."""
    margins = Marginals(cube)
    now = fit_loglinear(cube, start or [frozenset(range(len(cube.cards)))], margins=margins)
    path, step = [_row(0, None, now, None, cube.names)], 0
    while True:
        terms = [g for g in now.generators if len(g) > 1]
        if order == "strict" and terms:
            highest = max(map(len, terms))
            terms = [g for g in terms if len(g) == highest] + [g for g in terms if len(g) < highest]
        tried = [(t, fit_loglinear(cube, without(now.generators, t), margins=margins)) for t in terms]
        if not tried:
            break
        gain = {}
        for t, model in tried:
            d_df = model.df_resid() - now.df_resid()
            if criterion == "p":
                gain[t] = chi2_sf(model.g2 - now.g2, d_df) - (1 - level)
            else:
                price = 2 if criterion == "aic" else log(cube.n_records)
                gain[t] = price * d_df - (model.g2 - now.g2)
        if order == "strict":
            best = None
            for size in sorted({len(t) for t, _ in tried}, reverse=True):
                fit = [(t, m) for t, m in tried if len(t) == size and gain[t] > 0]
                if fit:
                    best = max(fit, key=lambda x: gain[x[0]])
                    break
            if best is None:
                break
        else:
            best = max(tried, key=lambda x: gain[x[0]])
            if gain[best[0]] <= 0:
                break
        step += 1
        path.append(_row(step, best[0], best[1], now, cube.names))
        now = best[1]
    return now, path


def forward_select(cube: Cube, *, level: float = 0.95, criterion: str = "p") -> tuple[LogLinearModel, list[dict]]:
    """From independence add the most significant interaction whose facets are all there."""
    margins = Marginals(cube)
    dims = range(len(cube.cards))
    now = fit_loglinear(cube, [frozenset([d]) for d in dims], margins=margins)
    path, step = [_row(0, None, now, None, cube.names)], 0
    while True:
        have = measures.closure(now.generators)
        candidates = [
            frozenset(c)
            for k in range(2, len(cube.cards) + 1)
            for c in combinations(dims, k)
            if frozenset(c) not in have and all(frozenset(c) - {d} in have for d in c)
        ]
        best = None
        for t in candidates:
            model = fit_loglinear(cube, maximal([*now.generators, t]), margins=margins)
            d_df = now.df_resid() - model.df_resid()
            if criterion == "p":
                p = chi2_sf(now.g2 - model.g2, d_df)
                gain = ((1 - level) - p, now.g2 - model.g2)
            else:
                price = 2 if criterion == "aic" else log(cube.n_records)
                gain = (now.g2 - model.g2 - price * d_df, 0.0)
            if gain[0] > 0 and (best is None or gain > best[0]):
                best = (gain, t, model)
        if best is None:
            break
        step += 1
        path.append(_row(step, best[1], best[2], now, cube.names))
        now = best[2]
    return now, path
