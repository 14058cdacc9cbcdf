"""Approximate queries on a mixture's factors, and their exact twins.

Slice, dice and roll-up of a mixture are mixtures again: a summed-out dimension drops its profiles, a
selection keeps profile rows, a hierarchy level adds profile rows up.  Components whose mass on the
selection is negligible go, and in each interval of a hierarchy level those whose mass there is, with a bound on
what that can change; a selection that holds all of a component's mass in a dimension that is summed out is left
out of that component's product.  Only the asked cells are evaluated.
"""

from __future__ import annotations

import re
from collections.abc import Mapping, Sequence
from dataclasses import dataclass, field
from math import prod

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.operators.cube import (
    Cube, Hierarchy, MAX_CELLS, exact_dice, exact_rollup_level, select_dims,
)
from cubemix.operators.mixture import MixtureModel

# ---- operators on the model ---------------------------------------------------------------------------


def rollup(model: MixtureModel, drop: Sequence[int | str]) -> MixtureModel:
    """Whole dimensions summed out: their profiles add up to one, or to the mass a selection left."""
    at = {model.axis(d) for d in drop}
    w = model.weights.copy()
    for d in at:
        w = w * model.factors[d].sum(axis=0)
    kept = [d for d in range(len(model.factors)) if d not in at]
    return MixtureModel(w, [model.factors[d] for d in kept], tuple(model.names[d] for d in kept) if model.names else ())


def rollup_level(model: MixtureModel, dim: int | str, parent: Sequence[int]) -> MixtureModel:
    """Members summed onto parent codes."""
    d = model.axis(dim)
    f = np.zeros((max(parent) + 1, model.m))
    np.add.at(f, np.asarray(parent), model.factors[d])
    return MixtureModel(model.weights, [*model.factors[:d], f, *model.factors[d + 1 :]], model.names)


def slice_model(model: MixtureModel, dim: int | str, code: int) -> MixtureModel:
    d = model.axis(dim)
    rest = [k for k in range(len(model.factors)) if k != d]
    return MixtureModel(
        model.weights * model.factors[d][code], [model.factors[k] for k in rest],
        tuple(model.names[k] for k in rest) if model.names else (),
    )


def dice_model(model: MixtureModel, where: Mapping[int | str, Sequence[int]], sum_out: Sequence[int | str] = ()) -> MixtureModel:
    """Rows outside the selection become zero, so codes stay; ``sum_out`` dimensions then leave."""
    factors = list(model.factors)
    for dim, codes in where.items():
        d = model.axis(dim)
        kept = np.zeros_like(factors[d])
        kept[list(codes)] = factors[d][list(codes)]
        factors[d] = kept
    return rollup(MixtureModel(model.weights, factors, model.names), sum_out)


def masses(model: MixtureModel, where: Mapping[int | str, Sequence[int]]) -> np.ndarray:
    """Mass of every component on a box."""
    w = model.weights.copy()
    for dim, codes in where.items():
        w = w * model.factors[model.axis(dim)][list(codes)].sum(axis=0)
    return w


def mass(model: MixtureModel, where: Mapping[int | str, Sequence[int]]) -> float:
    """Chance of a point, range, or any box."""
    return float(masses(model, where).sum())


def relevant_components(model: MixtureModel, where: Mapping, eps: float = 1e-4) -> list[int]:
    m = masses(model, where)
    return [k for k in range(model.m) if m[k] > eps * max(model.weights[k], 1e-300)]


def absorbed_predicates(model: MixtureModel, where: Mapping, eps: float = 1e-4) -> dict[int, list[int]]:
    """Per component the dimensions whose selection holds all of its mass: no test is needed there."""
    out: dict[int, list[int]] = {k: [] for k in range(model.m)}
    for dim, codes in where.items():
        d = model.axis(dim)
        held = model.factors[d][list(codes)].sum(axis=0)
        for k in range(model.m):
            if held[k] >= 1 - eps:
                out[k].append(d)
    return out


def prune(model: MixtureModel, eps: float = 1e-4, total: float = 0.0) -> MixtureModel:
    """Near-zero parameters set to zero and the rest scaled back to one.  Of ``total`` records a filled cell owes at least
    one in m to one component of a converged model, so parameters that stand for half of that stay, however rare; so do
    the heaviest component and profiles of near-zero entries alone."""
    least = 0.5 / model.m
    w = model.weights
    w = np.where((w > eps) | (w * total >= least) | (w == w.max()), w, 0.0)
    factors = []
    for f in model.factors:
        keep = (f > eps) | (f * w * total >= least)
        g = np.where(keep | ~keep.any(axis=0), f, 0.0)
        factors.append(g / np.maximum(g.sum(axis=0), 1e-300))
    return MixtureModel(w / w.sum(), factors, model.names, dict(model.info))


# ---- queries ------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class CubeQuery:
    """Group by dimensions (or levels), under a selection of members."""

    select: tuple[str, ...]
    where: tuple[tuple[str, tuple], ...] = ()
    levels: tuple[tuple[str, Hierarchy], ...] = ()
    having_min: float | None = None
    limit: int | None = None

    @staticmethod
    def of(select, where: Mapping | None = None, levels: Mapping | None = None, **more) -> CubeQuery:
        return CubeQuery(
            tuple(select), tuple((k, tuple(v)) for k, v in (where or {}).items()), tuple((levels or {}).items()), **more
        )


_TEXT = re.compile(r"\s*SELECT\s+(?P<s>.+?)(?:\s+WHERE\s+(?P<w>.+?))?(?:\s+HAVING\s+(?P<h>[\d.]+))?(?:\s+LIMIT\s+(?P<l>\d+))?\s*$", re.I | re.S)
_TEST = re.compile(r"(\w+)\s+IN\s*\(([^)]*)\)", re.I)


def parse_query(text: str, hierarchies: Mapping[str, Hierarchy] | None = None) -> CubeQuery:
    """``SELECT dim, dim@level WHERE dim IN (a, b) AND ... HAVING least LIMIT k``."""
    m = _TEXT.match(text)
    if not m:
        raise ValueError(f"not a cube query: {text}")
    select, levels = [], {}
    for part in m["s"].split(","):
        name, _, level = part.strip().partition("@")
        select.append(name)
        if level:
            levels[name] = (hierarchies or {})[level]
    where = {d: [x.strip().strip("'\"") for x in xs.split(",")] for d, xs in _TEST.findall(m["w"] or "")}
    return CubeQuery.of(
        select, where, levels, having_min=float(m["h"]) if m["h"] else None, limit=int(m["l"]) if m["l"] else None
    )


@dataclass
class Plan:
    """What is left to do after the rewrites."""

    model: MixtureModel  # kept components, selected profiles, summed-out dimensions gone
    codes: list[list[int]]  # per kept dimension the codes of the answer grid
    names: list[list[str]]  # and their members
    dims: list[str]
    components: list[int]
    absorbed: dict[int, list[int]]
    bound: float  # chance mass that pruning may have removed or added
    steps: list[str] = field(default_factory=list)
    intervals: dict[str, dict[str, list[int]]] = field(default_factory=dict)  # level -> parent -> components left
    spared: int = 0  # factors left out of products, as their predicates are absorbed

    @property
    def grid(self) -> int:
        return prod(len(c) for c in self.codes)

    @property
    def operations(self) -> int:
        return (len(self.codes) + 1) * self.evaluations

    @property
    def evaluations(self) -> int:
        """Pairs of an answer cell and a component that can contribute to it."""
        rows = [np.count_nonzero(f[c], axis=0).astype(object) for f, c in zip(self.model.factors, self.codes)]
        return int(sum(prod(r[j] for r in rows) for j in range(self.model.m)))

    @property
    def profile_entries(self) -> int:
        """Profile entries that the answer reads."""
        return int(sum(np.count_nonzero(f[c]) for f, c in zip(self.model.factors, self.codes)))


def plan_query(query: CubeQuery, cube: Cube, model: MixtureModel, *, eps: float = 1e-4, pruning: bool = True) -> Plan:
    steps = []
    where = {cube.axis(d): cube.code_of(d, ms) for d, ms in query.where}
    components = relevant_components(model, where, eps) if pruning else list(range(model.m))
    dropped = [k for k in range(model.m) if k not in components]
    bound = float(masses(model, where)[dropped].sum()) if dropped else 0.0
    absorbed = absorbed_predicates(model, where, eps)
    if dropped:
        steps.append(f"components {dropped} dropped, mass at most {bound:.3g}")
    now = MixtureModel(model.weights[components], [f[:, components] for f in model.factors], cube.names)
    now = dice_model(now, where)
    codes: dict[int, list[int]] = {}
    names: dict[int, list[str]] = {}
    levels = dict(query.levels)
    for name in query.select:
        d = cube.axis(name)
        members = [str(m) for m in cube.members(d)]
        chosen = sorted(where.get(d, range(cube.cards[d])))
        if name in levels:
            parent, parents = levels[name].codes(members)
            now = rollup_level(now, d, parent)
            steps.append(f"{name} summed onto {len(parents)} parents")
            codes[d] = sorted({parent[c] for c in chosen})
            names[d] = [str(parents[c]) for c in codes[d]]
        else:
            codes[d] = chosen
            names[d] = [members[c] for c in chosen]
    keep = [cube.axis(n) for n in query.select]
    gone = [d for d in range(len(cube.cards)) if d not in keep]
    spared, intervals = 0, {}
    if pruning:
        for d in set(gone) & set(where):
            held = now.factors[d].sum(axis=0)
            free = [j for j, k in enumerate(components) if d in absorbed[k] and held[j] > 0]
            if free:
                now.factors[d][:, free] /= held[free]
                bound += float((now.weights[free] * np.maximum(0.0, 1 - held[free])).sum())
                spared += len(free)
                steps.append(f"test on {cube.names[d]} left out for components {[components[j] for j in free]}")
        box = [f.sum(axis=0) for f in now.factors]
        for name in levels:
            d = cube.axis(name)
            if d not in codes:
                continue
            others = np.prod([b for k, b in enumerate(box) if k != d], axis=0)
            there = now.weights * others * now.factors[d]  # parents x components
            out = there <= eps * now.weights
            bound += float(there[out].sum())
            now.factors[d] = np.where(out, 0.0, now.factors[d])
            intervals[name] = {p: [components[j] for j in np.flatnonzero(~out[c])] for c, p in zip(codes[d], names[d])}
    if gone:
        steps.append(f"profiles of {[cube.names[d] for d in gone]} dropped")
    now = rollup(now, gone)
    order = sorted(keep)
    now = MixtureModel(now.weights, [now.factors[order.index(d)] for d in keep], tuple(query.select))
    return Plan(now, [codes[d] for d in keep], [names[d] for d in keep], list(query.select), components, absorbed, bound, steps, intervals, spared)


def grid_frame(spark, plan: Plan, max_cells: int = MAX_CELLS) -> DataFrame:
    """g0 .. : positions on the answer grid, from one range of numbers."""
    if plan.grid > max_cells:
        raise ValueError(f"an answer of {plan.grid} cells exceeds max_cells = {max_cells}")
    step, columns = plan.grid, []
    for k, c in enumerate(plan.codes):
        step //= max(1, len(c))
        columns.append((F.floor(F.col("id") / max(1, step)) % len(c)).cast("int").alias(f"g{k}"))
    return spark.range(plan.grid).select(*columns)


def answer(query: CubeQuery, cube: Cube, model: MixtureModel, *, eps: float = 1e-4, pruning: bool = True) -> DataFrame:
    """Members and ``approx``: a grid of the asked cells joined with the few selected profile rows."""
    plan = plan_query(query, cube, model, eps=eps, pruning=pruning)
    spark = cube.spark
    out = grid_frame(spark, plan)
    m = plan.model.m
    for k, (codes, names) in enumerate(zip(plan.codes, plan.names)):
        rows = [(g, name, *map(float, plan.model.factors[k][code])) for g, (code, name) in enumerate(zip(codes, names))]
        columns = ", ".join([f"g{k} int", f"m{k} string", *[f"a{k}_{j} double" for j in range(m)]])
        out = out.join(F.broadcast(spark.createDataFrame(rows, columns)), f"g{k}")
    total = F.lit(0.0)
    for j in range(m):
        e = F.lit(float(plan.model.weights[j]) * cube.total)
        for k in range(len(plan.codes)):
            e = e * F.col(f"a{k}_{j}")
        total = total + e
    out = out.select(*[F.col(f"m{k}").alias(n) for k, n in enumerate(plan.dims)], total.alias("approx"))
    if query.having_min is not None:
        out = out.where(F.col("approx") >= query.having_min)
    if query.limit is not None:
        out = out.orderBy(F.desc("approx"), *plan.dims).limit(query.limit)
    return out


def answer_exact(query: CubeQuery, cube: Cube) -> DataFrame:
    """The same query on the cells: members and ``exact``, non-empty cells only."""
    now = exact_dice(cube, dict(query.where))
    for name, hierarchy in query.levels:
        now = exact_rollup_level(now, name, hierarchy)
    now = select_dims(now, query.select)
    out = now.decoded().withColumnRenamed("n", "exact")
    out = out.select(*[F.col(n).cast("string").alias(n) for n in query.select], "exact")
    if query.having_min is not None:
        out = out.where(F.col("exact") >= query.having_min)
    if query.limit is not None:
        out = out.orderBy(F.desc("exact"), *query.select).limit(query.limit)
    return out


def compare(query: CubeQuery, cube: Cube, model: MixtureModel, **how) -> DataFrame:
    """Members, exact, approx, abs_err over the whole answer grid."""
    approx = answer(query, cube, model, **how)
    both = approx.join(answer_exact(query, cube), list(query.select), "left").fillna(0.0, ["exact"])
    return both.withColumn("abs_err", F.abs(F.col("exact") - F.col("approx")))


def answer_loglinear(query: CubeQuery, cube: Cube, model) -> DataFrame:
    """The query on a log-linear model's fitted grid, for comparison on equal terms."""
    grid = model.dense()
    rows = [(*map(int, at), float(grid[at])) for at in np.ndindex(grid.shape) if grid[at] > 0]
    cells = cube.spark.createDataFrame(rows, ", ".join(f"{c} int" for c in cube.codes) + ", n double")
    fitted = Cube(cube.names, cells, cube.dictionaries, cube.cards)
    return answer_exact(query, fitted).withColumnRenamed("exact", "approx")


def answer_avg(sums: DataFrame, counts: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Average measure from the answers of a weighted cube's model and of its count cube's model."""
    joined = sums.withColumnRenamed("approx", "s").join(counts.withColumnRenamed("approx", "c"), list(keys))
    return joined.select(*keys, (F.col("s") / F.col("c")).alias("approx"))


def answer_share(out: DataFrame, over: Sequence[str] = ()) -> DataFrame:
    """Share of each cell in its group's approximate total."""
    from pyspark.sql import Window

    if not over:  # one row of the whole, not one task of all rows
        whole = out.agg(F.sum("approx").alias("__whole"))
        return out.crossJoin(F.broadcast(whole)).withColumn("share", F.col("approx") / F.col("__whole")).drop("__whole")
    return out.withColumn("share", F.col("approx") / F.sum("approx").over(Window.partitionBy(*over)))


def cost_materialise(cards: Sequence[int], m: int) -> int:
    """Operations to expand the model to all cells and add them up."""
    cells = prod(cards)
    return (len(cards) + 1) * m * cells + cells


def cost_model(kept: Sequence[int], m: int) -> int:
    """Operations to evaluate the rolled-up model on the kept dimensions."""
    return (len(kept) + 1) * m * prod(kept)


def check_rollup_identity(model: MixtureModel, dims: Sequence[int]) -> float:
    """Largest difference between rolling up the model and rolling up the expanded cube."""
    expanded = model.dense().sum(axis=tuple(dims))
    return float(np.abs(rollup(model, dims).dense() - expanded).max())


def derived_gap(model: MixtureModel, cube: Cube, drop: Sequence[int | str], *, refit: bool = True) -> dict:
    """Deviance of the rolled-up model on the rolled-up cube, and of a fit made for that cube."""
    from cubemix.operators import measures
    from cubemix.operators.mixture import fit_mixture

    keep = [d for d in range(len(cube.cards)) if d not in {cube.axis(x) for x in drop}]
    small, derived = select_dims(cube, keep), rollup(model, drop)
    out = {"g2_derived": measures.deviance(derived, small)}
    if refit:
        out["g2_refit"] = measures.deviance_from(fit_mixture(small, model.m, n_starts=3, max_iter=300).info["loglik"], small)
    return out


class CubeSession:
    """Named cubes with models, queried by text or by CubeQuery; answers are temporary views."""

    def __init__(self, cube: Cube, model: MixtureModel, hierarchies: Mapping[str, Hierarchy] | None = None):
        self.cube, self.model, self.hierarchies = cube, model, dict(hierarchies or {})

    def query(self, query: str | CubeQuery, view: str | None = None) -> DataFrame:
        if isinstance(query, str):
            query = parse_query(query, self.hierarchies)
        out = answer(query, self.cube, self.model)
        if view:
            out.createOrReplaceTempView(view)
        return out

    def explain(self, query: str | CubeQuery) -> Plan:
        if isinstance(query, str):
            query = parse_query(query, self.hierarchies)
        return plan_query(query, self.cube, self.model)

    def choose_side(self, query: str | CubeQuery) -> str:
        """``model`` or ``exact``, whichever takes fewer operations."""
        return "model" if self.explain(query).operations <= self.cube.totals["nnz"] else "exact"
