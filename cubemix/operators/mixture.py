"""Mixtures of conditionally independent multinomials: evaluation, EM, selection, storage form.

A model is a weight per component and, per dimension, a profile matrix members x components.  One EM pass
needs, per dimension, the sums of the components' shares of the cells by member; they add up over any
split of the cells, so a pass is one scan with partial sums.  Four kernels do it:

* ``local``   cells of a small cube as arrays on the driver;
* ``expr``    factors joined by broadcast, shares as one expression, all sums by grouping sets;
* ``arrow``   factors sent to the tasks, ``bincount`` per batch, one partial row per task and entry;
* ``shuffle`` dimensions too long to send: their profiles stay tables, joined on their codes.

The first three take any number of models in a pass, so starts and component counts share every scan.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubemix.operators import measures
from cubemix.operators.cube import Cube
from cubemix.operators.storage import discard, settled

LOCAL_CELLS = 200_000
EXPR_ENTRIES = 2_000
ARROW_ENTRIES = 5_000_000
LONG_ENTRIES = 200_000  # of a dimension whose profiles are sent or broadcast
FLOOR = 1e-300


@dataclass
class MixtureModel:
    weights: np.ndarray
    factors: list[np.ndarray]  # per dimension: members x components
    names: tuple[str, ...] = ()
    info: dict = field(default_factory=dict)

    kind = "mixture"

    @property
    def m(self) -> int:
        return len(self.weights)

    @property
    def cards(self) -> tuple[int, ...]:
        return tuple(f.shape[0] for f in self.factors)

    def axis(self, dim: int | str) -> int:
        return dim if isinstance(dim, int) else self.names.index(dim)

    def entries(self) -> int:
        return self.m * sum(self.cards)

    def at(self, codes: np.ndarray) -> np.ndarray:
        """Chance of each row of codes."""
        s = np.broadcast_to(self.weights, (len(codes), self.m)).copy()
        for d, f in enumerate(self.factors):
            s *= f[codes[:, d]]
        return s.sum(axis=1)

    def dense(self) -> np.ndarray:
        out = self.weights
        for f in self.factors:
            out = out[..., None, :] * f
        return out.sum(axis=-1)

    def long(self, spark: SparkSession) -> DataFrame:
        """dim, code, comp, p: the stored form; the weights are dim -1."""
        rows = [(-1, 0, m, float(w)) for m, w in enumerate(self.weights)]
        for d, f in enumerate(self.factors):
            rows += [(d, c, m, float(f[c, m])) for c in range(f.shape[0]) for m in range(self.m)]
        return spark.createDataFrame(rows, "dim int, code int, comp int, p double")

    @staticmethod
    def from_long(rows, names: Sequence[str] = ()) -> MixtureModel:
        rows = [tuple(r) for r in rows]
        m = 1 + max(r[2] for r in rows)
        weights = np.zeros(m)
        dims = 1 + max(r[0] for r in rows)
        cards = [1 + max(r[1] for r in rows if r[0] == d) for d in range(dims)]
        factors = [np.zeros((c, m)) for c in cards]
        for dim, code, comp, p in rows:
            if dim < 0:
                weights[comp] = p
            else:
                factors[dim][code, comp] = p
        return MixtureModel(weights, factors, tuple(names))

    def wide(self, spark: SparkSession, d: int, prefix: str = "p") -> DataFrame:
        """c{d}, {prefix}{d}_0 ..: the profiles of one dimension, one row per member."""
        columns = ", ".join([f"c{d} int", *[f"{prefix}{d}_{m} double" for m in range(self.m)]])
        return spark.createDataFrame([(c, *map(float, row)) for c, row in enumerate(self.factors[d])], columns)

    def sent(self, spark: SparkSession, d: int) -> DataFrame:
        """The profiles of one dimension for a join: broadcast if they are short."""
        table = self.wide(spark, d)
        return F.broadcast(table) if self.factors[d].size <= LONG_ENTRIES else table

    def joints(self, cells: DataFrame) -> tuple[DataFrame, list]:
        """``cells`` with all profiles joined, and one column per component: its chance of the cell."""
        out = cells
        for d in range(len(self.factors)):
            out = out.join(self.sent(cells.sparkSession, d), f"c{d}")
        joint = []
        for m, w in enumerate(self.weights):
            e = F.lit(float(w))
            for d in range(len(self.factors)):
                e = e * F.col(f"p{d}_{m}")
            joint.append(e)
        return out, joint

    def prob(self, cells: DataFrame) -> DataFrame:
        """``cells`` with ``s``, the modelled chance."""
        out, joint = self.joints(cells)
        return out.select(*cells.columns, sum(joint[1:], joint[0]).alias("s"))

    def expected(self, cells: DataFrame, total: float) -> DataFrame:
        return self.prob(cells).withColumn("e", F.col("s") * F.lit(total))

    def responsibilities(self, cells: DataFrame) -> DataFrame:
        """``cells`` with ``r``: the components' posterior chances."""
        out, joint = self.joints(cells)
        s = sum(joint[1:], joint[0])
        return out.select(*cells.columns, F.array(*[j / s for j in joint]).alias("r"))

    def assign(self, cells: DataFrame) -> DataFrame:
        """``cells`` with ``comp``: the most probable component (the first among equals)."""
        r = self.responsibilities(cells)
        return r.withColumn("comp", F.array_position("r", F.array_max("r")).cast("int") - 1).drop("r")

    def sum_of_squares(self) -> float:
        """Sum of squared chances over the whole grid, from the profiles' inner products."""
        gram = np.outer(self.weights, self.weights)
        for f in self.factors:
            gram = gram * (f.T @ f)
        return float(gram.sum())

    def n_params(self, convention: str = "table") -> int:
        return measures.mixture_params(self.cards, self.m, convention)

    def nonzero_params(self, eps: float = 0.0) -> int:
        """Parameters above ``eps``; their number never exceeds ``n_params`` of the table convention."""
        zero = sum(int((f <= eps).sum()) for f in self.factors)
        return self.n_params() - zero

    def df_resid(self, convention: str = "table") -> int:
        return int(np.prod([int(c) for c in self.cards], dtype=object)) - self.n_params(convention)


# ---- starts -------------------------------------------------------------------------------------------


def noise(seed: int, dim: int, code: int, comp: int) -> float:
    """In [0, 1): the same number in every engine that has MD5."""
    return int(hashlib.md5(f"{seed}:{dim}:{code}:{comp}".encode()).hexdigest()[:8], 16) / 2**32


def init_uniform_perturbed(cards: Sequence[int], m: int, perturb: float = 0.1, seed: int = 42) -> MixtureModel:
    """Uniform profiles and weights with a small perturbation of known noise."""
    w = np.array([1 + perturb * noise(seed, -1, 0, k) for k in range(m)])
    factors = []
    for d, card in enumerate(cards):
        f = np.array([[1 + perturb * noise(seed, d, c, k) for k in range(m)] for c in range(card)]).reshape(card, m)
        factors.append(f / f.sum(axis=0))
    return MixtureModel(w / w.sum(), factors)


def init_random(cards: Sequence[int], m: int, seed: int = 42) -> MixtureModel:
    rng = np.random.default_rng(seed)
    return MixtureModel(rng.dirichlet(np.full(m, 5.0)), [rng.dirichlet(np.ones(c), m).T for c in cards])


def init_split(model: MixtureModel, perturb: float = 0.1, seed: int = 42) -> MixtureModel:
    """One component more: the heaviest one in two slightly different halves."""
    k = int(model.weights.argmax())
    rng = np.random.default_rng(seed)
    w = np.append(model.weights, model.weights[k] / 2)
    w[k] /= 2
    factors = []
    for f in model.factors:
        g = f[:, k] * (1 + perturb * rng.uniform(-1, 1, f.shape[0]))
        factors.append(np.column_stack([f, g / g.sum()]))
    return MixtureModel(w, factors, model.names)


def init_from_sample(cube: Cube, m: int, frac: float, seed: int = 42, **fit) -> MixtureModel:
    """A start from a fit on a share of the cells: few full passes remain for the large cube."""
    part = Cube(cube.names, settled(cube.cells.sample(frac, seed), "sample"), cube.dictionaries, cube.cards)
    model = fit_mixture(part, m, seed=seed, **fit)
    factors = [(f + 1e-6) / (f + 1e-6).sum(axis=0) for f in model.factors]  # unseen members may return
    return MixtureModel(model.weights, factors, cube.names)


# ---- kernels ------------------------------------------------------------------------------------------


def _accumulate(codes: np.ndarray, n: np.ndarray, model: MixtureModel) -> tuple[list[np.ndarray], float]:
    """Per dimension the shares summed by member, and the log-likelihood."""
    joint = np.broadcast_to(model.weights, (len(n), model.m)).copy()
    for d, f in enumerate(model.factors):
        joint *= f[codes[:, d]]
    s = joint.sum(axis=1)
    safe = np.maximum(s, FLOOR)
    r = joint * (n / safe)[:, None]
    sums = [
        np.column_stack([np.bincount(codes[:, d], weights=r[:, k], minlength=f.shape[0]) for k in range(model.m)])
        for d, f in enumerate(model.factors)
    ]
    return sums, float((n * np.log(safe)).sum())


class LocalKernel:
    def __init__(self, cube: Cube):
        self.codes, self.n = cube.local()

    def __call__(self, models: list[MixtureModel]):
        return [_accumulate(self.codes, self.n, model) for model in models]

    def close(self) -> None:
        pass


class ExprKernel:
    """Grouping sets over one projection of the shares."""

    def __init__(self, cube: Cube):
        self.cube = cube
        self.cells = cube.cells.persist()

    def frame(self, model: MixtureModel) -> DataFrame:
        joined, joint = model.joints(self.cells)
        s = F.greatest(sum(joint[1:], joint[0]), F.lit(FLOOR))
        shares = joined.withColumn("s", s)
        view = f"cubemix_shares_{id(self)}"
        shares.select(
            *self.cube.codes, *[(F.col("n") * j / F.col("s")).alias(f"r{m}") for m, j in enumerate(joint)],
            (F.col("n") * F.log("s")).alias("ll"),
        ).createOrReplaceTempView(view)
        codes = ", ".join(self.cube.codes)
        sets = ", ".join(f"({c})" for c in self.cube.codes) + ", ()"
        sums = ", ".join(f"sum(r{m}) AS r{m}" for m in range(model.m))
        return self.cube.spark.sql(
            f"SELECT grouping_id({codes}) AS grouping, coalesce({codes}) AS code, {sums}, sum(ll) AS ll "
            f"FROM {view} GROUP BY {codes} GROUPING SETS ({sets})"
        )

    def __call__(self, models: list[MixtureModel]):
        out = []
        dims = len(self.cube.codes)
        for model in models:
            sums = [np.zeros((c, model.m)) for c in model.cards]
            ll = 0.0
            for row in self.frame(model).collect():  # one row per member
                if row.grouping == (1 << dims) - 1:
                    ll = row.ll
                else:
                    d = next(i for i in range(dims) if not row.grouping >> (dims - 1 - i) & 1)
                    sums[d][row.code] = [row[f"r{m}"] for m in range(model.m)]
            out.append((sums, ll or 0.0))
        return out

    def close(self) -> None:
        self.cells.unpersist()


class ArrowKernel:
    """Partial sums by task; every model of the pack in the same scan."""

    def __init__(self, cube: Cube):
        self.cube = cube
        self.cells = cube.cells.select(*cube.codes, "n").persist()

    def __call__(self, models: list[MixtureModel]):
        shared = self.cube.spark.sparkContext.broadcast([(m.weights, m.factors) for m in models])
        dims = len(self.cube.codes)

        def run(batches):
            mine = [MixtureModel(w, f) for w, f in shared.value]
            held = None
            for batch in batches:
                codes = np.column_stack([batch.column(d).to_numpy() for d in range(dims)])
                part = [_accumulate(codes, batch.column(dims).to_numpy(), m) for m in mine]
                if held is None:
                    held = part
                else:
                    for (a, _), (b, _) in zip(held, part):
                        for x, y in zip(a, b):
                            x += y
                    held = [(a, p + q) for (a, p), (_, q) in zip(held, part)]
            for k, (sums, ll) in enumerate(held or []):
                for d, s in enumerate(sums):
                    at = np.flatnonzero(s)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(at), k), pa.int32()), pa.array(np.full(len(at), d), pa.int32()), pa.array(at, pa.int64()), pa.array(s.reshape(-1)[at], pa.float64())],
                        names=["model", "dim", "entry", "value"],
                    )
                yield pa.RecordBatch.from_arrays(
                    [pa.array([k], pa.int32()), pa.array([-1], pa.int32()), pa.array([0], pa.int64()), pa.array([ll], pa.float64())],
                    names=["model", "dim", "entry", "value"],
                )

        rows = (
            self.cells.mapInArrow(run, "model int, dim int, entry long, value double")
            .groupBy("model", "dim", "entry").agg(F.sum("value").alias("value")).toPandas()
        )
        out = []
        for k, model in enumerate(models):
            sums, ll = [np.zeros(f.shape) for f in model.factors], 0.0
            for d in range(-1, dims):
                part = rows[(rows["model"] == k) & (rows["dim"] == d)]
                if d < 0:
                    ll = float(part["value"].sum())
                else:
                    sums[d].reshape(-1)[part["entry"].to_numpy(dtype=np.int64)] = part["value"].to_numpy()
            out.append((sums, ll))
        shared.unpersist()
        return out

    def close(self) -> None:
        self.cells.unpersist()


def table_pass(cube: Cube, model: MixtureModel, tables: dict[int, DataFrame]) -> tuple[MixtureModel, dict[int, DataFrame], float]:
    """One EM pass with the profiles of some dimensions as tables (c{d}, p0 ..): cells meet them by joins on their
    codes, all other dimensions are sent along.  The shares are written once; every sum comes from them.
    Returns the model (with placeholders for the long dimensions), the new tables, and the log-likelihood."""
    others = [d for d in range(len(cube.cards)) if d not in tables]
    joined, parts = _with_tables(cube.cells, model, tables)
    joint = _joint(model, parts)
    shares = settled(
        joined.withColumn("s", F.greatest(sum(joint[1:], joint[0]), F.lit(FLOOR))).select(
            *cube.codes, *[(F.col("n") * j / F.col("s")).alias(f"r{m}") for m, j in enumerate(joint)],
            (F.col("n") * F.log("s")).alias("ll"),
        ),
        "shares",
    )
    sums = [F.sum(f"r{m}").alias(f"r{m}") for m in range(model.m)]
    *weights, ll = shares.agg(*sums, F.sum("ll")).first()
    weights = np.array(weights, dtype=np.float64)
    factors = [np.ones((1, model.m)) if d in tables else np.zeros((cube.cards[d], model.m)) for d in range(len(cube.cards))]
    if others:
        place = F.explode(F.array(*[F.struct(F.lit(d).alias("d"), F.col(f"c{d}").alias("c")) for d in others]))
        rows = shares.select(place.alias("at"), *[f"r{m}" for m in range(model.m)]).groupBy("at").agg(*sums).collect()
        for row in rows:  # one row per member of a short dimension
            factors[row[0].d][row[0].c] = np.array(row[1:]) / np.maximum(weights, FLOOR)
    fresh = {}
    for d in tables:
        long_sums = settled(shares.groupBy(f"c{d}").agg(*sums), "long")
        ratio = [(F.col(f"r{m}") / F.lit(float(max(w, FLOOR)))).alias(f"p{m}") for m, w in enumerate(weights)]
        fresh[d] = long_sums.select(f"c{d}", *ratio)
        fresh[d].settled_at = long_sums.settled_at
    discard(shares, *[t for t in tables.values() if hasattr(t, "settled_at")])
    return MixtureModel(weights / weights.sum(), factors, model.names), fresh, ll


def _with_tables(cells: DataFrame, model: MixtureModel, tables: dict[int, DataFrame]) -> tuple[DataFrame, dict[int, str]]:
    """``cells`` with all profiles joined, and per dimension the prefix of its columns."""
    parts = {}
    for d in range(len(model.factors)):
        parts[d] = f"t{d}_" if d in tables else f"p{d}_"
        if d in tables:
            named = tables[d].select(f"c{d}", *[F.col(f"p{m}").alias(f"t{d}_{m}") for m in range(model.m)])
            cells = cells.join(named.hint("merge"), f"c{d}")
        else:
            cells = cells.join(model.sent(cells.sparkSession, d), f"c{d}")
    return cells, parts


def _joint(model: MixtureModel, parts: dict[int, str]) -> list:
    joint = []
    for m, w in enumerate(model.weights):
        e = F.lit(float(w))
        for prefix in parts.values():
            e = e * F.col(f"{prefix}{m}")
        joint.append(e)
    return joint


def shuffle_pass(cube: Cube, model: MixtureModel, long_dim: int, profiles: DataFrame) -> tuple[MixtureModel, DataFrame, float]:
    """``table_pass`` with one long dimension."""
    model, tables, ll = table_pass(cube, model, {long_dim: profiles})
    return model, tables[long_dim], ll


@dataclass
class LongMixture:
    """A mixture some of whose dimensions are too long to send: their profiles are tables (c{d}, p0 ..)."""

    short: MixtureModel  # placeholders for the long dimensions
    tables: dict[int, DataFrame]
    cards: tuple[int, ...]
    info: dict = field(default_factory=dict)

    kind = "mixture"

    @property
    def m(self) -> int:
        return self.short.m

    @property
    def weights(self) -> np.ndarray:
        return self.short.weights

    def prob(self, cells: DataFrame) -> DataFrame:
        out, parts = _with_tables(cells, self.short, self.tables)
        joint = _joint(self.short, parts)
        return out.select(*cells.columns, sum(joint[1:], joint[0]).alias("s"))

    def responsibilities(self, cells: DataFrame) -> DataFrame:
        out, parts = _with_tables(cells, self.short, self.tables)
        joint = _joint(self.short, parts)
        s = sum(joint[1:], joint[0])
        return out.select(*cells.columns, F.array(*[j / s for j in joint]).alias("r"))

    def top_members(self, cube: Cube, d: int, k: int) -> DataFrame:
        """comp, rank, member, p: the k heaviest members of one long dimension per component."""
        from pyspark.sql import Window

        names = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias("member"))
        parts = None
        for m in range(self.m):  # k rows each, found without ordering the whole table
            top = self.tables[d].orderBy(F.desc(f"p{m}"), f"c{d}").limit(k).select(F.lit(m).alias("comp"), f"c{d}", F.col(f"p{m}").alias("p"))
            parts = top if parts is None else parts.unionByName(top)
        rank = F.row_number().over(Window.partitionBy("comp").orderBy(F.desc("p"), f"c{d}"))
        return parts.withColumn("rank", rank).join(names, f"c{d}").select("comp", "rank", "member", "p")

    def n_params(self, convention: str = "table") -> int:
        return measures.mixture_params(self.cards, self.m, convention)

    def df_resid(self, convention: str = "table") -> int:
        return int(np.prod([int(c) for c in self.cards], dtype=object)) - self.n_params(convention)


def long_start(cube: Cube, m: int, long_dim: int, perturb: float = 0.1, seed: int = 42) -> DataFrame:
    """The perturbed uniform profiles of a long dimension as a table: the same noise, made where the rows are."""
    columns = []
    for k in range(m):
        text = F.concat_ws(":", F.lit(seed), F.lit(long_dim), F.col("code"), F.lit(k))
        unit = F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(2.0**32)
        columns.append((1 + F.lit(perturb) * unit).alias(f"p{k}"))
    raw = cube.dictionaries[long_dim].select(F.col("code").alias(f"c{long_dim}"), *columns)
    sums = raw.agg(*[F.sum(f"p{k}").alias(f"p{k}") for k in range(m)]).first()
    return raw.select(f"c{long_dim}", *[(F.col(f"p{k}") / F.lit(sums[k])).alias(f"p{k}") for k in range(m)])


def fit_long(
    cube: Cube, m: int, long_dims: int | Sequence[int], *, tol: float = 1e-6, max_iter: int = 50, seed: int = 42
) -> tuple[MixtureModel, DataFrame | dict[int, DataFrame], list[float]]:
    """EM with the profiles of long dimensions kept as tables throughout: the model of the other dimensions,
    the table (or a table per dimension, where several are given), and the trace of log-likelihoods."""
    at = [long_dims] if isinstance(long_dims, int) else list(long_dims)
    model = init_uniform_perturbed([1 if d in at else c for d, c in enumerate(cube.cards)], m, seed=seed)
    tables, trace = {d: long_start(cube, m, d, seed=seed) for d in at}, []
    for _ in range(max_iter):
        model, tables, ll = table_pass(cube, model, tables)
        trace.append(ll)
        if len(trace) > 1 and trace[-1] - trace[-2] < tol:
            break
    model.names = cube.names
    return model, tables[long_dims] if isinstance(long_dims, int) else tables, trace


def fit_tables(cube: Cube, m: int, *, n_starts: int = 1, seed: int = 42, **how) -> LongMixture:
    """The best of several fits with every dimension of more than ``LONG_ENTRIES`` entries as a table."""
    at = [d for d, c in enumerate(cube.cards) if c * m > LONG_ENTRIES]
    best = None
    for k in range(1 if m == 1 else n_starts):
        model, tables, trace = fit_long(cube, m, at, seed=seed + k, **how)
        settled_ = len(trace) > 1 and trace[-1] - trace[-2] < how.get("tol", 1e-6)
        info = {"loglik": trace[-1], "iterations": len(trace), "converged": settled_, "trace": trace}
        if best is None or info["loglik"] > best.info["loglik"]:
            best = LongMixture(model, tables, cube.cards, info)
    return best


KERNELS = {"local": LocalKernel, "expr": ExprKernel, "arrow": ArrowKernel}


def choose_kernel(cube: Cube, entries: int) -> str:
    if cube.totals["nnz"] <= LOCAL_CELLS:
        return "local"
    if entries <= EXPR_ENTRIES:
        return "expr"
    if entries <= ARROW_ENTRIES:
        return "arrow"
    return "shuffle"


def update(model: MixtureModel, sums: list[np.ndarray], total: float) -> MixtureModel:
    weights = sums[0].sum(axis=0)
    alive = weights > FLOOR
    factors = [np.where(alive, s / np.where(alive, weights, 1.0), 1.0 / s.shape[0]) for s in sums]
    return MixtureModel(weights / total, factors, model.names)


def em_step(cube: Cube, model: MixtureModel, kernel: str = "local") -> tuple[MixtureModel, float]:
    """The next model and the log-likelihood of the given one."""
    run = KERNELS[kernel](cube)
    ((sums, ll),) = run([model])
    run.close()
    return update(model, sums, cube.total), ll


def em_steps(cube: Cube, model: MixtureModel, steps: int, kernel: str = "local") -> MixtureModel:
    run = KERNELS[kernel](cube)
    for _ in range(steps):
        ((sums, _),) = run([model])
        model = update(model, sums, cube.total)
    run.close()
    model.names = cube.names
    return model


def fit_pack(
    cube: Cube,
    starts: Sequence[MixtureModel],
    *,
    tol: float = 1e-6,
    max_iter: int = 1000,
    kernel: str = "auto",
) -> list[MixtureModel]:
    """EM from every start, all in the same passes; a model leaves the pack when its gain falls below tol.
    ``info`` holds loglik, iterations, converged and the trace of log-likelihoods."""
    if cube.total <= 0:
        raise ValueError("the cube is empty")
    entries = sum(s.entries() for s in starts)
    run = KERNELS[choose_kernel(cube, entries) if kernel == "auto" else kernel](cube)
    live = dict(enumerate(starts))
    traces: dict[int, list[float]] = {k: [] for k in live}
    done: dict[int, MixtureModel] = {}
    for turn in range(max_iter + 1):
        keys = list(live)
        for k, (sums, ll) in zip(keys, run([live[k] for k in keys])):
            trace = traces[k]
            trace.append(ll)
            settled_ = len(trace) > 1 and trace[-1] - trace[-2] < tol
            if settled_ or turn == max_iter:
                model = live.pop(k)
                model.names = cube.names
                model.info = {"loglik": ll, "iterations": turn, "converged": settled_, "trace": trace}
                done[k] = model
            else:
                live[k] = update(live[k], sums, cube.total)
        if not live:
            break
    run.close()
    return [done[k] for k in range(len(starts))]


def fit_mixture(
    cube: Cube,
    m: int,
    *,
    tol: float = 1e-6,
    max_iter: int = 1000,
    n_starts: int = 8,
    seed: int = 42,
    perturb: float = 0.1,
    init: str = "perturbed",
    kernel: str = "auto",
) -> MixtureModel:
    """The best of several EM runs.  ``init``: perturbed uniform (default) or random profiles.  Profiles that are too
    long to send stay tables (a LongMixture; its starts are perturbed uniform)."""
    make = {
        "perturbed": lambda s: init_uniform_perturbed(cube.cards, m, perturb, s),
        "random": lambda s: init_random(cube.cards, m, s),
    }[init]
    if kernel == "shuffle" or (kernel == "auto" and choose_kernel(cube, m * sum(cube.cards)) == "shuffle"):
        return fit_tables(cube, m, n_starts=n_starts, seed=seed, tol=tol, max_iter=max_iter)
    starts = [make(seed + k) for k in range(1 if m == 1 else n_starts)]
    return max(fit_pack(cube, starts, tol=tol, max_iter=max_iter, kernel=kernel), key=lambda x: x.info["loglik"])


def model_scores(cube: Cube, model: MixtureModel) -> dict:
    row = measures.scores(cube, kind="mixture", f=model.n_params(), loglik=model.info["loglik"])
    return {"model": "mixture", "m": model.m, **row, "iterations": model.info["iterations"], "converged": model.info["converged"]}


def select_components(
    cube: Cube,
    m_max: int = 12,
    *,
    patience: int = 2,
    packed: bool = True,
    n_starts: int = 8,
    seed: int = 42,
    tol: float = 1e-6,
    max_iter: int = 1000,
    init: str = "perturbed",
) -> tuple[list[dict], dict[int, MixtureModel]]:
    """Score table over component counts with the saturated model as the last row, and the fitted models.
    Counts whose parameters reach the number of cells are not tried.  Packed, all counts and starts share
    every scan; otherwise the search stops after ``patience`` counts without a better AIC or BIC."""
    counts = [m for m in range(1, m_max + 1) if measures.mixture_params(cube.cards, m) < cube.n_cells]
    make = init_random if init == "random" else (lambda c, m, s: init_uniform_perturbed(c, m, 0.1, s))
    models: dict[int, MixtureModel] = {}
    if packed and counts:
        keys = [(m, make(cube.cards, m, seed + k)) for m in counts for k in range(1 if m == 1 else n_starts)]
        for (m, _), model in zip(keys, fit_pack(cube, [s for _, s in keys], tol=tol, max_iter=max_iter)):
            if m not in models or model.info["loglik"] > models[m].info["loglik"]:
                models[m] = model
    rows: list[dict] = []
    best = {"aic": (0.0, 0), "bic": (0.0, 0)}
    for turn, m in enumerate(counts):
        if m not in models:
            models[m] = fit_mixture(cube, m, n_starts=n_starts, seed=seed, tol=tol, max_iter=max_iter, init=init)
        rows.append(model_scores(cube, models[m]))
        for name in best:
            if turn == 0 or rows[-1][name] < best[name][0]:
                best[name] = (rows[-1][name], turn)
        if not packed and turn - max(b[1] for b in best.values()) >= patience:
            break
    rows.append(
        {"model": "saturated", "m": 0, "f": cube.n_cells, "df": 0, "g2": 0.0, "aic": 0.0, "bic": 0.0, "rc": 0.0, "p": 1.0, "iterations": 0, "converged": True}
    )
    for name in ("aic", "bic"):
        low = min(r[name] for r in rows)
        for r in rows:
            r[f"chosen_{name}"] = r[name] == low
    return rows, models


def fit_to_deviance(cube: Cube, g2_max: float, *, m_max: int = 50, **fit) -> MixtureModel | None:
    """Add components until the deviance is small enough; None stands for the saturated model."""
    model = None
    for m in range(1, m_max + 1):
        if measures.mixture_params(cube.cards, m) >= cube.n_cells:
            return None
        starts = [init_random(cube.cards, m, s) for s in range(fit.get("n_starts", 4))]
        if model is not None:
            starts.append(init_split(model))
        found = fit_pack(cube, starts, tol=fit.get("tol", 1e-6), max_iter=fit.get("max_iter", 1000))
        model = max(found, key=lambda x: x.info["loglik"])
        if measures.deviance_from(model.info["loglik"], cube) <= g2_max:
            return model
    return None


# ---- other objectives ---------------------------------------------------------------------------------


def fit_multiplicative(
    cube: Cube, m: int, *, loss: str = "kl", steps: int = 200, seed: int = 42
) -> tuple[MixtureModel, list[float]]:
    """Multiplicative updates of unnormalised factors for the Kullback-Leibler or the squared error.

    One factor is updated at a time from sums over the non-zero cells; what the loss takes from all cells
    (column sums, inner products of the factors) comes from the factors, so the grid is never formed.
    Returns the normalised model and the loss before every sweep."""
    codes, n = cube.local()
    start = init_random(cube.cards, m, seed)
    factors = [f.copy() for f in start.factors]
    factors[0] *= start.weights * cube.total
    losses = []

    def joint():
        out = factors[0][codes[:, 0]].copy()
        for d in range(1, len(factors)):
            out *= factors[d][codes[:, d]]
        return out

    for _ in range(steps):
        e = np.maximum(joint().sum(axis=1), FLOOR)
        if loss == "kl":
            mass = np.prod([f.sum(axis=0) for f in factors], axis=0).sum()
            losses.append(float((n * np.log(n / e) - n).sum() + mass))
        else:
            gram = np.prod([f.T @ f for f in factors], axis=0)
            losses.append(float((n * n).sum() - 2 * (n * e).sum() + gram.sum()))
        for d, f in enumerate(factors):
            rest = np.ones((len(n), m))
            for k, g in enumerate(factors):
                if k != d:
                    rest *= g[codes[:, k]]
            e = np.maximum((rest * f[codes[:, d]]).sum(axis=1), FLOOR)
            pull = n / e if loss == "kl" else n
            above = np.column_stack(
                [np.bincount(codes[:, d], weights=rest[:, k] * pull, minlength=f.shape[0]) for k in range(m)]
            )
            if loss == "kl":
                under = np.prod([g.sum(axis=0) for k, g in enumerate(factors) if k != d], axis=0)[None, :]
            else:
                under = f @ np.prod([g.T @ g for k, g in enumerate(factors) if k != d], axis=0)
            factors[d] = f * above / np.maximum(under, FLOOR)
    mass = np.prod([f.sum(axis=0) for f in factors], axis=0)
    model = MixtureModel(
        mass / mass.sum(), [f / np.maximum(f.sum(axis=0), FLOOR) for f in factors], cube.names
    )
    return model, losses


# ---- growth -------------------------------------------------------------------------------------------


def update_model(model: MixtureModel, delta: Cube, *, mass: float, decay: float = 1.0, sweeps: int = 3) -> tuple[MixtureModel, float]:
    """The model after new facts: old knowledge as pseudo-counts of ``decay * mass``, then warm EM sweeps
    over the new cells alone.  Members beyond the old cards are folded in.  Returns the model and its mass."""
    cards = [max(a, b) for a, b in zip(model.cards, delta.cards)]
    factors = []
    for f, card in zip(model.factors, cards):
        grown = np.vstack([f, np.full((card - f.shape[0], model.m), 1e-6)])
        factors.append(grown / grown.sum(axis=0))
    old_w, old_f, kept = model.weights, [f.copy() for f in factors], decay * mass
    now = MixtureModel(model.weights.copy(), factors, model.names)
    total = kept + delta.total
    for _ in range(sweeps):
        sums, _ = _accumulate(*delta.local(), now)
        added = sums[0].sum(axis=0)
        weights = kept * old_w + added
        now = MixtureModel(
            weights / total,
            [(kept * old_w * o + s) / np.maximum(weights, FLOOR) for o, s in zip(old_f, sums)],
            model.names,
        )
    return now, total


def fold_in(model: MixtureModel, dim: int, counts: np.ndarray, codes: np.ndarray, *, sweeps: int = 50) -> np.ndarray:
    """Profile row of a new member from its cells (codes of the other dimensions, counts), all else fixed."""
    others = [d for d in range(len(model.factors)) if d != dim]
    fixed = np.broadcast_to(model.weights, (len(counts), model.m)).copy()
    for k, d in enumerate(others):
        fixed *= model.factors[d][codes[:, k]]
    share = np.full(model.m, 1 / model.m)
    for _ in range(sweeps):
        joint = fixed * share
        joint /= np.maximum(joint.sum(axis=1, keepdims=True), FLOOR)
        share = (joint * counts[:, None]).sum(axis=0) / counts.sum()
    return share / np.maximum(model.weights, FLOOR)


def add_dimension(model: MixtureModel, codes: np.ndarray, new_codes: np.ndarray, n: np.ndarray, card: int, name: str) -> MixtureModel:
    """A new dimension: its profiles from the components' shares of cells that carry its codes."""
    joint = np.broadcast_to(model.weights, (len(n), model.m)).copy()
    for d, f in enumerate(model.factors):
        joint *= f[codes[:, d]]
    r = joint * (n / np.maximum(joint.sum(axis=1), FLOOR))[:, None]
    s = np.column_stack([np.bincount(new_codes, weights=r[:, k], minlength=card) for k in range(model.m)])
    return MixtureModel(model.weights, [*model.factors, s / np.maximum(s.sum(axis=0), FLOOR)], (*model.names, name))


def fold_in_frame(model: MixtureModel, cells: DataFrame, dim: int, *, sweeps: int = 20) -> DataFrame:
    """c{dim}, p0 ..: profile rows of any number of new members from their cells (codes, n), all else fixed.
    Cells and members meet by joins, one shuffle a sweep; nothing is collected."""
    code, rest = f"c{dim}", [d for d in range(len(model.factors)) if d != dim]
    out = cells
    for d in rest:
        out = out.join(model.sent(cells.sparkSession, d), f"c{d}")
    fixed = []
    for m, w in enumerate(model.weights):
        e = F.lit(float(w))
        for d in rest:
            e = e * F.col(f"p{d}_{m}")
        fixed.append(e.alias(f"f{m}"))
    fixed = settled(out.select(code, "n", *fixed), "fixed")
    ms = range(model.m)
    share = fixed.select(code).distinct().select(code, *[F.lit(1.0 / model.m).alias(f"s{m}") for m in ms])
    held = None
    for _ in range(sweeps):
        both = fixed.join(share, code)
        total = F.greatest(sum([F.col(f"f{m}") * F.col(f"s{m}") for m in ms], F.lit(0.0)), F.lit(FLOOR))
        sums = both.groupBy(code).agg(F.sum("n").alias("n"), *[F.sum(F.col("n") * F.col(f"f{m}") * F.col(f"s{m}") / total).alias(f"r{m}") for m in ms])
        fresh = settled(sums, "share")
        if held is not None:
            discard(held)
        held = fresh
        share = fresh.select(code, *[(F.col(f"r{m}") / F.col("n")).alias(f"s{m}") for m in ms])
    discard(fixed)
    return share.select(code, *[(F.col(f"s{m}") / F.lit(float(max(model.weights[m], FLOOR)))).alias(f"p{m}") for m in ms])


def add_dimension_frame(model: MixtureModel, cells: DataFrame, dim: int) -> DataFrame:
    """c{dim}, p0 ..: profiles of a dimension that the model lacks, from cells that carry its codes beside the
    model's own (c0 ..): the components' shares of the cells, summed by the new code."""
    out, joint = model.joints(cells)
    total = F.greatest(sum(joint[1:], joint[0]), F.lit(FLOOR))
    sums = settled(out.groupBy(f"c{dim}").agg(*[F.sum(F.col("n") * j / total).alias(f"r{m}") for m, j in enumerate(joint)]), "grown")
    whole = sums.agg(*[F.sum(f"r{m}").alias(f"w{m}") for m in range(model.m)]).first()
    return sums.select(f"c{dim}", *[(F.col(f"r{m}") / F.lit(max(float(whole[m]), FLOOR))).alias(f"p{m}") for m in range(model.m)])
