"""Count cubes: sparse coded cells with member dictionaries, and exact queries on them.

Cells are rows ``c0 .. c{D-1}, n`` with n > 0; codes are dense per dimension, in member order.  Facts are
aggregated by member values first (partial aggregation before the one shuffle), and only the far fewer
cells meet the dictionaries.  A dictionary is a DataFrame too: its codes are dealt out per range partition
and offset by partition counts, so a dimension of any length never passes through one task.
"""

from __future__ import annotations

from collections.abc import Iterable, Mapping, Sequence
from dataclasses import dataclass, field, replace
from functools import cached_property, reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubemix.functions.columns import any_member
from cubemix.operators.storage import settled

#: A dictionary up to this many members is broadcast and may be brought to the driver.
SMALL = 1_000_000
MAX_CELLS = 5_000_000


@dataclass(frozen=True)
class Dim:
    """A dimension: its name, the expression of its member, and its members where they are declared."""

    name: str
    expr: Column | str | None = None
    members: tuple | None = None

    @property
    def column(self) -> Column:
        if self.expr is None:
            return F.col(self.name)
        return F.expr(self.expr) if isinstance(self.expr, str) else self.expr


@dataclass(frozen=True)
class CubeSpec:
    dims: tuple[Dim, ...]
    measure: Column | None = None  # None counts facts; else an aggregate, for example sum


@dataclass(frozen=True)
class Cube:
    names: tuple[str, ...]
    cells: DataFrame  # c0.., n double > 0
    dictionaries: tuple[DataFrame, ...]  # code int, member
    cards: tuple[int, ...]
    records: int | None = None  # facts behind the cube, where the measure is not a count
    extra: dict = field(default_factory=dict, compare=False)

    @property
    def codes(self) -> list[str]:
        return [f"c{d}" for d in range(len(self.names))]

    @property
    def n_cells(self) -> int:
        return int(np.prod([int(c) for c in self.cards], dtype=object))

    @property
    def spark(self) -> SparkSession:
        return self.cells.sparkSession

    @cached_property
    def totals(self) -> dict:
        """Sum of the measure, non-zero cells, and sum of n ln n: one pass."""
        row = self.cells.agg(
            F.sum("n").alias("n"), F.count(F.lit(1)).alias("nnz"), F.sum(F.col("n") * F.log("n")).alias("nlogn")
        ).first()
        return {"n": row.n or 0.0, "nnz": row.nnz, "nlogn": row.nlogn or 0.0}

    @property
    def total(self) -> float:
        return self.totals["n"]

    @property
    def n_records(self) -> float:
        """The N of the information criteria."""
        return self.total if self.records is None else self.records

    def axis(self, dim: int | str) -> int:
        return dim if isinstance(dim, int) else self.names.index(dim)

    def members(self, dim: int | str) -> list:
        d = self.axis(dim)
        if self.cards[d] > SMALL:
            raise ValueError(f"{self.names[d]} has {self.cards[d]} members; use its dictionary as a DataFrame")
        key = ("members", d)
        if key not in self.extra:
            rows = self.dictionaries[d].orderBy("code").collect()
            self.extra[key] = [r.member for r in rows]
        return self.extra[key]

    def code_of(self, dim: int | str, members: Iterable) -> list[int]:
        where = {m: i for i, m in enumerate(self.members(dim))}
        where |= {str(m): i for m, i in where.items()}
        return [where[m] if m in where else where[str(m)] for m in members]

    def decoded(self, cells: DataFrame | None = None, dims: Sequence[int] | None = None) -> DataFrame:
        """Cells with member names instead of codes."""
        out = self.cells if cells is None else cells
        dims = range(len(self.names)) if dims is None else dims
        for d in dims:
            names = self.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").alias(self.names[d]))
            out = out.join(F.broadcast(names) if self.cards[d] <= SMALL else names, f"c{d}")
        kept = [c for c in out.columns if c not in {f"c{d}" for d in dims} and c not in {self.names[d] for d in dims}]
        return out.select(*[self.names[d] for d in dims], *kept)

    def local(self, limit: int = MAX_CELLS) -> tuple[np.ndarray, np.ndarray]:
        """Codes (cells x dims) and measures, for cubes whose cells are known to be few."""
        if "local" not in self.extra:
            if self.totals["nnz"] > limit:
                raise ValueError(f"{self.totals['nnz']} cells are too many for the driver")
            rows = self.cells.select(*self.codes, "n").toPandas().sort_values(self.codes)
            self.extra["local"] = (
                rows[self.codes].to_numpy(dtype=np.int64), rows["n"].to_numpy(dtype=np.float64)
            )
        return self.extra["local"]

    def dense(self, limit: int = MAX_CELLS) -> np.ndarray:
        if self.n_cells > limit:
            raise ValueError(f"{self.n_cells} cells exceed the dense limit of {limit}")
        out = np.zeros(self.cards)
        codes, n = self.local()
        out[tuple(codes.T)] = n
        return out


def dense_codes(values: DataFrame) -> DataFrame:
    """code, member for the distinct values of the one column ``member``, in their order."""
    ordered = settled(
        values.distinct()
        .repartitionByRange("member")
        .sortWithinPartitions("member")
        .select("member", F.monotonically_increasing_id().alias("id")),
        "dictionary",
    )
    part = F.shiftrightunsigned("id", 33).alias("part")
    counts = sorted((r.part, r.n) for r in ordered.groupBy(part).agg(F.count(F.lit(1)).alias("n")).collect())
    offsets, total = [], 0
    for p, n in counts:  # one entry per partition
        offsets += [F.lit(p), F.lit(total)]
        total += n
    base = F.create_map(*offsets)[F.shiftrightunsigned("id", 33)] if offsets else F.lit(0)
    low = F.col("id").bitwiseAND(F.lit((1 << 33) - 1))
    return ordered.select((base + low).cast("int").alias("code"), "member")


def build_cube(facts: DataFrame, spec: CubeSpec) -> Cube:
    """Aggregate facts into cells.  Declared members keep their order and count even when empty; facts with
    other members are left out.  A null member is the member "∅".  A negative or NaN measure is an error."""
    names = tuple(d.name for d in spec.dims)
    keyed = facts.select(
        *[(any_member(d.column) if d.members is None or None in d.members else d.column).alias(f"m{i}") for i, d in enumerate(spec.dims)],
        *([] if spec.measure is None else ["*"]),
    )
    keys = [f"m{i}" for i in range(len(names))]
    aggregates = [F.count(F.lit(1)).alias("facts")]
    aggregates.append((F.count(F.lit(1)) if spec.measure is None else spec.measure).cast("double").alias("n"))
    grouped = settled(keyed.groupBy(*keys).agg(*aggregates), "grouped")
    if spec.measure is not None:
        bad = grouped.where("n < 0 OR isnan(n) OR n IS NULL").count()
        if bad:
            raise ValueError(f"{bad} cells have a negative or undefined measure")
    spark = facts.sparkSession
    dictionaries, cards, cells = [], [], grouped
    for i, d in enumerate(spec.dims):
        if d.members is not None:
            pairs = [(k, m) for k, m in enumerate(d.members)]
            kind = dict(grouped.dtypes)[f"m{i}"]
            dictionary = spark.createDataFrame(pairs, f"code int, member {kind if not isinstance(d.members[0], str) else 'string'}")
            cards.append(len(pairs))
        else:
            dictionary = dense_codes(grouped.select(F.col(f"m{i}").alias("member")))
            cards.append(dictionary.count())
        dictionaries.append(dictionary)
        codes = dictionary.select(F.col("code").alias(f"c{i}"), F.col("member").alias(f"m{i}"))
        cells = cells.join(F.broadcast(codes) if cards[-1] <= SMALL else codes, f"m{i}")
    cells = settled(cells.where("n > 0").select(*[f"c{i}" for i in range(len(names))], "n", "facts"), "cells")
    records = None
    if spec.measure is not None:
        records = cells.agg(F.sum("facts")).first()[0] or 0
    return Cube(names, cells.drop("facts"), tuple(dictionaries), tuple(cards), records)


def literal_cube(spark: SparkSession, names: Sequence[str], members: Sequence[Sequence], counts: np.ndarray) -> Cube:
    """A cube from a small dense array."""
    rows = [(*map(int, at), float(counts[at])) for at in np.ndindex(counts.shape) if counts[at] > 0]
    schema = ", ".join(f"c{d} int" for d in range(len(names))) + ", n double"
    dictionaries = tuple(
        spark.createDataFrame([(i, str(m)) for i, m in enumerate(ms)], "code int, member string") for ms in members
    )
    return Cube(tuple(names), spark.createDataFrame(rows, schema), dictionaries, tuple(counts.shape))


# ---- exact queries ------------------------------------------------------------------------------------


def marginal(cube: Cube, dims: Sequence[int | str]) -> DataFrame:
    """Cells summed onto ``dims``: their code columns and n."""
    return cube.cells.groupBy(*[f"c{cube.axis(d)}" for d in dims]).agg(F.sum("n").alias("n"))


def marginals(cube: Cube, sets: Sequence[Sequence[int]]) -> DataFrame:
    """Several cuboids in one pass: all codes (null where summed out), ``grouping`` id, n."""
    codes = ", ".join(cube.codes)
    inner = ", ".join("(" + ", ".join(f"c{d}" for d in s) + ")" for s in sets)
    cube.cells.createOrReplaceTempView("cubemix_cells")
    return cube.spark.sql(
        f"SELECT {codes}, grouping_id({codes}) AS grouping, sum(n) AS n FROM cubemix_cells "
        f"GROUP BY GROUPING SETS ({inner})"
    )


def lattice(cube: Cube) -> DataFrame:
    """All 2**D cuboids."""
    return cube.cells.cube(*cube.codes).agg(F.grouping_id().alias("grouping"), F.sum("n").alias("n"))


def select_dims(cube: Cube, dims: Sequence[int | str], cells: DataFrame | None = None) -> Cube:
    """The cube on ``dims``, in that order; other dimensions are summed out."""
    at = [cube.axis(d) for d in dims]
    source = cube.cells if cells is None else cells
    summed = source.groupBy(*[f"c{d}" for d in at]).agg(F.sum("n").alias("n"))
    renamed = summed.select(*[F.col(f"c{d}").alias(f"c{i}") for i, d in enumerate(at)], "n")
    return replace(
        cube, names=tuple(cube.names[d] for d in at), cells=renamed, extra={},
        dictionaries=tuple(cube.dictionaries[d] for d in at), cards=tuple(cube.cards[d] for d in at),
    )


def exact_rollup(cube: Cube, keep: Sequence[int | str]) -> Cube:
    return select_dims(cube, keep)


def exact_slice(cube: Cube, dim: int | str, member) -> Cube:
    d = cube.axis(dim)
    code = cube.code_of(d, [member])[0]
    rest = [k for k in range(len(cube.names)) if k != d]
    return select_dims(cube, rest, cube.cells.where(F.col(f"c{d}") == code))


def exact_dice(cube: Cube, where: Mapping[int | str, Sequence], keep: Sequence[int | str] | None = None) -> Cube:
    cells = cube.cells
    for dim, chosen in where.items():
        cells = cells.where(F.col(f"c{cube.axis(dim)}").isin(cube.code_of(dim, chosen)))
    return select_dims(cube, range(len(cube.names)) if keep is None else keep, cells)


def dice_by_table(cube: Cube, dim: int | str, members: DataFrame) -> Cube:
    """Keep the members listed in the column ``member`` of a table of any length."""
    d = cube.axis(dim)
    codes = cube.dictionaries[d].join(members.select("member").distinct(), "member", "left_semi")
    cells = cube.cells.join(codes.select(F.col("code").alias(f"c{d}")), f"c{d}", "left_semi")
    return replace(cube, cells=cells, extra={})


@dataclass(frozen=True)
class Hierarchy:
    """member -> parent for one dimension."""

    parents: tuple[tuple, ...]

    @staticmethod
    def of(mapping: Mapping) -> Hierarchy:
        return Hierarchy(tuple(mapping.items()))

    def codes(self, members: Sequence) -> tuple[list[int], list]:
        """Parent code per member code, and the parents in order of first appearance."""
        table = {str(m): p for m, p in self.parents}
        order: list = []
        out = []
        for m in members:
            p = table[str(m)]
            if p not in order:
                order.append(p)
            out.append(order.index(p))
        return out, order


def exact_rollup_level(cube: Cube, dim: int | str, hierarchy: Hierarchy) -> Cube:
    d = cube.axis(dim)
    parent, names = hierarchy.codes(cube.members(d))
    spark = cube.spark
    mapping = spark.createDataFrame([(i, p) for i, p in enumerate(parent)], f"c{d} int, parent int")
    cells = (
        cube.cells.join(F.broadcast(mapping), f"c{d}").drop(f"c{d}").withColumnRenamed("parent", f"c{d}")
        .groupBy(*cube.codes).agg(F.sum("n").alias("n"))
    )
    dictionary = spark.createDataFrame([(i, str(p)) for i, p in enumerate(names)], "code int, member string")
    dictionaries = list(cube.dictionaries)
    dictionaries[d] = dictionary
    cards = list(cube.cards)
    cards[d] = len(names)
    return replace(cube, cells=cells, dictionaries=tuple(dictionaries), cards=tuple(cards), extra={})


def rotate(cube: Cube, order: Sequence[int | str]) -> Cube:
    """Dimensions in another order: columns only, no shuffle."""
    at = [cube.axis(d) for d in order]
    return replace(
        cube, names=tuple(cube.names[d] for d in at), extra={},
        cells=cube.cells.select(*[F.col(f"c{d}").alias(f"c{i}") for i, d in enumerate(at)], "n"),
        dictionaries=tuple(cube.dictionaries[d] for d in at), cards=tuple(cube.cards[d] for d in at),
    )


def switch(cube: Cube, dim: int | str, order: Sequence[int]) -> Cube:
    """Members of one dimension in another order: ``order[k]`` is the old code at new place k."""
    d = cube.axis(dim)
    fresh = cube.spark.createDataFrame([(int(old), new) for new, old in enumerate(order)], "old int, new int")
    dictionaries = list(cube.dictionaries)
    dictionaries[d] = dictionaries[d].join(fresh, F.col("code") == F.col("old")).select(F.col("new").alias("code"), "member")
    moved = cube.cells.join(fresh, F.col(f"c{d}") == F.col("old")).withColumn(f"c{d}", F.col("new"))
    return replace(cube, cells=moved.select(*cube.cells.columns), dictionaries=tuple(dictionaries), extra={})


def features(cube: Cube) -> dict:
    return {
        "dims": len(cube.names), "cells": cube.n_cells, "records": cube.total, "max_card": max(cube.cards),
        "nonzero": cube.totals["nnz"], "density": cube.totals["nnz"] / cube.n_cells,
    }


def dense_grid(cube: Cube, dims: Sequence[int | str] | None = None, *, max_cells: int = MAX_CELLS) -> DataFrame:
    """All code combinations of ``dims``, refused beyond ``max_cells``: one range of numbers, taken apart."""
    at = [cube.axis(d) for d in (range(len(cube.names)) if dims is None else dims)]
    count = int(np.prod([cube.cards[d] for d in at], dtype=object))
    if count > max_cells:
        raise ValueError(f"a grid of {count} cells exceeds max_cells = {max_cells}")
    step, columns = count, []
    for d in at:
        step //= cube.cards[d]
        columns.append((F.floor(F.col("id") / step) % cube.cards[d]).cast("int").alias(f"c{d}"))
    return cube.spark.range(count).select(*columns)


def with_zeros(cube: Cube, *, max_cells: int = MAX_CELLS) -> DataFrame:
    """All cells of the grid, empty ones with n = 0."""
    return dense_grid(cube, max_cells=max_cells).join(cube.cells, cube.codes, "left").fillna(0.0, ["n"])


def union_cells(a: DataFrame, b: DataFrame) -> DataFrame:
    keys = [c for c in a.columns if c != "n"]
    return reduce(DataFrame.unionByName, [a, b]).groupBy(*keys).agg(F.sum("n").alias("n"))
