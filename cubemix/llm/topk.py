"""Exact top-k by integer inner product over a pivot-distance index.

Distance.  With every vector lengthened by one coordinate that brings its norm to the largest norm M, and a
query lengthened by zero, the squared distance is ``|q|**2 + M**2 - 2 q.x``: the largest inner products are
the nearest neighbours, and triangle-inequality bounds hold.

Index.  Pivots are the origin and at most ``PIVOTS`` vectors (the least by a hash of the id: a documented
sample; every vector is indexed).  A vector's key is its nearest pivot and the distance to it; rows are
range-partitioned by this key, so equal vectors in any number spread by id, and cut into blocks of at most
``BLOCK`` vectors: annuli around a pivot with an inner and an outer radius.

Search.  A query first searches the annulus that it lies in; the k-th score found there gives a radius.
The annuli whose bound ``max(0, d(q, p) - outer, inner - d(q, p))`` is within the radius are put in order of their
bound, for queries in groups and annuli in lists, and visited from the nearest outwards: in rings of growing
numbers of annuli (``RING``, then ``WIDER`` times as many each time), each ring a Spark job, in each of which a group's annuli
come one after the other.  After every annulus the k-th score of each query may rise and its radius shrink; a query skips
what its radius no longer reaches, and after each ring a group stops at the first bound beyond its queries'
radii.  Bounds are widened by the rounding that distances of this norm can have.

Defined cases: vectors that are null, or hold null or non-finite components, and rows without an id take no
part; vectors of different length are never compared; a vector without components scores 0; candidates
with the query's id are its own; a repeated query row gets its own, equal result; fewer than k candidates
are all returned; of more than ``DIMENSIONS`` lengths of vectors the rarer ones have no pivots, and all their annuli are
visited.  Scores are exact while they fit 64 bits.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubemix.llm.common import settle

PIVOTS = 64
BLOCK = 1024
GROUP = 256  # queries that are compared at once
LIST = 4096  # annuli in one list of bounds
SALTS = 8
RING, WIDER = 8, 4
DIMENSIONS = 10_000


def integers(vectors: DataFrame, *, key: str = "vec_id", column: str = "embedding", scale: int = 256) -> DataFrame:
    """vec_id, v array<long>, dim: the rows that take part, floor(scale * x) with x as double."""
    bad = F.exists(column, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return (
        vectors.where(F.col(key).isNotNull() & F.col(column).isNotNull() & ~bad)
        .select(
            F.col(key).cast("long").alias("vec_id"),
            F.transform(column, lambda x: F.floor(F.lit(scale) * x.cast("double")).cast("long")).alias("v"),
        )
        .withColumn("dim", F.size("v"))
    )


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Integer inner products of the rows; in doubles where those are exact."""
    top = float(np.abs(a).max(initial=0)) * float(np.abs(b).max(initial=0)) * max(1, a.shape[1])
    if top < 2.0**53:
        return (a.astype(np.float64) @ b.astype(np.float64).T).astype(np.int64)
    return a @ b.T


class Pivots:
    """The origin and the sampled pivots of one dimension, in the lengthened space."""

    def __init__(self, sample: np.ndarray, top: float):
        n, dim = sample.shape
        self.at = np.zeros((n + 1, dim + 1))
        self.at[1:, :dim] = sample
        self.top = top
        self.at[1:, dim] = self._last(sample)
        self.square = (self.at**2).sum(axis=1)
        #: how far two distances found by cancellation, and a radius, may be off together
        self.slack = 3 * np.sqrt(64 * (dim + 8) * np.finfo(np.float64).eps * max(top, 1.0))

    def _last(self, v: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(0.0, self.top - (v.astype(np.float64) ** 2).sum(axis=1)))

    def keys(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Nearest pivot and distance of each vector."""
        long = np.column_stack([v.astype(np.float64), self._last(v)])
        square = (long**2).sum(axis=1)[:, None] + self.square - 2 * long @ self.at.T
        nearest = square.argmin(axis=1)
        return nearest, np.sqrt(np.maximum(0.0, square[np.arange(len(v)), nearest]))

    def from_queries(self, q: np.ndarray) -> np.ndarray:
        """Distances queries x pivots; a query is lengthened by zero."""
        wide = q.astype(np.float64)
        square = (wide**2).sum(axis=1)[:, None] + self.square - 2 * wide @ self.at[:, :-1].T
        return np.sqrt(np.maximum(0.0, square))


    def radii(self, q: np.ndarray, floors: np.ndarray) -> np.ndarray:
        """How far from each query a vector that reaches its floor can be."""
        square = (q.astype(np.float64) ** 2).sum(axis=1)
        return np.sqrt(np.maximum(0.0, square + self.top - 2 * floors)) + self.slack


class Blind:
    """In place of pivots: all vectors at one distance, and no radius ends a search."""

    def keys(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return np.zeros(len(v), np.int64), np.zeros(len(v))

    def from_queries(self, q: np.ndarray) -> np.ndarray:
        return np.zeros((len(q), 1))

    def radii(self, q: np.ndarray, floors: np.ndarray) -> np.ndarray:
        return np.full(len(q), np.inf)


def bounds(q_to_pivot: np.ndarray, pivot: np.ndarray, inner: np.ndarray, outer: np.ndarray) -> np.ndarray:
    """Least distance queries x annuli."""
    d = q_to_pivot[:, pivot]
    return np.maximum(0.0, np.maximum(d - outer, inner - d))


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to the smaller id."""
    if len(scores) > 4 * k:
        floor = np.partition(scores, len(scores) - k)[len(scores) - k]
        among = np.flatnonzero(scores >= floor)
    else:
        among = np.arange(len(scores))
    return among[np.lexsort((ids[among], -scores[among]))][:k]


def _rows(vectors: list, dim: int) -> np.ndarray:
    return np.array(vectors, dtype=np.int64).reshape(len(vectors), dim)


def _matrix(raw: bytes, dim: int) -> np.ndarray:
    data = np.frombuffer(raw, dtype=np.int64)
    return data.reshape(-1, dim) if dim else np.zeros((0, 0), dtype=np.int64)


def _vectors(raw: bytes, dim: int, n: int) -> np.ndarray:
    return _matrix(raw, dim) if dim else np.zeros((n, 0), dtype=np.int64)


_BLOCKS = "block long, dim int, pivot int, inner double, outer double, n int, ids binary, vectors binary"
_QUERIES = "grp long, dim int, salt int, ids binary, vectors binary, floors binary"
_LISTS = "dim int, blocks array<long>, pivots array<int>, inners array<double>, outers array<double>"


def search(
    vectors: DataFrame, *, k: int = 5, every: int = 50, key: str = "vec_id", column: str = "embedding", block: int = BLOCK, ring: int = RING, counted: list | None = None
) -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose id is divisible by ``every``, against all rows; ``counted`` gets,
    per ring, how many annuli the queries visited together."""
    vecs = integers(vectors, key=key, column=column)
    norm = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    sizes = vecs.groupBy("dim").agg(F.max(norm).alias("top"), F.count(F.lit(1)).alias("n"))
    tops = {r.dim: r.top for r in sizes.orderBy(F.desc("n"), "dim").limit(DIMENSIONS).collect()}
    sample = vecs.orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(PIVOTS).collect()
    pivots = {
        dim: Pivots(_rows([r.v for r in sample if r.dim == dim], dim), top) for dim, top in tops.items()
    }
    blind = Blind()

    def keyed(batches):
        for batch in batches:
            dims = batch.column(2).to_numpy()
            for dim in np.unique(dims).tolist():
                part = batch.filter(pa.array(dims == dim))
                v = part.column(1).flatten().to_numpy().reshape(part.num_rows, dim)
                nearest, far = pivots.get(dim, blind).keys(v)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(1), pa.array(np.full(part.num_rows, dim), pa.int32()), pa.array(nearest, pa.int32()), pa.array(far)],
                    names=["vec_id", "v", "dim", "pivot", "far"],
                )

    def annuli(batches):
        """Runs of rows of one pivot, in order of distance, as blocks."""
        number, held, ring = TaskContext.get().partitionId() << 32, [], None

        def close():
            nonlocal number
            ids = np.concatenate([h[0] for h in held])
            v = np.concatenate([h[1] for h in held])
            far = np.concatenate([h[2] for h in held])
            row = (number, ring[0], ring[1], float(far.min()), float(far.max()), len(ids), ids.tobytes(), v.tobytes())
            number += 1
            held.clear()
            types = [pa.int64(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.int32(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types)], names=[c.split()[0] for c in _BLOCKS.split(", ")])

        for batch in batches:
            ids, far = batch.column(0).to_numpy(), batch.column(4).to_numpy()
            dims, piv = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            at = 0
            while at < batch.num_rows:
                if ring != (int(dims[at]), int(piv[at])):
                    if held:
                        yield close()
                    ring = (int(dims[at]), int(piv[at]))
                room = block - sum(len(h[0]) for h in held)
                same = (dims[at : at + room] == ring[0]) & (piv[at : at + room] == ring[1])
                n = len(same) if same.all() else int(np.argmin(same))
                v = batch.column(1).slice(at, n).flatten().to_numpy().reshape(n, ring[0])
                held.append((ids[at : at + n], v, far[at : at + n]))
                at += n
                if sum(len(h[0]) for h in held) >= block:
                    yield close()
        if held:
            yield close()

    blocks = settle(
        vecs.mapInArrow(keyed, "vec_id long, v array<long>, dim int, pivot int, far double")
        .repartitionByRange("dim", "pivot", "far", "vec_id")
        .sortWithinPartitions("dim", "pivot", "far", "vec_id")
        .mapInArrow(annuli, _BLOCKS),
        name="annuli",
    )

    def asked(batches):
        """The queries, in groups, each with the k-th score of its own annulus."""
        number, held = TaskContext.get().partitionId() << 32, []

        def close(dim):
            nonlocal number
            row = (number, dim, number % SALTS, *[np.concatenate([h[i] for h in held]).tobytes() for i in range(3)])
            number += 1
            held.clear()
            types = [pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types)], names=[c.split()[0] for c in _QUERIES.split(", ")])

        now = None
        for batch in batches:
            for dim, ids, raw in zip(*[batch.column(i).to_pylist() for i in (0, 1, 2)]):
                ids = np.frombuffer(ids, dtype=np.int64)
                v = _vectors(raw, dim, len(ids))
                mine = np.flatnonzero(ids % every == 0)
                if not len(mine):
                    continue
                scores = product(v[mine], v)
                floors = np.full(len(mine), -np.inf)
                for i, q in enumerate(mine):
                    others = np.sort(scores[i][ids != ids[q]])
                    if len(others) >= k:
                        floors[i] = others[-k]
                if held and now != dim:
                    yield close(now)
                now = dim
                held.append((ids[mine], v[mine].reshape(-1), floors))
                if sum(len(h[0]) for h in held) >= GROUP:
                    yield close(dim)
        if held:
            yield close(now)

    asking = settle(blocks.select("dim", "ids", "vectors").mapInArrow(asked, _QUERIES), name="queries")

    def listed(batches):
        held: dict[int, list] = {}
        names = [c.split()[0] for c in _LISTS.split(", ")]
        types = [pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.float64()), pa.list_(pa.float64())]

        def row(dim):
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((dim, *map(list, zip(*held.pop(dim)))), types)], names=names)

        for batch in batches:
            for dim, *rest in zip(*[c.to_pylist() for c in batch.columns]):
                held.setdefault(dim, []).append(rest)
                if len(held[dim]) >= LIST:
                    yield row(dim)
        for dim in list(held):
            yield row(dim)

    lists = blocks.select("dim", "block", "pivot", "inner", "outer").coalesce(1 + SALTS).mapInArrow(listed, _LISTS)
    salted = lists.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))

    def needed(batches):
        """grp, block, bound: annuli that some query of the group may have to visit, and how near they are."""
        for batch in batches:
            for grp, dim, ids, raw, floors, names, piv, inner, outer in zip(*[c.to_pylist() for c in batch.columns]):
                p = pivots.get(dim, blind)
                q = _vectors(raw, dim, len(ids) // 8)
                least = bounds(p.from_queries(q), np.array(piv), np.array(inner), np.array(outer))
                hit = np.flatnonzero((least <= p.radii(q, np.frombuffer(floors))[:, None]).any(axis=0))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(hit), grp), pa.int64()), pa.array(np.array(names)[hit], pa.int64()), pa.array(least.min(axis=0)[hit])],
                    names=["grp", "block", "bound"],
                )

    near = Window.partitionBy("grp").orderBy("bound", "block")
    pairs = settle(
        asking.join(salted.hint("shuffle_hash"), ["dim", "salt"])
        .select("grp", "dim", "ids", "vectors", "floors", "blocks", "pivots", "inners", "outers")
        .mapInArrow(needed, "grp long, block long, bound double")
        .withColumn("place", F.row_number().over(near)),
        name="visits",
    )

    def visit(batches):
        """The annuli of a group in order: grp, place, query_id, vec_id, score of what each query found, where place -1
        tells how many annuli its queries visited and place -2 how far the group's queries still reach."""
        names, now, state = ["grp", "place", "query_id", "vec_id", "score", "reach"], None, None

        def close():
            p, q_ids, q, floors, tops, count = state
            rows = [(now, j, int(q_ids[j]), i, v, None) for j, top in enumerate(tops) for v, i in top]
            rows += [(now, -1, None, None, count, None), (now, -2, None, None, None, float(p.radii(q, floors).max()))]
            columns = list(zip(*rows))
            return pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in columns[:5]], pa.array(columns[5], pa.float64())], names=names)

        for batch in batches:
            for grp, dim, q_raw_ids, q_raw, raw_floors, ids, raw, piv, inner, outer in zip(*[c.to_pylist() for c in batch.columns]):
                if grp != now:
                    if state:
                        yield close()
                    q_ids = np.frombuffer(q_raw_ids, dtype=np.int64)
                    now = grp
                    state = [pivots.get(dim, blind), q_ids, _vectors(q_raw, dim, len(q_ids)), np.frombuffer(raw_floors).copy(), [[] for _ in q_ids], 0]
                p, q_ids, q, floors, tops, _ = state
                ids = np.frombuffer(ids, dtype=np.int64)
                least = bounds(p.from_queries(q), np.array([piv]), np.array([inner]), np.array([outer]))[:, 0]
                live = np.flatnonzero(least <= p.radii(q, floors))
                if not len(live):
                    continue
                state[5] += len(live)
                scores = product(q[live], _vectors(raw, dim, len(ids)))
                for i, j in enumerate(live):
                    fit = np.flatnonzero((scores[i] >= floors[j]) & (ids != q_ids[j]))
                    top = fit[best(scores[i][fit], ids[fit], k)]
                    if len(top):
                        merged = sorted(tops[j] + list(zip(scores[i][top].tolist(), ids[top].tolist())), key=lambda x: (-x[0], x[1]))[:k]
                        tops[j] = merged
                        if len(merged) == k:
                            floors[j] = max(floors[j], merged[-1][0])
        if state:
            yield close()

    def raised(batches):
        """The queries with the floors of what is found so far."""
        for batch in batches:
            floors = []
            for raw, better in zip(batch.column(5).to_pylist(), batch.column(6).to_pylist()):
                mine = np.frombuffer(raw).copy()
                for b in better or ():
                    mine[b["place"]] = max(mine[b["place"]], b["floor"])
                floors.append(mine.tobytes())
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(floors, pa.binary())], names=batch.schema.names[:6])

    order = Window.partitionBy("grp", "place").orderBy(F.desc("score"), "vec_id")
    found, left, lo = None, pairs, 0
    while True:
        now = left.where(F.col("place") <= lo + ring)
        visited = settle(
            now.join(blocks.hint("shuffle_hash"), "block")
            .select("grp", "bound", "block", F.col("ids").alias("b_ids"), F.col("vectors").alias("b_vectors"), "pivot", "inner", "outer")
            .join(asking.select("grp", "dim", "ids", "vectors", "floors"), "grp")
            .repartition("grp").sortWithinPartitions("grp", "bound", "block")
            .select("grp", "dim", "ids", "vectors", "floors", "b_ids", "b_vectors", "pivot", "inner", "outer")
            .mapInArrow(visit, "grp long, place long, query_id long, vec_id long, score long, reach double"),
            name="found",
        )
        if counted is not None:
            counted.append(visited.where("place = -1").agg(F.sum("score")).first()[0] or 0)
        fresh = visited.where("place >= 0").drop("reach")
        ranked = (found.unionByName(fresh) if found is not None else fresh).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        lo, ring = lo + ring, ring * WIDER
        reach = visited.where("place = -2").select("grp", "reach")
        open_ = left.where(F.col("place") > lo).join(reach.hint("merge"), "grp").where("bound <= reach").select(*pairs.columns)
        if not open_.limit(1).count():
            return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
        left = settle(open_, name="visits")
        ranked = settle(ranked, name="best")
        found = ranked.drop("rank")
        better = (
            ranked.where(F.col("rank") == k).groupBy(F.col("grp").alias("g"))
            .agg(F.collect_list(F.struct(F.col("place").cast("int").alias("place"), F.col("score").cast("double").alias("floor"))).alias("better"))
        )
        going = left.select(F.col("grp").alias("going")).distinct()
        asking = settle(
            asking.join(going, F.col("grp") == F.col("going"), "left_semi").join(better, F.col("grp") == F.col("g"), "left")
            .select(*asking.columns, "better").mapInArrow(raised, _QUERIES),
            name="queries",
        )


def op6_exact_topk(spark, sf_dir):
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding"))


#: The same rows in DuckDB SQL: every query against every other row.
OP6_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id,
         list_sum(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * c.v[i]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v)
  WHERE q.vec_id % 50 = 0
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
