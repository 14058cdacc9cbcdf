import math
import random

import numpy as np
from cubemix.llm import topk as K


def brute(rows, k=5, every=50):
    good = [(i, [math.floor(256 * float(np.float32(x))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q, a in good:
        if q % every == 0:
            scored = sorted((-sum(x * y for x, y in zip(a, b)), c) for c, b in good if c != q and len(b) == len(a))
            out += [(q, r, c, -s) for r, (s, c) in enumerate(scored[:k], 1)]
    return sorted(out)


def got(frame):
    return sorted(tuple(r) for r in frame.select("query_id", "rank", "vec_id", "score").collect())


def test_equals_brute_force_with_ties_and_odd_rows(spark):
    rng = random.Random(1)
    rows = [(i, [rng.gauss(0, 1) for _ in range(6)]) for i in range(400)]
    rows += [(1000 + i, [0.5] * 6) for i in range(120)]  # one very common vector
    rows += [(2000, None), (2050, [1.0, None, 1.0, 1.0, 1.0, 1.0]), (2100, [float("nan")] * 6), (2150, [float("inf")] * 6)]
    rows += [(3000, [1.0, 2.0]), (3001, [2.0, 1.0]), (3050, []), (3051, []), (None, [1.0] * 6), (-50, [9.0] * 6)]
    rng.shuffle(rows)
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").selectExpr("*", "1 as dim", "2 as pivot")
    assert got(K.search(frame)) == brute(rows)


def test_large_components_and_few_rows(spark):
    rows = [(0, [3.0e6, 1.0]), (1, [3.0e6, 2.0]), (50, [-1.0, 1.0])]
    assert got(K.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))) == brute(rows)
    assert K.search(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_bounds_hold():
    rng = np.random.default_rng(2)
    v, q = rng.integers(-300, 300, (500, 8)), rng.integers(-300, 300, (20, 8))
    top = float((v**2).sum(axis=1).max())
    p = K.Pivots(v[:10], top)
    nearest, far = p.keys(v)
    true = np.sqrt((q**2).sum(axis=1)[:, None] + top - 2 * K.product(q, v))
    assert (K.bounds(p.from_queries(q), nearest, far, far) <= true + 1e-6).all()


def test_whole_table(spark, sf):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    assert got(K.op6_exact_topk(spark, sf)) == brute(rows)


def test_rings_grow_and_stop_before_all_annuli_are_visited(spark):
    rng = np.random.default_rng(7)
    centres = rng.normal(0, 3, (12, 8))
    v = centres[rng.integers(0, 12, 3000)] + rng.normal(0, 0.2, (3000, 8))
    rows = [(i, [float(x) for x in row]) for i, row in enumerate(v)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    counted = []
    assert got(K.search(frame, block=16, ring=2, counted=counted)) == brute(rows)
    queries = sum(i % 50 == 0 for i, _ in rows)
    assert len(counted) > 1 and queries < sum(counted) < 0.5 * queries * 3000 / 16


def test_lengths_without_pivots_are_searched_whole(spark, monkeypatch):
    monkeypatch.setattr(K, "DIMENSIONS", 1)
    rng = random.Random(2)
    rows = [(i, [rng.gauss(0, 1) for _ in range(4)]) for i in range(300)] + [(1000 + i, [rng.gauss(0, 1) for _ in range(3)]) for i in range(120)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert got(K.search(frame, block=16, ring=2)) == brute(rows)
