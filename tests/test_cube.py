import numpy as np
import pytest
from pyspark.sql import functions as F

from cubemix.operators import cube as C
from cubemix.plans.workloads import INC_LEVEL, WORKLOADS, gov, gov_array
from cubemix.sources import store


def rows_of(cube):
    return {tuple(str(x) for x in r[:-1]): r[-1] for r in cube.decoded().collect()}


def test_gov_features(spark):
    f = C.features(gov(spark))
    assert (f["cells"], f["records"], f["nonzero"], f["max_card"]) == (48, 214, 35, 4)
    assert abs(f["density"] - 35 / 48) < 1e-12


def test_build_counts_nulls_and_declared_members(spark):
    facts = spark.createDataFrame([("a", 1), ("a", 1), (None, 2), ("b", 9)], "x string, y int")
    cube = C.build_cube(facts, C.CubeSpec((C.Dim("x"), C.Dim("y", members=(1, 2, 3)))))
    assert cube.cards == (3, 3) and rows_of(cube) == {("a", "1"): 2.0, ("∅", "2"): 1.0}


def test_degenerate_cubes(spark):
    empty = C.build_cube(spark.createDataFrame([], "x string"), C.CubeSpec((C.Dim("x"),)))
    assert empty.total == 0 and empty.cards == (0,)
    one = C.build_cube(spark.createDataFrame([("k",)] * 3, "x string"), C.CubeSpec((C.Dim("x"),)))
    assert one.n_cells == 1 and one.total == 3
    bad = spark.createDataFrame([("k", -1.0)], "x string, v double")
    with pytest.raises(ValueError):
        C.build_cube(bad, C.CubeSpec((C.Dim("x"),), F.sum("v")))


def test_dense_codes_are_ordered_over_partitions(spark):
    values = spark.range(1000).select(F.lpad(F.col("id").cast("string"), 4, "0").alias("member")).repartition(7)
    got = C.dense_codes(values).orderBy("code").collect()
    assert [r.code for r in got] == list(range(1000)) and [r.member for r in got] == sorted(r.member for r in got)


def test_weighted_cube(spark):
    facts = spark.createDataFrame([("a", 2.5), ("a", 1.5), ("b", 0.0)], "x string, v double")
    cube = C.build_cube(facts, C.CubeSpec((C.Dim("x"),), F.sum("v")))
    assert cube.total == 4.0 and cube.n_records == 2


def test_exact_operators_agree_with_arrays(spark):
    cube, n = gov(spark), gov_array()
    assert np.array_equal(C.exact_rollup(cube, ["size", "qi"]).dense(), n.sum(axis=(2, 3)).T)
    assert np.array_equal(C.exact_slice(cube, "duality", "Yes").dense(), n[:, :, 1, :])
    diced = C.exact_dice(cube, {"qi": ["Low", "High"], "ussx": ["No"]}, ["size"])
    assert np.array_equal(diced.dense(), n[[0, 2]][:, :, :, 0].sum(axis=(0, 2)))
    level = C.exact_rollup_level(cube, "size", C.Hierarchy.of({"1": "s", "2": "s", "3": "l", "4": "l"}))
    assert np.array_equal(level.dense()[:, 0], n[:, :2].sum(axis=1))
    turned = C.rotate(cube, ["ussx", "qi", "size", "duality"])
    assert np.array_equal(turned.dense(), n.transpose(3, 0, 1, 2))
    assert np.array_equal(C.switch(cube, "qi", [2, 0, 1]).dense(), n[[2, 0, 1]])
    assert C.lattice(cube).agg(F.sum("n")).first()[0] == 16 * 214
    assert C.with_zeros(cube).count() == 48
    with pytest.raises(ValueError):
        C.dense_grid(cube, max_cells=10)


def test_store_round_trip(spark, sf, tmp_path):
    cube = WORKLOADS["cust5"].cube(spark, sf)
    assert cube.cards == (2, 8, 6, 5, 5) and cube.n_cells == 2400
    store.write_cube(cube, str(tmp_path / "cube"), partition_by="segment")
    back = store.read_cube(spark, str(tmp_path / "cube"))
    assert rows_of(back) == rows_of(cube) and back.cards == cube.cards
    assert store.footprint(back.cells) > 0
    assert C.exact_rollup_level(cube, "inc", INC_LEVEL).cards[1] == 3
