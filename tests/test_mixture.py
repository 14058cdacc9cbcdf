import numpy as np
import pytest

from cubemix.operators import baselines, explore, measures
from cubemix.operators import mixture as M
from cubemix.operators import olap as O
from cubemix.operators.cube import Cube, Hierarchy, literal_cube
from cubemix.plans.workloads import WORKLOADS, gov, gov_array
from cubemix.sources import datasource, store


def dense_em(n, model):
    """One EM step on the full array, written independently."""
    letters = "abcdefgh"[: n.ndim]
    joint = np.einsum("m," + ",".join(f"{c}m" for c in letters) + f"->{letters}m", model.weights, *model.factors)
    r = joint / joint.sum(axis=-1, keepdims=True) * (n / n.sum())[..., None]
    w = r.sum(axis=tuple(range(n.ndim)))
    factors = [r.sum(axis=tuple(k for k in range(n.ndim) if k != d)) / w for d in range(n.ndim)]
    return w, factors


def test_step_equals_dense_em_in_every_kernel(spark):
    cube, start = gov(spark), M.init_uniform_perturbed((3, 4, 2, 2), 3)
    w, factors = dense_em(gov_array(), start)
    for kernel in ("local", "expr", "arrow"):
        model, ll = M.em_step(cube, start, kernel)
        assert np.allclose(model.weights, w) and all(np.allclose(a, b) for a, b in zip(model.factors, factors))
        assert abs(ll - measures.log_likelihood(start, cube)) < 1e-8


def test_shuffle_pass_equals_local(spark):
    cube, start = gov(spark), M.init_uniform_perturbed((3, 4, 2, 2), 2)
    table = start.wide(spark, 1).toDF("c1", "p0", "p1")
    model, table, ll = M.shuffle_pass(cube, start, 1, table)
    want, ll2 = M.em_step(cube, start)
    assert np.allclose(model.weights, want.weights) and np.allclose(model.factors[0], want.factors[0]) and abs(ll - ll2) < 1e-8
    got = {r.c1: (r.p0, r.p1) for r in table.collect()}
    assert all(np.allclose(got[c], want.factors[1][c]) for c in range(4))


def test_long_fit_equals_local_steps(spark):
    cube = gov(spark)
    model, table, trace = M.fit_long(cube, 2, 1, max_iter=4)
    want = M.em_steps(cube, M.init_uniform_perturbed(cube.cards, 2), 4)
    assert np.allclose(model.weights, want.weights) and np.allclose(model.factors[3], want.factors[3])
    got = {r.c1: (r.p0, r.p1) for r in table.collect()}
    assert all(np.allclose(got[c], want.factors[1][c]) for c in range(4))
    assert all(b >= a for a, b in zip(trace, trace[1:]))


def test_goldens_of_the_worked_cube(spark):
    rows, models = M.select_components(gov(spark), 5, n_starts=30, init="random", max_iter=3000)
    by = {r["m"]: r for r in rows}
    for m, f, df, g2 in ((1, 8, 40, 98.98983), (2, 16, 32, 63.18), (3, 24, 24, 39.46), (4, 32, 16, 23.91)):
        assert (by[m]["f"], by[m]["df"]) == (f, df) and abs(by[m]["g2"] - g2) < 0.01
    assert by[3]["chosen_aic"] and by[1]["chosen_bic"] and by[0]["model"] == "saturated"
    assert np.allclose(sorted(models[3].weights), [0.155, 0.266, 0.579], atol=2e-3)
    assert all(a["g2"] >= b["g2"] - 1e-6 for a, b in zip(rows, rows[1:]))


def test_likelihood_rises_and_margins_are_kept(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 3, n_starts=2, init="random", max_iter=80)
    trace = model.info["trace"]
    assert all(b >= a - 1e-9 for a, b in zip(trace, trace[1:]))
    e, n = model.dense(), gov_array() / 214
    for d in range(4):
        axes = tuple(k for k in range(4) if k != d)
        assert np.allclose(e.sum(axis=axes), n.sum(axis=axes), atol=1e-9)
        assert np.allclose(model.factors[d].sum(axis=0), 1)


def test_one_component_is_independence(spark):
    cube = WORKLOADS["conv"].cube(spark, "/root/testdata/sf0.01")
    model, ind = M.fit_mixture(cube, 1), baselines.independence(cube)
    assert all(np.allclose(a, b) for a, b in zip(model.factors, ind.factors))
    rows, _ = M.select_components(cube, 6, n_starts=10, init="random", max_iter=600)
    aic, bic = (next(r["m"] for r in rows if r[f"chosen_{c}"]) for c in ("aic", "bic"))
    assert (aic, bic) == (3, 2) and aic >= bic


def test_deviance_two_ways_and_errors(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 2, n_starts=3, init="random", max_iter=200)
    assert abs(measures.deviance(model, cube) - measures.deviance_from(model.info["loglik"], cube)) < 1e-6
    n, e = gov_array(), model.dense() * 214
    got = measures.errors(model, cube)
    assert abs(got["mse"] - ((n - e) ** 2).mean()) < 1e-9 and abs(got["mae"] - abs(n - e).mean()) < 1e-9
    assert abs(got["mean_empty"] - e[n == 0].mean()) < 1e-9 and abs(got["stdev_empty"] - e[n == 0].std()) < 1e-6


def test_parameter_counts_and_rates():
    f = measures.mixture_params
    assert [f((3, 4, 2, 2), 2), f((3, 4, 2, 2), 3), f((2, 8, 6, 5, 5), 5), f((2, 8, 6, 5, 5), 6), f((44, 4, 3), 8)] == [16, 24, 110, 132, 392]
    assert f((2, 8, 6, 5, 5), 5, "exact") == 109
    rate = lambda k, n: round(100 * measures.compression_rate(k, n), 1)
    assert [rate(16, 48), rate(24, 48), rate(26, 48), rate(110, 2400), rate(132, 2400), rate(567, 2400), rate(392, 528), rate(528, 528)] == [66.7, 50.0, 45.8, 95.4, 94.5, 76.4, 25.8, 0.0]


def test_multiplicative_forms(spark):
    cube = gov(spark)
    kl, losses = M.fit_multiplicative(cube, 2, loss="kl", steps=400)
    assert all(b <= a + 1e-9 for a, b in zip(losses, losses[1:]))
    best = M.fit_mixture(cube, 2, n_starts=20, init="random", max_iter=2000)
    assert abs(measures.deviance(kl, cube) - 2 * losses[-1]) < 0.5
    assert abs(measures.deviance(kl, cube) - measures.deviance_from(best.info["loglik"], cube)) < 0.01
    sq, losses = M.fit_multiplicative(cube, 2, loss="sq", steps=200)
    assert all(b <= a + 1e-6 for a, b in zip(losses, losses[1:]))
    assert 0 < losses[-1] < (gov_array() ** 2).sum()


def test_model_queries_match_expansion(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 3, n_starts=3, init="random", max_iter=200)
    for dims in ([0], [1, 3], [0, 1, 2]):
        assert O.check_rollup_identity(model, dims) < 1e-12
    full = model.dense()
    assert np.allclose(O.slice_model(model, "size", 2).dense(), full[:, 2])
    diced = O.dice_model(model, {"qi": [0, 2], "ussx": [1]}, ["qi", "ussx"])
    assert np.allclose(diced.dense(), full[[0, 2]][:, :, :, 1].sum(axis=0))
    assert np.allclose(O.rollup_level(model, "size", [0, 0, 1, 1]).dense()[:, 0], full[:, :2].sum(axis=1))
    assert abs(O.mass(model, {"qi": [1], "size": [0, 1]}) - full[1, :2].sum()) < 1e-12
    a = O.slice_model(O.rollup(model, ["qi"]), "ussx", 0).dense()
    b = O.rollup(O.slice_model(model, "ussx", 0), ["qi"]).dense()
    assert np.allclose(a, b)


def test_answers_pruning_bound_and_text_form(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 4, n_starts=6, init="random", max_iter=1500)
    level = Hierarchy.of({"1": "small", "2": "small", "3": "large", "4": "large"})
    session = O.CubeSession(cube, model, {"half": level})
    got = {(r.qi, r["size"]): r.approx for r in session.query("SELECT qi, size@half WHERE duality IN ('No')", view="ans").collect()}
    want = model.dense()[:, :, 0, :].sum(axis=-1) * 214
    for i, q in enumerate(("Low", "Med", "High")):
        assert abs(got[q, "small"] - want[i, :2].sum()) < 0.05
    q = O.CubeQuery.of(["size"], {"qi": ["Low"]})
    plan = O.plan_query(q, cube, model, eps=0.2)
    pruned = {r["size"]: r.approx for r in O.answer(q, cube, model, eps=0.2).collect()}
    exact = {r["size"]: r.approx for r in O.answer(q, cube, model, pruning=False).collect()}
    assert sum(abs(pruned[k] - exact[k]) for k in exact) <= plan.bound * 214 + 1e-9
    assert spark.table("ans").count() == 6
    row = measures.query_error(O.compare(q, cube, model, pruning=False)).first()
    assert row.cells == 4 and row.zero_cells == 1 and row.m_e0 >= 0


def test_absorbed_predicates_and_costs():
    model = M.MixtureModel(np.array([0.5, 0.5]), [np.array([[1.0, 0.0], [0.0, 0.4], [0.0, 0.6]]), np.full((2, 2), 0.5)], ("a", "b"))
    assert O.absorbed_predicates(model, {"a": [0, 1]}) == {0: [0], 1: []}
    assert O.relevant_components(model, {"a": [1, 2]}) == [1]
    assert O.cost_materialise((5, 4, 3), 2) == 4 * 2 * 60 + 60 and O.cost_model((5, 4), 2) == 3 * 2 * 20


def test_explore(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 3, n_starts=20, init="random", max_iter=2000)
    wide = {r.dim: r for r in explore.active_members(cube, model, wide=True).collect()}
    assert wide["duality"].comp_1 in ("all", "1", "2")
    parts = sum(explore.component_cube(cube, model, m).agg({"e": "sum"}).first()[0] for m in range(3))
    assert abs(parts - 214) < 1e-6
    assert explore.outliers(cube, model, k=5).count() == 5
    hard = model.assign(cube.cells).groupBy("comp").count().collect()
    assert sum(r["count"] for r in hard) == 35
    assert {r.rank for r in explore.topics(cube, model, "size", 2).collect()} == {1, 2}


def test_growth(spark):
    n = gov_array()
    cube = gov(spark)
    model = M.fit_mixture(cube, 2, n_starts=5, init="random", max_iter=500)
    same, mass = M.update_model(model, cube, mass=214)
    assert mass == 428 and abs(measures.deviance(same, cube) - measures.deviance(model, cube)) < 1.0
    held = literal_cube(spark, ["qi", "size", "duality", "ussx"], [["Low", "Med"], list("1234"), ["No", "Yes"], ["No", "Yes"]], n[:2])
    part = M.fit_mixture(held, 2, n_starts=5, init="random", max_iter=500)
    codes = np.argwhere(n[2] > 0)
    row = M.fold_in(part, 0, n[2][n[2] > 0], codes)
    assert row.shape == (2,) and (row >= 0).all()
    codes, counts = cube.local()
    grown = M.add_dimension(M.MixtureModel(model.weights, model.factors[:3], cube.names[:3]), codes[:, :3], codes[:, 3], counts, 2, "ussx")
    assert grown.cards == (3, 4, 2, 2) and np.allclose(grown.factors[3].sum(axis=0), 1)


def test_model_store_and_source(spark, tmp_path):
    model = M.init_uniform_perturbed((3, 2), 2)
    model.names = ("a", "b")
    store.write_model(spark, model, str(tmp_path / "m"))
    back = store.read_model(spark, str(tmp_path / "m"))
    assert np.allclose(back.weights, model.weights) and all(np.allclose(x, y) for x, y in zip(back.factors, model.factors))
    datasource.register(spark)
    rows = spark.read.format("cubemodel").option("json", datasource.to_json(model)).load()
    again = M.MixtureModel.from_long(rows.collect())
    assert np.allclose(again.factors[0], model.factors[0])


def test_empty_cube_is_refused_and_large_m_works(spark):
    empty = Cube(("a",), spark.createDataFrame([], "c0 int, n double"), (spark.createDataFrame([], "code int, member string"),), (0,))
    with pytest.raises(ValueError):
        M.fit_mixture(empty, 2)
    model = M.fit_mixture(gov(spark), 7, n_starts=1, max_iter=30)
    assert np.isfinite(model.info["loglik"])
    target = M.fit_to_deviance(gov(spark), 70.0, max_iter=500)
    assert target.m == 2


def test_planted_truth_is_found(spark):
    cube = WORKLOADS["planted"].cube(spark, "/root/testdata/sf0.01")
    rows, models = M.select_components(cube, 5, n_starts=6, init="random", max_iter=400)
    assert [next(r["m"] for r in rows if r[f"chosen_{c}"]) for c in ("aic", "bic")] == [3, 3]
    assert np.allclose(sorted(models[3].weights), [0.2, 0.3, 0.5], atol=0.01)
    assert abs(rows[2]["g2"] - 116.0) < 0.5 and rows[2]["df"] == 114


def test_outliers_list_unexpected_gaps(spark):
    from cubemix.operators.cube import literal_cube

    counts = np.full((4, 5), 100.0)
    counts[1, 2] = 0
    counts[3, 4] = 130
    cube = literal_cube(spark, ("a", "b"), (tuple("pqrs"), tuple("vwxyz")), counts)
    model = M.fit_mixture(cube, 1)
    for kind in ("pearson", "deviance", "adjusted"):
        whole, walked = (explore.outliers(cube, model, kind=kind, k=4, max_cells=x).collect() for x in (20, 5))
        assert (whole[0].n, whole[0].a, whole[0].b) == (0, "q", "x") and whole[0].residual < -5
        assert [(r.n, r.e, r.residual) for r in whole] == [(r.n, r.e, r.residual) for r in walked]


def test_long_profiles_become_tables_by_themselves(spark, monkeypatch):
    cube = gov(spark)
    want = M.fit_mixture(cube, 2, n_starts=1, max_iter=6)
    for name, value in (("LOCAL_CELLS", 0), ("EXPR_ENTRIES", 0), ("ARROW_ENTRIES", 0), ("LONG_ENTRIES", 6)):
        monkeypatch.setattr(M, name, value)
    model = M.fit_mixture(cube, 2, n_starts=1, max_iter=6)
    assert isinstance(model, M.LongMixture) and set(model.tables) == {1}  # the one dimension of four members
    assert model.n_params() == want.n_params() and model.df_resid() == want.df_resid()
    got = {tuple(r[:4]): r.s for r in model.prob(cube.cells.drop("n")).collect()}
    # the trace's last likelihood is of the model before the last update
    steps = M.em_steps(cube, M.init_uniform_perturbed(cube.cards, 2), 6)
    assert all(np.isclose(s, steps.at(np.array([c]))[0]) for c, s in got.items())
    r = model.responsibilities(cube.cells).collect()
    assert all(np.isclose(sum(x.r), 1) for x in r)
    top = model.top_members(cube, 1, 2).orderBy("comp", "rank").collect()
    assert [(t.comp, t["rank"]) for t in top] == [(0, 1), (0, 2), (1, 1), (1, 2)]
    assert np.isclose(top[0].p, steps.factors[1][:, 0].max())


def test_components_go_per_interval_and_absorbed_tests_are_left_out():
    class Box:  # what a plan asks of a cube
        names, cards, total = ("a", "b", "c"), (4, 3, 2), 100.0
        axis = staticmethod(lambda d: d if isinstance(d, int) else ("a", "b", "c").index(d))
        members = staticmethod(lambda d: [str(i) for i in range((4, 3, 2)[d])])
        code_of = staticmethod(lambda d, ms: [int(m) for m in ms])

    a = np.array([[0.5, 0.0], [0.5, 0.0], [0.0, 0.3], [0.0, 0.7]])
    b = np.array([[0.6, 0.0], [0.4, 0.5], [0.0, 0.5]])
    c = np.array([[0.2, 0.5], [0.8, 0.5]])
    model = M.MixtureModel(np.array([0.4, 0.6]), [a, b, c], ("a", "b", "c"))
    halves = Hierarchy.of({i: "low" if i < 2 else "high" for i in range(4)})
    q = O.CubeQuery.of(["a", "c"], {"b": [0, 1]}, {"a": halves})
    plain, pruned = (O.plan_query(q, Box, model, pruning=p) for p in (False, True))
    assert pruned.intervals == {"a": {"low": [0], "high": [1]}} or pruned.intervals == {"a": {"high": [1], "low": [0]}}
    assert pruned.absorbed[0] == [1] and pruned.spared == 1  # all of the first component's mass meets the test on b
    assert pruned.evaluations == 4 and pruned.evaluations <= plain.evaluations and pruned.bound < 1e-12
    assert np.allclose(pruned.model.dense(), plain.model.dense())


def test_growth_on_tables_equals_arrays(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 2, n_starts=2, init="random", max_iter=60)
    codes, n = cube.local()
    got = {r.c1: (r.p0, r.p1) for r in M.fold_in_frame(model, cube.cells, 1, sweeps=7).collect()}
    for code in range(4):
        at = codes[:, 1] == code
        want = M.fold_in(model, 1, n[at], codes[at][:, [0, 2, 3]], sweeps=7)
        assert np.allclose(got[code], want)
    small = O.rollup(model, [3])
    table = {r.c3: (r.p0, r.p1) for r in M.add_dimension_frame(small, cube.cells, 3).collect()}
    want = M.add_dimension(small, codes[:, :3], codes[:, 3], n, 2, "ussx").factors[3]
    assert all(np.allclose(table[k], want[k]) for k in range(2))


def test_pruning_keeps_rare_members(spark, tmp_path):
    import __spark_entry__ as entry

    often = [(i, i % 4, ("user", "assistant")[i % 2], "x" * (i % 7) * 90) for i in range(20_000)]
    long = [(20_000, i, "user", "once") for i in range(12_000)]
    spark.createDataFrame([*often, *long], "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    fitted, pruned = entry.queries()["pruned_params_conv"](spark, str(tmp_path)).collect()
    assert pruned.nonzero < fitted.nonzero and pruned.g2 < float("inf")
    assert abs(pruned.g2 - fitted.g2) < 1  # turns that occur once would each cost without bound


def test_what_a_model_rules_out_has_no_likelihood(spark):
    cube = gov(spark)
    model = M.fit_mixture(cube, 2, n_starts=1, max_iter=20)
    factors = [model.factors[0].copy(), *model.factors[1:]]
    factors[0][2] = 0.0
    model = M.MixtureModel(model.weights, factors, model.names)
    assert measures.deviance(model, cube) == float("inf") and measures.log_likelihood(model, cube) == float("-inf")


def test_profiles_of_near_zero_entries_stay_whole():
    model = M.MixtureModel(np.array([0.5, 0.5]), [np.full((20_000, 2), 1 / 20_000), np.array([[1.0, 0.0], [0.0, 1.0]])])
    pruned = O.prune(model)
    assert all(np.allclose(f.sum(axis=0), 1) for f in pruned.factors) and np.allclose(pruned.factors[0], model.factors[0])
