import numpy as np
import pytest

from cubemix.functions.chi2 import chi2_ppf, chi2_sf
from cubemix.functions.columns import ranges
from cubemix.operators import baselines, measures
from cubemix.operators import loglinear as L
from cubemix.operators import olap as O
from cubemix.plans.workloads import GOV_NAMES, gov, gov_array


def test_chi_square():
    assert abs(chi2_sf(3.841458820694124, 1) - 0.05) < 1e-12 and abs(chi2_ppf(0.95, 10) - 18.307038053275146) < 1e-8
    assert chi2_sf(0, 3) == 1.0 and chi2_sf(5, 0) == 1.0 and abs(chi2_sf(100, 50) - 3.4549e-05) < 1e-8


def test_generators():
    g = L.parse_generators("{qi*size*ussx, qi*duality, qi}", GOV_NAMES)
    assert g == [frozenset({0, 1, 3}), frozenset({0, 2})]
    assert L.format_generators(g, GOV_NAMES) == "{qi*size*ussx, qi*duality}"
    assert L.is_decomposable(g, 4) and not L.is_decomposable([frozenset({0, 1}), frozenset({1, 2}), frozenset({0, 2})], 3)
    assert measures.loglinear_params((3, 4, 2, 2), g) == 26 and measures.loglinear_params((3, 4, 2, 2), g, "exact") == 27
    assert ranges([1, 2, 3, 6]) == "1-3, 6"


@pytest.mark.parametrize(
    ("text", "g2", "df"),
    [
        ("{qi*size*ussx, qi*duality}", 23.05874, 21),
        ("{size*ussx, size*qi, qi*ussx, qi*duality}", 47.491, 27),
        ("{qi*size*ussx, duality}", 37.164, 23),
        ("{qi*size*ussx, qi*duality, ussx*duality}", 20.175, 20),
        ("{size*ussx, size*qi, duality*qi}", 47.725, 29),
    ],
)
def test_goldens(spark, text, g2, df):
    model = L.fit_loglinear(gov(spark), text)
    assert abs(model.g2 - g2) < 1e-3 and model.df_resid() == df
    e, n = model.dense(), gov_array()
    for g in model.generators:
        axes = tuple(d for d in range(4) if d not in g)
        assert np.allclose(e.sum(axis=axes), n.sum(axis=axes), atol=1e-6)
    assert abs(measures.deviance(model, gov(spark)) - model.g2) < 1e-5


def test_scores_of_the_golden_model(spark):
    model = L.fit_loglinear(gov(spark), "{qi*size*ussx, qi*duality}")
    s = model.scores()
    assert model.f == 26 and abs(s["rc"] - 0.4583) < 1e-4 and abs(model.p_value() - 0.3408) < 1e-4 and round(model.g2, 2) == 23.06


def test_three_fits_agree(spark):
    n, gens = gov_array(), L.parse_generators("{qi*size*ussx, qi*duality}", GOV_NAMES)
    closed = L.fit_loglinear(gov(spark), gens).dense()
    e, _ = L.fit_ipf(n, gens)
    _, e2, _ = L.fit_newton(n, gens)
    assert np.allclose(closed, e, atol=1e-6) and np.allclose(closed, e2, atol=1e-4)
    frame = L.ipf_frames(gov(spark), gens, 4).collect()
    assert all(abs(r.e - closed[r.c0, r.c1, r.c2, r.c3]) < 1e-6 for r in frame)


def test_effects_sum_to_zero_and_rebuild(spark):
    e = L.fit_loglinear(gov(spark), "{qi, size, duality, ussx}").dense()
    parts = L.effects(e)
    assert np.allclose(sum(parts.values()), np.log(e))
    assert all(np.allclose(p.sum(axis=d), 0) for t, p in parts.items() for d in t)
    with pytest.raises(ValueError):
        L.effects(L.fit_loglinear(gov(spark), "{qi*size*ussx, qi*duality}").dense())


def test_backward_path(spark):
    model, path = L.backward_eliminate(gov(spark))
    assert L.format_generators(model.generators, GOV_NAMES) == "{qi*size*ussx, qi*duality}"
    assert [round(r["g2"], 3) for r in path] == [0.0, 4.377, 4.607, 6.802, 18.16, 20.175, 23.059]
    assert [r["df"] for r in path] == [0, 6, 8, 11, 17, 20, 21]
    aic, _ = L.backward_eliminate(gov(spark), criterion="aic")
    assert round(aic.g2, 3) == 20.175
    strict, _ = L.backward_eliminate(gov(spark), order="strict")
    assert L.format_generators(strict.generators, GOV_NAMES) == "{qi*size*ussx, qi*duality}"


def test_forward_path(spark):
    model, path = L.forward_select(gov(spark))
    assert [round(r["g2"], 2) for r in path[1:]] == [73.74, 59.64, 47.73] and model.df_resid() == 29


def test_extremes_bracket_all(spark):
    cube = gov(spark)
    ind = baselines.independence_scores(cube)
    sat = baselines.SaturatedModel(cube)
    assert abs(ind["g2"] - 98.98983) < 1e-4 and ind["df"] == 40
    assert abs(measures.deviance(sat, cube)) < 1e-9 and sat.scores()["aic"] == 0
    answer = O.answer_loglinear(O.CubeQuery.of(["qi"]), cube, L.fit_loglinear(cube, "{qi, size, duality, ussx}"))
    assert {r.qi: round(r.approx) for r in answer.collect()} == {"Low": 52, "Med": 105, "High": 57}


def test_related_models(spark):
    cube, n = gov(spark), gov_array()
    full = baselines.HaarModel(cube, 64)
    assert np.allclose(full.dense() * 214, n)
    few = baselines.HaarModel(cube, 16)
    assert abs(n - few.dense() * 214).mean() > abs(n - full.dense() * 214).mean()
    sample = baselines.sample_model(cube, 1.0)
    assert abs(sample.total - 214) < 1e-9
    assert abs(baselines.sample_model(cube, 0.5, strata=0).total - 214) < 80
