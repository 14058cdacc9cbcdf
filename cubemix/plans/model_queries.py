"""Queries on mixtures: EM, selection, model-side OLAP, the experiments' tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from cubemix.operators import baselines, explore, measures
from cubemix.operators import cube as C
from cubemix.operators import loglinear as L
from cubemix.operators import mixture as M
from cubemix.operators import olap as O
from cubemix.plans import sql as S
from cubemix.plans.cube_queries import ORACLES, QUERIES, dice_regions, query
from cubemix.plans.workloads import INC_LEVEL, STAR_SQL as _STAR, WORKLOADS, Workload, gov

_CONV, _CUST, _DOCQ, _TEXT2, _DOC_TOKEN = (WORKLOADS[n] for n in ("conv", "cust5", "docq", "text2", "doc_token"))


def _em_prefix(w: Workload, m: int, steps: int) -> str:
    members = w.members or (None,) * len(w.dims)
    return f"{S.cells_cte(w.sql, w.dims)}, {S.codes_cte(w.dims, members)}, {S.em_cte(len(w.dims), m, steps)}"


def fixed_steps(cube: C.Cube, m: int, steps: int) -> M.MixtureModel:
    """The model after a fixed number of EM steps from the known start: the same in every engine."""
    return M.em_steps(cube, M.init_uniform_perturbed(cube.cards, m), steps, kernel="local")


def _profile_rows(spark, cube: C.Cube, model: M.MixtureModel, digits: int = 6):
    out = explore.profiles(cube, model)
    return out.select("comp", "dim", "member", F.round("p", digits).alias("p"), F.round("weight", digits).alias("weight"))


def _profiles_sql(w: Workload, m: int, steps: int) -> str:
    parts = " UNION ALL ".join(
        f"SELECT p.m::INTEGER AS comp, '{d}' AS dim, member, round(p, 6) AS p, round(w, 6) AS weight FROM p{steps}_{i} p JOIN d{i} USING (code) JOIN w{steps} USING (m)"
        for i, d in enumerate(w.dims)
    )
    return f"WITH {_em_prefix(w, m, steps)} {parts}"


@query("em_1step_conv", _profiles_sql(_CONV, 2, 1))
def em_1step_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    return _profile_rows(spark, cube, fixed_steps(cube, 2, 1))


@query("em_5steps_conv_profiles", _profiles_sql(_CONV, 2, 5))
def em_5steps_conv_profiles(spark, sf):
    cube = _CONV.cube(spark, sf)
    return _profile_rows(spark, cube, fixed_steps(cube, 2, 5))


@query("em_expr_kernel_conv", _profiles_sql(_CONV, 2, 2))
def em_expr_kernel_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    return _profile_rows(spark, cube, M.em_steps(cube, M.init_uniform_perturbed(cube.cards, 2), 2, kernel="expr"))


@query("em_arrow_kernel_cust5", _profiles_sql(_CUST, 3, 2))
def em_arrow_kernel_cust5(spark, sf):
    cube = _CUST.cube(spark, sf)
    return _profile_rows(spark, cube, M.em_steps(cube, M.init_uniform_perturbed(cube.cards, 3), 2, kernel="arrow"))


@query("em_shuffle_kernel_text2", _profiles_sql(_TEXT2, 2, 2))
def em_shuffle_kernel_text2(spark, sf):
    """The token dimension stays a table; only the languages' profiles travel."""
    cube = _TEXT2.cube(spark, sf)
    model, table, _ = M.fit_long(cube, 2, 1, max_iter=2)
    names = cube.dictionaries[1].select(F.col("code").alias("c1"), F.col("member").cast("string").alias("member"))
    weights = [float(w) for w in model.weights]
    long = table.join(names, "c1").select(
        "member", F.explode(F.array(*[F.struct(F.lit(m).alias("comp"), F.col(f"p{m}").alias("p"), F.lit(w).alias("weight")) for m, w in enumerate(weights)])).alias("x")
    )
    token = long.select(F.col("x.comp").alias("comp"), F.lit("token").alias("dim"), "member", F.round("x.p", 6).alias("p"), F.round("x.weight", 6).alias("weight"))
    langs = [(m, "lang", str(member), round(float(model.factors[0][c, m]), 6), round(weights[m], 6)) for c, member in enumerate(cube.members(0)) for m in range(2)]
    return token.unionByName(spark.createDataFrame(langs, token.schema))


@query("em_tables_doc_token", _profiles_sql(_DOC_TOKEN, 2, 2))
def em_tables_doc_token(spark, sf):
    """Documents by all tokens: both dimensions stay tables."""
    cube = _DOC_TOKEN.cube(spark, sf)
    model, tables, _ = M.fit_long(cube, 2, [0, 1], max_iter=2)
    out = None
    for d, table in tables.items():
        names = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias("member"))
        rows = F.explode(F.array(*[F.struct(F.lit(m).alias("comp"), F.col(f"p{m}").alias("p"), F.lit(float(w)).alias("weight")) for m, w in enumerate(model.weights)]))
        part = table.join(names, f"c{d}").select("member", rows.alias("x")).select(
            F.col("x.comp").alias("comp"), F.lit(cube.names[d]).alias("dim"), "member", F.round("x.p", 6).alias("p"), F.round("x.weight", 6).alias("weight")
        )
        out = part if out is None else out.unionByName(part)
    return out


@query("topics_doc_token")
def topics_doc_token(spark, sf):
    """The ten heaviest of all tokens per component of a documents by tokens model."""
    cube = _DOC_TOKEN.cube(spark, sf)
    model, tables, _ = M.fit_long(cube, 3, [0, 1], max_iter=8)
    return M.LongMixture(model, tables, cube.cards).top_members(cube, 1, 10)


@query(
    "em_5steps_loglik",
    f"WITH {_em_prefix(_CONV, 2, 5)}, {S.joint_cte(3, 5)} SELECT round(sum(n * ln(s)), 4) AS loglik FROM (SELECT c0, c1, c2, any_value(n) AS n, sum(j) AS s FROM j5 GROUP BY 1, 2, 3)",
)
def em_5steps_loglik(spark, sf):
    cube = _CONV.cube(spark, sf)
    return spark.createDataFrame([(round(measures.log_likelihood(fixed_steps(cube, 2, 5), cube), 4),)], "loglik double")


@query("em_2d_lang_token", _profiles_sql(_TEXT2, 2, 3))
def em_2d_lang_token(spark, sf):
    cube = _TEXT2.cube(spark, sf)
    return _profile_rows(spark, cube, fixed_steps(cube, 2, 3))


@query(
    "mixture_m1_is_independence",
    f"WITH {S.cells_cte(_CONV.sql, _CONV.dims)} " + " UNION ALL ".join(
        f"SELECT '{d}' AS dim, {d}::VARCHAR AS member, round(sum(n) / (SELECT sum(n) FROM cells), 6) AS p FROM cells GROUP BY {d}" for d in _CONV.dims
    ),
)
def mixture_m1_is_independence(spark, sf):
    cube = _CONV.cube(spark, sf)
    return _profile_rows(spark, cube, M.fit_mixture(cube, 1)).select("dim", "member", "p")


@query(
    "responsibilities_conv",
    f"WITH {_em_prefix(_CONV, 2, 5)}, {S.joint_cte(3, 5)} SELECT d0.member AS role, d1.member AS turn, d2.member AS len, round(r, 6) AS r0 FROM "
    "(SELECT c0, c1, c2, m, j / sum(j) OVER (PARTITION BY c0, c1, c2) AS r FROM j5) x JOIN d0 ON d0.code = c0 JOIN d1 ON d1.code = c1 JOIN d2 ON d2.code = c2 WHERE m = 0",
)
def responsibilities_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    r = fixed_steps(cube, 2, 5).responsibilities(cube.cells)
    out = cube.decoded(r)
    return out.select("role", F.col("turn").cast("string").alias("turn"), F.col("len").cast("string").alias("len"), F.round(F.col("r")[0], 6).alias("r0"))


_PARAMS = [("docq", (2, 3)), ("cust5", (5, 6)), ("sales3", (8,))]


def _params_sql(w: Workload, ms) -> str:
    cards = [str(len(known)) if known else f"(SELECT count(DISTINCT {d}) FROM cells)" for d, known in zip(w.dims, w.members)]
    return (
        f"(WITH {S.cells_cte(w.sql, w.dims)}, t AS (SELECT {' + '.join(cards)} - {len(cards) - 1} AS k, {' * '.join(cards)} AS nc) "
        f"SELECT '{w.name}' AS cube, m::INTEGER AS m, (m * k)::BIGINT AS f, round(1 - m * k / nc::DOUBLE, 6) AS rc FROM t, (VALUES {', '.join(f'({m})' for m in ms)}) AS v(m))"
    )


@query("params_rc_table", " UNION ALL ".join(_params_sql(WORKLOADS[n], ms) for n, ms in _PARAMS))
def params_rc_table(spark, sf):
    rows = []
    for name, ms in _PARAMS:
        cards = WORKLOADS[name].cube(spark, sf).cards
        for m in ms:
            f = measures.mixture_params(cards, m)
            rows.append((name, m, f, round(measures.compression_rate(f, int(np.prod(cards))), 6)))
    return spark.createDataFrame(rows, "cube string, m int, f long, rc double")


# ---- model-side queries -------------------------------------------------------------------------------

_STEPS, _M = 4, 2


def query_shapes(cube: C.Cube) -> dict[str, O.CubeQuery]:
    """The four query shapes: one slice, one dice, two roll-ups."""
    return {
        "slice": O.CubeQuery.of(["big", "inc", "cnt", "region"], {"segment": ["BUILDING"]}),
        "dice": O.CubeQuery.of(["big", "inc", "segment"], {"cnt": [3, 4, 5], "region": dice_regions(cube)}),
        "rollup1": O.CubeQuery.of(["inc", "segment", "region"]),
        "rollup2": O.CubeQuery.of(["big", "inc", "cnt", "segment", "region"], levels={"inc": INC_LEVEL}),
    }


def _approx_sql(select: list[str], where: dict[str, str], level: str | None = None, *, errors: str | None = None) -> str:
    """The answer of the model after fixed steps; with ``errors``, its errors against the cells under that name."""
    dims = _CUST.dims
    t = _STEPS
    tables, terms, shown = [], [], []
    for i, d in enumerate(dims):
        source = f"SELECT member, m, p FROM p{t}_{i} JOIN d{i} USING (code)" + (f" WHERE {where[d]}" if d in where else "")
        if d == level:
            source = f"SELECT CASE WHEN member::INTEGER <= 2 THEN 'low' WHEN member::INTEGER <= 4 THEN 'mid' ELSE 'high' END AS member, m, p FROM ({source})"
        if d in select:
            tables.append(f"JOIN (SELECT member, m, sum(p) AS p FROM ({source}) GROUP BY 1, 2) t{i} ON t{i}.m = w.m")
            shown.append(f"t{i}.member AS {d}")
        else:
            tables.append(f"JOIN (SELECT m, sum(p) AS p FROM ({source}) GROUP BY 1) t{i} ON t{i}.m = w.m")
        terms.append(f"t{i}.p")
    by = f"FROM w{t} w {' '.join(tables)} GROUP BY {', '.join(f't{i}.member' for i, d in enumerate(dims) if d in select)}"
    value = f"sum((SELECT sum(n) FROM coded) * w.w * {' * '.join(terms)})"
    if errors is None:
        return f"WITH {_em_prefix(_CUST, _M, _STEPS)} SELECT {', '.join(shown)}, round({value}, 4) AS approx {by}"
    names, tests = [], []
    for i, d in enumerate(dims):
        if d in where:
            tests.append(f"d{i}.{where[d]}")
        if d in select:
            m = f"d{i}.member"
            names.append((f"CASE WHEN {m}::INTEGER <= 2 THEN 'low' WHEN {m}::INTEGER <= 4 THEN 'mid' ELSE 'high' END" if d == level else m) + f" AS {d}")
    exact = (
        f"SELECT {', '.join(names)}, sum(n) AS exact FROM coded {' '.join(f'JOIN d{i} ON d{i}.code = coded.c{i}' for i in range(len(dims)))}"
        + (f" WHERE {' AND '.join(tests)}" if tests else "") + " GROUP BY ALL"
    )
    return (
        f"SELECT '{errors}' AS query, count(*)::BIGINT AS cells, round(avg(e), 4) AS m_e, round(stddev_pop(e), 4) AS d_e, count(z)::BIGINT AS zero_cells, "
        f"round(avg(z), 4) AS m_e0, round(stddev_pop(z), 4) AS d_e0 FROM (SELECT abs(coalesce(exact, 0) - approx) AS e, CASE WHEN coalesce(exact, 0) = 0 THEN abs(approx) END AS z "
        f"FROM (SELECT {', '.join(shown)}, {value} AS approx {by}) LEFT JOIN ({exact}) USING ({', '.join(select)}))"
    )


_REGIONS = "member IN (SELECT r_name FROM region ORDER BY r_name LIMIT 2 OFFSET 3)"
_SHAPES = {
    "slice": (["big", "inc", "cnt", "region"], {"segment": "member = 'BUILDING'"}),
    "dice": (["big", "inc", "segment"], {"cnt": "member IN ('3', '4', '5')", "region": _REGIONS}),
    "rollup1": (["inc", "segment", "region"], {}),
    "rollup2": (["big", "inc", "cnt", "segment", "region"], {}, "inc"),
}
_APPROX = {name: _approx_sql(*shape) for name, shape in _SHAPES.items()}


def _register_approx():
    for key, text in _APPROX.items():
        def run(spark, sf, key=key):
            cube = _CUST.cube(spark, sf)
            out = O.answer(query_shapes(cube)[key], cube, fixed_steps(cube, _M, _STEPS), pruning=False)
            return out.withColumn("approx", F.round("approx", 4))

        QUERIES[f"approx_{key}"] = run
        ORACLES[f"approx_{key}"] = text


_register_approx()


@query("rollup_equivalence", "SELECT 0::BIGINT AS violations, 30::BIGINT AS tried")
def rollup_equivalence(spark, sf):
    """Rolling up the model equals rolling up its expansion, for every proper set of dimensions of one cube."""
    from itertools import combinations

    cube = _CUST.cube(spark, sf)
    model = fixed_steps(cube, 3, 3)
    subsets = [s for k in range(1, 5) for s in combinations(range(5), k)]
    bad = sum(O.check_rollup_identity(model, s) > 1e-9 for s in subsets)
    return spark.createDataFrame([(int(bad), len(subsets))], "violations long, tried long")


@query(
    "cost_counts",
    "SELECT query, materialise_ops::BIGINT AS materialise_ops, model_ops::BIGINT AS model_ops FROM (VALUES "
    "('slice', 6 * 2 * 2400 + 2400, 5 * 2 * 480), ('dice', 6 * 2 * 2400 + 2400, 4 * 2 * 80), "
    "('rollup1', 6 * 2 * 2400 + 2400, 4 * 2 * 200), ('rollup2', 6 * 2 * 2400 + 2400, 6 * 2 * 900)) AS t(query, materialise_ops, model_ops)",
)
def cost_counts(spark, sf):
    cube = _CUST.cube(spark, sf)
    model = M.init_uniform_perturbed(cube.cards, 2)
    model.names = cube.names
    rows = []
    for name, q in query_shapes(cube).items():
        plan = O.plan_query(q, cube, model, pruning=False)
        rows.append((name, O.cost_materialise(cube.cards, model.m), plan.operations))
    return spark.createDataFrame(rows, "query string, materialise_ops long, model_ops long")


@query("component_pruning_conv")
def component_pruning_conv(spark, sf):
    """Components left per selected role, the mass that pruning gave up, and the largest answer difference."""
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 3, n_starts=8, init="random", max_iter=500)
    rows = []
    for role in cube.members("role"):
        q = O.CubeQuery.of(["turn", "len"], {"role": [role]})
        plan = O.plan_query(q, cube, model)
        a, b = O.answer(q, cube, model), O.answer(q, cube, model, pruning=False)
        gap = a.join(b.withColumnRenamed("approx", "full"), ["turn", "len"]).agg(F.max(F.abs(F.col("approx") - F.col("full"))).alias("d")).first().d
        rows.append((role, plan.components, plan.bound * cube.total, float(gap), plan.grid, plan.operations))
    return spark.createDataFrame(rows, "role string, components array<int>, bound double, max_diff double, grid int, operations long")


@query("session_text_query")
def session_text_query(spark, sf):
    cube = _CUST.cube(spark, sf)
    session = O.CubeSession(cube, fixed_steps(cube, 2, 3), {"band": INC_LEVEL})
    return session.query("SELECT inc@band, region WHERE cnt IN (3, 4, 5) AND segment IN ('BUILDING') LIMIT 10")


def _independent(measure: str) -> str:
    """Rolled-up independence model of brand by quarter."""
    x = f"(SELECT {measure} AS v, p_brand, quarter(o_orderdate) AS quarter FROM {_STAR})"
    return (
        f"(SELECT p_brand, quarter, a.v * b.v / t.v AS v FROM (SELECT p_brand, sum(v) AS v FROM {x} GROUP BY 1) a CROSS JOIN "
        f"(SELECT quarter, sum(v) AS v FROM {x} GROUP BY 1) b CROSS JOIN (SELECT sum(v) AS v FROM {x}) t)"
    )


@query(
    "share_and_average",
    f"SELECT c.p_brand, c.quarter::VARCHAR AS quarter, round(s.v / c.v, 4) AS avg_price, round(c.v / sum(c.v) OVER (PARTITION BY c.p_brand), 6) AS share "
    f"FROM {_independent('l_extendedprice')} s JOIN {_independent('1')} c USING (p_brand, quarter)",
)
def share_and_average(spark, sf):
    """Average revenue by brand and quarter from two models, and each quarter's share of its brand."""
    from cubemix.sources.tables import star_join

    star = star_join(spark, sf)
    dims = (C.Dim("p_brand"), C.Dim("quarter", F.quarter("o_orderdate")), C.Dim("r_name"))
    sums = C.build_cube(star, C.CubeSpec(dims, F.sum("l_extendedprice")))
    counts = C.build_cube(star, C.CubeSpec(dims))
    q = O.CubeQuery.of(["p_brand", "quarter"])
    s, c = (O.answer(q, x, baselines.independence(x)) for x in (sums, counts))
    avg = O.answer_avg(s, c, ["p_brand", "quarter"]).withColumnRenamed("approx", "avg_price")
    both = avg.join(O.answer_share(c, ["p_brand"]).select("p_brand", "quarter", "share"), ["p_brand", "quarter"])
    return both.select("p_brand", "quarter", F.round("avg_price", 4).alias("avg_price"), F.round("share", 6).alias("share"))


# ---- converged fits -----------------------------------------------------------------------------------


def _score_frame(spark, rows):
    data = [(r["model"], r["m"], r["f"], r["df"], float(r["g2"]), float(r["aic"]), float(r["bic"]), float(r["rc"]), r["iterations"], r["converged"], r["chosen_aic"], r["chosen_bic"]) for r in rows]
    return spark.createDataFrame(data, "model string, m int, f long, df long, g2 double, aic double, bic double, rc double, iters int, converged boolean, chosen_aic boolean, chosen_bic boolean")


@query("select_conv")
def select_conv(spark, sf):
    rows, _ = M.select_components(_CONV.cube(spark, sf), 6, n_starts=8, init="random", max_iter=600)
    return _score_frame(spark, rows)


@query("select_gov")
def select_gov(spark, sf):
    rows, _ = M.select_components(_DOCQ.cube(spark, sf), 5, n_starts=30, init="random", max_iter=2000)
    return _score_frame(spark, rows)


@query("profiles_fig1")
def profiles_fig1(spark, sf):
    cube = _DOCQ.cube(spark, sf)
    return explore.profiles(cube, M.fit_mixture(cube, 3, n_starts=30, init="random", max_iter=2000))


def tradeoff(cube: C.Cube, m_max: int = 5, levels=(-20.0, 0.0, 20.0)) -> list[tuple]:
    """Parameters against deviance for every model of one cube, and lines of equal AIC."""
    rows, _ = M.select_components(cube, m_max, n_starts=10, init="random", max_iter=800)
    out = [(f"mixture {r['m']}" if r["m"] else "saturated", r["f"], r["g2"], r["aic"], r["bic"], r["rc"]) for r in rows]
    ind = baselines.independence_scores(cube)
    out.append(("independence", ind["f"], ind["g2"], ind["aic"], ind["bic"], ind["rc"]))
    best, _ = L.backward_eliminate(cube)
    s = best.scores()
    out.append((f"loglinear {L.format_generators(best.generators, cube.names)}", s["f"], s["g2"], s["aic"], s["bic"], s["rc"]))
    for level in levels:
        for f in range(0, cube.n_cells + 1, max(1, cube.n_cells // 6)):
            out.append((f"contour aic={level:g}", f, level + 2 * (cube.n_cells - f), level, None, 1 - f / cube.n_cells))
    return out


@query("tradeoff_fig2")
def tradeoff_fig2(spark, sf):
    return spark.createDataFrame(tradeoff(_DOCQ.cube(spark, sf)), "model string, f long, g2 double, aic double, bic double, rc double")


def _register_tradeoff():
    for name in ("conv", "cust5"):
        def run(spark, sf, name=name):
            rows = tradeoff(WORKLOADS[name].cube(spark, sf), 8)
            return spark.createDataFrame(rows, "model string, f long, g2 double, aic double, bic double, rc double")

        QUERIES[f"tradeoff_{name}"] = run


_register_tradeoff()
_MOST = 24  # components; the search ends before, once both criteria have risen for some counts on end


def chosen(cube: C.Cube, *, n_starts: int = 5, max_iter: int = 400) -> tuple[list[dict], dict[int, M.MixtureModel]]:
    """Score rows and models for component counts up to where neither criterion falls any more."""
    return M.select_components(cube, _MOST, packed=False, patience=3, n_starts=n_starts, init="random", max_iter=max_iter)


@query("table3")
def table3(spark, sf):
    """Best mixture by BIC and by AIC and the log-linear model, for five cubes."""
    rows = []
    cubes = {"gov": gov(spark), **{n: WORKLOADS[n].cube(spark, sf) for n in ("cust5", "docq", "sales3", "conv")}}
    for name, cube in cubes.items():
        found, _ = chosen(cube)
        for criterion in ("bic", "aic"):
            r = next(r for r in found if r[f"chosen_{criterion}"])
            rows.append((name, f"mixture best {criterion.upper()}", r["m"] or None, r["f"], r["rc"], float(r["g2"])))
        best, _ = L.backward_eliminate(cube)
        rows.append((name, "loglinear", len(best.generators), best.f, best.scores()["rc"], float(best.g2)))
    return spark.createDataFrame(rows, "cube string, model string, n_subcubes int, f long, rc double, g2 double")


def _best(cube: C.Cube) -> dict[str, M.MixtureModel]:
    """The mixtures that the criteria choose; where one chooses the saturated model, its best mixture."""
    rows, models = chosen(cube)
    mixed = [r for r in rows if r["m"]]
    return {c: models[min(mixed, key=lambda r: r[c])["m"]] for c in ("bic", "aic")}


@query("table4")
def table4(spark, sf):
    """Active members of the components that each criterion chooses, for the customer, conversation and text cubes."""
    out = None
    for name in ("cust5", "conv", "text"):
        cube = WORKLOADS[name].cube(spark, sf)
        for criterion, model in _best(cube).items():
            part = explore.active_members(cube, model).select(F.lit(name).alias("cube"), F.lit(criterion).alias("criterion"), "*")
            out = part if out is None else out.unionByName(part)
    return out


_ACTIVE = 0.2


@query(
    "table4_fixed",
    f"WITH {_em_prefix(_CUST, _M, _STEPS)} "
    + " UNION ALL ".join(
        f"SELECT m::INTEGER AS comp, '{d}' AS dim, string_agg(member, ',' ORDER BY code) AS members FROM p{_STEPS}_{i} JOIN d{i} USING (code) WHERE p > {_ACTIVE} GROUP BY m"
        for i, d in enumerate(_CUST.dims)
    ),
)
def table4_fixed(spark, sf):
    """Members of more than a fifth of a component, after fixed steps."""
    cube = _CUST.cube(spark, sf)
    out = explore.active_members(cube, fixed_steps(cube, _M, _STEPS), _ACTIVE)
    return out.select("comp", "dim", F.array_join("members", ",").alias("members")).where("members != ''")


def _errors(cube: C.Cube, model: M.MixtureModel, **how):
    out = None
    for name, q in query_shapes(cube).items():
        row = measures.query_error(O.compare(q, cube, model, **how)).select(F.lit(name).alias("query"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("table5")
def table5(spark, sf):
    """Errors of the four queries on the customer cube's mixtures that the criteria choose."""
    cube = _CUST.cube(spark, sf)
    out = None
    for criterion, model in _best(cube).items():
        part = _errors(cube, model).select(F.lit(criterion).alias("criterion"), F.lit(model.m).alias("m"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@query(
    "table5_fixed",
    f"WITH {_em_prefix(_CUST, _M, _STEPS)} " + " UNION ALL ".join(_approx_sql(*shape, errors=name) for name, shape in _SHAPES.items()),
)
def table5_fixed(spark, sf):
    cube = _CUST.cube(spark, sf)
    out = _errors(cube, fixed_steps(cube, _M, _STEPS), pruning=False)
    return out.select("query", "cells", *[F.round(c, 4).alias(c) for c in ("m_e", "d_e")], "zero_cells", *[F.round(c, 4).alias(c) for c in ("m_e0", "d_e0")])


@query("dice_plan", _APPROX["dice"])
def dice_plan(spark, sf):
    """The dice with absorbed tests and negligible components left out."""
    cube = _CUST.cube(spark, sf)
    return O.answer(query_shapes(cube)["dice"], cube, fixed_steps(cube, _M, _STEPS)).withColumn("approx", F.round("approx", 4))


@query("rollup2_pruned", _APPROX["rollup2"])
def rollup2_pruned(spark, sf):
    """The hierarchy roll-up with components left out per interval."""
    cube = _CUST.cube(spark, sf)
    return O.answer(query_shapes(cube)["rollup2"], cube, fixed_steps(cube, _M, _STEPS)).withColumn("approx", F.round("approx", 4))


@query("plan_counts_conv")
def plan_counts_conv(spark, sf):
    """What a query touches with and without pruning, on a converged model, and what pruning may change."""
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 3, n_starts=8, init="random", max_iter=500)
    turns = C.Hierarchy.of({t: "early" if int(t) < 2 else "late" for t in cube.members("turn")})
    shapes = {
        "slice": O.CubeQuery.of(["turn", "len"], {"role": ["assistant"]}),
        "dice": O.CubeQuery.of(["len"], {"role": ["user", "assistant"], "turn": [0, 1, 2]}),
        "rollup_level": O.CubeQuery.of(["role", "turn"], levels={"turn": turns}),
    }
    rows = []
    for name, q in shapes.items():
        for pruning in (False, True):
            p = O.plan_query(q, cube, model, pruning=pruning)
            rows.append((name, pruning, len(p.components), p.grid, p.evaluations, p.profile_entries, p.spared, p.operations, p.bound * cube.total))
    return spark.createDataFrame(rows, "query string, pruning boolean, components int, cells long, evaluations long, profile_entries long, spared int, operations long, bound double")


@query(
    "fold_in_conv",
    f"WITH {_em_prefix(_CONV, 2, _STEPS)}, j AS (SELECT c0, c1, c2, n, w{_STEPS}.m, w * a.p * b.p AS f FROM coded CROSS JOIN w{_STEPS} "
    f"JOIN p{_STEPS}_0 a ON a.code = c0 AND a.m = w{_STEPS}.m JOIN p{_STEPS}_2 b ON b.code = c2 AND b.m = w{_STEPS}.m), "
    "r AS (SELECT c1, m, n * f / sum(f) OVER (PARTITION BY c0, c1, c2) AS r FROM j), t AS (SELECT c1, sum(n) AS n FROM coded GROUP BY 1) "
    f"SELECT member, m::INTEGER AS comp, round(sum(r) / any_value(t.n) / any_value(w), 6) AS p FROM r JOIN t USING (c1) JOIN w{_STEPS} USING (m) JOIN d1 ON d1.code = c1 GROUP BY 1, 2",
)
def fold_in_conv(spark, sf):
    """Every turn as a new member of a model of fixed steps: one sweep from equal shares."""
    cube = _CONV.cube(spark, sf)
    table = M.fold_in_frame(fixed_steps(cube, 2, _STEPS), cube.cells, 1, sweeps=1)
    return _by_component(cube, table, 1)


def _by_component(cube: C.Cube, table, d: int):
    names = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias("member"))
    ms = [c for c in table.columns if c.startswith("p")]
    rows = F.explode(F.array(*[F.struct(F.lit(int(c[1:])).alias("comp"), F.col(c).alias("p")) for c in ms]))
    return table.join(names, f"c{d}").select("member", rows.alias("x")).select("member", F.col("x.comp").alias("comp"), F.round("x.p", 6).alias("p"))


_TWO = Workload("conv2", ("role", "turn"), _CONV.facts, f"SELECT role, turn FROM ({_CONV.sql})")


@query(
    "add_dimension_conv",
    f"WITH {_em_prefix(_TWO, 2, _STEPS)}, {S.joint_cte(2, _STEPS)}, s AS (SELECT c0, c1, m, j / sum(j) OVER (PARTITION BY c0, c1) AS s FROM j{_STEPS}), "
    f"k AS (SELECT d0.code AS c0, d1.code AS c1, len::VARCHAR AS member, count(*) AS n FROM ({_CONV.sql}) x JOIN d0 ON d0.member = x.role JOIN d1 ON d1.member = x.turn::VARCHAR GROUP BY 1, 2, 3), "
    "g AS (SELECT member, m, sum(n * s) AS r FROM k JOIN s USING (c0, c1) GROUP BY 1, 2) SELECT member, m::INTEGER AS comp, round(r / sum(r) OVER (PARTITION BY m), 6) AS p FROM g",
)
def add_dimension_conv(spark, sf):
    """The length as a new dimension of a model of roles and turns."""
    cube = _CONV.cube(spark, sf)
    model = fixed_steps(C.select_dims(cube, [0, 1]), 2, _STEPS)
    return _by_component(cube, M.add_dimension_frame(model, cube.cells, 2), 2)


@query("outliers_cust5")
def outliers_cust5(spark, sf):
    cube = _CUST.cube(spark, sf)
    return explore.outliers(cube, M.fit_mixture(cube, 2, n_starts=4, init="random", max_iter=300), k=20)


@query("loglinear_olap_conv")
def loglinear_olap_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    best, _ = L.backward_eliminate(cube)
    return O.answer_loglinear(O.CubeQuery.of(["role", "len"], {"turn": [0, 1, 2]}), cube, best)


@query("sq_error_factorization")
def sq_error_factorization(spark, sf):
    cube = _CONV.cube(spark, sf)
    rows = []
    for loss in ("kl", "sq"):
        model, losses = M.fit_multiplicative(cube, 2, loss=loss, steps=60)
        rows.append((loss, losses[0], losses[-1], measures.deviance(model, cube)))
    return spark.createDataFrame(rows, "loss string, first double, last double, g2 double")


@query("outliers_conv")
def outliers_conv(spark, sf):
    """The model of the cube, then one mid-size cell inflated tenfold: it must rank first."""
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 2, n_starts=6, init="random", max_iter=400)
    mid = cube.cells.orderBy("n", *cube.codes).limit(max(1, cube.totals["nnz"] // 2 + 1)).orderBy(F.desc("n"), *cube.codes).limit(1)
    hit = F.struct(*cube.codes)
    target = mid.select(hit.alias("t")).first().t
    same = F.lit(True)
    for c in cube.codes:
        same = same & (F.col(c) == target[c])
    inflated = C.Cube(cube.names, cube.cells.withColumn("n", F.when(same, F.col("n") * 10).otherwise(F.col("n"))), cube.dictionaries, cube.cards)
    return explore.outliers(inflated, model, k=10)


@query("subcubes_conv")
def subcubes_conv(spark, sf):
    """The components' sub-cubes: cells, expected counts, and the largest gap between their sum and the model."""
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 2, n_starts=4, init="random", max_iter=300)
    parts = [explore.component_cube(cube, model, m) for m in range(model.m)]
    both = parts[0].unionByName(parts[1]).groupBy(*cube.codes).agg(F.sum("e").alias("e"))
    whole = model.expected(C.dense_grid(cube), cube.total)
    gap = whole.join(both.withColumnRenamed("e", "sum"), cube.codes, "left").agg(F.max(F.abs(F.col("e") - F.coalesce("sum", F.lit(0.0)))).alias("d")).first().d
    rows = [(m, p.count(), float(p.agg(F.sum("e")).first()[0]), float(gap)) for m, p in enumerate(parts)]
    return spark.createDataFrame(rows, "comp int, cells long, expected double, max_gap double")


@query("subcube_loglinear_conv")
def subcube_loglinear_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 2, n_starts=4, init="random", max_iter=300)
    rows = []
    for m in range(model.m):
        best, path = explore.subcube_loglinear(cube, model, m)
        rows.append((m, L.format_generators(best.generators, cube.names), float(best.g2), best.df_resid(), len(path)))
    return spark.createDataFrame(rows, "comp int, model string, g2 double, df int, steps int")


@query("derived_gap_conv")
def derived_gap_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 2, n_starts=4, init="random", max_iter=300)
    rows = [(name, *(float(v) for v in O.derived_gap(model, cube, [name]).values())) for name in cube.names]
    return spark.createDataFrame(rows, "dropped string, g2_derived double, g2_refit double")


@query("topics_text2")
def topics_text2(spark, sf):
    cube = _TEXT2.cube(spark, sf)
    return explore.topics(cube, M.fit_mixture(cube, 4, n_starts=4, init="random", max_iter=200), "token", 10)


@query("fit_to_deviance_conv")
def fit_to_deviance_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    target = 0.5 * baselines.independence_scores(cube)["g2"]
    model = M.fit_to_deviance(cube, target, max_iter=300)
    m = model.m if model else 0
    g2 = measures.deviance_from(model.info["loglik"], cube) if model else 0.0
    return spark.createDataFrame([(float(target), m, float(g2))], "target double, m int, g2 double")


@query("planted_recovery")
def planted_recovery(spark, sf):
    """Component count by both criteria on the cube with known truth, and the fitted weights."""
    cube = WORKLOADS["planted"].cube(spark, sf)
    rows, models = M.select_components(cube, 5, n_starts=6, init="random", max_iter=400)
    by = {c: next(r["m"] for r in rows if r[f"chosen_{c}"]) for c in ("aic", "bic")}
    weights = sorted((float(w) for w in models[3].weights), reverse=True)
    return spark.createDataFrame([(by["aic"], by["bic"], weights)], "m_aic int, m_bic int, weights array<double>")


@query("incremental_orders")
def incremental_orders(spark, sf):
    """A model grown month by month beside a fit of everything: deviance per record of both."""
    from cubemix.streaming.incremental import grow

    cube = WORKLOADS["season"].cube(spark, sf)
    return grow(spark, sf, cube)


@query("incremental_events")
def incremental_events(spark, sf):
    """A model fed by a stream of daily files: total mass and weights after every micro-batch."""
    from cubemix.streaming.incremental import grow_from_stream

    return grow_from_stream(spark, sf)


@query("sampled_start_cust5")
def sampled_start_cust5(spark, sf):
    """Passes over the full cube from a sampled start and from the perturbed start."""
    cube = _CUST.cube(spark, sf)
    warm = M.init_from_sample(cube, 2, 0.3, n_starts=3, max_iter=200)
    rows = []
    for name, start in (("sampled", warm), ("perturbed", M.init_uniform_perturbed(cube.cards, 2))):
        (model,) = M.fit_pack(cube, [start], tol=0.05, max_iter=400)
        rows.append((name, model.info["iterations"], model.info["loglik"]))
    return spark.createDataFrame(rows, "start string, iterations int, loglik double")


@query("pruned_params_conv")
def pruned_params_conv(spark, sf):
    """Compression by all and by non-zero parameters, before and after pruning near-zero ones."""
    cube = _CONV.cube(spark, sf)
    model = M.fit_mixture(cube, 3, n_starts=6, init="random", max_iter=400)
    rows = []
    for name, x in (("fitted", model), ("pruned", O.prune(model, 1e-4, cube.total))):
        f, nz = x.n_params(), x.nonzero_params()
        rows.append((name, f, nz, 1 - f / cube.n_cells, 1 - nz / cube.n_cells, measures.deviance(x, cube)))
    return spark.createDataFrame(rows, "model string, f int, nonzero int, rc double, rc_nonzero double, g2 double")
