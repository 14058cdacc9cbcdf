"""Queries on cubes, exact and under baseline models."""

from __future__ import annotations

from pyspark.sql import functions as F

from cubemix.operators import baselines, measures
from cubemix.operators import cube as C
from cubemix.operators import loglinear as L
from cubemix.plans import sql as S
from cubemix.plans.workloads import INC_LEVEL, WORKLOADS, gov, gov_values_sql
from cubemix.sources.tables import load

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return keep


def _shown(cube: C.Cube, cells=None):
    """Decoded cells with text members and an integer count."""
    out = cube.decoded(cells)
    return out.select(*[F.col(d).cast("string").alias(d) for d in cube.names], F.round("n").cast("long").alias("n"))


def _cells_sql(name: str, dims=None, where: str = "") -> str:
    w = WORKLOADS[name]
    dims = dims or w.dims
    keys = ", ".join(f"{d}::VARCHAR AS {d}" for d in dims)
    return f"SELECT {keys}, count(*)::BIGINT AS n FROM ({w.sql}) {where} GROUP BY ALL"


def _register_cubes():
    for key, name in (
        ("cube_docq", "docq"), ("cube_cust5", "cust5"), ("cube_sales3", "sales3"), ("cube_conv", "conv"),
        ("cube_text_top100", "text"), ("cube_text_top300", "text300"), ("cube_text_all", "text_all"), ("cube_doc_token", "doc_token"), ("cube_events", "events"), ("cube_events_users", "events4"),
        ("cube_embsign", "embsign"), ("cube_season", "season"), ("cube_lineitem_flags", "flags"), ("cube_planted", "planted"),
        ("cube_text2", "text2"),
    ):
        QUERIES[key] = lambda spark, sf, w=WORKLOADS[name]: _shown(w.cube(spark, sf))
        ORACLES[key] = _cells_sql(name)


_register_cubes()


@query(
    "cube_weighted_revenue",
    "SELECT p_brand, quarter(o_orderdate)::VARCHAR AS quarter, r_name, round(sum(l_extendedprice), 2) AS n "
    "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON "
    "c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey GROUP BY ALL",
)
def cube_weighted_revenue(spark, sf):
    from cubemix.sources.tables import star_join

    spec = C.CubeSpec((C.Dim("p_brand"), C.Dim("quarter", F.quarter("o_orderdate")), C.Dim("r_name")), F.sum("l_extendedprice"))
    cube = C.build_cube(star_join(spark, sf), spec)
    return cube.decoded().withColumn("n", F.round("n", 2))


def _features_sql(name: str) -> str:
    w = WORKLOADS[name]
    declared = dict(zip(w.dims, w.members or (None,) * len(w.dims)))
    cards = [str(len(declared[d])) if declared[d] else f"(SELECT count(DISTINCT {d}) FROM cells)" for d in w.dims]
    size = " * ".join(cards)
    return (
        f"SELECT '{name}' AS cube, {len(w.dims)}::BIGINT AS dims, ({size})::BIGINT AS cells, sum(n)::BIGINT AS records, "
        f"greatest({', '.join(cards)})::BIGINT AS max_card, count(*)::BIGINT AS nonzero, round(count(*) / ({size})::DOUBLE, 6) AS density FROM cells"
    )


_TABLE2 = ("docq", "cust5", "sales3", "conv")


_GOV_FEATURES = (
    "SELECT 'gov' AS cube, 4::BIGINT AS dims, count(*)::BIGINT AS cells, sum(n)::BIGINT AS records, 4::BIGINT AS max_card, "
    f"count(*) FILTER (n > 0)::BIGINT AS nonzero, round(count(*) FILTER (n > 0) / count(*)::DOUBLE, 6) AS density FROM {gov_values_sql()}"
)


@query("features_table2", " UNION ALL ".join([_GOV_FEATURES, *[f"(WITH {S.cells_cte(WORKLOADS[n].sql, WORKLOADS[n].dims)} {_features_sql(n)})" for n in _TABLE2]]))
def features_table2(spark, sf):
    rows = []
    for n in ("gov", *_TABLE2):
        f = C.features(gov(spark) if n == "gov" else WORKLOADS[n].cube(spark, sf))
        rows.append((n, f["dims"], f["cells"], int(f["records"]), f["max_card"], f["nonzero"], round(f["density"], 6)))
    return spark.createDataFrame(rows, "cube string, dims long, cells long, records long, max_card long, nonzero long, density double")


@query(
    "density_all",
    " UNION ALL ".join(
        f"(WITH {S.cells_cte(WORKLOADS[n].sql, WORKLOADS[n].dims)} SELECT cube, density FROM ({_features_sql(n)}))" for n in (*_TABLE2, "embsign", "season")
    ),
)
def density_all(spark, sf):
    rows = []
    for n in (*_TABLE2, "embsign", "season"):
        f = C.features(WORKLOADS[n].cube(spark, sf))
        rows.append((n, round(f["density"], 6)))
    return spark.createDataFrame(rows, "cube string, density double")


@query(
    "lattice_cust3",
    f"SELECT big::VARCHAR AS big, segment, region, count(*)::BIGINT AS n FROM ({WORKLOADS['cust5'].sql}) GROUP BY CUBE (big, segment, region)",
)
def lattice_cust3(spark, sf):
    cube = WORKLOADS["cust5"].cube(spark, sf, ("big", "segment", "region"))
    out = C.lattice(cube)
    for d, name in enumerate(cube.names):
        table = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias(name))
        out = out.join(F.broadcast(table), f"c{d}", "left")
    return out.select(*cube.names, F.round("n").cast("long").alias("n"))


@query(
    "marginals_conv",
    f"SELECT role, turn::VARCHAR AS turn, len::VARCHAR AS len, count(*)::BIGINT AS n FROM ({WORKLOADS['conv'].sql}) GROUP BY GROUPING SETS ((role), (turn), (len))",
)
def marginals_conv(spark, sf):
    cube = WORKLOADS["conv"].cube(spark, sf)
    out = C.marginals(cube, [[0], [1], [2]])
    for d, name in enumerate(cube.names):
        table = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias(name))
        out = out.join(F.broadcast(table), f"c{d}", "left")
    return out.select(*cube.names, F.round("n").cast("long").alias("n"))


# ---- exact queries ------------------------------------------------------------------------------------


@query("exact_slice", _cells_sql("cust5", ("big", "inc", "cnt", "region"), "WHERE segment = 'BUILDING'"))
def exact_slice(spark, sf):
    return _shown(C.exact_slice(WORKLOADS["cust5"].cube(spark, sf), "segment", "BUILDING"))


_DICE_REGIONS = "region IN (SELECT r_name FROM region ORDER BY r_name LIMIT 2 OFFSET 3)"


def dice_regions(cube):
    return cube.members("region")[3:5]


@query("exact_dice", _cells_sql("cust5", ("big", "inc", "segment"), f"WHERE cnt IN (3, 4, 5) AND {_DICE_REGIONS}"))
def exact_dice(spark, sf):
    cube = WORKLOADS["cust5"].cube(spark, sf)
    return _shown(C.exact_dice(cube, {"cnt": [3, 4, 5], "region": dice_regions(cube)}, ["big", "inc", "segment"]))


@query("dice_by_table", _cells_sql("cust5", None, "WHERE region IN (SELECT r_name FROM region WHERE r_regionkey IN (1, 3))"))
def dice_by_table(spark, sf):
    wanted = load(spark, sf, "region").where("r_regionkey IN (1, 3)").select(F.col("r_name").alias("member"))
    return _shown(C.dice_by_table(WORKLOADS["cust5"].cube(spark, sf), "region", wanted))


@query("exact_rollup1", _cells_sql("cust5", ("inc", "segment", "region")))
def exact_rollup1(spark, sf):
    return _shown(C.exact_rollup(WORKLOADS["cust5"].cube(spark, sf), ["inc", "segment", "region"]))


@query(
    "exact_rollup2",
    "SELECT big::VARCHAR AS big, CASE WHEN inc <= 2 THEN 'low' WHEN inc <= 4 THEN 'mid' ELSE 'high' END AS inc, cnt::VARCHAR AS cnt, "
    f"segment, region, count(*)::BIGINT AS n FROM ({WORKLOADS['cust5'].sql}) GROUP BY ALL",
)
def exact_rollup2(spark, sf):
    return _shown(C.exact_rollup_level(WORKLOADS["cust5"].cube(spark, sf), "inc", INC_LEVEL))


@query("rotate_conv", _cells_sql("conv", ("len", "role", "turn")))
def rotate_conv(spark, sf):
    return _shown(C.rotate(WORKLOADS["conv"].cube(spark, sf), ["len", "role", "turn"]))


@query("switch_conv", _cells_sql("conv"))
def switch_conv(spark, sf):
    cube = WORKLOADS["conv"].cube(spark, sf)
    return _shown(C.switch(cube, "role", list(reversed(range(cube.cards[0])))))


@query(
    "rollup_pname_noun",
    f"SELECT split_part(p_name, ' ', 2) AS p_name, quarter::VARCHAR AS quarter, region::VARCHAR AS region, count(*)::BIGINT AS n FROM ({WORKLOADS['sales3'].sql}) GROUP BY ALL",
)
def rollup_pname_noun(spark, sf):
    cube = WORKLOADS["sales3"].cube(spark, sf)
    return _shown(C.exact_rollup_level(cube, "p_name", C.Hierarchy.of({m: m.split(" ")[1] for m in cube.members("p_name")})))


@query(
    "grouping_sets_sales",
    f"SELECT p_name, quarter::VARCHAR AS quarter, region::VARCHAR AS region, count(*)::BIGINT AS n FROM ({WORKLOADS['sales3'].sql}) GROUP BY GROUPING SETS ((p_name, quarter), (region), ())",
)
def grouping_sets_sales(spark, sf):
    cube = WORKLOADS["sales3"].cube(spark, sf)
    out = C.marginals(cube, [[0, 1], [2], []])
    for d, name in enumerate(cube.names):
        table = cube.dictionaries[d].select(F.col("code").alias(f"c{d}"), F.col("member").cast("string").alias(name))
        out = out.join(F.broadcast(table), f"c{d}", "left")
    return out.select(*cube.names, F.round("n").cast("long").alias("n"))


@query(
    "dense_grid_conv",
    f"WITH f AS ({WORKLOADS['conv'].sql}) SELECT r.role, t.turn::VARCHAR AS turn, l.len::VARCHAR AS len, count(f.role)::BIGINT AS n "
    "FROM (SELECT DISTINCT role FROM f) r CROSS JOIN (SELECT DISTINCT turn FROM f) t CROSS JOIN (SELECT DISTINCT len FROM f) l "
    "LEFT JOIN f ON f.role = r.role AND f.turn = t.turn AND f.len = l.len GROUP BY ALL",
)
def dense_grid_conv(spark, sf):
    cube = WORKLOADS["conv"].cube(spark, sf)
    return _shown(cube, C.with_zeros(cube))


# ---- baseline models ----------------------------------------------------------------------------------

_CONV = WORKLOADS["conv"]
_CONV_CTE = f"{S.cells_cte(_CONV.sql, _CONV.dims)}, {S.independence_cte(_CONV.dims)}"
_NC = "(SELECT count(DISTINCT role) * count(DISTINCT turn) * count(DISTINCT len) FROM cells)"
_F = "(SELECT count(DISTINCT role) + count(DISTINCT turn) + count(DISTINCT len) - 3 FROM cells)"


@query(
    "independence_conv_expected",
    f"WITH {_CONV_CTE} SELECT role, turn::VARCHAR AS turn, len::VARCHAR AS len, n::BIGINT AS n, round(e, 6) AS e FROM fitted",
)
def independence_conv_expected(spark, sf):
    cube = _CONV.cube(spark, sf)
    e = baselines.independence(cube).expected(cube.cells, cube.total)
    return cube.decoded(e).select("role", F.col("turn").cast("string").alias("turn"), F.col("len").cast("string").alias("len"), F.round("n").cast("long").alias("n"), F.round("e", 6).alias("e"))


@query("independence_g2", f"WITH {_CONV_CTE} SELECT round(2 * sum(n * ln(n / e)), 5) AS g2 FROM fitted")
def independence_g2(spark, sf):
    cube = _CONV.cube(spark, sf)
    return spark.createDataFrame([(round(measures.deviance(baselines.independence(cube), cube), 5),)], "g2 double")


@query(
    "aic_bic_independence",
    f"WITH {_CONV_CTE}, s AS (SELECT 2 * sum(n * ln(n / e)) AS g2, {_F} AS f, {_NC} - {_F} - 1 AS df, {_NC} AS nc, any_value(t) AS t FROM fitted CROSS JOIN total) "
    "SELECT f::BIGINT AS f, df::BIGINT AS df, round(g2, 4) AS g2, round(g2 - 2 * df, 4) AS aic, round(g2 - df * ln(t), 4) AS bic, round(1 - f / nc::DOUBLE, 6) AS rc FROM s",
)
def aic_bic_independence(spark, sf):
    s = baselines.independence_scores(_CONV.cube(spark, sf))
    row = (s["f"], s["df"], round(s["g2"], 4), round(s["aic"], 4), round(s["bic"], 4), round(s["rc"], 6))
    return spark.createDataFrame([row], "f long, df long, g2 double, aic double, bic double, rc double")


@query(
    "mse_mae_independence",
    f"WITH {_CONV_CTE}, g AS (SELECT coalesce(c.n, 0) AS n, n_role * n_turn * n_len / (t * t) AS e FROM m_role CROSS JOIN m_turn CROSS JOIN m_len CROSS JOIN total "
    "LEFT JOIN cells c USING (role, turn, len)) SELECT round(avg((n - e) * (n - e)), 5) AS mse, round(avg(abs(n - e)), 5) AS mae, "
    "round(avg(e) FILTER (n = 0), 5) AS mean_empty, round(stddev_pop(e) FILTER (n = 0), 5) AS stdev_empty FROM g",
)
def mse_mae_independence(spark, sf):
    cube = _CONV.cube(spark, sf)
    e = measures.errors(baselines.independence(cube), cube)
    none = lambda x: None if x is None else round(x, 5)
    return spark.createDataFrame([(round(e["mse"], 5), round(e["mae"], 5), none(e["mean_empty"]), none(e["stdev_empty"]))], "mse double, mae double, mean_empty double, stdev_empty double")


@query(
    "query_error_independence",
    f"WITH {_CONV_CTE}, a AS (SELECT role, len, sum(n) AS n FROM cells GROUP BY 1, 2), g AS (SELECT coalesce(a.n, 0) AS n, n_role * n_len / t AS e FROM m_role "
    "CROSS JOIN m_len CROSS JOIN total LEFT JOIN a USING (role, len)) SELECT count(*)::BIGINT AS cells, round(avg(abs(n - e)), 5) AS m_e, "
    "round(stddev_pop(abs(n - e)), 5) AS d_e, (count(*) FILTER (n = 0))::BIGINT AS zero_cells, round(avg(e) FILTER (n = 0), 5) AS m_e0, "
    "round(stddev_pop(e) FILTER (n = 0), 5) AS d_e0 FROM g",
)
def query_error_independence(spark, sf):
    from cubemix.operators import olap as O

    cube = _CONV.cube(spark, sf)
    out = measures.query_error(O.compare(O.CubeQuery.of(["role", "len"]), cube, baselines.independence(cube), pruning=False))
    return out.select("cells", *[F.round(c, 5).alias(c) for c in ("m_e", "d_e")], "zero_cells", *[F.round(c, 5).alias(c) for c in ("m_e0", "d_e0")])


@query(
    "saturated_scores",
    f"WITH {S.cells_cte(_CONV.sql, _CONV.dims)} SELECT {_NC}::BIGINT AS f, 0::BIGINT AS df, 0.0::DOUBLE AS g2, 0.0::DOUBLE AS rc, count(*)::BIGINT AS nonzero FROM cells",
)
def saturated_scores(spark, sf):
    cube = _CONV.cube(spark, sf)
    s = baselines.SaturatedModel(cube).scores()
    return spark.createDataFrame([(s["f"], s["df"], s["g2"], s["rc"], cube.totals["nnz"])], "f long, df long, g2 double, rc double, nonzero long")


_DOCQ = WORKLOADS["docq"]


@query(
    "loglinear_decomposable_docq",
    f"WITH {S.cells_cte(_DOCQ.sql, _DOCQ.dims)}, a AS (SELECT lang, size, sum(n) AS a FROM cells GROUP BY 1, 2), b AS (SELECT lang, quality, toxic, sum(n) AS b FROM cells GROUP BY 1, 2, 3), "
    "c AS (SELECT lang, sum(n) AS c FROM cells GROUP BY 1) SELECT lang, size::VARCHAR AS size, quality::VARCHAR AS quality, toxic::VARCHAR AS toxic, n::BIGINT AS n, round(a * b / c, 6) AS e "
    "FROM cells JOIN a USING (lang, size) JOIN b USING (lang, quality, toxic) JOIN c USING (lang)",
)
def loglinear_decomposable_docq(spark, sf):
    cube = _DOCQ.cube(spark, sf)
    model = L.fit_loglinear(cube, "{lang*size, lang*quality*toxic}")
    out = cube.decoded(model.prob(cube.cells).withColumn("e", F.col("s") * cube.total))
    return out.select(*[F.col(d).cast("string").alias(d) for d in cube.names], F.round("n").cast("long").alias("n"), F.round("e", 6).alias("e"))


@query(
    "loglinear_g2",
    f"WITH {S.cells_cte(_DOCQ.sql, _DOCQ.dims)}, a AS (SELECT lang, size, sum(n) AS a FROM cells GROUP BY 1, 2), b AS (SELECT lang, quality, toxic, sum(n) AS b FROM cells GROUP BY 1, 2, 3), "
    "c AS (SELECT lang, sum(n) AS c FROM cells GROUP BY 1) SELECT round(2 * sum(n * ln(n / (a * b / c))), 4) AS g2, 24::BIGINT AS df, 23::BIGINT AS f "
    "FROM cells JOIN a USING (lang, size) JOIN b USING (lang, quality, toxic) JOIN c USING (lang)",
)
def loglinear_g2(spark, sf):
    model = L.fit_loglinear(_DOCQ.cube(spark, sf), "{lang*size, lang*quality*toxic}")
    return spark.createDataFrame([(round(model.g2, 4), model.df_resid(), model.f)], "g2 double, df long, f long")


@query(
    "gov_loglinear",
    f"WITH {S.cells_cte(_DOCQ.sql, _DOCQ.dims)}, a AS (SELECT lang, size, toxic, sum(n) AS a FROM cells GROUP BY 1, 2, 3), b AS (SELECT lang, quality, sum(n) AS b FROM cells GROUP BY 1, 2), "
    "c AS (SELECT lang, sum(n) AS c FROM cells GROUP BY 1) SELECT round(2 * sum(n * ln(n / (a * b / c))), 4) AS g2, 20::BIGINT AS df, 27::BIGINT AS f "
    "FROM cells JOIN a USING (lang, size, toxic) JOIN b USING (lang, quality) JOIN c USING (lang)",
)
def gov_loglinear(spark, sf):
    model = L.fit_loglinear(_DOCQ.cube(spark, sf), "{lang*size*toxic, lang*quality}")
    return spark.createDataFrame([(round(model.g2, 4), model.df_resid(), model.f)], "g2 double, df long, f long")


def _ipf_sql(sweeps: int) -> str:
    pairs = (("role", "turn"), ("role", "len"), ("turn", "len"))
    parts = [S.cells_cte(_CONV.sql, _CONV.dims)]
    parts.append(
        "e0 AS (SELECT role, turn, len, (SELECT sum(n) FROM cells) / " + _NC + " AS e FROM (SELECT DISTINCT role FROM cells) "
        "CROSS JOIN (SELECT DISTINCT turn FROM cells) CROSS JOIN (SELECT DISTINCT len FROM cells) WHERE "
        + " AND ".join(f"({a}, {b}) IN (SELECT ({a}, {b}) FROM cells)" for a, b in pairs) + ")"
    )
    at = 0
    for _ in range(sweeps):
        for a, b in pairs:
            parts.append(
                f"e{at + 1} AS (SELECT role, turn, len, CASE WHEN g > 0 THEN e * coalesce(t, 0) / g ELSE 0 END AS e FROM (SELECT *, sum(e) OVER (PARTITION BY {a}, {b}) AS g "
                f"FROM e{at}) LEFT JOIN (SELECT {a}, {b}, sum(n) AS t FROM cells GROUP BY 1, 2) USING ({a}, {b}))"
            )
            at += 1
    return (
        f"WITH {', '.join(parts)} SELECT role, turn::VARCHAR AS turn, len::VARCHAR AS len, round(e, 5) AS e FROM e{at} WHERE e > 0.00001"
    )


@query("ipf_3sweeps_conv", _ipf_sql(3))
def ipf_3sweeps_conv(spark, sf):
    cube = _CONV.cube(spark, sf)
    e = L.ipf_frames(cube, [frozenset({0, 1}), frozenset({0, 2}), frozenset({1, 2})], 3)
    shown = cube.decoded(e).where("e > 0.00001")
    return shown.select("role", F.col("turn").cast("string").alias("turn"), F.col("len").cast("string").alias("len"), F.round("e", 5).alias("e"))


@query(
    "loglinear_effects_gov_main",
    f"WITH {S.cells_cte(_DOCQ.sql, _DOCQ.dims)}, e AS (SELECT lang, ln(sum(n)) AS l FROM cells GROUP BY 1) SELECT lang AS member, round(l - avg(l) OVER (), 6) AS lambda FROM e",
)
def loglinear_effects_gov_main(spark, sf):
    cube = _DOCQ.cube(spark, sf)
    model = L.fit_loglinear(cube, "{lang, size, quality, toxic}")
    lam = L.effects(model.dense())[(0,)].reshape(-1)
    return spark.createDataFrame([(m, round(float(v), 6)) for m, v in zip(cube.members("lang"), lam)], "member string, lambda double")


@query("gov_independence", f"WITH {S.cells_cte(_DOCQ.sql, _DOCQ.dims)}, {S.independence_cte(_DOCQ.dims)} SELECT round(2 * sum(n * ln(n / e)), 5) AS g2, 40::BIGINT AS df FROM fitted")
def gov_independence(spark, sf):
    s = baselines.independence_scores(_DOCQ.cube(spark, sf))
    return spark.createDataFrame([(round(s["g2"], 5), s["df"])], "g2 double, df long")


@query("backward_gov")
def backward_gov(spark, sf):
    _, path = L.backward_eliminate(_DOCQ.cube(spark, sf))
    return _path(spark, path)


@query("backward_strict_gov")
def backward_strict_gov(spark, sf):
    return _path(spark, L.backward_eliminate(_DOCQ.cube(spark, sf), order="strict")[1])


@query("backward_aic_conv")
def backward_aic_conv(spark, sf):
    return _path(spark, L.backward_eliminate(_CONV.cube(spark, sf), criterion="aic")[1])


@query("forward_conv")
def forward_conv(spark, sf):
    return _path(spark, L.forward_select(_CONV.cube(spark, sf))[1])


def _path(spark, path):
    rows = [(r["step"], r["term"], r["model"], r["g2"], r["df"], r["d_g2"], r["d_df"], r["p"]) for r in path]
    return spark.createDataFrame(rows, "step int, term string, model string, g2 double, df int, d_g2 double, d_df int, p double")


@query("newton_vs_ipf")
def newton_vs_ipf(spark, sf):
    n, gens = _DOCQ.cube(spark, sf).dense(), [frozenset({0, 1}), frozenset({0, 3}), frozenset({1, 3}), frozenset({0, 2})]
    e, sweeps = L.fit_ipf(n, gens)
    _, e2, turns = L.fit_newton(n, gens)
    return spark.createDataFrame([(sweeps, turns, float(abs(e - e2).max()))], "sweeps int, iterations int, max_diff double")


@query("related_models_conv")
def related_models_conv(spark, sf):
    """Deviance or error of the sampling, wavelet and maximum-entropy approximators on one cube."""
    cube = _CONV.cube(spark, sf)
    sample = baselines.sample_model(cube, 0.5)
    strata = baselines.sample_model(cube, 0.5, strata=0)
    haar = baselines.HaarModel(cube, 40)
    maxent = baselines.maxent_model(cube, [[0, 1], [2]])
    n = cube.dense()
    rows = []
    for name, model in (("sample", sample), ("stratified", strata)):
        row = model.prob(cube.cells).agg(F.sum(F.abs(F.col("n") - F.col("s") * cube.total)).alias("x")).first()
        rows.append((name, float(row.x) / cube.n_cells))
    rows.append(("haar40", float(abs(n - haar.dense() * cube.total).mean())))
    rows.append(("maxent", float(abs(n - maxent.dense()).mean())))
    return spark.createDataFrame(rows, "model string, mae double")
