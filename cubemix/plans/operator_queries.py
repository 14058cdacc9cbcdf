"""One query per supporting operator."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from cubemix.functions import udfs
from cubemix.operators import baselines, measures, relational
from cubemix.operators import cube as C
from cubemix.plans.cube_queries import ORACLES, QUERIES, query
from cubemix.plans.workloads import WORKLOADS
from cubemix.sources import datasource
from cubemix.sources.tables import load, star_join
from cubemix.streaming import windows

__all__ = ["ORACLES", "QUERIES"]


@query("op_semi_join", "SELECT c_custkey, c_mktsegment FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 450000)")
def op_semi_join(spark, sf):
    big = load(spark, sf, "orders").where("o_totalprice > 450000")
    c = load(spark, sf, "customer")
    return c.join(big, c.c_custkey == big.o_custkey, "left_semi").select("c_custkey", "c_mktsegment")


@query("op_anti_join", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def op_anti_join(spark, sf):
    c, o = load(spark, sf, "customer"), load(spark, sf, "orders").where("o_orderpriority = '1-URGENT'")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@query("op_outer_join", "SELECT c_custkey, count(o_orderkey)::BIGINT AS k FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def op_outer_join(spark, sf):
    c, o = load(spark, sf, "customer"), load(spark, sf, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("k"))


@query(
    "op_full_outer_align",
    "WITH a AS (SELECT o_orderpriority AS p, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1), b AS (SELECT o_orderpriority AS p, count(*) AS n FROM orders "
    "WHERE o_totalprice > 400000 GROUP BY 1) SELECT p, coalesce(a.n, 0)::BIGINT AS a, coalesce(b.n, 0)::BIGINT AS b FROM a FULL JOIN b USING (p)",
)
def op_full_outer_align(spark, sf):
    o = load(spark, sf, "orders").withColumnRenamed("o_orderpriority", "p")
    a = o.where("o_orderstatus = 'F'").groupBy("p").agg(F.count(F.lit(1)).alias("a"))
    b = o.where("o_totalprice > 400000").groupBy("p").agg(F.count(F.lit(1)).alias("b"))
    return a.join(b, "p", "full").fillna(0)


@query("op_star_join", "SELECT r_name, p_brand, count(*)::BIGINT AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2")
def op_star_join(spark, sf):
    return star_join(spark, sf).groupBy("r_name", "p_brand").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("op_merge_join", "SELECT o_orderpriority, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def op_merge_join(spark, sf):
    li, o = load(spark, sf, "lineitem"), load(spark, sf, "orders")
    return li.join(o.hint("merge"), li.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.round(F.sum("l_quantity"), 2).alias("q"))


_BANDS = [(-1e9, 0.0, "debt"), (0.0, 3000.0, "low"), (3000.0, 7000.0, "mid"), (7000.0, 1e9, "high")]


@query(
    "op_range_band_join",
    "SELECT label, count(*)::BIGINT AS n FROM customer JOIN (VALUES " + ", ".join(f"({a}::DOUBLE, {b}::DOUBLE, '{c}')" for a, b, c in _BANDS) + ") AS t(low, high, label) ON c_acctbal >= low AND c_acctbal < high GROUP BY 1",
)
def op_range_band_join(spark, sf):
    bands = spark.createDataFrame(_BANDS, "low double, high double, label string")
    return relational.band_join(load(spark, sf, "customer"), "c_acctbal", bands).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query(
    "op_asof",
    "SELECT e.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN "
    "(SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) v ON e.user_id = v.user_id AND e.ts >= v.ts",
)
def op_asof(spark, sf):
    e = load(spark, sf, "events")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id"))
    buys = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    out = relational.asof_join(buys, views, by=["user_id"], left_time="ts", right_time="ts", columns=["view_id"])
    return out.select("event_id", "view_id")


@query(
    "op_interval_join",
    "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type = 'view' "
    "AND abs(epoch(date_trunc('second', a.ts)) - epoch(date_trunc('second', b.ts))) <= 3600",
)
def op_interval_join(spark, sf):
    e = load(spark, sf, "events")
    a = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"))
    b = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"))
    return relational.interval_join(a, b, by="user_id", left_time="a_ts", right_time="b_ts", seconds=3600).select("a_id", "b_id")


@query(
    "op_aggregates",
    "SELECT event_type, count(*)::BIGINT AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, round(stddev_pop(value), 6) AS sd, "
    "count(DISTINCT user_id)::BIGINT AS users, arg_max(event_id, value)::BIGINT AS top FROM events GROUP BY 1",
)
def op_aggregates(spark, sf):
    return load(spark, sf, "events").groupBy("event_type").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"),
        F.round(F.stddev_pop("value"), 6).alias("sd"), F.count_distinct("user_id").alias("users"), F.max_by("event_id", "value").alias("top"),
    )


@query("op_grouping_id", "SELECT o_orderstatus, o_orderpriority, grouping_id(o_orderstatus, o_orderpriority)::BIGINT AS g, count(*)::BIGINT AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def op_grouping_id(spark, sf):
    return load(spark, sf, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.grouping_id().cast("long").alias("g"), F.count(F.lit(1)).alias("n"))


@query(
    "op_window_rank",
    "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(8) OVER w AS tile "
    "FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)",
)
def op_window_rank(spark, sf):
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return load(spark, sf, "customer").select(
        "c_custkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"),
        F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(8).over(w).cast("long").alias("tile"),
    )


@query(
    "op_window_frames",
    "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first_value(o_totalprice) OVER w AS first, nth_value(o_totalprice, 2) OVER w AS second, "
    "round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS moving, "
    "round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 6) AS share FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
)
def op_window_frames(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    p = F.col("o_totalprice")
    return load(spark, sf, "orders").select(
        "o_orderkey", F.lag(p).over(w).alias("before"), F.lead(p).over(w).alias("after"), F.first(p).over(w).alias("first"), F.nth_value(p, 2).over(w).alias("second"),
        F.round(F.sum(p).over(w.rowsBetween(-2, 0)), 2).alias("moving"), F.round(p / F.sum(p).over(Window.partitionBy("o_custkey")), 6).alias("share"),
    )


@query(
    "op_gaps_islands",
    "SELECT role, min(turn)::BIGINT AS first, max(turn)::BIGINT AS last, count(*)::BIGINT AS length FROM (SELECT role, turn, turn - row_number() OVER (PARTITION BY role ORDER BY turn) AS g "
    "FROM (SELECT DISTINCT role, turn FROM conversations)) GROUP BY role, g",
)
def op_gaps_islands(spark, sf):
    return relational.islands(load(spark, sf, "conversations").select("role", "turn").distinct(), by=["role"], code="turn")


@query("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def op_topk(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query(
    "op_topk_per_group",
    "SELECT o_orderpriority, o_orderkey, rank::INTEGER AS rank FROM (SELECT o_orderpriority, o_orderkey, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 5",
)
def op_topk_per_group(spark, sf):
    out = relational.top_per_group(load(spark, sf, "orders"), by=["o_orderpriority"], order=[F.desc("o_totalprice"), F.col("o_orderkey")], k=5)
    return out.select("o_orderpriority", "o_orderkey", "rank")


@query(
    "op_set_ops",
    "SELECT 'union' AS op, count(*)::BIGINT AS n FROM (SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier) UNION ALL "
    "SELECT 'intersect', count(*) FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL "
    "SELECT 'except', count(*) FROM (SELECT c_nationkey FROM customer EXCEPT SELECT s_nationkey FROM supplier) UNION ALL "
    "SELECT 'intersect_all', count(*) FROM (SELECT c_nationkey FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier) UNION ALL "
    "SELECT 'except_all', count(*) FROM (SELECT c_nationkey FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier)",
)
def op_set_ops(spark, sf):
    a = load(spark, sf, "customer").select(F.col("c_nationkey").alias("k"))
    b = load(spark, sf, "supplier").select(F.col("s_nationkey").alias("k"))
    made = {"union": a.unionByName(b).distinct(), "intersect": a.intersect(b), "except": a.subtract(b), "intersect_all": a.intersectAll(b), "except_all": a.exceptAll(b)}
    out = None
    for name, df in made.items():
        row = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("op"), "n")
        out = row if out is None else out.unionByName(row)
    return out


@query(
    "op_pivot",
    "SELECT role, count(*) FILTER (len = 0)::BIGINT AS len_0, count(*) FILTER (len = 1)::BIGINT AS len_1, count(*) FILTER (len = 2)::BIGINT AS len_2 FROM (" + WORKLOADS["conv"].sql + ") GROUP BY 1",
)
def op_pivot(spark, sf):
    out = WORKLOADS["conv"].facts(spark, sf).groupBy("role").pivot("len", [0, 1, 2]).count().fillna(0)
    return out.select("role", *[F.col(str(k)).cast("long").alias(f"len_{k}") for k in (0, 1, 2)])


@query("op_unpivot", "SELECT c_custkey, 'c_nationkey' AS name, c_nationkey::DOUBLE AS value FROM customer UNION ALL SELECT c_custkey, 'c_acctbal', c_acctbal FROM customer")
def op_unpivot(spark, sf):
    c = load(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").cast("double"), "c_acctbal")
    return c.unpivot("c_custkey", ["c_nationkey", "c_acctbal"], "name", "value")


@query("op_json_props", "SELECT event_type, (props->>'$.k')::BIGINT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
def op_json_props(spark, sf):
    e = load(spark, sf, "events")
    return e.groupBy("event_type", F.from_json("props", "k long")["k"].alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("op_strings", "SELECT lower(split_part(p_name, ' ', 2)) AS noun, md5(p_brand) AS h, (max(length(p_type)))::BIGINT AS longest FROM part GROUP BY 1, 2")
def op_strings(spark, sf):
    p = load(spark, sf, "part")
    return p.groupBy(F.lower(F.substring_index("p_name", " ", -1)).alias("noun"), F.md5("p_brand").alias("h")).agg(F.max(F.length("p_type")).cast("long").alias("longest"))


@query("op_dates", "SELECT year(o_orderdate)::BIGINT AS y, quarter(o_orderdate)::BIGINT AS q, count(*)::BIGINT AS n, count(DISTINCT date_trunc('month', o_orderdate))::BIGINT AS months FROM orders GROUP BY 1, 2")
def op_dates(spark, sf):
    o = load(spark, sf, "orders")
    return o.groupBy(F.year("o_orderdate").cast("long").alias("y"), F.quarter("o_orderdate").cast("long").alias("q")).agg(
        F.count(F.lit(1)).alias("n"), F.count_distinct(F.date_trunc("month", "o_orderdate")).alias("months")
    )


@query("op_arrays", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS norm, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS positive FROM embeddings")
def op_arrays(spark, sf):
    e = load(spark, sf, "embeddings")
    norm = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return e.select("vec_id", F.round(norm, 5).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query(
    "op_tumbling_window",
    "SELECT epoch(time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01'))::BIGINT AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2",
)
def op_tumbling_window(spark, sf):
    out = windows.windowed_cells(_utc(load(spark, sf, "events")), ["event_type"], size="1 day")
    return out.select(F.unix_timestamp("start").alias("start"), "event_type", "n")


def _utc(events):
    """Times without a zone read as UTC, whatever the session's zone: epoch seconds stay the same."""
    return events.withColumn("ts", F.timestamp_seconds(F.timestamp_diff("SECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), F.col("ts").cast("timestamp_ntz"))))


@query(
    "op_session_window",
    "SELECT user_id, epoch(min(ts))::BIGINT AS start, count(*)::BIGINT AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM "
    "(SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '6 hours' THEN 0 ELSE 1 END AS fresh FROM (SELECT user_id, date_trunc('second', ts) AS ts FROM events))) GROUP BY user_id, s",
)
def op_session_window(spark, sf):
    out = windows.sessions(_utc(load(spark, sf, "events")), ["user_id"], gap="6 hours")
    return out.select("user_id", F.unix_timestamp("start").alias("start"), "n")


@query("op_distinct_users", "SELECT event_type, hour(ts)::BIGINT AS hour, count(DISTINCT user_id)::BIGINT AS users FROM events GROUP BY 1, 2")
def op_distinct_users(spark, sf):
    return load(spark, sf, "events").groupBy("event_type", F.hour("ts").cast("long").alias("hour")).agg(F.count_distinct("user_id").alias("users"))


@query("op_having", "SELECT o_custkey, count(*)::BIGINT AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def op_having(spark, sf):
    return load(spark, sf, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).where("n > 12")


@query("op_approx_sketches")
def op_approx_sketches(spark, sf):
    e = load(spark, sf, "events")
    return e.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", [0.25, 0.5, 0.75]).alias("quartiles"))


@query("op_unseen_members", "SELECT DISTINCT user_id FROM events WHERE ts >= TIMESTAMP '2024-01-20' AND user_id NOT IN (SELECT user_id FROM events WHERE ts < TIMESTAMP '2024-01-05')")
def op_unseen_members(spark, sf):
    e = load(spark, sf, "events").withColumn("t", F.col("ts").cast("timestamp_ntz"))
    old = e.where("t < timestamp_ntz'2024-01-05'").select("user_id").distinct()
    return e.where("t >= timestamp_ntz'2024-01-20'").select("user_id").distinct().join(old, "user_id", "left_anti")


@query("udf_g2_matches")
def udf_g2_matches(spark, sf):
    """The grouped-aggregate and Arrow forms beside their built-in twins."""
    cube = WORKLOADS["conv"].cube(spark, sf)
    model = baselines.independence(cube)
    e = model.expected(cube.cells, cube.total)
    prob = udfs.cell_prob(model)
    row = e.withColumn("arrow", prob(*cube.codes)).agg(F.max(F.abs(F.col("arrow") - F.col("s"))).alias("gap")).first()
    value = e.groupBy().agg(udfs.g2("n", "e").alias("g2")).first().g2
    return spark.createDataFrame([(float(value), float(measures.deviance(model, cube)), float(row.gap))], "udaf double, builtin double, arrow_gap double")


@query("udtf_active_members")
def udtf_active_members(spark, sf):
    cube = WORKLOADS["conv"].cube(spark, sf)
    text = datasource.to_json(baselines.independence(cube))
    return udfs.ActiveMembers(F.lit(text), F.lit(0.05))


@query("source_cubemodel")
def source_cubemodel(spark, sf):
    datasource.register(spark)
    cube = WORKLOADS["conv"].cube(spark, sf)
    return spark.read.format("cubemodel").option("json", datasource.to_json(baselines.independence(cube))).load()


@query("cube_from_declared_members", "SELECT status, priority, n::BIGINT AS n FROM (SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders WHERE o_orderstatus IN ('F', 'O', 'P') GROUP BY 1, 2)")
def cube_from_declared_members(spark, sf):
    spec = C.CubeSpec((C.Dim("status", "o_orderstatus", ("F", "O", "P", "X")), C.Dim("priority", "o_orderpriority")))
    cube = C.build_cube(load(spark, sf, "orders"), spec)
    return cube.decoded().select("status", "priority", F.round("n").cast("long").alias("n"))
