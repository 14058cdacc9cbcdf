"""The experiment cubes over the given tables, each as facts in Spark and as facts in SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubemix.functions.columns import band, equal_bands
from cubemix.operators.cube import Cube, CubeSpec, Dim, Hierarchy, build_cube, literal_cube
from cubemix.sources.tables import load, star_join


@dataclass(frozen=True)
class Workload:
    name: str
    dims: tuple[str, ...]
    facts: Callable[[SparkSession, str], DataFrame]
    sql: str  # the same rows: one column per dimension
    members: tuple[tuple | None, ...] = ()

    def cube(self, spark: SparkSession, sf_dir: str, dims: tuple[str, ...] | None = None) -> Cube:
        declared = dict(zip(self.dims, self.members or (None,) * len(self.dims)))
        names = dims or self.dims
        return build_cube(self.facts(spark, sf_dir), CubeSpec(tuple(Dim(d, members=declared[d]) for d in names)))


def _docq(spark, sf):
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    return docs.select("doc_id", "lang", band("n_chars", [499, 1999]).alias("size")).join(labels, "doc_id")


def _cust5(spark, sf):
    customer, orders = load(spark, sf, "customer"), load(spark, sf, "orders")
    nation, region = load(spark, sf, "nation"), load(spark, sf, "region")
    per = orders.groupBy("o_custkey").agg(F.max("o_totalprice").alias("top"), F.count(F.lit(1)).alias("k"))
    return (
        customer.join(per, customer.c_custkey == per.o_custkey, "left")
        .join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
        .join(region, F.col("n_regionkey") == F.col("r_regionkey"))
        .select(
            (F.coalesce("top", F.lit(0.0)) > 450000).cast("int").alias("big"),
            equal_bands("c_acctbal", -1000, 1375, 8).alias("inc"),
            band(F.coalesce("k", F.lit(0)), [5, 7, 9, 11, 13]).alias("cnt"),
            F.col("c_mktsegment").alias("segment"),
            F.col("r_name").alias("region"),
        )
    )


def _sales3(spark, sf):
    part = load(spark, sf, "part")
    first = part.select("p_name").distinct().orderBy("p_name").limit(44)
    star = star_join(spark, sf).where("n_regionkey BETWEEN 0 AND 2 AND year(o_orderdate) = 1997")
    return star.join(F.broadcast(first), "p_name", "left_semi").select(
        "p_name", F.quarter("o_orderdate").alias("quarter"), F.col("n_regionkey").alias("region")
    )


def _conv(spark, sf):
    return load(spark, sf, "conversations").select(
        "role", F.col("turn").cast("int").alias("turn"),
        F.least(F.lit(5), F.floor(F.length("text") / 100)).cast("int").alias("len"),
    )


def tokens(spark, sf):
    words = load(spark, sf, "documents").select("doc_id", "lang", "source", F.explode(F.split(F.lower("text"), " ")).alias("token"))
    return words.where("token != ''")


def _text(k: int | None):
    """Facts over the k commonest tokens, or over all."""

    def facts(spark, sf):
        words = tokens(spark, sf)
        if k is None:
            return words.select(F.col("doc_id").cast("string").alias("doc_id"), "lang", "source", "token")
        top = words.groupBy("token").count().orderBy(F.desc("count"), "token").limit(k).select("token")
        return words.join(F.broadcast(top), "token", "left_semi").select("lang", "source", "token")

    return facts


def _events(spark, sf):
    return load(spark, sf, "events").select(
        "event_type", F.hour("ts").alias("hour"), F.col("user_id"), 
        F.when(F.col("value") < 10, 0).when(F.col("value") < 30, 1).when(F.col("value") < 70, 2).otherwise(3).alias("value_band"),
   
    )


def _embsign(spark, sf):
    e = load(spark, sf, "embeddings")
    return e.select(F.col("label"), *[(F.col("embedding")[i] > 0).cast("int").alias(f"s{i + 1}") for i in range(5)])


def _season(spark, sf):
    li, o = load(spark, sf, "lineitem"), load(spark, sf, "orders")
    return li.join(o, li.l_orderkey == o.o_orderkey).select(
        F.month("o_orderdate").alias("order_month"), F.month("l_shipdate").alias("ship_month"), F.col("l_returnflag").alias("flag")
    )


def _flags(spark, sf):
    li, o = load(spark, sf, "lineitem"), load(spark, sf, "orders")
    return li.join(o, li.l_orderkey == o.o_orderkey).select(
        F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("line"), F.col("o_orderpriority").alias("priority"),
        F.col("o_orderstatus").alias("status"), band("l_quantity", [10, 20, 30, 40]).alias("quantity"),
        band("l_discount", [0.025, 0.055, 0.085]).alias("discount"), band("l_tax", [0.025, 0.055]).alias("tax"),
    )


#: Fixed constants of the planted cube: eight hex digits of an MD5 as a uniform number per key and stream.
def _planted(spark, sf):
    u = {
        s: F.conv(F.substring(F.md5(F.concat_ws(":", "o_orderkey", F.lit(s))), 1, 8), 16, 10).cast("double") / F.lit(2.0**32)
        for s in range(1, 8)
    }
    o = load(spark, sf, "orders").select("o_orderkey", *[u[s].alias(f"u{s}") for s in u])
    z = F.when(F.col("u1") < 0.5, 0).when(F.col("u1") < 0.8, 1).otherwise(2)
    o = o.withColumn("z", z)
    return o.select(
        F.when(F.col("u2") < 0.95, 2 * F.col("z") + (F.col("u3") < 0.5).cast("int")).otherwise(F.floor(6 * F.col("u3"))).cast("int").alias("a"),
        F.when(F.col("u4") < 0.95, 3 * F.col("z") + F.floor(3 * F.col("u5"))).otherwise(F.floor(9 * F.col("u5"))).cast("int").alias("b"),
        F.when(F.col("u6") < 0.95, F.col("z")).otherwise(F.floor(3 * F.col("u7"))).cast("int").alias("e"),
        "z",
    )


_TOKENS = "SELECT doc_id, lang, source, unnest(string_split(lower(text), ' ')) AS token FROM documents"
STAR_SQL = (
    "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey "
    "JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey"
)

WORKLOADS = {
    w.name: w
    for w in (
        Workload(
            "docq", ("lang", "size", "quality", "toxic"), _docq,
            "SELECT lang, CASE WHEN n_chars < 500 THEN 0 WHEN n_chars < 2000 THEN 1 ELSE 2 END AS size, quality, toxic "
            "FROM documents JOIN labels USING (doc_id)",
            (("de", "en", "es", "fr"), (0, 1, 2), (0, 1), (0, 1)),
        ),
        Workload(
            "cust5", ("big", "inc", "cnt", "segment", "region"), _cust5,
            "SELECT CASE WHEN coalesce(top, 0) > 450000 THEN 1 ELSE 0 END AS big, "
            "greatest(0, least(7, floor((c_acctbal + 1000) / 1375)))::INTEGER AS inc, "
            "CASE WHEN coalesce(k, 0) <= 5 THEN 0 WHEN k <= 7 THEN 1 WHEN k <= 9 THEN 2 WHEN k <= 11 THEN 3 "
            "WHEN k <= 13 THEN 4 ELSE 5 END AS cnt, c_mktsegment AS segment, r_name AS region "
            "FROM customer LEFT JOIN (SELECT o_custkey, max(o_totalprice) AS top, count(*) AS k FROM orders GROUP BY 1) "
            "ON c_custkey = o_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
            ((0, 1), tuple(range(8)), tuple(range(6)), None, None),
        ),
        Workload(
            "sales3", ("p_name", "quarter", "region"), _sales3,
            "SELECT p_name, quarter(o_orderdate) AS quarter, n_regionkey AS region FROM " + STAR_SQL +
            " WHERE n_regionkey BETWEEN 0 AND 2 AND year(o_orderdate) = 1997 "
            "AND p_name IN (SELECT DISTINCT p_name FROM part ORDER BY 1 LIMIT 44)",
            (None, (1, 2, 3, 4), (0, 1, 2)),
        ),
        Workload(
            "conv", ("role", "turn", "len"), _conv,
            "SELECT role, turn, least(5, length(text) // 100) AS len FROM conversations",
        ),
        Workload(
            "text", ("lang", "source", "token"), _text(100),
            f"SELECT lang, source, token FROM ({_TOKENS}) WHERE token IN (SELECT token FROM ({_TOKENS}) WHERE token <> '' "
            "GROUP BY 1 ORDER BY count(*) DESC, token LIMIT 100)",
        ),
        Workload(
            "text2", ("lang", "token"), _text(100),
            f"SELECT lang, token FROM ({_TOKENS}) WHERE token IN (SELECT token FROM ({_TOKENS}) WHERE token <> '' "
            "GROUP BY 1 ORDER BY count(*) DESC, token LIMIT 100)",
        ),
        Workload(
            "text300", ("lang", "source", "token"), _text(300),
            f"SELECT lang, source, token FROM ({_TOKENS}) WHERE token IN (SELECT token FROM ({_TOKENS}) WHERE token <> '' "
            "GROUP BY 1 ORDER BY count(*) DESC, token LIMIT 300)",
        ),
        Workload("text_all", ("lang", "source", "token"), _text(None), f"SELECT lang, source, token FROM ({_TOKENS}) WHERE token <> ''"),
        Workload("doc_token", ("doc_id", "token"), _text(None), f"SELECT doc_id::VARCHAR AS doc_id, token FROM ({_TOKENS}) WHERE token <> ''"),
        Workload(
            "events", ("event_type", "hour", "value_band"), _events,
            "SELECT event_type, hour(ts) AS hour, CASE WHEN value < 10 THEN 0 WHEN value < 30 THEN 1 "
            "WHEN value < 70 THEN 2 ELSE 3 END AS value_band FROM events",
        ),
        Workload(
            "events4", ("event_type", "hour", "user_id", "value_band"), _events,
            "SELECT event_type, hour(ts) AS hour, user_id, CASE WHEN value < 10 THEN 0 WHEN value < 30 THEN 1 "
            "WHEN value < 70 THEN 2 ELSE 3 END AS value_band FROM events",
        ),
        Workload(
            "embsign", ("label", "s1", "s2", "s3", "s4", "s5"), _embsign,
            "SELECT label, " + ", ".join(f"(embedding[{i}] > 0)::INTEGER AS s{i}" for i in range(1, 6)) + " FROM embeddings",
        ),
        Workload(
            "season", ("order_month", "ship_month", "flag"), _season,
            "SELECT month(o_orderdate) AS order_month, month(l_shipdate) AS ship_month, l_returnflag AS flag "
            "FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
        ),
        Workload(
            "flags", ("flag", "line", "priority", "status", "quantity", "discount", "tax"), _flags,
            "SELECT l_returnflag AS flag, l_linestatus AS line, o_orderpriority AS priority, o_orderstatus AS status, "
            "CASE WHEN l_quantity <= 10 THEN 0 WHEN l_quantity <= 20 THEN 1 WHEN l_quantity <= 30 THEN 2 "
            "WHEN l_quantity <= 40 THEN 3 ELSE 4 END AS quantity, CASE WHEN l_discount <= 0.025 THEN 0 WHEN l_discount <= 0.055 THEN 1 "
            "WHEN l_discount <= 0.085 THEN 2 ELSE 3 END AS discount, CASE WHEN l_tax <= 0.025 THEN 0 WHEN l_tax <= 0.055 THEN 1 ELSE 2 END AS tax FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
        ),
        Workload(
            "planted", ("a", "b", "e"), _planted,
            "SELECT CASE WHEN u2 < 0.95 THEN 2 * z + (u3 < 0.5)::INTEGER ELSE floor(6 * u3)::INTEGER END AS a, "
            "CASE WHEN u4 < 0.95 THEN 3 * z + floor(3 * u5)::INTEGER ELSE floor(9 * u5)::INTEGER END AS b, "
            "CASE WHEN u6 < 0.95 THEN z ELSE floor(3 * u7)::INTEGER END AS e FROM (SELECT *, "
            "CASE WHEN u1 < 0.5 THEN 0 WHEN u1 < 0.8 THEN 1 ELSE 2 END AS z FROM (SELECT " +
            ", ".join(f"('0x' || substr(md5(o_orderkey || ':{s}'), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS u{s}" for s in range(1, 8)) +
            " FROM orders))",
        ),
    )
}

# The 48 counts of the worked cube, (duality, ussx) = NN, NY, YN, YY within size within qi.
GOV_COUNTS = """
0 0 4 0   7 4 6 7      11 4 4 5    0 0 0 0
7 1 3 0   21 12 12 10  13 4 4 8    3 3 2 2
0 2 0 0   12 0 4 1     11 14 2 2   1 7 0 1
"""
GOV_NAMES = ("qi", "size", "duality", "ussx")
GOV_MEMBERS = (("Low", "Med", "High"), ("1", "2", "3", "4"), ("No", "Yes"), ("No", "Yes"))


def gov_array() -> np.ndarray:
    return np.array(GOV_COUNTS.split(), dtype=float).reshape(3, 4, 2, 2)


def gov(spark: SparkSession) -> Cube:
    return literal_cube(spark, GOV_NAMES, GOV_MEMBERS, gov_array())


def gov_values_sql() -> str:
    n = gov_array()
    rows = [
        "(" + ", ".join(f"'{GOV_MEMBERS[d][c]}'" for d, c in enumerate(at)) + f", {int(n[at])})" for at in np.ndindex(n.shape)
    ]
    return f"(VALUES {', '.join(rows)}) AS v(qi, size, duality, ussx, n)"


INC_LEVEL = Hierarchy.of({i: "low" if i <= 2 else "mid" if i <= 4 else "high" for i in range(8)})
