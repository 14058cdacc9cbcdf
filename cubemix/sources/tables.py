"""The given tables and their star join."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder, columns as they are stored."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def star_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order, customer, nation, region and part: the two long tables meet by a shuffle
    join on the order key, dimension tables by whatever join their sizes call for."""
    t = {n: load(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part")}
    return (
        t["lineitem"]
        .join(t["orders"], t["lineitem"].l_orderkey == t["orders"].o_orderkey)
        .join(t["customer"], t["orders"].o_custkey == t["customer"].c_custkey)
        .join(t["nation"], t["customer"].c_nationkey == t["nation"].n_nationkey)
        .join(t["region"], t["nation"].n_regionkey == t["region"].r_regionkey)
        .join(t["part"], t["lineitem"].l_partkey == t["part"].p_partkey)
    )
