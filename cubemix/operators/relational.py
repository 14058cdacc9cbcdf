"""Relational operators around cubes: band joins, as-of joins, islands, windows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def band_join(facts: DataFrame, value: str, bands: DataFrame) -> DataFrame:
    """Facts with the row of ``bands`` (low, high, label) that holds low <= value < high.

    ``bands`` is a short table of disjoint bands; it is broadcast for the range condition."""
    return facts.join(F.broadcast(bands), (F.col(value) >= F.col("low")) & (F.col(value) < F.col("high")))


def asof_join(left: DataFrame, right: DataFrame, *, by: Sequence[str], left_time: str, right_time: str, columns: Sequence[str]) -> DataFrame:
    """Left rows with ``columns`` of the latest right row at or before their time, per ``by`` group.

    One union sorted per group instead of a range join: each right row's values are carried forward."""
    keep = [c for c in left.columns]
    packed = F.struct(*[F.col(c) for c in columns])
    a = left.select(*[F.col(c) for c in keep], F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(right.select(packed.alias("x")).schema["x"].dataType).alias("__v"))
    b = right.select(
        *[(F.col(c) if c in by else F.lit(None).cast(left.schema[c].dataType)).alias(c) for c in keep],
        F.col(right_time).alias("__t"), F.lit(0).alias("__side"), packed.alias("__v"),
    )
    w = Window.partitionBy(*by).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    joined = a.unionByName(b).withColumn("__last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return joined.select(*keep, *[F.col("__last")[c].alias(c) for c in columns])


def islands(rows: DataFrame, *, by: Sequence[str], code: str) -> DataFrame:
    """Runs of neighbouring codes: by.., first, last, length."""
    w = Window.partitionBy(*by).orderBy(code)
    marked = rows.withColumn("__g", F.col(code) - F.row_number().over(w))
    return marked.groupBy(*by, "__g").agg(
        F.min(code).alias("first"), F.max(code).alias("last"), F.count(F.lit(1)).alias("length")
    ).drop("__g")


def top_per_group(rows: DataFrame, *, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def interval_join(left: DataFrame, right: DataFrame, *, by: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of one group whose times differ by at most ``seconds``: times are cut into buckets of that
    width and a row meets its own and the two neighbouring buckets, so no group is joined as a whole."""
    bucket = lambda t: F.floor(F.unix_timestamp(t) / seconds)
    a = left.withColumn("__b", F.explode(F.array(bucket(left_time) - 1, bucket(left_time), bucket(left_time) + 1)))
    b = right.withColumn("__b", bucket(right_time)).withColumnRenamed(by, "__by")
    near = F.abs(F.unix_timestamp(left_time) - F.unix_timestamp(right_time)) <= seconds
    return a.join(b, (F.col(by) == F.col("__by")) & (a["__b"] == b["__b"])).where(near).drop("__b", "__by")
