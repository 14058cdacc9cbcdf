"""Connected components by alternating large-star and small-star rewiring, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import discard, settle


def connected(links: DataFrame) -> DataFrame:
    """id, root: every node of ``links`` (a, b) with the least node of its component.

    Each round hangs the neighbours of a node on the least node it knows; a round works on as many rows as
    there are links, and the number of rounds grows with the logarithm of the longest path.  The state is
    written to the shared folder after each round; only two numbers (row count and a sum of hashes) reach
    the driver, to see that nothing changed."""
    edges = (
        links.where("a != b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct()
    )
    edges = settle(edges, name="edges")
    seen = None
    while True:  # every round that changes something brings nodes nearer to their roots
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = (
            both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        )
        small_least = large.groupBy("u").agg(F.min("v").alias("m"))
        joined = large.join(small_least, "u")
        small = (
            joined.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
            .union(small_least.select("u", F.col("m").alias("v")))
            .distinct()
        )
        before, edges = edges, settle(small, name="edges")
        discard(before)
        mark = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen:
            break
        seen = mark
    roots = edges.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("id"), "root")
    return roots.union(roots.select(F.col("root").alias("id"), "root").distinct())
