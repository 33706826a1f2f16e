"""Connected components over an edge table, by alternating large and small stars. Nothing is collected but two counters a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_materialised, materialise


def _large_star(e: DataFrame) -> DataFrame:
    both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(low, "u").where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    linked = down.join(low, "u")
    return (
        linked.where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b"))
        .unionAll(low.select(F.col("u").alias("a"), F.col("m").alias("b")))
        .distinct()
    )


def connected_components(edges: DataFrame) -> DataFrame:
    """``edges`` (a, b: bigint) -> (node, comp): comp is the smallest node that can be reached; nodes without edges are absent."""
    e = materialise(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc")
    seen = None
    while True:
        mark = e.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
        if (mark["n"], mark["s"]) == seen or not mark["n"]:
            break
        seen = (mark["n"], mark["s"])
        nxt = materialise(_small_star(_large_star(e)), "cc")
        drop_materialised(e)
        e = nxt
    return e.select(F.col("a").alias("node"), F.col("b").alias("comp")).unionAll(e.select(F.col("b"), F.col("b")).distinct())
