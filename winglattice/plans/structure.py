"""Vertices, wedges and butterflies of a world or of the backbone graph."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .lineage import releasing

KEY = ["l1", "l2", "r1", "r2"]


def other(side: str) -> str:
    if side not in ("l", "r"):
        raise ValueError(f"side must be 'l' or 'r', not {side!r}")
    return "r" if side == "l" else "l"


def vertex_stats(edges: DataFrame) -> DataFrame:
    """(side, id, deg, exp_deg, exp_deg_sq): degree, expected degree and expected squared degree of every vertex."""
    p = F.col("p_bp") / F.lit(10_000.0)
    ends = edges.select(F.explode(F.array(F.struct(F.lit("l").alias("side"), F.col("l").alias("id")), F.struct(F.lit("r").alias("side"), F.col("r").alias("id")))).alias("v"), "p_bp")
    s = F.sum("p_bp")
    return ends.groupBy("v.side", "v.id").agg(
        F.count(F.lit(1)).alias("deg"), (s / 10_000.0).alias("exp_deg"),
        ((s * s + F.sum(F.col("p_bp").cast("long") * (10_000 - F.col("p_bp")))) / 1e8).alias("exp_deg_sq"),
    )


def pivot_costs(edges: DataFrame) -> DataFrame:
    """For either side as the middle of wedges: wedges expected, expected squared degrees and squared expected degrees."""
    out = None
    for side in ("l", "r"):
        by = edges.groupBy(side).agg(F.sum("p_bp").cast("decimal(38,0)").alias("s"), F.sum(F.col("p_bp").cast("long") * F.col("p_bp")).cast("decimal(38,0)").alias("q"))
        one = by.agg(
            F.sum((F.col("s") * F.col("s") - F.col("q")).cast("decimal(38,0)")).cast("double").alias("w"),
            F.sum((F.col("s") * F.col("s") + F.col("s") * 10_000 - F.col("q")).cast("decimal(38,0)")).cast("double").alias("e"),
            F.sum((F.col("s") * F.col("s")).cast("decimal(38,0)")).cast("double").alias("d"),
        ).select(
            F.lit(side).alias("side"),
            (F.coalesce("w", F.lit(0.0)) / 2e8).alias("expected_wedges"), (F.coalesce("e", F.lit(0.0)) / 1e8).alias("expected_deg_sq"), (F.coalesce("d", F.lit(0.0)) / 1e8).alias("deg_expected_sq"),
        )
        out = one if out is None else out.unionAll(one)
    return out


def choose_pivot(edges: DataFrame, exact: bool = True) -> str:
    """The side that is cheaper as the middle of wedges, by expected squared degrees or by the squared expected ones."""
    with releasing(edges.sparkSession):
        costs = {r["side"]: r["expected_deg_sq" if exact else "deg_expected_sq"] for r in pivot_costs(edges).collect()}
    return min(("l", "r"), key=lambda s: (costs[s], s))


def wedges(world: DataFrame, pivot: str = "r", extra: Column | None = None) -> DataFrame:
    """Paths of two edges with both ends on one side: (trial, x, y, mid, w), x < y. ``extra`` filters on the weight w."""
    end = other(pivot)
    a = world.select("trial", F.col(pivot).alias("mid"), F.col(end).alias("x"), F.col("w").alias("wa"))
    b = world.select("trial", F.col(pivot).alias("mid"), F.col(end).alias("y"), F.col("w").alias("wb"))
    out = a.join(b, ["trial", "mid"]).where("x < y").select("trial", "x", "y", "mid", (F.col("wa") + F.col("wb")).alias("w"))
    return out if extra is None else out.where(extra)


def named(pairs: DataFrame, pivot: str) -> DataFrame:
    """(trial, x, y, m1, m2, w) with sides named: l1 < l2, r1 < r2."""
    ends, mids = (("l1", "l2"), ("r1", "r2")) if pivot == "r" else (("r1", "r2"), ("l1", "l2"))
    return pairs.select("trial", F.col("x").alias(ends[0]), F.col("y").alias(ends[1]), F.col("m1").alias(mids[0]), F.col("m2").alias(mids[1]), "w").select("trial", *KEY, "w")


def pair_up(w: DataFrame, pivot: str, extra: str = "true") -> DataFrame:
    """All butterflies of wedges: two different middles over the same ends."""
    b = w.select("trial", "x", "y", F.col("mid").alias("m2"), F.col("w").alias("wb"))
    a = w.select("trial", "x", "y", F.col("mid").alias("m1"), F.col("w").alias("wa"))
    return named(a.join(b, ["trial", "x", "y"]).where("m1 < m2").where(extra).select("trial", "x", "y", "m1", "m2", (F.col("wa") + F.col("wb")).alias("w")), pivot)


def butterflies(edges: DataFrame, pivot: str | None = None) -> DataFrame:
    """All butterflies of the backbone: l1, l2, r1, r2, w."""
    pivot = pivot or choose_pivot(edges)
    return pair_up(wedges(edges.withColumn("trial", F.lit(0).cast("long")), pivot), pivot).drop("trial")


def with_edges(b: DataFrame, edges: DataFrame) -> DataFrame:
    """Butterflies with their edge ids (sorted) and existence probability in units of 10**-16."""
    ids = F.array(*[F.struct(F.col(x).alias("l"), F.col(y).alias("r")) for x in ("l1", "l2") for y in ("r1", "r2")])
    e = b.withColumn("_c", F.explode(ids)).select(*b.columns, F.col("_c.l").alias("l"), F.col("_c.r").alias("r"))
    got = e.join(edges.select("l", "r", "edge_id", "p_bp"), ["l", "r"])
    product = F.aggregate("_p", F.lit(1).cast("long"), lambda acc, x: acc * x)
    return (
        got.groupBy(*b.columns).agg(F.array_sort(F.collect_list("edge_id")).alias("edges"), F.collect_list(F.col("p_bp").cast("long")).alias("_p"))
        .where(F.size("edges") == 4).withColumn("p_exist_num", product).drop("_p")
    )


def top_two_classes(w: DataFrame) -> DataFrame:
    """Wedges of the two largest different weights of every (trial, x, y), with their class 1 or 2."""
    order = Window.partitionBy("trial", "x", "y").orderBy(F.desc("w"))
    return w.withColumn("cls", F.dense_rank().over(order)).where("cls <= 2")


def pair_bests(classes: DataFrame) -> DataFrame:
    """Heaviest butterfly weight of every pair that has one: twice the first class, or the first plus the second."""
    first, second = F.when(F.col("cls") == 1, F.col("w")), F.when(F.col("cls") == 2, F.col("w"))
    g = classes.groupBy("trial", "x", "y").agg(F.max(first).alias("a1"), F.count(first).alias("n1"), F.max(second).alias("a2"))
    return g.select("trial", "x", "y", F.when(F.col("n1") >= 2, 2 * F.col("a1")).otherwise(F.col("a1") + F.col("a2")).alias("best")).where("best is not null")


def heaviest_of(b: DataFrame) -> DataFrame:
    """Butterflies whose weight is the largest of their trial."""
    return b.withColumn("_m", F.max("w").over(Window.partitionBy("trial"))).where("w = _m").drop("_m")
