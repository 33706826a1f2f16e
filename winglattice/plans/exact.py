"""Exact leader probabilities of tiny graphs: by all worlds, and by inclusion and exclusion over heavier rivals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .structure import KEY, butterflies, with_edges

MAX_EDGES = 18


def _numbered(edges: DataFrame, max_edges: int) -> DataFrame:
    """Edges with bit numbers by edge id; at most ``max_edges`` rows, so one ordered window is fine."""
    n = edges.count()
    if n > max_edges:
        raise ValueError(f"{n} edges; all worlds are listed for {max_edges} at most")
    return edges.withColumn("bit", (F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("edge_id")) - 1).cast("int"))


def all_worlds(edges: DataFrame, max_edges: int = MAX_EDGES) -> DataFrame:
    """(mask, p): every subset of the edges and its probability."""
    rows = _numbered(edges, max_edges).select("bit", "p_bp").collect()  # max_edges rows
    p = F.lit(1.0)
    for r in sorted(rows):
        x = r["p_bp"] / 10_000
        p = p * F.when(F.shiftright("mask", r["bit"]).bitwiseAND(1) == 1, F.lit(x)).otherwise(F.lit(1 - x))
    return edges.sparkSession.range(1 << len(rows)).select(F.col("id").alias("mask")).select("mask", p.alias("p"))


def butterfly_masks(edges: DataFrame, max_edges: int = MAX_EDGES) -> DataFrame:
    bits = _numbered(edges, max_edges).select("edge_id", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit")).alias("m"))
    b = with_edges(butterflies(edges), edges)
    return b.withColumn("edge_id", F.explode("edges")).join(F.broadcast(bits), "edge_id").groupBy(*KEY, "w").agg(F.sum("m").alias("need"))


def exact_leaders(edges: DataFrame, max_edges: int = MAX_EDGES) -> DataFrame:
    """(l1, l2, r1, r2, w, p): leader probabilities over all worlds."""
    b = butterfly_masks(edges, max_edges)
    there = all_worlds(edges, max_edges).join(F.broadcast(b), F.expr("(mask & need) = need"))
    top = there.withColumn("_m", F.max("w").over(Window.partitionBy("mask"))).where("w = _m")
    return top.groupBy(*KEY, "w").agg(F.sum("p").alias("p"))


def exact_leader_ie(cands: DataFrame, edges: DataFrame, cap: int = 14) -> DataFrame:
    """(l1, l2, r1, r2, w, p): Pr[exists] times one minus the inclusion-exclusion sum over the heavier candidates' missing
    edges. Candidates with more than ``cap`` rivals raise."""
    probs = {r["edge_id"]: r["p_bp"] / 10_000 for r in edges.join(cands.select(F.explode("edges").alias("edge_id")).distinct(), "edge_id", "left_semi").select("edge_id", "p_bp").collect()}
    c = cands.select(*KEY, "w", "edges")
    rivals = (
        c.alias("a").join(c.select(F.col("w").alias("wb"), F.col("edges").alias("eb")).alias("b"), F.expr("b.wb > a.w"), "left")
        .groupBy(*KEY, "w", "edges").agg(F.collect_list(F.array_except("eb", "edges")).alias("residuals"))
    )
    most = rivals.agg(F.max(F.size("residuals")).alias("n")).first()["n"] or 0
    if most > cap:
        raise ValueError(f"{most} rivals; inclusion and exclusion takes {cap} at most")
    table = F.create_map(*[x for k, v in sorted(probs.items()) for x in (F.lit(k), F.lit(v))])
    prob = lambda arr: F.aggregate(arr, F.lit(1.0), lambda acc, e: acc * F.element_at(table, e))
    subsets = rivals.withColumn("s", F.explode(F.expr("sequence(0, cast(shiftleft(1, size(residuals)) - 1 as int))")))
    union = F.expr("array_distinct(flatten(filter(residuals, (x, i) -> (shiftright(s, i) & 1) = 1)))")
    term = F.when(F.bit_count("s") % 2 == 0, 1.0).otherwise(-1.0) * prob(union)
    return subsets.groupBy(*KEY, "w", "edges").agg(F.sum(term).alias("q")).select(*KEY, "w", (prob(F.col("edges")) * F.col("q")).alias("p"))


def first_cover_terms(cands: DataFrame, edges: DataFrame) -> DataFrame:
    """(l1, l2, r1, r2, w, p): the same probability by the first rival present, over worlds of the edges involved."""
    b = butterfly_masks(edges)
    worlds = all_worlds(edges)
    own = b.join(cands.select(*KEY), KEY, "left_semi")
    there = worlds.join(F.broadcast(own), F.expr("(mask & need) = need"))
    rival = b.select(F.col("w").alias("wb"), F.col("need").alias("nb"))
    first = there.join(F.broadcast(rival), F.expr("wb > w and (mask & nb) = nb"), "left").groupBy(*KEY, "w", "mask", "p").agg(F.max("wb").alias("first"))
    return first.groupBy(*KEY, "w").agg(F.sum(F.when(F.col("first").isNull(), F.col("p")).otherwise(0.0)).alias("p"))


def world_probability(edges: DataFrame, present: DataFrame) -> DataFrame:
    """One row: the probability of the world that holds exactly the edges of ``present`` (edge_id)."""
    mark = edges.join(present.select("edge_id").distinct().withColumn("_in", F.lit(True)), "edge_id", "left")
    p = F.col("p_bp") / 10_000.0
    return mark.agg(F.product(F.when(F.col("_in"), p).otherwise(1.0 - p)).alias("p"))
