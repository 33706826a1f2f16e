"""The baseline: every trial lists all wedges by vertex priority and keeps the heaviest butterfly. No pruning: with ``every`` each
butterfly is formed, as the published costs are of; without it a pair of ends gives its heaviest ones from all of its wedges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.coins import flip
from .leaders import leaders_from_winners
from .lineage import cut
from .structure import KEY, heaviest_of, other, pair_bests, pair_up, top_two_classes, vertex_stats


def priorities(edges: DataFrame) -> DataFrame:
    """(side, id, prio): a total order by (degree, side, id), kept as a struct that compares in that order."""
    return vertex_stats(edges).select("side", "id", F.struct("deg", "side", "id").alias("prio"))


def ranked_edges(edges: DataFrame) -> DataFrame:
    p = priorities(edges)
    pl = p.where("side = 'l'").select(F.col("id").alias("l"), F.col("prio").alias("pl"))
    pr = p.where("side = 'r'").select(F.col("id").alias("r"), F.col("prio").alias("pr"))
    return edges.join(pl, "l").join(pr, "r")


def priority_wedges(world: DataFrame) -> DataFrame:
    """Wedges whose start outranks middle and end: (trial, side, start, end, mid, w); side is that of the ends."""
    out = None
    for side, mid in (("l", "r"), ("r", "l")):
        a = world.where(f"p{side} > p{mid}").select("trial", F.col(mid).alias("mid"), F.col(side).alias("start"), F.col(f"p{side}").alias("ps"), F.col("w").alias("wa"))
        b = world.select("trial", F.col(mid).alias("mid"), F.col(side).alias("end"), F.col(f"p{side}").alias("pe"), F.col("w").alias("wb"))
        one = a.join(b, ["trial", "mid"]).where("ps > pe").select("trial", F.lit(side).alias("side"), "start", "end", "mid", (F.col("wa") + F.col("wb")).alias("w"))
        out = one if out is None else out.unionAll(one)
    return out


def all_butterflies(w: DataFrame) -> DataFrame:
    a = w.select("trial", "side", "start", "end", F.col("mid").alias("m1"), F.col("w").alias("wa"))
    b = w.select("trial", "side", "start", "end", F.col("mid").alias("m2"), F.col("w").alias("wb"))
    pairs = a.join(b, ["trial", "side", "start", "end"]).where("m1 < m2")
    lo, hi, left = F.least("start", "end"), F.greatest("start", "end"), F.col("side") == "l"
    pick = lambda yes, no, name: F.when(left, yes).otherwise(no).alias(name)
    return pairs.select("trial", pick(lo, F.col("m1"), "l1"), pick(hi, F.col("m2"), "l2"), pick(F.col("m1"), lo, "r1"), pick(F.col("m2"), hi, "r2"), (F.col("wa") + F.col("wb")).alias("w"))


def heaviest_pairs(wedges: DataFrame) -> DataFrame:
    """The heaviest butterflies of each trial from its wedges: the best of a pair of ends is its two heaviest wedges."""
    out = None
    for side in ("l", "r"):
        w = wedges.where(F.col("side") == side).select("trial", F.least("start", "end").alias("x"), F.greatest("start", "end").alias("y"), "mid", "w")
        kept = cut(top_two_classes(w), "wedges")
        bests = pair_bests(kept)
        top = bests.groupBy("trial").agg(F.max("best").alias("top"))
        reach = bests.join(top, "trial").where("best = top").select("trial", "x", "y")
        one = pair_up(kept.join(reach, ["trial", "x", "y"], "left_semi").select("trial", "x", "y", "mid", "w"), other(side)).join(top, "trial").where("w = top").drop("top")
        out = one if out is None else out.unionByName(one)
    return heaviest_of(out)


def priority_wedge_winners(edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", every: bool = False) -> DataFrame:
    wedges = priority_wedges(flip(ranked_edges(edges), n_trials, seed, coin))
    return (heaviest_of(all_butterflies(wedges)) if every else heaviest_pairs(wedges)).select("trial", *KEY, "w")


def priority_wedge_leaders(edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", every: bool = False) -> DataFrame:
    return leaders_from_winners(priority_wedge_winners(edges, n_trials, seed, coin, every), n_trials)


def priority_wedge_cost(edges: DataFrame) -> DataFrame:
    """One row: the expected degree of the lower-priority end, summed over edges."""
    v = vertex_stats(edges).select("side", "id", F.struct("deg", "side", "id").alias("prio"), F.round(F.col("exp_deg") * 10_000).cast("long").alias("d"))
    pl = v.where("side = 'l'").select(F.col("id").alias("l"), F.col("prio").alias("pl"), F.col("d").alias("dl"))
    pr = v.where("side = 'r'").select(F.col("id").alias("r"), F.col("prio").alias("pr"), F.col("d").alias("dr"))
    low = F.when(F.col("pl") > F.col("pr"), F.col("dr")).otherwise(F.col("dl"))
    return edges.select("l", "r").join(pl, "l").join(pr, "r").agg((F.coalesce(F.sum(low), F.lit(0)) / 10_000.0).alias("cost"))
