"""Heaviest-first trials as rounds over falling edge bounds.

Every edge has an upper bound on the weight of any butterfly that holds it. A round looks at the edges whose bound reaches a
limit, finds each open trial's heaviest butterfly among them, and closes the trial if that weight reaches the limit too: every
edge left out is then part of lighter butterflies only (strictly, so ties survive). Open trials go on with a lower limit and a
larger share of the edges; the last round takes all. Results equal a full listing of every world.

By default a broadcast prefix of the edges of largest bound serves all trials first (``kernels``). It closes most of them and
gives the others a weight that their winner reaches, so one round with a limit of its own for every trial settles the rest.

Inside a round only the wedges of the two heaviest different weights of each endpoint pair are kept, and only pairs that
reach their trial's best are expanded to butterflies.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.coins import flip, present, trial_table
from .leaders import leaders_from_winners
from .lineage import cut, drop
from .structure import KEY, choose_pivot, heaviest_of, pair_bests, pair_up, top_two_classes, wedges

BOUNDS = ("global", "vertex")
SEED_EDGES = 1 << 18  #: edges of the broadcast prefix, 10 MB


@dataclass
class Counters:
    """Work of a run, by round: limit, open trials, edges read, wedges made and kept, butterflies made, winners. Counting costs a pass."""

    rounds: list = field(default_factory=list)


def _best_other(by: str, value: str):
    """The largest ``value`` among the other edges at a vertex; null where there is none."""
    order = Window.partitionBy(by).orderBy(F.desc(value))
    return F.when(F.row_number().over(order) == 1, F.lead(value).over(order)).otherwise(F.first(value).over(order))


def edge_bounds(edges: DataFrame, bound: str = "vertex", made: list | None = None) -> DataFrame:
    """``edges`` with ``ub``, and with 'vertex' ``s``, the edge plus the best other one at its right end. 'global': weight plus the three heaviest edges. 'vertex': a butterfly of an edge is two pairs of
    edges with a common right end, and both pairs meet at the edge's left end; so its pair weighs no more than the edge plus the
    best other edge at its right end, and the other no more than the best such sum among the other edges at its left end. An
    edge without another one at both ends is in no butterfly and is left out. One shuffle by either side, the first one's files gone
    before the second. The table between them is added to ``made``."""
    if bound not in BOUNDS:
        raise ValueError(f"bound must be one of {BOUNDS}, not {bound!r}")
    if bound == "global":
        top = [r["w"] for r in edges.select("w").orderBy(F.desc("w")).limit(3).collect()]
        return edges.withColumn("ub", F.col("w") + sum(top)) if len(top) == 3 else edges.withColumn("ub", F.lit(0).cast("long")).limit(0)
    pair = edges.withColumn("s", F.col("w") + _best_other("r", "w")).where("s is not null")
    pair = cut(pair, "pairs")
    if made is not None:
        made.append(pair)
    return pair.withColumn("ub", F.col("s") + _best_other("l", "s")).where("ub is not null")


def held_bounds(edges: DataFrame, bound: str = "vertex", tag: str = "bounds") -> DataFrame:
    """``edge_bounds`` in a table; no other one is left."""
    made = []
    out = cut(edge_bounds(edges, bound, made), tag)
    for table in made:
        drop(table)
    return out


def round_limits(bounded: DataFrame, prefix: int, growth: int) -> list[int]:
    """Falling limits whose prefixes hold about prefix, prefix * growth, ... edges; the last, open one is not listed."""
    n = bounded.count()
    shares, size = [], prefix
    while size < n:
        shares.append(1 - size / n)
        size *= growth
    if not shares:
        return []
    got = bounded.agg(F.percentile_approx("ub", shares, 10_000).alias("q")).first()["q"]
    return sorted(set(got), reverse=True)


def heaviest_first_winners(
    edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", pivot: str = "auto", bound: str = "vertex",
    edge_order: bool = True, wedge_order: bool = True, fast_create: bool = True, wedge_cut: bool = True, prefix: int = 4096, growth: int = 8,
    counters: Counters | None = None, seeds: int = SEED_EDGES,
) -> DataFrame:
    """(trial, l1, l2, r1, r2, w): all heaviest butterflies of every trial's world. The flags switch single optimisations off;
    with one of them off, with counters, or with no seeds, all rounds are DataFrame rounds."""
    spark = edges.sparkSession
    if n_trials < 1:
        raise ValueError(f"n_trials must be 1 or more, not {n_trials}")
    if seeds and counters is None and edge_order and wedge_order and fast_create and wedge_cut:
        from .kernels import kernel_winners

        return kernel_winners(edges, n_trials, seed, coin, pivot, bound, max_edges=seeds)
    pivot = choose_pivot(edges) if pivot == "auto" else pivot
    bounded = edges
    if edge_order:
        unsorted = held_bounds(edges, bound, "unsorted")
        bounded = cut(unsorted.repartitionByRange(F.desc("ub")).sortWithinPartitions(F.desc("ub")), "bounds")
        drop(unsorted)
    limits = [*(round_limits(bounded, prefix, growth) if edge_order else []), None]
    two = [r["w"] for r in edges.select("w").orderBy(F.desc("w")).limit(2).collect()]
    open_trials, found = trial_table(spark, n_trials), None
    for limit in limits:
        part = bounded if limit is None else bounded.where(F.col("ub") >= limit)
        light = None if limit is None or not wedge_cut or len(two) < 2 else F.col("w") + sum(two) >= limit
        made = wedges(flip(part.select("l", "r", "w", "p_thr"), open_trials, seed, coin), pivot, light)
        kept = cut(top_two_classes(made) if wedge_order else made.withColumn("cls", F.lit(1)), "wedges")
        if fast_create and wedge_order:
            bests = pair_bests(kept)
            top = bests.groupBy("trial").agg(F.max("best").alias("top"))
            reach = bests.join(top, "trial").where("best = top").select("trial", "x", "y", "top")
            winners = pair_up(kept.join(reach, ["trial", "x", "y"], "left_semi").select("trial", "x", "y", "mid", "w"), pivot)
            winners = winners.join(top, "trial").where("w = top").drop("top")
        else:
            winners = heaviest_of(pair_up(kept, pivot))
        made_up = winners
        if limit is not None:
            winners = winners.where(F.col("w") >= limit)
        winners = cut(winners.select("trial", *KEY, "w"), "winners")
        found = winners if found is None else found.unionByName(winners)
        if counters is not None:
            counters.rounds.append({"limit": limit, "edges": part.count(), "trials": open_trials.count(), "wedges_made": made.count(), "wedges_kept": kept.count(), "butterflies_made": made_up.count(), "winners": winners.count()})
        if limit is not None:
            open_trials = cut(open_trials.join(winners.select("trial").distinct(), "trial", "left_anti"), "open")
            if not open_trials.limit(1).count():
                break
    return found


def settle_open(bounded: DataFrame, open_trials: DataFrame, seed: str, coin: str, pivot: str) -> DataFrame:
    """Winners of the open trials (trial, floor) in one round: an edge counts in the trials whose floor its bound reaches, a
    wedge where the heaviest wedge of the graph would lift it to the floor. ``floor`` is a weight that some butterfly of the trial
    has, or null."""
    top = bounded.select("w").orderBy(F.desc("w")).limit(2).agg(F.sum("w").alias("w")).first()["w"] or 0
    least = F.coalesce("floor", F.lit(-(1 << 62)))
    reached = bounded.crossJoin(F.broadcast(open_trials)).where(F.col("ub") >= least).where(present(seed, coin))
    made = wedges(reached.select("trial", "l", "r", "w"), pivot).join(F.broadcast(open_trials), "trial").where(F.col("w") + top >= least)
    kept = cut(top_two_classes(made.select("trial", "x", "y", "mid", "w")), "wedges")
    bests = pair_bests(kept)
    best = bests.groupBy("trial").agg(F.max("best").alias("top"))
    reach = bests.join(best, "trial").where("best = top").select("trial", "x", "y", "top")
    winners = pair_up(kept.join(reach, ["trial", "x", "y"], "left_semi").select("trial", "x", "y", "mid", "w"), pivot)
    return winners.join(best, "trial").where("w = top").select("trial", *KEY, "w")


def heaviest_first_leaders(edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", **options) -> DataFrame:
    return leaders_from_winners(heaviest_first_winners(edges, n_trials, seed, coin, **options), n_trials)


def heaviest_butterflies(edges: DataFrame, **options) -> DataFrame:
    """The heaviest butterflies of the graph itself, as if every edge existed."""
    sure = edges.withColumn("p_thr", F.lit(1 << 48))
    return heaviest_first_winners(sure, 1, **options).drop("trial")
