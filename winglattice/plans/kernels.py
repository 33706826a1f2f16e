"""Fast path of heaviest-first trials: numpy over a broadcast edge table, a block of trials a task.

The table goes out once, sorted by falling weight, after a check of its size. Of a larger graph the edges of its heavy butterflies
go out: those of a weight limit or more, listed once for all trials among the edges whose bound reaches the limit. The limit is the
lowest one whose wedges are few beside the edges. A trial whose winner reaches it is done; the others go on with a lower limit, that of
the lightest butterfly found in any of them if all have one, and at last in DataFrame rounds over all edges whose bound reaches what
was found.
A trial reads a prefix of the table until some butterfly is found, and then only those further edges whose bound reaches that
weight.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.coins import fast_coins, trial_table
from .heaviest_first import edge_bounds, held_bounds, settle_open
from .lineage import cut, drop, releasing
from .structure import KEY, choose_pivot, other

MAX_BROADCAST_EDGES = 1 << 20  #: 42 MB of edges
WEDGES, MORE_WEDGES = 2, 16  #: wedges an edge that the first listing of heavy butterflies looks at, and a later one
SHARES = (1 / 1024, 1 / 256, 1 / 64, 1 / 16, 1 / 8, 1 / 4, 1 / 2)  #: shares of the edges, those of largest bound, at which a listing may begin
ALL = -(1 << 62)  #: the limit that every butterfly reaches


def _portable(seed, trial, l, r):
    return np.array([int(hashlib.md5(f"{seed}|{trial}|{a}|{b}".encode()).hexdigest()[:12], 16) for a, b in zip(l.tolist(), r.tolist())], np.int64)


def _winners(ends, mids, w, lower):
    """(weight, butterflies) of the heaviest butterflies of a world's edges, or None; only those of ``lower`` or more matter.

    A butterfly of weight b is two wedges, so each weighs b - m or more, where m is the heaviest wedge there is. Edges of a
    middle are sorted by falling weight, so the partners that make a wedge heavy enough are a range behind each edge.
    """
    if len(w) < 4:
        return None
    order = np.lexsort((-w, mids))
    ends, mids, w = ends[order], mids[order], w[order]
    head = np.concatenate(([True], mids[1:] != mids[:-1]))
    starts = np.flatnonzero(head)
    size = np.diff(np.append(starts, len(w)))
    two = starts[size >= 2]
    if not len(two):
        return None
    after = np.repeat(starts + size, size)
    if lower is not None:
        least = lower - int((w[two] + w[two + 1]).max())
        group = np.cumsum(head) - 1
        span = int(w.max() - w.min()) + 1
        key = group * span + (w.max() - w)  # rises within and across groups
        wanted = np.clip(w.max() - (least - w), -1, span - 1)
        after = np.minimum(after, np.searchsorted(key, group * span + wanted, "right"))
    count = np.maximum(after - np.arange(len(w)) - 1, 0)
    total = int(count.sum())
    if total < 2:
        return None
    i = np.repeat(np.arange(len(w)), count)
    j = i + 1 + np.arange(total) - np.repeat(np.cumsum(count) - count, count)
    a, b = ends[i], ends[j]
    x, y = np.minimum(a, b), np.maximum(a, b)
    if total > 4096:  # most pairs of a sparse world have one wedge: count pairs by a small hash and drop the single ones
        slot = ((x.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ y.view(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(42)).astype(np.int64)
        many = np.flatnonzero(np.bincount(slot, minlength=1 << 22)[slot] > 1)
        i, j, x, y = i[many], j[many], x[many], y[many]
    mid, ww = mids[i], w[i] + w[j]
    order = np.lexsort((-ww, y, x))
    x, y, mid, ww = x[order], y[order], mid[order], ww[order]
    head = np.concatenate(([True], (x[1:] != x[:-1]) | (y[1:] != y[:-1])))[: len(x)]
    two = np.flatnonzero(~head[1:] & head[:-1])  # first wedges of pairs with two or more
    if not len(two):
        return None
    best = ww[two] + ww[two + 1]
    top = int(best.max())
    if lower is not None and top < lower:
        return None
    out = []
    last = np.append(np.flatnonzero(head), len(x))
    for s in two[best == top]:
        e = last[np.searchsorted(last, s, "right")]
        first = int(np.searchsorted(-ww[s:e], -ww[s], "right")) + s
        if first - s > 1:
            out += [(x[s], y[s], *sorted((mid[p], mid[q])), top) for p in range(s, first) for q in range(p + 1, first)]
        else:
            second = int(np.searchsorted(-ww[first:e], -ww[first], "right")) + first
            out += [(x[s], y[s], *sorted((mid[s], mid[q])), top) for q in range(first, second)]
    return top, out


def _trial(e, seed, trial, coins, flipped, prefix, growth):
    """Winners of one trial: read edges by falling weight until a butterfly is found, then only those whose bound reaches it."""
    n = len(e["l"])
    ends, mids = (e["r"], e["l"]) if flipped else (e["l"], e["r"])
    alive = lambda at: at[coins(seed, trial, e["l"][at], e["r"][at]) < e["p_thr"][at]]
    size, have, keep, got = min(prefix, n), 0, np.empty(0, np.int64), None
    while size > have and got is None:
        keep, have = np.concatenate([keep, alive(np.arange(have, size))]), size
        got = _winners(ends[keep], mids[keep], e["w"][keep], None)
        size = min(size * growth, n)
    if got is None or have == n:
        return got[1] if got else []
    rest = np.flatnonzero(e["ub"][have:] >= got[0]) + have
    keep = np.concatenate([keep, alive(rest)])
    return _winners(ends[keep], mids[keep], e["w"][keep], got[0])[1]


def _limits(bounded: DataFrame, pivot: str) -> list[tuple[int, int]]:
    """(limit, wedges of the edges whose bound reaches it) of each share of the edges, by falling limit; the last one is ALL. Ties at a
    limit may be many, so a limit is beyond them."""
    got = bounded.agg(F.percentile_approx("ub", [1 - share for share in SHARES], 100_000).alias("q")).first()["q"]
    limits = [*sorted({q + 1 for q in got or []}, reverse=True), ALL]
    rung = F.lit(len(limits) - 1)
    for k, limit in reversed(list(enumerate(limits[:-1]))):
        rung = F.when(F.col("ub") >= limit, F.lit(k)).otherwise(rung)
    order = Window.partitionBy("mid").orderBy("rung")
    by = bounded.groupBy(F.col(pivot).alias("mid"), rung.alias("rung")).agg(F.count(F.lit(1)).alias("n"))
    by = by.withColumn("before", F.sum("n").over(order) - F.col("n"))
    with releasing(bounded.sparkSession):
        made = {r["rung"]: r["made"] for r in by.groupBy("rung").agg(F.sum(F.expr("n * (n - 1) div 2 + n * before")).alias("made")).collect()}
    return [(limit, sum(made.get(i, 0) for i in range(k + 1))) for k, limit in enumerate(limits)]


def _heavy_edges(bounded: DataFrame, limit: int, pivot: str, max_edges: int) -> tuple[int, DataFrame] | None:
    """(limit, edges of all butterflies of that weight or more, as if every edge existed). The limit rises where there would be more
    than ``max_edges``; None if even the heaviest ones have more.

    A wedge's mate over the same ends is no heavier than the two heaviest edges; with vertex bounds also no heavier than what they
    leave to either end, or a pair of edges at either end than its sum there."""
    end = other(pivot)
    part = bounded.where(F.col("ub") >= limit)
    top = part.select("w").orderBy(F.desc("w")).limit(2).agg(F.sum("w")).first()[0] or 0
    known = "s" in bounded.columns
    mate = F.lit(None) if not known else F.col("s") if pivot == "l" else F.col("ub") - F.col("s")
    ends = lambda n: part.select(F.col(pivot).alias("mid"), F.col(end).alias(n), F.col("w").alias(f"w{n}"), mate.cast("long").alias(f"m{n}"))
    made = ends("x").join(ends("y"), "mid").where("x < y").withColumn("w", F.col("wx") + F.col("wy")).where(F.col("w") >= limit - top)
    if known:
        made = made.where((F.col("mx") + F.col("my") if pivot == "l" else F.col("w") + F.least("mx", "my")) >= limit)
    made = made.select("x", "y", "mid", "w")
    order = Window.partitionBy("x", "y").orderBy(F.desc("w"))
    mate = F.when(F.row_number().over(order) == 1, F.lead("w").over(order)).otherwise(F.first("w").over(order))  # null: a single wedge
    table = kept = cut(made.withColumn("reach", F.col("w") + mate).where(F.col("reach") >= limit), "heavy-wedges")
    most = max_edges // 2
    if kept.count() > most:
        limit = kept.orderBy(F.desc("reach")).limit(most + 1).agg(F.min("reach")).first()[0] + 1
        kept = kept.where(F.col("reach") >= limit)
        if not kept.limit(1).count():
            drop(table)
            return None
    keys = kept.select(F.explode(F.array(F.struct("mid", F.col("x").alias("end")), F.struct("mid", F.col("y").alias("end")))).alias("e")).select("e.*").distinct()
    keys = keys.select(F.col("mid").alias(pivot), F.col("end").alias(end))
    heavy = cut(bounded.join(F.broadcast(keys), [pivot, end]).select("l", "r", "w", "p_thr", "ub"), "heavy")  # no more keys than max_edges
    drop(table)
    return limit, heavy


def kernel_winners(
    edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "fast", pivot: str = "auto", bound: str = "vertex", prefix: int = 2048, growth: int = 4,
    blocks: int | None = None, max_edges: int = MAX_BROADCAST_EDGES,
) -> DataFrame:
    """(trial, l1, l2, r1, r2, w): the heaviest butterflies of every trial, equal on every path with the same seed and coin."""
    spark = edges.sparkSession
    if n_trials < 1:
        raise ValueError(f"n_trials must be 1 or more, not {n_trials}")
    pivot = choose_pivot(edges) if pivot == "auto" else pivot
    rows = edges.select("l", "r", "w", "p_thr")
    if bound != "vertex" and (wide := edge_bounds(rows, bound)).count() > max_edges:
        # global bounds of light edges are beyond all butterflies: vertex bounds, never larger, choose the limits
        bounded = held_bounds(wide.select(*rows.columns), "vertex")
    else:
        bounded = held_bounds(rows, bound)
    n = bounded.count()
    trials = trial_table(spark, n_trials)
    if n <= max_edges:
        return _broadcast_winners(spark, bounded.select("l", "r", "w", "p_thr", "ub"), trials, n_trials, seed, coin, pivot, prefix, growth, blocks)
    done, still, left = None, trials.withColumn("floor", F.lit(None).cast("long")), n_trials
    limits = _limits(bounded, pivot)
    allowed = [limit for limit, made in limits if made <= MORE_WEDGES * n]
    limit = min([limit for limit, made in limits if made <= WEDGES * n], default=allowed[0] if allowed else None)
    while limit is not None:
        listed = _heavy_edges(bounded, limit, pivot, max_edges)
        if listed is None:
            break
        reached, heavy = listed
        found = cut(_broadcast_winners(spark, heavy, still.select("trial"), left, seed, coin, pivot, prefix, growth, blocks), "winners")
        drop(heavy)
        closed = found.where(F.col("w") >= reached)
        done = closed if done is None else done.unionByName(closed)
        best = found.groupBy("trial").agg(F.max("w").alias("_got"))
        still = still.join(best, "trial", "left").withColumn("floor", F.greatest("floor", "_got")).drop("_got")
        still = cut(still.where(F.col("floor").isNull() | (F.col("floor") < reached)) if reached > ALL else still.limit(0), "open")
        left, floored, least = still.agg(F.count(F.lit(1)), F.count("floor"), F.min("floor")).first()
        if not left:
            drop(bounded)
            return done
        if reached > limit:  # more edges than may go out
            break
        limit = least if floored == left and least >= min(allowed) else max((x for x in allowed if x < limit), default=None)
    floors = [tuple(r) for r in still.select("trial", "floor").orderBy(F.desc_nulls_last("floor")).collect()]  # numbers of trials alone
    while floors:  # so many trials at once that their edges are few beside those of the graph
        least = floors[-1][1] if floors[-1][1] is not None else ALL
        some = max(1, WEDGES * n // max(1, bounded.where(F.col("ub") >= least).count()))
        part, floors = floors[-some:], floors[:-some]
        rest = cut(settle_open(bounded, spark.createDataFrame(part, "trial bigint, floor bigint"), seed, coin, pivot), "settled")
        done = rest if done is None else done.unionByName(rest)
    drop(bounded)
    return done


def _broadcast_winners(spark, part: DataFrame, trials: DataFrame, n_trials: int, seed: str, coin: str, pivot: str, prefix: int, growth: int, blocks: int | None) -> DataFrame:
    t = part.toArrow()  # of a checked size
    cols = {c: t.column(c).to_numpy() for c in t.column_names}
    order = np.argsort(-cols["w"], kind="stable")
    table = spark.sparkContext.broadcast({c: np.ascontiguousarray(v[order].astype(np.int64)) for c, v in cols.items()})
    coins = fast_coins if coin == "fast" else _portable
    flipped = pivot == "l"

    def run(batches):
        import pyarrow as pa

        e = table.value
        for b in batches:
            rows = []
            for trial in b.column(0).to_pylist():
                for x, y, p, q, w in _trial(e, seed, trial, coins, flipped, prefix, growth):
                    rows.append((trial, *((p, q, x, y) if flipped else (x, y, p, q)), w))
            arr = np.array(rows, np.int64).reshape(-1, 6)
            yield pa.RecordBatch.from_arrays([pa.array(arr[:, k]) for k in range(6)], ["trial", *KEY, "w"])

    parts = blocks or max(1, min(n_trials // 4, spark.sparkContext.defaultParallelism * 4))
    out = trials.repartition(parts).mapInArrow(run, "trial bigint, l1 bigint, l2 bigint, r1 bigint, r2 bigint, w bigint")
    return out.select("trial", F.least("l1", "l2").alias("l1"), F.greatest("l1", "l2").alias("l2"), F.least("r1", "r2").alias("r1"), F.greatest("r1", "r2").alias("r2"), "w")
