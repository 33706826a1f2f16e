"""Errors, agreement, convergence traces, skipped mass, scatter of a top list, time, memory and work of a run."""

from __future__ import annotations

import time
import uuid

from py4j.protocol import Py4JJavaError
from pyspark import InheritableThread
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .plans.candidates import residuals, union_mass
from .plans.lineage import cut
from .plans.structure import KEY


def errors(estimate: DataFrame, exact: DataFrame) -> DataFrame:
    """Absolute and relative error of every exactly known butterfly; one that was never seen counts as estimate 0."""
    e = exact.select(*KEY, F.col("p").alias("p_exact"))
    err = F.abs(F.coalesce("p_hat", F.lit(0.0)) - F.col("p_exact"))
    return e.join(estimate.select(*KEY, "p_hat"), KEY, "left").select(*KEY, "p_exact", F.coalesce("p_hat", F.lit(0.0)).alias("p_hat"), err.alias("abs_err"), (err / F.col("p_exact")).alias("rel_err"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Butterflies of either estimate with both values and their difference."""
    x, y = a.select(*KEY, F.col("p_hat").alias("pa")), b.select(*KEY, F.col("p_hat").alias("pb"))
    z = F.lit(0.0)
    return x.join(y, KEY, "full").select(*KEY, F.coalesce("pa", z).alias("pa"), F.coalesce("pb", z).alias("pb"), F.abs(F.coalesce("pa", z) - F.coalesce("pb", z)).alias("diff"))


def trace(winners: DataFrame, key: tuple, checkpoints: list[int], mu: float, eps: float) -> DataFrame:
    """Running estimate of one butterfly after the first n trials, with the band mu (1 +- eps). Trials are nested."""

    hits = winners.where(" and ".join(f"{c} = {int(v)}" for c, v in zip(KEY, key))).select("trial")
    counts = hits.agg(*[F.count_if(F.col("trial") < n).alias(f"c{n}") for n in checkpoints])
    rows = F.explode(F.array(*[F.struct(F.lit(n).cast("long").alias("n"), F.col(f"c{n}").alias("hits")) for n in checkpoints]))
    p = F.col("hits") / F.col("n").cast("double")
    lo, hi = mu * (1 - eps), mu * (1 + eps)
    return counts.select(rows.alias("x")).select("x.*").select("n", "hits", p.alias("p_hat"), F.lit(lo).alias("lo"), F.lit(hi).alias("hi"), p.between(lo, hi).alias("inside"))


def leading_key(leaders: DataFrame) -> tuple | None:
    """Ids of the best butterfly of an estimate (one row reaches the driver)."""
    row = leaders.orderBy(F.desc("p_hat"), F.desc("w"), *KEY).select(*KEY).first()
    return tuple(row) if row else None


def prepare_trace(estimate, key: tuple, points: list[int]) -> DataFrame:
    """Estimates of one butterfly when each point prepares anew: ``estimate(n, seed)`` gives leaders; 0 if not captured."""
    out = None
    for n in points:
        won = estimate(n, f"s{n}").where(" and ".join(f"{c} = {int(v)}" for c, v in zip(KEY, key)))
        one = won.agg(F.coalesce(F.max("p_hat"), F.lit(0.0)).alias("p_hat")).select(F.lit(n).cast("long").alias("n_prepare"), "p_hat")
        out = one if out is None else out.unionAll(one)
    return out


def skip_bound(full: DataFrame, part: DataFrame) -> DataFrame:
    """For each candidate of ``part``: its gain over ``full`` (same stream) and the bound, the mass of heavier butterflies that
    ``part`` lacks. 0 <= gain <= bound holds trial by trial."""
    missing = full.join(part.select(*KEY), KEY, "left_anti").groupBy("w").agg(F.sum("hits").alias("m"))
    over = missing.select(F.col("w").alias("wm"), "m")
    both = part.select(*KEY, "w", F.col("hits").alias("part_hits"), "n_trials").join(full.select(*KEY, F.col("hits").alias("full_hits")), KEY, "left")
    b = both.join(over, F.expr("wm > w"), "left").groupBy(*KEY, "w", "part_hits", "full_hits", "n_trials").agg(F.coalesce(F.sum("m"), F.lit(0)).alias("bound_hits"))
    gain = F.col("part_hits") - F.coalesce("full_hits", F.lit(0))
    return b.select(*KEY, "w", gain.alias("gain_hits"), "bound_hits", ((gain >= 0) & (gain <= F.col("bound_hits"))).alias("holds"))


def ratio_per_candidate(cands: DataFrame, edges: DataFrame, mu: float = 0.1) -> DataFrame:
    """Union over shared trials for every candidate, the break-even ratio and whether it is passed."""
    mass = cut(union_mass(cands, residuals(cands, edges)), "mass")
    n = mass.agg(F.count(F.lit(1)).alias("n"))
    pe, s = F.col("p_exist_num") / 1e16, F.col("s_num").cast("double") / 1e16
    ratio = pe * s * (pe / mu - 1)
    even = F.lit(1.0) / F.col("n")
    return mass.crossJoin(F.broadcast(n)).select(*KEY, "w", ratio.alias("ratio"), even.alias("break_even"), (ratio > even).alias("above"))


def ratio_report(per_candidate: DataFrame) -> DataFrame:
    """Candidates, mean ratio, share above break-even and how many have the same ratio as another."""
    r = per_candidate.withColumn("_r", F.floor(F.col("ratio") * 1e9 + 0.5))
    dup = F.count(F.lit(1)).over(Window.partitionBy("_r"))
    return r.withColumn("_d", dup).agg(F.count(F.lit(1)).alias("candidates"), F.avg("ratio").alias("mean_ratio"), F.avg(F.col("above").cast("int")).alias("share_above"), F.count_if(F.col("_d") > 1).alias("same_ratio"))


def topk_scatter(top: DataFrame) -> DataFrame:
    """Of a short list: distinct vertices, pairs that share an edge, and clusters joined by common vertices."""
    t = top.select(F.concat_ws("-", *KEY).alias("b"), *KEY)
    v = t.select("b", F.explode(F.array(F.concat(F.lit("l"), "l1"), F.concat(F.lit("l"), "l2"), F.concat(F.lit("r"), "r1"), F.concat(F.lit("r"), "r2"))).alias("v"))
    e = t.select("b", F.explode(F.array(*[F.concat_ws(":", x, y) for x in ("l1", "l2") for y in ("r1", "r2")])).alias("e"))
    f = e.select(F.col("b").alias("b2"), "e")
    sharing = e.join(f, "e").where("b < b2").select("b", "b2").distinct().agg(F.count(F.lit(1)).alias("pairs_sharing_edge"))
    links = v.join(v.select(F.col("b").alias("b2"), "v"), "v").select("b", "b2").distinct()
    label = t.select("b", F.col("b").alias("c"))
    for _ in range(4):  # a path over ten butterflies is spanned by squaring four times
        step = links.join(label.select(F.col("b").alias("b2"), "c"), "b2").groupBy("b").agg(F.min("c").alias("c"))
        label = cut(step, "labels")
        links = cut(links.join(links.select(F.col("b").alias("b2"), F.col("b2").alias("b3")), "b2").select("b", F.col("b3").alias("b2")).distinct(), "links")
    return v.agg(F.count_distinct("v").alias("vertices")).crossJoin(sharing).crossJoin(label.agg(F.count_distinct("c").alias("clusters")))


def group_contrast(top_a: DataFrame, edges_a: DataFrame, top_b: DataFrame, edges_b: DataFrame) -> DataFrame:
    """Average weight and probability of the edges of two top lists, and the ratio of the averages."""
    out = None
    for name, top, edges in (("a", top_a, edges_a), ("b", top_b, edges_b)):
        used = top.select(F.explode(F.array(*[F.struct(F.col(x).alias("l"), F.col(y).alias("r")) for x in ("l1", "l2") for y in ("r1", "r2")])).alias("e")).select("e.*").distinct()
        one = used.join(edges, ["l", "r"]).agg(F.sum("w").alias(f"w_{name}"), F.sum("p_bp").alias(f"p_{name}"), F.count(F.lit(1)).alias(f"edges_{name}"))
        out = one if out is None else out.crossJoin(one)
    avg = lambda c, n: F.col(f"{c}_{n}") / F.col(f"edges_{n}")
    return out.select("edges_a", "edges_b", (avg("w", "a") / avg("w", "b")).alias("weight_ratio"), (avg("p", "a") / avg("p", "b")).alias("prob_ratio"))


def measure(spark, fn, limit_s: float = 14_400) -> dict:
    """Cost of ``fn()``, a DataFrame that is counted: rows, wall seconds, whether it finished, and what its Spark stages
    measured (bytes of the largest task, shuffled bytes, executor CPU seconds). At the limit its jobs are cancelled and the
    row says so: rows is null and seconds are those of the limit."""
    group, got = f"measure-{uuid.uuid4().hex}", {}

    def work():
        spark.sparkContext.setJobGroup(group, "measured", True)
        try:
            got["rows"] = fn().count()
        except Exception as error:  # noqa: BLE001 - told below, unless it is our own cancelling
            got["error"] = error

    began = time.time()
    thread = InheritableThread(target=work)
    thread.start()
    thread.join(limit_s)
    late = thread.is_alive()
    while thread.is_alive():  # jobs that start meanwhile are cancelled too
        spark.sparkContext.cancelJobGroup(group)
        thread.join(0.5)
    took = time.time() - began
    if "error" in got and not late:
        raise got["error"]
    finished = not late
    return {"rows": got.get("rows") if finished else None, "seconds": took if finished else float(limit_s), "finished": finished, **_stage_costs(spark, group)}


def _stage_costs(spark, group: str) -> dict:
    """What Spark measured in the stages of a job group: the largest task's execution memory, shuffled bytes, CPU seconds."""
    sc = spark.sparkContext
    store, tracker = sc._jsc.sc().statusStore(), sc.statusTracker()
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    out = {"peak_task_bytes": 0, "shuffle_bytes": 0, "cpu_seconds": 0.0}
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                d = store.lastStageAttempt(stage)
            except Py4JJavaError:  # a stage that never ran, or that the store no longer holds
                continue
            out["peak_task_bytes"] = max(out["peak_task_bytes"], d.peakExecutionMemory())
            out["shuffle_bytes"] += d.shuffleWriteBytes()
            out["cpu_seconds"] += d.executorCpuTime() / 1e9
    return out


COST = "workload string, method string, trials bigint, rows bigint, seconds double, finished boolean, peak_task_bytes bigint, shuffle_bytes bigint, cpu_seconds double"


def cost_table(spark, runs, limit_s: float = 14_400) -> DataFrame:
    """Cost rows of runs (workload, method, trials, function), one after the other; a run beyond the limit did not finish."""
    rows = []
    for workload, method, trials, fn in runs:
        m = measure(spark, fn, limit_s)
        rows.append((workload, method, trials, *(m[k] for k in ("rows", "seconds", "finished", "peak_task_bytes", "shuffle_bytes", "cpu_seconds"))))
    return spark.createDataFrame(rows, COST)


def memory_report(costs: DataFrame, edges: DataFrame) -> DataFrame:
    """(method, graph_bytes, peak_task_bytes, shuffle_bytes): measured bytes of each run beside those of the graph's own rows."""
    graph = edges.agg((F.count(F.lit(1)) * 44).alias("graph_bytes"))  # five longs and an int a row
    return costs.select("method", "peak_task_bytes", "shuffle_bytes").crossJoin(F.broadcast(graph))


def key_nearest(leaders: DataFrame, p: float) -> tuple | None:
    """Ids of the butterfly whose estimate is nearest p (one row reaches the driver)."""
    row = leaders.orderBy(F.abs(F.col("p_hat") - F.lit(p)), F.desc("w"), *KEY).select(*KEY).first()
    return tuple(row) if row else None


def prepare_share(spark, edges: DataFrame, points=(0, 25, 50, 75, 100), n_prepare: int = 100, n_sample: int = 20_000, coin: str = "fast") -> DataFrame:
    """(percent, preparing_seconds, sampling_seconds): time of the two phases after each share of the sampling trials."""
    from .plans.candidates import collect_candidates
    from .plans.shared_estimator import shared_trial_estimate_bits

    held = {}

    def prepare():
        held["c"] = cut(collect_candidates(edges, n_prepare, coin=coin), "candidates")
        return held["c"]

    first = measure(spark, prepare)["seconds"]
    rows = []
    for p in points:
        n = n_sample * p // 100
        rows.append((p, first, measure(spark, lambda n=n: shared_trial_estimate_bits(held["c"], edges, n, coin=coin))["seconds"] if n else 0.0))
    return spark.createDataFrame(rows, "percent int, preparing_seconds double, sampling_seconds double")


def speedups(costs: DataFrame) -> DataFrame:
    """(workload, method, trials, seconds, finished) -> how many times faster each method is than each other on the same
    workload, by seconds a trial; a slow method that did not finish gives a lower bound (``at_least``)."""
    costs = costs.select("workload", "method", (F.col("seconds") / F.col("trials")).alias("seconds"), "finished")
    a, b = costs.select("workload", F.col("method").alias("slow"), F.col("seconds").alias("s1"), (~F.col("finished")).alias("at_least")), costs.where("finished").select("workload", F.col("method").alias("fast"), F.col("seconds").alias("s2"))
    return a.join(b, "workload").where("slow <> fast").select("workload", "slow", "fast", (F.col("s1") / F.col("s2")).alias("speedup"), "at_least")
