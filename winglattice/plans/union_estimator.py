"""Coverage sampling of the union of heavier rivals, an independent run for every candidate.

A draw picks a rival by its share of the rivals' total probability, takes a world in which the edges that this rival needs
exist, and counts if no earlier rival's need is met there too. The fraction of such draws times the total is the probability
that some rival is present; a candidate without rivals needs no draw.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.coins import draw_numbers
from .candidates import residuals, union_mass
from .lineage import cut
from .structure import KEY

BUDGETS = ("fixed", "mu_floor", "pilot")


def union_budget(mass: DataFrame, budget: str = "fixed", n_trials: int = 1000, mu: float = 0.05, eps: float = 0.1, delta: float = 0.1, n_min: int = 100, n_max: int | None = None, pilot: DataFrame | None = None) -> DataFrame:
    """``mass`` with n_i, each candidate's draws: a fixed number, or the trial ratio times the shared bound with a floor, at a
    given probability mu or at a pilot estimate of each candidate (at least mu / 10). ``n_max`` gives up the precision of the
    candidates that need more; ``n_need`` tells what they need."""
    if budget not in BUDGETS:
        raise ValueError(f"budget must be one of {BUDGETS}, not {budget!r}")
    if budget == "fixed":
        n = F.lit(n_trials).cast("long")
    else:
        at = F.lit(mu)
        if budget == "pilot":
            if pilot is None:
                raise ValueError("budget 'pilot' needs pilot estimates (l1, l2, r1, r2, p_hat)")
            mass = mass.join(pilot.select(*KEY, F.col("p_hat").alias("_pilot")), KEY, "left")
            at = F.greatest(F.coalesce("_pilot", F.lit(mu)), F.lit(mu / 10))
        pe, s = F.col("p_exist_num") / 1e16, F.col("s_num").cast("double") / 1e16
        base = 4 * math.log(2 / delta) / (eps * eps)
        n = F.greatest(F.ceil(pe * s * (pe / at - 1) * base / at), F.lit(n_min)).cast("long")
    need = F.when(F.col("s_num") > 0, n).otherwise(F.lit(0).cast("long"))
    out = mass.withColumn("n_need", need).withColumn("n_i", F.col("n_need") if n_max is None else F.least("n_need", F.lit(n_max).cast("long")))
    return out.drop("_pilot")


def _good_draws(mass: DataFrame, res: DataFrame, seed: str) -> DataFrame:
    """(cid, trial) of the draws in which the rival picked is the first one present."""
    trials = mass.where("n_i > 0").select("cid", "s_num", F.explode(F.expr("sequence(0L, n_i - 1)")).alias("trial"))
    stream = F.concat(F.lit(f"{seed}u|"), F.col("cid"))
    u = F.conv(F.substring(F.md5(F.concat_ws("|", stream, F.col("trial").cast("string"), F.lit("draw"))), 1, 12), 16, 10).cast("decimal(38,0)")
    two48 = F.lit(1 << 48).cast("decimal(16,0)")
    picked = (
        trials.withColumn("u", (u.cast("decimal(15,0)") * F.col("s_num").cast("decimal(22,0)")))
        .join(res.select("cid", "rank", "need", F.col("lo").cast("decimal(21,0)").alias("lo"), F.col("hi").cast("decimal(21,0)").alias("hi")), "cid")
        .where((F.col("u") >= F.col("lo") * two48) & (F.col("u") < F.col("hi") * two48))
        .select("cid", "trial", F.col("rank").alias("drawn"), F.transform("need", lambda e: e["edge_id"]).alias("forced"))
    )
    earlier = res.select("cid", "rank", F.explode("need").alias("e")).select("cid", "rank", "e.*")
    flips = _coin_text(F.concat(F.lit(f"{seed}u|"), F.col("cid")))
    holds = F.array_contains("forced", F.col("edge_id")) | (flips < F.col("p_thr"))
    met = (
        picked.join(earlier, "cid").where("rank < drawn").groupBy("cid", "trial", "rank").agg(F.every(holds).alias("met"))
        .where("met").select("cid", "trial").distinct()
    )
    return picked.join(met, ["cid", "trial"], "left_anti").select("cid", "trial")


def union_estimate(cands: DataFrame, edges: DataFrame, budget: str = "fixed", n_trials: int = 1000, seed: str = "42", kind: str = "portable", **options) -> DataFrame:
    """(l1, l2, r1, r2, w, n_i, cnt, s, p_exist, p_raw, p_hat); p_hat is p_raw held between 0 and p_exist."""
    res = cut(residuals(cands, edges), "residuals")
    mass = cut(union_budget(union_mass(cands, res), budget, n_trials, **options), "mass")
    good = union_kernel(mass, res, seed) if kind == "fast" else _good_draws(mass, res, seed).groupBy("cid").agg(F.count(F.lit(1)).alias("cnt"))
    pe, s = F.col("p_exist_num") / 1e16, F.col("s_num").cast("double") / 1e16
    frac = F.when(F.col("n_i") > 0, F.col("cnt") / F.col("n_i")).otherwise(F.lit(0.0))
    out = mass.join(good, "cid", "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))
    raw = (F.lit(1.0) - frac * s) * pe
    return out.select(*KEY, "w", "n_i", "cnt", s.alias("s"), pe.alias("p_exist"), raw.alias("p_raw"), F.greatest(F.lit(0.0), F.least(pe, raw)).alias("p_hat"))


def _coin_text(stream):
    text = F.concat_ws("|", stream, F.col("trial").cast("string"), F.col("l").cast("string"), F.col("r").cast("string"))
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def union_trace(cands: DataFrame, edges: DataFrame, key: tuple, checkpoints: list[int], seed: str = "42") -> DataFrame:
    """(n, cnt, p_raw): the running estimate of one candidate after its first n draws. Draws are nested."""
    res = cut(residuals(cands, edges), "residuals")
    mass = union_budget(union_mass(cands, res), "fixed", max(checkpoints)).where(" and ".join(f"{c} = {int(v)}" for c, v in zip(KEY, key)))
    mass = cut(mass, "mass")
    good = _good_draws(mass, res, seed).agg(*[F.count_if(F.col("trial") < n).alias(f"c{n}") for n in checkpoints])
    rows = F.explode(F.array(*[F.struct(F.lit(n).cast("long").alias("n"), F.col(f"c{n}").alias("cnt")) for n in checkpoints]))
    pe, s = F.col("p_exist_num") / 1e16, F.col("s_num").cast("double") / 1e16
    return good.select(rows.alias("x")).select("x.*").crossJoin(F.broadcast(mass.select(pe.alias("pe"), s.alias("s")))).select("n", "cnt", ((F.lit(1.0) - F.col("cnt") / F.col("n").cast("double") * F.col("s")) * F.col("pe")).alias("p_raw"))


DRAWS = 20_000  #: draws of one candidate that one task makes


def _count_first(pdf, seed: str):
    """Good draws of one block of one candidate: rivals are tried in order, on the draws that no earlier one has met."""
    import zlib

    pdf = pdf.sort_values("rank")
    cid = pdf["cid"].iloc[0]
    ids = sorted({e for x in pdf["ids"] for e in x})
    slot = {e: i for i, e in enumerate(ids)}
    thr = np.zeros(len(ids), np.int64)
    for x, t in zip(pdf["ids"], pdf["thr"]):
        thr[[slot[e] for e in x]] = t
    needs = [np.array([slot[e] for e in x], np.int64) for x in pdf["ids"]]
    share = np.cumsum([float(x) for x in pdf["num"]])
    first = int(pdf["block"].iloc[0]) * DRAWS
    trials = np.arange(first, min(first + DRAWS, int(pdf["n_i"].iloc[0])), dtype=np.int64)
    stream = f"{seed}u|{zlib.crc32(cid.encode())}"
    u = draw_numbers(stream, trials, np.full(1, -1, np.int64))[:, 0].astype(float) / (1 << 48)
    drawn = np.searchsorted(share, u * share[-1], "right").clip(max=len(needs) - 1)
    world = draw_numbers(stream, trials, np.array(ids, np.int64)) < thr
    alive = np.ones(len(trials), bool)
    for k, need in enumerate(needs):
        at = np.flatnonzero(alive & (drawn > k))
        if not len(at):
            break
        forced = np.array([np.isin(need, needs[j]) for j in range(len(needs))])[drawn[at]]
        alive[at[(world[np.ix_(at, need)] | forced).all(1)]] = False
    return cid, int(alive.sum())


def union_kernel(mass: DataFrame, res: DataFrame, seed: str = "42") -> DataFrame:
    """(cid, cnt): good draws by numpy, a block of one candidate's draws a task; coins are hashes of (seed, candidate, draw, edge)."""
    blocks = mass.where("n_i > 0").select("cid", "n_i", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("n_i") - 1) / DRAWS))).alias("block"))
    rivals = res.select("cid", "rank", F.col("num").cast("double").alias("num"), F.transform("need", lambda e: e["edge_id"]).alias("ids"), F.transform("need", lambda e: e["p_thr"]).alias("thr"))

    def run(pdf):
        import pandas as pd

        cid, cnt = _count_first(pdf, seed)
        return pd.DataFrame({"cid": [cid], "cnt": [cnt]})

    return rivals.join(blocks, "cid").groupBy("cid", "block").applyInPandas(run, "cid string, cnt bigint").groupBy("cid").agg(F.sum("cnt").alias("cnt"))
