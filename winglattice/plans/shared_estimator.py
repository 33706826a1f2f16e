"""Shared trials over candidates: one lazily flipped world serves all of them.

A coin is a function of its edge, so flipping only candidate edges is flipping lazily. In rows, a trial's winners are the
present candidates of its largest weight. In bits, 64 trials are one word: a candidate is the AND of its edges' words and wins
where no strictly heavier candidate's word has a bit.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.coins import flip, present
from .candidates import candidate_edges
from .structure import KEY, heaviest_of


MAX_BROADCAST = 200_000  #: candidates that are broadcast, about 30 MB; more are joined by shuffles


def _hint(cands: DataFrame):
    """A function that marks a table of a few rows a candidate for broadcast, if the candidates are few enough."""
    return F.broadcast if cands.count() <= MAX_BROADCAST else (lambda df: df)


def _leaders(cands: DataFrame, hits: DataFrame, n_trials: int) -> DataFrame:
    h = F.coalesce("hits", F.lit(0)).cast("long")
    return cands.join(hits, "cid", "left").select(*KEY, "w", h.alias("hits"), F.lit(n_trials).cast("long").alias("n_trials"), (h / F.lit(float(n_trials))).alias("p_hat"))


def shared_winners(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", stream: str = "e") -> DataFrame:
    ce, small = candidate_edges(cands, edges), _hint(cands)
    there = flip(ce.select("edge_id", "l", "r", "p_thr").distinct(), n_trials, f"{seed}{stream}", coin).select("trial", "edge_id")
    full = there.join(small(ce.select("cid", "edge_id")), "edge_id").groupBy("trial", "cid").count().where("count = 4")
    return heaviest_of(full.join(small(cands.select("cid", *KEY, "w")), "cid")).select("trial", "cid", *KEY, "w")


def shared_trial_estimate(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", stream: str = "e") -> DataFrame:
    """Leader estimates of all candidates, those that never won included."""
    won = shared_winners(cands, edges, n_trials, seed, coin, stream).groupBy("cid").agg(F.count(F.lit(1)).alias("hits"))
    return _leaders(cands, won, n_trials)


def edge_words(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str, coin: str) -> DataFrame:
    """(edge_id, block, word): bit t of a word tells whether the edge exists in trial 64 * block + t."""
    e = candidate_edges(cands, edges).select("edge_id", "l", "r", "p_thr").distinct()
    blocks = (n_trials + 63) // 64
    word = e.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    bits = word.withColumn("bit", F.explode(F.sequence(F.lit(0), F.lit(63)))).withColumn("trial", F.col("block") * 64 + F.col("bit")).where(F.col("trial") < n_trials)
    one = F.when(present(seed, coin), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))).otherwise(F.lit(0).cast("long"))
    return bits.groupBy("edge_id", "block").agg(F.bit_or(one).alias("word"))


def shared_words(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str, coin: str) -> DataFrame:
    """(cid, w, block, word): the trials of each block in which all edges of a candidate exist."""
    small = _hint(cands)
    words = edge_words(cands, edges, n_trials, seed, coin)
    own = words.join(small(candidate_edges(cands, edges).select("cid", "edge_id")), "edge_id").groupBy("cid", "block").agg(F.bit_and("word").alias("word"))
    return own.join(small(cands.select("cid", "w")), "cid")


def shared_trial_estimate_bits(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", stream: str = "e") -> DataFrame:
    there = shared_words(cands, edges, n_trials, f"{seed}{stream}", coin)
    heavier = Window.partitionBy("block").orderBy(-F.col("w")).rangeBetween(Window.unboundedPreceding, -1)
    ranked = there.withColumn("over", F.coalesce(F.bit_or("word").over(heavier), F.lit(0).cast("long")))
    won = ranked.groupBy("cid").agg(F.sum(F.bit_count(F.col("word").bitwiseAND(F.bitwise_not("over")))).alias("hits"))
    return _leaders(cands, won, n_trials)


def shared_work(cands: DataFrame, edges: DataFrame, n_trials: int, seed: str = "42", coin: str = "portable", stream: str = "e") -> DataFrame:
    """(l1, l2, r1, r2, w, tested, skipped): trials in which a walk by falling weight comes to the candidate, and in which it has
    ended before, at a heavier candidate that is present."""
    there = shared_words(cands, edges, n_trials, f"{seed}{stream}", coin)
    heavier = Window.partitionBy("block").orderBy(-F.col("w")).rangeBetween(Window.unboundedPreceding, -1)
    skipped = F.sum(F.bit_count(F.coalesce("over", F.lit(0).cast("long"))))
    by = there.withColumn("over", F.bit_or("word").over(heavier)).groupBy("cid").agg(skipped.alias("skipped"))
    return cands.join(by, "cid").select(*KEY, "w", (F.lit(n_trials) - F.col("skipped")).alias("tested"), "skipped")


def walk(cands: DataFrame, edges: DataFrame, trial: int, seed: str = "42", coin: str = "portable", stream: str = "e") -> DataFrame:
    """One trial step by step: each candidate by falling weight with tested (not below the best so far), present, wins."""
    there = shared_presence(cands, edges, trial, seed, coin, stream)
    before = F.max(F.when(F.col("present"), F.col("w"))).over(Window.partitionBy(F.lit(0)).orderBy(F.desc("w"), *KEY).rowsBetween(Window.unboundedPreceding, -1))
    out = there.withColumn("_best", before)
    tested = F.col("_best").isNull() | (F.col("w") >= F.col("_best"))
    return out.select(*KEY, "w", tested.alias("tested"), (tested & F.col("present")).alias("wins"))


def shared_presence(cands: DataFrame, edges: DataFrame, trial: int, seed: str, coin: str, stream: str) -> DataFrame:
    ce = candidate_edges(cands, edges).withColumn("trial", F.lit(trial).cast("long"))
    full = ce.groupBy("cid").agg(F.every(present(f"{seed}{stream}", coin)).alias("present"))
    return cands.join(full, "cid")
