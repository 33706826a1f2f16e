"""From world winners to leader estimates, and the choice of the best k."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .structure import KEY



def leaders_from_winners(winners: DataFrame, n_trials: int) -> DataFrame:
    """(l1, l2, r1, r2, w, hits, n_trials, p_hat): the share of trials that each butterfly wins."""
    return winners.groupBy(*KEY, "w").agg(F.count(F.lit(1)).alias("hits")).select(
        *KEY, "w", "hits", F.lit(n_trials).cast("long").alias("n_trials"), (F.col("hits") / F.lit(float(n_trials))).alias("p_hat")
    )


def top_k(leaders: DataFrame, k: int) -> DataFrame:
    """The k best by estimate; ties go to the heavier butterfly, then to the smaller ids."""
    if k < 1:
        raise ValueError(f"k must be 1 or more, not {k}")
    return leaders.orderBy(F.desc("p_hat"), F.desc("w"), *KEY).limit(k)


def leader(leaders: DataFrame) -> DataFrame:
    """The best one, by a single aggregate instead of a sort."""
    order = F.struct("p_hat", "w", *[(-F.col(c)).alias(c) for c in KEY])
    row = F.struct(*leaders.columns)
    return leaders.agg(F.max_by(row, order).alias("b")).where("b is not null").select("b.*")
