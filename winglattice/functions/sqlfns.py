"""Functions for SQL users: bounds as SQL functions, worlds as a table function, the two-class state as an aggregate."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """ub_trials, ub_ratio, ub_capture (expressions that the optimiser inlines), possible_worlds and leader_table (table functions)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ub_trials(mu DOUBLE, eps DOUBLE, delta DOUBLE) RETURNS BIGINT RETURN cast(ceil(4 * ln(2 / delta) / (mu * eps * eps)) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ub_ratio(pe DOUBLE, s DOUBLE, mu DOUBLE) RETURNS DOUBLE RETURN pe * s * (pe / mu - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ub_capture(p DOUBLE, n BIGINT) RETURNS DOUBLE RETURN 1 - power(1 - p, n)")
    spark.udtf.register("possible_worlds", PossibleWorlds)
    spark.udtf.register("leader_table", LeaderTable)


@F.udtf(returnType="mask: bigint, edge: int, present: boolean")
class PossibleWorlds:
    """All subsets of m edges: one row for each (mask, edge)."""

    def eval(self, m: int):
        if not 0 <= m <= 18:
            raise ValueError(f"possible_worlds takes 0 to 18 edges, not {m}")
        for mask in range(1 << m):
            for e in range(m):
                yield mask, e, bool(mask >> e & 1)


@F.udtf(returnType="l1: bigint, l2: bigint, r1: bigint, r2: bigint, w: bigint, hits: bigint, n_trials: bigint, p_hat: double")
class LeaderTable:
    """Leaders of every partition of an edge table (l, r, w, p_thr) by heaviest-first trials: leader_table(TABLE(edges) PARTITION BY
    graph, trials, seed, coin). For many graphs that each fit a task; one large graph is for estimate_leaders."""

    def __init__(self):
        self.rows, self.options = [], None

    def eval(self, row, n_trials: int, seed: str, coin: str):
        self.rows.append((row["l"], row["r"], row["w"], row["p_thr"]))
        self.options = n_trials, seed, coin

    def terminate(self):
        from collections import Counter

        from winglattice.functions.coins import fast_coins
        from winglattice.plans.kernels import _portable, _trial

        if not self.rows:
            return
        n, seed, coin = self.options
        e = dict(zip(("l", "r", "w", "p_thr"), np.array(sorted(self.rows, key=lambda x: -x[2]), np.int64).T))
        e["ub"] = e["w"] + int(e["w"][:3].sum())
        hits = Counter(b for t in range(n) for b in _trial(e, seed, t, fast_coins if coin == "fast" else _portable, False, 2048, 4))
        for (x, y, p, q, w), k in hits.items():
            yield int(x), int(y), int(p), int(q), int(w), k, n, k / float(n)


class PairTopTwo:
    """The wedges of the two largest different weights of one endpoint pair; merging is associative and commutative."""

    def __init__(self):
        self.first = self.second = None
        self.first_ids: list = []
        self.second_ids: list = []

    def add(self, weight: int, mid) -> PairTopTwo:
        if self.first is None or weight > self.first:
            self.second, self.second_ids = self.first, self.first_ids
            self.first, self.first_ids = weight, [mid]
        elif weight == self.first:
            self.first_ids.append(mid)
        elif self.second is None or weight > self.second:
            self.second, self.second_ids = weight, [mid]
        elif weight == self.second:
            self.second_ids.append(mid)
        return self

    def merge(self, other: PairTopTwo) -> PairTopTwo:
        for weight, ids in ((other.first, other.first_ids), (other.second, other.second_ids)):
            for i in ids:
                self.add(weight, i)
        return self

    def best(self):
        """Weight of the pair's heaviest butterfly, or None."""
        if len(self.first_ids) > 1:
            return 2 * self.first
        return self.first + self.second if self.second_ids else None


def pair_best_function():
    """A grouped pandas aggregate: heaviest butterfly weight of a pair's wedge weights (for teaching; plans use windows)."""
    import pandas as pd

    def best(w):
        top = np.sort(w.to_numpy())[::-1][:2]
        return int(top.sum()) if len(top) == 2 else None

    best.__annotations__ = {"w": pd.Series, "return": int}
    return F.pandas_udf(best, "bigint")
