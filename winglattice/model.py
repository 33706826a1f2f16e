"""Edge tables of uncertain bipartite graphs: schema, construction, validation and precision presets.

An edge has ids l and r on its two sides, an integer weight w and a probability of p_bp basis points. p_thr is the same
probability on the 48-bit scale that coins use. Everything that two engines compare is an integer.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField(n, T.IntegerType() if n == "p_bp" else T.LongType(), False) for n in ("edge_id", "l", "r", "w", "p_bp", "p_thr")])
SIDE = 1 << 32  #: edge_id = l * SIDE + r, for ids below SIDE
BP = 10_000
COIN_BITS = 48


def edge_key(l: Column, r: Column) -> Column:
    return (l * F.lit(SIDE) + r).cast("long")


def make_edges(df: DataFrame, l: str = "l", r: str = "r", w: str = "w", p: str = "p_bp") -> DataFrame:
    """Canonical edges from columns that hold ids, an integer weight and basis points. Rows are taken as they are: no shuffle."""
    base = df.select(*[F.col(c).cast("long").alias(a) for c, a in ((l, "l"), (r, "r"), (w, "w"))], F.col(p).cast("int").alias("p_bp"))
    return base.select(
        edge_key(F.col("l"), F.col("r")).alias("edge_id"), "l", "r", "w", "p_bp",
        F.expr(f"p_bp * {1 << COIN_BITS} div {BP}").alias("p_thr"),
    )


def literal_edges(spark, rows) -> DataFrame:
    """Edges from (l, r, w, probability) tuples."""
    return make_edges(spark.createDataFrame([(l, r, w, round(p * BP)) for l, r, w, p in rows], "l bigint, r bigint, w bigint, p_bp int"))


def validate_edges(edges: DataFrame) -> dict:
    """Counts of faults, in one pass and one grouped count; raises ValueError on any."""
    bad = F.col("l").isNull() | F.col("r").isNull() | F.col("w").isNull() | F.col("p_bp").isNull()
    out_of_range = ~F.col("p_bp").between(1, BP)
    ids = ~(F.col("l").between(0, SIDE - 1) & F.col("r").between(0, SIDE - 1))
    got = edges.agg(
        F.count(F.lit(1)).alias("edges"), F.count_if(bad).alias("nulls"), F.count_if(out_of_range).alias("p_out_of_range"), F.count_if(ids).alias("ids_out_of_range")
    ).first().asDict()
    got["duplicates"] = edges.groupBy("l", "r").count().where("count > 1").count()
    faults = {k: v for k, v in got.items() if k != "edges" and v}
    if faults:
        raise ValueError(f"invalid edges: {faults}")
    return got


def trials_required(mu: float, eps: float, delta: float) -> int:
    """Trials that give relative error eps with confidence 1 - delta at probability mu."""
    if not (0 < mu <= 1 and eps > 0 and 0 < delta < 1):
        raise ValueError(f"need 0 < mu <= 1, eps > 0, 0 < delta < 1; got {mu}, {eps}, {delta}")
    return math.ceil(4 * math.log(2 / delta) / (mu * eps * eps))


@dataclass(frozen=True)
class Precision:
    mu: float = 0.05
    eps: float = 0.1
    delta: float = 0.1
    n_trials: int | None = None
    n_prepare: int = 100

    @property
    def trials(self) -> int:
        return self.n_trials or trials_required(self.mu, self.eps, self.delta)

    @classmethod
    def paper_default(cls) -> Precision:
        return cls(n_trials=20_000, n_prepare=100)

    @classmethod
    def strict(cls) -> Precision:
        """The bound itself, and the preparing trials that miss a P = mu butterfly with probability .005 at most."""
        return cls(n_trials=trials_required(0.05, 0.1, 0.1), n_prepare=104)


#: Trials by method and phase: (method, preparing, sampling); None stands for a number per candidate.
TRIAL_PRESETS = [("priority_wedge", 0, 20_000), ("heaviest_first", 0, 20_000), ("two_phase_union", 100, None), ("two_phase_shared", 100, 20_000)]
