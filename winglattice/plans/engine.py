"""One call for every method."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Precision, validate_edges
from .candidates import collect_candidates
from .exact import exact_leaders
from .heaviest_first import heaviest_first_leaders
from .kernels import kernel_winners
from .leaders import leaders_from_winners, top_k
from .lineage import cut
from .priority_trials import priority_wedge_cost, priority_wedge_leaders
from .shared_estimator import shared_trial_estimate, shared_trial_estimate_bits
from .structure import pivot_costs
from .union_estimator import union_estimate

METHODS = ("exact", "priority_wedge", "heaviest_first", "heaviest_first_kernel", "two_phase_union", "two_phase_shared")


def two_phase_leaders(edges: DataFrame, n_prepare: int = 100, estimator: str = "shared", n_estimate: int = 20_000, seed: str = "42", coin: str = "portable", bits: bool = True, budget: str = "mu_floor", precision: Precision | None = None, **options) -> DataFrame:
    """Few heaviest-first trials gather candidates; probabilities are then estimated on these alone, on another stream."""
    cands = cut(collect_candidates(edges, n_prepare, seed, coin, **options), "candidates")  # by the kernel unless options say otherwise
    if estimator == "shared":
        return (shared_trial_estimate_bits if bits else shared_trial_estimate)(cands, edges, n_estimate, seed, coin)
    if estimator == "union":
        extra = {} if budget == "fixed" or precision is None else {"mu": precision.mu, "eps": precision.eps, "delta": precision.delta}
        return union_estimate(cands, edges, budget, n_estimate, seed, coin, **extra)
    raise ValueError(f"estimator must be 'shared' or 'union', not {estimator!r}")


def estimate_leaders(edges: DataFrame, method: str = "two_phase_shared", k: int = 1, precision: Precision | None = None, seed: str = "42", coin: str = "portable", n_trials: int | None = None, check: bool = False, **options) -> DataFrame:
    """The k butterflies most likely to be the heaviest present, by the method named. ``check`` validates the edges first (one
    shuffle by edge): repeated pairs, nulls, and ids that an edge id can't hold raise."""
    if method not in METHODS:
        raise ValueError(f"method must be one of {METHODS}, not {method!r}")
    if check:
        validate_edges(edges)
    precision = precision or Precision()
    n = precision.trials if n_trials is None else n_trials
    if n < 1:
        raise ValueError(f"n_trials must be 1 or more, not {n}")
    if method == "exact":
        out = exact_leaders(edges, **options).withColumnRenamed("p", "p_hat")
    elif method == "priority_wedge":
        out = priority_wedge_leaders(edges, n, seed, coin)
    elif method == "heaviest_first":
        out = heaviest_first_leaders(edges, n, seed, coin, **options)
    elif method == "heaviest_first_kernel":
        out = leaders_from_winners(kernel_winners(edges, n, seed, coin, **options), n)
    else:
        out = two_phase_leaders(edges, precision.n_prepare, method.removeprefix("two_phase_"), n, seed, coin, precision=precision, **options)
    return top_k(out, k)


def explain_cost(edges: DataFrame) -> DataFrame:
    """Predicted work of one trial: (method, side, cost); the smaller side of heaviest-first is its pivot."""
    base = priority_wedge_cost(edges).select(F.lit("priority_wedge").alias("method"), F.lit("-").alias("side"), "cost")
    return base.unionAll(pivot_costs(edges).select(F.lit("heaviest_first").alias("method"), "side", F.col("expected_deg_sq").alias("cost")))
