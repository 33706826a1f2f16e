"""Trial bounds, capture probabilities and trial ratios, as numbers and as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import trials_required

__all__ = ["trials_required", "epsilon_at", "capture_probability", "prepare_trials", "trial_ratio", "union_trials", "break_even", "union_error", "trials_col", "capture_col", "ratio_col"]


def epsilon_at(n: int, mu: float, delta: float) -> float:
    """Relative error that n trials reach."""
    return math.sqrt(4 * math.log(2 / delta) / (mu * n))


def capture_probability(p: float, n: int) -> float:
    """Chance that n preparing trials see a butterfly of leader probability p at least once."""
    return 1 - (1 - p) ** n


def prepare_trials(p: float, miss: float) -> int:
    """Preparing trials that miss it with probability ``miss`` at most."""
    return math.ceil(math.log(miss) / math.log(1 - p)) if p < 1 else 1


def trial_ratio(p_exist: float, s: float, mu: float) -> float:
    """Trials of the union estimator over those of the shared one at equal precision."""
    return p_exist * s * (p_exist / mu - 1)


def union_trials(p_exist: float, s: float, mu: float, eps: float, delta: float, floor: int = 1) -> int:
    """Trials of the union estimator for one candidate; a ratio of zero or less falls to ``floor``."""
    return max(floor, math.ceil(max(0.0, trial_ratio(p_exist, s, mu)) * 4 * math.log(2 / delta) / (mu * eps * eps)))


def break_even(n_candidates: int) -> float:
    """Ratio at which both estimators cost the same."""
    return 1 / n_candidates


def union_error(eps: float, frac: float, s: float, p_exist: float, p: float) -> float:
    """Relative error of P that a relative error eps of the union fraction causes."""
    return eps * frac * s * p_exist / p


def trials_col(mu: Column, eps: Column, delta: Column) -> Column:
    return F.ceil(F.lit(4.0) * F.ln(F.lit(2.0) / delta) / (mu * eps * eps)).cast("long")


def capture_col(p: Column, n: Column) -> Column:
    return F.lit(1.0) - F.pow(F.lit(1.0) - p, n)


def ratio_col(p_exist: Column, s: Column, mu: Column) -> Column:
    return p_exist * s * (p_exist / mu - F.lit(1.0))
