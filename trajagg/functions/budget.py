"""Sampling budgets from guarantees: with B draws of n leaves, each leaf adding at most delta, the estimate is off by more than eps with probability
at most 2 exp(-2 B eps^2 / (n delta)^2).  Each function is the same bound solved for another quantity, as a plain number or as a column."""

from __future__ import annotations

import math

from pyspark.sql import functions as F


def check(eps: float | None = None, alpha: float | None = None, budget: int | None = None) -> None:
    if eps is not None and not eps > 0:
        raise ValueError("eps must be positive")
    if alpha is not None and not 0 < alpha <= 1:
        raise ValueError("alpha must lie in (0, 1]")
    if budget is not None and budget < 1:
        raise ValueError("a budget is at least one draw")


def required_budget(n: float, delta: float, eps: float, alpha: float) -> int:
    check(eps, alpha)
    return max(1, math.ceil(math.log(2 / alpha) * (delta * n) ** 2 / (2 * eps * eps)))


def tail_bound(n: float, delta: float, budget: int, eps: float) -> float:
    check(eps, budget=budget)
    return min(1.0, 2 * math.exp(-2 * budget * (eps / (n * delta)) ** 2))


def error_bound(n: float, delta: float, budget: int, alpha: float) -> float:
    check(alpha=alpha, budget=budget)
    return delta * n * math.sqrt(math.log(2 / alpha) / (2 * budget))


def confidence(n: float, delta: float, budget: int, eps: float) -> float:
    return 1 - tail_bound(n, delta, budget, eps)


def exact_budget_column(n, delta, eps, alpha):
    """The budget before it is rounded up."""
    return F.ln(2 / alpha) * F.pow(delta * n, 2) / (2 * eps * eps)


def required_budget_column(n, delta, eps, alpha):
    return F.greatest(F.lit(1), F.ceil(exact_budget_column(n, delta, eps, alpha))).cast("long")


def tail_bound_column(n, delta, budget, eps):
    return F.least(F.lit(1.0), 2 * F.exp(-2 * budget * F.pow(eps / (n * delta), 2)))


def error_bound_column(n, delta, budget, alpha):
    return delta * n * F.sqrt(F.ln(2 / alpha) / (2 * budget))
