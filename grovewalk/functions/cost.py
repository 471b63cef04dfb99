"""Work, depth and message costs as column expressions; nothing here shuffles."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x: Column | str | float) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)


def msg_cost(units, alpha, beta) -> Column:
    return _c(alpha) + _c(units) * _c(beta)


def worst_transfer(n, alpha, beta, form: str = "sum") -> Column:
    """Cost of n - 1 splits that each give all but one. form `sum`: requests and grants added up; `printed`: the closed form as printed."""
    n, a, b = _c(n), _c(alpha), _c(beta)
    if form == "sum":
        return (n - 1) * (2 * a + b) + b * n * (n - 1) / 2
    return n * (a + b) + n * a + b / 2 * (n - 1) * (n - 2)


def worst_fruitless(n, p, alpha, beta) -> Column:
    n, p = _c(n), _c(p)
    return 2 * (n - 1) * p * (p - 2) * msg_cost(1, alpha, beta)


def worst_total(n, p, alpha, beta) -> Column:
    return worst_transfer(n, alpha, beta) + worst_fruitless(n, p, alpha, beta)


def dominant_term(n, p, alpha, beta) -> Column:
    return F.when(worst_transfer(n, alpha, beta) >= worst_fruitless(n, p, alpha, beta), "transfer").otherwise("fruitless")


def depth(n, p) -> Column:
    return _c(n) / _c(p)


def parallelism(work, d) -> Column:
    return _c(work) / _c(d)


def time_bounds(work, d, p) -> tuple[Column, Column]:
    return _c(work) / _c(p), _c(work) / _c(p) + _c(d)


def split_bound(n) -> Column:
    return _c(n) - 1


def packets(size, mtu) -> Column:
    return F.greatest(F.ceil(_c(size) / _c(mtu)), F.lit(1))


def step_floor(n, p, height) -> Column:
    """No schedule needs fewer steps: the tree has to be reached level by level and shared by p workers."""
    return F.greatest(F.ceil(_c(n) / _c(p)), _c(height) + 1)
