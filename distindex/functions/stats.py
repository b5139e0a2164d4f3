"""Student t quantiles for batch means."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def _two_sided(t: float, df: int) -> float:
    """Probability that a t variable with whole degrees of freedom lies within +-t (closed trigonometric form)."""
    a = math.atan(t / math.sqrt(df))
    c = math.cos(a) ** 2
    term, total = 1.0, 0.0
    if df % 2:
        if df > 1:
            term = total = 1.0
            for k in range(3, df - 1, 2):
                term *= c * (k - 1) / k
                total += term
            return 2 / math.pi * (a + math.sin(a) * math.cos(a) * total)
        return 2 * a / math.pi
    total = 1.0
    for k in range(2, df, 2):
        term *= c * (k - 1) / k
        total += term
    return math.sin(a) * total


def t_quantile(df: int, level: float = 0.90) -> float:
    """The t with probability ``level`` between -t and t."""
    if df < 1:
        return math.inf
    lo, hi = 0.0, 1e4
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if _two_sided(mid, df) < level else (lo, mid)
    return lo


def t_quantile_column(df: Column, level: float = 0.90, exact: int = 60) -> Column:
    """As a column: a table up to ``exact`` degrees of freedom, the last entry beyond (off by less than 1.5 %)."""
    table = F.array(*[F.lit(t_quantile(k, level)) for k in range(1, exact + 1)])
    return F.when(df >= 1, F.element_at(table, F.least(df, F.lit(exact)).cast("int")))
