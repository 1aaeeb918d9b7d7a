"""Analytic costs in tuple accesses and index look-ups, per changed base row.

a: accesses of the row-delta method to compute its delta. p: view rows per
key-delta row. x: what both methods pay at the grouping. k: rows that the other
changes create. Speedup: row-delta cost over key-delta cost.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _least(x, y):
    """Of numbers, or of columns of them: the model is asked for single settings and for whole tables."""
    if not isinstance(x, Column) and not isinstance(y, Column):
        return min(x, y)
    return F.least(*[v if isinstance(v, Column) else F.lit(v) for v in (x, y)])


def spj_speedup(a: float, p: float, conditional: bool = False) -> float:
    """Exact for changes that miss every condition; a lower bound for the others."""
    exact = (a + 2 * p) / (1 + p)
    return _least(exact, 1.0) if conditional else exact


def agg_speedup(a: float, p: float, x: float, k: float = 0.0, conditional: bool = False) -> float:
    exact = (a + x) / (1 + p + x)
    return _least(exact, (a + x) / (a + k + x)) if conditional else exact


def row_wins(a: float, p: float) -> bool:
    """Whether single-row deltas are cheaper for a change that misses the conditions."""
    return a < 1 - p


def estimate(f: float, s: float, j: int) -> tuple[float, float, float]:
    """(a, p, x) of the aggregate view by nested index loops: fan-out f, selectivity s, j joins."""
    return 1 + f + 2 * f * (j - 1), f * s, 2 * f * s
