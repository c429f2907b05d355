"""Confidence widths of averages of bounded samples, as columns and as numbers.

Published inequalities. ``p`` is the chance of failure, ``ln_p`` the
logarithm ln(3 / p) where p itself would underflow.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def empirical_bernstein(s2: Column, n: Column, rng: Column, ln_p: Column | float) -> Column:
    """From the samples' own spread: sqrt(2 s2 ln(3/p) / n) + 3 R ln(3/p) / n."""
    ln = ln_p if isinstance(ln_p, Column) else F.lit(ln_p)
    return F.sqrt(2 * s2 * ln / n) + 3 * rng * ln / n


def bernstein(var: Column, n: Column, rng: Column, p: float) -> Column:
    """From a known variance."""
    ln = math.log(2 / p)
    return F.sqrt(2 * var * F.lit(ln) / n) + 2 * rng * F.lit(ln) / (3 * n)


def chernoff(mean: Column, n: Column, p: float) -> Column:
    """From the mean alone, for samples in [0, 1]: variance is bounded by the mean."""
    ln = math.log(2 / p)
    return F.sqrt(3 * mean * F.lit(ln) / n)


def log_failure(n: int, n_walks: float, exponent: int = 3) -> float:
    """ln(3/p) for p = 1 / (n^exponent ln^2 walks): few enough for all nodes and doubling rounds."""
    return math.log(3) + exponent * math.log(max(n, 2)) + 2 * math.log(math.log(max(n_walks, 3)))


def half_width(s2: Column, n_walks: Column, r_sum: Column, r_max: Column, n: int, kind: str, alpha: float, exponent: int, range_mode: str) -> Column:
    """Width of the walk part of an estimate: spread and range are in units of one walk times r_sum.

    The range is what one walk can score: the largest reverse residue, and,
    for walks that score every visit, up to 1 + sqrt(1 - alpha) times it.
    """
    top = F.lit(1.0) if range_mode == "paper" else r_max * (1 + math.sqrt(1 - alpha) if kind == "discount" else 1.0)
    ln = F.lit(math.log(3) + exponent * math.log(max(n, 2))) + 2 * F.log(F.log(F.greatest(n_walks.cast("double"), F.lit(3.0))))
    return r_sum * empirical_bernstein(s2, n_walks, top, ln)
