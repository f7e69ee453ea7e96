"""Smoothing of probabilities towards a background, and joints of two items."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Share of the background; the method leaves it open.
LAMBDA = 0.01
#: What a probability of 0 counts as in a logarithm.
TINY = 1e-300


def checked(lam: float) -> float:
    if not 0 < lam < 1:
        raise ValueError("lambda must lie between 0 and 1")
    return lam


def smooth(p: Column, u: Column, lam: float = LAMBDA) -> Column:
    """A share lam of the background u, the rest p."""
    return F.lit(checked(lam)) * u + F.lit(1 - lam) * p


def joint(p_i: Column, p_j: Column, p_ij: Column) -> Column:
    """The four probabilities of two items from their singles and the pair, by inclusion and exclusion."""
    return F.struct(p_ij.alias("p11"), (p_i - p_ij).alias("p10"), (p_j - p_ij).alias("p01"), (F.lit(1.0) - p_i - p_j + p_ij).alias("p00"))


def smooth_joint(p: Column, u: Column, lam: float = LAMBDA) -> Column:
    return F.struct(*[smooth(p[k], u[k], lam).alias(k) for k in ("p11", "p10", "p01", "p00")])


def log_ratio(p: Column, q: Column) -> Column:
    """p ln(p / q), and 0 where p is 0. A q of 0 (a background of 0 or 1 leaves some) counts as TINY."""
    return F.when(p > 0, p * F.ln(p / F.greatest(q, F.lit(TINY)))).otherwise(F.lit(0.0))
