"""Log-gamma as a column expression and over arrays, and the complexity measures of the samplers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def lgamma(x: Column) -> Column:
    """ln of the gamma function for x > 0: a shift by 8 and Stirling's series with four corrections."""
    shift = F.ln(x)
    for i in range(1, 8):
        shift = shift + F.ln(x + float(i))
    y = x + 8.0
    r = F.lit(1.0) / (y * y)
    series = (F.lit(1.0 / 12) - r * (F.lit(1.0 / 360) - r * (F.lit(1.0 / 1260) - r * F.lit(1.0 / 1680)))) / y
    return (y - 0.5) * F.ln(y) - y + 0.9189385332046727 + series - shift


def lgamma_of(x) -> np.ndarray:
    """lgamma of numbers > 0 by the same series."""
    x = np.asarray(x, dtype=np.float64)
    product, y = x.copy(), x + 8.0
    for i in range(1, 8):
        product = product * (x + i)
    r = 1.0 / (y * y)
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + (1.0 / 12 - r * (1.0 / 360 - r * (1.0 / 1260 - r / 1680))) / y - np.log(product)


def digamma_of(x) -> np.ndarray:
    """Derivative of lgamma for numbers > 0: a shift by 8 and the asymptotic series."""
    x = np.asarray(x, dtype=np.float64)
    y, shift = x + 8.0, np.zeros_like(x)
    for i in range(8):
        shift = shift + 1.0 / (x + i)
    r = 1.0 / (y * y)
    return np.log(y) - 0.5 / y - r * (1.0 / 12 - r * (1.0 / 120 - r * (1.0 / 252 - r * (1.0 / 240 - r / 132)))) - shift


def sa_cost(length: Column, topics: Column) -> Column:
    """Entries that a sparsity-aware sampler traverses for a token."""
    return F.least(length, topics)


def mh_cost(steps: Column) -> Column:
    """Proposals that a Metropolis-Hastings sampler makes for a token."""
    return steps


def complexity_ratio(doc_topics: Column, acceptance: Column) -> Column:
    """Traversal of a sparsity-aware sampler over the proposals one accepted draw takes."""
    return doc_topics * acceptance


def steps_for(proposed: Column, accepted: Column, cap: int) -> Column:
    """Proposals needed for one expected acceptance, capped."""
    return F.when(accepted <= 0, F.lit(cap)).otherwise(F.least(F.lit(cap), F.ceil(proposed / accepted))).cast("int")


def mixing_time_bound(eps: Column, pi_min: Column, gap: Column) -> Column:
    """Upper bound on the steps to distance eps of a chain with this spectral gap."""
    return F.ln(1.0 / (eps * pi_min)) / gap
