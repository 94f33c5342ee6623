"""Privacy and error parameters, for plain numbers and for columns alike.

Every function takes floats or Spark columns; the arithmetic is the same, so a plan row and a grid of thousands of
settings are computed by one definition.
"""

from __future__ import annotations

import math
from typing import TypeVar

from pyspark.sql import Column
from pyspark.sql import functions as F

N = TypeVar("N", float, Column)


def max_amp(prior_cap: N, post_cap: N) -> N:
    """Largest amplification ratio for which a prior up to ``prior_cap`` keeps every posterior up to ``post_cap``: the
    ratio of posterior to prior odds."""
    return (post_cap / prior_cap) * ((1 - prior_cap) / (1 - post_cap))


def solve_keep(m: N, amp: N) -> N:
    """Probability that a value is kept, when the diagonal is ``amp`` times the other entries."""
    return (amp - 1) / (m - 1 + amp)


def solve_swap(m: N, amp: N) -> N:
    """Probability of one given replacement."""
    return 1 / (m - 1 + amp)


def confidence_factor(delta: float) -> float:
    """Factor of every error bound that holds with confidence 1 - ``delta``."""
    return 2 * math.sqrt(math.log(2 / delta))


def error_bound(n: N, m: N, amp: N, delta: float = 0.05) -> N:
    """Bound on a reconstructed relative frequency's error over a table of ``n`` rows."""
    root = F.sqrt(n) if isinstance(n, Column) else math.sqrt(n)
    return confidence_factor(delta) / root * (m / (amp - 1) + 1)


def min_rows(eps: N, delta: N, keep: N) -> N:
    """Rows from which the error stays below ``eps`` with confidence 1 - ``delta``."""
    log = F.log(2 / delta) if isinstance(delta, Column) else math.log(2 / delta)
    return 4 * log / (eps * eps * keep * keep)


def tail_bound(mu: N, theta: N) -> N:
    """Bound on the chance that a perturbed count leaves its mean by more than the share ``theta``."""
    x = -mu * theta * theta / 4
    return 2 * (F.exp(x) if isinstance(x, Column) else math.exp(x))


def posterior_same(amp: N, share: N) -> N:
    """Posterior of a value given that it is published: its prior odds times ``amp``."""
    return amp * share / (amp * share + 1 - share)


def posterior_other(amp: N, share_x: N, share_y: N) -> N:
    """Posterior of x given that another value y is published."""
    return share_x / (1 + (amp - 1) * share_y)


def estimate(count: N, size: N, m: N, amp: N) -> N:
    """Unbiased frequency from a published count among ``size`` rows; may be negative."""
    return ((m - 1 + amp) * count - size) / (amp - 1)


def estimate_variance(freq: N, size: N, m: N, amp: N) -> N:
    """Variance of :func:`estimate`: each row is an independent coin."""
    keep, swap = solve_keep(m, amp), solve_swap(m, amp)
    stay = keep + swap
    return (freq * stay * (1 - stay) + (size - freq) * swap * (1 - swap)) / (keep * keep)
