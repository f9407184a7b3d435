"""Quantiles, interval helpers and the merging of moments."""

from __future__ import annotations

from dataclasses import dataclass
from statistics import NormalDist

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Confidence:
    """How an interval is made.

    ``quantile``: 'two_sided' takes the (1+p)/2 quantile, 'as_printed' the p
    quantile. ``fpc`` shrinks the variance by the sampled share, so that the
    interval closes at the end. ``ddof`` 0 or 1. ``student_t`` widens small
    samples. Below ``min_units`` sampled units no interval is given.
    """

    level: float = 0.95
    quantile: str = "two_sided"
    fpc: bool = True
    ddof: int = 1
    student_t: bool = False
    min_units: int = 2

    def __post_init__(self) -> None:
        if not 0 < self.level < 1 or self.quantile not in ("two_sided", "as_printed") or self.ddof not in (0, 1):
            raise ValueError("level in (0, 1), quantile two_sided or as_printed, ddof 0 or 1")

    @property
    def z(self) -> float:
        return z_quantile(self.level, self.quantile)

    def multiplier(self, n: Column) -> Column:
        """Quantile for n units; Student's by its expansion in 1/(n-1), in built-in arithmetic."""
        if not self.student_t:
            return F.lit(self.z)
        z, v = self.z, (n - 1).cast("double")
        terms = ((z**3 + z) / 4, (5 * z**5 + 16 * z**3 + 3 * z) / 96, (3 * z**7 + 19 * z**5 + 17 * z**3 - 15 * z) / 384)
        return F.lit(z) + F.lit(terms[0]) / v + F.lit(terms[1]) / (v * v) + F.lit(terms[2]) / (v * v * v)


def z_quantile(level: float, form: str = "two_sided") -> float:
    return NormalDist().inv_cdf((1 + level) / 2 if form == "two_sided" else level)


def ci_bounds(estimate: Column, half_width: Column) -> tuple[Column, Column]:
    return estimate - half_width, estimate + half_width


def relative_interval(estimate: Column, half_width: Column) -> Column:
    """Half-width as a share of the estimate; null where the estimate is 0."""
    return half_width / F.nullif(F.abs(estimate), F.lit(0.0))


def relative_error(estimate: Column, exact: Column) -> Column:
    """Distance from the exact answer as a share of it; null where that is 0."""
    return F.abs(estimate - exact) / F.nullif(F.abs(exact), F.lit(0.0))


@dataclass(frozen=True)
class Moments:
    """Count, mean and sum of squared deviations; merging is associative and free of cancellation."""

    n: float
    mean: float
    m2: float

    @staticmethod
    def of(values) -> "Moments":
        out = Moments(0, 0.0, 0.0)
        for v in values:
            out = merge_moments(out, Moments(1, float(v), 0.0))
        return out


def merge_moments(a: Moments, b: Moments) -> Moments:
    n = a.n + b.n
    if n == 0:
        return Moments(0, 0.0, 0.0)
    gap = b.mean - a.mean
    return Moments(n, a.mean + gap * b.n / n, a.m2 + b.m2 + gap * gap * a.n * b.n / n)


def pad_zero_blocks(a: Moments, k: float) -> Moments:
    """Fold in k sampled blocks that hold no row of the group."""
    return merge_moments(a, Moments(k, 0.0, 0.0))


def merged_columns(n1: Column, mean1: Column, m21: Column, n2: Column, mean2: Column, m22: Column) -> tuple[Column, Column, Column]:
    """``merge_moments`` on columns."""
    n, gap = n1 + n2, mean2 - mean1
    share = F.when(n == 0, F.lit(0.0)).otherwise(n2 / n)
    return n, mean1 + gap * share, m21 + m22 + gap * gap * n1 * share
