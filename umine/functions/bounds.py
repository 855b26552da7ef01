"""Two-sided range of the probabilistic support from the expected support alone, and decisions by it."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Decision codes, in order of precedence.
CODES = ("COVERED", "SUFFIX_BREAK", "INFREQ_COUNT", "INFREQ_UB", "FREQ_LB", "FREQ_EXACT", "INFREQ_EXACT", "UNDECIDED")


def _col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def lower(esup: Column | str, tau: float) -> Column:
    """Lower end, at least 0: the lower Chernoff tail solved for the count."""
    e = _col(esup)
    return F.greatest(F.lit(0.0), e - F.sqrt(e * (-2 * math.log1p(-tau))))


def upper(esup: Column | str, tau: float) -> Column:
    """Upper end: the upper Chernoff tail solved for the count."""
    e, cost = _col(esup), -math.log(tau)
    return e + (F.sqrt(e * (8 * cost) + cost * cost) + cost) / 2


def lower_value(esup: float, tau: float) -> float:
    return max(0.0, esup - math.sqrt(-2 * esup * math.log1p(-tau)))


def upper_value(esup: float, tau: float) -> float:
    cost = -math.log(tau)
    return esup + (cost + math.sqrt(cost * (cost + 8 * esup))) / 2


def thresholds(lam: float, tau: float) -> tuple[float, float]:
    """(esup at most this: infrequent, esup at least this: frequent): both ends solved for esup, so decisions compare with literals."""
    cost, c = -math.log(tau), -2 * math.log1p(-tau)
    return lam + cost / 2 - math.sqrt(cost * (cost + 8 * lam)) / 2, lam + c / 2 + math.sqrt(c * (c + 4 * lam)) / 2


def threshold_columns(lam: Column | str, tau: float) -> tuple[Column, Column]:
    """As ``thresholds``, for a column of minimum supports."""
    x, cost, c = _col(lam), -math.log(tau), -2 * math.log1p(-tau)
    return x + cost / 2 - F.sqrt(cost * (cost + 8 * x)) / 2, x + c / 2 + F.sqrt(c * (c + 4 * x)) / 2


def decide_value(sup: int, esup: float, lam: int, tau: float, bounds: str = "both") -> str:
    if sup < lam:
        return "INFREQ_COUNT"
    if bounds in ("both", "upper") and upper_value(esup, tau) <= lam:
        return "INFREQ_UB"
    if bounds in ("both", "lower") and lower_value(esup, tau) >= lam:
        return "FREQ_LB"
    return "UNDECIDED"


def decide(sup: Column | str, esup: Column | str, lam: int, tau: float, bounds: str = "both", extra: str | None = None, var: Column | str | None = None) -> Column:
    """Decision codes by count and range; ``extra='markov'`` adds the test esup <= lam * tau, ``'bernstein'`` tests of both sides that use the
    variance ``var`` as well."""
    e = _col(esup)
    lo, hi = thresholds(lam, tau)
    out = F.when(_col(sup) < lam, F.lit("INFREQ_COUNT"))
    if extra == "markov":
        out = out.when(e <= lam * tau, F.lit("INFREQ_MARKOV"))
    if extra == "bernstein":
        low, high = bernstein_band(e, var, tau)
        out = out.when(high <= lam, F.lit("INFREQ_BERNSTEIN")).when(low >= lam, F.lit("FREQ_BERNSTEIN"))
    if bounds in ("both", "upper"):
        out = out.when(e <= lo, F.lit("INFREQ_UB"))
    if bounds in ("both", "lower"):
        out = out.when(e >= hi, F.lit("FREQ_LB"))
    return out.otherwise(F.lit("UNDECIDED"))


def bernstein_band(esup: Column | str, var: Column | str, tau: float) -> tuple[Column, Column]:
    """Counts (low, high): a minimum support of at most ``low`` is reached with a probability above tau, one of at least ``high`` is not.
    Bernstein's inequality on either side, solved for the count."""
    e, v = _col(esup), _col(var)

    def reach(level: float) -> Column:
        c = -math.log(level)
        return F.lit(c / 3) + F.sqrt(F.lit(c * c / 9) + v * (2 * c))

    return e - reach(1 - tau), e + reach(tau)
