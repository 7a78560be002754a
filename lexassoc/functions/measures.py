"""Association measures as columns over couple counts, and the selection tests that go with them.

a: occurrences of the couple; l, r: couples with its left and its right member; n: all couples. E = l * r / n.
Scores that decide an order are rounded to SCALE decimals, so engines whose logarithms differ in the last bit agree.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 9


def _d(c: Column | str) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("double")


def expected(left: Column, right: Column, n: Column) -> Column:
    return _d(left) * _d(right) / _d(n)


def pmi(a: Column, left: Column, right: Column, n: Column) -> Column:
    """Logarithm of how much more often the couple occurs than by chance."""
    return F.ln(_d(a) / expected(left, right, n))


def _cell(seen: Column, chance: Column) -> Column:
    return F.when((seen > 0) & (chance > 0), seen * F.ln(seen / chance)).otherwise(F.lit(0.0))


def log_likelihood(a: Column, left: Column, right: Column, n: Column) -> Column:
    """Twice the log-likelihood ratio over the four cells of member present or absent."""
    a, left, right, n = _d(a), _d(left), _d(right), _d(n)
    cells = [
        _cell(a, left * right / n),
        _cell(left - a, left * (n - right) / n),
        _cell(right - a, (n - left) * right / n),
        _cell(n - left - right + a, (n - left) * (n - right) / n),
    ]
    return F.lit(2.0) * (cells[0] + cells[1] + cells[2] + cells[3])


def poisson(a: Column, left: Column, right: Column, n: Column) -> Column:
    """Logarithm of the couple's chance under a Poisson law, by Stirling's formula, over ln n; null for n <= 1."""
    score = _d(a) * (F.ln(_d(a)) - F.ln(expected(left, right, n)) - F.lit(1.0)) / F.ln(_d(n))
    return F.when(_d(n) > 1, score)


def pmi_cubed(a: Column, left: Column, right: Column, n: Column) -> Column:
    a = _d(a)
    return F.ln(_d(n) * a * a * a / (_d(left) * _d(right)))


_REGISTRY: dict[str, Callable[..., Column]] = {"pmi": pmi, "ll": log_likelihood, "ps": poisson, "pmi3": pmi_cubed}

#: Of these a threshold is known: 0, where the couple is as frequent as by chance.
THRESHOLDS = {"pmi": 0.0, "ps": 0.0}


def get(name: str) -> Callable[..., Column]:
    return _REGISTRY[name]


def register(name: str, measure: Callable[..., Column], threshold: float | None = None) -> None:
    _REGISTRY[name] = measure
    if threshold is not None:
        THRESHOLDS[name] = threshold


def names() -> list[str]:
    return list(_REGISTRY)


def above(name: str, threshold: float | None, a: Column, left: Column, right: Column, n: Column) -> Column:
    """Whether a couple passes the selection threshold; None passes all.

    For PMI over 0 the test is one of whole numbers, a * n > l * r, exact at the border and beyond 64 bits.
    """
    if threshold is None:
        return F.lit(True)
    if name == "pmi" and threshold == 0:
        whole = lambda c: c.cast("decimal(19,0)")
        return whole(a) * whole(n) > whole(left) * whole(right)
    return F.coalesce(F.round(get(name)(a, left, right, n), SCALE) > F.lit(float(threshold)), F.lit(False))


def shown(score: Column | str) -> Column:
    """A score to six decimals for output; the shifted border never falls on a value already rounded to SCALE."""
    return F.floor(_d(score) * 1e6 + 0.50037) / 1e6
