"""Measures of a composition, as Column expressions.

Compositions are arrays of counts per type, or running values: ``theta`` of the measure and the number n of points.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def e6(value: Column) -> Column:
    """A score as a whole number of millionths."""
    return F.floor(value * 1000000.0 + 0.5).cast("long")


def _total(counts: Column) -> Column:
    return F.aggregate(counts, F.lit(0).cast("long"), lambda s, n: s + n)


def _sum(counts: Column, of: Callable[[Column], Column]) -> Column:
    return F.aggregate(counts, F.lit(0.0), lambda s, n: s + of(n))


def n_ln_n(n: Column) -> Column:
    return F.when(n > 0, n * F.log(n.cast("double"))).otherwise(0.0)


def simpson(counts: Column) -> Column:
    """Probability that two points drawn without replacement differ in type; 1 for a single point."""
    n = _total(counts)
    return F.when(n > 1, 1 - _sum(counts, lambda c: (c * (c - 1)).cast("double")) / (n * (n - 1)).cast("double")).otherwise(1.0)


def simpson_from_theta(theta: Column, n: Column) -> Column:
    return 1.0 - theta.cast("double") / (n * (n - 1)).cast("double")


def entropy(counts: Column) -> Column:
    """Shannon entropy in nats; absent types add nothing."""
    n = _total(counts)
    return F.when(n > 0, F.log(n.cast("double")) - _sum(counts, n_ln_n) / n).otherwise(0.0)


def entropy_from_theta(theta: Column, n: Column) -> Column:
    return theta / n + F.log(n.cast("double"))


def richness(counts: Column) -> Column:
    """Number of types present."""
    return F.size(F.filter(counts, lambda c: c > 0)).cast("long")


def mnss_llr(inside: Column, totals: Column) -> Column:
    """Log-likelihood ratio of the types' shares inside and outside against the shares overall; it has no direction.

    c ln(c N / (n t)) of every type with c of its t points among the n of N: the differences c N - n t are whole numbers, so no
    large terms cancel, and what is rounded to millionths does not depend on the order of the sum.
    """
    n_all, n_in = _total(totals), _total(inside)

    def part(counts: Column, n: Column) -> Column:
        gain = lambda c, t: F.when(c > 0, c * F.log1p((c * n_all - n * t) / (n * t))).otherwise(0.0)
        return F.aggregate(F.zip_with(counts, totals, gain), F.lit(0.0), lambda s, g: s + g)

    return part(inside, n_in) + part(F.zip_with(totals, inside, lambda t, i: t - i), n_all - n_in)


def normalised_index(f: Column, r: Column, zero: str = "skip") -> Column:
    """f over its reference level; null where the level is 0, but for 0 over 0 that is "neutral"."""
    index = F.when(r > 0, f / r)
    return index.when((r == 0) & (f == 0), 1.0) if zero == "neutral" else index


@dataclass(frozen=True)
class Measure:
    """full: from the array of counts. step: what a point adds to theta, from the earlier points n_j of its type. value: from theta and n."""

    full: Callable[[Column], Column]
    step: Callable[[Column], Column] | None = None
    value: Callable[[Column, Column], Column] | None = None


def _entropy_step(n_j: Column) -> Column:
    return F.when(n_j > 0, n_j * F.log(n_j / (n_j + 1))).otherwise(0.0) - F.log(n_j + 1)


MEASURES: dict[str, Measure] = {
    "simpson": Measure(simpson, lambda n_j: 2 * n_j, simpson_from_theta),
    "entropy": Measure(entropy, _entropy_step, entropy_from_theta),
    "richness": Measure(richness, lambda n_j: (n_j == 0).cast("long"), lambda theta, n: theta),
}


def register_measure(name: str, full: Callable[[Column], Column], step=None, value=None) -> None:
    """A measure of your own; without ``step`` and ``value`` it is computed from all counts at each candidate."""
    MEASURES[name] = Measure(full, step, value)
