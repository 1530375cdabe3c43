"""The settings of a mixture scan."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

ALGORITHMS = ("baseline", "exact", "reduced", "blocked", "cells")
STATISTICS = ("index", "mnss", "simpson", "entropy", "richness")


@dataclass(frozen=True)
class MixtureSpec:
    """direction: high or low mixture. statistic: the normalised index, or a raw measure or the multinomial scan for comparison.

    The index divides ``measure`` by its quantile beta (high) or 1 - beta (low) over m label-shuffled data sets;
    significance compares with M further ones. One ``algorithm`` serves detection and testing alike.
    """

    direction: str = "high"
    statistic: str = "index"
    measure: str = "simpson"
    beta_permille: int | None = None
    alpha: float = 0.05
    rho: float = 0.5
    r_max: int | None = None
    min_size: int = 2
    m: int = 5
    M: int = 999
    algorithm: str = "exact"
    lam: int = 10
    gamma: float = 0.5
    ties: str = "sequential"
    metric: str = "euclidean"
    quantile_rule: str = "rank"
    zero_reference: str = "skip"
    recalibrate: str = "once"
    p_rule: str = "plus_one"
    null_model: str = "labels"
    early_stop: bool = False
    seed: int = 42

    def __post_init__(self) -> None:
        checks = {
            "direction": self.direction in ("high", "low"),
            "statistic": self.statistic in STATISTICS,
            "measure": bool(self.measure),
            "alpha": 0 < self.alpha < 1,
            "rho": 0 < self.rho <= 1,
            "min_size": self.min_size >= 2,
            "beta_permille": self.beta_permille is None or 0 < self.beta_permille < 1000,
            "lam": self.lam >= 1,
            "gamma": 0 < self.gamma <= 1,
            "m": self.m >= 1,
            "M": self.M >= math.ceil(1 / self.alpha) - 1,
            "r_max": self.r_max is None or self.r_max >= 1,
            "algorithm": self.algorithm in ALGORITHMS,
            "ties": self.ties in ("sequential", "closed"),
            "metric": self.metric in ("euclidean", "chebyshev", "manhattan"),
            "quantile_rule": self.quantile_rule in ("rank", "whole_percent"),
            "zero_reference": self.zero_reference in ("skip", "neutral", "floor"),
            "recalibrate": self.recalibrate in ("once", "per_round"),
            "p_rule": self.p_rule in ("plus_one", "raw"),
            "null_model": self.null_model in ("labels", "locations"),
        }
        wrong = [k for k, ok in checks.items() if not ok]
        if wrong:
            raise ValueError(f"invalid settings: {', '.join(wrong)}")

    @property
    def quantile_permille(self) -> int:
        """The quantile that the reference level takes: beta, by default 1 - alpha, or its complement for low mixtures."""
        beta = self.beta_permille if self.beta_permille is not None else round(1000 * (1 - self.alpha))
        if self.quantile_rule == "whole_percent":
            beta = 10 * -(-beta // 10)
        return beta if self.direction == "high" else 1000 - beta

    @property
    def normalised(self) -> bool:
        return self.statistic == "index"

    @property
    def raw_measure(self) -> str:
        return self.measure if self.normalised else self.statistic

    def cap(self, n: int) -> int:
        return math.floor(self.rho * n)

    def with_(self, **changes) -> MixtureSpec:
        return replace(self, **changes)


def same_algorithm(detection: MixtureSpec, testing: MixtureSpec) -> None:
    """A search that leaves candidates out must be used on the random data sets too, and the other way round."""
    if (detection.algorithm, detection.lam, detection.gamma) != (testing.algorithm, testing.lam, testing.gamma):
        raise ValueError("detection and testing must use the same algorithm")
