"""Array kernels: sequences side by side, each under one labelling, that step from point to point together.

A lane is one sequence of one random data set. A step of the exact update costs a lane the same few operations whatever
the number of types; the baseline looks at all k counts again. All sequences of a data set are lanes of one task, so a
reduction ranks them all, and it carries their counts, theta and best scores from stage to stage.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np

MOST_POINTS = 10_000_000
MEASURES = ("simpson", "entropy", "richness")
ALGORITHMS = ("baseline", "exact", "reduced")
#: Lanes, and lanes times positions, that are worked on at once.
LANES, CELLS = 1 << 14, 1 << 18


def distances(x: np.ndarray, y: np.ndarray, cx: int, cy: int, metric: str = "euclidean") -> np.ndarray:
    # places may come as small numbers
    dx, dy = np.abs(np.subtract(x, cx, dtype=np.int64)), np.abs(np.subtract(y, cy, dtype=np.int64))
    return dx * dx + dy * dy if metric == "euclidean" else np.maximum(dx, dy) if metric == "chebyshev" else dx + dy


def sequence(x: np.ndarray, y: np.ndarray, cx: int, cy: int, cap: int, metric: str = "euclidean") -> np.ndarray:
    """Numbers of the ``cap`` nearest points, near to far; points come in pid order, so the stable sort breaks ties by pid."""
    d = distances(x, y, cx, cy, metric)
    if cap < len(d) // 4:
        part = np.flatnonzero(d <= np.partition(d, cap - 1)[cap - 1])
        return part[np.argsort(d[part], kind="stable")][:cap].astype(np.int32)
    return np.argsort(d, kind="stable")[:cap].astype(np.int32)


def rim(x: np.ndarray, y: np.ndarray, cx: int, cy: int, order: np.ndarray, metric: str = "euclidean") -> np.ndarray:
    """Whether a full disk ends at each position: the next point, in or beyond the sequence, is farther."""
    d = distances(x, y, cx, cy, metric)
    own = d[order]
    last = len(order) == len(d) or np.sum(d <= own[-1]) == len(order)
    return np.concatenate([own[1:] > own[:-1], [last]])


def permuted(codes: np.ndarray, seed: int, trial: int) -> np.ndarray:
    return codes if trial == 0 else np.random.Generator(np.random.PCG64([seed, trial])).permutation(codes)


def _xlogx(n: int) -> np.ndarray:
    v = np.arange(n + 2, dtype=np.float64)
    v[1:] *= np.log(v[1:])
    return v


class Scan:
    """What scoring needs. ``r`` holds the reference level by size (index 0 for size 1), 1 for raw measures; zero: what a level of 0 means."""

    def __init__(self, n: int, k: int, measure: str, r: np.ndarray, totals: np.ndarray | None = None, direction: str = "high", min_size: int = 1, zero: str = "skip") -> None:
        if totals is None and measure not in MEASURES:
            raise NotImplementedError(f"the array tier has no measure {measure}")
        self.k, self.measure, self.totals, self.min_size, self.zero = k, measure, totals, min_size, zero
        self.sign = 1.0 if direction == "high" else -1.0
        self.n = np.arange(1, n + 1, dtype=np.float64)
        self.pairs = np.maximum(self.n * (self.n - 1), 1e-300)
        self.xlogx = _xlogx(int(totals.sum()) if totals is not None else n)
        self.steps = self.xlogx[:-1] - self.xlogx[1:]
        self.logn = np.log(self.n)
        self.r = np.asarray(r, float)

    def from_counts(self, run: np.ndarray, low: int) -> np.ndarray:
        """Scores of sizes low + 1 on from the counts (types, sizes, lanes) of all k types."""
        n = self.n[low : low + run.shape[1], None]
        if self.totals is not None:
            rest, size = int(self.totals.sum()), np.arange(low + 1, low + 1 + run.shape[1])
            inside = sum(self.xlogx[c] for c in run) - self.xlogx[size][:, None]
            outside = sum(self.xlogx[t - c] for t, c in zip(self.totals, run)) - self.xlogx[rest - size][:, None]
            return inside + outside - (self.xlogx[self.totals].sum() - self.xlogx[rest])
        if self.measure == "simpson":
            return 1 - sum((c / n) * ((c - 1) / np.maximum(n - 1, 1e-300)) for c in run)
        if self.measure == "entropy":
            out = 0.0
            for c in run:
                p = c / n
                out = out - p * np.log(np.where(p > 0, p, 1))
            return out
        return (run > 0).sum(axis=0).astype(np.float64)

    def from_earlier(self, earlier: np.ndarray, low: int, theta: np.ndarray, types: np.ndarray) -> np.ndarray:
        """The same from how many earlier points of its own type each point has (sizes, lanes): theta, brought forward, needs no more."""
        high = low + len(earlier)
        if self.totals is not None:
            # a point moves one of its type from outside to inside
            add = self.steps[self.totals[types] - earlier - 1] - self.steps[earlier]
            run = np.cumsum(add, axis=0) + theta
            theta[:] = run[-1]
            rest, size = int(self.totals.sum()), np.arange(low + 1, high + 1)
            return run + (self.xlogx[rest] - self.xlogx[size] - self.xlogx[rest - size])[:, None]
        add = 2 * earlier if self.measure == "simpson" else self.steps[earlier] if self.measure == "entropy" else earlier == 0
        run = np.cumsum(add, axis=0)
        run = run + theta
        theta[:] = run[-1]
        if self.measure == "simpson":
            return 1 - run / self.pairs[low:high, None]
        if self.measure == "entropy":
            return run / self.n[low:high, None] + self.logn[low:high, None]
        return run.astype(np.float64)

    def ranked(self, f: np.ndarray, low: int, rims: np.ndarray | None) -> np.ndarray:
        """f over the level, to six places and so that the best is the largest; -inf for what is not a candidate."""
        r = self.r[low : low + len(f)]
        with np.errstate(divide="ignore", invalid="ignore"):
            value = np.floor(f / r[:, None] * 1e6 + 0.5)
        value *= self.sign
        left = (np.arange(low + 1, low + 1 + len(f)) < self.min_size) | ~(r > 0)
        if left.any():
            if self.zero == "neutral":
                value = np.where(((r == 0) & (np.arange(low + 1, low + 1 + len(f)) >= self.min_size))[:, None] & (f == 0), 1e6 * self.sign, np.where(left[:, None], -np.inf, value))
            else:
                value[left] = -np.inf
        return value if rims is None else np.where(rims, value, -np.inf)


class Lanes:
    """The state of the sequences ``order`` (positions, sequences) under the labellings ``dealt`` (data sets, points)."""

    def __init__(self, scan: Scan, order: np.ndarray, dealt: np.ndarray, recount: bool) -> None:
        sets, sequences = len(dealt), order.shape[1]
        self.scan, self.order, self.recount = scan, order, recount
        self.types, self.points = np.ascontiguousarray(dealt).ravel(), dealt.shape[1]
        self.trial, self.seq = np.repeat(np.arange(sets), sequences), np.tile(np.arange(sequences), sets)
        n = len(self.seq)
        self.at = 0
        # by lane and type, or by type and lane
        self.counts = np.zeros(n * scan.k, np.int64)
        self.theta = np.zeros(n)

    def keep(self, chosen: np.ndarray) -> None:
        shape = (self.scan.k, -1) if self.recount else (-1, self.scan.k)
        counts = self.counts.reshape(shape)
        self.counts = np.ascontiguousarray(counts[:, chosen] if self.recount else counts[chosen]).ravel()
        self.trial, self.seq, self.theta = self.trial[chosen], self.seq[chosen], self.theta[chosen]

    def advance(self, width: int) -> np.ndarray:
        """f of the next ``width`` sizes (sizes, lanes)."""
        low, lanes, k = self.at, len(self.seq), self.scan.k
        rows = self.order[low : low + width].take(self.seq, axis=1) + (self.trial * self.points)
        types = self.types.take(rows)
        self.at += len(types)
        at = np.empty(lanes, np.int64)
        if self.recount:
            run = np.empty((k, *types.shape), np.int64)
            lane = np.arange(lanes)
            for p, own in enumerate(types):
                np.multiply(own, lanes, out=at, dtype=np.int64)
                at += lane
                self.counts[at] += 1
                run[:, p] = self.counts.reshape(k, lanes)
            return self.scan.from_counts(run, low)
        earlier, base = np.empty(types.shape, np.int64), np.arange(lanes) * k
        for p, own in enumerate(types):
            np.add(base, own, out=at)
            self.counts.take(at, out=earlier[p], mode="clip")
            self.counts[at] = earlier[p] + 1
        return self.scan.from_earlier(earlier, low, self.theta, types)


def kept_of(n: int, gamma: float) -> int:
    return -(-round(gamma * 1000) * n // 1000)


def best_of(scan: Scan, order: np.ndarray, dealt: np.ndarray, algorithm: str = "exact", lam: int = 10, gamma: float = 0.5, rims: np.ndarray | None = None) -> Iterator[tuple[int, int, float, int, int]]:
    """(sequence, size, score, candidates scored, counts looked at) of the best prefix of each data set: the larger, then the first sequence's, of equal ones.

    order: point numbers (positions, sequences); dealt: type codes (data sets, points); rims: positions that end a disk.
    """
    if algorithm not in ALGORITHMS:
        raise NotImplementedError(f"the array tier has no {algorithm} detection")
    at_once = max(1, LANES // max(1, order.shape[1]))
    for first in range(0, len(dealt), at_once):
        yield from _best_of(scan, order, dealt[first : first + at_once], algorithm, lam, gamma, rims)


def _best_of(scan: Scan, order: np.ndarray, dealt: np.ndarray, algorithm: str, lam: int, gamma: float, rims: np.ndarray | None) -> list[tuple[int, int, float, int, int]]:
    cap, sequences = order.shape
    lanes = Lanes(scan, order, dealt, algorithm == "baseline")
    step = math.ceil(cap / lam) if algorithm == "reduced" else cap
    stages = -(-cap // step)
    best = np.full(len(lanes.seq), -np.inf)
    tops, scored = [(-np.inf, 0, 0)] * len(dealt), np.zeros(len(dealt), np.int64)
    for stage in range(stages):
        end = min(cap, (stage + 1) * step)
        starts = np.searchsorted(lanes.trial, np.arange(len(dealt) + 1))
        while lanes.at < end:
            low, width = lanes.at, min(max(1, CELLS // len(lanes.seq)), end - lanes.at)
            value = scan.ranked(lanes.advance(width), low, None if rims is None else rims[low : low + width][:, lanes.seq])
            here = value.max(axis=0)
            np.maximum(best, here, out=best)
            peaks = np.maximum.reduceat(here, starts[:-1])
            scored += np.diff(starts) * width
            for t in np.flatnonzero((peaks > -np.inf) & (peaks >= [x[0] for x in tops])):
                a, b = starts[t], starts[t + 1]
                p, lane = np.nonzero(value[:, a:b] == peaks[t])
                pick = np.lexsort((lanes.seq[a + lane], -p))[0]
                tops[t] = max(tops[t], (float(peaks[t]), low + 1 + int(p[pick]), -int(lanes.seq[a + lane[pick]])))
        if stage + 1 < stages:
            chosen = []
            for a, b in zip(starts, starts[1:]):
                ranks = np.lexsort((lanes.seq[a:b], -best[a:b]))
                keep = kept_of(b - a, gamma)
                late = ranks[keep:]
                # sequences without a candidate so far stay
                chosen.append(a + np.sort(np.concatenate([ranks[:keep], late[np.isneginf(best[a + late])]])))
            chosen = np.concatenate(chosen)
            lanes.keep(chosen)
            best = best[chosen]
    work = scored * (scan.k if lanes.recount else 1)
    return [(-s if v > -np.inf else -1, n, scan.sign * v / 1e6, int(c), int(w)) for (v, n, s), c, w in zip(tops, scored, work)]


def pooled_levels(scan: Scan, order: np.ndarray, dealt: np.ndarray, permille: int) -> np.ndarray:
    """The level of every size: the order statistic of its scores over all sequences and data sets."""
    lanes = Lanes(scan, order, dealt, False)
    rank = max(1, -(-permille * len(lanes.seq) // 1000))
    out = []
    while lanes.at < len(order):
        out.append(np.partition(lanes.advance(max(1, CELLS // len(lanes.seq))), rank - 1, axis=1)[:, rank - 1])
    return np.concatenate(out)


def floored(r: np.ndarray, measure: str) -> np.ndarray:
    """Levels of 0 as the smallest positive value that the measure can take."""
    n = np.arange(1, len(r) + 1, dtype=float)
    least = 2 / n if measure == "simpson" else np.log(n) - (n - 1) / n * np.log(np.maximum(n - 1, 1)) if measure == "entropy" else np.ones(len(r))
    return np.where(r > 0, r, least)


def sorted_points(x: np.ndarray, y: np.ndarray, cx: np.ndarray, cy: np.ndarray, cap: int, metric: str = "euclidean", ties: str = "sequential") -> tuple[np.ndarray, np.ndarray | None]:
    """order and rims (positions, sequences) of all centres."""
    order = [sequence(x, y, a, b, cap, metric) for a, b in zip(cx, cy)]
    rims = np.stack([rim(x, y, a, b, o, metric) for a, b, o in zip(cx, cy, order)], axis=1) if ties == "closed" else None
    return np.ascontiguousarray(np.stack(order, axis=1)), rims
