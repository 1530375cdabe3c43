"""MinHash signatures, band keys and odd sketches, for whole batches of sets."""

from __future__ import annotations

import numpy as np

U64 = np.uint64
_A, _B = U64(0x9E3779B97F4A7C15), U64(0xC2B2AE3D27D4EB4F)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U64(32))) * _A
    x = (x ^ (x >> U64(29))) * _B
    return x ^ (x >> U64(32))


def multipliers(samples: int, seed: int = 1) -> np.ndarray:
    """Odd factors: each permutes the 32-bit numbers. The numbers are hashes, so no offset is needed; tests measure the recall."""
    return np.random.default_rng(seed).integers(0, 1 << 32, samples, np.uint32) | np.uint32(1)


def folded(x: np.ndarray) -> np.ndarray:
    """32-bit hashes of 64-bit numbers."""
    y = x * _A
    y ^= y >> U64(32)
    y *= _B
    y >>= U64(32)
    return y.astype(np.uint32)


def distinct(x: np.ndarray) -> np.ndarray:
    """Sorted distinct numbers. Sorting beats numpy's own function, which hashes."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


def signature(hashes: np.ndarray, factors: np.ndarray) -> np.ndarray:
    """The samples' minima over 32-bit hashes of one set."""
    best = np.full(len(factors), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(hashes), 512):
        np.minimum(best, (hashes[None, at : at + 512] * factors[:, None]).min(axis=1), out=best)
    return best


def bin_signatures(hashes: np.ndarray, factors: np.ndarray) -> np.ndarray:
    """Samples of 32-bit hashes, a row for each set, by one permutation: the hashes' top bits deal them to as many bins as there are
    factors (a power of two), and a bin's sample is its smallest hash.

    A bin that is empty takes the minimum of the whole set under its own factor. If it is empty for one of two sets only, the two
    samples differ; so they agree with a probability of the sets' similarity in any case. A set's hashes may repeat.
    """
    (m, n), samples = hashes.shape, len(factors)
    ordered = np.sort(hashes, axis=1)
    bins = (ordered >> np.uint32(33 - samples.bit_length())).astype(np.uint8)
    first = np.ones(bins.shape, bool)
    np.not_equal(bins[:, 1:], bins[:, :-1], out=first[:, 1:])
    at = np.flatnonzero(first)
    put = at // n * samples + bins.ravel()[at]
    out, empty = np.zeros(m * samples, np.uint32), np.ones(m * samples, bool)
    out[put], empty[put] = ordered.ravel()[at], False
    left = np.flatnonzero(empty)
    step = max(1, (1 << 16) // n)
    for i in range(0, len(left), step):
        some = left[i : i + step]
        out[some] = (hashes[some // samples] * factors[some % samples][:, None]).min(axis=1)
    return out.reshape(m, samples)


def band_keys(signatures: np.ndarray, rows: int) -> np.ndarray:
    """A 64-bit key for each band of ``rows`` samples of each signature."""
    n, samples = signatures.shape
    bands = signatures.reshape(n, samples // rows, rows).astype(U64)
    key = np.broadcast_to(np.arange(samples // rows, dtype=U64), bands.shape[:2]).copy()
    for i in range(rows):
        key = mixed(key * _B + bands[:, :, i] + U64(1))
    return key.view(np.int64)


def odd_sketches(signatures: np.ndarray, bits: int) -> np.ndarray:
    """Parity bitmaps (as 64-bit words): every sample toggles the bit that it and its number hash to."""
    n, samples = signatures.shape
    at = mixed(signatures.astype(U64) << U64(16) | np.arange(samples, dtype=U64)) % U64(bits)
    at += (np.arange(n, dtype=U64) * U64(bits))[:, None]
    odd = np.bincount(at.ravel().astype(np.int64), minlength=n * bits).reshape(n, bits) & 1
    return np.packbits(odd.astype(np.uint8), axis=1).view(np.int64)
