"""Coalition sizes, quotas, weights and deterministic draws: small numpy functions that run where they are needed."""

from __future__ import annotations

from fractions import Fraction
from functools import lru_cache
from math import comb, exp, lgamma, log

import numpy as np

TRIES = 64
#: Bytes of random numbers held at once.
DRAWN = 8 << 20


def size_mass(n: int) -> np.ndarray:
    """Share of each size 1..n-1 under the Shapley kernel: proportional to 1 / (s (n - s))."""
    s = np.arange(1, n)
    mass = 1.0 / (s * (n - s))
    return mass / mass.sum()


def kernel_weight(n: int, s: int) -> float:
    """Kernel weight of one coalition of size s; by logarithms where binomials get long."""
    if n > 1000:
        return exp(log(n - 1) - log(s) - log(n - s) - lgamma(n + 1) + lgamma(s + 1) + lgamma(n - s + 1))
    return float(Fraction(n - 1, comb(n, s) * s * (n - s)))


@lru_cache(maxsize=64)
def pair_quota(n: int, k: int) -> np.ndarray:
    """Complementary pairs for each size class s = 1..floor(n/2), (k + 1) // 2 in all, by largest remainder;
    remainders equal to nine digits go to the smaller size."""
    pairs, half = (k + 1) // 2, n // 2
    s = np.arange(1, half + 1, dtype=float)
    weight = np.where(2 * s == n, 1.0, 2.0) / (s * (n - s))
    exact = weight / weight.sum() * pairs
    quota = np.floor(exact + 1e-9).astype(np.int64)
    short = pairs - int(quota.sum())
    quota[np.lexsort((s, -np.round(exact - quota, 9)))[: max(short, 0)]] += 1
    return quota


@lru_cache(maxsize=8)
def pair_sizes(n: int, k: int, policy: str, seed: int, target: int) -> np.ndarray:
    """Size of the drawn member of every pair. ``proportional``: by quota; ``random``: from the kernel's mass;
    ``uniform``: sizes of subsets drawn with a fair coin for each player."""
    if n < 2:
        return np.zeros(0, np.int64)
    pairs = (k + 1) // 2
    if policy == "proportional":
        return np.repeat(np.arange(1, n // 2 + 1), pair_quota(n, k))
    rng = np.random.Generator(np.random.Philox(key=[seed & (2**63 - 1), target & (2**63 - 1)], counter=[0, 0, 0, 1]))
    if policy == "random":
        return rng.choice(np.arange(1, n), pairs, p=size_mass(n))
    if policy == "uniform":
        return np.clip(rng.binomial(n, 0.5, pairs), 1, n - 1)
    raise ValueError(policy)


def draw(n: int, size: int, seed: int, target: int, pair: int, members: str = "exact_size", attempt: int = 0) -> np.ndarray:
    """Members of one coalition as booleans, the same whenever and wherever it is drawn."""
    rng = np.random.Generator(np.random.Philox(key=[seed & (2**63 - 1), target & (2**63 - 1)], counter=[pair, attempt, 0, 0]))
    if members == "exact_size":
        bits = np.zeros(n, bool)
        bits[np.argpartition(rng.random(n), size - 1)[:size]] = True
        return bits
    while True:  # a fair coin of the row's own rate; empty and full rows are drawn anew
        bits = rng.random(n) < size / n
        if 0 < bits.sum() < n:
            return bits


def draws(n: int, sizes: np.ndarray, seed: int, target: int, first: int, members: str = "exact_size", attempt: int = 0) -> np.ndarray:
    """``draw`` of the pairs from ``first`` on, one row each: one generator is set to every pair's counter, and rows of
    one size are parted together, ``DRAWN`` bytes of numbers at a time."""
    out = np.zeros((len(sizes), n), bool)
    if members != "exact_size":
        for i, s in enumerate(sizes):
            out[i] = draw(n, int(s), seed, target, first + i, members, attempt)
        return out
    source = np.random.Philox(key=[seed & (2**63 - 1), target & (2**63 - 1)], counter=[0, attempt, 0, 0])
    rng, state = np.random.Generator(source), source.state
    step = max(1, DRAWN // (8 * n))
    for at in range(0, len(sizes), step):
        some = sizes[at : at + step]
        u = np.empty((len(some), n))
        for i in range(len(some)):
            state["state"]["counter"][0] = first + at + i
            source.state = state
            rng.random(out=u[i])
        for s in np.unique(some).tolist():
            rows = np.flatnonzero(some == s)
            own = u[rows]
            bits = own <= np.partition(own, s - 1, axis=1)[:, s - 1 : s]
            for i in np.flatnonzero(bits.sum(1) != s).tolist():  # equal numbers on both sides of the cut
                bits[i] = draw(n, s, seed, target, first + at + int(rows[i]), members, attempt)
            out[at + rows] = bits
    return out


def doubtful(n: int, pairs: int) -> bool:
    """Whether ``pairs`` draws can determine the values of ``n`` players and yet may fail to, with a chance above 1e-15:
    that some two players lie on one side in every pair, which is how draws fail first. A pair parts two players with
    a chance of 1 over the harmonic number of n - 1."""
    if n < 3 or pairs < n - 1:
        return False
    together = 1 - 1 / (1.0 / np.arange(1, n)).sum()
    return log(n * (n - 1) / 2) + pairs * log(together) > log(1e-15)


@lru_cache(maxsize=256)
def attempt_of(n: int, k: int, seed: int, target: int, policy: str, members: str) -> int:
    """Number of the first attempt whose draws determine all values once the efficiency constraint has taken one
    player out, 0 but for a few small fields in a thousand; 0 too where ``TRIES`` attempts don't. Every task that
    draws for a target finds the same number."""
    sizes = pair_sizes(n, k, policy, seed, target)
    if not doubtful(n, len(sizes)):
        return 0
    for attempt in range(TRIES):
        bits = np.array([draw(n, int(s), seed, target, p, members, attempt) for p, s in enumerate(sizes)], float)
        if np.linalg.matrix_rank(bits[:, :-1] - bits[:, -1:]) == n - 1:
            return attempt
    return 0


def mask_block(n: int, k: int, seed: int, target: int, first: int, last: int, policy: str = "proportional", members: str = "exact_size", paired: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Rows of the mask matrix for pairs first..last-1 (each drawn row and, if paired, its complement) and weights.

    A size that was drawn r times shares its kernel mass among its r rows. Draws that leave the values open are made
    anew (``attempt_of``)."""
    if policy == "exhaustive":
        codes = np.arange(max(first, 0) + 1, min(last, 2**n - 2) + 1)
        bits = (codes[:, None] >> np.arange(n) & 1).astype(bool)
        sizes = bits.sum(1)
        return bits, np.array([kernel_weight(n, int(s)) for s in sizes])
    sizes = pair_sizes(n, k, policy, seed, target)
    attempt = attempt_of(n, k, seed, target, policy, members)
    drawn = draws(n, sizes[first : min(last, len(sizes))], seed, target, first, members, attempt)
    bits = np.stack([drawn, ~drawn], 1).reshape(-1, n) if paired else drawn
    if policy == "uniform" or members != "exact_size":
        counts = bits.sum(1)
        if policy != "uniform":
            return bits, np.ones(len(bits))
        found, at = np.unique(counts, return_inverse=True)
        return bits, np.array([kernel_weight(n, int(c)) for c in found])[at]
    mass, rows_of = size_mass(n), np.bincount(np.concatenate([sizes, n - sizes]) if paired else sizes, minlength=n + 1)
    counts = bits.sum(1)
    return bits, mass[counts - 1] / np.maximum(1, rows_of[counts])
