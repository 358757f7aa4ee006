"""Bands of coalition sizes and how draws are dealt to them. All on the driver: a few numbers for each size."""

from __future__ import annotations

import math
from dataclasses import dataclass

from coalval.weights import SizeWeights


@dataclass(frozen=True)
class Stratification:
    """A partition of the sizes 1..n."""

    bands: tuple[tuple[int, ...], ...]

    def __post_init__(self) -> None:
        flat = sorted(k for b in self.bands for k in b)
        if flat != list(range(1, len(flat) + 1)) or not all(self.bands):
            raise ValueError("bands must cover the sizes 1..n once, none empty")

    def omega(self, p: SizeWeights) -> list[float]:
        return [math.fsum(p.w[k - 1] for k in b) for b in self.bands]

    def of_size(self) -> dict[int, int]:
        return {k: r for r, b in enumerate(self.bands, 1) for k in b}


def band_count(n: int, m: int) -> int:
    """As many bands as m draws can be expected to fill."""
    if m < 1 or n < 1:
        raise ValueError("m and n must be positive")
    return 1 if n == 1 else min(n, max(1, int(m / (2 * n * math.log(n)))))


def equal_mass_bands(p: SizeWeights, bands: int) -> Stratification:
    """Contiguous bands, each closed once it holds its share of the mass; what is left joins the last."""
    done: list[list[int]] = []
    own, mass = [], 0.0
    for k in range(1, p.n + 1):
        own.append(k)
        mass += p.p[k - 1]
        if mass >= 1 / bands - 1e-12 and len(done) < bands:
            done.append(own)
            own, mass = [], 0.0
    if own:
        if len(done) >= bands or not done or mass < 1e-9:
            done = [*done[:-1], (done[-1] if done else []) + own]
        else:
            done.append(own)
    return Stratification(tuple(map(tuple, done)))


def largest_remainder(shares: list[float], m: int) -> list[int]:
    total = math.fsum(shares)
    exact = [m * s / total for s in shares]
    out = [int(x + 1e-9) for x in exact]
    for i in sorted(range(len(out)), key=lambda i: (out[i] - exact[i], i))[: m - sum(out)]:
        out[i] += 1
    return out


def allocate(strata: Stratification, p: SizeWeights, m: int, alloc: str = "q", spread: list[float] | None = None) -> list[int]:
    """Draws of each band: by the mass of q, of p, or ('neyman') by weight times a pilot's standard deviation."""
    if alloc == "neyman":
        share = [o * s for o, s in zip(strata.omega(p), spread, strict=True)]
        if math.fsum(share) <= 0:
            share = strata.omega(p)
    else:
        law = {"q": p.q, "p": p.p}[alloc]
        share = [math.fsum(law[k - 1] for k in b) for b in strata.bands]
    return largest_remainder(share, m)


def optimal_bands(means: list[float], bands: int, weight: list[float] | None = None) -> Stratification:
    """Contiguous bands of least squared error of the size means: a dynamic programme over prefix sums."""
    n = len(means)
    w = weight or [1.0] * n
    sums = [[0.0] * (n + 1) for _ in range(3)]
    for i, (x, v) in enumerate(zip(means, w, strict=True)):
        for row, add in zip(sums, (v, v * x, v * x * x), strict=True):
            row[i + 1] = row[i] + add

    def cost(i: int, j: int) -> float:
        v, s, t = (row[j] - row[i] for row in sums)
        return max(0.0, t - s * s / v) if v > 0 else 0.0

    best = [[math.inf] * (n + 1) for _ in range(bands + 1)]
    back = [[0] * (n + 1) for _ in range(bands + 1)]
    best[0][0] = 0.0
    for g in range(1, bands + 1):
        for j in range(g, n + 1):
            best[g][j], back[g][j] = min((best[g - 1][i] + cost(i, j), i) for i in range(g - 1, j))
    cuts, j = [], n
    for g in range(bands, 0, -1):
        cuts.append(tuple(range(back[g][j] + 1, j + 1)))
        j = back[g][j]
    return Stratification(tuple(reversed(cuts)))
