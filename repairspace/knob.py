"""The parameter of a clustering algorithm as a random variable. Its distribution function is emitted as a Catalyst column."""

from __future__ import annotations

import math
from bisect import bisect_right
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _clamp(x: Column, lo: float, hi: float) -> Column:
    return F.least(F.greatest(x.cast("double"), F.lit(float(lo))), F.lit(float(hi)))


class Density:
    """A distribution on [lo, hi]: the share of mass up to x, as a column and as a number."""

    def column(self, x: Column, lo: float, hi: float) -> Column:
        raise NotImplementedError

    def value(self, x: float, lo: float, hi: float) -> float:
        raise NotImplementedError

    def mean(self, lo: float, hi: float, steps: int = 4096) -> float:
        """E[x] = hi - the integral of the distribution function."""
        w = (hi - lo) / steps
        return hi - sum(self.value(lo + (i + 0.5) * w, lo, hi) for i in range(steps)) * w


@dataclass(frozen=True)
class Uniform(Density):
    def column(self, x, lo, hi):
        return (_clamp(x, lo, hi) - F.lit(float(lo))) / F.lit(float(hi - lo))

    def value(self, x, lo, hi):
        return (min(max(x, lo), hi) - lo) / (hi - lo)

    def mean(self, lo, hi, steps=0):
        return (lo + hi) / 2


@dataclass(frozen=True)
class Histogram(Density):
    """Piecewise constant; mass outside [lo, hi] is cut off and the rest rescaled."""

    edges: tuple[float, ...]
    weights: tuple[float, ...]

    def _raw(self, x: float) -> float:
        i = bisect_right(self.edges, x) - 1
        if i < 0:
            return 0.0
        if i >= len(self.weights):
            return float(sum(self.weights))
        return sum(self.weights[:i]) + self.weights[i] * (x - self.edges[i]) / (self.edges[i + 1] - self.edges[i])

    def value(self, x, lo, hi):
        a, b = self._raw(lo), self._raw(hi)
        return (self._raw(min(max(x, lo), hi)) - a) / (b - a)

    def column(self, x, lo, hi):
        x, total = _clamp(x, lo, hi), F.lit(-self._raw(lo))
        for a, b, w in zip(self.edges, self.edges[1:], self.weights, strict=False):
            total = total + F.lit(float(w)) * (_clamp(x, a, b) - F.lit(float(a))) / F.lit(float(b - a))
        return total / F.lit(self._raw(hi) - self._raw(lo))

    @staticmethod
    def from_sample(df: DataFrame, value: str, bins: int, lo: float, hi: float) -> Histogram:
        """Equal bins with the counts of a column; one aggregate, ``bins`` rows to the driver."""
        width = (hi - lo) / bins
        rows = df.where(F.col(value).between(lo, hi)).groupBy(F.least(F.floor((F.col(value) - lo) / width), F.lit(bins - 1)).alias("bin")).count().collect()
        counts = {r["bin"]: r["count"] for r in rows}
        return Histogram(tuple(lo + i * width for i in range(bins + 1)), tuple(float(counts.get(i, 0)) for i in range(bins)))


@dataclass(frozen=True)
class Triangular(Density):
    mode: float

    def value(self, x, lo, hi):
        x, m = min(max(x, lo), hi), self.mode
        if x <= m and m > lo:
            return (x - lo) ** 2 / ((hi - lo) * (m - lo))
        return 1 - (hi - x) ** 2 / ((hi - lo) * (hi - m)) if hi > m else 1.0

    def column(self, x, lo, hi):
        x, m = _clamp(x, lo, hi), self.mode
        up = (x - lo) * (x - lo) / ((hi - lo) * (m - lo)) if m > lo else F.lit(0.0)
        down = 1 - (hi - x) * (hi - x) / ((hi - lo) * (hi - m)) if hi > m else F.lit(1.0)
        return F.when(x <= m, up).otherwise(down)


@dataclass(frozen=True)
class TruncatedExponential(Density):
    rate: float

    def value(self, x, lo, hi):
        return (1 - math.exp(-self.rate * (min(max(x, lo), hi) - lo))) / (1 - math.exp(-self.rate * (hi - lo)))

    def column(self, x, lo, hi):
        return (1 - F.exp(-self.rate * (_clamp(x, lo, hi) - lo))) / (1 - math.exp(-self.rate * (hi - lo)))


@dataclass(frozen=True)
class TruncatedNormal(Density):
    """Through a fine histogram, so that no error function is needed on the executors."""

    centre: float
    spread: float
    bins: int = 256

    def _histogram(self, lo: float, hi: float) -> Histogram:
        edges = [lo + (hi - lo) * i / self.bins for i in range(self.bins + 1)]
        below = [0.5 * (1 + math.erf((e - self.centre) / (self.spread * math.sqrt(2)))) for e in edges]
        return Histogram(tuple(edges), tuple(b - a for a, b in zip(below, below[1:], strict=False)))

    def value(self, x, lo, hi):
        return self._histogram(lo, hi).value(x, lo, hi)

    def column(self, x, lo, hi):
        h = self._histogram(lo, hi)
        x = _clamp(x, lo, hi)
        at = F.least(F.floor((x - lo) * self.bins / (hi - lo)), F.lit(self.bins - 1)).cast("int")
        before = [0.0]
        for w in h.weights:
            before.append(before[-1] + w)
        first, size = F.array(*map(F.lit, before)), F.array(*map(F.lit, h.weights))
        return (F.get(first, at) + F.get(size, at) * ((x - lo) * self.bins / (hi - lo) - at)) / before[-1]


@dataclass(frozen=True)
class Discrete(Density):
    """A few values with given probabilities. ``open_below``: value(x) counts values < x (knobs closed on the left)."""

    values: tuple[float, ...]
    probs: tuple[float, ...]
    include: bool = False

    def value(self, x, lo, hi):
        total = sum(self.probs)
        return sum(p for v, p in zip(self.values, self.probs, strict=True) if v < x or (v == x and self.include)) / total if x < hi or self.include else 1.0

    def column(self, x, lo, hi):
        total, out = sum(self.probs), F.lit(0.0)
        for v, p in zip(self.values, self.probs, strict=True):
            out = out + F.when(x >= v if self.include else x > v, F.lit(p / total)).otherwise(F.lit(0.0))
        return out if self.include else F.when(x >= hi, F.lit(1.0)).otherwise(out)

    def mean(self, lo, hi, steps=0):
        return sum(v * p for v, p in zip(self.values, self.probs, strict=True)) / sum(self.probs)


@dataclass(frozen=True)
class Restricted(Density):
    """A density given that the knob lies in disjoint regions."""

    base: Density
    regions: tuple[tuple[float, float], ...]

    def _total(self, lo: float, hi: float) -> float:
        return sum(self.base.value(b, lo, hi) - self.base.value(a, lo, hi) for a, b in self.regions)

    def value(self, x, lo, hi):
        return sum(self.base.value(min(max(x, a), b), lo, hi) - self.base.value(a, lo, hi) for a, b in self.regions) / self._total(lo, hi)

    def column(self, x, lo, hi):
        out = F.lit(0.0)
        for a, b in self.regions:
            out = out + self.base.column(_clamp(x, a, b), lo, hi) - F.lit(self.base.value(a, lo, hi))
        return out / F.lit(self._total(lo, hi))


@dataclass(frozen=True)
class Knob:
    """A named knob on [lo, hi]. Supports are half open: [a, b) if closed on the left, (a, b] if closed on the right."""

    name: str
    lo: float
    hi: float
    density: Density = field(default_factory=Uniform)
    closed: str = "left"

    def __post_init__(self):
        if not self.lo < self.hi or self.closed not in ("left", "right"):
            raise ValueError("a knob needs lo < hi and closed 'left' or 'right'")

    def mass(self, lo: Column, hi: Column) -> Column:
        return self.density.column(hi, self.lo, self.hi) - self.density.column(lo, self.lo, self.hi)

    def mass_of(self, lo: float, hi: float) -> float:
        return self.density.value(hi, self.lo, self.hi) - self.density.value(lo, self.lo, self.hi)

    def mean(self) -> float:
        return self.density.mean(self.lo, self.hi)

    def contains(self, lo: Column, hi: Column, x: float) -> Column:
        """Scalar comparisons, so that the Parquet scan gets them. The top of the range belongs to what lives up to it."""
        if self.closed == "right":
            return (lo < x) & (hi >= x)
        return (lo <= x) & ((hi > x) | (hi == self.hi) & (F.lit(float(x)) == self.hi))

    def condition(self, regions: list[tuple[float, float]]) -> Knob:
        return replace(self, density=Restricted(self.density, tuple(regions)))
