"""When siblings are alike enough to be one octant."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

PROPS = ("vp", "vs", "rho")
FACTORS = (0.25, 0.5, 1.0, 2.0, 4.0)


@dataclass(frozen=True)
class Thresholds:
    """Parts of the mean by which a value may differ from it, inclusive."""

    vp: float = 0.05
    vs: float = 0.02
    rho: float = 0.02

    def scale(self, factor: float) -> Thresholds:
        return replace(self, vp=self.vp * factor, vs=self.vs * factor, rho=self.rho * factor)

    def of(self, prop: str) -> float:
        return getattr(self, prop)

    def tighter(self, other: Thresholds) -> bool:
        return all(self.of(p) <= other.of(p) for p in PROPS)


def within(low: Column, high: Column, mean: Column, part: float | Column) -> Column:
    """All values between ``low`` and ``high`` within ``part`` of the mean's size. A zero mean needs zero values."""
    most = F.abs(mean) * part
    return (high - mean <= most) & (mean - low <= most)


def homogeneous(th: Thresholds, get: Callable[[str, str], Column], props=PROPS) -> Column:
    """The test over all properties; ``get(prop, 'min' | 'max' | 'mean')`` gives the columns."""
    out = None
    for p in props:
        test = within(get(p, "min"), get(p, "max"), get(p, "mean"), th.of(p))
        out = test if out is None else out & test
    return out


def alike(values: list[tuple[float, ...]], th: Thresholds, props=PROPS) -> bool:
    """The same test on plain tuples, for the scalar stack."""
    for c, p in enumerate(props):
        column = [v[c] for v in values]
        if any(x is None for x in column):
            return False
        mean = sum(column) / len(column)
        most = abs(mean) * th.of(p)
        if max(column) - mean > most or mean - min(column) > most:
            return False
    return True
