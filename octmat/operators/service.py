"""Datasets as a service: reuse a store, derive one from it, or build it."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.threshold import PROPS, Thresholds
from octmat.operators import accuracy, lookup, store as ops


class GroundSource(Protocol):
    """What models and stores have in common."""

    def query(self, points: DataFrame) -> DataFrame: ...


@dataclass(frozen=True)
class Request:
    model: str
    depth: int
    thresholds: Thresholds
    lo: tuple[int, int, int] = (0, 0, 0)
    hi: tuple[int, int, int] | None = None

    def end(self) -> tuple[int, int, int]:
        return self.hi or (1 << self.depth,) * 3


@dataclass
class Handle:
    """A store with what is known of it."""

    octants: DataFrame
    request: Request
    exact: bool = True
    how: str = "built"
    meta: dict = field(default_factory=dict)

    def query(self, points: DataFrame) -> DataFrame:
        return lookup.search(points, self.octants, self.request.depth)


@dataclass
class ModelSource:
    model: object
    depth: int

    def query(self, points: DataFrame) -> DataFrame:
        return lookup.query_model(points, self.model, self.depth)


def crop(octants: DataFrame, lo, hi, depth: int) -> tuple[DataFrame, bool]:
    """Octants of the box; those that straddle its border are divided until they don't. Exact if none had to be."""
    kept = ops.box(octants.select(*ops.COLUMNS), lo, hi, depth)
    edge = zcode.edge_cells(F.col("level"), depth)
    inside = None
    for c, a, b in zip(zcode.coordinates(F.col("z")), lo, hi, strict=True):
        test = (c >= a) & (c + edge <= b)
        inside = test if inside is None else inside & test
    exact = kept.where(~inside).isEmpty()
    for _ in range(depth):
        across = kept.where(~inside & (F.col("level") < depth))
        if exact or across.isEmpty():
            break
        kept = ops.box(ops.split(kept, across.select("z", "level"), depth), lo, hi, depth)
    return kept, exact


def downsample(octants: DataFrame, level: int, depth: int) -> tuple[DataFrame, bool]:
    """Octants of at most ``level``: finer ones become the volume-weighted mean of theirs, in the finest units of the store.

    Exact where no coarser leaf stands for cells that differ; leaves above the level keep their mean, so with any the result isn't a fresh sampling's.
    """
    coarse = octants.where(F.col("level") <= level).select(*ops.COLUMNS)
    fine = octants.where(F.col("level") > level)
    volume = zcode.cells(F.col("level"), depth).cast("double")
    merged = fine.groupBy(zcode.clear_below(F.col("z"), level, depth).alias("z")).agg(F.sum(volume).alias("v"), *[F.sum(F.col(p) * volume).alias(p) for p in PROPS])
    merged = merged.select("z", F.lit(level).alias("level"), *[(F.col(p) / F.col("v")).alias(p) for p in PROPS])
    return coarse.unionByName(merged), coarse.where(F.col("level") < level).isEmpty()


def loosen(octants: DataFrame, th: Thresholds, depth: int) -> DataFrame:
    """The store at looser thresholds; the same octants as a fresh build's, since a node's mean doesn't depend on them."""
    return ops.recoalesce(octants, th, depth)


def coarsen(octants: DataFrame, have: int, want: int) -> DataFrame:
    """A store of depth ``have`` as one of the lesser depth ``want``: finer octants as means, and places in its units."""
    merged, _ = downsample(octants, want, have)
    return merged.withColumn("z", F.shiftright("z", 3 * (have - want)))


def provide(catalog: list[Handle], want: Request, build) -> Handle:
    """A matching store, else one derived from the catalog, else ``build(want)``.

    A store serves that is of the same model, covers the box and has thresholds as tight. A deeper one serves too: its finest octants are averaged to the wanted
    depth and merged again, so it is not exact: fresh samples of that depth are the model's values at corners.
    """
    for h in catalog:
        if h.request == want:
            return Handle(h.octants, want, h.exact, "reused", h.meta)
    for h in sorted(catalog, key=lambda h: h.request.depth):
        have = h.request
        by = 1 << max(0, have.depth - want.depth)
        lo, hi = tuple(x * by for x in want.lo), tuple(x * by for x in want.end())
        inside = all(a <= b for a, b in zip(have.lo, lo, strict=True)) and all(a >= b for a, b in zip(have.end(), hi, strict=True))
        if have.model == want.model and have.depth >= want.depth and inside and have.thresholds.tighter(want.thresholds):
            octants, exact = h.octants, h.exact and have.depth == want.depth
            if have.depth > want.depth:
                octants = coarsen(octants, have.depth, want.depth)
            if have.thresholds != want.thresholds or have.depth > want.depth:
                octants = loosen(octants, want.thresholds, want.depth)
            if (have.lo, have.end()) != (lo, hi):
                octants, fits = crop(octants, want.lo, want.end(), want.depth)
                exact &= fits
            return Handle(octants, want, exact, "derived", {})
    return Handle(build(want), want, True, "built", {})


def describe(name: str, handle: Handle, measured: DataFrame | None = None) -> DataFrame:
    """The catalog row of a store: request, thresholds, levels, and the error rates of ``measured``, the row of ``accuracy.errors`` or ``local.build_errors``."""
    r = handle.request
    spark = handle.octants.sparkSession
    levels = accuracy.histogram(handle.octants).agg(F.sort_array(F.collect_list(F.struct("level", "n"))).alias("levels"))
    th = F.create_map(*[x for p in PROPS for x in (F.lit(p), F.lit(r.thresholds.of(p)))])
    row = levels.select(F.lit(name).alias("name"), F.struct(F.array(*map(F.lit, r.lo)).alias("lo"), F.array(*map(F.lit, r.end())).alias("hi")).alias("region"), F.lit(r.depth).alias("depth"), th.alias("thresholds"), "levels", F.lit(handle.exact).alias("exact"), F.lit(handle.how).alias("how"))
    none = spark.range(1).select(*[F.lit(None).cast("double").alias(f"{m}_{p}") for m in ("snr", "psnr") for p in PROPS])
    both = row.crossJoin(F.broadcast(none if measured is None else measured))  # one row each
    maps = [F.create_map(*[x for p in PROPS for x in (F.lit(p), F.col(f"{m}_{p}"))]).alias(m) for m in ("snr", "psnr")]
    return both.select("name", "region", "depth", "thresholds", *maps, "levels", "exact", "how")
