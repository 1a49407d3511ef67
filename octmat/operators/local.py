"""Building within cubes by columns alone: all levels of a cube in one stage, without an exchange.

Samples partitioned by cube satisfy every grouping by (cube, part of z), so a chain of aggregates runs where the
samples are made. A node carries its leaves as an array, replaced by a single entry when it merges;
the array of a cube is bounded by its samples.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from octmat.functions.threshold import FACTORS, PROPS, Thresholds, homogeneous
from octmat.operators.accuracy import rates
from octmat.operators.rounds import build_seam
from octmat.sources.shared import written


def _get(p, what):
    return F.sum(p) / F.lit(8.0) if what == "mean" else {"min": F.min, "max": F.max}[what](p)


def _spread(p):
    """Squares of eight means about their own, for whole numbers exactly: what cancels is of one node only, and nothing where all are equal."""
    return F.when(F.max(p) > F.min(p), F.greatest(F.sum(F.col(p) * F.col(p)) - F.sum(p) * F.sum(p) / F.lit(8.0), F.lit(0.0))).otherwise(0.0)


def build_cubes(samples: DataFrame, th: Thresholds, cube_level: int, depth: int, mixed: bool = False) -> DataFrame:
    """Octants of each cube, merged up to the cube itself. ``mixed`` samples are of several levels: a coarse one is alone in its groups until these are its siblings'."""
    rows = samples.select("sub", F.col("z").alias("a"), F.lit(True).alias("whole"), *PROPS, F.col("level").alias("own") if mixed else F.lit(depth).alias("own"))
    for level in range(depth - 1, cube_level - 1, -1):
        up = 3 * (depth - level)
        ok = F.coalesce((F.count(F.lit(1)) == 8) & F.bool_and("whole") & (F.count("vp") == 8) & (F.count("vs") == 8) & (F.count("rho") == 8) & homogeneous(th, _get), F.lit(False))
        cell = F.struct(F.col("a").alias("z"), F.col("own").alias("level"), *PROPS)
        leaves = F.collect_list(cell) if level == depth - 1 else F.flatten(F.collect_list("leaves"))
        alone = F.max("own") <= level if mixed else F.lit(False)
        mean = lambda p, alone=alone: F.when(alone, F.max(p)).otherwise(_get(p, "mean")) if mixed else _get(p, "mean")
        rows = rows.groupBy("sub", F.shiftright("a", 3).alias("a")).agg(ok.alias("ok"), alone.alias("alone"), F.least(F.max("own"), F.lit(level)).alias("own"), *[mean(p).alias(p) for p in PROPS], leaves.alias("leaves"))
        here = F.array(F.struct(F.shiftleft("a", up).alias("z"), F.lit(level).alias("level"), *PROPS))
        rows = rows.withColumn("leaves", F.when(F.col("ok"), here).otherwise(F.col("leaves"))).withColumn("whole", F.col("ok") | F.col("alone")).drop("ok", "alone")
    if depth == cube_level:
        return rows.select(F.col("a").alias("z"), F.lit(depth).alias("level"), *PROPS)
    return rows.select(F.explode("leaves").alias("x")).select("x.*")


def build_local(samples: DataFrame, th: Thresholds, cube_level: int, depth: int, mixed: bool = False) -> DataFrame:
    return build_seam(build_cubes(samples, th, cube_level, depth, mixed), th, cube_level, depth)


def build_errors(samples: DataFrame, th: Thresholds, cube_level: int, depth: int, factors=FACTORS, mixed: bool = False) -> DataFrame:
    """(factor, stored, samples, mse_*, snr_*, psnr_*): how many octants each of ``factors`` stores and how far they are off, in the pass that merges.

    A node's squared error, if it merges, is that of its children about their means and that of these about its own. What a factor has stored below a node so far is carried with its error; the last row has the sums. The mean is over finest cells. Needs
    samples that cover the cube; ``mixed`` ones may be of several levels.
    """
    own = F.col("level") if mixed else F.lit(depth)
    cells = F.pow(F.lit(8.0), depth - own)
    leaf = F.struct(F.lit(1).cast("long").alias("stored"), *[F.lit(0.0).alias(p) for p in PROPS])
    squares = [x for p in PROPS for x in ((F.col(p) * F.col(p) * cells).alias(f"q_{p}"), (F.col(p) * F.col(p)).alias(f"x_{p}"), F.lit(0.0).alias(f"e_{p}"))]
    state = samples.select("sub", F.col("z").alias("a"), own.alias("own"), F.lit(1).cast("long").alias("n"), *PROPS, *squares, F.array(*[F.lit(True)] * len(factors)).alias("merged"), F.array(*[leaf] * len(factors)).alias("cut"))
    for level in range(depth - 1, -1, -1):
        keys = [F.col("sub")] if level >= cube_level else []
        alone = F.max("own") <= level if mixed else F.lit(False)
        size = float(8 ** (depth - level))
        agg = state.groupBy(*keys, F.shiftright("a", 3).alias("a")).agg(
            alone.alias("alone"), F.least(F.max("own"), F.lit(level)).alias("own"), F.sum("n").alias("n"),
            *[(F.when(alone, F.max(p)).otherwise(_get(p, "mean")) if mixed else _get(p, "mean")).alias(p) for p in PROPS],
            *[F.sum(f"q_{p}").alias(f"q_{p}") for p in PROPS], *[F.max(f"x_{p}").alias(f"x_{p}") for p in PROPS],
            *[(F.sum(f"e_{p}") + _spread(p) * size / 8).alias(f"e_{p}") for p in PROPS],
            F.array(*[alone | homogeneous(th.scale(f), _get) & F.bool_and(F.col("merged")[i]) for i, f in enumerate(factors)]).alias("merged"),
            F.array(*[F.struct(F.sum(F.col("cut")[i]["stored"]).alias("stored"), *[F.sum(F.col("cut")[i][p]).alias(p) for p in PROPS]) for i in range(len(factors))]).alias("cut"),
        )
        here = F.struct(F.lit(1).cast("long").alias("stored"), *[F.col(f"e_{p}").alias(p) for p in PROPS])
        state = agg.withColumn("cut", F.array(*[F.when(F.col("merged")[i] & ~F.col("alone"), here).otherwise(F.col("cut")[i]) for i in range(len(factors))])).drop("alone")
    rows = state.select("*", F.explode(F.arrays_zip(F.array(*map(F.lit, factors)).alias("factor"), "cut")).alias("r"))
    one = rows.select(F.col("r.factor").alias("factor"), F.col("r.cut.stored").alias("stored"), "n", F.lit(float(8**depth)).alias("w"), *[c for p in PROPS for c in (F.col(f"r.cut.{p}").alias(f"e_{p}"), F.col(f"q_{p}"), F.col(f"x_{p}").alias(f"m_{p}"))])
    return one.select("factor", "stored", *rates())


NODE = "z long, level int, n long, vp double, vs double, rho double, sse_vp double, sse_vs double, sse_rho double, fstar double, merged array<boolean>, above array<boolean>"


def _nodes(x: np.ndarray, size: int, th: Thresholds, depth: int, cube_level: int, factors) -> Iterator[pa.RecordBatch]:
    """All nodes of whole cubes, a level at a time; x is z and the properties of their samples. The cubes' own verdict on what is above them is empty."""
    first = x[0, ::size].astype(np.int64)
    mean = x[1:].reshape(len(PROPS), len(first), size)
    sse, fstar, merged = np.zeros_like(mean), np.zeros(mean.shape[1:]), np.ones((len(factors), *mean.shape[1:]), bool)
    for level in range(depth, cube_level - 1, -1):
        here = 8 ** (level - cube_level)
        cells = 8 ** (depth - level)
        own = mean, sse, fstar, merged
        above = None
        if level > cube_level:
            g = mean.reshape(len(PROPS), len(first), here // 8, 8)
            up = g.sum(axis=3) / 8
            high, low = g.max(axis=3) - up, up - g.min(axis=3)
            merged = merged.reshape(len(factors), len(first), here // 8, 8).all(axis=3)
            worst = np.zeros(up.shape[1:])
            for c, p in enumerate(PROPS):
                off, part = np.maximum(high[c], low[c]), np.abs(up[c]) * th.of(p)
                with np.errstate(divide="ignore", invalid="ignore"):
                    worst = np.maximum(worst, np.where(off == 0, 0.0, np.where(up[c] == 0, np.inf, off / part)))
                for i, f in enumerate(factors):
                    most = np.abs(up[c]) * th.scale(f).of(p)
                    merged[i] &= (high[c] <= most) & (low[c] <= most)
            fstar = np.maximum(fstar.reshape(len(first), here // 8, 8).max(axis=2), worst)
            sse = sse.reshape(g.shape).sum(axis=3) + cells * ((g - up[..., None]) ** 2).sum(axis=3)
            mean, above = up, np.repeat(merged, 8, axis=2)
        z = first[:, None] + np.arange(here) * cells
        m, e, f, v = own
        flags = lambda b: pa.ListArray.from_arrays(pa.array(np.arange(0, z.size * len(factors) + 1, len(factors), dtype=np.int32)), pa.array(np.moveaxis(b, 0, -1).ravel()))
        none = pa.ListArray.from_arrays(pa.array(np.zeros(z.size + 1, np.int32)), pa.array([], pa.bool_()))
        columns = [pa.array(z.ravel()), pa.array(np.full(z.size, level, np.int32)), pa.array(np.full(z.size, cells, np.int64)), *[pa.array(c.ravel()) for c in (*m, *e)], pa.array(f.ravel()), flags(v), none if above is None else flags(above)]
        yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in NODE.split(", ")])


def build_pyramid(samples: DataFrame, th: Thresholds, cube_level: int, depth: int, factors=FACTORS) -> DataFrame:
    """Every node of the complete tree: (z, level, n, vp, vs, rho, sse_*, fstar, merged, above), in one pass for all ``factors``.

    A node's means don't depend on the thresholds, so one pass serves a whole sweep: ``fstar`` is the factor from which the node
    merges (the largest deviation over its threshold, of the node and of all below), ``merged`` the verdict for each of ``factors``
    by the same product form that the builders use, ``above`` that of its parent. Needs uniform samples in partitions of whole cubes.
    Within cubes nodes are made as blocks, without an exchange; above them each level is a small table.
    """
    size = 8 ** (depth - cube_level)

    def run(batches):
        held: list[np.ndarray] = []
        n = 0
        for b in batches:
            held.append(np.stack([np.array(b.column(i), dtype=np.float64) for i in range(4)]))
            n += b.num_rows
            if n >= size:
                x = np.concatenate(held, axis=1)
                whole = n // size * size
                yield from _nodes(x[:, :whole], size, th, depth, cube_level, factors)
                held, n = [x[:, whole:]], n - whole
        if n:
            raise ValueError(f"a partition ends within a cube: {n} samples of {size}")

    inner = written(samples.select("z", *PROPS).mapInArrow(run, NODE), "pyramid", "level")
    names = [c.split()[0] for c in NODE.split(", ")]
    out = [inner.where(F.col("level") > cube_level).select(*names)]
    state = inner.where(F.col("level") == cube_level)
    for level in range(cube_level - 1, -1, -1):
        up, cells = 3 * (depth - level), float(8 ** (depth - level))
        worst = None
        for p in PROPS:
            mean = _get(p, "mean")
            off = F.greatest(F.max(p) - mean, mean - F.min(p))
            f = F.when(off == 0, F.lit(0.0)).when(mean == 0, F.lit(float("inf"))).otherwise(off / (F.abs(mean) * th.of(p)))
            worst = f if worst is None else F.greatest(worst, f)
        agg = state.groupBy(F.shiftleft(F.shiftright("z", up), up).alias("z")).agg(
            F.lit(level).alias("level"), F.sum("n").alias("n"), *[_get(p, "mean").alias(p) for p in PROPS],
            *[(F.sum(f"sse_{p}") + _spread(p) * cells / 8).alias(f"sse_{p}") for p in PROPS], F.greatest(F.max("fstar"), worst).alias("fstar"),
            F.array(*[homogeneous(th.scale(f), _get) & F.bool_and(F.col("merged")[i]) for i, f in enumerate(factors)]).alias("merged"),
            F.collect_list(F.struct(*[c for c in names if c != "above"])).alias("kids"),
        )
        agg = written(agg, "pyramid")
        out.append(agg.select(F.explode("kids").alias("x"), F.col("merged").alias("up")).select("x.*", F.col("up").alias("above")))
        state = agg.drop("kids")
    out.append(state.drop("above").withColumn("above", F.array(*[F.lit(False)] * len(factors))).select(*names))
    return reduce(DataFrame.unionByName, out)


def cut(pyramid: DataFrame, factor: float, factors=FACTORS) -> DataFrame:
    """The octree at one factor: merged nodes, and finest cells, below a node that isn't."""
    i = factors.index(factor)
    return pyramid.where(F.col("merged")[i] & ~F.col("above")[i]).select("z", "level", *PROPS)
