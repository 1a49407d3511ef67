"""Answering points: paths of points, the store by four strategies, and the models themselves."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.threshold import PROPS
from octmat.sources.shared import table

#: Octants up to which the index is broadcast: 40 bytes each.
MOST_BROADCAST = 2_000_000
#: A linear congruential generator that fits in SQL's 64-bit integers: fixed values.
MULTIPLIER, INCREMENT, MODULUS = 1103515245, 12345, 1 << 31
STARTS = 18


def starts(spark: SparkSession, sf_dir: str, depth: int, paths: int = STARTS) -> DataFrame:
    """(path_id, z): the first nations seed the paths."""
    seed = F.pmod((F.col("n_nationkey").cast("long") + 1) * MULTIPLIER + INCREMENT, F.lit(MODULUS))
    return table(spark, sf_dir, "nation").where(F.col("n_nationkey") < paths).select(F.col("n_nationkey").alias("path_id"), F.pmod(seed, F.lit(1 << 3 * depth)).alias("z"))


def _numbered(seeds: DataFrame, n: int) -> DataFrame:
    """Each seed with seq from 0 to n - 1; the numbers are dealt over the tasks, the few seeds go to all of them."""
    return seeds.sparkSession.range(n).withColumnRenamed("id", "seq").crossJoin(F.broadcast(seeds))


def _points(df: DataFrame) -> DataFrame:
    return df.select("path_id", "seq", "z", *[c.cast("int").alias(n) for n, c in zip("ijk", zcode.coordinates(F.col("z")), strict=True)])


def random_points(seeds: DataFrame, n: int, depth: int) -> DataFrame:
    """n points a path anywhere in the cube, each from its own number, so no order is needed to make them."""
    df = _numbered(seeds.select("path_id"), n)
    x = F.pmod((F.col("path_id").cast("long") * n + F.col("seq") + 1) * MULTIPLIER + INCREMENT, F.lit(MODULUS))
    x = F.pmod(F.shiftright(x, 7) * MULTIPLIER + INCREMENT, F.lit(MODULUS))
    z = F.shiftright(x, 3)
    for _ in range(1, -(-3 * depth // 28)):  # a draw has 28 bits; cubes deeper than 9 levels take more draws
        x = F.pmod(F.shiftright(x, 7) * MULTIPLIER + INCREMENT, F.lit(MODULUS))
        z = F.shiftleft(z, 28) + F.shiftright(x, 3)
    return _points(df.withColumn("z", F.pmod(z, F.lit(1 << 3 * depth))))


def z_paths(seeds: DataFrame, n: int, depth: int) -> DataFrame:
    """n points a path along the Z-order from its start, as mesh generation asks for them; it goes on at the cube's begin."""
    df = _numbered(seeds.select("path_id", "z"), n)
    return _points(df.withColumn("z", F.pmod(F.col("z") + F.col("seq"), F.lit(1 << 3 * depth))))


def query_model(points: DataFrame, model: Callable[[DataFrame, int], DataFrame], depth: int) -> DataFrame:
    """The baseline: the model evaluated at each point."""
    return model(points, depth).select(*points.columns, *PROPS)


def lookup_ancestors(points: DataFrame, store: DataFrame, depth: int, levels: list[int] | None = None) -> DataFrame:
    """Each point's ancestors, at the levels that the store has, joined by equality."""
    up = points.withColumn("a", F.explode(zcode.ancestors(F.col("z"), depth, levels=levels)))
    octants = store.select(F.col("z").alias("oz"), F.col("level").alias("ol"), *PROPS)
    return up.join(octants, (F.col("a.z") == F.col("oz")) & (F.col("a.level") == F.col("ol"))).select(*points.columns, "ol", *PROPS).withColumnRenamed("ol", "level")


#: Octants that a task searches in order, and octants that share a bin.
ROWS_A_PREFIX = 100
ROWS_A_BIN = 8


def _prefix(store: DataFrame, depth: int, rows: int, level: int | None) -> int:
    from octmat.operators.store import prefix_for

    return prefix_for(store.count(), depth, rows) if level is None else level


def lookup_asof(points: DataFrame, store: DataFrame, depth: int, prefix_level: int | None = None) -> DataFrame:
    """The greatest octant not behind the point, as a search in an ordered index: one sort of both sides by prefix.

    The prefix's level follows the store's size, which is counted where no level is given (a written store has the count in its files). Octants above the prefix
    stand in each of their prefixes; rows that contain no point are dropped at the end.
    """
    prefix_level = _prefix(store, depth, ROWS_A_PREFIX, prefix_level)
    up = 3 * (depth - prefix_level)
    one = 1 << up
    octants = store.select("z", "level", zcode.z_end(F.col("z"), F.col("level"), depth).alias("end"), *PROPS)
    first, last = F.shiftright("z", up), F.shiftright(F.col("end") - 1, up)
    octants = octants.withColumn("prefix", F.explode(F.sequence(first, last)))
    octants = octants.select("prefix", F.greatest("z", F.col("prefix") * one).alias("at"), F.lit(0).alias("q"), F.struct("level", "end", *PROPS).alias("o"), *[F.lit(None).cast(t).alias(c) for c, t in points.dtypes])
    asked = points.select(F.shiftright("z", up).alias("prefix"), F.col("z").alias("at"), F.lit(1).alias("q"), F.lit(None).cast(octants.schema["o"].dataType).alias("o"), *points.columns)
    w = Window.partitionBy("prefix").orderBy("at", "q").rowsBetween(Window.unboundedPreceding, 0)
    found = octants.unionByName(asked).withColumn("hit", F.last("o", True).over(w)).where("q = 1")
    return found.where(F.col("at") < F.col("hit.end")).select(*points.columns, "hit.level", *[f"hit.{p}" for p in PROPS])


def lookup_interval(points: DataFrame, store: DataFrame, depth: int, prefix_level: int | None = None) -> DataFrame:
    """A range join by bins: equality on the prefix, whose level follows the store's size, then the interval."""
    prefix_level = _prefix(store, depth, ROWS_A_BIN, prefix_level)
    up = 3 * (depth - prefix_level)
    octants = store.select(F.col("z").alias("oz"), "level", zcode.z_end(F.col("z"), F.col("level"), depth).alias("end"), *PROPS)
    octants = octants.withColumn("bin", F.explode(F.sequence(F.shiftright("oz", up), F.shiftright(F.col("end") - 1, up))))
    return points.join(octants, (F.shiftright("z", up) == F.col("bin")) & (F.col("z") >= F.col("oz")) & (F.col("z") < F.col("end"))).select(*points.columns, "level", *PROPS)


def lookup_broadcast(points: DataFrame, store: DataFrame, depth: int, most: int = MOST_BROADCAST, timed: bool = False) -> DataFrame:
    """A sorted index in every task, if the store has at most ``most`` octants; beyond it the search by prefix. ``timed`` adds ``store_s``, the seconds of an answer in its batch."""
    if store.limit(most + 1).count() > most:
        return lookup_asof(points, store, depth)
    rows = store.select("z", "level", *PROPS).toPandas().sort_values("z")
    index = [rows[c].to_numpy() for c in ("z", "level", *PROPS)]
    sent = points.sparkSession.sparkContext.broadcast(index)
    from pyspark.sql import types as T

    def run(frames):
        z, level, *values = sent.value
        end = z + (1 << 3 * (depth - level.astype(np.int64)))
        for f in frames:
            began = time.perf_counter()
            q = f["z"].to_numpy()
            at = np.searchsorted(z, q, side="right") - 1
            ok = (at >= 0) & (q < end[at])
            out = f[ok].reset_index(drop=True)
            found = pd.DataFrame({"level": level[at[ok]], **{p: v[at[ok]] for p, v in zip(PROPS, values, strict=True)}})
            if timed:
                found["store_s"] = (time.perf_counter() - began) / max(1, len(q))
            yield pd.concat([out, found], axis=1)

    doubles = [*PROPS, "store_s"] if timed else PROPS
    schema = T.StructType([*points.schema.fields, T.StructField("level", T.IntegerType()), *[T.StructField(p, T.DoubleType()) for p in doubles]])
    return points.mapInPandas(run, schema)


STRATEGIES = {"ancestors": lookup_ancestors, "asof": lookup_asof, "interval": lookup_interval, "broadcast": lookup_broadcast}


def search(points: DataFrame, store: DataFrame, depth: int, strategy: str = "ancestors", levels: list[int] | None = None) -> DataFrame:
    """Each point with the level and values of the octant that contains it; points outside the store are left out. ``levels`` are those that the store has, if known."""
    if strategy == "ancestors":
        return lookup_ancestors(points, store, depth, levels)
    return STRATEGIES[strategy](points, store, depth)
