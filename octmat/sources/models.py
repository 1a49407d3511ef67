"""Stand-ins for the black-box programs: each adds vp, vs and rho (whole numbers held as doubles) to cells.

They replace the masked programs of the reference, whose values are not public; what they share with
those is the shape: detail near the surface and mixed resolution (blend), soft sediments in a bowl (basin).
"""

from __future__ import annotations

import time
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.prefix import prefix_sum
from octmat.sources.shared import table, written

PROPS = ("vp", "vs", "rho")


def _div(a: Column, b) -> Column:
    return F.call_function("div", a, b if isinstance(b, Column) else F.lit(b))


def basin(water: bool = False) -> Callable[[DataFrame, int], DataFrame]:
    """An analytic bowl of soft sediments in hard rock; with ``water`` the shallow rim of one side has vs 0."""

    def model(cells: DataFrame, depth: int) -> DataFrame:
        n = 1 << depth
        i, j, k = (F.col(c).cast("long") for c in "ijk")
        r2 = (2 * i - n) * (2 * i - n) + (2 * j - n) * (2 * j - n)
        bowl = F.greatest(F.lit(0).cast("long"), F.shiftright((F.lit(n * n) - r2) * n, 2 * depth + 2))
        inside = k < bowl
        value = lambda soft, hard: F.when(inside, soft[0] + F.shiftright(k * soft[1], depth)).otherwise(hard[0] + F.shiftright(k * hard[1], depth)).cast("double")
        vs = value((300, 800), (2300, 900))
        if water:
            vs = F.when((i * 8 < n) & (k * 8 < n), F.lit(0.0)).otherwise(vs)
        return cells.withColumn("vp", value((1500, 600), (4200, 1800))).withColumn("vs", vs).withColumn("rho", value((1800, 200), (2500, 250)))

    return model


def blend_cells(spark: SparkSession, sf_dir: str, depth: int) -> DataFrame:
    """(i, j, k, vp, vs, rho) of each line item, on the lattice of ``depth``."""
    items = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_discount")
    day = F.datediff(F.col("l_shipdate"), F.lit("1970-01-01").cast("date"))
    ends = items.agg(F.max("l_partkey").alias("p"), F.max("l_suppkey").alias("s"), F.min(day).alias("d0"), F.max(day).alias("d1"))
    n = 1 << depth
    cells = items.crossJoin(F.broadcast(ends))  # one row
    return cells.select(
        _div(F.col("l_partkey") * n, F.col("p") + 1).alias("i"),
        _div(F.col("l_suppkey") * n, F.col("s") + 1).alias("j"),
        _div((day - F.col("d0")).cast("long") * n, (F.col("d1") - F.col("d0") + 1).cast("long")).alias("k"),
        F.round("l_extendedprice").cast("long").alias("vp"),
        F.round(F.col("l_quantity") * 100).cast("long").alias("vs"),
        (F.round(F.col("l_discount") * 10000) + 1000).cast("long").alias("rho"),
    )


#: Means up to which a level's table is broadcast; beyond it cells and means meet in a shuffle.
MOST_MEANS = 1 << 20


def finest(depth: int) -> int:
    """The finest level of blend: the grid's own, but 4 up to depth 5."""
    return 4 if depth <= 5 else depth


def blend(spark: SparkSession, sf_dir: str, top: int | None = None, most: int = MOST_MEANS) -> Callable[[DataFrame, int], DataFrame]:
    """Means of line items at the ancestors of a cell, down to level ``top``: those of level g count above the depth n / 2 ** (g - 1) only.

    So a level's table has at most 2 * 4 ** g rows. It is broadcast if these are at most ``most``; else it is joined by a shuffle,
    after which the cells of a cube are brought together in Z-order again.
    """

    def model(cells: DataFrame, depth: int) -> DataFrame:
        top = finest(depth) if given is None else given
        items = blend_cells(spark, sf_dir, depth)
        z = zcode.interleave([F.col(c) for c in "ijk"], depth)
        fine = items.groupBy(F.shiftright(z, 3 * (depth - top)).alias("a")).agg(*[F.sum(p).alias(p) for p in PROPS], F.count(F.lit(1)).alias("n"))
        fine = written(fine, "means")  # one scan of the items serves all levels
        n = 1 << depth
        shuffled = False
        for g in range(top + 1):
            means = fine.groupBy(F.shiftright("a", 3 * (top - g)).alias("a")).agg(*[F.sum(p).alias(p) for p in PROPS], F.sum("n").alias("n"))
            means = means.select(F.col("a").alias(f"a{g}"), *[_div(F.col(p), F.col("n")).alias(f"{p}{g}") for p in PROPS])
            if g > 1:
                means = means.where(zcode.coordinates(F.col(f"a{g}"))[2] < 2)  # in units of level g
            small = 2 * 4**g <= most
            shuffled |= not small
            means = F.broadcast(means) if small else means.hint("merge")
            cells = cells.join(means, F.shiftright("z", 3 * (depth - g)) == F.col(f"a{g}"), "left").drop(f"a{g}")
        for p in PROPS:
            parts = [F.when(F.col("k") < n >> (g - 1), F.coalesce(F.col(f"{p}{g}"), F.col(f"{p}0"))).otherwise(F.col(f"{p}0")) for g in range(1, top + 1)]
            cells = cells.withColumn(p, _div(F.col(f"{p}0") * 8 + sum(parts[1:], parts[0]) * 4, 8 + 4 * top).cast("double"))
        if shuffled and "sub" in cells.columns:
            cells = cells.repartition("sub").sortWithinPartitions("sub", "z")
        return cells.drop(*[f"{p}{g}" for p in PROPS for g in range(top + 1)])

    given = top
    return model


def layers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(layer, top, bottom, velocity): parts stacked by key, p_size thick. Their thicknesses are added up by ranges of keys."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("layer"), F.col("p_size").cast("long").alias("thick"), F.col("p_retailprice").alias("velocity"))
    part = part.withColumns({"all": F.lit(0), "range": F.shiftright("layer", 14)})
    stacked = prefix_sum(part, ["all"], ["range"], [F.col("layer")], "thick", "bottom")
    return stacked.select("layer", (F.col("bottom") - F.col("thick")).alias("top"), "bottom", "velocity")


def layer_rows(stacked: DataFrame, rows: int) -> DataFrame:
    """(k, layer, velocity): the layer in which each of ``rows`` evenly spaced depths lies. A layer gives its own rows, so nothing is joined."""
    end = stacked.agg(F.max("bottom").alias("end"))
    least = lambda c: _div(F.col(c) * rows + F.col("end") - 1, F.col("end"))  # noqa: E731 (the first row at or below)
    placed = stacked.where("bottom > top").crossJoin(F.broadcast(end))  # one row
    placed = placed.withColumns({"low": least("top"), "high": least("bottom") - 1}).where("low <= high")
    return placed.select(F.explode(F.sequence("low", "high")).alias("k"), "layer", "velocity")


def sheet(spark: SparkSession, sf_dir: str, depth: int) -> DataFrame:
    """Two-dimensional cells (z, level, vp, vs, rho) of orders by customer and date: mean price in cents, count, maximum."""
    day = F.datediff(F.col("o_orderdate"), F.lit("1970-01-01").cast("date"))
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_totalprice")
    ends = o.agg(F.max("o_custkey").alias("c"), F.min(day).alias("d0"), F.max(day).alias("d1"))
    n = 1 << depth
    o = o.crossJoin(F.broadcast(ends))  # one row
    i, j = _div(F.col("o_custkey") * n, F.col("c") + 1), _div((day - F.col("d0")).cast("long") * n, (F.col("d1") - F.col("d0") + 1).cast("long"))
    cents = F.round(F.col("o_totalprice") * 100).cast("long")
    g = o.groupBy(zcode.interleave([i, j], depth).alias("z")).agg(F.sum(cents).alias("s"), F.count(F.lit(1)).alias("n"), F.max(cents).alias("m"))
    return g.select("z", F.lit(depth).alias("level"), _div(F.col("s"), F.col("n")).cast("double").alias("vp"), F.col("n").cast("double").alias("vs"), F.col("m").cast("double").alias("rho"))


def line(spark: SparkSession, sf_dir: str, depth: int) -> DataFrame:
    """One-dimensional cells of events by time: sum of values in cents, count, maximum."""
    e = table(spark, sf_dir, "events").select(F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), F.round(F.col("value") * 100).cast("long").alias("v"))
    ends = e.agg(F.min("t").alias("t0"), F.max("t").alias("t1"))
    e = e.crossJoin(F.broadcast(ends))  # one row
    z = _div(F.col("t") - F.col("t0"), _div(F.col("t1") - F.col("t0"), 1 << depth) + 1)
    g = e.groupBy(z.alias("z")).agg(F.sum("v").alias("s"), F.count(F.lit(1)).alias("n"), F.max("v").alias("m"))
    return g.select("z", F.lit(depth).alias("level"), F.col("s").cast("double").alias("vp"), F.col("n").cast("double").alias("vs"), F.col("m").cast("double").alias("rho"))


def cloud(spark: SparkSession, sf_dir: str, depth: int = 4, low: float = -0.6, high: float = 0.6) -> DataFrame:
    """Sparse cells from the first three entries of embeddings; the next three, in millionths, are the properties. Other cells have no data."""
    n = 1 << depth
    e = F.col("embedding")
    at = lambda c: F.least(F.greatest(F.floor((F.element_at(e, c).cast("double") - low) / (high - low) * n), F.lit(0)), F.lit(n - 1)).cast("long")
    value = lambda c: F.round(F.element_at(e, c).cast("double") * 1_000_000).cast("long")
    rows = table(spark, sf_dir, "embeddings").select(zcode.interleave([at(1), at(2), at(3)], depth).alias("z"), *[value(c).alias(p) for c, p in zip((4, 5, 6), PROPS, strict=True)])
    g = rows.groupBy("z").agg(*[F.sum(p).alias(p) for p in PROPS], F.count(F.lit(1)).alias("n"))
    return g.select("z", F.lit(depth).alias("level"), *[F.floor(F.col(p) / F.col("n")).cast("double").alias(p) for p in PROPS])


def burn(seconds: float) -> None:
    """Takes that much of this thread's processor time."""
    until = time.thread_time() + seconds
    while time.thread_time() < until:
        pass


def external(points: DataFrame, call: Callable[[pa.RecordBatch], pa.RecordBatch], start_s: float = 0.0, mode: str = "batch", point_us: float = 0.0, rows_a_batch: int = 4096) -> DataFrame:
    """A program fed through a pipe: answers keep the order of its input, each start costs ``start_s`` of waiting, and each point ``point_us`` of processor time.

    ``batch`` starts it once a task, ``per_point`` once for each row. The costs are simulated and reported as such.
    Adds vp, vs, rho, ``model_s``, the seconds that an answer took (the first of a task with its start), and ``cpu_s``, the processor time of that.
    """
    names = [*points.columns, *PROPS, "model_s", "cpu_s"]

    def run(batches):
        started = False
        for whole in batches:
            for i in range(0, whole.num_rows, 1 if mode == "per_point" else rows_a_batch):
                b = whole.slice(i, 1 if mode == "per_point" else rows_a_batch)
                began, first = time.perf_counter(), 0.0
                if mode == "per_point" or not started:
                    time.sleep(start_s)
                    first, started = time.perf_counter() - began, True
                began, cpu = time.perf_counter(), time.thread_time()
                out = call(b)
                burn(point_us * 1e-6 * b.num_rows - (time.thread_time() - cpu))
                wall, cpu = (time.perf_counter() - began) / b.num_rows, (time.thread_time() - cpu) / b.num_rows
                spent = [wall + first, *[wall] * (b.num_rows - 1)]
                yield pa.RecordBatch.from_arrays([*b.columns, *out.columns, pa.array(spent), pa.array([cpu] * b.num_rows)], names)

    from pyspark.sql import types as T

    return points.mapInArrow(run, T.StructType([*points.schema.fields, *(T.StructField(n, T.DoubleType()) for n in names[-5:])]))


def costed(call: Callable[[int], Callable[[pa.RecordBatch], pa.RecordBatch]], point_us: float, start_s: float = 0.0) -> Callable[[DataFrame, int], DataFrame]:
    """A program as a model to sample: ``call(depth)`` answers batches, at a cost a point and a start for each task."""
    return lambda cells, depth: external(cells, call(depth), start_s, "batch", point_us)


def basin_call(depth: int) -> Callable[[pa.RecordBatch], pa.RecordBatch]:
    """The basin as a program that sees batches with i, j and k only."""
    import numpy as np

    def call(b: pa.RecordBatch) -> pa.RecordBatch:
        n = 1 << depth
        i, j, k = (np.array(b.column(b.schema.get_field_index(c))).astype(np.int64) for c in "ijk")
        bowl = np.maximum(0, (n * n - (2 * i - n) ** 2 - (2 * j - n) ** 2) * n // (4 * n * n))
        inside = k < bowl
        out = [np.where(inside, a + c * k // n, e + g * k // n).astype(float) for a, c, e, g in ((1500, 600, 4200, 1800), (300, 800, 2300, 900), (1800, 200, 2500, 250))]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in out], list(PROPS))

    return call


def derive(df: DataFrame, name: str, expr: Column) -> DataFrame:
    """Another property from the three; the formula is the user's."""
    return df.withColumn(name, expr)


def compare(a: DataFrame, b: DataFrame, by: tuple[str, ...] = ("z",)) -> DataFrame:
    """Differences of two models on common cells."""
    both = a.select(*by, *[F.col(p).alias(f"a_{p}") for p in PROPS]).join(b.select(*by, *[F.col(p).alias(f"b_{p}") for p in PROPS]), list(by))
    return both.select(*by, *[(F.col(f"a_{p}") - F.col(f"b_{p}")).alias(f"d_{p}") for p in PROPS])
