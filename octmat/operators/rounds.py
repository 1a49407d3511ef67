"""Building by iterated group-by: siblings meet under a common key, alike groups become their parent, and again."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.threshold import PROPS, Thresholds, homogeneous
from octmat.sources.shared import written

COLUMNS = ("sub", "z", "level", *PROPS)


def map_group_reduce(df: DataFrame, mapper: Callable[[DataFrame], DataFrame] | None, key: list[Column], reducer: Callable[[DataFrame, list[str]], DataFrame], combiner: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """The programming model itself: map (or identity), an optional reduction before data moves, group by key, reduce."""
    mapped = mapper(df) if mapper else df
    mapped = combiner(mapped) if combiner else mapped
    names = [f"k{i}" for i in range(len(key))]
    keyed = mapped.select("*", *[k.alias(n) for k, n in zip(key, names, strict=True)])
    return reducer(keyed, names).drop(*names)


#: What stands for eight merged values; the reference takes the mean, the others are ablations.
VALUES = ("mean", "min", "max", "first")


def _verdict(th: Thresholds | Callable, dims: int, over: Callable[[Column], Column]) -> Column:
    """Whether a group is complete and alike. ``th`` may be a test of one's own: a function of ``get(prop, 'min' | 'max' | 'mean')``."""
    full = over(F.count(F.lit(1))) == 2**dims
    for p in PROPS:  # a cell without data never merges
        full &= over(F.count(p)) == 2**dims
    get = {"min": F.min, "max": F.max, "mean": lambda p: F.sum(p)}
    stat = lambda p, what: over(get[what](p)) / (2.0**dims if what == "mean" else 1.0)
    return F.coalesce(full & (th(stat) if callable(th) else homogeneous(th, stat)), F.lit(False))


def merge_by_window(rows: DataFrame, names: list[str], th: Thresholds | Callable, depth: int, dims: int, least: int = 0, value: str = "mean") -> DataFrame:
    """One round: each row learns its group's verdict; of an alike group the first row becomes the parent."""
    w = Window.partitionBy(*names)
    over = lambda c: c.over(w)
    one = {"mean": lambda p: F.sum(p) / 2.0**dims, "min": F.min, "max": F.max, "first": lambda p: F.min_by(p, "z")}[value]
    means = {p: F.sum(p).over(w) / 2.0**dims if value == "mean" else one(p).over(w) for p in PROPS}
    judged = rows.select("*", (_verdict(th, dims, over) & (F.col("level") > least)).alias("ok"), *[means[p].alias(f"m_{p}") for p in PROPS], (F.col("z") == F.min("z").over(w)).alias("head"))
    judged = judged.where(~F.col("ok") | F.col("head"))
    return judged.select(
        *[c for c in rows.columns if c not in ("level", *PROPS)],
        F.when(F.col("ok"), F.col("level") - 1).otherwise(F.col("level")).cast("int").alias("level"),
        *[F.when(F.col("ok"), F.col(f"m_{p}")).otherwise(F.col(p)).alias(p) for p in PROPS],
    )


def merge_by_lists(rows: DataFrame, names: list[str], th: Thresholds, depth: int, dims: int, least: int = 0) -> DataFrame:
    """One round in the literal form: a list of values for each key, and either the parent or the list again."""
    own = [c for c in rows.columns if c not in names]
    lists = rows.groupBy(*names).agg(F.array_sort(F.collect_list(F.struct("z", *[c for c in own if c != "z"]))).alias("v"))
    column = lambda p: F.transform("v", lambda x: x[p])
    mean = {p: F.aggregate(column(p), F.lit(0.0), lambda a, x: a + x) / 2.0**dims for p in PROPS}
    get = lambda p, what: mean[p] if what == "mean" else (F.array_min if what == "min" else F.array_max)(column(p))
    full = (F.size("v") == 2**dims) & ~F.exists("v", lambda x: x["vp"].isNull() | x["vs"].isNull() | x["rho"].isNull())
    ok = F.coalesce(full & (F.col("v")[0]["level"] > least) & homogeneous(th, get), F.lit(False))
    field = {"level": (F.col("v")[0]["level"] - 1).cast("int")} | mean
    head = F.struct(*[field.get(c, F.col("v")[0][c]).alias(c) for c in ("z", *[c for c in own if c != "z"])])
    return lists.select(*names, F.explode(F.when(ok, F.array(head)).otherwise(F.col("v"))).alias("x")).select(*names, "x.*")


def _round(rows: DataFrame, th: Thresholds | Callable, depth: int, dims: int, least: int, literal: bool, value: str = "mean") -> DataFrame:
    if literal and (callable(th) or value != "mean"):
        raise ValueError("the literal form has the reference's test and mean only")
    merge = merge_by_lists if literal else partial(merge_by_window, value=value)
    key = [zcode.sibling_key(F.col("z"), F.col("level"), depth, dims), F.col("level")]
    return map_group_reduce(rows, None, key, lambda df, names: merge(df, names, th, depth, dims, least))


def local_round(rows: DataFrame, th: Thresholds, depth: int, dims: int = 3) -> DataFrame:
    """The combiner: the finest siblings of a cube merge where they were sampled, without an exchange."""
    keyed = rows.withColumn("k0", F.shiftright("z", dims))
    return merge_by_window(keyed, ["sub", "k0"], th, depth, dims).drop("k0")


def build_rounds(samples: DataFrame, th: Thresholds, depth: int, stop_level: int = 0, dims: int = 3, combiner: bool = False, retire: bool = False, literal: bool = False, value: str = "mean", cut: Callable[[DataFrame], DataFrame] = written) -> DataFrame:
    """Octants (z, level, vp, vs, rho) from samples (sub, z, level, ...), one round a level.

    All rows take part in every round, as in the reference, unless ``retire`` is set: then a row whose group has failed leaves, since
    all its ancestors fail with it. Each round is a written table, from which a lost run can go on. Samples may be of
    mixed levels: a group merges only when all its members stand at its level. ``value`` (VALUES) and a ``th`` that is a function
    replace the mean and the test.
    """
    rows = samples.select("sub", "z", "level", *PROPS)
    if combiner:
        rows = local_round(rows, th, depth, dims)
    if retire:
        return _build_retiring(rows, th, depth, stop_level, dims, literal, value)
    for _ in range(depth - stop_level):
        rows = cut(_round(rows, th, depth, dims, stop_level, literal, value))
    return rows.select("z", "level", *PROPS)


def _build_retiring(rows, th, depth, stop_level, dims, literal, value):
    """Each round writes what has failed apart, in a directory that no later round reads."""
    done, rest = [], rows
    for level in range(depth, stop_level, -1):
        now = written(_round(rest, th, depth, dims, stop_level, literal, value).withColumn("stays", F.col("level") == level), "round", "stays")
        done.append(now.where("stays").drop("stays"))
        rest = now.where("not stays").drop("stays")
    return reduce(DataFrame.unionByName, done, rest).select("z", "level", *PROPS)


def build_grid(samples: DataFrame) -> DataFrame:
    """No merging: the complete tree."""
    return samples.select("z", "level", *PROPS)


def build_seam(roots: DataFrame, th: Thresholds, cube_level: int, depth: int, dims: int = 3, cut: Callable[[DataFrame], DataFrame] = written) -> DataFrame:
    """Merges above the cubes. Only rows that cover a whole cube can merge further: at most one a cube.

    The cubes' octants are written first: two branches read them, and the model must not run once for each.
    """
    if not cube_level:
        return roots.select("z", "level", *PROPS)
    roots = cut(roots.select("z", "level", *PROPS))
    rows = roots.select(F.lit(0).cast("long").alias("sub"), "z", "level", *PROPS)
    whole = rows.where(F.col("level") == cube_level)
    rest = rows.where(F.col("level") != cube_level).select("z", "level", *PROPS)
    return rest.unionByName(_build_seam_rounds(whole, th, cube_level, depth, dims))


def _build_seam_rounds(whole, th, cube_level, depth, dims):
    rows = whole
    for _ in range(cube_level):
        rows = _round(rows, th, depth, dims, 0, False)
    return rows.select("z", "level", *PROPS)
