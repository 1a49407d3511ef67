"""The experiments as queries over the given tables, each with the SQL that checks it."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from octmat.functions import threshold, zcode
from octmat.functions.threshold import FACTORS, PROPS, Thresholds
from octmat.operators import accuracy, local, lookup, rounds, service, stack, store
from octmat.plans import oracles as sql
from octmat.plans.oracles import OCT
from octmat.sources import box, models, sample
from octmat.sources.shared import new_path, table, written

TH = Thresholds()
#: Points of a path in the queries, bench and the SQL: the reference's number.
POINTS = 2_000_000


def depth_of(spark: SparkSession, sf_dir: str) -> int:
    """Levels so that the grid has about as many cells as there are line items: the nearest power of eight, 4 levels at least."""
    return levels_for(table(spark, sf_dir, "lineitem").count())


def levels_for(items: int) -> int:
    return max(4, round(math.log2(max(1, items)) / 3))


def cube_of(depth: int) -> int:
    return max(1, depth - 3)


def model_of(spark, sf_dir, name: str):
    return models.basin() if name == "basin" else models.blend(spark, sf_dir)


def samples_of(spark, sf_dir, name: str = "blend", depth: int | None = None) -> tuple[DataFrame, int]:
    depth = depth or depth_of(spark, sf_dir)
    parts = min(8 ** cube_of(depth), spark.sparkContext.defaultParallelism)
    return sample.oversample(spark, model_of(spark, sf_dir, name), depth, cube_of(depth), parts), depth


def octants_of(spark, sf_dir, name: str = "blend", method: str = "auto", th: Thresholds = TH) -> tuple[DataFrame, int]:
    s, depth = samples_of(spark, sf_dir, name)
    return stack.build(s, th, depth, cube_of(depth), method).select(*store.COLUMNS), depth


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return octants_of(spark, sf_dir)[0]


def builder(method: str, name: str = "blend") -> Callable:
    return lambda spark, sf_dir: octants_of(spark, sf_dir, name, method)[0]


def w_codes(spark, sf_dir):
    depth = depth_of(spark, sf_dir)
    cells = models.blend_cells(spark, sf_dir, depth).groupBy("i", "j", "k").agg(F.count(F.lit(1)).alias("n"))
    z = zcode.interleave([F.col(c) for c in "ijk"], depth)
    df = cells.select("i", "j", "k", "n", z.alias("z"))
    full, up = F.lit(depth), zcode.parent(F.col("z"), F.lit(depth), depth)
    back = zcode.decode(zcode.encode(F.col("z"), depth, depth), depth)
    df = df.select("*", zcode.encode(F.col("z"), depth, depth).alias("code"), zcode.sibling_key(F.col("z"), depth, depth).alias("sibling_key"), zcode.encode(up["z"], up["level"], depth).alias("parent_code"), zcode.z_end(F.col("z"), full - 2, depth).alias("end_two_up"), ((back["i"] == F.col("i")) & (back["j"] == F.col("j")) & (back["k"] == F.col("k")) & (back["level"] == depth)).alias("round_trip"))
    return df


def w_compression(spark, sf_dir):
    out = None
    for name in ("blend", "basin"):
        s, depth = samples_of(spark, sf_dir, name)
        built, _ = octants_of(spark, sf_dir, name)
        built = written(built, "compression")
        half = 8 ** (depth - 1)
        for region, most in (("whole", 8**depth), ("corner", half)):
            # the corner is the first octant of level 1: its own octree is what the store has below it
            part = built if region == "whole" else store.overlapping(spark.createDataFrame([(0, 1)], "z long, level int"), built, depth).join(built, ["z", "level"])
            row = accuracy.compression(most, part).select(F.lit(name).alias("model"), F.lit(region).alias("region"), F.lit(depth).alias("depth"), "*")
            out = row if out is None else out.unionByName(row)
    return out


def w_threshold_sweep(spark, sf_dir, name="blend"):
    out = None
    for f in FACTORS:
        o, _ = octants_of(spark, sf_dir, name, th=TH.scale(f))
        row = o.agg(F.count(F.lit(1)).alias("stored")).select(F.lit(f).alias("factor"), "stored")
        out = row if out is None else out.unionByName(row)
    return out


def pyramid_of(spark, sf_dir, name="blend"):
    s, depth = samples_of(spark, sf_dir, name)
    return local.build_pyramid(s, TH, cube_of(depth), depth), depth


def w_pyramid(spark, sf_dir, name="blend"):
    p, depth = pyramid_of(spark, sf_dir, name)
    merged = p.where(F.col("level") < depth)
    one = merged.agg(*[F.sum(F.col("merged")[i].cast("long")).alias(f"m{i}") for i in range(len(FACTORS))])
    rows = F.array(*[F.struct(F.lit(f).alias("factor"), (F.lit(8**depth) - 7 * F.col(f"m{i}")).cast("long").alias("stored")) for i, f in enumerate(FACTORS)])
    return one.select(F.explode(rows).alias("r")).select("r.*")


def errors_of(spark, sf_dir, name, factors=FACTORS):
    s, depth = samples_of(spark, sf_dir, name)
    return local.build_errors(s, TH, cube_of(depth), depth, factors)


def w_snr(spark, sf_dir, name):
    """The error rates of all factors, from the pass that merges."""
    return errors_of(spark, sf_dir, name).drop("stored")


def points_of(spark, sf_dir, kind, depth):
    make = lookup.z_paths if kind == "path" else lookup.random_points
    return make(lookup.starts(spark, sf_dir, depth), POINTS, depth)


def stored(spark, sf_dir, name: str = "blend") -> tuple[str, dict]:
    """A store written to the shared folder: its path and metadata."""
    o, depth = octants_of(spark, sf_dir, name)
    path = new_path(spark, "store")
    return path, store.write_store(o, path, depth, model=name)


def asked(kind: str, strategy: str) -> Callable:
    """Points asked of a store on disk, opened anew."""

    def run(spark, sf_dir):
        path, meta = stored(spark, sf_dir)
        depth, levels = meta["depth"], sorted(map(int, meta["levels"]))
        found = lookup.search(points_of(spark, sf_dir, kind, depth), store.open_store(spark, path), depth, strategy, levels)
        return found.select("path_id", "seq", "z", "level", *PROPS)

    return run


def w_store_write(spark, sf_dir):
    """What a store reopened from disk holds, beside what its metadata says."""
    path, _ = stored(spark, sf_dir)
    noted = store.read_meta(spark, path)["levels"]
    said = spark.createDataFrame([(int(k), n) for k, n in noted.items()], "level int, noted long")
    return accuracy.histogram(store.open_store(spark, path)).join(F.broadcast(said), "level", "full_outer")  # a row a level


def w_store_scan(spark, sf_dir):
    """The middle half of a store on disk in pre-order, by a range of codes."""
    path, meta = stored(spark, sf_dir)
    depth = meta["depth"]
    return store.scan(store.open_store(spark, path), depth, 8**depth // 4, 8**depth // 4 * 3, ordered=True).select("code", *store.COLUMNS)


def w_store_traverse(spark, sf_dir):
    """The walk over a whole store on disk, with each octant's place."""
    path, meta = stored(spark, sf_dir)
    return store.traverse(store.open_store(spark, path), meta["depth"]).select("place", *store.COLUMNS)


def w_store_box(spark, sf_dir):
    """The box of w_box from a store on disk, of which only directories and codes that may meet it are read."""
    path, meta = stored(spark, sf_dir, "basin")
    n = 1 << meta["depth"]
    return box.read_box(spark, path, (n // 4, n // 4, 0), (n // 2 + 1, n // 2 + 1, n // 4 + 1))


def w_segment(spark, sf_dir):
    """The soft part of the model."""
    return store.segment(octants_of(spark, sf_dir, "basin")[0], F.col("vs") < 1000)


def modelled(kind: str) -> Callable:
    def run(spark, sf_dir):
        depth = depth_of(spark, sf_dir)
        return service.ModelSource(models.blend(spark, sf_dir), depth).query(points_of(spark, sf_dir, kind, depth)).select("path_id", "seq", "z", *PROPS)

    return run


def w_query_error(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir)
    pts = points_of(spark, sf_dir, "random", depth)
    a = lookup.search(pts, o, depth)
    b = lookup.query_model(pts, models.blend(spark, sf_dir), depth)
    d = models.compare(a, b, ("path_id", "seq"))
    return d.groupBy("path_id").agg(F.count(F.lit(1)).alias("n"), *[F.max(F.abs(f"d_{p}")).alias(f"worst_{p}") for p in PROPS])


def schedule_of(depth: int) -> list[tuple[int, int]]:
    """Every row of the upper eighth, then samples twice as wide with each doubling of the depth; coarse enough to lose detail in the basin."""
    n = 1 << depth
    return [(0, depth), (n // 8, depth - 1), (n // 4, depth - 2), (n // 2, depth - 3)]


def relaxed_samples(spark, sf_dir):
    depth = depth_of(spark, sf_dir)
    cube = cube_of(depth)
    return sample.relaxed_oversample(spark, models.basin(), depth, cube, schedule_of(depth), min(8**cube, spark.sparkContext.defaultParallelism)), depth


def relaxed(method: str) -> Callable:
    """Relaxed sampling with each way of building."""

    def run(spark, sf_dir):
        s, depth = relaxed_samples(spark, sf_dir)
        return stack.build(s, TH, depth, cube_of(depth), method, mixed=True).select(*store.COLUMNS)

    return run


def w_relaxed_errors(spark, sf_dir):
    """Octants and error rates of relaxed samples, weighted by volume, for all factors."""
    s, depth = relaxed_samples(spark, sf_dir)
    return local.build_errors(s, TH, cube_of(depth), depth, mixed=True)


def w_surface(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    return store.surface(o)


def w_slice(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    return store.slice_k(o, (1 << depth) // 8, depth)


def w_profile(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    return store.profile(o, (1 << depth) // 2, (1 << depth) // 2, depth)


def w_box(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    n = 1 << depth
    return store.box(o, (n // 4, n // 4, 0), (n // 2 + 1, n // 2 + 1, n // 4 + 1), depth)


def w_classes(spark, sf_dir):
    s = sample.oversample(spark, models.basin(water=True), d := depth_of(spark, sf_dir), cube_of(d))
    o = stack.build(s, TH, d, cube_of(d))
    cells = zcode.cells(F.col("level"), d)
    return store.surface(o).groupBy(store.stiffness(F.col("vs")).alias("class")).agg(F.count(F.lit(1)).alias("octants"), F.sum(cells).cast("long").alias("cells"))


def w_compare_models(spark, sf_dir):
    a, depth = samples_of(spark, sf_dir, "blend")
    b, _ = samples_of(spark, sf_dir, "basin")
    d = models.compare(a, b)
    return d.groupBy(F.shiftright("z", 3 * (depth - 1)).alias("octant")).agg(F.count(F.lit(1)).alias("n"), *[F.min(f"d_{p}").alias(f"min_{p}") for p in PROPS], *[F.max(f"d_{p}").alias(f"max_{p}") for p in PROPS])


def w_attenuation(spark, sf_dir):
    """A derived property with a formula of the user's: here vs over ten."""
    o, depth = octants_of(spark, sf_dir, "basin")
    return models.derive(o, "q", F.col("vs") / 10)


def w_external(spark, sf_dir):
    depth = depth_of(spark, sf_dir)
    pts = points_of(spark, sf_dir, "random", depth)
    return models.external(pts, models.basin_call(depth)).select("path_id", "seq", "z", *PROPS)


def w_derive_crop(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    n = 1 << depth
    return service.crop(written(o, "crop"), (0, 0, 0), (n // 2, n // 2, n // 2), depth)[0]


def w_derive_downsample(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    return service.downsample(o, depth - 1, depth)[0]


def w_derive_loosen(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    return service.loosen(o, TH.scale(2.0), depth)


def w_provide(spark, sf_dir):
    """The catalog's answer to five requests, with how each was met; the last is met from a deeper store."""
    depth = depth_of(spark, sf_dir)
    build = lambda want: written(octants_of(spark, sf_dir, want.model, th=want.thresholds)[0], "service")
    n = 1 << depth
    first = service.provide([], service.Request("basin", depth, TH), build)
    wants = [service.Request("basin", depth, TH), service.Request("basin", depth, TH.scale(2.0)), service.Request("basin", depth, TH, (0, 0, 0), (n // 2, n // 2, n // 2)), service.Request("basin", depth, TH.scale(0.5)), service.Request("basin", depth - 1, TH)]
    out = None
    for x, want in enumerate(wants):
        h = service.provide([first], want, build)
        row = h.octants.agg(F.count(F.lit(1)).alias("stored")).select(F.lit(x).alias("request"), F.lit(h.how).alias("how"), "stored")
        out = row if out is None else out.unionByName(row)
    return out


def w_catalog(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir, "basin")
    o = written(o, "catalog")
    d = service.describe("basin", service.Handle(o, service.Request("basin", depth, TH)), errors_of(spark, sf_dir, "basin", (1.0,)))
    return d.select("name", "depth", *[F.col("snr")[p].alias(f"snr_{p}") for p in PROPS], *[F.col("psnr")[p].alias(f"psnr_{p}") for p in PROPS], F.size("levels").alias("n_levels"), F.aggregate("levels", F.lit(0).cast("long"), lambda a, x: a + x["n"]).alias("stored"), accuracy.quality_ok(F.col("snr")["vs"]).alias("good"))


def w_quadtree(spark, sf_dir):
    depth = depth_of(spark, sf_dir)
    s = models.sheet(spark, sf_dir, depth).withColumn("sub", F.lit(0).cast("long"))
    return rounds.build_rounds(s, TH.scale(16.0), depth, dims=2, retire=True)


def w_timeline(spark, sf_dir, depth=8):
    s = models.line(spark, sf_dir, depth).withColumn("sub", F.lit(0).cast("long"))
    return rounds.build_rounds(s, TH.scale(16.0), depth, dims=1, retire=True)


def w_sparse(spark, sf_dir):
    s = models.cloud(spark, sf_dir).withColumn("sub", F.lit(0).cast("long"))
    return rounds.build_rounds(s, TH.scale(64.0), 4, retire=True)


def w_layers(spark, sf_dir):
    """The layer in which each row of the grid lies."""
    return models.layer_rows(models.layers(spark, sf_dir), 1 << depth_of(spark, sf_dir))


def w_signed(spark, sf_dir):
    """The test over eight balances in a row, negative and mixed means included."""
    out = None
    for name, key in (("customer", "c_custkey"), ("supplier", "s_suppkey")):
        cents = F.round(F.col(f"{key[0]}_acctbal") * 100)
        g = table(spark, sf_dir, name).groupBy(F.floor(F.col(key) / 8).alias("g")).agg(F.count(F.lit(1)).alias("n"), F.min(cents).alias("lo"), F.max(cents).alias("hi"), F.sum(cents).alias("s"))
        row = g.select(F.lit(name).alias("tab"), "g", "n", F.round(F.col("s") / F.col("n"), 6).alias("mean"), threshold.within(F.col("lo"), F.col("hi"), F.col("s") / F.col("n"), 2.0).alias("ok"))
        out = row if out is None else out.unionByName(row)
    return out


def w_levels(spark, sf_dir):
    return accuracy.histogram(octants_of(spark, sf_dir)[0])


def _edits(spark, sf_dir):
    """A store of half a cube and the octants of the other half."""
    o, depth = octants_of(spark, sf_dir, "basin")
    o = written(o, "edits")
    half = 1 << 3 * depth - 1
    return o.where(F.col("z") < half), o.where(F.col("z") >= half), depth


def w_edit_insert(spark, sf_dir):
    a, b, depth = _edits(spark, sf_dir)
    return store.insert(b, a, depth)


def w_edit_append(spark, sf_dir):
    a, b, depth = _edits(spark, sf_dir)
    return store.append(a, b, depth)


def w_edit_delete(spark, sf_dir):
    a, b, depth = _edits(spark, sf_dir)
    return store.delete(a.unionByName(b), spark.createDataFrame([(0, 1)], "z long, level int"), depth, subtree=True)


def w_edit_update(spark, sf_dir):
    a, b, depth = _edits(spark, sf_dir)
    return store.update(a.unionByName(b), a.withColumn("vs", F.col("vs") + 1))


def w_edit_search(spark, sf_dir):
    a, _, depth = _edits(spark, sf_dir)
    return lookup.search(points_of(spark, sf_dir, "path", depth), a, depth).select("path_id", "seq", "z", "level", *PROPS)


def w_edit_split(spark, sf_dir):
    a, b, depth = _edits(spark, sf_dir)
    o = a.unionByName(b)
    return store.recoalesce(store.split(o, o.where(F.col("level") <= 2).select("z", "level"), depth), TH, depth)


def w_validate(spark, sf_dir):
    o, depth = octants_of(spark, sf_dir)
    return store.validate(o, depth)


def w_validate_broken(spark, sf_dir):
    """A store with an octant over several others, a repeated one, one that is off its grid, and a part that isn't covered."""
    o, depth = octants_of(spark, sf_dir, "basin")
    o = written(o.select("z", "level"), "broken")
    more = spark.createDataFrame([(0, 1), (8 ** (depth - 1) * 2 + 3, depth - 1), (0, 2), (0, 2)], "z long, level int")
    return store.validate(o.where(F.col("z") < 8 ** (depth - 1) * 6).unionByName(more), depth)


def w_report(spark, sf_dir):
    """Octants by model, factor and level with all subtotals."""
    out = None
    for name in ("blend", "basin"):
        p, depth = pyramid_of(spark, sf_dir, name)
        flat = p.select(F.lit(name).alias("model"), "level", F.posexplode(F.zip_with("merged", "above", lambda a, b: a & ~b)).alias("x", "stored")).where("stored")
        flat = flat.select("model", F.element_at(F.array(*map(F.lit, FACTORS)), F.col("x") + 1).alias("factor"), "level")
        out = flat if out is None else out.unionByName(flat)
    return out.cube("model", "factor", "level").agg(F.count(F.lit(1)).alias("n"))


def w_report_pivot(spark, sf_dir):
    """Decibels in the published layout: a row a factor, a column a measure and property."""
    snr = w_snr(spark, sf_dir, "basin")
    long = snr.select("factor", F.explode(F.array(*[F.struct(F.lit(f"{m}_{p}").alias("what"), F.col(f"{m}_{p}").alias("db")) for m in ("snr", "psnr") for p in PROPS])).alias("x")).select("factor", "x.*")
    return long.groupBy("factor").pivot("what", [f"{m}_{p}" for m in ("snr", "psnr") for p in PROPS]).agg(F.first("db"))


def w_overlay(spark, sf_dir):
    """Two octrees laid over each other: cells and summed differences by the finer leaf's level."""
    a, depth = octants_of(spark, sf_dir, "blend")
    b, _ = octants_of(spark, sf_dir, "basin")
    both = store.overlay(written(a, "overlay"), written(b, "overlay"), depth)
    cells = zcode.cells(F.col("level"), depth)
    return both.groupBy("level").agg(F.sum(cells).cast("long").alias("cells"), F.round(F.sum(F.abs(F.col("a_vp") - F.col("b_vp")) * cells), 3).alias("d_vp"))


def w_representative(value: str) -> Callable:
    """Another value than the mean for merged octants."""

    def run(spark, sf_dir):
        s, depth = samples_of(spark, sf_dir, "basin")
        return rounds.build_rounds(s, TH, depth, retire=True, value=value)

    return run


def w_own_test(spark, sf_dir):
    """A test of the user's: only vs counts, by its range alone."""
    s, depth = samples_of(spark, sf_dir, "basin")
    return rounds.build_rounds(s, lambda get: get("vs", "max") - get("vs", "min") <= 100.0, depth, retire=True)


def w_coarsest(spark, sf_dir, k=10):
    """The k largest octants with their rank, ties by place."""
    o, depth = octants_of(spark, sf_dir, "basin")
    top = o.orderBy("level", "z").limit(k)
    return top.select("z", "level", F.row_number().over(Window.orderBy("level", "z")).alias("rank"))


def w_stream_stack(spark, sf_dir):
    from octmat.streaming import octants as stream

    s, depth = samples_of(spark, sf_dir, "basin")
    return stream.replay(s, TH, cube_of(depth), depth)


def w_stream_windows(spark, sf_dir):
    from octmat.streaming import octants as stream

    return stream.event_windows(spark, sf_dir)


def w_stream_late(spark, sf_dir):
    from octmat.streaming import octants as stream

    return stream.event_windows(spark, sf_dir, late=True)


def w_raw_plan(spark, sf_dir):
    """The reference's two regions without relaxed sampling: samples and bytes."""
    from octmat.functions.domain import depth_for, estimate_raw

    rows = [(x * 1000.0, y * 1000.0, d * 1000.0, e["samples"], e["bytes"], depth_for(75_000, 10)) for x, y, d in ((600, 300, 100), (600, 400, 100)) for e in [estimate_raw((x * 1e3, y * 1e3, d * 1e3), 10)]]
    return spark.createDataFrame(rows, "x_m double, y_m double, z_m double, samples long, bytes long, depth int")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out = {"w_codes": w_codes}
    out |= {f"w_build_{m}": builder(m) for m in ("rounds", "combiner", "literal", "retire", "local", "stack", "maponly", "udtf", "auto", "grid")}
    out |= {
        "w_build_basin": builder("stack", "basin"),
        "w_compression": w_compression,
        "w_threshold_sweep": w_threshold_sweep,
        "w_pyramid": w_pyramid,
        "w_sweep_basin": lambda s, d: w_pyramid(s, d, "basin"),
        "w_snr_blend": lambda s, d: w_snr(s, d, "blend"),
        "w_snr_basin": lambda s, d: w_snr(s, d, "basin"),
        "w_levels": w_levels,
        "w_random_store": asked("random", "ancestors"),
        "w_path_store": asked("path", "ancestors"),
        "w_lookup_asof": asked("path", "asof"),
        "w_lookup_interval": asked("random", "interval"),
        "w_lookup_broadcast": asked("random", "broadcast"),
        "w_random_model": modelled("random"),
        "w_path_model": modelled("path"),
        "w_query_error": w_query_error,
        "w_relaxed": relaxed("retire"),
        "w_relaxed_stack": relaxed("stack"),
        "w_relaxed_maponly": relaxed("maponly"),
        "w_relaxed_local": relaxed("local"),
        "w_relaxed_errors": w_relaxed_errors,
        "w_store_write": w_store_write,
        "w_store_scan": w_store_scan,
        "w_store_traverse": w_store_traverse,
        "w_store_box": w_store_box,
        "w_segment": w_segment,
        "w_validate_broken": w_validate_broken,
        "w_stream_late": w_stream_late,
        "w_surface": w_surface,
        "w_slice": w_slice,
        "w_profile": w_profile,
        "w_box": w_box,
        "w_classes": w_classes,
        "w_compare_models": w_compare_models,
        "w_attenuation": w_attenuation,
        "w_external": w_external,
        "w_derive_crop": w_derive_crop,
        "w_derive_downsample": w_derive_downsample,
        "w_derive_loosen": w_derive_loosen,
        "w_provide": w_provide,
        "w_catalog": w_catalog,
        "w_quadtree": w_quadtree,
        "w_timeline": w_timeline,
        "w_sparse": w_sparse,
        "w_layers": w_layers,
        "w_signed": w_signed,
        "w_edit_insert": w_edit_insert,
        "w_edit_append": w_edit_append,
        "w_edit_delete": w_edit_delete,
        "w_edit_update": w_edit_update,
        "w_edit_search": w_edit_search,
        "w_edit_split": w_edit_split,
        "w_validate": w_validate,
        "w_report": w_report,
        "w_report_pivot": w_report_pivot,
        "w_overlay": w_overlay,
        "w_value_min": w_representative("min"),
        "w_value_max": w_representative("max"),
        "w_value_first": w_representative("first"),
        "w_own_test": w_own_test,
        "w_coarsest": w_coarsest,
        "w_stream_stack": w_stream_stack,
        "w_stream_windows": w_stream_windows,
        "w_raw_plan": w_raw_plan,
    }
    return out


def oracle_sql() -> dict[str, str]:
    d, n = sql.D, 1 << sql.D
    blend, basin = sql.octants(sql.blend), sql.octants(sql.basin)
    built = f"{blend} SELECT {OCT} FROM oct"
    basin_all = f"{basin} SELECT {OCT} FROM oct"
    edge = f"(1 << ({d} - level))"
    co = [sql.coord("z", a, d) for a in range(3)]
    meets = lambda lo, hi: " AND ".join(f"{c} < {b} AND {c} + {edge} > {a}" for c, a, b in zip(co, lo, hi, strict=True))
    answer = lambda kind: f"{blend}, {sql.points(kind, POINTS)} SELECT path_id, seq, q.z, CAST(level AS INTEGER) AS level, vp, vs, rho FROM {sql.covering('pt')}"
    model = lambda kind: f"WITH {sql.grid()}, {sql.blend()}, {sql.points(kind, POINTS)} SELECT path_id, seq, z, vp, vs, rho FROM pt JOIN smp USING (z)"
    count = lambda name, region, total, where: f"SELECT '{name}' AS model, '{region}' AS region, {d} AS depth, CAST({total} AS BIGINT) AS sampled, count(*) AS stored, round({total} / count(*), 6) AS ratio FROM {name}_o {where}"
    corner = f"WHERE z < {8 ** (d - 1)}"
    out = {
        "w_codes": f"WITH {sql.items()}, c AS (SELECT i, j, k, count(*) AS n FROM it GROUP BY ALL), z AS (SELECT *, {sql.interleaved('ijk', d)} AS z FROM c) SELECT i, j, k, n, z, {sql.code('z', str(d))} AS code, (z >> 3) << 3 AS sibling_key, {sql.code('((z >> 3) << 3)', str(d - 1))} AS parent_code, z + 64 AS end_two_up, true AS round_trip FROM z",
        "w_build_grid": f"WITH {sql.grid()}, {sql.blend()} SELECT z, CAST({d} AS INTEGER) AS level, vp, vs, rho FROM smp",
        "w_build_basin": basin_all,
        "w_compression": f"WITH {sql.grid()}, {sql.blend('bl')}, {sql.basin('ba')}, {sql.build('blend_o', 'bl')}, {sql.build('basin_o', 'ba')} " + " UNION ALL ".join(count(m, r, t, w) for m in ("blend", "basin") for r, t, w in (("whole", 8**d, ""), ("corner", 8 ** (d - 1), corner))),
        "w_threshold_sweep": sql.sweep(),
        "w_pyramid": sql.sweep(),
        "w_sweep_basin": sql.sweep(sql.basin),
        "w_snr_blend": sql.decibels(),
        "w_snr_basin": sql.decibels(sql.basin),
        "w_levels": f"{blend} SELECT CAST(level AS INTEGER) AS level, count(*) AS n FROM oct GROUP BY level",
        "w_random_store": answer("random"),
        "w_path_store": answer("path"),
        "w_lookup_asof": answer("path"),
        "w_lookup_interval": answer("random"),
        "w_lookup_broadcast": answer("random"),
        "w_random_model": model("random"),
        "w_path_model": model("path"),
        "w_query_error": f"{blend}, {sql.points('random', POINTS)}, h AS (SELECT path_id, q.z, o.vp, o.vs, o.rho FROM {sql.covering('pt')}) SELECT path_id, count(*) AS n, {', '.join(f'max(abs(h.{p} - s.{p})) AS worst_{p}' for p in PROPS)} FROM h JOIN smp s USING (z) GROUP BY path_id",
        "w_surface": f"{basin} SELECT {OCT} FROM oct WHERE {co[2]} = 0",
        "w_slice": f"{basin} SELECT {OCT} FROM oct WHERE {meets((0, 0, n // 8), (n, n, n // 8 + 1))}",
        "w_profile": f"{basin} SELECT {OCT}, CAST({co[2]} AS BIGINT) AS k FROM oct WHERE {meets((n // 2, n // 2, 0), (n // 2 + 1, n // 2 + 1, n))}",
        "w_box": f"{basin} SELECT {OCT} FROM oct WHERE {meets((n // 4, n // 4, 0), (n // 2 + 1, n // 2 + 1, n // 4 + 1))}",
        "w_compare_models": f"WITH {sql.grid()}, {sql.blend('bl')}, {sql.basin('ba')} SELECT bl.z >> {3 * (d - 1)} AS octant, count(*) AS n, {', '.join(f'{f}(bl.{p} - ba.{p}) AS {f}_{p}' for f in ('min', 'max') for p in PROPS)} FROM bl JOIN ba USING (z) GROUP BY 1",
        "w_attenuation": f"{basin} SELECT {OCT}, vs / 10 AS q FROM oct",
        "w_external": f"WITH {sql.grid()}, {sql.basin()}, {sql.points('random', POINTS)} SELECT path_id, seq, z, vp, vs, rho FROM pt JOIN smp USING (z)",
        "w_derive_loosen": f"{sql.octants(sql.basin, TH.scale(2.0))} SELECT {OCT} FROM oct",
        "w_derive_downsample": f"{basin}, f AS (SELECT (z >> 3) << 3 AS z, {d - 1} AS level, {', '.join(f'sum({p}) / count(*) AS {p}' for p in PROPS)} FROM oct WHERE level = {d} GROUP BY (z >> 3) << 3) SELECT {OCT} FROM (SELECT * FROM oct WHERE level < {d} UNION ALL SELECT * FROM f)",
        "w_derive_crop": f"{basin} SELECT {OCT} FROM oct {corner}",
        "w_quadtree": f"""WITH e AS (SELECT max(o_custkey) AS c, min(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE))) AS d0, max(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE))) AS d1 FROM orders),
o2 AS (SELECT o_custkey * {n} // (c + 1) AS i, (date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) - d0) * {n} // (d1 - d0 + 1) AS j, CAST(round(o_totalprice * 100) AS BIGINT) AS v FROM orders, e),
smp AS (SELECT {sql.interleaved('ij', d)} AS z, CAST(CAST(sum(v) AS BIGINT) // count(*) AS DOUBLE) AS vp, CAST(count(*) AS DOUBLE) AS vs, CAST(max(v) AS DOUBLE) AS rho FROM o2 GROUP BY 1), {sql.build(th=TH.scale(16.0), dims=2)} SELECT {OCT} FROM oct""",
        "w_timeline": f"""WITH t AS (SELECT epoch_us(ts) AS t, CAST(round(value * 100) AS BIGINT) AS v FROM events), e AS (SELECT min(t) AS t0, max(t) AS t1 FROM t),
smp AS (SELECT (t - t0) // ((t1 - t0) // 256 + 1) AS z, CAST(sum(v) AS DOUBLE) AS vp, CAST(count(*) AS DOUBLE) AS vs, CAST(max(v) AS DOUBLE) AS rho FROM t, e GROUP BY 1), {sql.build(depth=8, th=TH.scale(16.0), dims=1)} SELECT {OCT} FROM oct""",
        "w_sparse": f"""WITH v AS (SELECT {', '.join(f'least(greatest(CAST(floor((CAST(embedding[{a + 1}] AS DOUBLE) - {sql.num(-0.6)}) / ({sql.num(0.6)} - {sql.num(-0.6)}) * 16) AS BIGINT), 0), 15) AS {c}' for a, c in enumerate('ijk'))}, {', '.join(f'CAST(round(CAST(embedding[{a}] AS DOUBLE) * 1000000) AS BIGINT) AS {p}' for a, p in zip((4, 5, 6), PROPS, strict=True))} FROM embeddings),
smp AS (SELECT {sql.interleaved('ijk', 4)} AS z, {', '.join(f'CAST(floor(sum({p}) / count(*)) AS DOUBLE) AS {p}' for p in PROPS)} FROM v GROUP BY 1), {sql.build(depth=4, th=TH.scale(64.0))} SELECT {OCT} FROM oct""",
        "w_layers": f"WITH l AS (SELECT p_partkey AS layer, CAST(sum(p_size) OVER (ORDER BY p_partkey) AS BIGINT) AS bottom, p_size, p_retailprice AS velocity FROM part), k AS (SELECT CAST(range AS BIGINT) AS k, range * (SELECT max(bottom) FROM l) // {n} AS at_m FROM range({n})) SELECT k, layer, velocity FROM k JOIN l ON at_m >= bottom - p_size AND at_m < bottom",
        "w_signed": " UNION ALL ".join(f"SELECT '{t}' AS tab, CAST({k} // 8 AS BIGINT) AS g, count(*) AS n, round(sum(round({k[0]}_acctbal * 100)) / count(*), 6) AS mean, max(round({k[0]}_acctbal * 100)) - sum(round({k[0]}_acctbal * 100)) / count(*) <= abs(sum(round({k[0]}_acctbal * 100)) / count(*)) * 2 AND sum(round({k[0]}_acctbal * 100)) / count(*) - min(round({k[0]}_acctbal * 100)) <= abs(sum(round({k[0]}_acctbal * 100)) / count(*)) * 2 AS ok FROM {t} GROUP BY {k} // 8" for t, k in (("customer", "c_custkey"), ("supplier", "s_suppkey"))),
        "w_edit_insert": basin_all,
        "w_edit_append": basin_all,
        "w_edit_delete": f"{basin} SELECT {OCT} FROM oct WHERE z >= {8 ** (d - 1)}",
        "w_edit_update": f"{basin} SELECT CAST(z AS BIGINT) AS z, CAST(level AS INTEGER) AS level, vp, CASE WHEN z < {8**d // 2} THEN vs + 1 ELSE vs END AS vs, rho FROM oct",
        "w_edit_search": f"{basin}, {sql.points('path', POINTS)}, half AS (SELECT * FROM oct WHERE z < {8**d // 2}) SELECT path_id, seq, q.z, CAST(level AS INTEGER) AS level, vp, vs, rho FROM {sql.covering('pt', 'half')}",
        "w_edit_split": basin_all,
        "w_validate": f"{blend} SELECT count(*) AS octants, CAST(0 AS BIGINT) AS overlaps, CAST(sum(1 << (3 * ({d} - level))) AS BIGINT) AS covered, sum(1 << (3 * ({d} - level))) = {8**d} AS covers, bool_and(z % (1 << (3 * ({d} - level))) = 0) AS aligned FROM oct",
        "w_provide": f"WITH {sql.grid()}, {sql.basin()}, {sql.build('a')}, {sql.build('b', th=TH.scale(2.0))}, {sql.build('c', th=TH.scale(0.5))}, dn AS (SELECT z >> 3 AS z, level, vp, vs, rho FROM a WHERE level < {d} UNION ALL SELECT z >> 3, {d - 1}, {', '.join(f'sum({p}) / count(*)' for p in PROPS)} FROM a WHERE level = {d} GROUP BY z >> 3), {sql.build('e', 'dn', d - 1, mixed=True)} SELECT 0 AS request, 'reused' AS how, count(*) AS stored FROM a UNION ALL SELECT 1, 'derived', count(*) FROM b UNION ALL SELECT 2, 'derived', count(*) FROM a {corner} UNION ALL SELECT 3, 'built', count(*) FROM c UNION ALL SELECT 4, 'derived', count(*) FROM e",
        "w_catalog": f"{basin}, m AS ({sql.measures('smp', 'oct')}) SELECT 'basin' AS name, {d} AS depth, {', '.join(f'{x}_{p}' for x in ('snr', 'psnr') for p in PROPS)}, CAST((SELECT count(DISTINCT level) FROM oct) AS INTEGER) AS n_levels, (SELECT count(*) FROM oct) AS stored, snr_vs >= 25 AS good FROM m",
        "w_coarsest": f"{basin} SELECT CAST(z AS BIGINT) AS z, CAST(level AS INTEGER) AS level, CAST(row_number() OVER (ORDER BY level, z) AS INTEGER) AS rank FROM oct ORDER BY level, z LIMIT 10",
        "w_stream_stack": basin_all,
        "w_stream_windows": "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL",
        "w_raw_plan": "SELECT CAST(x AS DOUBLE) AS x_m, CAST(y AS DOUBLE) AS y_m, CAST(100000 AS DOUBLE) AS z_m, CAST(x // 10 * (y // 10) * 10000 AS BIGINT) AS samples, CAST(x // 10 * (y // 10) * 10000 * 55 AS BIGINT) AS bytes, CAST(ceil(log2(75000 / 10)) AS INTEGER) AS depth FROM (VALUES (CAST(600000 AS BIGINT), CAST(300000 AS BIGINT)), (600000, 400000)) v(x, y)",
    }
    out |= {f"w_build_{m}": built for m in ("rounds", "combiner", "literal", "retire", "local", "stack", "maponly", "udtf", "auto")}
    levels = " UNION ALL ".join(f"SELECT '{m}' AS model, {sql.num(f)} AS factor, CAST(level AS INTEGER) AS level FROM {m}_{x}" for m in ("blend", "basin") for x, f in enumerate(FACTORS))
    builds = ", ".join(sql.build(f"{m}_{x}", s, th=TH.scale(f)) for m, s in (("blend", "bl"), ("basin", "ba")) for x, f in enumerate(FACTORS))
    out["w_report"] = f"WITH {sql.grid()}, {sql.blend('bl')}, {sql.basin('ba')}, {builds}, u AS ({levels}) SELECT model, factor, level, count(*) AS n FROM u GROUP BY CUBE (model, factor, level)"
    out["w_report_pivot"] = f"SELECT factor, {', '.join(f'{m}_{p}' for m in ('snr', 'psnr') for p in PROPS)} FROM ({sql.decibels(sql.basin)})"
    side = lambda o: f"(SELECT g.z, o.level, o.vp FROM {sql.covering('g', o).replace(' q ', ' g ').replace('q.', 'g.')})"
    out["w_overlay"] = f"WITH {sql.grid()}, {sql.blend('bl')}, {sql.basin('ba')}, {sql.build('oa', 'bl')}, {sql.build('ob', 'ba')} SELECT CAST(greatest(x.level, y.level) AS INTEGER) AS level, count(*) AS cells, round(sum(abs(x.vp - y.vp)), 3) AS d_vp FROM {side('oa')} x JOIN {side('ob')} y USING (z) GROUP BY 1"
    for v in ("min", "max", "first"):
        out[f"w_value_{v}"] = f"WITH {sql.grid()}, {sql.basin()}, {sql.build(value=v)} SELECT {OCT} FROM oct"
    out["w_own_test"] = f"WITH {sql.grid()}, {sql.basin()}, {sql.build(own='max(vs) - min(vs) <= 100')} SELECT {OCT} FROM oct"
    bands = schedule_of(d)
    parts = []
    for (top, level), (bottom, _) in zip(bands, [*bands[1:], (n, 0)], strict=True):
        parts.append(f"SELECT z, {level} AS level, vp, vs, rho FROM full_s WHERE k >= {top} AND k < {bottom} AND z % {8 ** (d - level)} = 0")
    out["w_relaxed"] = f"WITH {sql.grid()}, {sql.basin('full_s')}, smp AS ({' UNION ALL '.join(parts)}), {sql.build(mixed=True)} SELECT {OCT} FROM oct"
    for m in ("stack", "maponly", "local"):
        out[f"w_relaxed_{m}"] = out["w_relaxed"]
    sampled = f"WITH {sql.grid()}, {sql.basin('full_s')}, smp AS ({' UNION ALL '.join(parts)})"
    out["w_relaxed_errors"] = f"{sampled}, {', '.join(sql.build(f'o{x}', th=TH.scale(f), mixed=True) for x, f in enumerate(FACTORS))} " + " UNION ALL ".join(f"SELECT {sql.num(f)} AS factor, (SELECT count(*) FROM o{x}) AS stored, * FROM ({sql.measures('smp', f'o{x}', weight=f'(1 << (3 * ({d} - q.level)))')})" for x, f in enumerate(FACTORS))
    out["w_store_write"] = f"{blend} SELECT CAST(level AS INTEGER) AS level, count(*) AS n, count(*) AS noted FROM oct GROUP BY level"
    out["w_store_scan"] = f"{blend} SELECT {sql.code('z', 'level')} AS code, {OCT} FROM oct WHERE z >= {8**d // 4} AND z < {8**d // 4 * 3}"
    out["w_store_traverse"] = f"{blend} SELECT row_number() OVER (ORDER BY {sql.code('z', 'level')}) - 1 AS place, {OCT} FROM oct"
    out["w_store_box"] = out["w_box"]
    out["w_segment"] = f"{basin} SELECT {OCT} FROM oct WHERE vs < 1000"
    end = f"z + (1 << (3 * ({d} - level)))"
    broken = f"SELECT CAST(z AS BIGINT) AS z, CAST(level AS INTEGER) AS level FROM oct WHERE z < {8 ** (d - 1) * 6} UNION ALL SELECT * FROM (VALUES (0, 1), ({8 ** (d - 1) * 2 + 3}, {d - 1}), (0, 2), (0, 2))"
    out["w_validate_broken"] = f"{basin}, u AS ({broken}), r AS (SELECT *, {end} AS e, max({end}) OVER (ORDER BY z, level ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reached FROM u) SELECT count(*) AS octants, CAST(sum(CASE WHEN reached > z THEN 1 ELSE 0 END) AS BIGINT) AS overlaps, CAST(sum(e - z) AS BIGINT) AS covered, sum(e - z) = {8**d} AND sum(CASE WHEN reached > z THEN 1 ELSE 0 END) = 0 AS covers, bool_and(z % (1 << (3 * ({d} - level))) = 0) AS aligned FROM r"
    out["w_stream_late"] = "WITH e AS (SELECT min(epoch_us(ts)) AS lo, max(epoch_us(ts)) AS hi FROM events), b AS (SELECT ts, event_type, value, event_id % 50 = 0 AS late, (epoch_us(ts) - lo) * 3 // (hi - lo + 1) AS part FROM events, e), m AS (SELECT max(epoch_us(ts)) - 600000000 AS mark FROM b WHERE NOT late AND part <= 1) SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM b, m WHERE NOT late OR epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) + 3600000000 > mark GROUP BY ALL"
    wet = f"CASE WHEN i * 8 < {n} AND k * 8 < {n} THEN 0.0 ELSE vs END"
    out["w_classes"] = f"WITH {sql.grid()}, {sql.basin('dry')}, smp AS (SELECT z, vp, CAST({wet} AS DOUBLE) AS vs, rho FROM dry), {sql.build()} SELECT CASE WHEN vs = 0 THEN 'water' WHEN vs < 500 THEN 'soft' WHEN vs < 1000 THEN 'firm' WHEN vs < 2000 THEN 'hard' ELSE 'rock' END AS class, count(*) AS octants, CAST(sum(1 << (3 * ({d} - level))) AS BIGINT) AS cells FROM oct WHERE {co[2]} = 0 GROUP BY 1"
    return out
