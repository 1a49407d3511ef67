import math

import pytest
from pyspark.sql import functions as F

from octmat.functions import domain, zcode
from octmat.functions.threshold import FACTORS, PROPS, Thresholds, alike
from octmat.operators import accuracy, local, lookup, rounds, service, stack, store
from octmat.sources import box, models, reader, sample

TH = Thresholds()
FLAT = Thresholds(0.02, 0.02, 0.02)


def rows(df):
    return sorted(tuple(r) for r in df.select("z", "level", *PROPS).collect())


def cube(spark, values, depth):
    return spark.createDataFrame([(0, z, depth, float(v), float(v), float(v)) for z, v in enumerate(values)], "sub long, z long, level int, vp double, vs double, rho double").coalesce(1)


@pytest.fixture(scope="module")
def basin(spark):
    return sample.oversample(spark, models.basin(), 4, 1, parts=4).cache()


SCHEDULE = [(0, 4), (2, 3), (4, 2), (8, 1)]


@pytest.fixture(scope="module")
def octants(spark, basin):
    return stack.build(basin, TH, 4, 1, "stack").cache()


def test_codes(spark):
    one = spark.range(1)
    two = zcode.interleave([F.lit(2), F.lit(0)], 2)
    three = zcode.interleave([F.lit(5), F.lit(3), F.lit(6)], 3)
    up = zcode.parent(two, F.lit(2), 2, 2)
    r = one.select(zcode.encode(two, 2, 2), zcode.encode(up["z"], up["level"], 2), three, zcode.encode(three, 3, 3)).first()
    assert tuple(r) == (34, 33, 350, 1403)


@pytest.mark.parametrize("dims,depth", [(1, 20), (2, 25), (3, 19)])
def test_round_trip_and_siblings(spark, dims, depth):
    n = (1 << depth) - 1
    cells = spark.createDataFrame([tuple((x * 7919 + a * 104729) & n for a in range(dims)) for x in range(200)] + [(n,) * dims, (0,) * dims], ", ".join(f"{c} long" for c in "ijk"[:dims]))
    z = zcode.interleave([F.col(c) for c in "ijk"[:dims]], depth)
    df = cells.select("*", z.alias("z"))
    back = df.select("*", *[c.alias(f"b{a}") for a, c in enumerate(zcode.coordinates(F.col("z"), dims))])
    assert back.where(" or ".join(f"b{a} <> {c}" for a, c in enumerate("ijk"[:dims]))).count() == 0
    assert df.where("z < 0").count() == 0
    kids = df.select(F.explode(zcode.siblings(F.col("z"), F.lit(depth), depth, dims)).alias("s"), zcode.sibling_key(F.col("z"), depth, depth, dims).alias("k"), "z")
    same = kids.select("z", (zcode.sibling_key(F.col("s.z"), F.col("s.level"), depth, dims) == F.col("k")).alias("ok"), (F.col("s.z") == F.col("z")).alias("me"))
    assert same.groupBy("z").agg(F.count(F.lit(1)).alias("n"), F.bool_and("ok").alias("ok"), F.max("me").alias("me")).where(f"n % {2**dims} <> 0 or not ok or not me").count() == 0


def test_depth_limit():
    with pytest.raises(ValueError):
        zcode.check_depth(20, 3)


def test_ancestors_precede(spark):
    df = zcode.z_walk(spark, 100, 50).select("z", F.explode(zcode.ancestors(F.col("z"), 5)).alias("a"))
    bad = df.where(zcode.encode(F.col("a.z"), F.col("a.level"), 5) > zcode.encode(F.col("z"), 5, 5))
    assert bad.count() == 0
    assert df.where(~zcode.contains(F.col("a.z"), F.col("a.level"), F.col("z"), F.lit(5), 5)).count() == 0


def test_geography(spark):
    r = domain.Region(34.190280, -118.550948, 33.516643, -117.739757, 75_000.0)
    at = lambda lat, lon: spark.range(1).select(*domain.to_lattice(F.lit(lat), F.lit(lon), F.lit(0.0), r, 13)).first()
    assert tuple(at(34.190280, -118.550948))[:2] == (0, 0)
    assert tuple(at(33.516643, -117.739757))[:2] == (8192, 8192)
    assert domain.depth_for(75_000, 10) == 13 and domain.depth_for(600_000, 10) == 16
    assert round(75_000 / 2**13, 2) == 9.16 or math.isclose(75_000 / 2**13, 9.155, abs_tol=1e-3)
    assert domain.estimate_raw((600e3, 300e3, 100e3), 10)["samples"] == 18 * 10**12


@pytest.mark.parametrize("values,ok", [([100] * 7 + [100 + 8 * 2 / 7 * 1.0], None), ([0] * 8, True), ([0] * 7 + [1], False), ([-100] * 8, True), ([-100] * 7 + [-101], True), ([-100] * 7 + [-110], False)])
def test_threshold_edges(spark, values, ok):
    got = alike([(float(v),) * 3 for v in values], FLAT)
    spark_got = rounds.build_rounds(cube(spark, values, 1), FLAT, 1).count() == 1
    assert got == spark_got
    if ok is not None:
        assert got == ok


def test_threshold_inclusive(spark):
    # mean 100 and one value off by exactly 2
    values = [98, 102, 100, 100, 100, 100, 100, 100]
    assert rounds.build_rounds(cube(spark, values, 1), FLAT, 1).count() == 1


def test_no_data_never_merges(spark):
    df = cube(spark, [5] * 8, 1).withColumn("vs", F.when(F.col("z") != 3, F.col("vs")))
    for method in ("rounds", "literal", "stack", "maponly", "local"):
        assert stack.build(df, FLAT, 1, 0, method).count() == 8
    seven = cube(spark, [5] * 8, 1).where("z <> 3")
    assert rounds.build_rounds(seven, FLAT, 1, retire=True).count() == 7


def test_guard(spark):
    values = [500 if 16 <= z <= 20 else 100 for z in range(64)]
    df = cube(spark, values, 2).coalesce(1).sortWithinPartitions("z")
    good = stack.build_stack_maponly(df, FLAT, 0, 2)
    bad = stack.build_stack_maponly(df, FLAT, 0, 2, guard=False)
    a, b = store.validate(good, 2, block_level=0).first(), store.validate(bad, 2, block_level=0).first()
    assert (a.octants, a.covered, a.overlaps, a.covers) == (15, 64, 0, True)
    assert (b.octants, b.covered) == (8, 85) and not b.covers and b.overlaps > 0


def test_uniform_and_checkerboard(spark):
    assert rows(rounds.build_rounds(cube(spark, [7] * 512, 3), FLAT, 3)) == [(0, 0, 7.0, 7.0, 7.0)]
    board = cube(spark, [1 + z % 2 for z in range(512)], 3)
    assert stack.build(board.coalesce(1).sortWithinPartitions("z"), FLAT, 3, 0, "stack").count() == 512


@pytest.mark.parametrize("method", ["local", "maponly", "udtf", "rounds", "combiner", "literal", "retire", "auto"])
def test_builders_agree(basin, octants, method):
    assert rows(stack.build(basin, TH, 4, 1, method)) == rows(octants)


def test_serial_agrees(basin, octants):
    got = stack.build_serial([(r.z, r.level, (r.vp, r.vs, r.rho)) for r in basin.collect()], TH, 4)
    assert sorted((z, level, *v) for z, level, v in got) == rows(octants)


def test_unordered_samples(spark, basin, octants):
    assert rows(stack.build(basin.orderBy(F.hash("z")), TH, 4, 1, aligned=False)) == rows(octants)


def test_invariants(basin, octants):
    v = store.validate(octants, 4).first()
    assert v.covers and v.aligned and v.overlaps == 0
    volume = zcode.cells(F.col("level"), 4)
    kept = octants.agg(*[F.sum(F.col(p) * volume) for p in PROPS]).first()
    assert tuple(kept) == tuple(basin.agg(*[F.sum(p) for p in PROPS]).first())
    assert rows(store.recoalesce(octants, TH, 4)) == rows(octants)


def test_monotone_sweep(basin):
    p = local.build_pyramid(basin, TH, 1, 4).cache()
    assert p.count() == sum(8**x for x in range(5))
    stored, last = [], None
    for f in FACTORS:
        o = local.cut(p, f)
        assert rows(o) == rows(stack.build(basin, TH.scale(f), 4, 1, "stack"))
        e = accuracy.errors(basin, o, 4).first()
        stored.append(o.count())
        if last is not None:
            assert e.mse_vp >= last.mse_vp and (last.snr_vs is None or e.snr_vs <= last.snr_vs)
        last = e
    assert stored == sorted(stored, reverse=True)
    assert p.where((F.col("level") < 4) & (F.col("fstar") <= 1.0)).count() * 7 == 4096 - stored[2]


def test_lossless(basin):
    o = stack.build(basin, TH.scale(0.0), 4, 1, "stack")
    e = accuracy.errors(basin, o, 4).first()
    assert e.mse_vp == e.mse_vs == e.mse_rho == 0 and e.snr_vp is None and o.count() <= 4096


def test_snr_by_hand(spark):
    df = cube(spark, range(1, 9), 1)
    one = spark.createDataFrame([(0, 0, 4.5, 4.5, 4.5)], "z long, level int, vp double, vs double, rho double")
    e = accuracy.errors(df, one, 1).first()
    assert (e.mse_vp, round(e.snr_vp, 4), round(e.psnr_vp, 4)) == (5.25, round(10 * math.log10(25.5 / 5.25), 4), round(10 * math.log10(64 / 5.25), 4))


def test_measures(octants):
    assert round(accuracy.speedup(277_667, 3_817, 80)["speedup"], 1) == 72.7
    assert accuracy.compression(4096, octants).first().stored == octants.count()
    c = accuracy.cost_model(4096, 4)
    assert c["rounds"]["rows_moved"] == 4 * 4096 and c["stack"]["rows_moved"] == 0


def test_local_has_no_exchange(spark):
    s = sample.oversample(spark, models.basin(), 5, 2, parts=4)
    plan = local.build_cubes(s, TH, 2, 5)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    assert "Exchange" not in rounds.local_round(s, TH, 5)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in stack.stack_cubes(s, TH, 2, 5)._jdf.queryExecution().executedPlan().toString()


def test_model_runs_once(spark, tmp_path):
    """A builder asks the model for each sample once, though two branches read the cubes' octants."""
    calls = spark.sparkContext.accumulator(0)

    def model(cells, depth):
        def run(batches):
            for b in batches:
                calls.add(b.num_rows)
                yield b

        return models.basin()(cells.mapInArrow(run, cells.schema), depth)

    for method in ("local", "stack", "maponly", "retire", "rounds"):
        before = calls.value
        stack.build(sample.oversample(spark, model, 3, 1, parts=4), TH, 3, 1, method).collect()
        assert calls.value - before == 512, method


def test_one_exchange_a_round(spark, basin):
    plan = rounds._round(basin.select("sub", "z", "level", *PROPS), TH, 4, 3, 0, False)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1


@pytest.mark.parametrize("strategy", list(lookup.STRATEGIES))
@pytest.mark.parametrize("kind", ["path", "random"])
def test_lookups(spark, sf, octants, strategy, kind):
    make = lookup.z_paths if kind == "path" else lookup.random_points
    pts = make(lookup.starts(spark, sf, 4), 20, 4).cache()
    got = sorted(tuple(r) for r in lookup.search(pts, octants, 4, strategy).select("path_id", "seq", "z", "level", "vp").collect())
    tree = octants.collect()
    want = sorted((p.path_id, p.seq, p.z, o.level, o.vp) for p in pts.collect() for o in tree if o.z <= p.z < o.z + 8 ** (4 - o.level))
    assert got == want and len(got) == 18 * 20


def test_edits(spark, octants):
    a, b = octants.where("z < 2048"), octants.where("z >= 2048")
    assert rows(store.insert(a, b, 4)) == rows(store.append(a, b, 4)) == rows(octants)
    with pytest.raises(ValueError):
        store.insert(octants, spark.createDataFrame([(0, 0, 1.0, 1.0, 1.0)], "z long, level int, vp double, vs double, rho double"), 4)
    with pytest.raises(ValueError):
        store.append(b, a, 4)
    gone = store.delete(octants, spark.createDataFrame([(512, 1)], "z long, level int"), 4, subtree=True)
    assert rows(gone) == rows(octants.where("z < 512 or z >= 1024"))
    halved = store.split(octants, octants.where("level < 4").select("z", "level"), 4)
    assert halved.count() == octants.count() + 7 * octants.where("level < 4").count()


def test_store_on_disk(spark, octants, tmp_path):
    path = str(tmp_path / "store")
    store.write_store(octants, path, 4, prefix_level=1, model="basin")
    again = store.open_store(spark, path)
    assert rows(again) == rows(octants)
    meta = store.read_meta(spark, path)
    assert meta["depth"] == 4 and sum(meta["levels"].values()) == octants.count()
    plan = store.scan(again, 4, 100, 200)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(code), GreaterThanOrEqual(code," in plan
    assert rows(box.read_box(spark, path, (4, 4, 0), (9, 9, 5))) == rows(store.box(octants, (4, 4, 0), (9, 9, 5), 4))


@pytest.mark.parametrize("lo, hi", [((4, 4, 0), (9, 9, 5)), ((9, 0, 8), (16, 16, 16)), ((0, 0, 0), (1, 1, 1)), ((3, 3, 3), (4, 4, 4)), (None, None)])
def test_store_as_data_source(spark, octants, tmp_path, lo, hi):
    path = str(tmp_path / "store")
    store.write_store(octants, path, 4, prefix_level=2)
    reader.register(spark)
    read = spark.read.format("octmat")
    for name, at in (("lo", lo), ("hi", hi)):
        read = read.option(name, ",".join(map(str, at))) if at else read
    want = store.box(octants, lo, hi, 4) if lo else octants
    assert rows(read.load(path)) == rows(want)
    assert read.option("lo", "3,3,3").option("hi", "3,4,4").load(path).count() == 0  # no cells in the box


def test_store_is_made_once(spark, octants, tmp_path):
    """Writing asks the octants once, however many ranges and counts it needs, and a box reads few files."""
    calls = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            calls.add(b.num_rows)
            yield b

    path = str(tmp_path / "store")
    note = store.write_store(octants.mapInArrow(counted, octants.schema), path, 4, files=8)
    assert calls.value == octants.count() == sum(note["levels"].values()) and note["prefix_level"] == 1
    store.write_store(octants, path, 4, prefix_level=2, files=8)
    read = box.read_box(spark, path, (12, 12, 0), (14, 14, 2))
    files = lambda df: {r[0] for r in df.select(F.col("_metadata.file_path")).distinct().collect()}
    everything = store.open_store(spark, path)
    assert 0 < len(files(everything.where(F.col("zprefix") == 54))) < len(files(everything)) / 4
    assert rows(read) == rows(store.box(octants, (12, 12, 0), (14, 14, 2), 4))
    plan = read._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(zprefix" in plan
    assert "GreaterThanOrEqual(z," in store.box(everything, (12, 12, 0), (14, 14, 2), 4)._jdf.queryExecution().executedPlan().toString()
    walk = store.traverse(everything, 4).orderBy("place").collect()
    assert [r.place for r in walk] == list(range(octants.count())) and all(a.code < b.code for a, b in zip(walk, walk[1:], strict=False))
    assert store.segment(everything, F.col("vs") < 1000).count() == octants.where("vs < 1000").count()


@pytest.mark.parametrize("block", [None, 0, 1, 2])
def test_validate_broken_stores(spark, octants, block):
    """An octant over others counts each of these, whatever block they stand in."""
    at = lambda *x: store.validate(spark.createDataFrame(list(x), "z long, level int"), 4, block_level=block).first()
    leaves = [(0, 4), (9, 4), (4000, 4)]
    one = at((0, 0), *leaves)
    assert (one.overlaps, one.covered, one.covers) == (3, 4099, False)
    assert at((0, 1), (8, 3), (16, 4), (17, 4), (512, 1)).overlaps == 3
    assert at((8, 3), (8, 3)).overlaps == 1 and not at((3, 3), (64, 4)).aligned
    assert at(*leaves).overlaps == 0 and not at(*leaves).covers
    whole = store.validate(octants, 4, block_level=block).first()
    assert whole.covers and whole.overlaps == 0
    twice = store.validate(octants.unionByName(octants), 4, block_level=block).first()
    assert twice.overlaps == octants.count() and not twice.covers
    none = store.validate(octants.limit(0), 4, block_level=block).first()
    assert (none.octants, none.overlaps, none.covers, none.aligned) == (0, 0, False, True)


def test_prefixes_follow_the_store(octants):
    assert [store.prefix_for(n, 13, 10_000) for n in (0, 80_000, 80_001, 10**9)] == [1, 1, 2, 6]
    assert store.prefix_for(10**12, 3, 8) == 3


def test_boxes(octants):
    n = 16
    assert rows(store.box(octants, (0, 0, 0), (n, n, n), 4)) == rows(octants)
    assert store.profile(octants, 3, 5, 4).agg(F.sum(zcode.edge_cells(F.col("level"), 4))).first()[0] == n
    assert rows(store.slice_k(octants, 0, 4)) == rows(store.surface(octants))


def test_service(spark, basin, octants):
    built = []

    def build(want):
        built.append(want)
        return stack.build(basin, want.thresholds, 4, 1, "stack").cache()

    first = service.provide([], service.Request("basin", 4, TH), build)
    assert service.provide([first], service.Request("basin", 4, TH), build).how == "reused"
    loose = service.provide([first], service.Request("basin", 4, TH.scale(2.0)), build)
    assert loose.how == "derived" and rows(loose.octants) == rows(stack.build(basin, TH.scale(2.0), 4, 1, "stack"))
    part = service.provide([first], service.Request("basin", 4, TH, (0, 0, 0), (6, 6, 6)), build)
    cells = part.octants.agg(F.sum(zcode.cells(F.col("level"), 4))).first()[0]
    assert part.how == "derived" and cells == 216
    assert service.provide([first], service.Request("basin", 4, TH.scale(0.5)), build).how == "built"
    assert len(built) == 2
    flat = service.provide([first], service.Request("basin", 3, TH), build)
    v = store.validate(flat.octants, 3).first()
    assert flat.how == "derived" and not flat.exact and v.covers and len(built) == 2
    volume = zcode.cells(F.col("level"), 3)
    assert math.isclose(flat.octants.agg(F.sum(F.col("vs") * volume)).first()[0] * 8, basin.agg(F.sum("vs")).first()[0])
    assert service.provide([flat], service.Request("basin", 4, TH), build).how == "built"
    d = service.describe("b", first, local.build_errors(basin, TH, 1, 4, (1.0,))).first()
    assert d.exact and d.snr["vs"] > 25 and sum(x.n for x in d.levels) == octants.count()


def test_external(spark):
    pts = zcode.z_walk(spark, 0, 64, parts=2)
    a = models.external(pts, models.basin_call(4))
    b = models.basin()(pts, 4)
    key = lambda df: sorted(tuple(r) for r in df.select("z", *PROPS).collect())
    assert key(a) == key(b) == key(models.external(pts, models.basin_call(4), 0.001, "per_point"))
    slow = models.external(pts, models.basin_call(4), 0.005, "per_point")
    assert accuracy.latency(slow).first().mean_s > 0.004
    started = accuracy.latency(models.external(pts, models.basin_call(4), 0.05)).first()
    assert started.max_s > 0.05 > started.p50_s and started.queries == 64
    dear = models.external(pts, models.basin_call(4), 0.0, "batch", 500.0, 8).agg(F.sum("cpu_s")).first()[0]
    assert 0.03 < dear < 0.2


def test_costed_model(spark, octants):
    """A model with a cost a point gives the same octree; its processor time is summed up."""
    cells = sample.lattice(spark, 4, 1, parts=4)
    dear = models.costed(models.basin_call, 50.0)(cells, 4)
    assert rows(stack.build(dear.select("sub", "z", "level", *PROPS), TH, 4, 1, "stack")) == rows(octants)
    cpu = dear.agg(F.sum("cpu_s")).first()[0]
    assert cpu >= 0.2
    took = accuracy.time_build(lambda: octants, 2)
    assert len(took["runs"]) == 2 and took["mean"] > 0
    assert accuracy.quality_ok(F.lit(24.0)) is not None
    good = spark.range(1).select(*[accuracy.quality_ok(F.lit(x).cast("double")) for x in (24.9, 25.0, None)]).first()
    assert tuple(good) == (False, True, True)


def test_moved_bytes(spark, basin):
    """The stack moves at most a row a cube, the rounds every sample."""
    moved = {}
    for method in ("stack", "rounds"):
        before = accuracy.shuffled_bytes(spark)
        stack.build(basin, TH, 4, 1, method).write.format("noop").mode("overwrite").save()
        moved[method] = accuracy.shuffled_bytes(spark) - before
    assert moved["rounds"] > 20 * moved["stack"]


@pytest.mark.parametrize("schedule", [[(0, 4), (3, 3)], [(0, 3), (8, 4)], [(1, 4)], [(0, 4), (8, 0)]])
def test_relaxed_needs_whole_octants(spark, schedule):
    with pytest.raises(ValueError):
        sample.relaxed_lattice(spark, 4, 1, schedule)


def test_relaxed_lattice(spark):
    """Every cell of a band at its level, in Z-order within cubes, and no row between cubes."""
    df = sample.relaxed_lattice(spark, 4, 1, SCHEDULE, 4).select("sub", "z", "level", "i", "j", "k", F.spark_partition_id().alias("part")).collect()
    want = set()
    for (top, level), (bottom, _) in zip(SCHEDULE, [*SCHEDULE[1:], (16, 0)], strict=True):
        edge = 1 << 4 - level
        want |= {(i, j, k, level) for i in range(0, 16, edge) for j in range(0, 16, edge) for k in range(top, bottom, edge)}
    assert {(r.i, r.j, r.k, r.level) for r in df} == want and len(df) == len(want)
    assert all(a.part != b.part or (a["sub"], a.z) < (b["sub"], b.z) for a, b in zip(df, df[1:], strict=False))
    assert all(r["sub"] == r.z >> 9 for r in df)


def test_relaxed_builders_agree(spark, octants):
    """Mixed levels through the rounds, the stack as blocks and row by row, and the columns; the schedule loses octants and detail."""
    s = sample.relaxed_oversample(spark, models.basin(), 4, 1, SCHEDULE, 4).cache()
    want = rows(rounds.build_rounds(s, TH, 4, retire=True))
    for method in ("stack", "maponly", "local", "rounds"):
        assert rows(stack.build(s, TH, 4, 1, method, mixed=True)) == want, method
    assert sorted((z, level, *v) for z, level, v in stack.build_serial([(r.z, r.level, (r.vp, r.vs, r.rho)) for r in s.collect()], TH, 4)) == want
    assert len(want) < octants.count() and want != rows(octants)
    for plan in (stack.stack_cubes(s, TH, 1, 4, True), local.build_cubes(sample.relaxed_oversample(spark, models.basin(), 4, 1, SCHEDULE, 4), TH, 1, 4, True)):
        assert "Exchange" not in plan._jdf.queryExecution().executedPlan().toString()


def test_mixed_stack_takes_gaps(spark, basin):
    """Cubes that lack cells, and cells without data, as the rounds merge them."""
    part = basin.where("z % 7 <> 3 or z > 2000").withColumn("vs", F.when(F.col("z") != 2500, F.col("vs")))
    assert rows(stack.build_stack(part, TH, 1, 4, mixed=True)) == rows(rounds.build_rounds(part, TH, 4, retire=True))


@pytest.mark.parametrize("mixed", [False, True])
def test_errors_from_the_build(spark, basin, mixed):
    """The rates that the merging pass carries are those of stored against sampled values, without a join on ancestors."""
    s = sample.relaxed_oversample(spark, models.basin(), 4, 1, SCHEDULE, 4).cache() if mixed else basin
    built = local.build_errors(s, TH, 1, 4, mixed=mixed)
    assert "Join" not in built._jdf.queryExecution().executedPlan().toString()
    got = {r.factor: r.asDict() for r in built.collect()}
    assert sorted(got) == list(FACTORS)
    for f in FACTORS:
        o = stack.build(s, TH.scale(f), 4, 1, "stack", mixed=mixed)
        want = accuracy.errors(s, o, 4, "volume" if mixed else "octant").first().asDict()
        assert got[f]["stored"] == o.count() and got[f]["samples"] == want["samples"]
        for k, v in want.items():
            assert got[f][k] == v or math.isclose(got[f][k], v, rel_tol=1e-6), (f, k)


def test_stream_equals_batch(spark, basin, octants):
    from octmat.streaming import octants as stream

    assert rows(stream.replay(basin, TH, 1, 4)) == rows(octants)


def test_stream_drops_late_rows(spark, tmp_path):
    from octmat.streaming import octants as stream

    src = str(tmp_path / "in")
    import datetime as dt

    t = dt.datetime(2024, 1, 1)
    for x, minutes in enumerate(([0, 30, 240], [5, 241])):
        spark.createDataFrame([(i, t + dt.timedelta(minutes=m), 1, "a", 1.0) for i, m in enumerate(minutes)], "event_id long, ts timestamp, user_id long, event_type string, value double").coalesce(1).write.mode("append").parquet(src)
        got = []
        q = stream.windows(spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string, value double").parquet(src)).writeStream.foreachBatch(lambda df, n, got=got: got.extend(df.collect())).option("checkpointLocation", str(tmp_path / "cp")).outputMode("update").trigger(availableNow=True).start()
        q.awaitTermination()
    late = [r for r in got if r.w.start == t]
    assert not late  # the first hour is closed: its late row is dropped


def test_stream_batches(spark, tmp_path):
    """Events in time order lose nothing; late ones are dropped by the watermark of the batch before."""
    import datetime as dt

    from octmat.streaming import octants as stream

    t = dt.datetime(2024, 1, 1)
    rows_ = [(i, t + dt.timedelta(minutes=i * 6), 1, "a", 1.0) for i in range(1, 151)]  # 15 hours; 50, 100 and 150 can be late
    spark.createDataFrame(rows_, "event_id long, ts timestamp, user_id long, event_type string, value double").write.parquet(str(tmp_path / "events.parquet"))
    on_time = {r.start: r.n for r in stream.event_windows(spark, str(tmp_path)).collect()}
    late = {r.start: r.n for r in stream.event_windows(spark, str(tmp_path), late=True).collect()}
    assert sum(on_time.values()) == 150
    # the second third ends near 10:00; its watermark closes the windows of event 50 (5:00), not those of 100 (10:00) and 150
    assert sum(late.values()) == 149 and on_time[t + dt.timedelta(hours=5)] - late[t + dt.timedelta(hours=5)] == 1


def test_overlay_and_sets(spark, octants, basin):
    other = stack.build(basin, TH.scale(4.0), 4, 1, "stack").cache()
    both = store.overlay(octants, other, 4)
    v = store.validate(both.select("z", "level"), 4).first()
    assert v.covers and v.overlaps == 0 and both.count() == octants.count()  # looser merges are unions of tighter ones
    same, new = store.common(octants, other), store.changed(other, octants)
    assert same.count() + new.count() == other.count()


def test_export_and_forget(spark, octants, tmp_path):
    from octmat.sources import shared

    for form in ("csv", "json"):
        store.export(octants, str(tmp_path / form), 4, form)
    assert spark.read.option("header", True).csv(str(tmp_path / "csv")).count() == octants.count() == spark.read.json(str(tmp_path / "json")).count()
    gone = shared.written(spark.range(3), "gone")
    assert gone.count() == 3 and shared.forget(spark) > 0
    with pytest.raises(Exception):
        gone.count()


def test_sessions_and_dedup(spark, tmp_path):
    import datetime as dt

    from octmat.streaming import octants as stream

    t = dt.datetime(2024, 1, 1)
    kind = "event_id long, ts timestamp, user_id long, event_type string, value double"
    rows_ = [(1, t, 1, "a", 1.0), (1, t, 1, "a", 1.0), (2, t + dt.timedelta(minutes=10), 1, "a", 1.0), (3, t + dt.timedelta(hours=2), 1, "a", 1.0), (4, t, 2, "b", 1.0)]
    spark.createDataFrame(rows_, kind).coalesce(1).write.parquet(str(tmp_path / "in"))
    src = lambda: spark.readStream.schema(kind).parquet(str(tmp_path / "in"))
    for name, df, n in (("sessions", stream.sessions(src()), 3), ("dedup", stream.distinct_events(src()), 4)):
        got = []
        q = df.writeStream.foreachBatch(lambda b, _, got=got: got.extend(b.collect())).option("checkpointLocation", str(tmp_path / name)).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        # sessions come once the watermark has passed them: the last one still is open
        assert len(got) in (n, n - 1), (name, got)


def test_points_as_stream(spark, octants, tmp_path):
    from octmat.streaming import octants as stream

    zcode.z_walk(spark, 0, 40).write.parquet(str(tmp_path / "p"))
    pts = spark.readStream.schema("z long, i int, j int, k int").parquet(str(tmp_path / "p"))
    got = []
    q = stream.lookups(pts, octants, 4).writeStream.foreachBatch(lambda b, _: got.extend(b.collect())).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert len(got) == 40


def test_registered():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert all(q in e.oracle_sql() for q in e.queries() if q.startswith("w_"))


@pytest.mark.parametrize("kind", ["path", "random"])
def test_registered_points(spark, sf, kind):
    """The registered queries ask two million points a path, which reach every cell of a small grid."""
    from octmat.plans import workloads

    pts = workloads.points_of(spark, sf, kind, 4)
    assert pts.rdd.getNumPartitions() > 1
    got = pts.groupBy("path_id").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("z").alias("cells"), F.max("seq").alias("last")).collect()
    assert sorted(tuple(r) for r in got) == [(p, 2_000_000, 4096, 1_999_999) for p in range(18)]


def test_depth_follows_items():
    from octmat.plans import workloads

    assert [workloads.levels_for(n) for n in (0, 6_000, 60_000, 600_000, 6_000_000, 60_000_000, 6_000_000_000)] == [4, 4, 5, 6, 8, 9, 11]


@pytest.mark.parametrize("most", [models.MOST_MEANS, 100])
def test_blend_at_depth_six(spark, sf, most):
    """The blend in plain Python on a grid deeper than the SQL's; with few means to broadcast they are joined by a shuffle."""
    depth, n = 6, 64
    sums = [{} for _ in range(depth + 1)]
    for r in models.blend_cells(spark, sf, depth).collect():
        for g in range(depth + 1):
            at = tuple(x >> depth - g for x in (r.i, r.j, r.k))
            old = sums[g].get(at, (0, 0, 0, 0))
            sums[g][at] = (old[0] + r.vp, old[1] + r.vs, old[2] + r.rho, old[3] + 1)
    means = [{at: [v // s[3] for v in s[:3]] for at, s in x.items()} for x in sums]
    base = means[0][0, 0, 0]
    got = sample.oversample(spark, models.blend(spark, sf, most=most), depth, 3, 4)
    cells = [c.alias(x) for c, x in zip(zcode.coordinates(F.col("z")), "ijk", strict=True)]
    parts = got.select(F.spark_partition_id().alias("part"), "sub", "z", *PROPS, *cells).collect()
    assert len(parts) == n**3
    for r in parts:
        used = [means[g].get(tuple(x >> depth - g for x in (r.i, r.j, r.k)), base) if r.k < n >> g - 1 else base for g in range(1, depth + 1)]
        assert tuple(r[p] for p in PROPS) == tuple((8 * base[p] + 4 * sum(m[p] for m in used)) // 32 for p in range(3))
    where = {}
    for r in parts:
        where.setdefault(r["sub"], set()).add(r.part)
    assert all(len(x) == 1 for x in where.values())
    assert all(a.z < b.z for a, b in zip(parts, parts[1:], strict=False) if a["sub"] == b["sub"])
    # finer than octants of level 4: siblings differ near the surface
    assert got.groupBy(F.shiftright("z", 6)).agg(F.count_distinct("vp").alias("n")).where("n > 1").count() > 0


def test_random_points_fill_deep_cubes(spark, sf):
    far = lookup.random_points(lookup.starts(spark, sf, 12), 100, 12).agg(F.max("z"), F.min("z")).first()
    assert far[0] > 7 * 8**11 and far[1] >= 0
