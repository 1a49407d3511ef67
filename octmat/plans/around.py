"""Queries around the methods: addresses, policies, cost, reports, and events by windows, each with the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from octmat.functions import zcode
from octmat.functions.domain import Region, edge_m, to_geo, to_lattice
from octmat.operators import accuracy, local, stack, store
from octmat.plans import oracles as sql
from octmat.plans.oracles import OCT
from octmat.plans.workloads import TH, cube_of, depth_of, octants_of, pyramid_of, samples_of
from octmat.sources import models, sample
from octmat.sources.shared import table

#: The published corners of the 75 km region, its side and the depth of its finest cells: fixed values.
LOS = Region(34.190280, -118.550948, 33.516643, -117.739757, 75_000.0)
LOS_DEPTH = 13


def w_walk(spark, sf_dir):
    """A stretch of the walk along the cells, with the octant of level 2 that each lies in."""
    depth = depth_of(spark, sf_dir)
    walk = zcode.z_walk(spark, 8 ** (depth - 1) + 5, 2000)
    at = zcode.clear_below(F.col("z"), 2, depth)
    inside = zcode.contains(at, F.lit(2), F.col("z"), F.lit(depth), depth) & ~zcode.contains(at + 8 ** (depth - 2), F.lit(2), F.col("z"), F.lit(depth), depth)
    return walk.select("z", "i", "j", "k", at.alias("octant"), inside.alias("inside"))


def w_code_text(spark, sf_dir):
    """Codes as strings of bits, as they are printed, and how many of these are set."""
    depth = depth_of(spark, sf_dir)
    o = store.coded(octants_of(spark, sf_dir, "basin")[0], depth)
    return o.select("code", F.lpad(F.bin("code"), 3 * depth + zcode.level_bits(depth), "0").alias("bits"), F.bit_count("code").alias("ones"))


def w_geo(spark, sf_dir):
    """Points of customers' keys in the published region: cells, and the corners and edges of these in degrees and metres."""
    key = F.col("c_custkey").cast("double")
    pts = table(spark, sf_dir, "customer").select("c_custkey", (F.lit(LOS.north) - key / 30_000).alias("lat"), (F.lit(LOS.west) + key / 40_000).alias("lon"), (key * 3).alias("deep"))
    i, j, k = to_lattice(F.col("lat"), F.col("lon"), F.col("deep"), LOS, LOS_DEPTH)
    cells = pts.select("c_custkey", i.alias("i"), j.alias("j"), k.alias("k"))
    lat, lon, deep = to_geo(F.col("i"), F.col("j"), F.col("k"), LOS, LOS_DEPTH)
    return cells.select("*", F.round(lat, 9).alias("lat"), F.round(lon, 9).alias("lon"), F.round(deep, 6).alias("deep"), edge_m(F.lit(LOS_DEPTH), LOS).alias("edge_m"))


def w_exact(spark, sf_dir):
    """Only equal values merge."""
    return octants_of(spark, sf_dir, "basin", th=TH.scale(0.0))[0]


def w_no_data(spark, sf_dir):
    """Cells without data keep their siblings apart; they stay as octants without values, or are left out."""
    s, depth = samples_of(spark, sf_dir, "basin")
    s = s.withColumn("vs", F.when(~((F.col("z") % 11 == 3) & (F.col("z") < 8**depth // 2)), F.col("vs")))
    out = None
    for policy in ("open", "drop"):
        o = stack.build(s, TH, depth, cube_of(depth), nulls=policy).select(F.lit(policy).alias("policy"), *store.COLUMNS)
        out = o if out is None else out.unionByName(o)
    return out


def w_build_serial(spark, sf_dir):
    """The recursion on the driver, for a grid of a fixed 4,096 cells."""
    s = sample.oversample(spark, models.basin(), 4, 1)
    got = stack.build_serial([(r.z, r.level, (r.vp, r.vs, r.rho)) for r in s.collect()], TH, 4)
    return spark.createDataFrame([(z, level, *v) for z, level, v in got], stack.SCHEMA)


def w_cost(spark, sf_dir):
    """Rows that the rounds move, level by level, and in all; the stack moves none."""
    o, depth = octants_of(spark, sf_dir, "basin")
    counts = {r.level: r.n for r in accuracy.histogram(o).collect()}  # at most depth + 1 rows
    merges = {level: sum(n * 8 ** (level - at) for at, n in counts.items() if at <= level) for level in range(depth)}
    cost = accuracy.cost_model(8**depth, depth, merges)
    return spark.createDataFrame([(depth, cost["rounds"]["rows_moved"], cost["rounds"]["reduce_calls"], cost["stack"]["rows_moved"])], "passes int, rows_moved long, reduce_calls long, stack_moved long")


def w_worst(spark, sf_dir, k=10):
    """The octants whose samples differ most from what is stored."""
    p, depth = pyramid_of(spark, sf_dir, "basin")
    i = local.FACTORS.index(1.0)
    kept = p.where(F.col("merged")[i] & ~F.col("above")[i]).select("z", "level", F.round("sse_vs", 2).alias("sse_vs"))
    return kept.orderBy(F.desc("sse_vs"), "z").limit(k)


def w_rollup(spark, sf_dir):
    """Octants and cells by stiffness and level, with the sums above them."""
    o, depth = octants_of(spark, sf_dir, "basin")
    return o.withColumn("class", store.stiffness(F.col("vs"))).rollup("class", "level").agg(F.count(F.lit(1)).alias("n"), F.sum(zcode.cells(F.col("level"), depth)).cast("long").alias("cells"), F.count_distinct("vs").alias("n_values"))


def w_percentiles(spark, sf_dir):
    """Quartiles of a property by level."""
    o, _ = octants_of(spark, sf_dir, "blend")
    return o.groupBy("level").agg(*[F.round(F.percentile("vs", q), 6).alias(f"q{int(q * 100)}") for q in (0.25, 0.5, 0.75)])


def w_ranked(spark, sf_dir):
    """Octants of a level in the order of their velocity: rank, dense rank, quarter, and the step to the next."""
    o, _ = octants_of(spark, sf_dir, "basin")
    w = Window.partitionBy("level").orderBy("vs")
    total = Window.partitionBy("level").orderBy("vs", "z")
    return o.select("z", "level", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(total).alias("quarter"), (F.lead("vs").over(total) - F.col("vs")).alias("step"))


def w_joined(spark, sf_dir):
    """The samples of two models side by side, joined by hash tables of shuffled parts: where the softer one is, by rows of depth."""
    a, _ = samples_of(spark, sf_dir, "blend")
    b, depth = samples_of(spark, sf_dir, "basin")
    both = a.select("z", F.col("vs").alias("a")).join(b.select("z", F.col("vs").alias("b")).hint("shuffle_hash"), "z")
    return both.groupBy(zcode.coordinates(F.col("z"))[2].alias("k")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("a") < F.col("b")).alias("softer"))


def _events(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")


def w_sliding(spark, sf_dir):
    from octmat.streaming import octants as stream

    return stream.windows(_events(spark, sf_dir), "1 hour", "30 minutes").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "cents")


def w_sessions(spark, sf_dir):
    from octmat.streaming import octants as stream

    return stream.sessions(_events(spark, sf_dir)).select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "user_id", "n")


def w_json(spark, sf_dir):
    """A field of the events' properties, and a line of JSON for each type."""
    k = F.get_json_object("props", "$.k").cast("long")
    g = table(spark, sf_dir, "events").groupBy("event_type").agg(F.count(k).alias("n"), F.sum(k).alias("k"))
    return g.select("event_type", "n", F.to_json(F.struct("n", "k")).alias("line"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (w_walk, w_code_text, w_geo, w_exact, w_no_data, w_build_serial, w_cost, w_worst, w_rollup, w_percentiles, w_ranked, w_joined, w_sliding, w_sessions, w_json)}


def oracle_sql() -> dict[str, str]:
    d = sql.D
    blend, basin = sql.octants(sql.blend), sql.octants(sql.basin)
    up = 3 * (d - 2)
    bits = 3 * d + zcode.level_bits(d)
    n13 = float(1 << LOS_DEPTH)
    num = sql.num
    klass = "CASE WHEN vs = 0 THEN 'water' WHEN vs < 500 THEN 'soft' WHEN vs < 1000 THEN 'firm' WHEN vs < 2000 THEN 'hard' ELSE 'rock' END"
    merges = [f"(SELECT CAST(coalesce(sum(1 << (3 * ({m} - level))), 0) AS BIGINT) FROM oct WHERE level <= {m})" for m in range(d)]
    live = [f"({8**d} - 7 * ({' + '.join(merges[m] for m in range(d - 1, level - 1, -1)) or 0}))" for level in range(d, 0, -1)]
    cents = "CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents"
    return {
        "w_walk": f"WITH w AS (SELECT CAST(range AS BIGINT) AS z FROM range({8 ** (d - 1) + 5}, {8 ** (d - 1) + 2005})) SELECT z, {', '.join(f'CAST({sql.coord('z', a, d)} AS INTEGER) AS {c}' for a, c in enumerate('ijk'))}, (z >> {up}) << {up} AS octant, true AS inside FROM w",
        "w_code_text": f"{basin}, c AS (SELECT {sql.code('z', 'level')} AS code FROM oct) SELECT code, lpad(bin(code), {bits}, '0') AS bits, CAST(bit_count(code) AS INTEGER) AS ones FROM c",
        "w_geo": f"""WITH p AS (SELECT c_custkey, {num(LOS.north)} - CAST(c_custkey AS DOUBLE) / 30000 AS lat, {num(LOS.west)} + CAST(c_custkey AS DOUBLE) / 40000 AS lon, CAST(c_custkey AS DOUBLE) * 3 AS deep FROM customer),
c AS (SELECT c_custkey, CAST(floor(({num(LOS.north)} - lat) / {num(LOS.north - LOS.south)} * {1 << LOS_DEPTH}) AS BIGINT) AS i, CAST(floor((lon - {num(LOS.west)}) / {num(LOS.east - LOS.west)} * {1 << LOS_DEPTH}) AS BIGINT) AS j, CAST(floor(deep / {num(LOS.side)} * {1 << LOS_DEPTH}) AS BIGINT) AS k FROM p)
SELECT *, round({num(LOS.north)} - i / {num(n13)} * {num(LOS.north - LOS.south)}, 9) AS lat, round({num(LOS.west)} + j / {num(n13)} * {num(LOS.east - LOS.west)}, 9) AS lon, round(k / {num(n13)} * {num(LOS.side)}, 6) AS deep, {num(LOS.side / n13)} AS edge_m FROM c""",
        "w_exact": f"{sql.octants(sql.basin, TH.scale(0.0))} SELECT {OCT} FROM oct",
        "w_no_data": f"WITH {sql.grid()}, {sql.basin('whole')}, smp AS (SELECT z, vp, CASE WHEN NOT (z % 11 = 3 AND z < {8**d // 2}) THEN vs END AS vs, rho FROM whole), {sql.build()} SELECT 'open' AS policy, {OCT} FROM oct UNION ALL SELECT 'drop', {OCT} FROM oct WHERE vs IS NOT NULL",
        "w_build_serial": f"WITH {sql.grid(4)}, {sql.basin(depth=4)}, {sql.build(depth=4)} SELECT {OCT} FROM oct",
        "w_cost": f"{basin}, l AS (SELECT unnest([{', '.join(live)}]) AS n) SELECT CAST({d} AS INTEGER) AS passes, CAST(sum(n) AS BIGINT) AS rows_moved, CAST(sum((n + 7) // 8) AS BIGINT) AS reduce_calls, CAST(0 AS BIGINT) AS stack_moved FROM l",
        "w_worst": f"{basin}, e AS (SELECT CAST(o.z AS BIGINT) AS z, CAST(o.level AS INTEGER) AS level, round(sum((q.vs - o.vs) * (q.vs - o.vs)), 2) AS sse_vs FROM {sql.covering('smp')} GROUP BY 1, 2) SELECT * FROM e ORDER BY sse_vs DESC, z LIMIT 10",
        "w_rollup": f"{basin}, c AS (SELECT {klass} AS class, CAST(level AS INTEGER) AS level, vs FROM oct) SELECT class, level, count(*) AS n, CAST(sum(1 << (3 * ({d} - level))) AS BIGINT) AS cells, count(DISTINCT vs) AS n_values FROM c GROUP BY ROLLUP (class, level)",
        "w_percentiles": f"{blend} SELECT CAST(level AS INTEGER) AS level, {', '.join(f'round(quantile_cont(vs, {q}), 6) AS q{int(q * 100)}' for q in (0.25, 0.5, 0.75))} FROM oct GROUP BY 1",
        "w_ranked": f"{basin}, o AS (SELECT CAST(z AS BIGINT) AS z, CAST(level AS INTEGER) AS level, vs FROM oct) SELECT z, level, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER t AS INTEGER) AS quarter, lead(vs) OVER t - vs AS step FROM o WINDOW w AS (PARTITION BY level ORDER BY vs), t AS (PARTITION BY level ORDER BY vs, z)",
        "w_joined": f"WITH {sql.grid()}, {sql.blend('bl')}, {sql.basin('ba')} SELECT CAST(ba.k AS BIGINT) AS k, count(*) AS n, count(*) FILTER (WHERE bl.vs < ba.vs) AS softer FROM bl JOIN ba USING (z) GROUP BY 1",
        "w_sliding": f"WITH s AS (SELECT unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS start, event_type, value FROM events) SELECT start, event_type, count(*) AS n, {cents} FROM s GROUP BY 1, 2",
        "w_sessions": "WITH b AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM b) SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", user_id, count(*) AS n FROM s GROUP BY user_id, s",
        "w_json": "WITH k AS (SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events), g AS (SELECT event_type, count(k) AS n, CAST(sum(k) AS BIGINT) AS k FROM k GROUP BY 1) SELECT event_type, n, '{\"n\":' || n || ',\"k\":' || k || '}' AS line FROM g",
    }
