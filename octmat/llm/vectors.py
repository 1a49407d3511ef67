"""Near duplicates among embeddings: an exact metric range join.

On unit vectors the angle is a metric, and a cosine of at least c is an angle of at most arccos c, so pairs are found by a range
join. Pivots, about twice the square root of the vectors, divide these into cells, each vector to its nearest pivot. By the triangle
inequality a vector can have a partner in another cell only if the plane between the two pivots is within its range and its
distance to that pivot is within the range of the cell's nearest and farthest vectors: it is replicated there. Cells that lie near
each other travel together, so a vector that many cells want is sent once a group of cells; within a group each cell is
joined by itself, and each link is counted once from each end.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from octmat.llm.graph import components
from octmat.sources.shared import table, written

COSINE = 0.9
#: Pivots for each root of the number of vectors, and bytes of all of them at most (they are sent to every task).
PIVOTS = 2.0
MOST_PIVOT_BYTES = 64 << 20
#: Different lengths of vectors up to which a row for each is broadcast.
MOST_LENGTHS = 100_000
#: Vectors that a group of cells is meant to own, and groups at least (if there are as many cells).
GROUP = 16384
LEAST_GROUPS = 8
#: Vectors on one side of a comparison in a task.
TILE = 16384
#: Numbers in a matrix of distances that a task holds at once.
MOST_NUMBERS = 1 << 22
#: Added to bounds so that rounding never loses a pair; links themselves are decided by the cosine.
EPS = 1e-7
HOMES = "rep long, copies long, dim int, cell int, angle double, vec binary"
OUT = "dim int, part int, home boolean, rep long, copies long, cell int, angle double, vec binary"


def packed(x: np.ndarray) -> list[bytes]:
    """Each row's bytes, in single precision where that loses nothing."""
    with np.errstate(over="ignore"):
        small = x.astype(np.float32)
    exact = (small == x).all(axis=1)
    return [small[i].tobytes() if e else x[i].tobytes() for i, e in enumerate(exact.tolist())]


def units(data: list[bytes], dim: int) -> np.ndarray:
    """Unit vectors in double precision."""
    wide = np.array([len(d) == 8 * dim for d in data])
    x = np.empty((len(data), dim))
    for flag, kind in ((True, np.float64), (False, np.float32)):
        at = np.flatnonzero(wide == flag)
        x[at] = np.frombuffer(b"".join([data[i] for i in at]), kind).reshape(len(at), dim)
    return normal(x)


def normal(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, initial=0)[:, None]  # so that no square over- or underflows
    return x / np.sqrt((x * x).sum(axis=1))[:, None]


def angles(cosines: np.ndarray) -> np.ndarray:
    return np.arccos(np.clip(cosines, -1.0, 1.0))


def usable(column: str = "embedding"):
    """Not null, not empty, no null or non-finite component, not all zero."""
    v = F.col(column)
    return v.isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)


def nearest(v: np.ndarray, pivots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The cell of each unit vector, that of its nearest pivot, and the angle to it."""
    near = v @ pivots.T
    home = near.argmax(axis=1)
    return home, angles(near[np.arange(len(v)), home])


def reach(v: np.ndarray, home: np.ndarray, angle: np.ndarray, pivots: np.ndarray, rings: np.ndarray, some: np.ndarray, radius: float) -> np.ndarray:
    """Which of the cells ``some`` can hold a partner of each vector. rings: the least and greatest angle of each cell's own vectors."""
    near = v @ pivots[some].T
    apart = np.sqrt(np.maximum(0.0, 2 - 2 * (pivots[home] @ pivots[some].T)))
    plane = np.cos(angle)[:, None] - near <= apart * math.sin(min(radius, math.pi / 2)) + EPS
    far = angles(near)
    low, high = rings[some].T
    return plane & (far >= low - radius - EPS) & (far <= high + radius + EPS)


def grouped(pivots: np.ndarray, sizes: np.ndarray, size: int) -> np.ndarray:
    """The group of each cell. Cells follow each other along the direction in which pivots differ most; a group ends when it is full."""
    centred = pivots - pivots.mean(axis=0)
    _, axis = np.linalg.eigh(centred.T @ centred)
    order = np.argsort(centred @ axis[:, -1], kind="stable")
    before = np.cumsum(sizes[order]) - sizes[order]
    total = int(sizes.sum())
    parts = max(1, min(len(pivots), max(LEAST_GROUPS, math.ceil(total / size))))
    out = np.empty(len(pivots), np.int64)
    out[order] = before * parts // max(1, total)
    return out


def _compare(keys: tuple, pdf: pd.DataFrame, of: dict, cosine: float) -> pd.DataFrame:
    """Links of home vectors to members, cell by cell: for each home vector its number of links, links that span them, and the pairs compared."""
    pivots, rings, _ = of[keys[0]]
    own = pdf[pdf["home"]].sort_values(["cell", "rep"])
    rest = pdf[~pdf["home"]]
    radius = math.acos(cosine)
    y, b, copies = units(rest["vec"].tolist(), keys[0]), rest["rep"].to_numpy(), rest["copies"].to_numpy()
    x, a, cell = units(own["vec"].tolist(), keys[0]), own["rep"].to_numpy(), own["cell"].to_numpy()
    some, starts = np.unique(cell, return_index=True)
    ends = [*starts[1:].tolist(), len(cell)]
    links, joined, pairs = np.zeros(len(a), np.int64), [], 0
    first = np.full(len(b), -1)  # a member belongs to the first home vector that it meets; others are joined to it through the member
    rows = max(1, MOST_NUMBERS // max(1, len(some)))
    wants = [reach(y[i : i + rows], rest["cell"].to_numpy()[i : i + rows], rest["angle"].to_numpy()[i : i + rows], pivots, rings, some, radius) for i in range(0, len(y), rows)]
    wants = np.concatenate(wants) if wants else np.zeros((0, len(some)), bool)
    for c, (low, high) in enumerate(zip(starts.tolist(), ends, strict=True)):
        at = np.flatnonzero(wants[:, c])
        if not len(at):
            continue
        step = max(1, MOST_NUMBERS // len(at))
        for i in range(low, high, step):
            j = min(high, i + step)
            close = x[i:j] @ y[at].T >= cosine
            pairs += close.size
            r, k = np.nonzero(close)
            r, k = r + i, at[k]
            other = a[r] != b[k]
            r, k = r[other], k[other]
            links[i:j] += np.bincount(r - i, copies[k], j - i).astype(np.int64)
            _, new = np.unique(k, return_index=True)
            new = new[first[k[new]] < 0]
            first[k[new]] = r[new]
            joined.append(np.stack([a[r[new]], b[k[new]]], axis=1))
            through = np.stack(np.divmod(np.unique(r * len(a) + first[k]), len(a)), axis=1)
            joined.append(a[through[through[:, 0] != through[:, 1]]])
    spans = np.unique(np.concatenate(joined), axis=0) if joined else np.empty((0, 2), np.int64)
    at = np.flatnonzero(links)
    kinds = {"rep": "int64", "n": "int64", "a": "int64", "b": "int64", "pairs": "int64"}
    out = [pd.DataFrame({"rep": a[at], "n": links[at], "a": a[at], "b": a[at], "pairs": 0}), pd.DataFrame({"rep": spans[:, 0], "n": 0, "a": spans[:, 0], "b": spans[:, 1], "pairs": 0})]
    if len(a):
        out.append(pd.DataFrame({"rep": a[:1], "n": 0, "a": a[:1], "b": a[:1], "pairs": pairs}))
    return pd.concat([x for x in out if len(x)] or out[:1]).astype(kinds)


def distinct_vectors(vectors: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vec_id, key) of each row, and one row for each usable vector: (key, id, rep, copies, vec).

    ``id`` is the least vec_id there and ``rep`` what the vector goes by: its id, or a hash where that is null or stands for several vectors.
    """
    v = F.col("embedding")
    key = F.when(usable(), F.concat_ws("/", F.xxhash64(F.lit(1), v).cast("string"), F.xxhash64(F.lit(2), v).cast("string")))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), v.cast("array<double>").alias("embedding")).withColumn("key", key)
    distinct = rows.where(F.col("key").isNotNull()).groupBy("key").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("copies"), F.first("embedding").alias("vec"))
    distinct = written(distinct, "distinct")
    shared = distinct.groupBy("id").agg(F.min("key").alias("own"), F.count(F.lit(1)).alias("many")).where("many > 1 and id is not null")
    distinct = distinct.join(shared.select("id", "own"), "id", "left")
    rep = F.when(F.col("id").isNull() | F.coalesce(F.col("own") != F.col("key"), F.lit(False)), F.xxhash64("key")).otherwise(F.col("id"))
    return rows.select("vec_id", "key"), written(distinct.select("key", "id", rep.alias("rep"), "copies", "vec"), "named")


def choose_pivots(distinct: DataFrame, most_bytes: int = MOST_PIVOT_BYTES) -> dict[int, np.ndarray]:
    """Pivots for each length of vectors, chosen by hash; one at least. Their number grows with the root of the vectors until their bytes reach ``most_bytes``."""
    sizes = distinct.groupBy(F.size("vec").alias("dim")).agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.withColumn("k", F.ceil(PIVOTS * F.sqrt("n")))
    lengths, all_bytes = sizes.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.col("k") * F.col("dim") * 8), F.lit(0))).first()
    less = min(1.0, most_bytes / max(1, all_bytes))
    draw = F.pmod(F.xxhash64(F.lit("pivot"), "key"), F.lit(1 << 53)) / float(1 << 53)
    drawn = distinct.withColumn("dim", F.size("vec")).join(F.broadcast(sizes) if lengths <= MOST_LENGTHS else sizes, "dim").withColumn("draw", draw)
    picked = drawn.where(F.col("draw") < F.col("k") / F.col("n") * less).select("dim", "vec")
    one = drawn.groupBy("dim").agg(F.min_by("vec", "draw").alias("vec"))
    out: dict[int, set] = {}
    for dim, vec in picked.unionByName(one).toLocalIterator():
        out.setdefault(dim, set()).add(tuple(vec))
    return {dim: normal(np.array(sorted(x), np.float64)) for dim, x in out.items()}


def homes(distinct: DataFrame, pivots: dict[int, np.ndarray]) -> DataFrame:
    sent = distinct.sparkSession.sparkContext.broadcast(pivots)

    def run(batches):
        for whole in batches:
            for s in range(0, whole.num_rows, 2048):
                b = whole.slice(s, 2048)
                vecs, lengths = b.column(2), np.diff(np.array(b.column(2).offsets))
                for dim in np.unique(lengths):
                    at = np.flatnonzero(lengths == dim)
                    x = np.array(vecs.take(pa.array(at)).flatten(), dtype=np.float64).reshape(len(at), -1)
                    cell, angle = nearest(normal(x), sent.value[int(dim)])
                    yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at)), b.column(1).take(pa.array(at)), pa.array(np.full(len(at), dim, np.int32)), pa.array(cell.astype(np.int32)), pa.array(angle), pa.array(packed(x), pa.binary())], [x.split()[0] for x in HOMES.split(", ")])

    return distinct.select("rep", "copies", "vec").mapInArrow(run, HOMES)


def dealt(homed: DataFrame, of: dict, radius: float) -> DataFrame:
    """Each vector once as its group's own, and as a member in each group with a cell that it reaches."""
    sent = homed.sparkSession.sparkContext.broadcast(of)

    def run(batches):
        for whole in batches:
            dims = np.array(whole.column(2))
            for dim in np.unique(dims).tolist():
                pivots, rings, part = sent.value[dim]
                everything, n_parts = np.arange(len(pivots)), int(part.max()) + 1
                found = np.flatnonzero(dims == dim)
                step = max(1, MOST_NUMBERS // len(pivots))
                for s in range(0, len(found), step):
                    b = whole.take(pa.array(found[s : s + step]))
                    cell, angle = np.array(b.column(3)), np.array(b.column(4))
                    wants = reach(units(b.column(5).to_pylist(), dim), cell, angle, pivots, rings, everything, radius)
                    r, g = np.nonzero(wants.astype(np.float32) @ (part[:, None] == np.arange(n_parts)).astype(np.float32))
                    row = np.r_[r, np.arange(b.num_rows)]
                    home = np.r_[np.zeros(len(r), bool), np.ones(b.num_rows, bool)]
                    goes = np.r_[g, part[cell]].astype(np.int32)
                    rows = b.take(pa.array(row))
                    yield pa.RecordBatch.from_arrays([rows.column(2), pa.array(goes), pa.array(home), rows.column(0), rows.column(1), rows.column(3), rows.column(4), rows.column(5)], [x.split()[0] for x in OUT.split(", ")])

    return homed.mapInArrow(run, OUT)


def found_links(distinct: DataFrame, cosine: float, group: int, tile: int) -> DataFrame:
    """A written table (rep, n, a, b, pairs): n adds up to the links of rep, a and b are links that span all, pairs is what was compared."""
    pivots = choose_pivots(distinct)
    homed = written(homes(distinct, pivots), "homes")
    rings = {dim: np.tile([np.inf, -np.inf], (len(p), 1)) for dim, p in pivots.items()}
    sizes = {dim: np.zeros(len(p), np.int64) for dim, p in pivots.items()}
    for r in homed.groupBy("dim", "cell").agg(F.count(F.lit(1)).alias("n"), F.min("angle").alias("low"), F.max("angle").alias("high")).toLocalIterator():  # at most a row a pivot
        rings[r.dim][r.cell], sizes[r.dim][r.cell] = (r.low, r.high), r.n
    of = {dim: (p, rings[dim], grouped(p, sizes[dim], group)) for dim, p in pivots.items()}
    placed = written(dealt(homed, of, math.acos(cosine)), "cells")
    own, member = F.col("home").cast("int"), (~F.col("home")).cast("int")
    blocks = placed.groupBy("dim", "part").agg(F.ceil(F.sum(own) / tile).cast("int").alias("nh"), F.ceil(F.sum(member) / tile).cast("int").alias("nm"))
    tiles = placed.join(F.broadcast(blocks), ["dim", "part"])  # at most a row a pivot
    mine = F.pmod(F.xxhash64("rep"), F.when(F.col("home"), F.col("nh")).otherwise(F.col("nm"))).cast("int")
    tiles = tiles.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.when(F.col("home"), F.col("nm")).otherwise(F.col("nh")) - 1)))
    tiles = tiles.select("dim", "part", "home", "rep", "copies", "cell", "angle", "vec", F.when(F.col("home"), F.col("mine")).otherwise(F.col("other")).alias("i"), F.when(F.col("home"), F.col("other")).otherwise(F.col("mine")).alias("j"))
    sent = distinct.sparkSession.sparkContext.broadcast(of)
    found = tiles.groupBy("dim", "part", "i", "j").applyInPandas(lambda keys, pdf: _compare(keys, pdf, sent.value, cosine), "rep long, n long, a long, b long, pairs long")
    return written(found, "links")


def near_join(vectors: DataFrame, cosine: float = COSINE, group: int = GROUP, tile: int = TILE) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row for each row of ``vectors`` (vec_id, embedding).

    Vectors are linked if their cosine, in double precision, is at least ``cosine``. Those that are null, empty, zero or hold a
    null or non-finite component link with nothing, nor do vectors of different lengths. Equal vectors are compared once
    and counted each; repeated rows are vectors of their own, and so are different vectors with one vec_id. A null vec_id is linked as any
    other but names a component only where that has no other. An empty table gives an empty result.
    """
    rows, distinct = distinct_vectors(vectors)
    found = found_links(distinct, cosine, group, tile)
    links = found.groupBy("rep").agg(F.sum("n").alias("links"))
    roots = components(found.select("a", "b")).withColumnRenamed("id", "rep")
    of = distinct.select("key", "id", "rep", "copies").join(links, "rep", "left").join(roots, "rep", "left")
    least = of.where(F.col("root").isNotNull()).groupBy("root").agg(F.min("id").alias("least"))
    of = of.join(least, "root", "left")
    of = of.select("key", F.coalesce("least", "id").alias("class"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n"))
    out = rows.join(of, "key", "left")
    out = out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), F.coalesce("class", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def join_cost(vectors: DataFrame, cosine: float = COSINE, group: int = GROUP, tile: int = TILE) -> DataFrame:
    """One row: distinct vectors, pairs that the join compares, and all ordered pairs."""
    _, distinct = distinct_vectors(vectors)
    pairs = found_links(distinct, cosine, group, tile).agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("compared"))
    return distinct.agg(F.count(F.lit(1)).alias("vectors")).crossJoin(F.broadcast(pairs)).select("vectors", "compared", (F.col("vectors") * F.col("vectors")).alias("all_pairs"))  # one row each


def op3(spark, sf_dir):
    return near_join(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


ORACLE = """
WITH RECURSIVE v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings),
u AS (SELECT vec_id, e, sqrt(list_inner_product(e, e)) AS n FROM v WHERE e IS NOT NULL),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND list_inner_product(a.e, b.e) >= 0.9 * a.n * b.n),
r AS (SELECT vec_id AS id, vec_id AS root FROM embeddings UNION SELECT l.b, r.root FROM r JOIN l ON l.a = r.id WHERE r.root < l.b),
m AS (SELECT id, min(root) AS root FROM r GROUP BY id),
d AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT id AS vec_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, root AS component_id, id = root AS kept
FROM m LEFT JOIN d ON d.a = m.id"""
