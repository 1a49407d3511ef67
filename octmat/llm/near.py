"""N-gram Jaccard join by chosen paths.

A document is the set of its shingles of five words. Sets with equal shingles are one class from the
start. Each run splits all sets on a few sampled tokens of their signatures (the least
shingle under one of many hash orders, which two sets share as often as their Jaccard similarity), and
splits a bucket again on other tokens while it is too large. Small buckets are compared by brute force on
the signatures, runs are repeated up to the target recall, and what has met is checked on the
whole sets.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from octmat.llm.graph import components
from octmat.llm.memory import free, freeing
from octmat.sources.shared import table, written

WORDS = 5
SIMILARITY = 0.8
#: Hash orders of a signature.
TOKENS = 64
#: Sets that a bucket may hold before it is split again, and how often it may be.
BUCKET = 512
LEVELS = 4
TARGET_RECALL = 0.99
#: Sets on one side of a comparison in a task, and shingles of them (eight bytes each; one larger set is a side of its own).
TILE = 1024
TILE_SHINGLES = 4_000_000
#: Standard errors of an estimate by signatures that a candidate may lie below the threshold.
SLACK = 3.0
STEP = 256
#: Rows (some 100 bytes each) up to which what is joined with all texts, or with all sets of shingles, is broadcast; beyond it both sides are shuffled.
MOST_BROADCAST = 500_000

_RNG = np.random.default_rng(5)
ODD = _RNG.integers(1, 1 << 63, TOKENS, dtype=np.uint64) | np.uint64(1)
PLUS = _RNG.integers(0, 1 << 63, TOKENS, dtype=np.uint64)
WINDOW = _RNG.integers(1, 1 << 63, WORDS, dtype=np.uint64) | np.uint64(1)


BASE = 0x9E3779B97F4A7C15
_BYTES = _RNG.integers(0, 1 << 63, 256, dtype=np.uint64)
#: White space: fixed values.
_GAP = np.zeros(256, bool)
_GAP[[0x20, *range(0x09, 0x0E)]] = True
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> list[np.ndarray]:
    """BASE ** i and BASE ** -i modulo 2 ** 64 for i below n at least."""
    if not _POWERS or len(_POWERS[0]) < n:
        n = max(1 << 17, 1 << (n - 1).bit_length())
        _POWERS[:] = [np.multiply.accumulate(np.r_[np.uint64(1), np.full(n - 1, x, np.uint64)]) for x in (np.uint64(BASE), np.uint64(pow(BASE, -1, 1 << 64)))]
    return _POWERS


def word_hashes(text: bytes) -> np.ndarray:
    """A 64-bit hash of each word, from sums of bytes times powers that stand at the word's place."""
    x = np.frombuffer(text, np.uint8)
    edge = np.diff(np.r_[True, _GAP[x], True].astype(np.int8))
    start, end = np.flatnonzero(edge < 0), np.flatnonzero(edge > 0)
    up, down = _powers(len(x) + 1)
    total = np.zeros(len(x) + 1, np.uint64)
    np.cumsum(_BYTES[x] * up[: len(x)], out=total[1:])
    h = (total[end] - total[start]) * down[start] + (end - start).astype(np.uint64)
    h ^= h >> np.uint64(32)
    return h * np.uint64(0xBF58476D1CE4E5B9)


def shingles(text: str | None) -> np.ndarray:
    """The set of a text's shingles as sorted 64-bit hashes."""
    h = word_hashes((text or "").lower().encode())
    n = min(WORDS, len(h))
    if not n:
        return h
    out = np.zeros(len(h) - n + 1, np.uint64)
    for k in range(n):
        x = h[k : len(h) - n + 1 + k] * WINDOW[k]
        out += x ^ (x >> np.uint64(31))
    out ^= out >> np.uint64(32)
    return np.unique(out * np.uint64(BASE))


def signature(shingles: np.ndarray) -> np.ndarray:
    """The least of each hash order, as 32 bits."""
    out = np.full(TOKENS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(shingles), 4096):
        x = shingles[i : i + 4096, None] * ODD
        x += PLUS
        np.minimum(out, x.min(axis=0), out=out)
    return (out >> np.uint64(32)).astype(np.uint32)


def shingled(docs: DataFrame) -> DataFrame:
    """(doc_id, mark, key, sig, size) of each text; key and sig are null where a text has no words. ``mark`` is a hash of the text as it stands, ``size`` counts its shingles."""

    def run(batches):
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                sets = [shingles(t) for t in b.column(2).to_pylist()]
                keys = [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets]
                sigs = [signature(s).tobytes() if len(s) else None for s in sets]
                sizes = pa.array([len(s) for s in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(keys, pa.binary()), pa.array(sigs, pa.binary()), sizes], ["doc_id", "mark", "key", "sig", "size"])

    return docs.select(F.col("doc_id").cast("long"), mark().alias("mark"), "text").mapInArrow(freeing(run), "doc_id long, mark long, key binary, sig binary, size long")


def mark(text: str = "text") -> Column:
    return F.xxhash64(F.col(text))


def survival(depth: int) -> float:
    """The least chance that a pair at the threshold shares a bucket of ``depth`` splits in one run.

    A node samples each token with chance 1 / (SIMILARITY * TOKENS), so a pair keeps one common child on average.
    """
    p = 1.0
    for _ in range(depth):
        p = 1 - (1 - p / TOKENS) ** TOKENS
    return p


def signature_recall() -> float:
    """The chance that the signatures of a pair at the threshold are alike enough for a candidate."""
    least = math.ceil(LEAST_SAME)
    return sum(math.comb(TOKENS, k) * SIMILARITY**k * (1 - SIMILARITY) ** (TOKENS - k) for k in range(least, TOKENS + 1))


def runs_for(recall: float, depth: int = LEVELS) -> int:
    """Runs after which a pair at the threshold has met in a bucket and been taken for a candidate with a chance of ``recall``."""
    met = recall / signature_recall()
    if met >= 1:
        raise ValueError(f"signatures of {TOKENS} tokens find {signature_recall():.4f} of the pairs at the threshold at most")
    return math.ceil(math.log(1 - met) / math.log(1 - survival(depth)))


def sampled(slot: int) -> list[tuple[int, int]]:
    """The tokens that a node of the tree samples, with the numbers of its children; equal for all sets at that node."""
    picked = np.flatnonzero(np.random.default_rng(slot & (1 << 62) - 1).random(TOKENS) < 1 / (SIMILARITY * TOKENS))
    return [(int(t), xxhash.xxh3_64_intdigest(f"{slot}/{t}") >> 1) for t in picked]


def _split(batches):
    """(rep, path, slot, sig) to the children of each node on the path."""
    for b in batches:
        rep, path, slot = (np.array(b.column(i)) for i in range(3))
        if not len(rep):
            continue
        sig = np.frombuffer(b"".join(b.column(3).to_pylist()), np.uint32).reshape(-1, TOKENS)
        for s in np.unique(slot):
            at = np.flatnonzero(slot == s)
            for token, child in sampled(int(s)):
                x = path[at].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + sig[at, token].astype(np.uint64) + np.uint64(child)
                x ^= x >> np.uint64(31)
                x *= np.uint64(0xBF58476D1CE4E5B9)
                x ^= x >> np.uint64(29)
                yield pa.RecordBatch.from_arrays([pa.array(rep[at]), pa.array(x.view(np.int64)), pa.array(np.full(len(at), child, np.int64))], ["rep", "path", "slot"])


def tiled(rows: DataFrame, blocks: Column) -> DataFrame:
    """Each row with the (i, j) of the comparisons it takes part in, and its own block ``b`` of the ``blocks`` of its group.

    A group of one block is one comparison; a larger one is dealt by hash, and each pair of
    blocks is a comparison of its own, so a task holds two blocks whatever the group's size.
    """
    rows = rows.withColumn("nb", F.greatest(F.ceil(blocks).cast("int"), F.lit(1))).withColumn("b", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int"))
    rows = rows.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    return rows.withColumn("i", F.least("b", "o")).withColumn("j", F.greatest("b", "o")).drop("o", "nb")


def forest(adjacent: np.ndarray) -> np.ndarray:
    """For each node the node from which a search came to it, or -1: a spanning forest of a boolean matrix."""
    n = len(adjacent)
    parent, seen = np.full(n, -1), np.zeros(n, bool)
    for start in range(n):
        if seen[start]:
            continue
        seen[start] = True
        todo = [start]
        while todo:
            i = todo.pop()
            new = np.flatnonzero(adjacent[i] & ~seen)
            seen[new] = True
            parent[new] = i
            todo.extend(new.tolist())
    return parent


def _pairs_mask(b: np.ndarray, i: int, j: int) -> np.ndarray:
    """Which pairs a comparison owns: all of its block, or those across its two blocks."""
    n = len(b)
    return ~np.eye(n, dtype=bool) if i == j else b[:, None] != b[None, :]


LEAST_SAME = TOKENS * (SIMILARITY - SLACK * math.sqrt(SIMILARITY * (1 - SIMILARITY) / TOKENS))


def _meet(rep: np.ndarray, b: np.ndarray, sig: np.ndarray, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that span what the signatures of a bucket hold for similar. Searches begin at small ids, so equal links come from many buckets."""
    rep, first = np.unique(rep, return_index=True)
    b, sig = b[first], sig[first]
    same = np.zeros((len(rep), len(rep)), np.uint8)
    for t in range(TOKENS):
        same += sig[:, t, None] == sig[None, :, t]
    parent = forest((same >= LEAST_SAME) & _pairs_mask(b, i, j))
    child = np.flatnonzero(parent >= 0)
    return rep[child], rep[parent[child]]


def _meet_all(batches):
    """(path, i, j, b, rep, sig), sorted by the first three, to links (a, b). What is held at once is a batch and one comparison."""
    held = None
    for batch in _and_end(batches):
        if batch is not None:
            held = batch if held is None else pa.concat_batches([held, batch])
        if held is None or not held.num_rows:
            continue
        path, i, j, b, rep = (np.array(held.column(k)) for k in range(5))
        sig = np.frombuffer(b"".join(held.column(5).to_pylist()), np.uint32).reshape(-1, TOKENS)
        cuts = np.r_[0, np.flatnonzero((np.diff(path) != 0) | (np.diff(i) != 0) | (np.diff(j) != 0)) + 1, len(path)]
        if batch is not None:  # the last comparison may go on in the next batch
            held = held.slice(cuts[-2])
            cuts = cuts[:-1]
        size = np.diff(cuts)
        two = cuts[:-1][size == 2]
        two = two[(sig[two] == sig[two + 1]).sum(axis=1) >= LEAST_SAME]
        out = [(rep[two], rep[two + 1])]
        for at, n in zip(cuts[:-1][size > 2].tolist(), size[size > 2].tolist(), strict=True):
            s = slice(at, at + n)
            out.append(_meet(rep[s], b[s], sig[s], i[at], j[at]))
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], ["a", "b"])


def _and_end(batches):
    yield from batches
    yield None


def candidates(classes: DataFrame, runs: int) -> DataFrame:
    """(a, b): links that span the classes which met in a small bucket of any run and look similar there."""
    roots = F.array(*[F.lit(r + 1).cast("long") for r in range(runs)])
    now = classes.select("rep", F.lit(0).cast("long").alias("path"), F.explode(roots).alias("slot"), "sig").mapInArrow(freeing(_split), "rep long, path long, slot long")
    leaves = None
    for level in range(1, LEVELS + 1):
        now = written(now, "paths")
        last = level == LEVELS
        full = now.groupBy("path").agg(F.count(F.lit(1)).alias("n"), *[F.bit_xor(F.xxhash64(F.lit(k), "rep")).alias(f"x{k}") for k in (1, 2)])
        full = full.where("n > 1").withColumn("leaf", F.lit(last) | (F.col("n") <= BUCKET))
        # small buckets with equal members are compared once; large ones each split in their own way
        full = full.groupBy("n", "leaf", "x1", "x2", F.when(~F.col("leaf"), F.col("path")).alias("own")).agg(F.min("path").alias("path"))
        met = written(now.join(full.select("path", "n", "leaf"), "path"), "met")
        leaf = met.where("leaf")
        leaves = leaf if leaves is None else leaves.unionByName(leaf)
        more = met.where("not leaf")
        if last or more.isEmpty():
            break
        now = more.join(classes.select("rep", "sig"), "rep").select("rep", "path", "slot", "sig").mapInArrow(freeing(_split), "rep long, path long, slot long")
    rows = tiled(leaves.select("path", "rep", "n"), F.col("n") / TILE).join(classes.select("rep", "sig"), "rep")
    rows = rows.select("path", "i", "j", "b", "rep", "sig").repartition("path", "i", "j").sortWithinPartitions("path", "i", "j")
    return rows.mapInArrow(freeing(_meet_all), "a long, b long").distinct()


def intersections(sets: list[np.ndarray]) -> np.ndarray:
    """How many elements each pair of sets shares."""
    n = len(sets)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    values = np.concatenate(sets)
    order = np.argsort(values, kind="stable")
    owner, values = owner[order], values[order]
    column = np.cumsum(np.r_[False, values[1:] != values[:-1]])
    shared = np.bincount(column)[column] > 1
    owner, column = owner[shared], column[shared]
    out = np.zeros((n, n), np.float32)
    if len(column):
        column = np.cumsum(np.r_[False, column[1:] != column[:-1]])
        ends = np.searchsorted(column, np.arange(0, column[-1] + 4096, 4096))
        for k in range(len(ends) - 1):
            at = slice(ends[k], ends[k + 1])
            m = np.zeros((n, 4096), np.float32)
            m[owner[at], column[at] - 4096 * k] = 1
            out += m @ m.T
    return out.astype(np.int64)


def _check(keys: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
    """For each member its links over the whole sets (copies of the other class counted), and a link that spans them."""
    pdf = pdf.drop_duplicates("rep").sort_values("rep")
    sets = [np.frombuffer(x, np.uint64) for x in pdf["shingles"]]
    size = np.array([len(s) for s in sets])
    common = intersections(sets)
    # 5 * common >= 4 * union, in whole numbers
    linked = (5 * common >= 4 * (size[:, None] + size[None, :] - common)) & _pairs_mask(pdf["b"].to_numpy(), keys[1], keys[2])
    rep, parent = pdf["rep"].to_numpy(), forest(linked)
    to = np.where(parent >= 0, rep[parent], rep)
    if len(sets) >= STEP:  # its matrices are the largest that a worker holds
        free()
    return pd.DataFrame({"rep": rep, "n": linked @ pdf["copies"].to_numpy(), "a": rep, "b": to})


def small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= MOST_BROADCAST else df


def classed(docs: DataFrame, recall: float) -> tuple[DataFrame, DataFrame]:
    """The rows of ``docs`` as ``shingled`` gives them, and (key, root, class, n) of each key: its class, the least doc_id there, and the number of links.

    Sets go by the least doc_id of those that are equal, or by a hash: those without any doc_id, and where different sets would share one, all but one of them.
    """
    sets = written(shingled(docs), "sets")
    words = sets.where("key is not null")
    one = F.min_by("mark", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark"))
    classes = written(words.groupBy("key").agg(F.min("doc_id").alias("doc"), one.alias("mark"), F.count(F.lit(1)).alias("copies"), F.min("sig").alias("sig"), F.min("size").alias("shingles")), "classes")
    shared = classes.groupBy("doc").agg(F.min("key").alias("own"), F.count(F.lit(1)).alias("many")).where("many > 1 or doc is null")
    shared = written(shared.select("doc", "own"), "shared")
    alike = shared.isEmpty()
    if alike:
        classes = classes.withColumn("rep", F.col("doc"))
    else:
        hashed = F.col("doc").isNull() | F.coalesce(F.col("own") != F.col("key"), F.lit(False))
        classes = written(classes.join(shared.where("doc is not null"), "doc", "left").withColumn("rep", F.when(hashed, F.xxhash64("key")).otherwise(F.col("doc"))).drop("own"), "classes")
    found = written(components(candidates(classes, runs_for(recall))), "found")
    members = found.withColumnRenamed("id", "rep").join(classes.select("rep", "key", "doc", "mark", "copies", "shingles"), "rep")
    sizes = members.groupBy("root").agg(F.count(F.lit(1)).alias("size"), F.sum("shingles").alias("weight"))
    members = written(members.join(sizes, "root"), "members")

    def whole_sets(batches):
        for b in batches:
            got = [shingles(t) for t in b.column(0).to_pylist()]
            keep = pa.array([xxhash.xxh3_128_digest(s.tobytes()) == k for s, k in zip(got, b.column(1).to_pylist(), strict=True)])
            out = pa.RecordBatch.from_arrays([*b.columns[2:], pa.array([s.tobytes() for s in got], pa.binary())], ["rep", "shingles"])
            yield out.filter(keep)

    texts = docs.select(F.col("doc_id").cast("long").alias("id"), mark().alias("its"), "text")
    blocks = F.greatest(F.col("size") / TILE, F.col("weight") / TILE_SHINGLES)
    n_members, n_tiles = members.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.greatest(F.ceil(blocks), F.lit(1))), F.lit(0))).first()
    texts = texts.join(small(members.select("rep", "key", "doc", "mark"), n_members), F.col("id").eqNullSafe(F.col("doc")) & (F.col("its") == F.col("mark")))
    whole = texts.select("text", "key", "rep").mapInArrow(freeing(whole_sets), "rep long, shingles binary")
    tiles = tiled(members.select("root", "rep", "copies", "size", "weight"), blocks).select("root", "rep", "copies", "b", "i", "j")
    tiles = whole.join(small(tiles, n_tiles), "rep")
    checked = written(tiles.groupBy("root", "i", "j").applyInPandas(_check, "rep long, n long, a long, b long"), "checked")
    links = checked.groupBy("rep").agg(F.sum("n").alias("links"))
    roots = components(checked.select("a", "b"))
    of = classes.select("key", "rep", "doc", "copies").join(links, "rep", "left").join(roots.withColumnRenamed("id", "rep"), "rep", "left")
    of = of.select("key", "doc", F.coalesce("root", "rep").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n"))
    if alike:
        return sets, of.select("key", "root", F.col("root").alias("class"), "n")
    of = of.join(of.groupBy("root").agg(F.min("doc").alias("class")), "root").select("key", "root", "class", "n")
    return sets, of


def join(docs: DataFrame, recall: float = TARGET_RECALL) -> DataFrame:
    """(doc_id, class_id, n_links, kept), one row for each row of ``docs`` (doc_id, text).

    Two documents are linked if the Jaccard similarity of their sets of shingles (five lower-cased words between white space; fewer words are one
    shingle) is at least 0.8. ``n_links`` counts the other rows linked directly, copies each; ``class_id`` is the smallest doc_id
    reachable over links, and ``kept`` marks the row whose doc_id it is. A text that is null or has no
    words is alone; one of any length is compared whole. Repeated rows are linked with each other, and a row without doc_id with any other; a null doc_id is never a class_id unless its
    class has no other. An empty table gives an empty result.

    A pair at the threshold is found with a chance of ``recall``, counted over the runs and the signatures; one of higher similarity with a higher chance.
    Links within a class are counted over the whole sets, so a class of n different texts costs n * n comparisons.
    """
    sets, of = classed(docs, recall)
    out = sets.select("doc_id", "key").join(of, "key", "left")
    out = out.select("doc_id", F.coalesce("class", "doc_id").alias("class_id"), F.coalesce("n", F.lit(0)).cast("long").alias("n_links"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("class_id"), F.lit(True)))


def dedup(docs: DataFrame, recall: float = TARGET_RECALL) -> DataFrame:
    """``docs`` with one row of each class: that of the smallest doc_id.

    Texts without words are alone, but of equal ones (not null) that of the smallest doc_id stays. Different texts may bear one doc_id: each is judged by its own class, and of those
    that stand for one class that of the smallest hash stays. Of rows repeated with doc_id and text, one stays (the first as JSON).
    A null doc_id stays only where a class has no other. An empty table gives an empty result.
    """
    sets, of = classed(docs, recall)
    rows = sets.where("key is not null").join(of.select("key", "root", "class"), "key")
    heads = written(rows.where("doc_id <=> class").groupBy("root", "doc_id", "mark").agg(F.count(F.lit(1)).alias("n")), "heads")
    # classes with more than one row to stay: few, as ids are seldom repeated
    many = heads.groupBy("root").agg(F.min("mark").alias("first"), F.sum("n").alias("n")).where("n > 1").drop("n")
    twins = heads.join(many, "root").select("doc_id", "mark", (F.col("mark") == F.col("first")).alias("once"))
    gone = rows.where("not doc_id <=> class").select("doc_id", "mark", F.lit(False).alias("once"))
    blank = sets.where(F.col("key").isNull() & (F.col("mark") != F.xxhash64(F.lit(None).cast("string"))))
    blank = written(blank.groupBy("doc_id", "mark").agg(F.count(F.lit(1)).alias("n")), "blank")
    least = blank.groupBy("mark").agg(F.min("doc_id").alias("head"), F.sum("n").alias("all")).where("all > 1")
    blank = blank.join(least, "mark").where("n > 1 or not doc_id <=> head").select("doc_id", "mark", F.expr("doc_id <=> head").alias("once"))
    said = written(gone.distinct().unionByName(twins).unionByName(blank).select(F.col("doc_id").alias("__id"), F.col("mark").alias("__mark"), F.col("once").alias("__once")), "said")
    mine = F.col("doc_id").cast("long").eqNullSafe(F.col("__id")) & (mark() == F.col("__mark"))
    out = docs.join(small(said.drop("__once"), said.count()), mine, "left_anti")
    again = said.where("__once")
    if again.isEmpty():
        return out
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    kept = docs.join(small(again, again.count()), mine).groupBy("__id", "__mark").agg(F.min_by(whole, F.to_json(whole)).alias("__row"))
    return out.unionByName(kept.select("__row.*"))


def op9(spark, sf_dir):
    return join(table(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
         ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS sh FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT p.a, p.b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE 5 * c >= 4 * (x.n + y.n - c)),
r AS (SELECT doc_id AS id, doc_id AS root FROM documents UNION SELECT l.b, r.root FROM r JOIN l ON l.a = r.id WHERE r.root < l.b),
m AS (SELECT id, min(root) AS root FROM r GROUP BY id),
d AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT id AS doc_id, root AS class_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, id = root AS kept
FROM m LEFT JOIN d ON d.a = m.id"""
