"""URL filters as a cascade of Bloom filters, exact over the corpus's keys.

A rule is a host and the start of a path. The keys of a url are its host's suffixes with
those starts of its path that are as long as some rule's. Level 0 of the cascade encodes the listed keys,
level 1 the keys of the corpus that level 0 takes wrongly, level 2 the listed keys that
level 1 takes wrongly, and so on until none is taken wrongly. A key of the corpus is listed exactly if the
first level that lacks it is an odd one. Keys that levels can't tell apart are kept beside them. Urls are then judged without a join.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from octmat.llm import bloom
from octmat.sources.shared import table, written

RULES = (("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"))
HASHES = 3
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Levels after which what is still taken wrongly is kept as it is, and how many such keys there may be.
MOST_LEVELS = 48
MOST_EXACT = 100_000


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, "://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), F.lit(""))


def url_keys(host: str, path: str, lengths: list[int], labels: int) -> list[str]:
    """The keys that a rule for this url can have, longest first; no rule's host has more than ``labels`` labels."""
    parts = host.rsplit(".", labels)
    hosts = [".".join(parts[i:]) for i in range(1 if len(parts) > labels else 0, len(parts))]
    return sorted((h + path[:n] for h in hosts if h for n in lengths if n <= len(path)), key=len, reverse=True)


def hashes(keys: list[str]) -> np.ndarray:
    return np.fromiter((xxhash.xxh3_64_intdigest(k) for k in keys), np.uint64, len(keys))


def first_level(universe: int, listed: int, bits_a_key: int) -> tuple[int, int]:
    """Hashes and bits a key of level 0, by which it takes wrongly about as many keys as are listed.

    Without that, level 1 would grow with the corpus; so it grows with the list, and level 0 with the logarithm of the ratio.
    """
    k = max(HASHES, math.ceil(math.log2(max(1, universe / max(1, listed)))))
    return k, bits_a_key if k == HASHES else max(bits_a_key, math.ceil(k / math.log(2)))


@dataclass
class Cascade:
    """The levels, each with its number of hashes, and the keys on which they are wrong."""

    levels: list[tuple[np.ndarray, int]] = field(default_factory=list)
    exact: frozenset[str] = frozenset()

    def has(self, keys: list[str]) -> np.ndarray:
        """For each key of the corpus, whether it is listed."""
        h = hashes(keys)
        out, open_ = np.zeros(len(h), bool), np.ones(len(h), bool)
        for i, (bits, k) in enumerate(self.levels):
            inside = bloom.has(bits, h, k, seed=i)
            out[open_ & ~inside] = i % 2 == 1
            open_ &= inside
        out[open_] = len(self.levels) % 2 == 1
        return out ^ np.fromiter((k in self.exact for k in keys), bool, len(keys)) if self.exact else out


def _filter(keys: DataFrame, n: int, level: int, k: int, bits_a_key: int, most_bytes: int) -> np.ndarray:
    m = bloom.bits_for(n, bits_a_key)

    def fill(batches):
        parts = [hashes(b.column(0).to_pylist()) for b in batches]
        yield bloom.rows_of(bloom.blocks_of(parts, m, k, TaskContext.get().partitionId() // 64, seed=level))

    return bloom.gathered(bloom.merged(keys.select("key").mapInArrow(fill, bloom.SCHEMA)), m, "once", most_bytes)


def _taken_by_all(sent):
    @F.pandas_udf("boolean")
    def taken(keys: pd.Series) -> pd.Series:
        h = hashes(keys.tolist())
        return pd.Series(np.all([bloom.has(bits, h, k, seed=i) for i, (bits, k) in enumerate(sent.value)], axis=0))

    return taken


def build_cascade(universe: DataFrame, listed: DataFrame, bits_a_key: int = 8, most_bytes: int = bloom.MOST_BYTES, most_levels: int = MOST_LEVELS, most_exact: int = MOST_EXACT) -> Cascade:
    """Filters for the keys of ``listed`` among all keys of ``universe`` (both: distinct ``key``).

    The size of a level follows the keys it encodes and is checked against ``most_bytes``. Listed
    keys outside the universe are left out: no url has them. Keys that are still taken wrongly after ``most_levels``, as keys with equal
    hashes are, are kept themselves; more than ``most_exact`` of them are an error.
    """
    marked = written(universe.join(listed.withColumn("listed", F.lit(True)), "key", "left").select("key", F.coalesce("listed", F.lit(False)).alias("listed")), "keys")
    levels: list[tuple[np.ndarray, int]] = []
    inside = marked.where("listed")
    while (n := inside.count()) and len(levels) < most_levels:
        k, bits = (HASHES, bits_a_key) if levels else first_level(marked.count(), n, bits_a_key)
        levels.append((_filter(inside, n, len(levels), k, bits, most_bytes), k))
        taken = _taken_by_all(universe.sparkSession.sparkContext.broadcast(levels))
        # those of the other side that all levels so far take; levels alternate between the sides
        other = marked.where(F.col("listed") if len(levels) % 2 == 0 else ~F.col("listed"))
        inside = written(other.where(taken("key")), "taken")
    if n > most_exact:
        raise ValueError(f"{n} keys are still taken wrongly after {most_levels} levels; give more bits a key")
    return Cascade(levels, frozenset(r.key for r in inside.select("key").collect()))


def judge(pages: DataFrame, rules=RULES, otherwise: str = "allow", bits_a_key: int = 8, most_bytes: int = bloom.MOST_BYTES) -> DataFrame:
    """``pages`` (a ``url`` and any others) with host, path, rule and verdict.

    The longest fitting rule decides; ``otherwise`` where none fits, with a null rule. A null url or one without
    "://" has empty host and path, and no rule fits. Equal urls are judged alike; an
    empty table gives an empty result; input columns named as an output are replaced.
    """
    spark = pages.sparkSession
    pages = pages.drop("host", "path", "rule", "verdict")
    pages = pages.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    lengths = sorted({len(p) for _, _, p in rules}, reverse=True)
    labels = max((h.count(".") + 1 for _, h, _ in rules), default=0)

    def spread(batches):
        seen: set[str] = set()
        for b in batches:
            keys = {k for h, p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for k in url_keys(h, p, lengths, labels)} - seen
            if len(seen) < 1_000_000:  # only saves sending a key twice
                seen |= keys
            yield pa.RecordBatch.from_arrays([pa.array(list(keys), pa.string())], ["key"])

    universe = written(pages.select("host", "path").mapInArrow(spread, "key string").distinct(), "universe")
    levels = {}
    for verdict in ("allow", "block"):
        listed = spark.createDataFrame(pd.DataFrame({"key": sorted({h + p for v, h, p in rules if v == verdict})}, dtype=object), "key string")
        levels[verdict] = build_cascade(universe, listed, bits_a_key, most_bytes)
    sent = spark.sparkContext.broadcast(levels)
    names = [*pages.columns, "rule", "verdict"]
    at = pages.columns.index("host"), pages.columns.index("path")

    def decide(batches):
        for b in batches:
            of = [url_keys(h, p, lengths, labels) for h, p in zip(b.column(at[0]).to_pylist(), b.column(at[1]).to_pylist(), strict=True)]
            keys = list({k for ks in of for k in ks})
            said = {}
            for verdict, cascade in sent.value.items():
                said |= {k: verdict for k, yes in zip(keys, cascade.has(keys), strict=True) if yes}
            found = [next((k for k in ks if k in said), None) for ks in of]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found, pa.string()), pa.array([said.get(k, otherwise) for k in found], pa.string())], names)

    return pages.mapInArrow(decide, T.StructType([*pages.schema.fields, T.StructField("rule", T.StringType()), T.StructField("verdict", T.StringType())]))


def op7(spark, sf_dir):
    return judge(table(spark, sf_dir, "pages").select("page_id", "url")).drop("url")


ORACLE = """
WITH u AS (
  SELECT page_id, coalesce(translate(regexp_extract(url, '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
         coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path
  FROM pages),
r(verdict, h, p) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
m AS (
  SELECT page_id, host, path, r.h || r.p AS rule, r.verdict,
         row_number() OVER (PARTITION BY page_id, host, path ORDER BY length(r.h || r.p) DESC) AS k
  FROM u LEFT JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM m WHERE k = 1"""
