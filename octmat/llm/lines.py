"""Line dedup with two Bloom filters.

In a first pass each task sets the hashes of its lines in filters of what it has seen once and seen twice, and sends these as
blocks of bits; merged block by block they are the filters of all lines. In a second pass only lines that the filter of what was seen
twice knows go to a shuffle, where their documents are counted exactly, by the whole key. A third pass drops the lines. The filter has no
false negatives for repeated lines, so the result is exact whatever its size.

Where the filter is too large to be sent to every task, both filters are dealt by hash over the partitions: hashes, not lines, go
there, and the hashes seen twice come back.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from octmat.llm import bloom
from octmat.llm.memory import freeing
from octmat.sources.shared import table, written

BLANK = b" \t\n\x0b\x0c\r"
HASHES = 3
#: Bytes of keys to drop that are held in every task; beyond it they are joined by a shuffle.
MOST_KEY_BYTES = 32 << 20
MADE = ("n_lines", "n_dropped")
#: Hashes that a task holds before it counts and sends them.
FLUSH = 1 << 19
#: Texts that a task turns into Python objects at once.
STEP = 512


def keys_of(text: bytes) -> list[bytes]:
    """A key for each line; lower() of bytes changes A-Z only."""
    return [line.strip(BLANK).lower() for line in text.split(b"\n")]


def _texts(column: pa.ChunkedArray | pa.Array):
    """Bytes of each text (null: empty), a few at a time."""
    data = column.cast(pa.binary())
    for i in range(0, len(data), STEP):
        for x in data.slice(i, STEP).to_pylist():
            yield x or b""


def _long(key: bytes, least: int) -> bool:
    return bool(key) if least <= 1 else len(key.decode("utf-8", "replace")) >= least


def _hash(keys) -> np.ndarray:
    return np.fromiter((xxhash.xxh3_64_intdigest(k) for k in keys), np.uint64)


def _hashed(batches, least: int):
    """Hashes of the keys of some documents at a time, each document's keys once."""
    parts, held = [], 0
    for b in batches:
        for t in _texts(b.column(0)):
            parts.append(_hash(k for k in set(keys_of(t)) if _long(k, least)))
            held += len(parts[-1])
            if held >= FLUSH or len(parts) >= FLUSH:
                yield parts
                parts, held = [], 0
    if held:
        yield parts


def seen_twice(docs: DataFrame, m: int, least: int, most_bytes: int) -> np.ndarray:
    """The filter, of ``m`` bits, of hashes met in two documents at least: blocks of both filters, merged."""

    def run(batches):
        for parts in _hashed(batches, least):
            yield bloom.rows_of(bloom.blocks_of(parts, m, HASHES, TaskContext.get().partitionId() // 64))

    return bloom.gathered(bloom.merged(docs.select("text").mapInArrow(freeing(run), bloom.SCHEMA)), m, "again", most_bytes)


def seen_twice_by_slice(docs: DataFrame, lines: int, least: int, bits: int, most_bytes: int) -> DataFrame:
    """The hashes met in two documents at least, and a few others: each partition keeps the first filter of its own slice of the hashes."""

    def send(batches):
        for parts in _hashed(batches, least):
            h, n = np.unique(np.concatenate(parts), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n > 1)], ["hash", "twice"])

    slices = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-lines * bits // 8 // most_bytes))
    m = bloom.bits_for(-(-lines // slices), bits)

    def run(batches):
        once = np.zeros(m // 8, np.uint8)
        for b in batches:
            h, first = np.unique(np.array(b.column(0)).view(np.uint64), return_index=True)
            twice = np.bincount(np.searchsorted(h, np.array(b.column(0)).view(np.uint64)), minlength=len(h)) > 1
            twice |= np.array(b.column(1))[first] | bloom.has(once, h, HASHES)
            bloom.put(once, h, HASHES)
            yield pa.RecordBatch.from_arrays([pa.array(h[twice].view(np.int64))], ["hash"])

    sent = docs.select("text").mapInArrow(freeing(send), "hash long, twice boolean")
    return sent.repartition(slices, "hash").mapInArrow(freeing(run), "hash long").distinct()


def suspects(docs: DataFrame, lines: int, min_docs: int, least: int, bits: int, most_bytes: int) -> DataFrame:
    """(doc_id, pos, key) of each document's first line with a key that may be in two documents; none that is lacks.

    The filter goes to all tasks up to ``most_bytes``; beyond it hashes and lines are joined by a shuffle. With ``min_docs`` of 1 every line is suspected.
    """
    m = bloom.bits_for(lines, bits)
    small = m // 8 <= most_bytes
    sent = docs.sparkSession.sparkContext.broadcast(seen_twice(docs, m, least, most_bytes) if small and min_docs > 1 else None)

    def look(batches):
        for b in batches:
            ids, at, found, marks = [], [], [], []
            for doc, t in zip(b.column(1).to_pylist(), _texts(b.column(0)), strict=True):
                first = {}
                for i, k in enumerate(keys_of(t)):
                    if k not in first and _long(k, least):
                        first[k] = i
                h = _hash(first)
                known = bloom.has(sent.value, h, HASHES) if sent.value is not None else np.ones(len(h), bool)
                for (k, i), x, yes in zip(first.items(), h.view(np.int64).tolist(), known, strict=True):
                    if yes:
                        ids.append(doc), at.append(i), found.append(k), marks.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(at, pa.int32()), pa.array(found, pa.binary()), pa.array(marks, pa.int64())], ["doc_id", "pos", "key", "hash"])

    out = docs.select("text", F.col("doc_id").cast("long")).mapInArrow(freeing(look), "doc_id long, pos int, key binary, hash long")
    if small or min_docs < 2:
        return out.drop("hash")
    again = written(seen_twice_by_slice(docs, lines, least, bits, max(most_bytes, bloom.BLOCK_BITS // 8)), "again")
    return out.join(again.hint("merge"), "hash", "left_semi").drop("hash")


def drop_repeated_lines(docs: DataFrame, min_docs: int = 10, min_chars: int = 1, keep: str = "none", bits_a_line: int = 10, most_filter_bytes: int = bloom.MOST_BYTES, most_key_bytes: int = MOST_KEY_BYTES) -> DataFrame:
    """``docs`` with the lines left in ``text``, and n_lines and n_dropped.

    A key found in at least ``min_docs`` rows of ``docs`` loses all its lines (``keep="none"``), or all but the
    first line of the smallest doc_id (``keep="first"``). Keys shorter than ``min_chars`` code points stay.
    A null text counts as one empty line and stays null; every row is a document of its own, repeated
    rows too; an empty table gives an empty result. Input columns named as an output are replaced.
    """
    docs = docs.drop(*MADE)
    lines = docs.agg(F.sum(F.size(F.split(F.coalesce("text", F.lit("")), "\n", -1)))).first()[0] or 0
    found = suspects(docs, lines, min_docs, min_chars, bits_a_line, most_filter_bytes)
    spared = F.min(F.struct("doc_id", "pos")) if keep == "first" else F.lit(None).cast("struct<doc_id:bigint,pos:int>")
    counted = found.groupBy("key").agg(F.count(F.lit(1)).alias("n"), spared.alias("first")).where(F.col("n") >= min_docs)
    dropped = written(counted.select("key", F.col("first.doc_id").alias("first_doc"), F.col("first.pos").alias("first_pos")), "lines")
    total = dropped.agg(F.sum(F.length("key") + 64)).first()[0] or 0
    if total > most_key_bytes:
        return _drop_by_join(docs, dropped, min_chars, keep)
    spare = {bytes(r.key): (r.first_doc, r.first_pos) for r in dropped.toLocalIterator()}
    listed = docs.sparkSession.sparkContext.broadcast(spare)
    first = keep == "first"
    names = docs.columns
    at, doc = names.index("text"), names.index("doc_id")
    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, T.LongType()) for c in MADE)])

    def drop(batches):
        spare = listed.value
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                out, n_lines, n_dropped = [], [], []
                for d, t in zip(b.column(doc).to_pylist() if first else [None] * b.num_rows, b.column(at).cast(pa.binary()).to_pylist(), strict=True):
                    lines = (t or b"").split(b"\n")
                    left = [x for j, x in enumerate(lines) if (k := x.strip(BLANK).lower()) not in spare or first and spare[k] == (d, j)]
                    out.append(None if t is None else b"\n".join(left)), n_lines.append(len(lines)), n_dropped.append(len(lines) - len(left))
                columns = [*b.columns, pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64())]
                columns[at] = pa.array(out, pa.binary()).cast(pa.string())
                yield pa.RecordBatch.from_arrays(columns, [*names, *MADE])

    return docs.mapInArrow(freeing(drop), schema)


def _drop_by_join(docs: DataFrame, dropped: DataFrame, least: int, keep: str) -> DataFrame:
    """As above where the keys are too many to hold in a task: lines go to the keys and positions come back."""
    docs = written(docs.withColumn("__row", F.monotonically_increasing_id()), "rows")
    key = F.encode(F.translate(F.btrim("line", F.lit(BLANK.decode())), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), "UTF-8")
    lines = docs.select("__row", F.col("doc_id").alias("__doc"), F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("pos", "line")).select("__row", "__doc", "pos", key.alias("key"))
    lines = lines.where(F.char_length(F.decode("key", "UTF-8")) >= max(1, least))  # no key that is shorter is dropped, so blank lines needn't meet
    hit = lines.join(dropped.hint("merge"), "key")
    if keep == "first":
        hit = hit.where(~(F.col("__doc").eqNullSafe(F.col("first_doc")) & (F.col("pos") == F.col("first_pos"))))
    hit = hit.groupBy("__row").agg(F.collect_set("pos").alias("__out"))
    both = docs.join(hit, "__row", "left")
    split = F.split(F.coalesce("text", F.lit("")), "\n", -1)
    stays = F.filter(split, lambda x, i: ~F.array_contains(F.coalesce("__out", F.array().cast("array<int>")), i))
    left = F.when(F.col("text").isNotNull(), F.array_join(stays, "\n"))
    return both.withColumn("n_lines", F.size(split).cast("long")).withColumn("n_dropped", F.size(split).cast("long") - F.size(stays)).withColumn("text", left).drop("__row", "__out")


def op8(spark, sf_dir):
    docs = drop_repeated_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return docs.select("doc_id", "n_lines", "n_dropped", F.sha2(F.encode(F.coalesce("text", F.lit("")), "UTF-8"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
k AS (SELECT doc_id, lines, list_transform(lines, lambda x: translate(trim(x, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS keys FROM d),
e AS (SELECT unnest(list_distinct(keys)) AS key FROM k),
c AS (SELECT key FROM e WHERE key <> '' GROUP BY key HAVING count(*) >= 10),
g AS (SELECT coalesce(list(key), []) AS gone FROM c),
r AS (
  SELECT doc_id, lines, list_filter(list_zip(lines, keys), lambda p: NOT list_contains(gone, p[2])) AS kept
  FROM k, g)
SELECT doc_id, CAST(len(lines) AS BIGINT) AS n_lines, CAST(len(lines) - len(kept) AS BIGINT) AS n_dropped,
       sha256(coalesce(array_to_string(list_transform(kept, lambda p: p[1]), chr(10)), '')) AS kept_sha256
FROM r"""
