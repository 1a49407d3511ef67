"""Bloom filters over 64-bit hashes, made in parallel and merged block by block.

A task keeps for its own rows the positions set once and the positions set again, and
sends them as blocks of BLOCK_BITS positions: a block with few positions as a sorted list
of 16-bit numbers, else as a bitmap. Merging keeps the two meanings: a position is set
again when any part has it set again or two parts have it set at all.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK_BITS = 1 << 15
#: Bytes of a filter that may be sent to every executor.
MOST_BYTES = 64 << 20
SCHEMA = "block long, salt int, once binary, again binary"
MIX = np.uint64(0x9E3779B97F4A7C15)


def bits_for(keys: int, each: int = 10) -> int:
    """A power of two of at least ``each`` bits a key, and of one block."""
    return max(BLOCK_BITS, 1 << max(0, int(keys) * each - 1).bit_length())


def positions(hashes: np.ndarray, m: int, k: int, seed: int = 0) -> np.ndarray:
    """k rows of positions below ``m`` (a power of two) for uint64 ``hashes``."""
    h = (hashes ^ np.uint64(seed * 0x5851F42D4C957F2D & (1 << 64) - 1)) * MIX
    h ^= h >> np.uint64(29)
    step = (h * np.uint64(0xBF58476D1CE4E5B9)) | np.uint64(1)
    return np.stack([((h + np.uint64(i) * step) >> np.uint64(11)) & np.uint64(m - 1) for i in range(k)])


def has(bits: np.ndarray, hashes: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Whether all positions of each hash are set in the uint8 array ``bits`` (little-endian bits)."""
    p = positions(hashes, len(bits) * 8, k, seed)
    return ((bits[p >> np.uint64(3)] >> (p & np.uint64(7)).astype(np.uint8)) & 1).all(axis=0)


def put(bits: np.ndarray, hashes: np.ndarray, k: int, seed: int = 0) -> None:
    """Sets the positions of each hash in the uint8 array ``bits``."""
    p = positions(hashes, len(bits) * 8, k, seed).ravel()
    np.bitwise_or.at(bits, p >> np.uint64(3), np.uint8(1) << (p & np.uint64(7)).astype(np.uint8))


def _pack(where: np.ndarray) -> bytes:
    where = where.astype(np.uint16)
    if len(where) * 2 < BLOCK_BITS // 8:
        return where.tobytes()
    bits = np.zeros(BLOCK_BITS, np.uint8)
    bits[where] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def _unpack(data: bytes) -> np.ndarray:
    if len(data) == BLOCK_BITS // 8:
        return np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little"))
    return np.frombuffer(data, np.uint16)


def blocks_of(parts: list[np.ndarray], m: int, k: int, salt: int, seed: int = 0) -> pd.DataFrame:
    """What a task sends of its hashes; equal hashes in ``parts`` count each time."""
    hashes = np.concatenate(parts) if parts else np.empty(0, np.uint64)
    if not len(hashes):
        return pd.DataFrame({"block": [], "salt": [], "once": [], "again": []}).astype({"block": "int64", "salt": "int32"})
    p = positions(hashes, m, k, seed)
    for i in range(1, k):  # a hash that meets its own position doesn't count twice
        for j in range(i):
            p[i] = np.where(p[i] == p[j], np.uint64(m), p[i])
    where, n = np.unique(p[p < m], return_counts=True)
    block = (where // BLOCK_BITS).astype(np.int64)
    cuts = np.flatnonzero(np.diff(block)) + 1
    rest = where % BLOCK_BITS
    rows = [(b, salt, _pack(w), _pack(w[c > 1])) for b, w, c in zip(block[np.r_[0, cuts]], np.split(rest, cuts), np.split(n, cuts), strict=True)]
    return pd.DataFrame(rows, columns=["block", "salt", "once", "again"])


def rows_of(found: pd.DataFrame) -> pa.RecordBatch:
    return pa.RecordBatch.from_pandas(found, schema=pa.schema([("block", pa.int64()), ("salt", pa.int32()), ("once", pa.binary()), ("again", pa.binary())]), preserve_index=False)


def _merge(keys: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
    seen = np.zeros(BLOCK_BITS, np.uint8)
    again = np.zeros(BLOCK_BITS, np.uint8)
    for once, twice in zip(pdf["once"], pdf["again"], strict=True):
        w = _unpack(once)
        again[w] |= seen[w]
        seen[w] = 1
        again[_unpack(twice)] = 1
    return pd.DataFrame({"block": [keys[0]], "salt": np.array([0], np.int32), "once": [_pack(np.flatnonzero(seen))], "again": [_pack(np.flatnonzero(again))]})


def merged(parts: DataFrame) -> DataFrame:
    """One row a block. The parts of 64 neighbouring tasks (one salt) meet first, so no task takes the parts of all tasks."""
    return parts.groupBy("block", "salt").applyInPandas(_merge, SCHEMA).groupBy("block").applyInPandas(_merge, SCHEMA)


def gathered(blocks: DataFrame, m: int, column: str, most_bytes: int = MOST_BYTES) -> np.ndarray:
    """The filter of ``column`` on the driver: m / 8 bytes, checked against ``most_bytes``."""
    if m // 8 > most_bytes:
        raise ValueError(f"a filter of {m // 8} bytes is above the {most_bytes} that may be broadcast; it needs a larger bound")
    out = np.zeros((m // BLOCK_BITS, BLOCK_BITS // 8), np.uint8)
    for block, data in blocks.select("block", column).where(F.length(column) > 0).toLocalIterator():
        bits = np.zeros(BLOCK_BITS, np.uint8)
        bits[_unpack(bytes(data))] = 1
        out[block] = np.packbits(bits, bitorder="little")
    return out.ravel()
