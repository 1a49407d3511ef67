"""Byte-level BPE encoding and decoding with a segment tree of pair ranks.

The bytes of a piece are the positions of a tree; a leaf holds the rank of the pair that starts there with its position, and a
node the smaller of its two children, so the root is the leftmost pair of least rank. A merge writes
three leaves (the pair, its left neighbour, the pair that has gone), each with the logarithm of the piece's length in steps. Short pieces' trees
stand in one array and take their steps together.
"""

from __future__ import annotations

import base64
import hashlib
from array import array

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from octmat.llm.memory import freeing
from octmat.sources.shared import table

#: The key of a position at which no pair that has a rank starts.
NONE = 1 << 62
#: Pieces whose ids a worker keeps, in two generations: when the younger has half of them, the elder is forgotten.
MOST_PIECES = 400_000
#: Longer pieces are not kept.
LONGEST_KEPT = 64
#: Texts that a task turns into Python objects at once, and ids that it decodes at once.
STEP = 256
AT_ONCE = 1 << 16
#: Characters of texts that are encoded together (or one text).
CHARS_AT_ONCE = 1 << 20
#: Trees deeper than this (pieces of more than 33 bytes), or fewer than that of one depth, take their steps one by one; so many together at most.
DEEPEST, TOGETHER, MOST_TOGETHER = 6, 32, 1 << 13


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def tree_of(leaves: list[int]) -> list[int]:
    """Nodes of a tree over the leaves: 1 is the root, the children of x are 2 x and 2 x + 1, and the leaves come last."""
    n = len(leaves)
    nodes = [NONE] * n + leaves
    for x in range(n - 1, 0, -1):
        a, b = nodes[2 * x], nodes[2 * x + 1]
        nodes[x] = a if a < b else b
    return nodes


class Pairs:
    """What two tokens that stand side by side make, by their ids, so that a merge neither cuts nor hashes bytes.

    There is an entry for each way to part a token into two tokens, some two a token in a vocabulary of 50,000. Whatever is merged is a
    token itself, so with all single bytes nothing else ever stands in a piece.
    """

    def __init__(self, ranks: dict[bytes, int]):
        get, self.bits = ranks.get, max(ranks.values()).bit_length()
        if missing := [b for b in range(256) if bytes([b]) not in ranks]:
            raise ValueError(f"the ranks lack the single bytes {missing}")
        #: Token id of each byte, and rank of each two bytes.
        self.single = [ranks[bytes([b])] for b in range(256)]
        self.two = [[get(bytes([a, b]), NONE) for b in range(256)] for a in range(256)]
        parts = ((get(t[:i]), get(t[i:]), r) for t, r in ranks.items() for i in range(1, len(t)))
        self.of = {a << self.bits | b: r for a, b, r in parts if a is not None and b is not None}
        self.singles, self.twos = np.array(self.single), np.array(self.two).ravel()
        self._hash(np.fromiter(self.of, np.int64, len(self.of)), np.fromiter(self.of.values(), np.int64, len(self.of)))

    def _hash(self, keys: np.ndarray, ranks: np.ndarray) -> None:
        """The same entries for arrays: a key is in the first slot from its own on that no other has; at least three slots of four stay empty."""
        self.shift = np.uint64(64 - (4 * len(keys) + 1).bit_length())
        size = 1 << 64 - int(self.shift)
        self.keys, self.ranks = np.full(size, -1, np.int64), np.full(size, NONE, np.int64)
        slots = self._slots(keys)
        while len(keys):
            free = np.flatnonzero(self.keys[slots] < 0)
            put = free[np.unique(slots[free], return_index=True)[1]]
            self.keys[slots[put]], self.ranks[slots[put]] = keys[put], ranks[put]
            left = np.delete(np.arange(len(keys)), put)
            keys, ranks, slots = keys[left], ranks[left], (slots[left] + 1) & size - 1

    def _slots(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> self.shift).astype(np.int64)

    def of_all(self, keys: np.ndarray) -> np.ndarray:
        """``of`` for arrays: NONE where the two tokens make none."""
        slots = self._slots(keys)
        met = self.keys[slots]
        while len(on := np.flatnonzero((met != keys) & (met >= 0))):
            slots[on] = (slots[on] + 1) & len(self.keys) - 1
            met[on] = self.keys[slots[on]]
        return self.ranks[slots]

    def ids_all(self, pieces: list[bytes]) -> list[bytes]:
        """``ids`` of many pieces, as the bytes of 32-bit ids. Pieces whose trees are equally deep take their steps together."""
        out, by_depth = [b""] * len(pieces), {}
        for at, piece in enumerate(pieces):
            by_depth.setdefault((2 * len(piece) - 3).bit_length(), []).append(at)
        for depth, group in by_depth.items():
            if depth > DEEPEST or len(group) < TOGETHER:
                for at in group:
                    out[at] = array("i", self.ids(pieces[at])).tobytes()
                continue
            for i in range(0, len(group), MOST_TOGETHER):
                some = group[i : i + MOST_TOGETHER]
                for at, ids in zip(some, self._together([pieces[at] for at in some], depth)):
                    out[at] = ids
        return out

    def _together(self, pieces: list[bytes], depth: int) -> list[bytes]:
        """Bytes of all pieces stand in one row and so do their trees, each with its nodes from ``root`` on, as in ``tree_of``."""
        n = np.fromiter(map(len, pieces), np.int64, len(pieces))
        m, end = n - 1, np.cumsum(n)
        start, root = end - n, np.cumsum(2 * m) - 2 * m
        text = np.frombuffer(b"".join(pieces), np.uint8).astype(np.int64)
        ids, gone = self.singles[text], np.zeros(len(text), bool)
        after, before = np.arange(1, len(text) + 1), np.arange(-1, len(text) - 1)
        pair = np.delete(np.arange(len(text)), end - 1)
        own, rank = np.repeat(np.arange(len(pieces)), m), self.twos[text[pair] << 8 | text[pair + 1]]
        nodes = np.full(2 * len(pair), NONE)
        at = pair - start[own]
        nodes[root[own] + m[own] + at] = np.where(rank < NONE, np.where(rank < NONE, rank, 0) * m[own] + at, NONE)
        for x in range(int(m.max()) - 1, 0, -1):
            has = root[m > x]
            nodes[has + x] = np.minimum(nodes[has + 2 * x], nodes[has + 2 * x + 1])
        s, e, b, w = start, end, root, m
        while True:
            least = nodes[b + 1]
            if not (live := least < NONE).all():
                s, e, b, w, least = s[live], e[live], b[live], w[live], least[live]
            if not len(s):
                break
            made = least // w
            i = s + least - made * w
            j = after[i]
            k = after[j]
            after[i], ids[i], gone[j] = k, made, True
            h = before[i]
            left, right = h >= s, k < e
            before[k[right]] = i[right]
            base = w - s
            # Where there is no such leaf the merged pair's stands for it, and that is written last.
            xi = base + i
            xj, xh = np.where(j < e - 1, base + j, xi), np.where(left, base + h, xi)
            nodes[b + xj] = NONE
            rank = self.of_all(ids[h] << self.bits | made)
            nodes[b + xh] = np.where(rank < NONE, np.where(rank < NONE, rank, 0) * w + h - s, NONE)
            rank = np.where(right, self.of_all(made << self.bits | ids[np.where(right, k, i)]), NONE)
            nodes[b + xi] = np.where(rank < NONE, np.where(rank < NONE, rank, 0) * w + i - s, NONE)
            x, trees = np.concatenate([xj, xh, xi]), np.concatenate([b, b, b])
            for _ in range(depth - 1):  # a leaf that lies one higher comes to the root one step early and stays there
                x = np.maximum(x >> 1, 1)
                below = trees + 2 * x
                nodes[trees + x] = np.minimum(nodes[below], nodes[below + 1])
        ends = 4 * np.cumsum(np.add.reduceat(~gone, start, dtype=np.int64))
        flat = ids[~gone].astype(np.int32).tobytes()
        return [flat[i:j] for i, j in zip([0, *ends.tolist()], ends.tolist())]

    def ids(self, piece: bytes) -> list[int]:
        """The tokens of a piece of two bytes at least. Token i stands from i up to after[i]; a leaf's key is rank * m + i."""
        n, m, bits, get, two = len(piece), len(piece) - 1, self.bits, self.of.get, self.two
        ids, after, before = [self.single[b] for b in piece], list(range(1, n + 1)), list(range(-1, m))
        nodes = tree_of([r * m + i if (r := two[a][b]) < NONE else NONE for i, (a, b) in enumerate(zip(piece, piece[1:]))])
        while (root := nodes[1]) < NONE:
            made = root // m
            i = root - made * m
            j = after[i]
            k = after[i] = after[j]
            ids[i] = made
            # The merged pair's leaf is written last: where the other paths meet its own its old key is still least, so they end there.
            if j < m and nodes[x := m + j] < NONE:
                nodes[x] = least = NONE
                while x > 1:
                    other = nodes[x ^ 1]
                    x >>= 1
                    if other < least:
                        least = other
                    if nodes[x] == least:
                        break
                    nodes[x] = least
            if (h := before[i]) >= 0:
                rank = get(ids[h] << bits | made)
                least = NONE if rank is None else rank * m + h
                if nodes[x := m + h] != least:
                    nodes[x] = least
                    while x > 1:
                        other = nodes[x ^ 1]
                        x >>= 1
                        if other < least:
                            least = other
                        if nodes[x] == least:
                            break
                        nodes[x] = least
            least = NONE
            if k < n:
                before[k] = i
                if (rank := get(made << bits | ids[k])) is not None:
                    least = rank * m + i
            nodes[x := m + i] = least
            while x > 1:
                other = nodes[x ^ 1]
                x >>= 1
                if other < least:
                    least = other
                nodes[x] = least
        out, i = [], 0
        while i < n:
            out.append(ids[i])
            i = after[i]
        return out


def merge(ranks: dict[bytes, int], piece: bytes) -> list[bytes]:
    """The tokens of one piece of two bytes at least; ``Pairs`` is for many."""
    bytes_of = {i: b for b, i in ranks.items()}
    return [bytes_of[i] for i in Pairs(ranks).ids(piece)]


class Codec:
    """Encodes and decodes within a task; keeps the ids of pieces it has met."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.pairs, self.find = ranks, Pairs(ranks), regex.compile(pattern).findall
        #: All tokens' bytes, and where each id's begin and how many they are; -1 where no token has the id.
        self.all = np.frombuffer(b"".join(ranks), np.uint8)
        self.sizes, self.starts = np.full(max(ranks.values()) + 1, -1, np.int64), np.zeros(max(ranks.values()) + 1, np.int64)
        ids, sizes = np.fromiter(ranks.values(), np.int64), np.fromiter(map(len, ranks), np.int64)
        self.sizes[ids], self.starts[ids] = sizes, np.cumsum(sizes) - sizes
        self.known: dict[str, bytes] = {}
        self.elder: dict[str, bytes] = {}

    def encode_piece(self, piece: bytes) -> list[int]:
        """The ids of one match of the pattern: its own, or those of its tokens."""
        if (whole := self.ranks.get(piece)) is not None:
            return [whole]
        return self.pairs.ids(piece)

    def piece(self, piece: str) -> bytes:
        ids = self.elder.get(piece) or array("i", self.encode_piece(piece.encode())).tobytes()
        self.keep(piece, ids)
        return ids

    def keep(self, piece: str, ids: bytes) -> None:
        if len(piece) <= LONGEST_KEPT:
            if len(self.known) >= MOST_PIECES // 2:
                self.elder, self.known = self.known, {}
            self.known[piece] = ids

    def encode(self, text: str) -> np.ndarray:
        known = self.known.get
        return np.frombuffer(b"".join([known(p) or self.piece(p) for p in self.find(text)]), np.int32)

    def encode_all(self, texts: list[str]) -> list[np.ndarray]:
        """``encode`` of each text; pieces that none of them has brought yet are merged together."""
        out, i = [], 0
        while i < len(texts):
            j, chars = i + 1, len(texts[i])
            while j < len(texts) and (chars := chars + len(texts[j])) <= CHARS_AT_ONCE:
                j += 1
            out += self._encode_all(texts[i:j])
            i = j
        return out

    def _encode_all(self, texts: list[str]) -> list[np.ndarray]:
        found = [self.find(t) for t in texts]
        ids, new = {}, []
        for p in set().union(*found).difference(self.known):
            if (x := self.elder.get(p)) is not None:
                ids[p] = x
            elif (whole := self.ranks.get(piece := p.encode())) is not None:
                ids[p] = array("i", [whole]).tobytes()
            else:
                new.append((p, piece))
        ids.update(zip([p for p, _ in new], self.pairs.ids_all([piece for _, piece in new])))
        known = self.known.get
        out = [np.frombuffer(b"".join([known(p) or ids[p] for p in f]), np.int32) for f in found]
        for p, x in ids.items():
            self.keep(p, x)
        return out

    def lengths(self, ids: np.ndarray) -> np.ndarray:
        """Bytes of each id."""
        if len(ids) and (ids.min() < 0 or ids.max() >= len(self.sizes) or (self.sizes[ids] < 0).any()):
            raise KeyError("an id that no token has")
        return self.sizes[ids]

    def decode(self, ids: np.ndarray) -> bytes:
        """The bytes that the ids stand for, gathered from all tokens' bytes."""
        out = []
        for i in range(0, len(ids), AT_ONCE):
            some = ids[i : i + AT_ONCE]
            sizes = self.lengths(some)
            ends = np.cumsum(sizes)
            out.append(self.all[np.repeat(self.starts[some] - ends + sizes, sizes) + np.arange(ends[-1])].tobytes())
        return b"".join(out)


#: The codec of a worker: pieces that one of its tasks has met are known to the next.
_CODEC: dict[tuple[str, str], Codec] = {}


def _codec(ranks: dict[bytes, int], pattern: str, name: str) -> Codec:
    if (name, pattern) not in _CODEC:
        _CODEC.clear()
        _CODEC[name, pattern] = Codec(ranks, pattern)
    return _CODEC[name, pattern]


def encode(docs: DataFrame, ranks: dict[bytes, int], pattern: str, column: str = "text") -> DataFrame:
    """``docs`` with ``ids`` (array of int) of each whole text and ``decoded`` (binary), the bytes that the ids stand for.

    A null text encodes as the empty text: no ids. ``ranks`` must hold all single bytes, so every text
    can be encoded, whatever its length. Rows are independent: repeated rows get equal ids; an empty
    table gives an empty result. Columns named ids or decoded are replaced.
    """
    docs = docs.drop("ids", "decoded")
    at = docs.columns.index(column)
    sent = docs.sparkSession.sparkContext.broadcast(ranks)
    name = hashlib.sha256(repr(sorted(ranks.items())).encode()).hexdigest()
    names = [*docs.columns, "ids", "decoded"]

    def run(batches):
        codec = _codec(sent.value, pattern, name)
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                ids = codec.encode_all([t or "" for t in b.column(at).to_pylist()])
                ends = np.cumsum([0, *map(len, ids)]).astype(np.int32)
                flat = np.concatenate(ids)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))
                cuts = np.cumsum([0, *(codec.lengths(x).sum() for x in ids)]).astype(np.int32)
                decoded = pa.Array.from_buffers(pa.binary(), len(ids), [None, pa.py_buffer(cuts), pa.py_buffer(codec.decode(flat))])
                yield pa.RecordBatch.from_arrays([*b.columns, lists, decoded], names)

    made = [T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("decoded", T.BinaryType())]
    return docs.mapInArrow(freeing(run), T.StructType([*docs.schema.fields, *made]))


def digests(encoded: DataFrame) -> DataFrame:
    return encoded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.encode(F.array_join(F.col("ids").cast("array<string>"), " "), "UTF-8"), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op5(spark, sf_dir, vocabulary: str | None = None):
    from octmat import _tokenizer_assets

    ranks = read_ranks(vocabulary or _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return digests(encode(table(spark, sf_dir, "documents").select("doc_id", "text"), ranks, _tokenizer_assets.PATTERN))
