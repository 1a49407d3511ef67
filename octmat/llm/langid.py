"""Language ID by interpolated Kneser-Ney character models.

One model a language, of orders 1 to ORDER. Its n-grams stand in sorted arrays of hashes, one an order, beside their log
probabilities; its contexts likewise beside the log weight that is left to the lower order. A text goes to the
language of least cross-entropy a character. It is rejected if that lies above what the language's own documents reach, by a limit
that held-out documents set at a stated rate of false rejections.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from octmat.llm.memory import freeing
from octmat.sources.shared import table

ORDER = 4
#: Bits of a character's number in an n-gram: four of them fill a hash.
BITS = 16
#: The bounded sample on which the models are fitted: labelled documents of a language (expected number), their characters, the
#: characters of all languages together, and languages (those of most documents). Texts of more than half a language's characters aren't in it.
DOCS_A_LANG = 1000
CHARS_A_LANG = 2_000_000
ALL_CHARS = 16_000_000
MOST_LANGS = 10_000
#: Share of a language's own documents that may be rejected.
FALSE_REJECTIONS = 0.001
#: Standard deviations above the highest calibrating document, where these are too few to tell that share.
MARGIN = 3.0
UND = "und"
MIX = np.uint64(0x9E3779B97F4A7C15)
#: Texts, and characters of them, that a task turns to n-grams at once.
STEP = 256
CHARS_AT_ONCE = 1 << 20
_FOLD: list[np.ndarray] = []


def folded(text: str) -> np.ndarray:
    """Code points of the text: letters in lower case, all else as single spaces, a space at both ends; empty without letters."""
    if not _FOLD:
        fold = np.full(0x110000, 32, np.uint32)
        for c in range(0x110000):
            x = chr(c)
            if x.isalpha():
                low = x.lower()
                fold[c] = ord(low) if len(low) == 1 else c
        _FOLD.append(fold)
    x = _FOLD[0][np.frombuffer((" " + text + " ").encode("utf-32-le", "surrogatepass"), np.uint32)]
    keep = np.r_[True, (x[1:] != 32) | (x[:-1] != 32)]
    x = x[keep]
    return x if len(x) > 1 else x[:0]


def grams(codes: np.ndarray, n: int) -> np.ndarray:
    """Keys of the n-grams that end at each position from n - 1 on: BITS bits a character."""
    out = np.zeros(max(0, len(codes) - n + 1), np.uint64)
    for k in range(n):
        out = out << np.uint64(BITS) | codes[k : len(codes) - n + 1 + k]
    return out


def tail(keys: np.ndarray, n: int) -> np.ndarray:
    """The last n characters of n-grams."""
    return keys & np.uint64((1 << BITS * n) - 1)


def hashed(keys: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit keys; the arrays of each order stand apart, so equal hashes are equal n-grams."""
    x = (keys ^ keys >> np.uint64(31)) * MIX
    return x ^ x >> np.uint64(32)


def _sorted(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    h = hashed(keys)
    by = np.argsort(h)
    return h[by], np.log2(values[by]).astype(np.float32)


def _found(arrays: tuple[np.ndarray, np.ndarray], keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The value of each key, and whether the arrays have it."""
    h = hashed(keys)
    at = np.minimum(np.searchsorted(arrays[0], h), len(arrays[0]) - 1)
    return arrays[1][at], arrays[0][at] == h


class Language:
    """The arrays of one language, fitted on codes of its texts. ``base``: the chance of any character where nothing is known."""

    def __init__(self, texts: list[np.ndarray], order: int, base: float):
        self.base = np.float32(math.log2(base))
        self.grams, self.contexts = [], []
        below, below_keys = np.array([base]), np.zeros(1, np.uint64)
        for n, (keys, many) in enumerate(self._counts(texts, order), 1):
            ones, twos = (many == 1).sum(), (many == 2).sum()
            discount = min(0.95, max(0.1, ones / (ones + 2 * twos))) if ones + twos else 0.5
            contexts, at = np.unique(keys >> np.uint64(BITS), return_inverse=True)
            total, kinds = np.bincount(at, many), np.bincount(at)
            left = discount * kinds / total
            p = (many - discount) / total[at] + left[at] * below[np.searchsorted(below_keys, tail(keys, n - 1))]
            self.grams.append(_sorted(keys, p))
            self.contexts.append(_sorted(contexts, left))
            below, below_keys = p, keys

    @staticmethod
    def _counts(texts: list[np.ndarray], order: int) -> list[tuple[np.ndarray, np.ndarray]]:
        """Keys and counts of each order: of the highest how often, of lower ones after how many different characters."""
        out = [np.unique(np.concatenate([grams(x, order) for x in texts]), return_counts=True)]
        for n in range(order - 1, 0, -1):
            out.append(np.unique(tail(out[-1][0], n), return_counts=True))
        return out[::-1]

    def log(self, keys: np.ndarray, n: int) -> np.ndarray:
        """Log probabilities (bits) of the last character of n-grams after those before it."""
        if not n:
            return np.full(len(keys), self.base)
        out, known = _found(self.grams[n - 1], keys)
        if len(miss := np.flatnonzero(~known)):
            out[miss] = self.log(tail(keys[miss], n - 1), n - 1)
            left, seen = _found(self.contexts[n - 1], keys[miss] >> np.uint64(BITS))
            out[miss[seen]] += left[seen]
        return out


class Model:
    """All languages. Characters have numbers from 1 on, in the order of their code points; those that no sample has share 0."""

    def __init__(self, texts: dict[str, list[np.ndarray]], order: int = ORDER):
        if not 1 <= order <= 64 // BITS:
            raise ValueError(f"order {order} is not within 1 and {64 // BITS}")
        self.langs, self.order = sorted(texts), order
        points, n = np.unique(np.concatenate([x for xs in texts.values() for x in xs]), return_counts=True)
        self.alphabet = np.sort(points[np.argsort(-n, kind="stable")[: (1 << BITS) - 1]])
        self.models = [Language([self.codes(x) for x in texts[lang]], order, 1 / (len(self.alphabet) + 1)) for lang in self.langs]
        self.mean, self.spread, self.limit = np.zeros(len(self.langs)), (1.0, 0.0), math.inf

    def codes(self, points: np.ndarray) -> np.ndarray:
        """Numbers of a text's characters, behind as many spaces as a first character's context has."""
        points = np.concatenate([np.full(self.order - 1, 32, np.uint32), points])
        at = np.minimum(np.searchsorted(self.alphabet, points), len(self.alphabet) - 1)
        return np.where(self.alphabet[at] == points, at + 1, 0).astype(np.uint64)

    def sums(self, texts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Bits of each text (none empty) in each language, and the squared bits of its characters; a long text goes in pieces."""
        out = np.zeros((2, len(texts), len(self.models)))
        held, size = [], 0
        for i, x in enumerate(texts):
            codes = self.codes(x)
            for start in range(0, len(x), CHARS_AT_ONCE):
                held.append((i, grams(codes[start : start + CHARS_AT_ONCE + self.order - 1], self.order)))
                size += len(held[-1][1])
                if size >= CHARS_AT_ONCE:
                    self._add(held, out)
                    held, size = [], 0
        if held:
            self._add(held, out)
        return out[0], out[1]

    def _add(self, held: list[tuple[int, np.ndarray]], out: np.ndarray) -> None:
        at = np.array([i for i, _ in held])
        starts = np.cumsum([0, *(len(k) for _, k in held[:-1])])
        distinct, back = np.unique(np.concatenate([k for _, k in held]), return_inverse=True)
        for m, model in enumerate(self.models):
            bits = -model.log(distinct, self.order).astype(np.float64)
            np.add.at(out[0, :, m], at, np.add.reduceat(bits[back], starts))
            np.add.at(out[1, :, m], at, np.add.reduceat((bits * bits)[back], starts))

    def entropies(self, texts: list[np.ndarray]) -> np.ndarray:
        """Bits a character of each text in each language."""
        return self.sums(texts)[0] / np.array([len(x) for x in texts])[:, None]

    def excess(self, bits: np.ndarray, lang: np.ndarray, chars: np.ndarray) -> np.ndarray:
        """How many standard deviations the bits a character of texts lie above their language's mean; short texts vary more."""
        between, within = self.spread
        return (bits - self.mean[lang]) / np.sqrt(between + within / chars)

    def calibrate(self, texts: dict[str, list[np.ndarray]], false_rejections: float = FALSE_REJECTIONS) -> None:
        """Sets the limit so that of documents like ``texts``, which must not be those of the fit, that share lies above it.

        It is the quantile over the documents of all languages; where they are too few to tell, MARGIN above the highest. A language
        without documents here takes the highest mean of the others; without any document nothing is rejected.
        """
        lang, bits, chars, inner = [], [], [], []
        for i, name in enumerate(self.langs):
            own = [x for x in texts.get(name, ()) if len(x)]
            if own:
                n = np.array([len(x) for x in own])
                total, squares = (x[:, i] for x in self.sums(own))
                self.mean[i] = np.median(total / n)
                lang += [i] * len(own)
                bits.append(total / n), chars.append(n), inner.append(squares / n - (total / n) ** 2)
        if not lang:
            return
        lang, bits, chars = np.array(lang), np.concatenate(bits), np.concatenate(chars)
        self.mean[np.setdiff1d(np.arange(len(self.langs)), lang)] = self.mean[lang].max()
        within = float(np.median(np.concatenate(inner)))
        off = (bits - self.mean[lang]) ** 2 - within / chars
        self.spread = (max(1e-4, float(np.mean(off))), within)
        above = np.sort(self.excess(bits, lang, chars))
        rank = math.ceil((len(above) + 1) * (1 - false_rejections))
        self.limit = float(above[rank - 1]) if rank <= len(above) else float(above[-1]) + MARGIN

    def judge(self, texts: list[str | None]) -> list[tuple[str, float, float | None, bool]]:
        """(language, score, bits a character, accepted) of each text."""
        points = [folded(t or "") for t in texts]
        out: list[tuple[str, float, float | None, bool]] = [(UND, 0.0, None, False)] * len(texts)
        at = [i for i, x in enumerate(points) if len(x)]
        if at and self.langs:
            bits = self.entropies([points[i] for i in at])
            best = bits.argmin(axis=1)
            least = bits[np.arange(len(at)), best]
            score = 1 / np.exp2(least[:, None] - bits).sum(axis=1)
            fits = self.excess(least, best, np.array([len(points[i]) for i in at])) <= self.limit
            for i, b, s, e, f in zip(at, best.tolist(), score.tolist(), least.tolist(), fits.tolist(), strict=True):
                out[i] = (self.langs[b], s, e, f)
        return out


def bucket(doc_id="doc_id"):
    """crc32 of the doc_id as text, mod 3; null for a null doc_id."""
    return F.crc32(F.encode(F.col(doc_id).cast("string"), "UTF-8")) % 3


def sampled(docs: DataFrame, docs_a_lang: int = DOCS_A_LANG, chars_a_lang: int = CHARS_A_LANG, all_chars: int = ALL_CHARS, most_langs: int = MOST_LANGS) -> list:
    """(lang, text, draw) of the sample: labelled documents that are not held out, by a hash of doc_id and text, so reruns agree and a text that is
    repeated with its doc_id is drawn once. Characters are bounded before anything comes to the driver."""
    labelled = docs.where((bucket() != 1) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang", "text")
    langs = labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(most_langs).collect()
    if not langs:
        return []
    chars = min(chars_a_lang, all_chars // len(langs))
    share = docs.sparkSession.createDataFrame([(r.lang, min(1.0, docs_a_lang / r.n)) for r in langs], "lang string, share double")
    draw = F.pmod(F.xxhash64("doc_id", "text", F.lit("fit")), F.lit(1 << 53)) / float(1 << 53)
    drawn = labelled.join(F.broadcast(share), "lang").withColumn("draw", draw)  # at most ``most_langs`` rows
    drawn = drawn.where((F.col("draw") < F.col("share")) & (F.char_length("text") <= chars // 2))
    drawn = drawn.groupBy("lang", "draw").agg(F.min("text").alias("text"))
    before = F.sum(F.char_length("text").cast("long")).over(Window.partitionBy("lang").orderBy("draw").rowsBetween(Window.unboundedPreceding, -1))
    return drawn.withColumn("before", F.coalesce(before, F.lit(0))).where(F.col("before") < chars).select("lang", "text", "draw").collect()


def fit(docs: DataFrame, docs_a_lang: int = DOCS_A_LANG, chars_a_lang: int = CHARS_A_LANG, order: int = ORDER, false_rejections: float = FALSE_REJECTIONS) -> Model | None:
    """Models from ``sampled``; None if that has no letter. A fifth of a language's sample calibrates, or two fifths of one of 500 documents or more.

    Null and empty texts and labels are left out of it; repeated rows count once.
    """
    by: dict[str, list] = {}
    for r in sorted(sampled(docs, docs_a_lang, chars_a_lang), key=lambda r: (r.draw, r.text)):
        if len(x := folded(r.text)):
            by.setdefault(r.lang, []).append(x)
    if not by:
        return None
    held = {lang: [x for i, x in enumerate(xs) if i % 5 == 4 or i % 5 == 3 and len(xs) >= 500] for lang, xs in by.items()}
    fits = {lang: [x for i, x in enumerate(xs) if not (i % 5 == 4 or i % 5 == 3 and len(xs) >= 500)] for lang, xs in by.items()}
    model = Model(fits, order)
    model.calibrate(held, false_rejections)
    return model


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """``docs`` with lang_pred, score, bits_a_char and accepted, from the whole texts alone.

    A text that is null or has no letter is ``und`` with score 0 and isn't accepted; so is all without a model. Equal texts are
    judged alike; ties go to the language first by name; an empty table gives an empty result. Columns named as an output are replaced.
    """
    docs = docs.drop("lang_pred", "score", "bits_a_char", "accepted")
    at = docs.columns.index("text")
    sent = docs.sparkSession.sparkContext.broadcast(model)
    names = [*docs.columns, "lang_pred", "score", "bits_a_char", "accepted"]
    kinds = [pa.string(), pa.float64(), pa.float64(), pa.bool_()]

    def run(batches):
        model = sent.value
        for whole in batches:
            for i in range(0, whole.num_rows, STEP):
                b = whole.slice(i, STEP)
                texts = b.column(at).to_pylist()
                said = model.judge(texts) if model else [(UND, 0.0, None, False)] * len(texts)
                yield pa.RecordBatch.from_arrays([*b.columns, *[pa.array(c, k) for c, k in zip(zip(*said, strict=True), kinds, strict=True)]], names)

    made = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("bits_a_char", T.DoubleType()), T.StructField("accepted", T.BooleanType())]
    return docs.mapInArrow(freeing(run), T.StructType([*docs.schema.fields, *made]))


def op4(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.select("doc_id", "text", "lang"))
    held = F.coalesce(bucket() == 1, F.lit(False)).alias("held_out")
    return identify(docs.select("doc_id", "text", held), model).drop("text")
