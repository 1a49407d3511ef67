"""Training-data pipeline: language ID, line dedup, n-gram Jaccard join, source mixing, byte-level BPE.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and reread for the next.
All but the last return the columns of ``documents``; further columns of the input are left out. Every stage takes null in any column, empty and very
long texts, repeated rows and an empty table, which gives an empty result. Stages set how many rows the session's Python workers get at once.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from octmat.llm import bpe, langid, lines, memory, mixing, near
from octmat.sources.shared import count_written, settled, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _columns(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text no language model accepts go; ``lang`` stays as it was given.

    A null, empty or letterless text goes. Equal texts are judged alike, so repeated rows stay or go together. Without any label all go: there is no model.
    """
    memory.at_once(spark, memory.TEXTS_AT_ONCE)
    model = langid.fit(docs.select("doc_id", "text", "lang"))
    return _columns(langid.identify(_columns(docs), model).where("accepted"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that ten or more documents share go from all; n_chars follows the text.

    A text of nothing else, as one with ten or more copies is, stays whole: which copy is kept is for the next stage to say.
    Every row counts as a document, repeated rows too. A null text stays null, with null n_chars, and blank lines stay.
    """
    memory.at_once(spark, memory.TEXTS_AT_ONCE)
    left = lines.drop_repeated_lines(_columns(docs).withColumn("whole", F.col("text")))
    blank = lambda c: F.btrim(c, F.lit(lines.BLANK.decode())) == ""
    left = left.withColumn("text", F.when(blank(F.col("text")) & ~blank(F.col("whole")), F.col("whole")).otherwise(F.col("text")))
    return _columns(left.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text").cast("long"))))


def jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays, that of the smallest doc_id; a null doc_id only where a class has no other.

    Of rows repeated with doc_id and text one stays. All null texts stay; of equal texts without words one does.
    """
    memory.at_once(spark, memory.ROWS_AT_ONCE)  # mostly hashes and signatures
    return _columns(near.dedup(_columns(docs)))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: not at all, once or twice.

    A null source is one more source. Null and empty texts have size 0 and are taken by their source's share as any other. Documents of one source, size and
    doc_id are ordered by a hash of their texts.
    """
    return _columns(mixing.emit(mixing.mix(_columns(docs))))


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, ids, n_tokens and the round trip's verdict for each row; a null text has no ids, and its round trip is that of the empty text."""
    from octmat import _tokenizer_assets

    memory.at_once(spark, memory.TEXTS_AT_ONCE)
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    coded = bpe.encode(_columns(docs), ranks, _tokenizer_assets.PATTERN)
    same = F.col("decoded") == F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    return coded.select("doc_id", "source", F.size("ids").cast("long").alias("n_tokens"), "ids", same.alias("round_trip"))


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("jaccard_join", jaccard_join),
    ("mix_sources", mix_sources),
    ("byte_bpe", byte_bpe),
]

#: Language models and near duplicates by signatures can't be put in SQL; the tests hold run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows for all of ``documents``. Of what the others write, only the last one's result is left."""
    docs, since = table(spark, sf_dir, "documents"), count_written(spark)
    for name, stage in STAGES[:-1]:
        docs = settled(stage(spark, docs, sf_dir), name, since)
    return STAGES[-1][1](spark, docs, sf_dir)
