"""The pipeline against a plain version, and the entry's names."""

import collections

from pyspark.sql import functions as F

import corpus_pipeline as P
from octmat.llm import bpe, langid, mixing
from tests.llm.test_ops import classes, plain_jaccard, plain_lines


def test_pipeline(spark, sf):
    from octmat import _tokenizer_assets
    import tiktoken

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    model = langid.fit(docs)
    ok = [i for i in sorted(rows) if model.judge([rows[i].text])[0][3]]
    texts = dict(zip(ok, plain_lines([rows[i].text for i in ok], 10), strict=True))
    links = plain_jaccard(list(texts.items()))
    root = classes(list(texts), links)
    kept = [i for i in texts if root[i] == i]
    mixed = mixing.mix(spark.createDataFrame([(i, texts[i], rows[i].source) for i in kept], "doc_id long, text string, source string"))
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    plain = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = collections.Counter()
    for r in mixed.collect():
        if r.copies:
            want[r.doc_id, tuple(plain.encode_ordinary(texts[r.doc_id]))] += r.copies
    got = P.run(spark, sf)
    assert want == collections.Counter((r.doc_id, tuple(r.ids)) for r in got.collect())
    assert got.where("not round_trip").count() == 0


def test_stages_keep_columns(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").withColumn("size", F.lit(1))
    for _, stage in P.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == list(P.COLUMNS)
    assert P.STAGES[-1][1](spark, docs.limit(0), sf).count() == 0


def test_names():
    import __spark_entry__ as e

    names = e.queries()
    assert all(sum(q.startswith(f"op{n}_") for q in names) == 1 for n in range(1, 11)) and "pipeline" in names


def test_many_copies_leave_one(spark, sf):
    """Twenty copies of a text leave one whole text and no blank rows; a line that others share still goes."""
    shared, text = "a line for all", "\n".join(" ".join(f"l{i}w{j}" for j in range(8)) for i in range(6))
    rows = [(i, text) for i in range(100, 120)] + [(i, f"{shared}\n" + " ".join(f"d{i}x{j}" for j in range(9))) for i in range(12)] + [(200, " \n"), (201, " \n"), (201, " \n"), (202, None), (203, None)]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    got = {r.doc_id: r.text for r in P.jaccard_join(spark, P.line_dedup(spark, docs, sf), sf).collect()}
    want = {i: t.split("\n")[1] for i, t in rows if i < 12}
    assert got == want | {100: text, 200: " \n", 202: None, 203: None}


def test_stages_on_odd_rows(spark, sf):
    """Null in any column, empty and very long texts, repeated rows, extra columns and empty tables."""
    base = [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]
    text = base[0][1]
    rows = base + [(900, None, None, None, None), (None, text, None, None, None), (901, "", "en", "", 0), (902, " \n\t", "en", "a", 3), (903, "12 !!", None, "b", 5), (904, "word " * 50_000 + text, "en", "a", None), base[0], base[0]]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumn("size", F.lit("x")).withColumn("row", F.lit(1))
    for _, stage in P.STAGES:
        assert stage(spark, docs.limit(0), sf).count() == 0
    left = {name: stage(spark, docs, sf).collect() for name, stage in P.STAGES}
    ids = {name: collections.Counter(r.doc_id for r in x) for name, x in left.items()}
    assert not {900, 901, 902, 903} & set(ids["language_id"]) and ids["language_id"][base[0][0]] == 3 and ids["language_id"][904] == 1
    assert ids["line_dedup"] == collections.Counter(r[0] for r in rows)
    assert next(r for r in left["line_dedup"] if r.doc_id == 900).text is None
    assert ids["jaccard_join"][base[0][0]] == 1 and ids["jaccard_join"][None] == 0 and ids["jaccard_join"][900] == 1
    assert all(n <= 2 * sum(r[0] == i for r in rows) for i, n in ids["mix_sources"].items())
    assert ids["byte_bpe"] == ids["line_dedup"] and all(r.round_trip for r in left["byte_bpe"])


def test_run_leaves_one_table(spark, sf):
    """Of the tables that a run writes only that which its result reads stays."""
    from octmat.sources import shared

    before = shared.count_written(spark)
    got = P.run(spark, sf)
    assert shared.count_written(spark) == before + 1 and got.count() > 0
