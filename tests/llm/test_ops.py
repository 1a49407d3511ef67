"""Each operator against a plain version on small tables, and on awkward ones."""

import collections
import hashlib
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from octmat.llm import bloom, bpe, graph, langid, lines, media, mixing, near, sharding, urls, vectors, warc

DOC = "doc_id long, text string, lang string, source string, n_chars long"
CLASH = "size long, target double, n_lines long, ids long, lang_pred string, shard int, `group` int, row int, kept boolean, `key` string"
LONG = "word " * 60_000 + "x" * 50_000
ROWS = [
    (1, "One line\nTwo words here\n\nshared", "en", "a", 5),
    (1, "One line\nTwo words here\n\nshared", "en", "a", 5),
    (2, None, None, None, None),
    (3, "", "en", "", 0),
    (4, "   \n\t\n", "de", "b", 3),
    (5, LONG, "en", "a", None),
    (6, "shared\nSHARED \n shared", "fr", None, 1),
    (7, "日本語 テキスト 😀 \u00a0 é", None, "ü", 9),
    (None, "no id", "en", "a", 1),
    (8, "12345 !!!", "es", "b", 2),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows, and columns named as outputs are."""
    df = spark.createDataFrame(ROWS, DOC)
    return df.withColumns({c.split()[0].strip("`"): F.lit(None).cast(c.split()[1]) for c in CLASH.split(", ")}).cache()


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").cache()


def size(text):
    return len([w for w in __import__("re").split(r"[\x20\x09-\x0D]+", text or "") if w])


# --- 1: WARC


def record(i, kind, url, t, status=200, **headers):
    return (i, kind, url, t, status, f"d{i}", {k.replace("_", "-"): v for k, v in headers.items()} or None)


def test_warc(spark):
    import datetime as dt

    t0 = dt.datetime(2024, 1, 1)
    at = lambda m: t0 + dt.timedelta(minutes=m)
    rows = [
        record(1, "response", "http://www.Site.org/a/", at(0), etag='"x"', content_type="text/html", cache_control="old", content_length="9"),
        record(2, "response", "https://site.org/a", at(10), etag='"y"', last_modified="L", content_type="text/plain"),
        record(3, "response", "https://site.org/a", at(11), status=404),
        record(4, "revisit", "http://site.org:80/a?utm_source=q#f", at(5), 304, etag='W/"x"', cache_control="new", content_length="0"),
        record(5, "revisit", "http://site.org/a", at(12), 304, etag='"x"'),
        record(6, "revisit", "http://site.org/a", at(12), 304, last_modified="L"),
        record(7, "revisit", "http://site.org/a", at(12), 304),
        record(8, "revisit", "http://site.org/a", at(0), 304, etag='"x"'),
        record(9, "revisit", "http://other.org/", at(12), 304, etag='"x"'),
        record(10, "revisit", None, at(12), 304, etag='"x"'),
        record(11, "revisit", "http://site.org/a", None, 304, etag='"x"'),
    ]
    df = spark.createDataFrame(rows, "record_id long, kind string, url string, date timestamp, status int, payload_digest string, headers map<string,string>")
    for per in (1_000_000, 1):  # one block, and a block for each row
        got = {r.record_id: r for r in warc.resolve(df, per).collect()}
        assert {i: (r.response_id, r.outcome) for i, r in got.items()} == {4: (1, "resolved"), 5: (2, "mismatch"), 6: (2, "resolved"), 7: (2, "no_validator"), 8: (1, "resolved"), 9: (None, "no_response"), 10: (None, "no_response"), 11: (None, "no_response")}
        assert got[4].headers == {"etag": 'W/"x"', "content-type": "text/html", "cache-control": "new", "content-length": "9"}
        assert got[4].response_digest == "d1" and got[5].response_digest is None
    assert warc.resolve(df.limit(0)).count() == 0
    assert warc.resolve(df.union(df)).count() == 16


def test_warc_canonical(spark):
    urls_ = ["HTTP://WWW.A.org:443/x//?b=2&a=1&utm_x=3#f", "a.org/x", "http:///x", None, "http://a.org"]
    got = [r[0] for r in spark.createDataFrame([(u,) for u in urls_], "u string").select(warc.canonical(F.col("u"))).collect()]
    assert got == ["a.org/x?a=1&b=2", None, None, None, "a.org/"]


def test_warc_profiles(spark):
    """A revisit that isn't a not-modified answer is labelled and stands for no response."""
    rows = [record(1, "response", "http://a.org/", None, etag='"x"'), record(2, "revisit", "http://a.org/", None, 200, etag='"x"'), record(3, "revisit", "http://a.org/", None, None, etag='"x"'), record(4, "revisit", "http://a.org/", None, 304, etag='"x"')]
    kinds = "record_id long, kind string, url string, date timestamp, status int, payload_digest string, headers map<string,string>"
    df = spark.createDataFrame(rows, kinds).withColumn("date", F.timestamp_seconds(F.col("record_id") * 60))
    got = {r.record_id: (r.outcome, r.response_id) for r in warc.resolve(df).collect()}
    assert got == {2: ("other_profile", None), 3: ("resolved", 1), 4: ("resolved", 1)}
    base = "http://netpreserve.org/warc/1.1/revisit/"
    named = df.withColumn("profile", F.when(F.col("record_id") == 2, base + "server-not-modified").when(F.col("record_id") == 4, base + "identical-payload-digest"))
    assert {r.record_id: r.outcome for r in warc.resolve(named).collect()} == {2: "resolved", 3: "resolved", 4: "other_profile"}


def test_warc_files(spark, tmp_path):
    """What the reader gives, resolve takes."""
    data = warc.record_bytes("r1", "response", "http://a.org/", "2024-01-01T00:00:00Z", "sha", 200, {"ETag": '"x"'}, b"body\r\n\r\nmore") + warc.record_bytes("r2", "revisit", "http://a.org/", "2024-01-02T00:00:00Z", None, 304, {"ETag": '"x"', "Expires": "later"})
    (tmp_path / "x.warc.gz").write_bytes(data)
    got = warc.read(spark, str(tmp_path))
    rows = sorted(got.collect(), key=lambda r: r.record_id)
    assert [(r.record_id, r.kind, r.status, bytes(r.payload), r.damaged) for r in rows] == [("r1", "response", 200, b"body\r\n\r\nmore", 0), ("r2", "revisit", 304, b"", 0)]
    assert rows[0].headers == {"etag": '"x"'} and rows[0].file.endswith("x.warc.gz")
    one = warc.resolve(got).collect()
    assert [(r.record_id, r.response_id, r.response_digest, r.outcome, r.headers) for r in one] == [("r2", "r1", "sha", "resolved", {"etag": '"x"', "expires": "later"})]


def test_warc_goes_on_after_damage(spark, tmp_path, monkeypatch):
    import gzip

    parts = [warc.record_bytes(f"r{i}", "response", "http://a.org/", "2024-01-01T00:00:00Z", None, 200, {}, f"body {i} ".encode() * 400) for i in range(6)]
    ids = lambda data: [(r[0], r[9]) for r in warc.parse(data)]
    assert ids(b"".join(parts)) == [(f"r{i}", 0) for i in range(6)]
    broken = bytearray(parts[2])
    broken[len(broken) // 2] ^= 0xFF
    broken[-8] ^= 0xFF
    got = ids(b"".join(parts[:2]) + bytes(broken) + b"".join(parts[3:]))
    assert [x for x, _ in got if x] == ["r0", "r1", "r3", "r4", "r5"] and sum(n for _, n in got) >= 1
    cut = ids(b"".join(parts[:3]) + parts[3][:-40])
    assert [x for x, _ in cut] == ["r0", "r1", "r2", None] and cut[-1][1] >= 1
    plain = [gzip.decompress(x) for x in parts]
    assert ids(b"".join(plain)) == [(f"r{i}", 0) for i in range(6)]
    assert ids(plain[0] + b"rubbish\nmore of it\n" + plain[1].replace(b"Content-Length: ", b"Content-Length: x") + plain[2])[-1][0] == "r2"
    assert ids(b"") == [] and ids(b"\n\n") == []
    monkeypatch.setattr(warc, "PIECE", 7)
    assert ids(b"".join(parts)) == [(f"r{i}", 0) for i in range(6)]
    monkeypatch.setattr(warc, "BATCH_BYTES", 10)
    (tmp_path / "x.warc.gz").write_bytes(b"".join(parts))
    (tmp_path / "empty.warc").write_bytes(b"")
    assert {r.record_id for r in warc.read(spark, str(tmp_path)).collect()} == {f"r{i}" for i in range(6)}


# --- 2: mixing


@pytest.mark.parametrize("per", [1_000_000, 3])
def test_mix(spark, docs, per):
    got = mixing.mix(docs.select("doc_id", "text", "source"), rows_a_bucket=per).collect()
    by = collections.defaultdict(list)
    for r in got:
        by[r.source].append(r)
    sizes = {s: sum(r.size for r in rs) for s, rs in by.items()}
    # the same targets by cutting and dealing again
    names = sorted(sizes)
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    target, open_, left = {}, set(names), 1.5 * sum(sizes.values())
    while open_:
        level = left / sum(weight[s] for s in open_)
        over = {s for s in open_ if weight[s] * level > 2 * sizes[s]}
        if not over:
            target |= {s: weight[s] * level for s in open_}
            break
        for s in over:
            target[s] = 2 * sizes[s]
            left -= target[s]
        open_ -= over
    for s, rs in by.items():
        assert math.isclose(rs[0].target, target[s]) and rs[0].source_size == sizes[s]
        assert abs(sum(r.taken for r in rs) - target[s]) <= max(r.size for r in rs)
        e, u, p = math.floor(rs[0].target / sizes[s] * mixing.UNIT), mixing.offset_units(20), 0
        for r in sorted(rs, key=lambda r: (-r.size, r.doc_id)):
            assert r.copies == (p + e + u) // mixing.UNIT - (p + u) // mixing.UNIT <= 2
            p += e
    assert sum(r.taken for r in mixing.mix(docs.select("doc_id", "text", "source")).collect()) == sum(r.taken for r in got)


def test_mix_of_wide_ids_and_own_names(spark, monkeypatch):
    """Ids of any spread, ids on many rows and null ids are dealt into ranges with the same result as in one task; any other column stays."""
    rng = random.Random(11)
    ids = [-9 * 10**18, 9 * 10**18, None, None, None] + [7] * 12 + [rng.randrange(-(2**62), 2**62) for _ in range(60)]
    rows = [(i, f"{'w ' * rng.choice([1, 2, 2, 2])}t{n}", rng.choice("ab"), n, n) for n, i in enumerate(ids)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, __each long, `range` long")
    got = {per: sorted((r.doc_id or 0, r.text, r.copies, r["__each"], r["range"]) for r in mixing.mix(df, rows_a_bucket=per).collect()) for per in (1_000_000, 4)}
    assert len(got[4]) == len(rows) and all(a == b == int(t.split("t")[-1]) for _, t, _, a, b in got[4])
    order = lambda r: (-size(r[1]), r[0] is not None, r[0] or 0)
    taken = {per: {t: c for _, t, c, *_ in x} for per, x in got.items()}
    for source in "ab":
        for group in (r for r in {(order(r)) for r in rows if r[2] == source}):
            alike = [r[1] for r in rows if r[2] == source and order(r) == group]
            assert sum(taken[4][t] for t in alike) == sum(taken[1_000_000][t] for t in alike)
    small = sorted(tuple(r) for r in mixing.measures(df).collect() if r.doc_id is not None)
    monkeypatch.setattr(mixing, "MOST_BROADCAST", 0)
    assert sorted(tuple(r) for r in mixing.measures(df).collect() if r.doc_id is not None) == small


def test_mix_of_many_sources(spark, docs, monkeypatch):
    wanted = sorted(tuple(r) for r in mixing.measures(docs).collect())
    monkeypatch.setattr(mixing, "MOST_BROADCAST", 3)
    assert sorted(tuple(r) for r in mixing.measures(docs).collect()) == wanted


def test_mix_odd(odd, none):
    got = mixing.mix(odd)
    rows = got.collect()
    assert len(rows) == len(ROWS) and sorted(r.size for r in rows) == sorted(size(r[1]) for r in ROWS)
    assert all(0 <= r.copies <= 2 and r.taken == r.copies * r.size for r in rows)
    assert "lang" in got.columns and got.columns.count("size") == 1
    assert mixing.emit(got).count() == sum(r.copies for r in rows)
    assert mixing.mix(none).count() == 0


# --- 3: vectors


def plain_join(rows, cosine=0.9):
    good = {}
    for i, v in rows:
        if v is not None and all(x is not None and math.isfinite(x) for x in v) and any(v):
            good.setdefault(len(v), []).append((i, np.array(v, float)))
    links = collections.defaultdict(set)
    for vs in good.values():
        for a, x in vs:
            for b, y in vs:
                if a != b and x @ y >= cosine * np.linalg.norm(x) * np.linalg.norm(y):
                    links[a].add(b)
    return links


def classes(ids, links):
    root = {i: i for i in ids}
    for i in sorted(ids):
        todo = [i]
        while todo:
            for b in links[todo.pop()]:
                if root[b] > i:
                    root[b] = i
                    todo.append(b)
    return root


@pytest.mark.parametrize("group,tile", [(vectors.GROUP, vectors.TILE), (16, 7)])
def test_vectors(spark, group, tile):
    rng = np.random.default_rng(1)
    centre = rng.normal(size=(12, 8))
    rows = [(int(i), (centre[i % 12] + rng.normal(size=8) * rng.choice([0.05, 0.3])).tolist()) for i in range(300)]
    rows += [(900 + i, rows[5][1]) for i in range(40)]
    rows += [(500, None), (501, [0.0] * 8), (502, [float("nan")] * 8), (503, [1.0, None] * 4), (504, []), (505, [1.0, 2.0]), (506, [2.0, 4.0]), (507, [float("inf")] * 8), (508, [1e-200] * 8), (509, [1e-200] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("key", F.lit(1))
    got = {r.vec_id: r for r in vectors.near_join(df, group=group, tile=tile).collect()}
    links = plain_join([r for r in rows if r[0] not in (508, 509)])
    links[508], links[509] = links[508] | {509}, links[509] | {508}
    big = [i for i, v in rows if i not in (508, 509) and v is not None and len(v) == 8 and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    for i in (508, 509):
        u = np.ones(8) / math.sqrt(8)
        for b in big:
            y = np.array(dict(rows)[b])
            if u @ y >= 0.9 * np.linalg.norm(y):
                links[i].add(b), links[b].add(i)
    root = classes([i for i, _ in rows], links)
    assert {i: (r.n_links, r.component_id, r.kept) for i, r in got.items()} == {i: (len(links[i]), root[i], root[i] == i) for i, _ in rows}
    assert vectors.near_join(df.limit(0)).count() == 0
    twice = vectors.near_join(spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (None, [1.0, 0.0])], "vec_id long, embedding array<double>"))
    assert twice.count() == 3


def test_vectors_of_shared_and_null_ids(spark):
    """An id on two vectors links by each of them; a null id links, and names a component only where nothing else does."""
    rows = [(1, [1.0, 0.0]), (1, [0.0, 1.0]), (2, [1.0, 0.1]), (3, [0.1, 1.0]), (None, [1.0, 0.05]), (None, [-1.0, 0.0]), (None, [-1.0, 0.01])]
    got = collections.Counter(tuple(r) for r in vectors.near_join(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect())
    assert got == {(1, 2, 1, True): 1, (1, 1, 1, True): 1, (2, 2, 1, False): 1, (3, 1, 1, False): 1, (None, 2, 1, True): 1, (None, 1, None, True): 2}


def test_pivots_spare_comparisons(spark):
    """At default parameters 500 vectors have tens of pivots, and vectors that lie in clusters are mostly not compared."""
    rng = np.random.default_rng(4)
    centre = rng.normal(size=(25, 16))
    rows = [(i, (centre[i % 25] * 4 + rng.normal(size=16)).tolist()) for i in range(500)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    pivots = vectors.choose_pivots(vectors.distinct_vectors(df)[1])
    assert 20 <= len(pivots[16]) <= 80
    cost = vectors.join_cost(df).first()
    assert cost.all_pairs == 250_000 and 500 <= cost.compared < 125_000
    links = plain_join(rows)
    assert {r.vec_id: r.n_links for r in vectors.near_join(df).collect()} == {i: len(links[i]) for i, _ in rows}


def test_range_bound():
    rng = np.random.default_rng(2)
    v = rng.normal(size=(400, 3))
    v /= np.linalg.norm(v, axis=1)[:, None]
    pivots = v[:20]
    home, angle = vectors.nearest(v, pivots)
    rings = np.array([[angle[home == c].min(), angle[home == c].max()] for c in range(20)])
    goes = vectors.reach(v, home, angle, pivots, rings, np.arange(20), math.acos(0.9))
    near_ = v @ v.T >= 0.9
    for a in range(400):
        assert goes[near_[a], home[a]].all()  # each partner reaches the cell
    assert goes.mean() < 0.5
    part = vectors.grouped(pivots, np.bincount(home, minlength=20), 50)
    assert set(part) == set(range(8)) and np.bincount(part[home]).max() < 150


# --- graph


def test_components(spark):
    rng = random.Random(3)
    edges = [(i, i + 1) for i in range(60)] + [(rng.randrange(100, 300), rng.randrange(100, 300)) for _ in range(120)] + [(500, x) for x in range(501, 540)] + [(7, 7)]
    got = {r.id: r.root for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    links = collections.defaultdict(set)
    for a, b in edges:
        if a != b:
            links[a].add(b), links[b].add(a)
    assert got == classes(list(links), links)
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


# --- 4: language ID


def test_language(docs, spark, sf):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.fit(df)
    got = langid.identify(df, model).withColumn("held", langid.bucket() == 1).collect()
    held = [r for r in got if r.held]
    assert sum(r.lang == r.lang_pred for r in held) / len(held) > 0.97
    assert sum(not r.accepted for r in got) <= 2 and all(0 <= r.score <= 1 for r in got)
    noise = "".join(chr(random.Random(4).randrange(0x4E00, 0x9000) + i % 50) for i in range(500))
    verdict = model.judge([noise, "", None, "1234 !", "a"])
    assert not verdict[0][3] and [v[0] for v in verdict[1:4]] == [langid.UND] * 3 and verdict[4][0] in model.langs


def test_rejection_rate(spark):
    """Of ordinary documents about the stated share is rejected, and of planted junk nearly all."""
    rows = [(r.lang, langid.folded(r.text)) for r in spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("text is not null and lang is not null and doc_id < 6000").select("lang", "text").collect()]
    part = [{lang: [x for i, (k, x) in enumerate(rows) if k == lang and len(x) and i % 3 == j] for lang in {k for k, _ in rows}} for j in range(3)]
    model = langid.Model(part[0])
    rng = random.Random(12)
    junk = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(n)) for n in (60, 200, 1000) for _ in range(40)]
    junk += ["".join(chr(rng.randrange(0x3B1, 0x3C9)) for _ in range(80)) for _ in range(40)] + ["".join(rng.choice("aeiou") for _ in range(100)) for _ in range(40)]
    others = [x for xs in part[2].values() for x in xs]
    for rate in (0.01, 0.05):
        model.calibrate(part[1], rate)
        share = np.mean([not v[3] for v in model.judge(["".join(map(chr, x)) for x in others])])
        assert rate / 4 < share < rate * 2.5, (rate, share)
        assert np.mean([not v[3] for v in model.judge(junk)]) > 0.97


def plain_kneser_ney(texts, order, base):
    """Chance of a character after a context, from dictionaries."""
    count = [collections.Counter() for _ in range(order + 1)]
    for t in texts:
        t = " " * (order - 1) + t
        count[order].update(t[i : i + order] for i in range(len(t) - order + 1))
    for n in range(order - 1, 0, -1):
        count[n].update(g[1:] for g in count[n + 1])

    def chance(g):
        n = len(g)
        if not n:
            return base
        below = chance(g[1:])
        same = {k: c for k, c in count[n].items() if k[:-1] == g[:-1]}
        if not same:
            return below
        ones, twos = (sum(c == x for c in count[n].values()) for x in (1, 2))
        d = min(0.95, max(0.1, ones / (ones + 2 * twos))) if ones + twos else 0.5
        total = sum(same.values())
        return max(0, same.get(g, 0) - d) / total + d * len(same) / total * below

    return chance


def test_kneser_ney_equals_dictionaries():
    texts = {"x": ["the cat sat on the mat and that was that"], "y": ["le chat est la et la il dort", "la lune dort"], "z": ["".join(chr(0x4E00 + i * 7 % 500) for i in range(900))]}
    model = langid.Model({k: [langid.folded(t) for t in v] for k, v in texts.items()}, 3)
    assert len(model.alphabet) > 255  # every character has a number of its own
    letters = {chr(c): i + 1 for i, c in enumerate(model.alphabet)}
    for m, lang in enumerate(model.langs):
        chance = plain_kneser_ney(["".join(map(chr, langid.folded(t))) for t in texts[lang]], 3, 1 / (len(letters) + 1))
        for g in ("the", "hat", "la ", "  l", "qqq", "chq", " da", "\u4e00\u4e07\u4e0e", "\u4e0e\u4e00\u4e07"):
            key = np.array([sum(letters.get(c, 0) << 16 * (2 - i) for i, c in enumerate(g))], np.uint64)
            assert math.isclose(2 ** float(model.models[m].log(key, 3)[0]), chance("".join(c if c in letters else "\0" for c in g)), rel_tol=1e-4), (lang, g)
    for context in ("", "t", "th", "zz"):
        keys = np.array([sum(letters.get(c, 0) << 16 * (len(context) - i) for i, c in enumerate(context)) + last for last in range(len(letters) + 1)], np.uint64)
        assert np.isclose(np.exp2(model.models[0].log(keys, len(context) + 1)).sum(), 1, atol=1e-3)
    assert [v[0] for v in model.judge(["the cat", "le chat est", texts["z"][0][5:50]])] == ["x", "y", "z"]


def test_long_texts_go_in_pieces(monkeypatch):
    model = langid.Model({"x": [langid.folded("the cat sat on the mat")], "y": [langid.folded("le chat est la")]})
    texts = ["the mat " * n for n in (1, 50, 3)]
    whole = model.judge(texts)
    monkeypatch.setattr(langid, "CHARS_AT_ONCE", 7)
    assert [(a[0], round(a[2], 9)) for a in whole] == [(b[0], round(b[2], 9)) for b in model.judge(texts)]


def test_sample_is_bounded(spark):
    """Repeated rows are drawn once, long texts not at all, and a language's characters end at their bound."""
    rows = [(5, "en", "same words here")] * 500 + [(i, "en", f"text {i} " * 5) for i in range(10, 300)] + [(900, "en", "x" * 700)] + [(i, f"l{i}", "a b") for i in range(2000, 2040)]
    df = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    got = langid.sampled(df, docs_a_lang=10_000, chars_a_lang=1000)
    en = [r.text for r in got if r.lang == "en"]
    assert len(en) == len(set(en)) and 900 < sum(map(len, en)) < 1100 and max(map(len, en)) < 500
    assert len({r.lang for r in got}) > 20
    assert len({r.lang for r in langid.sampled(df, most_langs=3)}) <= 3


def test_language_odd(odd, none):
    model = langid.fit(odd)
    got = langid.identify(odd, model)
    assert got.count() == len(ROWS) and got.columns.count("lang_pred") == 1
    assert {r.doc_id for r in got.where("lang_pred = 'und'").collect()} == {2, 3, 4, 8}
    assert langid.fit(none) is None and langid.identify(none, None).count() == 0
    assert langid.identify(odd, None).where("lang_pred <> 'und'").count() == 0


# --- 5: BPE


@pytest.fixture(scope="module")
def ranks():
    from octmat import _tokenizer_assets as P

    return bpe.read_ranks(P.path("byte_bpe_50k.tiktoken"))


def test_bpe_equals_library(ranks):
    from octmat import _tokenizer_assets as P
    import tiktoken

    plain = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(5)
    texts = [r[1] or "" for r in ROWS] + ["".join(rng.choice(a) for _ in range(n)) for a in ("ab", "abcdefghij", "é日 a\n'", "\x00\x7f 9") for n in (1, 31, 32, 33, 200, 3000)]
    codec = bpe.Codec(ranks, P.PATTERN)
    for t in texts:
        ids = codec.encode(t)
        assert ids.tolist() == plain.encode_ordinary(t) and codec.decode(ids) == t.encode()
    for n in (2, 3, 7, 33, 64, 700):
        piece = "".join(rng.choice("abcdefgh") for _ in range(n)).encode()
        assert bpe.merge(ranks, piece) == plain_merge(ranks, piece)


def plain_merge(ranks, piece):
    """The least pair, leftmost, by a look at all pairs."""
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while pairs := [(ranks[a + b], i) for i, (a, b) in enumerate(zip(parts, parts[1:])) if a + b in ranks]:
        i = min(pairs)[1]
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
    return parts


def test_pair_tree():
    rng = random.Random(6)
    for n in (1, 2, 3, 5, 8, 300):
        leaves = [rng.randrange(50) * n + i for i in range(n)]
        assert bpe.tree_of(leaves)[1] == min(leaves)


def test_bpe_goes_by_the_tree(docs, ranks, monkeypatch):
    """Every piece that is no token itself, short ones too, gets a tree of its pairs, and ids come from the tree's root."""
    from octmat import _tokenizer_assets as P

    built, tree_of = [], bpe.tree_of
    monkeypatch.setattr(bpe, "tree_of", lambda leaves: built.append(len(leaves)) or tree_of(leaves))
    text = docs.where("n_chars > 500").first().text
    codec = bpe.Codec(ranks, P.PATTERN)
    right = codec.encode(text).tolist()
    assert sorted(built) == sorted(len(p.encode()) - 1 for p in set(codec.find(text)) if p.encode() not in ranks) and min(built) < 8
    monkeypatch.setattr(bpe, "tree_of", lambda leaves: tree_of([bpe.NONE] * len(leaves)))
    assert len(bpe.Codec(ranks, P.PATTERN).encode(text)) > len(right)


def test_bpe_merges_by_ids(docs, ranks):
    """Bytes are looked up once a piece, for the whole piece; what two tokens make goes by their ids."""
    from octmat import _tokenizer_assets as P

    class Counted(dict):
        asked = 0

        def get(self, *a):
            Counted.asked += 1
            return super().get(*a)

    text = docs.where("n_chars > 500").first().text
    codec = bpe.Codec(Counted(ranks), P.PATTERN)
    Counted.asked = 0
    ids = codec.encode(text)
    assert ids.tolist() == bpe.Codec(ranks, P.PATTERN).encode(text).tolist()
    assert 0 < Counted.asked <= len(set(codec.find(text)))


def test_bpe_ranks_in_any_order(monkeypatch):
    """A token may have a lower rank than the two that it is made of, so a merge may bring up a lesser pair than itself on either side."""
    rng = random.Random(7)
    for _ in range(40):
        tokens = list({bytes(rng.choice(b"abc") for _ in range(rng.randint(2, 6))) for _ in range(120)} | {bytes([b]) for b in range(256)})
        rng.shuffle(tokens)
        ranks = {t: 3 * i for i, t in enumerate(tokens)}
        pairs = bpe.Pairs(ranks)
        for n in (2, 3, 4, 5, 9, 16, 17, 40):
            piece = bytes(rng.choice(b"abc") for _ in range(n))
            assert [tokens[i // 3] for i in pairs.ids(piece)] == plain_merge(ranks, piece)
        pieces = [bytes(rng.choice(b"abc") for _ in range(rng.randint(2, 40))) for _ in range(100)]
        for some in (1, 3, 1000):
            monkeypatch.setattr(bpe, "TOGETHER", 1)
            monkeypatch.setattr(bpe, "MOST_TOGETHER", some)
            assert [np.frombuffer(x, np.int32).tolist() for x in pairs.ids_all(pieces)] == [pairs.ids(p) for p in pieces]
    assert pairs.ids_all([]) == []
    with pytest.raises(ValueError, match="single bytes"):
        bpe.Pairs({b"ab": 0, b"a": 1})


def test_bpe_texts_together(docs, ranks, monkeypatch):
    """Short pieces of many texts take their steps together, whatever is kept and however many texts go at once."""
    from octmat import _tokenizer_assets as P

    texts = [r.text or "" for r in docs.limit(60).collect()] + [r[1] or "" for r in ROWS]
    right = [bpe.Codec(ranks, P.PATTERN).encode(t).tolist() for t in texts]
    alone, ids = [], bpe.Pairs.ids
    monkeypatch.setattr(bpe.Pairs, "ids", lambda self, piece: alone.append(piece) or ids(self, piece))
    assert [x.tolist() for x in bpe.Codec(ranks, P.PATTERN).encode_all(texts)] == right
    met = {p.encode() for t in texts for p in bpe.Codec(ranks, P.PATTERN).find(t)} - ranks.keys()
    assert len(alone) < len(met) / 4 and any(len(p) > 10_000 for p in alone)
    for kept, chars in ((100, 1 << 20), (100, 50), (400_000, 50)):
        monkeypatch.setattr(bpe, "MOST_PIECES", kept)
        monkeypatch.setattr(bpe, "CHARS_AT_ONCE", chars)
        codec = bpe.Codec(ranks, P.PATTERN)
        assert [x.tolist() for x in codec.encode_all(texts)] == right and len(codec.known) + len(codec.elder) <= kept
    assert codec.encode_all([]) == []


def test_bpe_decodes_in_parts(ranks, monkeypatch):
    from octmat import _tokenizer_assets as P

    codec = bpe.Codec({t: 2 * i for t, i in ranks.items()}, P.PATTERN)
    ids = codec.encode(LONG)
    for n in (1, 7, 1 << 16):
        monkeypatch.setattr(bpe, "AT_ONCE", n)
        assert codec.decode(ids) == LONG.encode() and codec.decode(ids[:0]) == b""
    for bad in (-1, 1, 2 * len(ranks)):
        with pytest.raises(KeyError):
            codec.decode(np.array([0, bad], np.int32))


def test_bpe_digests(spark, sf, ranks):
    from octmat import _tokenizer_assets as P
    import tiktoken

    plain = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    sha = lambda x: hashlib.sha256(x).hexdigest()
    got = sorted(tuple(r) for r in bpe.op5(spark, sf).collect())
    want = []
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        ids = plain.encode_ordinary(r.text or "")
        want.append((r.doc_id, len(ids), sha(" ".join(map(str, ids)).encode()), sha((r.text or "").encode())))
    assert got == sorted(want)


def test_bpe_table(odd, none, ranks):
    from octmat import _tokenizer_assets as P

    got = bpe.encode(odd, ranks, P.PATTERN)
    assert got.columns.count("ids") == 1 and got.count() == len(ROWS)
    assert got.where(F.col("decoded") != F.encode(F.coalesce("text", F.lit("")), "UTF-8")).count() == 0
    assert {r.n_tokens for r in bpe.digests(got.where("doc_id in (2, 3)")).collect()} == {0}
    assert bpe.encode(none, ranks, P.PATTERN).count() == 0


# --- 6: media


def test_png_round_trip():
    for text in (b"", b"x" * 191, b"y" * 192, b"z" * 193, LONG.encode()):
        payload = media.padded(text)
        assert len(payload) % 192 == 0 and payload and payload.rstrip(b" ") == text.rstrip(b" ")
        stored = media.to_png(payload)
        assert media.from_png(stored) == payload
    with pytest.raises(ValueError):
        media.from_png(stored[:60] + bytes([stored[60] ^ 1]) + stored[61:])


def test_parse():
    page = '<html><script>no</script><p>One <b>two</b></p><figure><img src="sha256:aa" alt="alt"><figcaption>Cap &amp; tion</figcaption></figure>mid<img src="http://x/y.png" alt="z"><video src="sha256:bb"></video>end<style>no</style>'
    got = [(x["pos"], x["kind"], x["text"], x["digest"], x["caption"]) for x in media.parse(page)]
    assert got == [(0, "text", "One two", None, None), (1, "media", "sha256:aa", "aa", "Cap & tion"), (2, "text", "mid", None, None), (3, "media", "http://x/y.png", None, "z"), (4, "media", "sha256:bb", "bb", None), (5, "text", "end", None, None)]
    assert media.parse(None) == [] == media.parse("")


@pytest.mark.parametrize("page,want", [
    ("one<br>two<hr/>three", "one two three"), ("wo<b>rd</b>s", "words"), ("<p>a</p><p>b</p>", "a b"), ("a<template>b</p>c", "a b c"), ("a<noscript>b</noscript>c", "a c"),
    ("a<script>b</p>c", "a"), ("a<template>b<template>c</template>d</template>e", "a e"), ("<figcaption>cap", "cap"), ("a<td>b</td>c", "a b c"), ("x<template/>y", "x y"), ("&lt;b&gt; &#233;", "<b> \u00e9"),
])
def test_parse_words(page, want):
    assert " ".join(x["text"] for x in media.parse(page)) == want


def test_parse_open_captions():
    got = media.parse('<figure><img src="a"><figcaption>one<br>two')
    assert [(x["text"], x["caption"]) for x in got] == [("a", "one two")]
    got = media.parse('<figure><img src="a"><figcaption>one</figure>after<figure><img src="b" alt="c"></figure>')
    assert [(x["text"], x["caption"]) for x in got] == [("a", "one"), ("after", None), ("b", "c")]


def test_resolve_names(spark):
    """Columns of the pages that clash are replaced, and a page without items keeps its row."""
    pages = spark.createDataFrame([(1, '<p>t</p><img src="sha256:k">', "old", "old"), (2, "", "old", "old")], "page_id long, html string, text string, `payload_bytes` string")
    table = spark.createDataFrame([("k", 5)], "digest string, payload_bytes long")
    got = media.resolve(media.sequences(pages), table)
    assert got.columns == ["page_id", "html", *media.FIELDS, "payload_bytes"]
    rows = sorted(tuple(r)[2:] for r in got.where("page_id = 1").collect())
    assert rows == [(0, "text", "t", None, None, None), (1, "media", "sha256:k", "k", None, 5)]
    assert [tuple(r)[2:] for r in got.where("page_id = 2").collect()] == [(None,) * 6]


def test_media_sequences(spark, odd, none, sf):
    page = '<p>a</p><img src="sha256:{}"><p>b</p><img src="sha256:missing" alt="c">'
    key = hashlib.sha256(media.padded(b"One")).hexdigest()
    pages = spark.createDataFrame([(1, page.format(key)), (2, page.format(key)), (3, None)], "page_id long, html string").withColumn("items", F.lit(1))
    table = media.measured(media.store(spark.createDataFrame([("One",), ("One",), (None,)], "text string")))
    got = sorted(tuple(r) for r in media.resolve(media.sequences(pages), table).select("page_id", "pos", "kind", "payload_bytes").collect())
    assert [g[:3] for g in got] == [(i, p, k) for i in (1, 2) for p, k in enumerate(("text", "media", "text", "media"))] + [(3, None, None)]
    assert [g[3] for g in got if g[2] == "media"] == [192, None] * 2
    real = media.sequences(spark.read.parquet(f"{sf}/pages.parquet"))
    assert real.where(F.size("items") == 0).count() == 0
    for df, n in ((odd, len(ROWS)), (none, 0)):
        rows = media.resolve(media.sequences(media.document_pages(df)), media.measured(media.store(df.select("text")))).where("kind = 'media'").collect()
        assert len(rows) == n
        want = collections.Counter()
        for r in ROWS if n else []:
            p = media.padded((r[1] or "").encode())
            png = media.to_png(p)
            want[r[0], len((r[1] or "").encode()), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]), len(png), hashlib.sha256(png).hexdigest(), plain_feature(p), 1, f"{len((r[1] or '').encode())} bytes"] += 1
        assert want == collections.Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.media_bytes, r.media_sha256, r.feature, r.pos, r.caption) for r in rows)


def plain_feature(payload):
    n = len(payload)
    cells = [sum(payload[i * n // 72 : (i + 1) * n // 72]) * 72 // n for i in range(72)]
    bits = "".join("1" if cells[9 * r + c + 1] > cells[9 * r + c] else "0" for r in range(8) for c in range(8))
    var = (sum(x * x for x in payload) * n - sum(payload) ** 2) * 1000 // (n * n)
    return f"png64x{n // 192}:mean={sum(payload) * 1000 // n}:var={var}:rise={int(bits, 2):016x}"


# --- 7: URLs


def plain_judge(url):
    if url is None or "://" not in url:
        return "", "", None, "allow"
    rest = url.split("://", 1)[1]
    cut = min([i for i in (rest.find(c) for c in "/?#") if i >= 0] or [len(rest)])
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
    path = rest[cut:].split("?")[0].split("#")[0]
    fits = [(len(h + p), h + p, v) for v, h, p in urls.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return (host, path, *(max(fits)[1:] if fits else (None, "allow")))


def test_urls(spark):
    rng = random.Random(7)
    hosts = ["example.org", "A.example.ORG", "org", "xorg", "fr.com", "notexample.org", "example.org:80", "", "u@com", ".org", "org."]
    paths = ["", "/", "/es/", "/es", "/en/1", "/en/12/x", "/fr/", "/de/a", "?/de/", "#x", "//"]
    pool = [f"http://{h}{p}{t}" for h in hosts for p in paths for t in ("", "?q=/es/", "#f")] + [None, "", "mailto:x", "http:/x", "x://y://z/es/"]
    rows = [(i, u) for i, u in enumerate(pool + rng.choices(pool, k=200))]
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("host", F.lit(1)).withColumn("rule", F.lit("x"))
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(df).collect()}
    assert got == {i: plain_judge(u) for i, u in rows}
    small = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(df, bits_a_key=1).collect()}
    assert small == got
    assert urls.judge(df.limit(0)).count() == 0


def test_cascade_is_exact(spark):
    keys = [(f"k{i}",) for i in range(40000)]
    listed = [(f"k{i}",) for i in range(0, 40000, 3)] + [("elsewhere",)]
    cascade = urls.build_cascade(spark.createDataFrame(keys, "key string"), spark.createDataFrame(listed, "key string"), bits_a_key=2)
    assert len(cascade.levels) > 2 and not cascade.exact
    assert cascade.has([k for k, in keys]).tolist() == [i % 3 == 0 for i in range(40000)]
    with pytest.raises(ValueError):
        urls.build_cascade(spark.createDataFrame(keys, "key string"), spark.createDataFrame(listed, "key string"), most_bytes=1)


@pytest.mark.parametrize("ratio", [1, 100, 10**6, 10**9])
def test_first_level_keeps_the_next_small(ratio):
    k, bits = urls.first_level(1000 * ratio, 1000, 12)
    assert ratio * (1 - math.exp(-k / bits)) ** k < 1.5
    assert k <= 30 and urls.first_level(0, 0, 8) == (3, 8)


def test_cascade_of_a_short_list(spark):
    keys = [(f"k{i}",) for i in range(40000)]
    listed = [(f"k{i}",) for i in range(0, 40000, 4000)]
    cascade = urls.build_cascade(spark.createDataFrame(keys, "key string"), spark.createDataFrame(listed, "key string"))
    assert cascade.levels[0][1] == 12
    assert cascade.has([k for k, in keys]).tolist() == [i % 4000 == 0 for i in range(40000)]


@pytest.mark.parametrize("levels", [1, 2, 3])
def test_cascade_keeps_what_levels_cannot_tell(spark, levels):
    """Where levels end early, as keys with equal hashes make them, the rest is kept itself; too much of it is an error."""
    keys, listed = [(f"k{i}",) for i in range(60_000)], [(f"k{i}",) for i in range(0, 60_000, 2)]
    build = lambda most: urls.build_cascade(spark.createDataFrame(keys, "key string"), spark.createDataFrame(listed, "key string"), bits_a_key=1, most_levels=levels, most_exact=most)
    cascade = build(60_000)
    assert len(cascade.levels) == levels and cascade.exact
    assert cascade.has([k for k, in keys]).tolist() == [i % 2 == 0 for i in range(60_000)]
    with pytest.raises(ValueError):
        build(1)


def test_long_hosts_and_urls(spark):
    """Keys of a host follow the rules' labels, not its own; long paths are whole."""
    host = ".".join(["a"] * 5000) + ".example.org"
    assert sum(map(len, urls.url_keys(host, "/es/" + "x" * 10_000, [5, 4, 1], 2))) < 100
    rows = [(1, f"http://{host}/es/{'x' * 100_000}"), (2, f"http://{'b' * 100_000}.com/de/")]
    got = {r.page_id: (r.rule, r.verdict, len(r.host), len(r.path)) for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got == {1: ("example.org/es/", "block", len(host), 100_004), 2: ("com/de/", "block", 100_004, 4)}


# --- 8: lines


def plain_lines(texts, least_docs, least_chars=1):
    keys = lambda t: [x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)}) for x in (t or "").split("\n")]
    n = collections.Counter(k for t in texts for k in set(keys(t)))
    return ["\n".join(x for x, k in zip((t or "").split("\n"), keys(t), strict=True) if n[k] < least_docs or len(k) < least_chars) for t in texts]


@pytest.mark.parametrize("kw", [{}, {"most_key_bytes": 0}, {"bits_a_line": 1}, {"most_filter_bytes": 4096}, {"most_filter_bytes": 0}, {"min_chars": 4}])
def test_lines(docs, odd, none, kw):
    for df, least in ((docs, 5), (odd, 2)):
        rows = df.select("doc_id", "text").collect()
        want = plain_lines([r.text for r in rows], least, kw.get("min_chars", 1))
        got = lines.drop_repeated_lines(df, min_docs=least, **kw)
        assert collections.Counter((r.doc_id, w) for r, w in zip(rows, want, strict=True)) == collections.Counter((r.doc_id, r.text or "") for r in got.collect())
        assert got.agg(F.sum("n_lines")).first()[0] == sum((r.text or "").count("\n") + 1 for r in rows)
    assert got.where("doc_id = 2 and text is null and n_lines = 1").count() == 1
    assert lines.drop_repeated_lines(none, **kw).count() == 0


@pytest.mark.parametrize("kw", [{}, {"most_key_bytes": 0}])
def test_lines_keep_first(spark, kw):
    df = spark.createDataFrame([(3, "a\nb\na"), (1, "x\n A\na"), (2, "b\nz")], "doc_id long, text string")
    got = {r.doc_id: r.text for r in lines.drop_repeated_lines(df, min_docs=2, keep="first", **kw).collect()}
    assert got == {1: "x\n A", 2: "b\nz", 3: ""}


@pytest.mark.parametrize("kw", [{}, {"most_key_bytes": 0}, {"most_filter_bytes": 0}])
def test_lines_of_one_document(spark, kw):
    df = spark.createDataFrame([(1, "a\nb"), (2, "b\n\nc")], "doc_id long, text string")
    assert {r.doc_id: r.text for r in lines.drop_repeated_lines(df, min_docs=1, **kw).collect()} == {1: "", 2: ""}


def test_only_suspects_shuffle(spark):
    """A task sends blocks of bits, not a row a line, and of 20,000 lines met once few are suspected."""
    texts = [(i, "\n".join(f"line {i} {j}" for j in range(100)) + f"\nshared {i % 20}") for i in range(200)]
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(4)
    found = lines.suspects(df, 20_200, 10, 1, 10, bloom.MOST_BYTES)
    keys = collections.Counter(bytes(r.key) for r in found.collect())
    assert all(keys[f"shared {i}".encode()] == 10 for i in range(20))
    assert sum(keys.values()) < 200 + 20_000 * 0.05
    sent = []
    merged = bloom.merged
    try:
        bloom.merged = lambda parts: sent.append(parts.count()) or merged(parts)
        bits = lines.seen_twice(df, bloom.bits_for(20_200), 1, bloom.MOST_BYTES)
    finally:
        bloom.merged = merged
    assert sent == [4 * bloom.bits_for(20_200) // bloom.BLOCK_BITS]
    # with an empty filter nothing is suspected, so nothing goes: the filter decides
    assert 0 < np.unpackbits(bits).mean() < 0.1
    none = lambda *a: np.zeros_like(bits)
    seen, lines.seen_twice = lines.seen_twice, none
    try:
        assert lines.suspects(df, 20_200, 10, 1, 10, bloom.MOST_BYTES).count() == 0
    finally:
        lines.seen_twice = seen


def test_bloom_merges(spark):
    rng = np.random.default_rng(8)
    h = rng.integers(0, 1 << 63, 3000, dtype=np.uint64)
    twice = h[:500]
    m = bloom.bits_for(3500)
    a, b = bloom.blocks_of([h], m, 3, 0), bloom.blocks_of([twice], m, 3, 1)
    both = bloom.merged(spark.createDataFrame([(int(r.block), int(r.salt), bytes(r.once), bytes(r.again)) for f in (a, b) for r in f.itertuples()], bloom.SCHEMA))
    once, again = bloom.gathered(both, m, "once"), bloom.gathered(both, m, "again")
    assert bloom.has(once, h, 3).all() and bloom.has(again, twice, 3).all()
    assert bloom.has(again, h[500:], 3).mean() < 0.05


# --- 9: n-gram Jaccard join


def plain_jaccard(rows):
    sets = {}
    for i, t in rows:
        w = [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", (t or "").lower()) if x]
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    links = collections.defaultdict(set)
    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                links[a].add(b), links[b].add(a)
    return links


def test_jaccard(spark, docs):
    rng = random.Random(9)
    words = [f"w{i}" for i in range(500)]
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    base = [rng.choice(words) for _ in range(300)]
    for i in range(150):  # a group of near copies that differ from each other
        t = list(base)
        for _ in range(rng.randrange(8)):
            t[rng.randrange(300)] = rng.choice(words)
        rows.append((5000 + i, " ".join(t)))
    rows += [(6000, "one two three"), (6001, "ONE  two\tthree"), (6002, "one two"), (6003, None), (6004, ""), (6005, " \n")]
    got = {r.doc_id: (r.n_links, r.class_id, r.kept) for r in near.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    links = plain_jaccard(rows)
    root = classes([i for i, _ in rows], links)
    assert got == {i: (len(links[i]), root[i], root[i] == i) for i, _ in rows}


def test_jaccard_large_group(spark, monkeypatch):
    """Buckets are split again and compared in tiles; no link is lost."""
    monkeypatch.setattr(near, "BUCKET", 20)
    monkeypatch.setattr(near, "TILE", 16)
    rng = random.Random(10)
    base = [f"w{rng.randrange(300)}" for _ in range(400)]
    rows = []
    for i in range(90):
        t = list(base)
        t[rng.randrange(400)] = f"x{i}"
        rows.append((i, " ".join(t)))
    got = near.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    links = plain_jaccard(rows)
    assert all((r.n_links, r.class_id) == (len(links[r.doc_id]), 0) for r in got)


def test_jaccard_tiles_by_shingles(spark, monkeypatch):
    """A class of few but long texts is compared in several tiles too."""
    monkeypatch.setattr(near, "TILE_SHINGLES", 900)
    rng = random.Random(14)
    base = [f"w{rng.randrange(3000)}" for _ in range(600)]
    rows = [(i, " ".join(base[: 600 - i])) for i in range(8)]
    got = near.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {(r.n_links, r.class_id) for r in got} == {(7, 0)}


def test_jaccard_of_null_ids(spark):
    """Rows without doc_id are compared as all others are."""
    a, b = " ".join(f"a{i}" for i in range(80)), " ".join(f"b{i}" for i in range(80))
    rows = [(None, a), (4, a + " tail"), (None, b), (None, b), (None, b + " tail"), (None, "alone here")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = collections.Counter((r.doc_id, r.class_id, r.n_links) for r in near.join(df).collect())
    assert got == {(None, 4, 1): 1, (4, 4, 1): 1, (None, None, 2): 3, (None, None, 0): 1}
    assert sorted((r.doc_id or 0, r.text[:5]) for r in near.dedup(df).collect()) == [(0, "alone"), (0, "b0 b1"), (4, "a0 a1")]


def test_jaccard_odd(odd, none):
    got = near.join(odd)
    assert got.count() == len(ROWS)
    assert {(r.doc_id, r.class_id, r.n_links) for r in got.where("doc_id in (1, 3, 4)").collect()} == {(1, 1, 1), (3, 3, 0), (4, 4, 0)}
    assert near.join(none).count() == 0
    assert near.dedup(none).count() == 0
    left = near.dedup(odd)
    assert left.columns == odd.columns
    distinct = {(r[0], r[1]) for r in ROWS}
    assert sorted(map(str, distinct)) == sorted(str((r.doc_id, r.text)) for r in left.collect())


def test_dedup_of_clashing_ids(spark):
    """An id with two texts loses only the text that is a copy; repeated rows and null ids are settled too."""
    a, b, c, d, e = (" ".join(f"{x}{i}" for i in range(60)) for x in "abcde")
    rows = [(3, a, "x"), (5, a + " tail", "x"), (5, b, "x"), (5, e, "x"), (7, c, "z"), (7, c, "y"), (7, c + " tail", "y"), (None, a, "x"), (None, d, "n"), (None, d, "m"), (9, None, "x"), (9, None, "x")]
    got = near.dedup(spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)).collect()
    left = collections.Counter((r.doc_id, (r.text or "")[:1], r.source) for r in got)
    assert left == {(3, "a", "x"): 1, (5, "b", "x"): 1, (5, "e", "x"): 1, (7, "c", "y"): 1, (None, "d", "m"): 1, (9, "", "x"): 2}


def test_recall_plan():
    assert near.runs_for(0.99, 1) < near.runs_for(0.99, 4) < near.runs_for(0.996, 4)
    assert 0.997 < near.signature_recall() < 1 and (1 - (1 - near.survival(4)) ** near.runs_for(0.99)) * near.signature_recall() >= 0.99
    with pytest.raises(ValueError):
        near.runs_for(0.9999)
    miss = np.mean([not near.sampled(s) for s in range(1, 3000)])
    assert abs(miss - math.exp(-1 / near.SIMILARITY)) < 0.03
    sets = near.shingles("a b c d e f g"), near.shingles("b c d e f g")
    assert len(sets[0]) == 3 and len(np.intersect1d(*sets)) == 2


# --- 10: sharding


def test_sharding(docs, odd, none):
    for df in (docs, odd):
        rows = sharding.shard(df, 6, rows_a_bucket=10)
        assert [c for c in rows.columns if c not in sharding.MADE] == [c for c in df.columns if c not in (*sharding.MADE, "text")]  # group and row too
        rows = rows.collect()
        assert len(rows) == df.count()
        by = collections.defaultdict(list)
        for r in rows:
            by[r.shard].append(r)
        assert all(sorted(r.slot for r in rs) == list(range(len(rs))) for rs in by.values())
        loads = [sum(r["size"] for r in by[s]) for s in range(6)]
        assert max(loads) - min(loads) <= max(r["size"] for r in rows)
        texts = collections.Counter((r.doc_id, len((r.text or "").encode()) + 8, zlib.crc32((r.text or "").encode())) for r in df.collect())
        assert texts == collections.Counter((r.doc_id, r["size"], r.text_crc32) for r in rows)
    assert sharding.shard(none).count() == 0


def test_propagation_lowers_the_cut(spark):
    state = spark.range(4000).select(F.col("id").alias("row"), F.floor(F.col("id") / 3).cast("long").alias("group"), F.lit(10).cast("long").alias("size"), F.pmod(F.xxhash64("id"), F.lit(8)).cast("int").alias("shard"))
    moved = sharding.even_out(sharding.propagate(state, 8).withColumn("many", F.lit(3)), 8)
    assert sharding.cut_share(state) > 0.8 and sharding.cut_share(moved) < 0.15


def test_propagation_equals_a_plain_one(spark):
    """The rounds on dictionaries, with the chances that Spark draws."""
    rng = random.Random(13)
    rows = [(i, rng.choice([i, 1000 + i // 5, 2000 + i % 3]), rng.randrange(8, 60)) for i in range(600)]
    df = spark.createDataFrame(rows, "row long, `group` long, size long")
    draws = {r.row: r for r in df.select("row", F.pmod(F.xxhash64("row"), F.lit(6)).cast("int").alias("shard"), *[sharding.chance(F.col("row"), i).alias(f"c{i}") for i in range(3)]).collect()}
    tie = {(r.group, r.shard): r.tie for r in df.select("group").distinct().crossJoin(spark.range(6).select(F.col("id").cast("int").alias("shard"))).select("group", "shard", F.xxhash64("group", "shard").alias("tie")).collect()}
    state = spark.createDataFrame([(i, g, x, draws[i].shard) for i, g, x in rows], "row long, `group` long, size long, shard int")
    at = {i: draws[i].shard for i, _, _ in rows}
    for k in range(3):
        cells = collections.Counter((g, at[i]) for i, g, _ in rows)
        members = collections.Counter(g for _, g, _ in rows)
        to = {g: max((n, tie[g, s], s) for (h, s), n in cells.items() if h == g)[2] for g in members if members[g] > 1}
        flow, linked = collections.defaultdict(float), [0.0] * 6
        for i, g, x in rows:
            if g in to:
                linked[at[i]] += x
                if to[g] != at[i]:
                    flow[at[i], to[g]] += x
        quota = sharding.quotas(dict(flow), linked, 6, 0.05, sum(x for *_, x in rows))
        at = {i: to[g] if g in to and to[g] != at[i] and draws[i][f"c{k}"] < quota[at[i], to[g]] else at[i] for i, g, _ in rows}
    assert {r.row: r.shard for r in sharding.propagate(state, 6, 3).collect()} == at
    # linked documents alone move alike
    many = collections.Counter(g for _, g, _ in rows)
    some = state.where(F.col("group").isin([g for g in many if many[g] > 1]))
    got = {r.row: r.shard for r in sharding.propagate(some, 6, 3, total=float(sum(x for *_, x in rows))).collect()}
    assert got == {i: at[i] for i, g, _ in rows if many[g] > 1}


def test_sharding_by_sql(spark, sf):
    """What the law asks of op10's result, by SQL on it and on the documents."""
    import duckdb

    got = sharding.op10(spark, sf).toPandas()
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").toPandas()
    con = duckdb.connect()
    con.register("got", got), con.register("docs", docs)
    one = con.execute("""
        WITH s AS (SELECT shard, sum(size) AS bytes, count(*) AS n, min(slot) AS lo, max(slot) AS hi, count(DISTINCT slot) AS slots FROM got GROUP BY shard)
        SELECT (SELECT count(*) FROM s), (SELECT max(bytes) - min(bytes) FROM s), (SELECT bool_and(lo = 0 AND hi = n - 1 AND slots = n) FROM s),
               (SELECT bool_and(g.size = strlen(coalesce(d.text, '')) + 8) FROM got g JOIN docs d USING (doc_id)), (SELECT count(*) FROM got JOIN docs USING (doc_id)),
               (SELECT max(size) FROM got), (SELECT bool_and(law = 'bytes' AND grown_shard IS NULL) FROM got)""").fetchone()
    assert one[0] == 24 and one[1] <= 2 * one[5] and one[2] and one[3] and one[4] == len(docs) and one[6]
    crc = {r.doc_id: zlib.crc32((r.text or "").encode()) for r in docs.itertuples()}
    assert all(crc[r.doc_id] == r.text_crc32 for r in got.itertuples())


def test_sharding_of_a_hot_group(spark):
    texts = [(i, "the same text for a third" if i % 3 == 0 else f"text {i} {'x' * (i % 7)}") for i in range(3000)]
    rows = sharding.shard(spark.createDataFrame(texts, "doc_id long, text string"), 8, rows_a_bucket=40).collect()
    loads = collections.Counter()
    for r in rows:
        loads[r.shard] += r["size"]
    share, most = sum(loads.values()) / 8, max(r["size"] for r in rows)
    assert len(rows) == 3000 and len(loads) == 8
    assert all(abs(x - share) <= most for x in loads.values())
