"""What Python workers hold: rows at once, pieces kept, and what a task leaves."""

import os
from pathlib import Path

import pyarrow as pa

import corpus_pipeline
from octmat.llm import bpe, memory


def resident() -> int:
    return int(Path("/proc/self/statm").read_text().split()[1]) * os.sysconf("SC_PAGE_SIZE") >> 20


def test_texts_go_to_workers_a_thousand_at_once(spark, sf):
    """A worker of the last stage met 10,000 whole texts at once."""
    docs = spark.range(2500).coalesce(1).selectExpr("id AS doc_id", "concat('text ', id) AS text", "'en' AS lang", "'a' AS source", "7L AS n_chars")
    before = spark.conf.get(memory.ROWS)
    try:
        seen = {}
        for name, stage in (("language_id", corpus_pipeline.language_id), ("line_dedup", corpus_pipeline.line_dedup), ("byte_bpe", corpus_pipeline.byte_bpe)):
            spark.conf.set(memory.ROWS, 10_000)
            stage(spark, docs, sf)
            count = docs.select("text").mapInArrow(lambda batches: (pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"]) for b in batches), "n long")
            seen[name] = max(r.n for r in count.collect())
        assert set(seen.values()) == {memory.TEXTS_AT_ONCE}
        out = corpus_pipeline.byte_bpe(spark, docs, sf).collect()
        assert len(out) == 2500 and all(r.round_trip for r in out)
    finally:
        spark.conf.set(memory.ROWS, before)


def test_pieces_kept_are_bounded_in_all(monkeypatch):
    """Both generations together keep no more than stated (before: twice as many), and ids don't depend on what is kept."""
    from octmat import _tokenizer_assets as P

    ranks = bpe.read_ranks(P.path("byte_bpe_50k.tiktoken"))
    text = " ".join(f"zq{i % 700}xv{i * i % 977}" for i in range(3000))
    right = bpe.Codec(ranks, P.PATTERN).encode(text).tolist()
    monkeypatch.setattr(bpe, "MOST_PIECES", 100)
    codec, most = bpe.Codec(ranks, P.PATTERN), 0
    piece = codec.piece

    def counted(x):
        nonlocal most
        out = piece(x)
        most = max(most, len(codec.known) + len(codec.elder))
        return out

    codec.piece = counted
    assert codec.encode(text).tolist() == right and 50 <= most <= 100


def test_a_task_gives_memory_back():
    """What a task freed is the system's again when it ends, though small objects that stay lie above it."""
    stay = []

    def run(batches):
        for b in batches:
            held = [bytes(2000) for _ in range(50_000)]
            stay.append(bytes(2000))
            yield b, resident()
            del held

    for task, back in ((run, False), (memory.freeing(run), True)):
        (_, during), = task([1])
        assert (during - resident() > 60) == back
        memory.free()
