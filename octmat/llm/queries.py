"""The opN_ queries and the SQL that checks them."""

from __future__ import annotations

from octmat.llm import bpe, langid, lines, media, mixing, near, sharding, urls, vectors, warc


def queries() -> dict:
    return {
        "op1_warc_revisits": warc.op1,
        "op2_mix_sources": mixing.op2,
        "op3_vector_range_join": vectors.op3,
        "op4_language_id": langid.op4,
        "op5_byte_bpe": bpe.op5,
        "op6_media_sequences": media.op6,
        "op7_url_cascade": urls.op7,
        "op8_line_dedup": lines.op8,
        "op9_jaccard_join": near.op9,
        "op10_shard_propagation": sharding.op10,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_warc_revisits": warc.ORACLE,
        "op2_mix_sources": mixing.oracle(),
        "op3_vector_range_join": vectors.ORACLE,
        "op7_url_cascade": urls.ORACLE,
        "op8_line_dedup": lines.ORACLE,
        "op9_jaccard_join": near.ORACLE,
    }
