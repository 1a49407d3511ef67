"""Sharding by balanced label propagation.

Documents with equal texts are linked. They start in shards by hash; in each round the
members of a group want the shard that holds most of the group, and as many move as the quota
between their shard and that one allows, chosen by hash. Lastly the bytes above a shard's
share go to shards below theirs, unlinked documents first. Groups are counted by
(group, shard) before a shuffle, so no task needs all members of a group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from octmat.functions.prefix import prefix_sum
from octmat.sources.shared import table, written

MADE = ("size", "text_crc32", "law", "shard", "slot", "grown_shard")
#: Rows that one task orders for the slots of a shard.
ROWS_A_BUCKET = 200_000
#: Part of its share of bytes by which a shard may be off while documents move.
SLACK = 0.05


def chance(row: Column, *salt) -> Column:
    """A number from 0 up to 1 that depends on the row and the salt only."""
    return F.pmod(F.xxhash64(row, *map(F.lit, salt)), F.lit(1 << 30)) / F.lit(float(1 << 30))


def cut_share(state: DataFrame) -> float:
    """Part of the pairs of linked documents that lie in two shards."""
    cells = state.groupBy("group", "shard").agg(F.count(F.lit(1)).cast("double").alias("n"))
    groups = cells.groupBy("group").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("same"))
    every, cut = groups.agg(F.sum(F.col("n") * (F.col("n") - 1)), F.sum(F.col("n") * F.col("n") - F.col("same"))).first()
    return (cut or 0.0) / every if every else 0.0


def quotas(flow: dict[tuple[int, int], float], linked: list[float], shards: int, slack: float, total: float) -> dict[tuple[int, int], float]:
    """The part of the bytes that want to go from one shard to another that may, and so the chance of each document.

    What two shards exchange leaves their sizes as they are; the rest shares the room that ``linked``, the bytes of linked documents, leaves in
    each shard's share of all bytes: documents without links can leave later.
    """
    room = [(1 + slack) * total / shards - x for x in linked]
    out = {}
    for a, b in flow:
        back = min(flow[a, b], flow.get((b, a), 0.0))
        others = sum(flow[x, y] - min(flow[x, y], flow.get((y, x), 0.0)) for x, y in flow if y == b)
        rest = flow[a, b] - back
        out[a, b] = (back + rest * min(1.0, max(0.0, room[b]) / others if others else 0.0)) / flow[a, b]
    return out


def propagate(state: DataFrame, shards: int, rounds: int = 4, slack: float = SLACK, total: float | None = None) -> DataFrame:
    """``state`` (row, group, size, shard and any others) after ``rounds`` of moves towards the shard that holds most of the group, or when no document wants to move.

    ``total`` is all documents' bytes where ``state`` has linked ones only.
    """
    for i in range(rounds):
        cells = state.groupBy("group", "shard").agg(F.count(F.lit(1)).alias("n"))
        linked = cells.groupBy("group").agg(F.sum("n").alias("all"), F.max(F.struct("n", F.xxhash64("group", "shard").alias("tie"), "shard")).alias("most"))
        wish = linked.where("all > 1").select("group", F.col("most.shard").alias("to"))
        moves = written(state.join(wish, "group", "left"), "wish")
        found = moves.groupBy("shard", "to").agg(F.sum("size").cast("double").alias("bytes")).collect()  # at most shards * (shards + 1) rows
        flow = {(r.shard, r.to): r.bytes for r in found if r.to not in (None, r.shard)}
        if not flow:
            return moves.drop("to")
        total = sum(r.bytes for r in found) if total is None else total
        linked_bytes = [sum(r.bytes for r in found if r.shard == s and r.to is not None) for s in range(shards)]
        quota = quotas(flow, linked_bytes, shards, slack, total)
        chances = F.create_map(*[x for (a, b), q in quota.items() for x in (F.lit(a * shards + b), F.lit(float(q)))])
        goes = F.col("to").isNotNull() & (F.col("to") != F.col("shard")) & (chance(F.col("row"), i) < F.coalesce(chances[F.col("shard") * shards + F.col("to")], F.lit(0.0)))
        state = moves.withColumn("shard", F.when(goes, F.col("to")).otherwise(F.col("shard"))).drop("to")
    return state


def even_out(state: DataFrame, shards: int, rounds: int = 6, rows_a_bucket: int = ROWS_A_BUCKET) -> DataFrame:
    """Moves bytes above a shard's share to shards below theirs; what is over lies on a line that the gaps of the others divide.

    ``state`` is (row, group, size, shard, many); ``many`` is how many documents the group has.
    """
    for i in range(rounds):
        state = written(state, "shards")
        loads, n = {}, 0
        for r in state.groupBy("shard").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n")).collect():  # a row a shard
            loads[r.shard], n = int(r.bytes), n + r.n
        total = sum(loads.values())
        share = total / shards
        over = {s: loads.get(s, 0) - share for s in range(shards)}
        if not n or max(over.values()) < 1 or i and max(map(abs, over.values())) <= share * 1e-4:
            break
        above = F.create_map(*[x for s, v in over.items() for x in (F.lit(s), F.lit(float(max(0.0, v))))])[F.col("shard")]
        pool = state.withColumns({"linked": (F.col("many") > 1).cast("int"), "above": above}).where((F.col("above") >= 1) & (F.col("size") <= F.col("above")))
        per = max(1, n // shards // rows_a_bucket)
        pool = pool.withColumn("b", F.floor(chance(F.col("group"), "b", i) * per).cast("long"))
        # a group too large for a task is dealt by row
        pool = pool.withColumn("s", F.floor(chance(F.col("row"), "s", i) * F.ceil(F.col("many") / rows_a_bucket)).cast("long"))
        pool = prefix_sum(pool, ["shard"], ["linked", "b", "s"], [F.col("group"), F.col("size").desc(), F.col("row")], "size", "upto")
        out = pool.where(F.col("upto") <= F.col("above")).select("row", "group", "size", "b", "s", F.lit(0).alias("one"))
        out = prefix_sum(out, ["one"], ["b", "s"], [F.col("group"), F.col("size").desc(), F.col("row")], "size", "upto")
        gaps, at = [], 0.0
        for s, v in over.items():
            if v < 0:
                gaps.append((s, at := at - v))
        middle = F.col("upto") - F.col("size") / 2
        to = F.lit(gaps[-1][0])
        for s, end in reversed(gaps[:-1]):
            to = F.when(middle <= end, F.lit(s)).otherwise(to)
        placed = out.select("row", to.alias("to"))
        state = state.join(placed, "row", "left").withColumn("shard", F.coalesce("to", "shard")).drop("to")
    return state


def shard(docs: DataFrame, shards: int = 24, rounds: int = 4, rows_a_bucket: int = ROWS_A_BUCKET) -> DataFrame:
    """``docs`` (doc_id, text and any others), without text, with size, text_crc32, law, shard, slot and grown_shard.

    Size is the text's UTF-8 bytes (null: none) plus 8, and the law is ``bytes``: shards get sizes near equal, so
    grown_shard is null. Null texts are linked with one another as empty texts are with empty texts; every row is
    a document, repeated rows too. Slots are 0, 1, ... in each shard. An empty table gives an
    empty result. A group too large for a shard is divided. Columns named as an output are replaced.
    """
    text = F.coalesce("text", F.lit(""))
    doc = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c.lower() not in (*MADE, "text")])
    rows = docs.select(doc.alias("doc"), (F.octet_length(text).cast("long") + 8).alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.xxhash64(F.col("text").isNull(), F.sha2(text, 256)).alias("group"))
    rows = written(rows.withColumn("row", F.monotonically_increasing_id()), "rows")
    state = rows.select("row", "group", "size", F.floor(chance(F.col("row"), "start") * shards).cast("int").alias("shard"))
    state = written(state.join(rows.groupBy("group").agg(F.count(F.lit(1)).alias("many")), "group"), "start")
    total = state.agg(F.sum("size")).first()[0]
    linked = propagate(state.where("many > 1"), shards, rounds, total=float(total or 0))  # the others have nowhere to go yet
    state = even_out(state.where("many = 1").unionByName(linked), shards, rows_a_bucket=rows_a_bucket)
    state = written(state.select("row", "shard"), "placed")
    per = max(1, state.count() // shards // rows_a_bucket)
    state = state.withColumn("b", F.floor(chance(F.col("row"), "slot") * per).cast("long")).withColumn("one", F.lit(1).cast("long"))
    slots = prefix_sum(state, ["shard"], ["b"], [F.col("row")], "one", "upto").select("row", "shard", (F.col("upto") - 1).alias("slot"))
    return rows.join(slots, "row").select("doc.*", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op10(spark, sf_dir):
    return shard(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", *MADE)
