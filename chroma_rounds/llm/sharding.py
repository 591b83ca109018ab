"""Balanced label propagation: documents move to their neighbours' shards under quotas.

Documents with equal texts are neighbours, linked through one hub a group, so a group of
n copies costs n links and not n² pairs. Each round, a hub takes the shard that most of
its members are in and the members elsewhere ask to move there; a shard takes only as
many as its quota leaves room for. At the end, shards over their quota hand over documents
without neighbours first, until all shards hold equally many rows, at most one apart.

Nulls: a null text has size 16 and checksum 0 and counts as equal to other nulls and the
empty text; a null ``doc_id`` sorts first. Repeated rows each get a slot.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import ranked, stored

SHARDS = 40
ROUNDS = 5


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32, and ``hub``, the key of the group of equal texts."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 16).cast("long").alias("size"),
        F.crc32(text.cast("binary")).cast("long").alias("text_crc32"),
        F.xxhash64(text, F.octet_length(text)).alias("hub"),
    )


def chosen(values: list[int], key: Column, ends: list[int]) -> Column:
    """The value whose end, in ascending ``ends``, is the first beyond ``key``."""
    return F.element_at(F.array(*map(F.lit, values)), F.size(F.filter(F.array(*[F.lit(int(e)) for e in ends]), lambda e: e <= key)) + 1)


def propagate(members: DataFrame, n_shards: int, quota: int, rounds: int) -> DataFrame:
    """``members(doc_id, size, text_crc32, hub, shard)`` after at most ``rounds`` rounds of moves."""
    for k in range(rounds):
        held = members.groupBy("hub", "shard").agg(F.count("*").alias("n"))
        wish = held.groupBy("hub").agg(F.max_by("shard", F.struct("n", F.xxhash64("hub", "shard"))).alias("wish"))
        asked = members.join(stored(wish, "shard-wishes"), "hub")  # a stored side lets the join split a large hub
        flows = asked.groupBy("shard", "wish").agg(F.count("*").alias("n")).collect()
        stay, come = [0] * n_shards, [0] * n_shards
        for r in flows:
            if r["shard"] == r["wish"]:
                stay[r["shard"]] += r["n"]
            else:
                come[r["wish"]] += r["n"]
        if not any(come):
            break
        share = [min(1.0, max(0, quota - s) / c) if c else 1.0 for s, c in zip(stay, come, strict=True)]
        draw = F.pmod(F.xxhash64("doc_id", "hub", F.lit(k)), F.lit(1 << 30)) / float(1 << 30)
        goes = draw < F.element_at(F.array(*map(F.lit, share)), F.col("wish") + 1)
        members = stored(asked.withColumn("shard", F.when(goes, F.col("wish")).otherwise(F.col("shard"))).drop("wish"), "shard-round")
    return members


def assign_shards(docs: DataFrame, n_shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, and ``copies``, the size of the row's group."""
    rows = stored(sized(docs), "shard-rows")
    total = rows.count()
    groups = stored(rows.groupBy("hub").agg(F.count("*").alias("copies")).filter("copies > 1"), "shard-groups")
    rows = rows.withColumn("shard", F.pmod(F.xxhash64("doc_id", "hub"), F.lit(n_shards)).cast("int"))
    linked = rows.join(groups, "hub")
    members = propagate(stored(linked, "shard-linked").select(*rows.columns, "copies"), n_shards, -(-total // n_shards), rounds)
    lone = rows.join(groups, "hub", "left_anti").withColumn("copies", F.lit(1).cast("long"))
    placed = ranked(members.unionByName(lone), "shard", [F.col("copies").desc(), F.col("hub"), F.col("doc_id")], "shard-quota", "_rank")

    held = {r["shard"]: r["n"] for r in placed.groupBy("shard").agg(F.count("*").alias("n")).collect()}
    order = sorted(range(n_shards), key=lambda s: (-held.get(s, 0), s))
    quota = {s: total // n_shards + (i < total % n_shards) for i, s in enumerate(order)}
    over, takers, ends, run, room = [0] * n_shards, [], [], 0, 0
    for s in range(n_shards):
        extra = held.get(s, 0) - quota[s]
        over[s] = run
        run += max(0, extra)
        if extra < 0:
            room -= extra
            takers.append(s)
            ends.append(room)
    quotas, overs = (F.element_at(F.array(*[F.lit(int(x)) for x in v]), F.col("shard") + 1) for v in ([quota[s] for s in range(n_shards)], over))
    if takers:
        index = F.col("_rank") - quotas + overs
        placed = placed.withColumn("shard", F.when(F.col("_rank") >= quotas, chosen(takers, index, ends)).otherwise(F.col("shard")))
    out = ranked(placed.drop("_rank"), "shard", ["doc_id", "hub"], "shard-slots", "slot")
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "copies", "hub")


def cut_links(assigned: DataFrame) -> DataFrame:
    """linked, cut: hub links in all, and those that leave the shard where most of the group is."""
    held = assigned.filter("copies > 1").groupBy("hub", "shard").agg(F.count("*").alias("n"))
    return held.groupBy("hub").agg(F.sum("n").alias("n"), F.max("n").alias("m")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("linked"), F.coalesce(F.sum(F.col("n") - F.col("m")), F.lit(0)).alias("cut"))
