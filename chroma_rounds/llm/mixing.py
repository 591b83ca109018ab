"""Pfair mixing of sources to target weights.

A source's documents form blocks. With weight w, its j-th block (from 0) is released at
floor(j / w) and due at ceil((j + 1) / w); earliest deadline first gives each slot to the
released block that is due first. Weights are exact rational numbers. The driver walks
over the slots once, holding one block a source, and notes how many blocks each source has
had at the start of every segment of slots; tasks walk over the segments again and give
the places of their blocks. When a source ends, the others share the slots by their
weights from there on: no document is left out.

While no source has ended, the blocks served of each source differ from its target share
of the slots by less than one, however long the run. With ``frame``, targets are rounded
to whole slots of a frame first.

Nulls: a null source is a source of its own; a null ``doc_id`` sorts first. Repeated rows
each get a position. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Mapping
from fractions import Fraction
from itertools import islice
from math import lcm

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import fresh_name, partitions, ranked, stored

BLOCK_DOCS = 16
SEGMENT = 16_384


def quantised(weights: Mapping[str, float], frame: int) -> dict[str, int]:
    """Slots a frame for each source, one at least, ``frame`` in all (or one each, if that is more)."""
    total = sum(weights.values())
    frame = max(frame, len(weights))
    share = {s: frame * w / total for s, w in weights.items()}
    slots = {s: max(1, int(x)) for s, x in share.items()}
    order = sorted(share, key=lambda s: (int(share[s]) - share[s], s))
    while (rest := frame - sum(slots.values())) > 0:
        for s in order[:rest]:
            slots[s] += 1
    while (rest := sum(slots.values()) - frame) > 0:
        for s in sorted(slots, key=lambda s: (-slots[s], s))[:rest]:
            slots[s] -= slots[s] > 1
    return slots


def walk(weights: list[int], served: list[int], t: int = 0) -> Iterator[tuple[int, int, int, int]]:
    """Source, block, release and deadline of each slot from ``t`` on, by earliest deadline first among released blocks."""
    total = sum(weights)
    due = lambda s, j: -(-(j + 1) * total // weights[s])
    waiting = [(j * total // weights[s], due(s, j), s, j) for s, j in enumerate(served)]
    heapq.heapify(waiting)
    ready: list[tuple] = []
    while True:
        while waiting and waiting[0][0] <= t:
            release, end, s, j = heapq.heappop(waiting)
            heapq.heappush(ready, (end, s, j, release))
        end, s, j, release = heapq.heappop(ready)
        yield s, j, release, end
        heapq.heappush(waiting, ((j + 1) * total // weights[s], due(s, j + 1), s, j + 1))
        t += 1


def frame_schedule(slots: Mapping[str, int]) -> list[str]:
    """The source of each slot of a frame."""
    names = sorted(slots)
    return [names[s] for s, *_ in islice(walk([slots[s] for s in names], [0] * len(names)), sum(slots.values()))]


def whole(weights: Mapping[str, Fraction], frame: int | None) -> dict[str, int]:
    """Whole numbers in the ratio of the weights, or slots of a frame if one is given."""
    if frame is not None:
        return quantised({s: float(w) for s, w in weights.items()}, frame)
    scale = lcm(*(w.denominator for w in weights.values()))
    return {s: int(w * scale) for s, w in weights.items()}


def segments(blocks: Mapping[str, int], weights: Mapping[str, Fraction], frame: int | None, last: dict[str, int]) -> Iterator[tuple]:
    """phase, its first slot, names, weights and first blocks of its sources, and a segment's start in the phase, length and blocks served until then.

    ``last`` gets the slot of each source's last block.
    """
    done, start, phase = dict.fromkeys(blocks, 0), 0, 0
    while names := sorted(s for s, n in blocks.items() if done[s] < n):
        own = whole({s: weights[s] for s in names}, frame)
        shares, first, left = [own[s] for s in names], [done[s] for s in names], [blocks[s] - done[s] for s in names]
        size = max(SEGMENT, 4 * len(names))
        served, t, mark, at = [0] * len(names), 0, [0] * len(names), 0
        for s, j, *_ in walk(shares, served[:]):
            if j == left[s]:
                break
            if t - at == size:
                yield phase, start, names, [str(w) for w in shares], first, at, size, mark
                at, mark = t, served[:]
            served[s] += 1
            if j + 1 == left[s]:
                last[names[s]] = start + t
            t += 1
        yield phase, start, names, [str(w) for w in shares], first, at, t - at, mark
        start, phase = start + t, phase + 1
        for s, n in zip(names, served, strict=True):
            done[s] += n


def block_places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The place of each block of the segments."""
    for batch in batches:
        for r in batch.to_pylist():
            rows = [(r["names"][s], r["first"][s] + j, r["phase"], r["start"] + release, r["start"] + due, r["start"] + t) for t, (s, j, release, due) in enumerate(islice(walk([int(w) for w in r["weights"]], r["served"], r["at"]), r["size"]), r["at"])]
            columns = list(zip(*rows, strict=True)) or [()] * 6
            kinds = (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(columns, kinds, strict=True)], names=["_s", "block", "phase", "release", "deadline", "slot"])


def mixed(docs: DataFrame, weights: Mapping[str | None, float] | None = None, *, block_docs: int = BLOCK_DOCS, frame: int | None = None) -> DataFrame:
    """doc_id, source, block, phase, release, deadline, slot, position of each row of ``docs(doc_id, source)``.

    ``weights`` by source (those not named, and all if None: the square root of the
    number of documents). ``position`` numbers the mixed documents from 0 without gaps.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.concat(F.when(F.col("source").isNull(), "-").otherwise("+"), F.coalesce(F.col("source").cast("string"), F.lit(""))).alias("_s"))
    placed = ranked(rows, "_s", ["doc_id"], "mix-ranks", "_r").withColumn("block", F.floor(F.col("_r") / block_docs))
    counts = {r["_s"]: r["n"] for r in placed.groupBy("_s").agg(F.count("*").alias("n")).collect()}
    given = {("-" if s is None else "+" + s): w for s, w in (weights or {}).items()}
    target = {s: Fraction(given.get(s, n**0.5)) for s, n in counts.items()}
    if any(w <= 0 for w in target.values()):
        raise ValueError("weights must be above 0")
    last: dict[str, int] = {}
    kinds = "phase int, start long, names array<string>, weights array<string>, first array<long>, at long, size long, served array<long>"
    parts = spark.createDataFrame(list(segments({s: -(-n // block_docs) for s, n in counts.items()}, target, frame, last)), kinds)
    places = parts.repartition(partitions(spark)).mapInArrow(block_places, "_s string, block long, phase int, release long, deadline long, slot long")
    short = [(last[s], -n % block_docs) for s, n in counts.items() if n % block_docs]
    timed = placed.join(stored(places, "mix-places").hint("merge"), ["_s", "block"])
    gaps = F.aggregate(F.filter(F.array(*[F.struct(F.lit(int(s)).cast("long").alias("at"), F.lit(int(m)).cast("long").alias("less")) for s, m in short]), lambda g: g["at"] < F.col("slot")), F.lit(0).cast("long"), lambda a, g: a + g["less"]) if short else F.lit(0)
    return timed.select("doc_id", "source", "block", "phase", "release", "deadline", "slot", (F.col("slot") * block_docs + F.col("_r") % block_docs - gaps).alias("position"))


def in_mixed_order(docs: DataFrame, weights: Mapping[str | None, float] | None = None, **options) -> DataFrame:
    """All rows and columns of ``docs``, range-partitioned and sorted by mixed position, so that files written from it follow the schedule.

    Rows that share ``doc_id`` and source are placed by the smallest of their positions.
    """
    spark = docs.sparkSession
    d, s, p = (fresh_name(docs, x) for x in ("_mixed_doc", "_mixed_source", "_position"))
    placed = mixed(docs, weights, **options).groupBy(F.col("doc_id").alias(d), F.col("source").alias(s)).agg(F.min("position").alias(p))
    placed = stored(placed, "mix-positions")
    joined = docs.join(placed, docs["doc_id"].cast("long").eqNullSafe(placed[d]) & docs["source"].cast("string").eqNullSafe(placed[s]))
    return joined.repartitionByRange(partitions(spark), p).sortWithinPartitions(p).select(*docs.columns)
