"""Packed neighbour lists: how they are made of shared keys, and passes over them in an order.

A list is one row: its neighbours' ids in order and their weights, each 8 bytes. A pass
goes through many short steps in one task, block by block; a block's task gets the values
of all vertices first, then its lists.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.plans.store import stored

#: About how many neighbours a batch of shared keys and a block of a pass hold.
BATCH_PAIRS = 1_000_000
PASS_PAIRS = 16_000_000
#: Up to so many vertices, a pass's task holds all their values, and their places in it are broadcast to the lists.
PASS_VERTICES = 4_000_000
SENT_VERTICES = 2_000_000
#: Rows that come before the lists of a block: all vertices, then what earlier blocks gave.
ALL, EARLIER = -2, -1


def packed(values: np.ndarray, sizes: np.ndarray) -> pa.Array:
    """Rows of so many whole numbers each, as binaries."""
    ends = np.append(0, np.cumsum(sizes) * 8)
    kind, width = (pa.binary(), np.int32) if ends[-1] < 1 << 31 else (pa.large_binary(), np.int64)
    return pa.Array.from_buffers(kind, len(sizes), [None, pa.py_buffer(ends.astype(width)), pa.py_buffer(np.ascontiguousarray(values, np.int64))])


def unpacked(rows: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All numbers of binaries, and where each row's begin and the last ends."""
    width = np.int64 if rows.type == pa.large_binary() else np.int32
    ends = np.frombuffer(rows.buffers()[1], width)[rows.offset : rows.offset + len(rows) + 1].astype(np.int64)
    if rows.buffers()[2] is None or ends[-1] == ends[0]:
        return np.empty(0, np.int64), np.zeros(len(rows) + 1, np.int64)
    return np.frombuffer(rows.buffers()[2], np.int64, (ends[-1] - ends[0]) // 8, ends[0]), (ends - ends[0]) // 8


def parts(ends: np.ndarray, at: np.ndarray | None = None) -> Iterator[tuple[int, int]]:
    """First row and end of parts of a batch whose lists end at ``ends``: about ``BATCH_PAIRS`` neighbours, of one ``at``."""
    new = np.diff(ends[1:] // BATCH_PAIRS) != 0
    new = new if at is None else new | (np.diff(at) != 0)
    bounds = [0, *(np.flatnonzero(new) + 1).tolist(), len(ends) - 1]
    return zip(bounds[:-1], bounds[1:], strict=True)


def cut(batch: pa.RecordBatch, ends: np.ndarray) -> Iterator[pa.RecordBatch]:
    return (batch.slice(a, b - a) for a, b in parts(ends))


def with_sharers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """v, near from rows (key, v) in order: for each key of a vertex, the others that have it."""

    def given(first: np.ndarray, v: np.ndarray):
        keep = first | np.append(True, v[1:] != v[:-1])
        first, v = first[keep], v[keep]
        begins = np.flatnonzero(first)
        sizes = np.diff(np.append(begins, len(v)))
        n, begin = np.repeat(sizes, sizes), np.repeat(begins, sizes)
        at = np.flatnonzero(n > 1)
        part = np.cumsum(n[at]) // BATCH_PAIRS
        for rows in np.split(at, np.flatnonzero(np.diff(part)) + 1) if len(at) else []:
            m = n[rows]
            cols = np.arange(m.sum()) + np.repeat(begin[rows] - (np.cumsum(m) - m), m)
            near = v[cols[cols != np.repeat(rows, m)]]
            yield pa.RecordBatch.from_arrays([pa.array(v[rows]), packed(near, m - 1)], names=["v", "near"])

    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = pa.Table.from_batches([batch])
        rows = rows if held is None else pa.concat_tables([held, rows])
        key, v = rows.column(0).combine_chunks(), rows.column(1).to_numpy()
        first = np.append(True, pc.not_equal(key.slice(1), key.slice(0, len(key) - 1)).to_numpy(zero_copy_only=False))
        last = np.flatnonzero(first)[-1]
        yield from given(first[:last], v[:last])
        held = rows.slice(last)
    if held is not None:
        yield from given(np.append(True, np.zeros(held.num_rows - 1, bool)), held.column(1).to_numpy())


def merged_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """v, deg, near, w from rows (v, near) in the order of ``v``: distinct neighbours in order, and how often each was there."""

    def given(v: np.ndarray, u: np.ndarray):
        order = np.lexsort((u, v))
        v, u = v[order], u[order]
        at = np.flatnonzero(np.append(True, (v[1:] != v[:-1]) | (u[1:] != u[:-1])))
        w = np.diff(np.append(at, len(v)))
        v, u = v[at], u[at]
        first = np.flatnonzero(np.append(True, v[1:] != v[:-1]))
        deg = np.diff(np.append(first, len(v)))
        return pa.RecordBatch.from_arrays([pa.array(v[first]), pa.array(deg), packed(u, deg), packed(w, deg)], names=["v", "deg", "near", "w"])

    held: list[tuple[np.ndarray, np.ndarray]] = []
    for batch in (part for rows in batches if rows.num_rows for part in cut(rows, unpacked(rows.column(1))[1])):
        u, ends = unpacked(batch.column(1))
        v = np.repeat(batch.column(0).to_numpy(), np.diff(ends))
        last = np.searchsorted(v, v[-1])
        if last or held and held[-1][0][0] != v[-1]:
            yield given(*(np.concatenate(x) for x in zip(*held, (v[:last], u[:last]), strict=True)))
            held = []
        held.append((v[last:].copy(), u[last:].copy()))
    if held:
        yield given(*(np.concatenate(x) for x in zip(*held, strict=True)))


def lists_of_members(members: DataFrame) -> DataFrame:
    """v, deg, near, w of the vertices with neighbours, for ``members(v, key)``, which may repeat; the weight is how many keys two vertices share."""
    rows = members.filter("v is not null and key is not null").select("key", F.col("v").cast("long").alias("v"))
    # A number of its own: keys are few bytes, what they give is many.
    n = int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    near = rows.repartition(n, "key").sortWithinPartitions("key", "v").mapInArrow(with_sharers, "v bigint, near binary")
    return near.repartition("v").sortWithinPartitions("v").mapInArrow(merged_lists, "v bigint, deg bigint, near binary, w binary")


def as_edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """src, dst, w from rows (v, near, w)."""
    for batch in batches:
        u, ends = unpacked(batch.column(1))
        w, _ = unpacked(batch.column(2))
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column(0).to_numpy(), np.diff(ends))), pa.array(u), pa.array(w)], names=["src", "dst", "w"])


def places(ids: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """From ids to their places among the sorted ``ids``."""
    low, span = int(ids[0]), int(ids[-1]) - int(ids[0]) + 1
    if span > 16 * len(ids):
        return lambda u: np.searchsorted(ids, u)
    table = np.zeros(span, np.int32)
    table[ids - low] = np.arange(len(ids), dtype=np.int32)
    return lambda u: table[u - low]


def dealt(lists: DataFrame, order: DataFrame, columns: list[str], n: int) -> DataFrame:
    """``columns`` of the lists with ``order(v, at, block)`` of ``n`` vertices, stored by block."""
    return stored(lists.select("v", *columns).join(F.broadcast(order) if n <= SENT_VERTICES else order, "v"), "lists-dealt", by=["block"], codec="zstd")


def passed(values: DataFrame, earlier: list[DataFrame], block: DataFrame, run: Callable, schema: str) -> DataFrame:
    """What ``run`` gives in one task from all ``values(v, ...)``, those of earlier blocks, and the lists of ``block(v, at, ...)`` in the order of ``at``."""
    rows = values.withColumn("at", F.lit(ALL).cast("long"))
    for df in earlier:
        rows = rows.unionByName(df.select(*values.columns).withColumn("at", F.lit(EARLIER).cast("long")))
    rows = rows.unionByName(block.withColumn("at", F.col("at").cast("long")), allowMissingColumns=True)
    lists = [c for c in block.columns if c not in ("v", "at")]
    rows = rows.select("v", "at", *lists, *[c for c in values.columns if c != "v"])
    return rows.repartition(1).sortWithinPartitions("at", "v").mapInArrow(run, schema)


def split_pass(batches: Iterator[pa.RecordBatch], n_lists: int, put: Callable[[np.ndarray, list[np.ndarray]], None]) -> Iterator[tuple[np.ndarray, pa.RecordBatch]]:
    """``at`` and rows of the lists in order; before, ``put`` gets all vertices with their values, then later values."""
    held: list[pa.RecordBatch] = []

    def given(rows: list[pa.RecordBatch]) -> None:
        table = pa.Table.from_batches(rows)
        if any(table.column(k).null_count for k in range(2 + n_lists, table.num_columns)):
            raise ValueError("a vertex without a value")
        put(table.column(0).to_numpy(), [table.column(k).to_numpy() for k in range(2 + n_lists, table.num_columns)])

    for batch in batches:
        at = batch.column(1).to_numpy()
        a, b = np.searchsorted(at, [EARLIER, 0])
        if a:
            held.append(batch.slice(0, a))
        if held and a < len(at):
            given(held)
            held = []
        if b > a:
            given([batch.slice(a, b - a)])
        if b < len(at):
            yield at[b:], batch.slice(b)
