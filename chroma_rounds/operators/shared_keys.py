"""Neighbour arrays of vertices that share keys, from the keys' lists of members.

Pairs grow with the square of a key's members, lists with their number. So the lists are
broadcast, each vertex merges those of its keys in the task that writes it, and nothing but
degrees is stored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.operators.ordering import positions, prefix_sums
from chroma_rounds.plans.store import stored

#: Up to so many members of all keys are broadcast, at 4 bytes each and 8 for each vertex.
MOST_MEMBERS = 8_000_000
#: About how many neighbours a batch and a task give.
BATCH_TARGETS = 500_000
TASK_TARGETS = 8_000_000


def merged(lists: tuple[np.ndarray, np.ndarray, np.ndarray]) -> Callable[[int, np.ndarray], np.ndarray]:
    """From a vertex and its keys to its neighbours in order; ``lists``: sorted vertices, where each key's list begins, and places of members."""
    ids, first, near = lists
    mark = np.zeros(len(ids), dtype=bool)

    def of(v: int, keys: np.ndarray) -> np.ndarray:
        parts = [near[first[k] : first[k + 1]] for k in keys]
        if 20 * sum(map(len, parts)) < len(ids):
            hits = np.unique(np.concatenate(parts))
        else:
            for p in parts:
                mark[p] = True
            hits = np.flatnonzero(mark)
            mark[hits] = False
        hits = ids[hits]
        return hits[hits != v]

    return of


def with_degrees(shared) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """v, keys, n from rows (v, keys)."""

    def run(batches):
        of = merged(shared.value)
        for batch in batches:
            v, keys = batch.columns
            n = [len(of(a, k.values.to_numpy())) for a, k in zip(v.to_pylist(), keys, strict=True)]
            yield pa.RecordBatch.from_arrays([v, keys, pa.array(n, pa.int64())], names=["v", "keys", "n"])

    return run


def with_targets(shared) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """v, first, targets from rows (v, first, keys); batches end by the number of targets."""

    def given(rows):
        v, first, targets = zip(*rows, strict=True)
        ends = np.cumsum([0, *map(len, targets)]).astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.array(v, pa.int64()), pa.array(first, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(targets), pa.int64()))], names=["v", "first", "targets"])

    def run(batches):
        of = merged(shared.value)
        rows, held = [], 0
        for batch in batches:
            for v, first, keys in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                targets = of(v, keys.values.to_numpy())
                if rows and held + len(targets) > BATCH_TARGETS:
                    yield given(rows)
                    rows, held = [], 0
                rows.append((v, first, targets))
                held += len(targets)
        if rows:
            yield given(rows)

    return run


def csr_of_members(members: DataFrame, most: int = MOST_MEMBERS) -> DataFrame | None:
    """v, first, targets of the vertices with neighbours, for ``members(v, key)``; None for more than ``most`` rows."""
    spark = members.sparkSession
    one = stored(members.filter("v is not null and key is not null").select(F.col("v").cast("long").alias("v"), "key").distinct(), "shared-members")
    codes = positions(one.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key"), ["key"], "code")
    coded = stored(one.join(codes, "key").select("v", F.col("code").cast("int").alias("code")), "shared-codes")
    if coded.count() > most:
        return None
    table = coded.toArrow()
    v, code = table.column("v").to_numpy(), table.column("code").to_numpy()
    ids, at = np.unique(v, return_inverse=True)
    order = np.lexsort((at, code))
    first = np.searchsorted(code[order], np.arange(code.max() + 2 if len(code) else 1))
    shared = spark.sparkContext.broadcast((ids, first, at[order].astype(np.int32)))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = coded.groupBy("v").agg(F.collect_list("code").alias("keys")).repartition(parts, "v")
    rows = stored(keyed.mapInArrow(with_degrees(shared), "v bigint, keys array<int>, n bigint"), "shared-degrees")
    parts = max(parts, (rows.agg(F.sum("n")).head()[0] or 0) // TASK_TARGETS)
    rows = prefix_sums(rows, ["v"], "n", "first").select("v", F.col("first").cast("long").alias("first"), "keys")
    return rows.repartition(parts, "v").mapInArrow(with_targets(shared), "v bigint, first bigint, targets array<bigint>")
