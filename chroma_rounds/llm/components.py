"""Connected components of a links table by alternating large and small stars."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import stored

#: Up to so many links, about 50 MB in memory, are joined in one task; more of them by rounds of stars.
FEW_LINKS = 1_000_000


def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """u, root of all nodes of rows (u, v) of one task: the larger of two linked roots goes under the smaller until none is left."""
    pairs = [[x.to_numpy(zero_copy_only=False) for x in batch.columns] for batch in batches]
    if not pairs:
        return
    u, v = (np.concatenate(x) for x in zip(*pairs, strict=True))
    names, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    u, v, root = at[: len(u)], at[len(u) :], np.arange(len(names))
    while len(u):
        a, b = root[u], root[v]
        u, v = np.minimum(a, b)[a != b], np.maximum(a, b)[a != b]
        np.minimum.at(root, v, u)
        while (root[root] != root).any():
            root = root[root]
    yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(names[root])], names=["u", "root"])


def components(links: DataFrame, label: str = "components", most_rounds: int = 60) -> DataFrame:
    """``u``, ``root`` for each node of ``links(u, v)``; ``root`` is the smallest node it reaches.

    Both stars keep connections and hang nodes ever closer to the smallest one they know;
    a fixed point is one star a component. Nodes and links never leave the executors.
    """
    links = stored(links.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), label)
    if links.count() <= FEW_LINKS:
        return stored(links.select("u", "v").repartition(1).mapInArrow(joined, "u bigint, root bigint"), label)
    before = None
    for _ in range(most_rounds):
        both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = stored(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), label)  # a stored side lets the join split a large star
        large = both.join(low, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = stored(large.filter("u <> v").distinct(), label)
        low = stored(large.groupBy("u").agg(F.min("v").alias("m")), label)
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
        links = stored(small.filter("u <> v").distinct(), label)
        now = tuple(links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).head())
        if now == before:
            break
        before = now
    return stored(links.select("u", F.col("v").alias("root")).unionByName(links.select(F.col("v").alias("u"), F.col("v").alias("root")).distinct()), label)
