"""Containers of the active set: colour bags, their ordered kind, and the plainer ones.

A bag per colour is kept as a part per worker that has items for it; only parts with
items exist. Draining puts the parts of a colour side by side and gives where each colour
begins.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chroma_rounds.operators.ordering import prefix_sums


@dataclass
class ColorBags:
    """Items (v, color, p): ``p`` is the worker that put them in."""

    items: DataFrame

    @classmethod
    def of(cls, rows: DataFrame, workers: int | None = None) -> ColorBags:
        """Rows (v, color) put in by the workers that hold them, or by v modulo ``workers``."""
        p = F.spark_partition_id() if workers is None else F.pmod("v", F.lit(workers)).cast("int")
        return cls(rows.select("v", "color", p.alias("p")))

    def add(self, other: ColorBags) -> ColorBags:
        return ColorBags(self.items.unionByName(other.items))

    def parts(self) -> DataFrame:
        """k, p, items of each part that has any, items in order."""
        return self.items.groupBy(F.col("color").alias("k"), "p").agg(F.sort_array(F.collect_list("v")).alias("items"))

    def first_touches(self) -> DataFrame:
        """p, k, at: each worker's log of the colours it has, by its smallest item of them."""
        low = self.items.groupBy("p", F.col("color").alias("k")).agg(F.min("v").alias("m"))
        return low.withColumn("at", F.row_number().over(Window.partitionBy("p").orderBy("m", "k")) - 1).select("p", "k", "at")

    def drain(self) -> tuple[DataFrame, DataFrame]:
        """offsets (k, first, items) and collected (pos, k, p, items): parts sorted by colour, then worker."""
        parts = self.parts().withColumn("one", F.lit(1).cast("long"))
        placed = prefix_sums(parts, ["k", "p"], "one", "pos")
        offsets = placed.groupBy("k").agg(F.min("pos").alias("first"), F.sum(F.size("items")).alias("n"))
        return offsets, placed.select("pos", "k", "p", "items")


def counting_sort(rows: DataFrame, key: str, group: str, order: list[str]) -> DataFrame:
    """``pos`` of each row in the stable order by ``key``, then ``group``, then ``order``: counts by key and group, summed up, and ranks within both."""
    counts = rows.groupBy(key, group).agg(F.count("*").alias("n"))
    begins = prefix_sums(counts, [key, group], "n", "begin").select(key, group, "begin")
    own = F.row_number().over(Window.partitionBy(key, group).orderBy(*order)) - 1
    return rows.withColumn("_own", own).join(begins, [key, group]).withColumn("pos", F.col("_own") + F.col("begin")).drop("_own", "begin")


def ordered_drain(pairs: DataFrame) -> DataFrame:
    """Of ``pairs(v, color, rank, pos)``, each vertex once, by its first pair, numbered within its colour: ``at``."""
    first = pairs.groupBy("v", "color").agg(F.min(F.struct("rank", "pos")).alias("first"))
    sizes = first.groupBy("color").agg(F.count("*").alias("n"))
    begins = prefix_sums(sizes, ["color"], "n", "begin").select("color", "begin")
    from chroma_rounds.operators.ordering import positions

    placed = positions(first.select("v", "color", "first.rank", "first.pos"), ["color", "rank", "pos"], "all")
    return placed.join(F.broadcast(begins), "color").select("color", (F.col("all") - F.col("begin")).alias("at"), "v", "rank", "pos")


def priority_write(held: DataFrame, offered: DataFrame) -> DataFrame:
    """v, prio: the smaller of what ``held(v, prio)`` has and what ``offered(v, prio)`` brings."""
    return held.unionByName(offered).groupBy("v").agg(F.min("prio").alias("prio"))


def fresh_pairs(pairs: DataFrame, priorities: DataFrame) -> DataFrame:
    """The ``pairs(v, prio)`` that still are their vertex's priority."""
    return pairs.join(priorities, ["v", "prio"]).distinct()


def traces(order: DataFrame) -> DataFrame:
    """trace of each row of ``order(i, stolen)``: a new one begins at each stolen row."""
    return order.withColumn("trace", F.sum(F.col("stolen").cast("int")).over(Window.orderBy("i")))


def flattened_log(nodes: DataFrame) -> DataFrame:
    """pos, node of a log tree ``nodes(node, left, right, size)`` in its serial order: left subtree, right subtree, node.

    From the root down, a node's last place is known; its right subtree ends one before it,
    and its left subtree before that.
    """
    spark = nodes.sparkSession
    nodes.createOrReplaceTempView("_log_nodes")
    return spark.sql(
        """with recursive t(node, last) as (
             select node, size - 1 from _log_nodes where node not in (select coalesce(left, -1) from _log_nodes union select coalesce(right, -1) from _log_nodes)
             union all
             select c.node, case when c.node = n.right then t.last - 1 else t.last - 1 - coalesce(r.size, 0) end
             from t join _log_nodes n on n.node = t.node join _log_nodes c on c.node in (n.left, n.right) left join _log_nodes r on r.node = n.right)
           select last as pos, node from t"""
    )


def log_height(nodes: DataFrame) -> DataFrame:
    """height of a log tree ``nodes(node, left, right, size)``: nodes on its longest way down."""
    nodes.createOrReplaceTempView("_log_nodes")
    return nodes.sparkSession.sql(
        """with recursive t(node, h) as (
             select node, 1 from _log_nodes where node not in (select coalesce(left, -1) from _log_nodes union select coalesce(right, -1) from _log_nodes)
             union all select c.node, t.h + 1 from t join _log_nodes n on n.node = t.node join _log_nodes c on c.node in (n.left, n.right))
           select max(h) as height from t"""
    )


def ordered_vectors(rows: DataFrame, traces: int) -> DataFrame:
    """k, trace, seq, v of ``rows(v, color, rank)``: each trace, a range of ranks, keeps the items of a colour in rank order."""
    top = rows.agg(F.max("rank")).head()[0] or 0
    own = rows.withColumn("trace", F.expr(f"cast(rank * {traces} div {top + 1} as int)"))
    return own.select(F.col("color").alias("k"), "trace", (F.row_number().over(Window.partitionBy("color", "trace").orderBy("rank", "v")) - 1).alias("seq"), "v")
