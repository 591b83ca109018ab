"""The data graph: vertices and both directions of every edge, as two DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class DataGraph:
    """``vertices(v, ...)`` and ``edges(src, dst, w)``; edges without loops, distinct, both directions."""

    vertices: DataFrame
    edges: DataFrame

    def degrees(self) -> DataFrame:
        """v, deg; isolated vertices have 0."""
        deg = self.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))
        return self.vertices.select("v").join(deg, "v", "left").select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))

    def n_edges(self) -> int:
        """How many edges there are, both directions counted."""
        return self.edges.count()

    def with_state(self, **state: str) -> DataGraph:
        """The graph with further columns by name; formulas see ``v`` and ``deg``."""
        wide = self.vertices.join(self.degrees(), "v")
        return DataGraph(wide.select(*self.vertices.columns, *[F.expr(e).alias(n) for n, e in state.items()]), self.edges)

    def conflicts(self, model: str = "simple") -> DataFrame:
        """src, dst of pairs that must not run side by side: neighbours, or for ``full`` also vertices with a common neighbour; ``none`` has no pairs."""
        near = self.edges.select("src", "dst")
        if model == "simple":
            return near
        if model == "none":
            return near.limit(0)
        if model != "full":
            raise ValueError(model)
        far = near.alias("a").join(near.alias("b"), F.col("a.dst") == F.col("b.src")).select(F.col("a.src").alias("src"), F.col("b.dst").alias("dst"))
        return near.union(far.filter("src <> dst")).distinct()

    def csr(self) -> DataFrame:
        """v, first, targets: sorted neighbour arrays and where each begins in their concatenation."""
        from chroma_rounds.operators.ordering import prefix_sums

        rows = self.vertices.select("v").join(self.edges.groupBy(F.col("src").alias("v")).agg(F.sort_array(F.collect_list("dst")).alias("targets")), "v", "left")
        rows = rows.select("v", F.coalesce("targets", F.array().cast("array<bigint>")).alias("targets"), F.size(F.coalesce("targets", F.array().cast("array<bigint>"))).cast("long").alias("n"))
        return prefix_sums(rows, ["v"], "n", "first").select("v", "first", "targets")


@dataclass(frozen=True)
class SharedGraph(DataGraph):
    """A graph whose neighbours are vertices with a common key, and ``members(v, key)``, which may repeat."""

    members: DataFrame

    def csr(self) -> DataFrame:
        """As of any graph; neighbours are read off the keys' lists of members, so no pair is a row anywhere."""
        from chroma_rounds.operators.shared_keys import csr_of_members

        rows = csr_of_members(self.members)
        return super().csr() if rows is None else rows

    def listed(self) -> ListedGraph:
        """The same graph with stored lists; they are made of the keys, and the weight is how many keys two vertices share."""
        from chroma_rounds.operators.lists import as_edges, lists_of_members
        from chroma_rounds.plans.store import stored

        lists = stored(lists_of_members(self.members), "graph-lists", codec="zstd")
        return ListedGraph(lists.select("v"), lists.select("v", "near", "w").mapInArrow(as_edges, "src bigint, dst bigint, w bigint"), lists)


@dataclass(frozen=True)
class ListedGraph(DataGraph):
    """A graph with ``lists(v, deg, near, w)``, a row for each vertex, of which each has neighbours; see ``operators/lists.py``."""

    lists: DataFrame

    def degrees(self) -> DataFrame:
        return self.lists.select("v", "deg")

    def n_edges(self) -> int:
        return self.lists.agg(F.coalesce(F.sum("deg"), F.lit(0))).head()[0]


def from_csr(csr: DataFrame) -> DataGraph:
    pairs = csr.select(F.col("v").alias("src"), F.explode("targets").alias("dst"))
    return DataGraph(csr.select("v"), pairs.withColumn("w", F.lit(1).cast("long")))


def from_pairs(pairs: DataFrame) -> DataGraph:
    """A graph of ``pairs(src, dst, w)`` in any direction: loops go, weights of equal pairs add up, vertices are the ends."""
    one = pairs.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), F.col("w").cast("long").alias("w")).filter("a <> b").groupBy("a", "b").agg(F.sum("w").alias("w"))
    both = one.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w").unionByName(one.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w"))
    return DataGraph(both.select(F.col("src").alias("v")).distinct(), both)


def relabelled(g: DataGraph) -> DataGraph:
    """Vertices renumbered from 0 in their order."""
    from chroma_rounds.operators.ordering import positions

    names = positions(g.vertices.select("v"), ["v"], "new")
    a, b = names.select(F.col("v").alias("src"), F.col("new").alias("s")), names.select(F.col("v").alias("dst"), F.col("new").alias("d"))
    edges = g.edges.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "w")
    vertices = g.vertices.join(names, "v").drop("v").withColumnRenamed("new", "v")
    return DataGraph(vertices, edges)
