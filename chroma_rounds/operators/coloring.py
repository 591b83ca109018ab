"""Deterministic colourings: by priorities in parallel, and the variants around them.

A vertex takes the smallest colour that none of its neighbours of higher priority has,
once they all have one. That is the greedy colouring in priority order, found in as many
steps as the longest chain of falling priorities has vertices.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.graph import DataGraph, ListedGraph
from chroma_rounds.operators import lists as passes
from chroma_rounds.operators.ordering import prefix_sums
from chroma_rounds.plans.store import discard, stored


#: After so many steps, what is open is coloured in one task if it has at most these vertices; edges pass through it in order.
STEPS_BEFORE_TAIL = 32
TAIL_VERTICES = 1_000_000


def least_free(used: Column) -> Column:
    """The smallest number from 0 that an array of colours lacks."""
    return F.array_min(F.array_except(F.sequence(F.lit(0), F.size(used)), used))


def priorities(g: DataGraph, order: str = "lf", seed: int = 42) -> DataFrame:
    """v and a struct ``p``; smaller comes first. lf: largest degree, llf: largest log-degree with ties at random, random, id."""
    deg = g.degrees()
    draw = F.md5(F.concat_ws(":", F.lit(seed), F.col("v").cast("string")))
    blank = F.lit("")
    p = {"lf": (-F.col("deg"), blank), "llf": (-F.floor(F.log2(F.col("deg") + 1)).cast("long"), draw), "random": (F.lit(0).cast("long"), draw), "id": (F.lit(0).cast("long"), blank)}[order]
    return deg.select("v", F.struct(p[0].alias("a"), p[1].alias("b"), F.col("v").alias("c")).alias("p"))


def colored_in_order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """v, color from rows (v, u, used) in the order of ``v``: predecessors that are still open, one a row, and in one row the colours of the others."""
    color: dict = {}
    last, taken = None, set()

    def least() -> int:
        return next(k for k in range(len(taken) + 1) if k not in taken)

    for batch in batches:
        done = []
        for v, u, used in zip(*(x.to_pylist() for x in batch.columns), strict=True):
            if v != last:
                if last is not None:
                    color[last] = least()
                    done.append(last)
                last, taken = v, set()
            if u is not None:
                taken.add(color[u])
            taken.update(used or ())
        yield pa.RecordBatch.from_arrays([pa.array(done, pa.int64()), pa.array([color[v] for v in done], pa.int32())], names=["v", "color"])
    if last is not None:
        yield pa.RecordBatch.from_arrays([pa.array([last], pa.int64()), pa.array([least()], pa.int32())], names=["v", "color"])


def tail_colors(state: DataFrame, after: DataFrame, prio: DataFrame) -> DataFrame:
    """v, color of the open vertices of ``state(v, open, used)``, in one task and in the order of ``prio``."""
    p = state.join(prio, "v").select("v", "p", "used")
    waits = after.join(state.select(F.col("v").alias("src")), "src").join(p.select(F.col("v").alias("dst"), "p"), "dst")
    rows = p.select("p", "v", F.lit(None).cast("long").alias("u"), "used").unionByName(waits.select("p", F.col("dst").alias("v"), F.col("src").alias("u"), F.lit(None).cast("array<int>").alias("used")))
    rows = rows.repartition(1).sortWithinPartitions("p").select(F.col("v").cast("long"), F.col("u").cast("long"), "used")
    return rows.mapInArrow(colored_in_order, "v bigint, color int")


def color_by_priority(pairs: DataFrame, prio: DataFrame, most_steps: int = 100_000) -> DataFrame:
    """v, color for ``pairs(src, dst)`` in both directions and ``prio(v, p)``.

    A vertex keeps the number of open predecessors and the colours it may not take; only
    vertices coloured in a step send to their successors. The end of a long chain of steps
    runs in one task.
    """
    a, b = prio.select(F.col("v").alias("src"), F.col("p").alias("ps")), prio.select(F.col("v").alias("dst"), F.col("p").alias("pd"))
    after = stored(pairs.join(a, "src").join(b, "dst").filter("ps < pd").select("src", "dst"), "coloring-edges")
    waits = after.groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("open"))
    state = stored(prio.select("v").join(waits, "v", "left").select("v", F.coalesce("open", F.lit(0)).alias("open"), F.array().cast("array<int>").alias("used")), "coloring-open")
    done: list[DataFrame] = []
    for step in range(most_steps):
        if step == STEPS_BEFORE_TAIL and state.count() <= TAIL_VERTICES:
            done.append(stored(tail_colors(state, after, prio), "coloring-tail"))
            break
        ready = stored(state.filter("open = 0").select("v", least_free(F.col("used")).alias("color")), "coloring-ready")
        done.append(ready)
        sent = ready.join(after, F.col("v") == F.col("src")).groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("n"), F.collect_set("color").alias("c"))
        state = state.filter("open > 0").join(sent, "v", "left").select("v", (F.col("open") - F.coalesce("n", F.lit(0))).alias("open"), F.array_union("used", F.coalesce("c", F.array().cast("array<int>"))).alias("used"))
        state = stored(state, "coloring-open")
        if state.isEmpty():
            break
        if len(done) >= 8:
            done = [stored(_union(done), "coloring-done")]
    return _union(done)


def painted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """v, color of a pass over lists: each vertex takes the least colour that none of its neighbours has so far."""
    place, color = None, np.empty(0, np.int32)
    top, turn, stamp = 0, 0, np.full(64, -1)

    def put(v, values):
        nonlocal place, color, top
        if place is None:
            place, color = passes.places(v), values[0] + 1
        else:
            color[place(v)] = values[0] + 1
        top = max(top, int(color.max()))

    for _, rows in passes.split_pass(batches, 1, put):
        near, ends = passes.unpacked(rows.column(2))
        near, own, ends = place(near), place(rows.column(0).to_numpy()), ends.tolist()
        if top + 2 > len(stamp):
            stamp = np.full(2 * top + 2, -1)
        for k, v in enumerate(own.tolist()):
            # Slot 0 is of vertices without a colour; the one after the highest colour is free.
            stamp[color[near[ends[k] : ends[k + 1]]]] = turn
            free = int((stamp[1 : top + 2] != turn).argmax()) + 1
            color[v] = free
            turn += 1
            if free > top:
                top = free
                if top + 2 > len(stamp):
                    stamp = np.append(stamp, np.full(len(stamp), -1))
        yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(color[own] - 1, pa.int32())], names=["v", "color"])


def color_lists(lists: DataFrame, prio: DataFrame) -> DataFrame:
    """As ``color_by_priority``, from neighbour lists: vertices pass in the order of ``prio(v, p)``, a block of lists at a time."""
    rows = prefix_sums(prio.join(lists.select("v", "deg"), "v"), ["p"], "deg", "at")
    rows = stored(rows.select("v", "at", F.floor(F.col("at") / passes.PASS_PAIRS).cast("int").alias("block")), "coloring-order")
    near = passes.dealt(lists, rows, ["near"], rows.count())
    none = rows.select("v", F.lit(-1).alias("color"))
    done: list[DataFrame] = []
    for block in range((rows.agg(F.max("block")).head()[0] or 0) + 1):
        mine = near.filter(F.col("block") == block).drop("block")
        done.append(stored(passes.passed(none, done, mine, painted, "v bigint, color int"), "coloring-pass"))
    discard(near)
    return _union(done)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def color_graph(g: DataGraph, order: str = "lf", seed: int = 42, model: str = "simple") -> DataFrame:
    """v, color of a valid colouring with at most one colour more than the largest degree."""
    prio = priorities(g, order, seed)
    if model == "simple" and isinstance(g, ListedGraph) and g.lists.count() <= passes.PASS_VERTICES:
        return color_lists(g.lists, prio)
    return color_by_priority(g.conflicts(model), prio)


def greedy_color(g: DataGraph, most_edges: int = 2_000_000) -> DataFrame:
    """The serial greedy colouring by falling degree, in one task; for graphs up to ``most_edges`` (a reference for tests)."""
    n = g.edges.count()
    if n > most_edges:
        raise ValueError(f"{n} edges; the serial colouring takes {most_edges}")
    rows = g.degrees().join(g.edges.groupBy(F.col("src").alias("v")).agg(F.collect_list("dst").alias("near")), "v", "left").withColumn("_one", F.lit(1))

    def run(pdf):
        import pandas as pd

        color: dict = {}
        for _, r in pdf.sort_values(["deg", "v"], ascending=[False, True]).iterrows():
            used = {color[u] for u in (r["near"] if r["near"] is not None else ()) if u in color}
            color[r["v"]] = next(k for k in range(len(used) + 1) if k not in used)
        return pd.DataFrame({"v": list(color), "color": list(color.values())})

    return rows.groupBy("_one").applyInPandas(run, "v long, color int")


def iterated_greedy(g: DataGraph, coloring: DataFrame, class_order: str = "reverse") -> DataFrame:
    """Greedy again, class by class in another order (``reverse`` or by falling ``size``): never more colours than before."""
    sizes = coloring.groupBy("color").agg(F.count("*").alias("n"))
    key = -F.col("color") if class_order == "reverse" else -F.col("n")
    prio = coloring.join(F.broadcast(sizes), "color").select("v", F.struct(key.cast("long").alias("a"), F.col("color").alias("b"), F.col("v").alias("c")).alias("p"))
    return color_by_priority(g.conflicts(), prio)


def bipartite_color(g: DataGraph, side: Column) -> DataFrame:
    """Two colours by a known side of each vertex."""
    return g.vertices.select("v", side.cast("int").alias("color"))


def split_colors(coloring: DataFrame, chi: int, seed: int = 42) -> DataFrame:
    """Colours split until there are ``chi``: each time, members of the largest class drawn by md5 get a new one.

    Only class sizes come to the driver. A class of one vertex isn't split.
    """
    out = coloring
    for new in range(coloring.agg(F.max("color")).head()[0] + 1, chi):
        big = out.groupBy("color").agg(F.count("*").alias("n"), F.max("v").alias("top")).orderBy(F.desc("n"), "color").head()
        if big["n"] < 2:
            break
        odd = F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.lit(new), F.col("v").cast("string"))), 1, 1) < "8"
        moves = (F.col("color") == big["color"]) & ((odd & (F.col("v") != big["top"])))
        out = stored(out.withColumn("color", F.when(moves, F.lit(new)).otherwise(F.col("color")).cast("int")), "coloring-split")
    return out


def color_stats(coloring: DataFrame) -> DataFrame:
    """color, n, and the class's share of all vertices in thousandths."""
    n = coloring.count()
    return coloring.groupBy("color").agg(F.count("*").alias("n")).withColumn("permille", F.expr(f"n * 1000 div {max(1, n)}"))


def violations(pairs: DataFrame, coloring: DataFrame) -> DataFrame:
    """src, dst of pairs of one colour."""
    a, b = coloring.select(F.col("v").alias("src"), F.col("color").alias("a")), coloring.select(F.col("v").alias("dst"), F.col("color").alias("b"))
    return pairs.join(a, "src").join(b, "dst").filter("a = b").select("src", "dst")
