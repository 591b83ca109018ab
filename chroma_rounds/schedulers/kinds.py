"""The schedulers by name."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.graph import DataGraph
from chroma_rounds.operators.coloring import STEPS_BEFORE_TAIL, TAIL_VERTICES, color_graph
from chroma_rounds.schedulers.rounds import RunResult, run_live, run_rounds
from chroma_rounds.updates.spec import Update

#: Up to so many pairs of waiting neighbours, their chains are walked in one task from the start.
FEW_PAIRS = 1_000_000


def run_chromatic(g: DataGraph, update: Update, seeds: DataFrame | None = None, coloring: DataFrame | None = None, **options) -> RunResult:
    """Dynamic rounds over the colours of a colouring."""
    return run_rounds(g, update, g.vertices if seeds is None else seeds, color_graph(g) if coloring is None else coloring, **options)


def run_static(g: DataGraph, update: Update, coloring: DataFrame | None = None, *, rounds: int) -> RunResult:
    """All vertices in each of a number of rounds."""
    return run_chromatic(g, update, None, coloring, static=True, max_rounds=rounds)


def run_ordered(g: DataGraph, update: Update, seeds: DataFrame | None = None, coloring: DataFrame | None = None, **options) -> RunResult:
    """As ``run_chromatic``, with a rank for each update that is that of the serial schedule, so that ``reducers`` needn't commute."""
    return run_chromatic(g, update, seeds, coloring, ordered=True, **options)


def run_bsp(g: DataGraph, update: Update, seeds: DataFrame | None = None, **options) -> RunResult:
    """All active vertices at once, from the state of the round's start."""
    return run_rounds(g, update, g.vertices if seeds is None else seeds, g.vertices.select("v", F.lit(0).alias("color")), old_state=True, **options)


def levels(active: DataFrame, pairs: DataFrame, key: DataFrame) -> DataFrame:
    """v, step: the longest chain of falling ``key(v, p)`` among neighbours that are active.

    Vertices that are smallest among the waiting neighbours run side by side; that is the
    serial run in the order of the keys.
    """
    ids = active.select("v")
    near = pairs.join(ids.withColumnRenamed("v", "src"), "src").join(ids.withColumnRenamed("v", "dst"), "dst").select("src", "dst")
    return longest_chains(near, key.join(ids, "v"))


def levels_in_order(base: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """v, step from rows (v, u) in the order of ``v``, with one predecessor a row: one more than the latest predecessor, ``base`` without any."""

    def run(batches):
        step: dict = {}
        last = None
        for batch in batches:
            done = []
            for v, u in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if v != last:
                    done += [] if last is None else [last]
                    last, step[v] = v, base
                if u is not None:
                    step[v] = max(step[v], step[u] + 1)
            yield pa.RecordBatch.from_arrays([pa.array(done, pa.int64()), pa.array([step[v] for v in done], pa.int32())], names=["v", "step"])
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([last], pa.int64()), pa.array([step[last]], pa.int32())], names=["v", "step"])

    return run


def tail_levels(open_: DataFrame, after: DataFrame, key: DataFrame, base: int) -> DataFrame:
    """v, step of the open vertices, whose least step is ``base``, in one task and in the order of the keys."""
    p = open_.select("v").join(key, "v").select("v", "p")
    waits = after.join(open_.select(F.col("v").alias("src")), "src").join(p.select(F.col("v").alias("dst"), "p"), "dst")
    rows = p.select("p", "v", F.lit(None).cast("long").alias("u")).unionByName(waits.select("p", F.col("dst").alias("v"), F.col("src").alias("u")))
    return rows.repartition(1).sortWithinPartitions("p").select(F.col("v").cast("long"), F.col("u").cast("long")).mapInArrow(levels_in_order(base), "v bigint, step int")


def longest_chains(pairs: DataFrame, key: DataFrame, most_steps: int = 100_000) -> DataFrame:
    """v, step for each vertex of ``key(v, p)``: 0 without smaller neighbours, else one more than the latest of them.

    A graph of few pairs, or the end of long chains, is walked in one task.
    """
    from chroma_rounds.plans.store import stored

    a, b = key.select(F.col("v").alias("src"), F.col("p").alias("ps")), key.select(F.col("v").alias("dst"), F.col("p").alias("pd"))
    after = stored(pairs.join(a, "src").join(b, "dst").filter("ps < pd").select("src", "dst"), "levels-edges")
    tail_at = 0 if after.count() <= FEW_PAIRS else STEPS_BEFORE_TAIL
    open_ = stored(key.select("v").join(after.groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("n")), "v", "left").select("v", F.coalesce("n", F.lit(0)).alias("n")), "levels-open")
    out = []
    for step in range(most_steps):
        if step == tail_at and open_.count() <= TAIL_VERTICES:
            out.append(stored(tail_levels(open_, after, key, step), "levels-tail"))
            break
        ready = open_.filter("n = 0").select("v")
        out.append(ready.withColumn("step", F.lit(step)))
        sent = ready.join(after, F.col("v") == F.col("src")).groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("m"))
        open_ = stored(open_.filter("n > 0").join(sent, "v", "left").select("v", (F.col("n") - F.coalesce("m", F.lit(0))).alias("n")), "levels-open")
        if open_.isEmpty():
            break
    from chroma_rounds.schedulers.rounds import united

    return united(out)


def drawn_order(vertices: DataFrame, seed: int, round_: int) -> DataFrame:
    """v, p: the order that a run with locks happens to take, drawn by md5."""
    return vertices.select("v", F.struct(F.md5(F.concat_ws(":", F.lit(seed).cast("string"), F.lit(round_).cast("string"), F.col("v").cast("string"))).alias("a"), F.col("v").alias("b")).alias("p"))


def run_locks(g: DataGraph, update: Update, seeds: DataFrame | None = None, *, seed: int = 1, mutex: bool = False, **options) -> RunResult:
    """Rounds in drawn orders, as locks would let happen: some serial order, another for each ``seed``.

    A vertex waits for all waiting neighbours before it in the order; with ``mutex``, whose
    locks exclude one another around common neighbours too, also for those at two steps.
    The state is the same either way, the number of steps is not.
    """
    pairs = g.conflicts("full" if mutex else "simple")
    steps = lambda active, r: levels(active, pairs, drawn_order(active, seed, r))
    return run_rounds(g, update, g.vertices if seeds is None else seeds, g.vertices.select("v", F.lit(0).alias("color")), steps_of=steps, **options)


def run_sweep_locks(g: DataGraph, update: Update, seeds: DataFrame | None = None, *, max_rounds: int, carry: str = "same_round") -> RunResult:
    """Flags scanned in ascending id; an activated vertex further on still runs in the same sweep, or with ``carry="next_round"`` in the next."""
    key = g.vertices.select("v", F.struct("v").alias("p"))
    return run_live(g, update, g.vertices if seeds is None else seeds, longest_chains(g.conflicts(), key), max_rounds=max_rounds, carry=carry)


def run_sweep_colors(g: DataGraph, update: Update, seeds: DataFrame | None = None, coloring: DataFrame | None = None, *, max_rounds: int, carry: str = "same_round") -> RunResult:
    """Flags scanned colour by colour, without locks."""
    coloring = color_graph(g) if coloring is None else coloring
    return run_live(g, update, g.vertices if seeds is None else seeds, coloring.select("v", F.col("color").alias("step")), max_rounds=max_rounds, carry=carry)


def run_peeling(g: DataGraph, update: Update, seeds: DataFrame | None = None, **options) -> RunResult:
    """Each round runs, by levels of ascending ids, the active vertices: repeated independent sets of what is active."""
    key = lambda active: active.select("v", F.struct("v").alias("p"))
    steps = lambda active, r: levels(active, g.conflicts(), key(active))
    return run_rounds(g, update, g.vertices if seeds is None else seeds, g.vertices.select("v", F.lit(0).alias("color")), steps_of=steps, **options)


def run_serial(g: DataGraph, update: Update, seeds: DataFrame | None = None, coloring: DataFrame | None = None, *, max_rounds: int | None = None) -> RunResult:
    """The order of a queue: with ``coloring``, sorted by colour in each round.

    For a plain queue, levels of the queue's order within a round stand for the serial run.
    """
    if coloring is not None:
        return run_ordered(g, update, seeds, coloring, max_rounds=max_rounds)
    one = g.vertices.select("v", F.lit(0).alias("color"))
    steps = lambda active, r: levels(active, g.conflicts(), active.select("v", F.struct("prio", "pos", "v").alias("p")))
    return run_rounds(g, update, g.vertices if seeds is None else seeds, one, steps_of=steps, ordered=True, max_rounds=max_rounds)


