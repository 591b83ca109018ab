"""Rounds of updates over steps that are free of conflicts.

A round drains the active set; its steps run one after the other, each updating all its
vertices at once from state that earlier steps of the round have written. A vertex that
is activated while it waits in a later step of the same round is absorbed; any other goes
to the next round, once.

At its start a round gathers its working set: the active vertices with their state, and
their edges with the state at the other end. Each step then reads that set and what
earlier steps of the round have written, and writes its own rows. State is a stored base
with the rows of later rounds on top; they are merged into a new base when they have
become many. So steps cost what is active, and a round reads edges and state once, in a
sparse round of a large graph only the blocks that hold what it needs.

On a graph with stored lists, a dense round gathers no working set: steps in a row whose
lists fit in a block of a pass run in one task, a larger step by itself.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chroma_rounds.functions.dialect import SPARK
from chroma_rounds.graph import DataGraph, ListedGraph
from chroma_rounds.operators import lists as passes
from chroma_rounds.operators.ordering import positions
from chroma_rounds.operators.reducers import Reducer, fold
from chroma_rounds.plans.store import discard, stored
from chroma_rounds.updates.compiled import program
from chroma_rounds.updates.spec import Update

#: From this share of active vertices on, edges and state are read whole.
DENSE = 0.10
#: Up to so many active vertices, their ids are broadcast and only the blocks that they need are read.
FEW = 100_000
#: About how many vertices a block of stored state and edges holds, and the most blocks there are.
BLOCK_ROWS = 200_000
MOST_BLOCKS = 4_096
#: A step of up to so many rows, and up to ten times as many that the round wrote before, runs in one task without a shuffle.
SMALL_STEP = 100_000
#: Rows over the base that are merged into it, as a share of all vertices, and so many rounds' rows at the latest.
MERGE = 1.0
MOST_DELTAS = 8


@dataclass
class RunResult:
    """``state(v, ...)``; ``log(round, step, v[, rank])``, a row an update; ``modes(round, active, mode)``.

    ``reads(round, edges, vertices)``: rows of stored edges and state that a round reads.
    ``reducers``: final values of global variables by name.
    """

    state: DataFrame
    log: DataFrame
    modes: list[tuple[int, int, str]]
    reads: list[tuple[int, int, int]] = field(default_factory=list)
    reducers: dict[str, Any] = field(default_factory=dict)
    #: round, entries in the bags at its end, distinct vertices of these, with ``dedupe="drain"``.
    drained: list[tuple[int, int, int]] = field(default_factory=list)


def united(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def in_one_task(df: DataFrame) -> DataFrame:
    """Few rows in one partition; joins of such tables and sums over them need no exchange."""
    return df.coalesce(1).hint("merge")


def started(g: DataGraph, update: Update) -> DataFrame:
    """v and start state."""
    wide = g.vertices.join(g.degrees(), "v")
    return wide.select("v", *[F.expr(e).alias(n) for n, e in update.start(SPARK).items()])


class State:
    """Values of all vertices: a base in blocks, and the rows that later rounds have put over it."""

    def __init__(self, rows: DataFrame, names: list[str], n_rows: int, block_rows: int):
        self.names, self.n_rows = names, n_rows
        self.blocks = max(1, min(MOST_BLOCKS, n_rows // block_rows))
        self.base = self.laid_out(rows)
        self.sizes = {r["block"]: r["n"] for r in self.base.groupBy("block").agg(F.count("*").alias("n")).collect()} if self.blocks > 1 else {0: n_rows}
        self.over: list[tuple[DataFrame, int]] = []

    def block(self, key: str) -> Column:
        return F.pmod(F.xxhash64(key), F.lit(self.blocks)).cast("int")

    def laid_out(self, rows: DataFrame, key: str = "v", label: str = "run-state") -> DataFrame:
        return stored(rows.withColumn("block", self.block(key)), label, by=["block"] if self.blocks > 1 else None)

    def needed(self, ids: DataFrame, key: str) -> list[int] | None:
        """The blocks that hold ``ids``; None for all."""
        return None if self.blocks == 1 else [r["block"] for r in ids.select(self.block(key).alias("block")).distinct().collect()]

    def now(self, blocks: list[int] | None = None) -> DataFrame:
        """v and its values, of all blocks or of some."""
        some = lambda df: df if blocks is None else df.filter(F.col("block").isin(blocks))
        base = some(self.base).select("v", *self.names)
        if not self.over:
            return base
        rows = united([df.select("v", *self.names, F.lit(k).alias("turn")) for k, (df, _) in enumerate(self.over)])
        rows = some(rows.withColumn("block", self.block("v"))) if blocks is not None else rows
        late = rows.groupBy("v").agg(F.max_by(F.struct(*self.names), "turn").alias("late")) if len(self.over) > 1 else rows.select("v", F.struct(*self.names).alias("late"))
        hit = F.col("late").isNotNull()
        return base.join(late, "v", "left").select("v", *[F.when(hit, F.col(f"late.{n}")).otherwise(F.col(n)).alias(n) for n in self.names])

    def put(self, rows: DataFrame, n: int) -> None:
        """``rows(v, ...)`` of a round, ``n`` of them, take the place of older ones."""
        self.over.append((rows.select("v", *[F.col(x).cast(self.base.schema[x].dataType).alias(x) for x in self.names]), n))
        if len(self.over) >= MOST_DELTAS or sum(k for _, k in self.over) >= MERGE * self.n_rows:
            old, merged = self.base, self.laid_out(self.now())
            self.base, self.over = merged, []
            discard(old)

    def read(self, blocks: list[int] | None) -> int:
        own = self.n_rows if blocks is None else sum(self.sizes.get(b, 0) for b in blocks)
        return own + sum(n for _, n in self.over)


def in_passes(counts: Mapping[int, int]) -> dict[int, int]:
    """Block of each step of ``counts(step -> pairs)``: steps in a row with up to ``PASS_PAIRS`` together."""
    blocks, block, held = {}, 0, 0
    for step in sorted(counts):
        if held and held + counts[step] > passes.PASS_PAIRS:
            block, held = block + 1, 0
        blocks[step] = block
        held += counts[step]
    return blocks


def run_rounds(
    g: DataGraph,
    update: Update,
    seeds: DataFrame,
    coloring: DataFrame,
    *,
    max_rounds: int | None = None,
    max_updates: int | None = None,
    activation: str = "hybrid",
    density: float = DENSE,
    static: bool = False,
    ordered: bool = False,
    steps_of: Callable[[DataFrame, int], DataFrame] | None = None,
    old_state: bool = False,
    reducers: Mapping[str, tuple[str, Reducer]] | None = None,
    drawn: int = 1,
    dedupe: str = "flag",
    block_rows: int = BLOCK_ROWS,
) -> RunResult:
    """Runs ``update`` from ``seeds(v)`` until nothing is active or a budget is spent.

    ``coloring(v, color)`` gives the steps; with ``steps_of``, which gets the active set and
    the round, each round has steps of its own. ``static``: all seeds run in every round.
    ``ordered``: updates carry ranks, equal in every run, and the next round's order within
    a step follows the first activation. ``old_state``: steps see the state of the round's
    start. ``activation``: ``bitmap`` reads state whole, ``bags`` by what is active, and
    ``hybrid`` goes by ``density``.

    ``dedupe``: ``flag`` puts a vertex into the next bags once; ``drain`` puts one entry for
    each activation there and removes repeats when the bags are drained, which gives the
    same run.

    ``reducers``: name -> formula over ``v``, ``round``, old (``o_x``) and new state of an
    update, and the reducer that its values are merged by: in rank order in ordered runs,
    else in an order drawn for ``drawn``, as workers would happen to come.
    """
    spark = g.vertices.sparkSession
    names = update.state()
    colors = stored(coloring.select("v", F.col("color").cast("int").alias("color")), "run-colors")
    n_all = colors.count()
    state = State(started(g, update).join(colors.select("v"), "v", "left_semi"), names, n_all, block_rows)
    steps_run = program(update) if isinstance(g, ListedGraph) and n_all <= passes.PASS_VERTICES and not old_state else None
    if any(state.base.schema[n].dataType.simpleString() not in ("int", "bigint") for n in names):
        steps_run = None
    edges, n_edges, all_edges = None, {}, g.n_edges() if steps_run is not None else 0
    values = {k: None for k in reducers or {}}

    active = seeds.select("v").distinct().join(colors, "v").withColumn("step", F.col("color"))
    active = positions(active, ["v"], "pos") if ordered else active.withColumn("pos", F.lit(0).cast("long"))
    active = active.withColumn("prio", F.lit(-1).cast("long"))
    seeds_of_all = active = stored(active, "run-active") if static else active
    logs, modes, reads, done, r, used = [], [], [], 0, 0, []
    drained: list[tuple[int, int, int]] = []
    while max_rounds is None or r < max_rounds:
        if steps_of is not None:
            active = stored(active, "run-active")
            active = active.drop("step").join(steps_of(active, r), "v")
        if ordered:
            active = positions(active, ["step", "prio", "pos"] if steps_of is None else ["prio", "pos"], "rank").withColumn("rank", F.col("rank") + done)
        else:
            active = active.withColumn("rank", F.lit(None).cast("long"))
        active = active.select("v", "color", "step", "rank")
        olds = [F.col(n).alias(f"o_{n}") for n in names]
        if state.blocks > 1:
            active = own = stored(active, "run-active")
        else:
            own = stored(state.now().select("v", *olds).join(active, "v").sortWithinPartitions("step"), "run-own")
            active = own.select("v", "color", "step", "rank")
        discard(*used)
        counts = {x["step"]: x["n"] for x in active.groupBy("step").agg(F.count("*").alias("n")).collect()}
        total = sum(counts.values())
        if not total:
            break
        dense = activation == "bitmap" or activation == "hybrid" and total >= density * n_all
        modes.append((r, total, "bitmap" if dense else "bags"))
        few = not dense and total <= FEW
        ids = F.broadcast(active) if few else active
        blocks = state.needed(active, "v") if few else None
        if state.blocks > 1:
            own = stored(state.now(blocks).select("v", *olds).join(ids, "v").sortWithinPartitions("step"), "run-own")
        listed = steps_run is not None and dense
        if edges is None and not listed:
            edges = state.laid_out(g.edges.select("src", "dst", "w"), "src", "run-edges")
            n_edges = {x["block"]: x["n"] for x in edges.groupBy("block").agg(F.count("*").alias("n")).collect()}
        near = g.edges if listed else edges if blocks is None else edges.filter(F.col("block").isin(blocks))
        near = near.select(F.col("src").alias("v"), F.col("dst").alias("u"), "w").join(ids.select("v", "step"), "v")
        waits = active.select(F.col("v").alias("u"), F.col("step").alias("ustep"))
        near = near.join(F.broadcast(waits) if few else waits, "u", "left")
        far = None
        if few and state.blocks > 1:
            near = stored(near, "run-near")
            far = state.needed(near, "u")
        before = state.now()
        pairs = near.join(state.now(far).select(F.col("v").alias("u"), *[F.col(n).alias(f"n_{n}") for n in names]), "u")
        if listed:
            by_step = own.select("v", "step").join(g.degrees(), "v").groupBy("step").agg(F.sum("deg").alias("n"))
        else:
            pairs = stored(pairs.sortWithinPartitions("step"), "run-pairs")
            by_step = pairs.groupBy("step").agg(F.count("*").alias("n"))
        n_pairs = {x["step"]: x["n"] for x in by_step.collect()}
        # What is read after the round mustn't hold its state.
        links = near if listed else pairs
        reads.append((r, all_edges if listed else sum(n for b, n in n_edges.items() if blocks is None or b in blocks), state.read(blocks) + state.read(far)))
        news: list[DataFrame] = []
        ran = 0
        left = sorted(counts)
        if listed:
            in_pass = in_passes({k: n_pairs[k] for k in left})
            of_step = spark.createDataFrame(list(in_pass.items()), "step int, block int")
            sent = own.select("v", "step").join(F.broadcast(of_step), "step").select("v", F.col("step").cast("long").alias("at"), "block")
            dealt = passes.dealt(g.lists, sent, steps_run.lists, total)
        while left:
            step, *left = left
            if listed and n_pairs[step] <= passes.PASS_PAIRS:
                steps = [step, *(k for k in left if in_pass[k] == in_pass[step])]
                n = sum(counts[k] for k in steps)
                if max_updates is None or done + n <= max_updates:
                    mine = dealt.filter(F.col("block") == in_pass[step]).drop("block")
                    new = stored(passes.passed(before.select("v", *names), news, mine, steps_run.over(r), steps_run.schema()), "run-new")
                    rank = own.select("v", "rank") if ordered else None
                    news.append(new.join(rank, "v") if ordered else new.withColumn("rank", F.lit(None).cast("long")))
                    left = left[len(steps) - 1 :]
                    done, ran = done + n, ran + n
                    if max_updates is not None and done >= max_updates:
                        own = own.filter(F.col("step") <= steps[-1])
                        break
                    continue
            mine = own.filter(F.col("step") == step)
            n = counts[step]
            if max_updates is not None and done + n > max_updates:
                n = max_updates - done
                mine = stored(mine.orderBy("rank", "v").limit(n), "run-last")
                own = own.filter(F.col("step") < step).unionByName(mine)
            small = counts[step] + n_pairs.get(step, 0) <= SMALL_STEP and ran <= 10 * SMALL_STEP
            mine, got = (in_one_task(df) if small else df for df in (mine, pairs.filter(F.col("step") == step)))
            if n < counts[step] or update.reads_own():
                got = got.join(mine.select("v", *[f"o_{x}" for x in names]), "v")
            if news and not old_state:
                late = united(news).select(F.col("v").alias("u"), F.struct(*names).alias("late"))
                got = got.join(in_one_task(late) if small else F.broadcast(late) if few else late, "u", "left")
                got = got.withColumns({f"n_{x}": F.when(F.col("late").isNotNull(), F.col(f"late.{x}")).otherwise(F.col(f"n_{x}")) for x in names})
            news.append(stored(update.applied(mine, got, r).join(mine.select("v", "step", "rank"), "v"), "run-new"))
            done, ran = done + n, ran + n
            if max_updates is not None and done >= max_updates:
                break
        if listed:
            discard(dealt)
        fresh = united(news)
        for name, (formula, reducer) in (reducers or {}).items():
            order = F.col("rank") if ordered else F.concat_ws(":", "step", F.md5(F.concat_ws(":", F.lit(drawn).cast("string"), F.lit(r).cast("string"), F.col("v").cast("string"))))
            rows = fresh.join(own.select("v", *[f"o_{x}" for x in names]), "v").withColumns({"round": F.lit(r), "_order": order})
            value = fold(rows, "_order", F.expr(formula), reducer)
            values[name] = value if values[name] is None else reducer.join(values[name], value)
        logs.append(own.select(F.lit(r).alias("round"), "step", "v", "rank"))
        state.put(fresh, ran)
        if dedupe == "drain":
            bags = stored(activations(fresh.filter("changed").select("v", "rank"), links), "run-bags")
            n_bags, n_own = bags.agg(F.count("*"), F.countDistinct("v")).head()
            drained.append((r, n_bags, n_own))
        else:
            bags = activations(fresh.filter("changed").select("v", "rank"), links)
        r += 1
        if max_updates is not None and done >= max_updates:
            break
        active = seeds_of_all if static else next_active(bags, colors, ordered)
        used = [] if listed else [pairs, near] if far is not None else [pairs]
    log = united(logs) if logs else spark.createDataFrame([], "round int, step int, v bigint, rank bigint")
    return RunResult(state.now(), log, modes, reads, values, drained)


def activations(changed: DataFrame, pairs: DataFrame) -> DataFrame:
    """v, rank: neighbours of the changed vertices, one row for each change, without those that were waiting in a later step when they were activated."""
    return changed.join(pairs.select("v", "u", "step", "ustep"), "v").filter("ustep is null or ustep <= step").select(F.col("u").alias("v"), "rank")


def next_active(sent: DataFrame, colors: DataFrame, ordered: bool) -> DataFrame:
    """The active set of a round from the entries in the bags."""
    if not ordered:
        got = sent.select("v").distinct().select("v", F.lit(0).cast("long").alias("prio"), F.lit(0).cast("long").alias("pos"))
    else:
        # A rank and the vertex itself are the order of a set that is returned by ascending id.
        got = sent.groupBy("v").agg(F.min("rank").alias("prio")).withColumn("pos", F.col("v"))
    return got.join(colors, "v").withColumn("step", F.col("color")).select("v", "color", "step", "pos", "prio")


def run_live(g: DataGraph, update: Update, seeds: DataFrame, steps: DataFrame, *, max_rounds: int, carry: str = "same_round") -> RunResult:
    """Sweeps over ``steps(v, step)`` with one flag a vertex: whoever has its flag set when its step comes runs.

    ``carry``: a flag that is set during a sweep counts in this sweep, or, for
    ``next_round``, in the next one only.
    """
    spark = g.vertices.sparkSession
    edges = stored(g.edges, "sweep-edges")
    steps = stored(steps.select("v", F.col("step").cast("int").alias("step")), "sweep-steps")
    order = [x["step"] for x in steps.select("step").distinct().orderBy("step").collect()]
    state = stored(started(g, update), "sweep-state")
    flags = stored(seeds.select("v").distinct().join(steps, "v"), "sweep-flags")
    logs, modes, names = [], [], update.state()
    for r in range(max_rounds):
        before = flags.count()
        if not before:
            break
        modes.append((r, before, "flags"))
        later = []
        for step in order:
            mine = flags.filter(F.col("step") == step)
            if mine.isEmpty():
                continue
            own = state.select("v", *[F.col(n).alias(f"o_{n}") for n in names]).join(mine.select("v"), "v")
            near = own.select("v", *([f"o_{n}" for n in names] if update.reads_own() else [])).join(edges.select(F.col("src").alias("v"), F.col("dst").alias("u"), "w"), "v")
            new = stored(update.applied(own, near.join(state.select(F.col("v").alias("u"), *[F.col(n).alias(f"n_{n}") for n in names]), "u"), r), "sweep-new")
            logs.append(stored(mine.select(F.lit(r).alias("round"), "step", "v", F.lit(None).cast("long").alias("rank")), "sweep-log"))
            fresh = new.select("v", *[F.col(n).alias(f"f_{n}") for n in names], F.lit(True).alias("hit"))
            state = stored(state.join(fresh, "v", "left").select("v", *[F.when(F.col("hit"), F.col(f"f_{n}")).otherwise(F.col(n)).cast(state.schema[n].dataType).alias(n) for n in names]), "sweep-state")
            told = new.filter("changed").select("v").join(edges.select(F.col("src").alias("v"), "dst"), "v").select(F.col("dst").alias("v")).join(steps, "v")
            rest = flags.filter(F.col("step") != step)
            if carry == "next_round":
                later.append(stored(told, "sweep-flags"))
                flags = rest
            else:
                flags = stored(rest.unionByName(told).distinct(), "sweep-flags")
        if later:
            flags = stored(united([flags, *later]).distinct(), "sweep-flags")
    log = united(logs) if logs else spark.createDataFrame([], "round int, step int, v bigint, rank bigint")
    return RunResult(state, log, modes)
