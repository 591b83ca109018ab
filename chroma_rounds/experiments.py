"""The experiments: schedulers side by side on the same graph, counted and timed."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import partial

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chroma_rounds.graph import DataGraph, SharedGraph, from_pairs
from chroma_rounds.operators import coloring, costs
from chroma_rounds.schedulers import kinds
from chroma_rounds.schedulers.rounds import united
from chroma_rounds.sources.generators import GENERATED, grid2d, power_law
from chroma_rounds.sources.tables import spark_sql, table_graph
from chroma_rounds.updates import applications as apps
from chroma_rounds.updates.spec import Update

#: Published seconds, in pairs (slower, faster): seven dynamic applications, twelve rank graphs, all vertices active.
TIMES = {
    "rw_lock": ("locks", "chromatic", [(14.3, 9.7), (200.4, 109.3), (43.8, 32.1), (179.6, 123.1), (8.9, 6.9), (17.8, 13.3), (123.6, 105.2)]),
    "sweep_lock": ("locks", "chromatic", [(15.5, 9.7), (227.6, 109.3), (48.6, 32.1), (200.0, 123.1), (8.7, 6.9), (16.4, 13.3), (134.3, 105.2)]),
    "ordered": ("ordered", "chromatic", [(12.6, 9.7), (127.3, 109.3), (32.8, 32.1), (124.3, 123.1), (7.0, 6.9), (13.4, 13.3), (105.7, 105.2)]),
    "ranks": ("locks", "chromatic", [(36.9, 35.5), (36.8, 21.7), (26.7, 14.4), (19.5, 12.5), (22.5, 16.6), (12.1, 9.8), (10.3, 10.3), (17.7, 8.9), (3.9, 2.4), (3.9, 2.4), (1.9, 0.9), (1.1, 0.8)]),
    "all_active": ("chromatic", "sweep_color", [(17.7, 14.5), (59.2, 50.1), (8.8, 8.8), (14.9, 12.6), (2.1, 1.3), (4.8, 4.7), (52.8, 52.4)]),
}


def kept(g: DataGraph) -> DataGraph:
    """A graph whose vertices are the ends of its edges, with both stored."""
    from chroma_rounds.plans.store import stored

    edges = stored(g.edges, "graph-edges")
    return DataGraph(stored(edges.select(F.col("src").alias("v")).distinct(), "graph-vertices"), edges)


def spread(factors: int) -> list[Column]:
    """Start values in hundredths below 1, by vertex and factor; ids may be as wide as a long."""
    return [F.pmod(F.pmod(F.col("v"), F.lit(100)) * 31 + k * 17, F.lit(100)) / 100.0 for k in range(1, factors + 1)]


def solved_rows(factors: int, ridge: float):
    """v and the solution of its normal equations, from rows (v, w, x0, ...) that are sorted by v; sums of a vertex go on from one batch to the next."""
    import numpy as np
    import pyarrow as pa

    at = [(i, j) for i in range(factors) for j in range(i, factors)]
    rows, cols = np.array(at).T

    def answer(v, sums):
        m = np.empty((len(v), factors, factors))
        m[:, rows, cols] = m[:, cols, rows] = sums[:, : len(at)]
        x = np.linalg.solve(m + ridge * np.eye(factors), sums[:, len(at) :, None])[:, :, 0]
        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(v) + 1, dtype=np.int32) * factors), pa.array(x.ravel()))
        return pa.RecordBatch.from_arrays([pa.array(v), lists], names=["v", "x"])

    def run(batches):
        last_v, last = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            v, w, *x = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            terms = np.stack([*(x[i] * x[j] for i, j in at), *(w * q for q in x)], 1)
            first = np.flatnonzero(np.append(True, v[1:] != v[:-1]))
            own, sums = v[first], np.add.reduceat(terms, first)
            if last_v is not None:
                if own[0] == last_v:
                    sums[0] += last[0]
                else:
                    own, sums = np.append(last_v, own), np.concatenate([last, sums])
            if len(own) > 1:
                yield answer(own[:-1], sums[:-1])
            last_v, last = own[-1], sums[-1:]
        if last_v is not None:
            yield answer(np.array([last_v]), last)

    return run


def als(g: DataGraph, factors: int = 3, sweeps: int = 2, ridge: float = 1.0) -> DataFrame:
    """v, factor vector of alternating least squares on a graph of even and odd ids; normal equations are summed and solved in Arrow batches of many vertices, neighbours in order."""
    from chroma_rounds.plans.store import stored

    state = g.vertices.select("v", F.array(*spread(factors)).alias("x"))
    edges = stored(g.edges.select("src", "dst", "w"), "als-edges") if sweeps and getattr(g.edges, "stored_path", None) is None else g.edges
    for k in range(2 * sweeps):
        side = F.pmod("v", F.lit(2)) == k % 2
        other = state.select(F.col("v").alias("u"), *[F.col("x")[i].alias(f"x{i}") for i in range(factors)])
        near = edges.select(F.col("src").alias("v"), F.col("dst").alias("u"), F.col("w").cast("double").alias("w")).filter(side).join(other, "u")
        rows = near.repartition("v").sortWithinPartitions("v", "u").select("v", "w", *[f"x{i}" for i in range(factors)])
        state = stored(state.filter(~side).unionByName(rows.mapInArrow(solved_rows(factors, ridge), "v bigint, x array<double>")), "als")
    return state


def gradient_factors(g: DataGraph, factors: int = 2, sweeps: int = 3, rate: float = 0.002, ridge: float = 0.01) -> DataFrame:
    """v, factor vector by gradient steps, one a vertex and sweep, the sides in turn; gradients are sums over neighbours in order."""
    from chroma_rounds.plans.store import stored

    state = g.vertices.select("v", F.array(*[0.5 + x for x in spread(factors)]).alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    for k in range(2 * sweeps):
        side = F.pmod("v", F.lit(2)) == k % 2
        near = g.edges.select(F.col("src").alias("v"), F.col("dst").alias("u"), "w").filter(side).join(state, "v").join(state.select(F.col("v").alias("u"), F.col("x").alias("y")), "u")
        miss = near.select("v", "u", "x", F.transform("y", lambda y: y * (F.col("w") - dot("x", "y"))).alias("d"), F.lit(1).alias("one"))
        rows = miss.groupBy("v").agg(F.first("x").alias("x"), F.array_sort(F.collect_list(F.struct("u", "d"))).alias("ds"), F.count("*").alias("n"))
        total = F.aggregate("ds", F.array_repeat(F.lit(0.0), factors), lambda s, r: F.zip_with(s, r["d"], lambda a, b: a + b))
        moved = rows.select("v", F.zip_with("x", total, lambda x, t: x + rate * (t / F.col("n") - ridge * x)).alias("x"))
        state = stored(state.filter(~side).unionByName(moved), "gradient")
    return state


def als_error(g: DataGraph, state: DataFrame) -> float:
    """Root mean squared error over the observed ratings."""
    a, b = state.select(F.col("v").alias("src"), F.col("x").alias("p")), state.select(F.col("v").alias("dst"), F.col("x").alias("q"))
    miss = F.col("w") - F.aggregate(F.zip_with("p", "q", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return g.edges.filter("src % 2 = 0").join(a, "src").join(b, "dst").agg(F.sqrt(F.avg(miss * miss))).head()[0]


@dataclass
class Triplet:
    """A singular value, its vectors ``left(v, x)`` and ``right(v, x)``, and how far they are from settled, over the value."""

    sigma: float
    left: DataFrame
    right: DataFrame
    residual: float


def singular_triplets(g: DataGraph, count: int = 1, sweeps: int = 12) -> list[Triplet]:
    """The largest singular values of the matrix of weights, even ids by odd ids: power iteration with a global norm each half sweep; found triplets are taken out of the next."""
    from chroma_rounds.plans.store import stored

    entries = stored(g.edges.filter("src % 2 = 0").select("src", "dst", "w"), "singular-entries")
    found: list[Triplet] = []

    def times(x: DataFrame, side: str, other: str) -> tuple[DataFrame, float]:
        """The matrix times a vector of one side, without what found triplets explain, scaled to length 1, and its length."""
        y = entries.join(x.withColumnRenamed("v", side), side).groupBy(F.col(other).alias("v")).agg(F.sum(F.col("w") * F.col("x")).alias("x"))
        for t in found:
            inner, outer = (t.right, t.left) if side == "dst" else (t.left, t.right)
            share = inner.join(x.withColumnRenamed("x", "y"), "v").agg(F.sum(F.col("x") * F.col("y"))).head()[0] or 0.0
            y = y.join(outer.withColumnRenamed("x", "o"), "v").select("v", (F.col("x") - t.sigma * share * F.col("o")).alias("x"))
        y = stored(y, "singular-vector")
        norm = y.agg(F.sqrt(F.sum(F.col("x") * F.col("x")))).head()[0] or 0.0
        return y.select("v", (F.col("x") / (norm or 1.0)).alias("x")), norm

    for _ in range(count):
        right, _ = times(g.vertices.filter("v % 2 = 0").select("v", (1.0 + F.col("v") % 7 / 10.0).alias("x")), "src", "dst")
        left, sigma = right, 0.0
        for _ in range(sweeps):
            left, _ = times(right, "dst", "src")
            right, sigma = times(left, "src", "dst")
        again, _ = times(right, "dst", "src")
        gap = again.withColumnRenamed("x", "y").join(left, "v").agg(F.sqrt(F.sum((F.col("x") - F.col("y")) ** 2))).head()[0] or 0.0
        found.append(Triplet(sigma, left, right, gap))
    return found


def compared(g: DataGraph, update: Update, color: DataFrame, rounds: int, which: tuple[str, ...], static: bool = False) -> DataFrame:
    """scheduler, rounds, updates, work, locks, steps, vertices, edges, colors: one row a scheduler on the same start; ``static``: all vertices in each round."""
    shape = (g.vertices.count(), g.edges.count(), color.agg(F.countDistinct("color")).head()[0])
    run = {
        "chromatic": lambda: kinds.run_chromatic(g, update, None, color, max_rounds=rounds, static=static),
        "ordered": lambda: kinds.run_ordered(g, update, None, color, max_rounds=rounds, static=static),
        "locks": lambda: kinds.run_locks(g, update, max_rounds=rounds, static=static),
        "sweep_colors": lambda: kinds.run_sweep_colors(g, update, None, color, max_rounds=rounds),
        "sweep_locks": lambda: kinds.run_sweep_locks(g, update, max_rounds=rounds),
        "bsp": lambda: kinds.run_bsp(g, update, max_rounds=rounds),
    }
    out = None
    for name in which:
        log = run[name]().log
        steps = log.select("round", "step").distinct().agg(F.count("*").alias("steps"))
        row = costs.totals(log, g).crossJoin(steps).select(F.lit(name).alias("scheduler"), "rounds", "updates", "work", F.when(F.lit("lock" in name), F.col("work")).otherwise(0).alias("locks"), "steps", *[F.lit(x).alias(n) for x, n in zip(shape, ("vertices", "edges", "colors"), strict=True)])
        out = row if out is None else out.unionByName(row)
    return out


def side_by_side(s: SparkSession, runs: list[Callable[[], DataFrame]], workers: int = 6) -> list[DataFrame]:
    """What the runs return; so many are under way at once, for most of a small run is waiting for one short job after another."""
    with ThreadPoolExecutor(workers) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(s)(run)) for run in runs]]


def timed(run: Callable[[], object], times: int = 5) -> float:
    """Median seconds of a number of runs."""
    took = []
    for _ in range(times):
        t = time.time()
        run()
        took.append(time.time() - t)
    return sorted(took)[times // 2]


def halves(g: DataGraph) -> DataFrame:
    return coloring.bipartite_color(g, F.pmod("v", F.lit(2)))


def applications_of(s: SparkSession, d: str) -> list[tuple[str, DataGraph, Update, DataFrame]]:
    """Name, graph, update and colouring of the applications that the schedulers are compared on."""
    made, graphs = [], {}
    for name, graph, update in (("rank", "page_link", apps.rank()), ("rank_dense", "user_event", apps.rank()), ("als", "user_event", apps.als_rank_one()), ("labels", "conv_chain", apps.min_label())):
        g = graphs[graph] = graphs.get(graph) or kept(table_graph(s, d, graph))
        made.append((name, g, update, halves(g) if graph != "conv_chain" else coloring.bipartite_color(g, F.expr("v % 1000 % 2"))))
    g = kept(from_pairs(spark_sql(s, d, grid2d))).with_state(o="v * 7 % 4")
    return [*made, ("denoise", g, apps.icm(), coloring.bipartite_color(g, F.expr("(v div 30 + v % 30) % 2")))]


def seven_applications(s: SparkSession, d: str) -> DataFrame:
    """Dynamic applications under the schedulers, two rounds each; messages of factor graphs have a run of their own."""
    from chroma_rounds.plans.store import stored

    def run(name: str, g: DataGraph, update: Update, color: DataFrame, scheduler: str) -> DataFrame:
        return stored(compared(g, update, color, 2, (scheduler,)).withColumn("application", F.lit(name)), "compared")

    return united(side_by_side(s, [partial(run, *a, scheduler) for a in applications_of(s, d) for scheduler in ("chromatic", "ordered", "locks")]))


#: The twelve graphs that ranks run on: six of tables, six generated.
RANKED = ("copart", "copart2", "cust_part", "supp_part", "page_link", "page_colink", "grid2d", "grid3d", "recursive_matrix", "power_law", "random_local_4", "random_local_25")


def ranked_graph(s: SparkSession, d: str, name: str, factor: int = 1) -> DataFrame:
    """Ranks with a budget of ``factor`` updates a vertex: vertices, edges, updates and work, and whether there are several colours."""
    g = from_pairs(spark_sql(s, d, GENERATED[name])) if name in GENERATED else table_graph(s, d, name)
    g = g.listed() if isinstance(g, SharedGraph) else g
    color = halves(g) if name in ("cust_part", "supp_part", "page_link") else coloring.color_graph(g)
    n = g.vertices.count()
    run = kinds.run_chromatic(g, apps.rank(), None, color, max_updates=factor * n)
    colors = color.agg(F.countDistinct("color").alias("colors"))
    return costs.totals(run.log, g).crossJoin(colors).select(F.lit(name).alias("graph"), F.lit(n).alias("vertices"), F.lit(g.n_edges()).cast("long").alias("edges"), "updates", "work", (F.col("colors") > 1).alias("colored"))


def all_active(s: SparkSession, d: str) -> DataFrame:
    """All vertices active in every round: updates are vertices times rounds under each scheduler."""
    g = table_graph(s, d, "user_event")
    return compared(g, apps.rank().activating_all(), halves(g), 2, ("chromatic", "ordered", "sweep_colors", "locks"), static=True).select("scheduler", "rounds", "updates")


def densities(s: SparkSession, d: str) -> DataFrame:
    """One round from seeds drawn by md5 on the image: what ran, and whether bags or a flag on each vertex served it."""
    g = table_graph(s, d, "emb_grid")
    color = coloring.bipartite_color(g, F.expr("(v div 64 + v % 64) % 2"))
    n = g.vertices.count()
    draw = F.expr("cast(conv(substring(md5(concat('seed:', cast(v as string))), 1, 8), 16, 10) as bigint) % 100")
    rows = []
    for share in (1, 5, 10, 50, 80, 100):
        run = kinds.run_chromatic(g, apps.min_label(), g.vertices.filter(draw < share), color, max_rounds=1)
        rows += [(share, active, n, mode, run.log.count()) for _, active, mode in run.modes]
    return s.createDataFrame(rows, "percent int, active long, flags long, mode string, updates long")


def color_sweep(s: SparkSession, d: str) -> DataFrame:
    """Colours split ever further: the modelled parallelism of one round falls with their number."""
    g = from_pairs(spark_sql(s, d, grid2d))
    color = coloring.bipartite_color(g, F.expr("(v div 30 + v % 30) % 2"))
    n, work, delta = g.vertices.count(), g.vertices.count() + g.edges.count(), g.degrees().agg(F.max("deg")).head()[0]
    rows = None
    for chi in (2, 4, 8, 16, 32, 64, 256):
        split = coloring.split_colors(color, chi)
        sizes = split.groupBy("color").agg(F.count("*").alias("n"))
        # Run up to 8 colours; beyond, the model alone.
        steps = kinds.run_static(g, apps.mean_probe(), split, rounds=1).log.agg(F.countDistinct("step")).head()[0] if chi <= 8 else None
        row = sizes.agg(F.count("*").alias("colors"), F.sum("n").alias("vertices"), F.sum(1 + costs.lg(F.col("n")) + costs.lg(F.lit(float(delta)))).alias("span")).select("colors", "vertices", F.lit(work).alias("work"), (F.lit(work) / F.col("span")).alias("parallelism"), F.lit(steps).cast("long").alias("steps_run"))
        rows = row if rows is None else rows.unionByName(row)
    assert n
    return rows


def static_and_dynamic(s: SparkSession, d: str) -> DataFrame:
    """Updates of ranks on a power-law graph: all vertices in each round, or those that are active."""
    g = from_pairs(spark_sql(s, d, lambda q: power_law(q, 200, 800)))
    run = kinds.run_bsp(g, apps.rank(20_000_000), max_rounds=12)
    rounds = run.log.agg(F.countDistinct("round").alias("r"), F.count("*").alias("dynamic"))
    return rounds.select("dynamic", (F.col("r") * g.vertices.count()).alias("static")).select("dynamic", "static", (2 * F.col("dynamic") < F.col("static")).alias("less_than_half"))


def register(put: Callable) -> None:
    from chroma_rounds.functions.dialect import DUCK
    from chroma_rounds.plans.recursion import run_sql
    from chroma_rounds.sources.tables import both_ways, duck_sql

    put("experiment_seven_applications", seven_applications)
    from chroma_rounds.sources.tables import PAIRS

    # A budget of one update a vertex is the first round whole, so work is all vertices and all edges.
    for name in RANKED:
        edges = both_ways(duck_sql(GENERATED[name] if name in GENERATED else PAIRS[name]))
        put(f"experiment_rank_{name}", lambda s, d, n=name: ranked_graph(s, d, n), f"select '{name}' as graph, count(distinct src) as vertices, count(*) as edges, count(distinct src) as updates, cast(count(distinct src) + count(*) as bigint) as work, true as colored from ({edges}) e")
    n = "(select count(distinct 2 * user_id) + count(distinct event_type) from events)"
    put("experiment_all_active", all_active, f"select scheduler, cast(2 as bigint) as rounds, 2 * {n} as updates from (values ('chromatic'), ('ordered'), ('sweep_colors'), ('locks')) t(scheduler)")
    put("experiment_densities", densities, f"with v as (select distinct src as v from ({both_ways(duck_sql(PAIRS['emb_grid']))}) e) select p as percent, count(*) filter ({DUCK.draw(DUCK.words(chr(39) + 'seed' + chr(39), 'v'))} % 100 < p) as active, count(*) as flags, case when count(*) filter ({DUCK.draw(DUCK.words(chr(39) + 'seed' + chr(39), 'v'))} % 100 < p) >= 0.1 * count(*) then 'bitmap' else 'bags' end as mode, count(*) filter ({DUCK.draw(DUCK.words(chr(39) + 'seed' + chr(39), 'v'))} % 100 < p) as updates from v, (values (1), (5), (10), (50), (80), (100)) t(p) group by p")
    put("experiment_color_sweep", color_sweep)
    edges = both_ways(duck_sql(lambda q: power_law(q, 200, 800)))
    put("experiment_static_and_dynamic", static_and_dynamic, f"select cast(sum(updates) as bigint) as dynamic, count(*) * (select count(distinct src) from ({edges}) e) as static, 2 * sum(updates) < count(*) * (select count(distinct src) from ({edges}) e) as less_than_half from ({run_sql(edges, apps.rank(20_000_000), 'select distinct src as v, 0 as color from e', max_rounds=12, want='counts')}) c")
