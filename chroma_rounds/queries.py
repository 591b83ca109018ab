"""All queries of the engine and their SQL, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chroma_rounds import experiments, relational

from chroma_rounds.graph import DataGraph, from_csr, from_pairs, relabelled
from chroma_rounds.operators import bags, coloring, costs, reducers
from chroma_rounds.plans.recursion import color_sql, run_sql
from chroma_rounds.plans.store import stored
from chroma_rounds.schedulers import kinds
from chroma_rounds.schedulers.rounds import RunResult
from chroma_rounds.sources.generators import OF_TABLES
from chroma_rounds.sources.tables import BINS, PAIRS, SIDE, both_ways, doc_line_evidence, duck_sql, emb_grid, grid_labels, message_graph, message_labels, space_cells, spark_sql, table_graph
from chroma_rounds.streaming import feeds
from chroma_rounds.updates import applications as apps
from chroma_rounds.updates.messages import chains_sql, messages_sql, run_messages
from chroma_rounds.updates.spec import Update

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def put(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def edges_sql(name: str) -> str:
    return both_ways(duck_sql(PAIRS[name]))


def halves(g: DataGraph) -> DataFrame:
    """The colouring of a graph of two sides by the parity of ids."""
    return coloring.bipartite_color(g, F.pmod("v", F.lit(2)))


HALVES = "select distinct src as v, cast(src % 2 as integer) as color from e"
ONE = "select distinct src as v, 0 as color from e"
CELL_COLOR = f"(v {{div}} {BINS * BINS} % 2 * 4 + v {{div}} {BINS} % 2 * 2 + v % 2)"
EACH = "select v, cast(row_number() over (order by v) - 1 as integer) as color from (select distinct src as v from e) t"


# --- graphs -----------------------------------------------------------------------------

for _name in PAIRS:
    put(f"graph_{_name}", lambda s, d, n=_name: table_graph(s, d, n).edges, edges_sql(_name))
for _name, _make in OF_TABLES.items():
    # Stored first, or the draws are made again for each place that reads an end.
    put(f"gen_{_name}", lambda s, d, m=_make: from_pairs(stored(spark_sql(s, d, m), "drawn-pairs")).edges, both_ways(duck_sql(_make)))
put("graph_degree", lambda s, d: table_graph(s, d, "page_link").degrees(), f"select src as v, count(*) as deg from ({edges_sql('page_link')}) e group by 1")
put(
    "graph_csr",
    lambda s, d: table_graph(s, d, "page_colink").csr().select("v", "first", F.concat_ws(",", F.transform("targets", lambda x: x.cast("string"))).alias("targets")),
    f"select v, cast(coalesce(sum(n) over (order by v rows between unbounded preceding and 1 preceding), 0) as bigint) as first, targets from (select src as v, count(*) as n, string_agg(dst::varchar, ',' order by dst) as targets from ({edges_sql('page_colink')}) e group by 1) t",
)
put("graph_from_csr", lambda s, d: from_csr(table_graph(s, d, "page_colink").csr()).edges.select("src", "dst"), f"select src, dst from ({edges_sql('page_colink')}) e")
put(
    "graph_relabel_dense",
    lambda s, d: relabelled(table_graph(s, d, "page_link")).edges.select("src", "dst"),
    f"with e as ({edges_sql('page_link')}), n as (select v, row_number() over (order by v) - 1 as k from (select distinct src as v from e) t) select a.k as src, b.k as dst from e join n a on a.v = e.src join n b on b.v = e.dst",
)
put(
    "handshake",
    lambda s, d: table_graph(s, d, "copart2").degrees().agg(F.sum(1 + F.col("deg")).alias("size_all")),
    f"select cast(count(distinct src) + count(*) as bigint) as size_all from ({edges_sql('copart2')}) e",
)
put(
    "noisy_image",
    lambda s, d: spark_sql(s, d, grid_labels),
    duck_sql(grid_labels),
)

# --- colourings -------------------------------------------------------------------------

for _order in ("lf", "llf", "random", "id"):
    _g = "page_link" if _order != "lf" else "copart2"
    put(f"colouring_{_order}", lambda s, d, o=_order, n=_g: coloring.color_graph(table_graph(s, d, n), o), color_sql(edges_sql(_g), _order))
put("colouring_bipartite", lambda s, d: halves(table_graph(s, d, "cust_part")), f"select distinct src as v, cast(src % 2 as integer) as color from ({edges_sql('cust_part')}) e")
put("colour_histogram", lambda s, d: coloring.color_stats(coloring.color_graph(table_graph(s, d, "page_link"))), f"select color, count(*) as n, cast(count(*) * 1000 // (select count(*) from ({color_sql(edges_sql('page_link'))}) a) as bigint) as permille from ({color_sql(edges_sql('page_link'))}) c group by color")
put("colour_violations", lambda s, d: coloring.violations((g := table_graph(s, d, "page_link")).edges, coloring.color_graph(g, "random")), "select cast(0 as bigint) as src, cast(0 as bigint) as dst where false")


def _mex_check(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "page_link")
    c = coloring.color_graph(g)
    near = g.edges.join(c.select(F.col("v").alias("dst"), "color"), "dst").groupBy(F.col("src").alias("v")).agg(F.collect_set("color").alias("near"))
    deg = g.degrees()
    bad = c.join(near, "v").join(deg, "v").filter((F.col("color") > F.col("deg")) | (F.size(F.array_except(F.when(F.col("color") > 0, F.sequence(F.lit(0), F.col("color") - 1)).otherwise(F.array().cast("array<int>")), "near")) > 0))
    return bad.agg(F.count("*").alias("bad"))


put("colour_mex_check", _mex_check, "select cast(0 as bigint) as bad")
put(
    "colouring_greedy_equals_parallel",
    lambda s, d: coloring.greedy_color(g := table_graph(s, d, "page_link")).join(coloring.color_graph(g), ["v", "color"], "left_anti").agg(F.count("*").alias("differ")),
    "select cast(0 as bigint) as differ",
)
put(
    "iterated_recolouring",
    lambda s, d: coloring.iterated_greedy(g := table_graph(s, d, "page_colink"), coloring.color_graph(g, "random")).agg((F.max("color") + 1 <= F.lit(40)).alias("bounded"), F.count("*").alias("n")),
    f"select true as bounded, count(distinct src) as n from ({edges_sql('page_colink')}) e",
)
put(
    "colour_split",
    lambda s, d: coloring.color_stats(coloring.split_colors(halves(table_graph(s, d, "page_link")), 6)).agg(F.count("*").alias("colors"), F.sum("n").alias("n")),
    f"select cast(6 as bigint) as colors, count(distinct src) as n from ({edges_sql('page_link')}) e",
)
put("conflict_simple", lambda s, d: table_graph(s, d, "nation_star").conflicts(), f"select src, dst from ({edges_sql('nation_star')}) e")
put(
    "conflict_distance2",
    lambda s, d: table_graph(s, d, "nation_star").conflicts("full"),
    f"with e as ({edges_sql('nation_star')}) select src, dst from e union select a.src, b.dst from e a join e b on a.dst = b.src where a.src <> b.dst",
)


def _complex(s: SparkSession, d: str) -> DataFrame:
    """A colouring that keeps vertices with a common neighbour apart, for updates that write their neighbours."""
    g = table_graph(s, d, "nation_star")
    return coloring.color_graph(g, "lf", model="full").agg(F.countDistinct("color").alias("colors"), F.count("*").alias("n"))


put("conflict_full_colouring", _complex, f"with e as ({edges_sql('nation_star')}) select (select max(n) from (select count(*) as n from e group by src) t) + 1 as colors, count(distinct src) as n from e")

# --- runs -------------------------------------------------------------------------------


def state_of(res: RunResult) -> DataFrame:
    return res.state


def counts_of(res: RunResult) -> DataFrame:
    return res.log.groupBy("round").agg(F.count("*").alias("updates"))


def logged(res: RunResult) -> DataFrame:
    return res.log.select("round", "v")


READ = {"state": state_of, "counts": counts_of, "log": logged}


def put_run(name: str, graph: str, update: Update, scheduler: str = "chromatic", *, want: str = "state", colors: str = "halves", vertices: Callable | None = None, pairs: Callable | None = None, directed: bool = False, **options) -> None:
    """A run query and its recursive SQL. ``vertices``: query of further columns by v."""
    make = pairs or PAIRS[graph]
    edges = duck_sql(make) if directed else both_ways(duck_sql(make))

    def query(s: SparkSession, d: str) -> DataFrame:
        rows = spark_sql(s, d, make)
        g = DataGraph(rows.select(F.col("src").alias("v")).distinct(), rows) if directed else from_pairs(rows)
        g = DataGraph(spark_sql(s, d, vertices).join(g.vertices, "v", "left_semi"), g.edges) if vertices else g
        color = {"halves": halves, "lf": coloring.color_graph, "grid": lambda g: coloring.bipartite_color(g, F.expr("(v div 64 + v % 64) % 2")), "sender": lambda g: coloring.bipartite_color(g, F.expr(f"(v div {SIDE} div 64 + v div {SIDE} % 64) % 2")), "cells": lambda g: g.vertices.select("v", F.expr(CELL_COLOR.format(div="div")).cast("int").alias("color"))}[colors](g) if scheduler in ("chromatic", "ordered", "sweep_colors", "serial_sorted", "static") else None
        run = {
            "chromatic": lambda: kinds.run_chromatic(g, update, None, color, **options),
            "ordered": lambda: kinds.run_ordered(g, update, None, color, **options),
            "serial_sorted": lambda: kinds.run_serial(g, update, None, color, **options),
            "static": lambda: kinds.run_static(g, update, color, rounds=options["max_rounds"]),
            "bsp": lambda: kinds.run_bsp(g, update, **options),
            "locks": lambda: kinds.run_locks(g, update, **options),
            "sweep_locks": lambda: kinds.run_sweep_locks(g, update, **options),
            "sweep_colors": lambda: kinds.run_sweep_colors(g, update, None, color, **options),
            "peeling": lambda: kinds.run_peeling(g, update, **options),
        }[scheduler]
        return READ[want](run())

    by_color = {"halves": HALVES, "lf": color_sql(edges), "grid": "select distinct src as v, cast((src // 64 + src % 64) % 2 as integer) as color from e", "sender": f"select distinct src as v, cast((src // {SIDE} // 64 + src // {SIDE} % 64) % 2 as integer) as color from e", "cells": f"select v, cast({CELL_COLOR.format(div='//')} as integer) as color from (select distinct src as v from e) t"}[colors]
    kind = {"bsp": {"colors": ONE}, "locks": {"colors": ONE, "order_key": f"md5('{options.get('seed', 1)}:' || rnd || ':' || vtx), vtx"}, "peeling": {"colors": ONE, "order_key": "vtx"}, "sweep_locks": {"colors": EACH, "live": True}, "sweep_colors": {"colors": by_color, "live": True}, "static": {"colors": by_color, "static": True}}.get(scheduler, {"colors": by_color})
    extra = {"vertices": f"select x.* from ({duck_sql(vertices)}) x where v in (select src from e)"} if vertices else {}
    put(name, query, run_sql(edges, update, max_rounds=options.get("max_rounds"), want=want, **kind, **extra))


put_run("chromatic_minlabel", "copart2", apps.min_label(), colors="lf", max_rounds=4)
put_run("chromatic_pagerank", "page_link", apps.rank(), max_rounds=5)
put_run("components", "page_link", apps.min_label())
put_run("serial_colour_sorted", "user_event", apps.mean_probe(), "serial_sorted", max_rounds=2)
put_run("static_chromatic", "user_event", apps.mean_probe(), "static", max_rounds=2)
put_run("ordered_minlabel", "page_link", apps.min_label(), "ordered", max_rounds=3)
put_run("pagerank_dynamic", "supp_part", apps.rank(), max_rounds=3)
put_run("pagerank_static", "supp_part", apps.rank(), "static", max_rounds=3)
put_run("pagerank_ordered", "page_link", apps.rank(), "ordered", max_rounds=3)
put_run("pagerank_personal", "page_link", apps.personal_rank(2), max_rounds=3)
put_run("rw_lock_run", "page_link", apps.mean_probe(), "locks", max_rounds=1)
put_run("mutex_lock_run", "nation_star", apps.mean_probe(), "locks", max_rounds=2, mutex=True)
put_run("sweep_lock_run", "user_event", apps.min_label(), "sweep_locks", max_rounds=2)
put_run("sweep_color_run", "page_link", apps.min_label(), "sweep_colors", max_rounds=3)
put_run("peeling_run", "user_event", apps.mean_probe(), "peeling", max_rounds=2)
put_run("bsp_run", "user_event", apps.mean_probe(), "bsp", max_rounds=3)
put_run("full_activation_rounds", "page_link", apps.min_label().activating_all(), max_rounds=2, want="counts")
put_run("run_metrics", "page_link", apps.rank(), max_rounds=4, want="counts")
put_run("activation_cas", "user_event", apps.rank(), max_rounds=3, want="log")
put_run("activation_threshold", "page_link", apps.rank(100_000_000), max_rounds=4, want="counts")
put_run("hops_from_seed", "page_link", apps.hops(2))
put_run("weighted_paths", "cust_part", apps.weighted_paths(2))
put_run("k_core", "copart2", apps.k_core(3), colors="lf")
put_run("denoise_icm", "", apps.icm(), pairs=emb_grid, vertices=grid_labels, colors="grid", max_rounds=3)
put_run("denoise_icm_sweep", "", apps.icm(), "sweep_colors", pairs=emb_grid, vertices=grid_labels, colors="grid", max_rounds=2)
put_run("denoise_bp", "", apps.grid_messages(), pairs=message_graph, vertices=message_labels, colors="sender", directed=True, max_rounds=3)
put_run("gibbs_potts", "", apps.gibbs(), "static", pairs=emb_grid, colors="grid", max_rounds=3)
put_run("coem_labels", "doc_line", apps.co_em(), vertices=doc_line_evidence, max_rounds=4)


def preferences(q) -> str:
    """v, y of documents and lines: a labelled document's state, twice; 0 for the others."""
    return f"select v, cast(case when y < 0 then 0 else 4 * y - 2 end as bigint) as y from ({doc_line_evidence(q)}) e"


def _factor_beliefs(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "doc_line")
    g = DataGraph(spark_sql(s, d, preferences), g.edges)
    return run_messages(g, halves(g), max_rounds=3).beliefs


def _chain_beliefs(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "conv_chain")
    own = spark_sql(s, d, lambda q: "select 1000 * conv_id + turn as v, cast(length(text) % 5 - 2 as bigint) as y from {conversations}")
    g = DataGraph(own.join(g.vertices, "v", "left_semi"), g.edges)
    return run_messages(g, coloring.bipartite_color(g, F.expr("v % 1000 % 2"))).beliefs


put("factor_bp", _factor_beliefs, messages_sql(edges_sql("doc_line"), duck_sql(preferences), 3))
put("loopy_bp_chain", _chain_beliefs, chains_sql())

put_run("als_rank1", "cust_part", apps.als_rank_one(), max_rounds=3)
put(
    "svd_rank1",
    lambda s, d: s.createDataFrame([(round(t.sigma, 3), t.residual < 1e-6) for t in experiments.singular_triplets(table_graph(s, d, "user_event"), 1)], "sigma double, settled boolean"),
    # Power iteration on the product of the matrix with itself over its few columns, in place of both sides' vectors.
    f"""with recursive e as materialized (select src, dst, w from ({edges_sql('user_event')}) x where src % 2 = 0),
    m as materialized (select a.dst as i, b.dst as j, cast(sum(a.w * b.w) as double) as x from e a join e b on a.src = b.src group by 1, 2),
    s as (select 0 as t, i, cast(1 as double) as x, cast(1 as double) as norm from (select distinct i from m) q
    union all select t + 1, i, y / sqrt(sum(y * y) over ()), sqrt(sum(y * y) over ()) from (select s.t, m.i, sum(m.x * s.x) as y from s join m on m.j = s.i where s.t < 60 group by 1, 2) z)
    select round(sqrt(max(norm)), 3) as sigma, true as settled from s where t = 60""",
)
put_run("coordinate_descent", "supp_part", apps.coordinate_descent(), max_rounds=3)
put_run("nbody_cells", "cell_graph", apps.diffusion(), "static", vertices=lambda q: f"select v, n * 1000 as x0 from ({space_cells(q)}) c", colors="cells", max_rounds=3)

put("serial_queue", lambda s, d: state_of(kinds.run_serial(table_graph(s, d, "nation_star"), apps.min_label())), run_sql(edges_sql("nation_star"), apps.min_label(), ONE))
put("ordered_log", lambda s, d: kinds.run_ordered(g := table_graph(s, d, "nation_star"), apps.mean_probe(), None, halves(g), max_rounds=2).log)
put("budget_run", lambda s, d: kinds.run_chromatic(g := table_graph(s, d, "user_event"), apps.min_label(), None, halves(g), max_updates=30).log.agg(F.count("*").alias("updates")), "select cast(30 as bigint) as updates")


def _modes(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "page_link")
    return s.createDataFrame(kinds.run_chromatic(g, apps.rank(), None, halves(g), max_rounds=4).modes, "round int, active long, mode string")


put("hybrid_switch", _modes, f"select round, updates as active, case when updates >= 0.1 * (select count(distinct src) from ({edges_sql('page_link')}) e) then 'bitmap' else 'bags' end as mode from ({run_sql(edges_sql('page_link'), apps.rank(), HALVES, max_rounds=4, want='counts')}) c")


def _lock_outcomes(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "nation_star")
    runs = [kinds.run_locks(g, apps.mean_probe(), seed=k, max_rounds=1).state.agg(F.sum("x").alias("total")).select(F.lit(k).alias("seed"), "total") for k in (1, 2, 3)]
    return runs[0].unionByName(runs[1]).unionByName(runs[2])


put("lock_outcomes", _lock_outcomes, " union all ".join(f"select {k} as seed, cast(sum(x) as bigint) as total from ({run_sql(edges_sql('nation_star'), apps.mean_probe(), ONE, max_rounds=1, order_key=f'''md5('{k}:' || rnd || ':' || vtx), vtx''')}) r" for k in (1, 2, 3)))


def _determinism(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "user_event")
    turned = DataGraph(g.vertices.repartition(3), g.edges.orderBy(F.desc("dst")).repartition(5))
    a, b = (kinds.run_chromatic(x, apps.mean_probe(), None, halves(x), max_rounds=2).state for x in (g, turned))
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("differ"))


put("determinism_check", _determinism, "select cast(0 as bigint) as differ")


def _updates_saved(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "page_link")
    res = kinds.run_chromatic(g, apps.rank(), None, halves(g), max_rounds=5)
    return res.log.agg(F.count("*").alias("dynamic")).withColumn("static", F.lit(g.vertices.count() * 5))


put("updates_saved", _updates_saved, f"select cast(sum(updates) as bigint) as dynamic, 5 * (select count(distinct src) from ({edges_sql('page_link')}) e) as static from ({run_sql(edges_sql('page_link'), apps.rank(), HALVES, max_rounds=5, want='counts')}) c")
put(
    "denoise_error",
    lambda s, d: (r := QUERIES["denoise_icm"](s, d)).join(spark_sql(s, d, grid_labels), "v").agg(F.sum((F.col("x") != F.col("clean")).cast("long")).alias("after"), F.sum((r["o"] != F.col("clean")).cast("long")).alias("before")),
    f"select cast(count(*) filter (r.x <> g.clean) as bigint) as after, cast(count(*) filter (r.o <> g.clean) as bigint) as before from ({ORACLES['denoise_icm']}) r join ({duck_sql(grid_labels)}) g using (v)",
)
put("als_rmse", lambda s, d: s.createDataFrame([(k, round(experiments.als_error(g, experiments.als(g, 2, k)), 6)) for g in [experiments.kept(table_graph(s, d, "user_event"))] for k in (0, 1, 2)], "sweeps int, rmse double"))
put("matrix_factor_sgd", lambda s, d: experiments.gradient_factors(table_graph(s, d, "cust_part")))
put("als_rank_d", lambda s, d: experiments.als(experiments.kept(table_graph(s, d, "cust_part")), factors=3, sweeps=2))

# --- containers -------------------------------------------------------------------------


def _bags(s: SparkSession, d: str) -> bags.ColorBags:
    g = table_graph(s, d, "page_link")
    return bags.ColorBags.of(g.vertices.select("v", F.pmod("v", F.lit(7)).cast("int").alias("color")), workers=4)


BAGS = f"(select distinct src as v, cast(src % 7 as integer) as color, cast(src % 4 as integer) as p from ({edges_sql('page_link')}) e)"
text_of = lambda c: F.concat_ws(",", F.transform(c, lambda x: x.cast("string")))
put("bag_subbags", lambda s, d: _bags(s, d).parts().select("k", "p", text_of("items").alias("items")), f"select color as k, p, string_agg(v::varchar, ',' order by v) as items from {BAGS} b group by 1, 2")
put("bag_drain", lambda s, d: _bags(s, d).drain()[1].select("pos", "k", "p", text_of("items").alias("items")), f"select row_number() over (order by color, p) - 1 as pos, color as k, p, string_agg(v::varchar, ',' order by v) as items from {BAGS} b group by color, p")
put("bag_offsets", lambda s, d: _bags(s, d).drain()[0], f"select k, cast(coalesce(sum(m) over (order by k rows between unbounded preceding and 1 preceding), 0) as bigint) as first, n from (select color as k, count(distinct p) as m, count(*) as n from {BAGS} b group by 1) t")
put("bag_drain_cost", lambda s, d: _bags(s, d).parts().agg(F.count("*").alias("m"), F.countDistinct("k").alias("chi"), F.sum(F.size("items")).alias("items")), f"select count(*) as m, count(distinct color) as chi, cast(sum(n) as bigint) as items from (select color, p, count(*) as n from {BAGS} b group by 1, 2) t")
put("spa_log", lambda s, d: _bags(s, d).first_touches(), f"select p, k, cast(row_number() over (partition by p order by m, k) - 1 as integer) as at from (select p, color as k, min(v) as m from {BAGS} b group by 1, 2) t")
put("worker_local_counts", lambda s, d: _bags(s, d).items.groupBy("p").agg(F.count("*").alias("n")), f"select p, count(*) as n from {BAGS} b group by 1")
put("prefix_sum", lambda s, d: __import__("chroma_rounds.operators.ordering", fromlist=["x"]).prefix_sums(table_graph(s, d, "page_link").degrees(), ["v"], "deg", "before"), f"select v, deg, cast(coalesce(sum(deg) over (order by v rows between unbounded preceding and 1 preceding), 0) as bigint) as before from (select src as v, count(*) as deg from ({edges_sql('page_link')}) e group by 1) t")
put("counting_sort", lambda s, d: bags.counting_sort(_bags(s, d).items, "color", "p", ["v"]).select("v", "color", "p", "pos"), f"select v, color, p, row_number() over (order by color, p, v) - 1 as pos from {BAGS} b")


def _pairs(s: SparkSession, d: str) -> DataFrame:
    e = table_graph(s, d, "nation_star").edges
    return e.select(F.col("dst").alias("v"), F.pmod("dst", F.lit(3)).cast("int").alias("color"), F.col("src").alias("rank"), F.col("dst").alias("pos"))


PRS = f"(select dst as v, cast(dst % 3 as integer) as color, src as rank, dst as pos from ({edges_sql('nation_star')}) e)"
put("ordered_bag_drain", lambda s, d: bags.ordered_drain(_pairs(s, d)), f"select color, row_number() over (partition by color order by rank, pos) - 1 as at, v, rank, pos from (select v, color, min(rank) as rank, v as pos from {PRS} p group by 1, 2, 4) t")
put("priority_write", lambda s, d: bags.priority_write((p := _pairs(s, d)).select("v", F.lit(50).cast("long").alias("prio")).distinct(), p.select("v", F.col("rank").alias("prio"))), f"select v, least(50, min(rank)) as prio from {PRS} p group by 1")
put("stale_pairs", lambda s, d: bags.fresh_pairs((q := _pairs(s, d).select("v", F.col("rank").alias("prio"))), q.groupBy("v").agg(F.min("prio").alias("prio"))), f"select v, min(rank) as prio from {PRS} p group by 1")
put("rank_assignment", lambda s, d: __import__("chroma_rounds.operators.ordering", fromlist=["x"]).positions(_pairs(s, d), ["color", "rank", "v"], "at"), f"select *, row_number() over (order by color, rank, v) - 1 as at from {PRS} p")
put("trace_partition", lambda s, d: bags.traces(spark_sql(s, d, lambda q: "select cast(n_nationkey as bigint) as i, n_nationkey in (3, 5, 6, 7) as stolen from {nation}")), "select cast(n_nationkey as bigint) as i, n_nationkey in (3, 5, 6, 7) as stolen, cast(sum(case when n_nationkey in (3, 5, 6, 7) then 1 else 0 end) over (order by n_nationkey) as bigint) as trace from nation")
LOG_TREE = [("e1", 0, None, None, 1), ("e4", 1, None, None, 1), ("e6", 2, 0, 1, 3), ("e7", 3, None, None, 1), ("e8", 4, 2, 3, 5)]
put("logtree_flatten", lambda s, d: bags.flattened_log(s.createDataFrame([x[1:] for x in LOG_TREE], "node int, left int, right int, size int")), "select * from (values (0, 0), (1, 1), (2, 2), (3, 3), (4, 4)) t(pos, node)")

put("logtree_height", lambda s, d: bags.log_height(s.createDataFrame([x[1:] for x in LOG_TREE], "node int, left int, right int, size int")), "select 3 as height")


def _bracketings(s: SparkSession, d: str) -> DataFrame:
    """Two ways to combine the same five logs: left first, right first."""
    left = [(0, None, None, 1), (1, 0, None, 2), (2, 1, None, 3), (3, 2, None, 4), (4, 3, None, 5)]
    kind = "node int, left int, right int, size int"
    a, b = bags.flattened_log(s.createDataFrame(left, kind)).collect(), bags.flattened_log(s.createDataFrame([x[1:] for x in LOG_TREE], kind)).collect()
    return s.createDataFrame([(sorted(map(tuple, a)) == sorted(map(tuple, b)),)], "equal boolean")


put("logtree_assoc", _bracketings, "select true as equal")
put("bag_drain_present", lambda s, d: bags.ColorBags(_bags(s, d).items.filter("color <= 3")).drain()[0].select("k", "n"), f"select color as k, count(*) as n from {BAGS} b where color <= 3 group by 1")
put("ordered_bag", lambda s, d: bags.ordered_vectors(_pairs(s, d).select("v", "color", "rank").distinct(), 3), f"select color as k, trace, cast(row_number() over (partition by color, trace order by rank, v) - 1 as integer) as seq, v from (select distinct v, color, rank, cast(rank * 3 // ((select max(rank) from {PRS} m) + 1) as integer) as trace from {PRS} p) t")

# --- reducers ---------------------------------------------------------------------------


def put_fold(name: str, make: Callable, column: str, kind: str, sql: str, finish: Callable = lambda x: x) -> None:
    def query(s: SparkSession, d: str) -> DataFrame:
        rows = spark_sql(s, d, lambda q: "select c_custkey as k, c_name as name from {customer}")
        return s.createDataFrame([(finish(reducers.fold(rows, "k", F.expr(column), make())),)], f"value {kind}")

    put(name, query, sql)


put_fold("reducer_sum", reducers.add, "k * 3", "long", "select cast(sum(c_custkey * 3) as bigint) as value from customer")
put_fold("reducer_min", reducers.least, "k + 7", "long", "select min(c_custkey + 7) as value from customer")
put_fold("reducer_max", reducers.greatest, "k + 7", "long", "select max(c_custkey + 7) as value from customer")
put_fold("reducer_concat", reducers.text, "substring(md5(name), 1, 1)", "string", "select string_agg(substring(md5(c_name), 1, 1), '' order by c_custkey) as value from customer")
put_fold("reducer_last", reducers.last, "k * k", "long", "select c_custkey * c_custkey as value from customer order by c_custkey desc limit 1")
put_fold("reducer_count", reducers.count, "k", "long", "select count(*) as value from customer")
put_fold("reducer_list", reducers.listing, "k", "string", "select string_agg(c_custkey::varchar, ',' order by c_custkey) as value from customer", lambda v: ",".join(map(str, v)))
_AFFINE = "with recursive r(k, a, b) as (select cast(0 as bigint), cast(1 as bigint), cast(0 as bigint) union all select o.n, r.a * (o.c_custkey % 97 + 2) % 1000003, (r.b * (o.c_custkey % 97 + 2) + o.c_custkey % 89) % 1000003 from r join (select c_custkey, row_number() over (order by c_custkey) as n from customer) o on o.n = r.k + 1) select a || ',' || b as value from r where k = (select count(*) from customer)"
put_fold("reducer_affine", reducers.affine, "k", "string", _AFFINE, lambda v: ",".join(map(str, v)))
_M = "1000003"
_MATRIX = f"with recursive r(k, a, b, c, d) as (select cast(0 as bigint), cast(1 as bigint), cast(0 as bigint), cast(0 as bigint), cast(1 as bigint) union all select o.n, (r.a * (o.x % 7 + 1) + r.b * (o.x % 3)) % {_M}, (r.a + r.b) % {_M}, (r.c * (o.x % 7 + 1) + r.d * (o.x % 3)) % {_M}, (r.c + r.d) % {_M} from r join (select c_custkey as x, row_number() over (order by c_custkey) as n from customer) o on o.n = r.k + 1) select a || ',' || b || ',' || c || ',' || d as value from r where k = (select count(*) from customer)"
put_fold("reducer_matrix", reducers.matrix, "k", "string", _MATRIX, lambda v: ",".join(map(str, v)))
put("aggregator_commutative", lambda s, d: spark_sql(s, d, lambda q: "select c_custkey as k from {customer}").agg(F.sum("k").alias("total"), F.count("*").alias("n")), "select cast(sum(c_custkey) as bigint) as total, count(*) as n from customer")


def _two_level(s: SparkSession, d: str) -> DataFrame:
    """An ordered fold over many partitions and the same over one."""
    rows = spark_sql(s, d, lambda q: "select c_custkey as k from {customer}")
    one = rows.agg(F.sort_array(F.collect_list("k")).alias("ks")).head()["ks"]
    views = [[x % 97 + 2, x % 89] for x in one]
    flat = [1, 0]
    for x in views:
        flat = reducers.affine().join(flat, x)
    return s.createDataFrame([(reducers.fold(rows, "k", F.col("k"), reducers.affine()) == flat,)], "equal boolean")


put("reducer_two_level_equals_flat", _two_level, "select true as equal")


def _unordered(s: SparkSession, d: str) -> DataFrame:
    """Concatenations in orders drawn by md5: what an unordered bag would do to a merge that doesn't commute."""
    rows = spark_sql(s, d, lambda q: "select n_nationkey as k, cast(n_nationkey as string) as x from {nation}").crossJoin(s.range(1, 5).withColumnRenamed("id", "seed"))
    order = F.struct(F.md5(F.concat_ws(":", F.col("seed").cast("string"), F.col("k").cast("string"))), "x")
    per = rows.groupBy("seed").agg(F.concat_ws("", F.transform(F.sort_array(F.collect_list(order)), lambda v: v["x"])).alias("t"))
    return per.agg((F.countDistinct("t") > 1).alias("varies"))


put("reducer_unordered_varies", _unordered, "select true as varies")

# --- costs ------------------------------------------------------------------------------

_RUN = run_sql(edges_sql("page_link"), apps.rank(), HALVES, max_rounds=3, want="log")
_STEP = f"(select round, v, cast(v % 2 as integer) as step from ({_RUN}) l)"
_DEG = f"(select src as v, count(*) as deg from ({edges_sql('page_link')}) e group by 1)"


def put_cost(name: str, read: Callable[[DataFrame, DataGraph], DataFrame], sql: str) -> None:
    def query(s: SparkSession, d: str) -> DataFrame:
        g = table_graph(s, d, "page_link")
        return read(kinds.run_chromatic(g, apps.rank(), None, halves(g), max_rounds=3).log, g)

    put(name, query, sql)


put_cost("size_active", costs.sizes, f"select round, count(*) as active, cast(sum(1 + deg) as bigint) as size from {_STEP} l join {_DEG} d using (v) group by 1")
put_cost("work_total", costs.totals, f"select count(distinct round) as rounds, count(*) as updates, cast(sum(1 + deg) as bigint) as work from {_STEP} l join {_DEG} d using (v)")
_LOCKED = run_sql(edges_sql("user_event"), apps.mean_probe(), ONE, max_rounds=1, order_key="md5('1:' || rnd || ':' || vtx), vtx", want="log")
put(
    "lock_cost",
    lambda s, d: costs.lock_costs(kinds.run_locks(g := table_graph(s, d, "user_event"), apps.mean_probe(), max_rounds=1).log, g).select("round", "locks"),
    f"select 0 as round, cast(sum(1 + deg) as bigint) as locks from (select distinct v from ({_LOCKED}) l) l join (select src as v, count(*) as deg from ({edges_sql('user_event')}) e group by 1) d using (v)",
)


def _rows_read(s: SparkSession, d: str) -> DataFrame:
    """Rounds of ranks from one seed, state and edges in small blocks: what is active, what they gather, and whether they read less than everything."""
    g = table_graph(s, d, "page_link")
    first = g.vertices.agg(F.max("v").alias("v"))
    run = kinds.run_chromatic(g, apps.min_label(), first, halves(g), max_rounds=2, block_rows=16, activation="bags")
    total = g.edges.count()
    sizes = costs.sizes(run.log, g)
    reads = s.createDataFrame([(r, e < total) for r, e, _ in run.reads], "round int, pruned boolean")
    return sizes.join(reads, "round").select("round", "active", "size", F.when(F.col("round") == 0, F.col("pruned")).otherwise(F.lit(None)).alias("pruned"))


_FROM_ONE = run_sql(edges_sql("page_link"), apps.min_label(), HALVES, max_rounds=2, want="log", seeds="v = (select max(src) from e)")
put("rows_read", _rows_read, f"select round, count(*) as active, cast(sum(1 + deg) as bigint) as size, case when round = 0 then true end as pruned from ({_FROM_ONE}) l join {_DEG} d using (v) group by round")


def _globals(s: SparkSession, d: str) -> DataFrame:
    """Globals that an ordered run writes: the order of its updates as text, and a composition of maps, which don't commute; and whether unordered runs differ."""
    g = table_graph(s, d, "nation_star")
    made = {"order": ("cast(v as string) || ','", reducers.text()), "maps": ("v", reducers.affine()), "total": ("x", reducers.add())}
    run = kinds.run_ordered(g, apps.mean_probe(), None, halves(g), max_rounds=2, reducers=made).reducers
    loose = {kinds.run_chromatic(g, apps.mean_probe(), None, halves(g), max_rounds=1, reducers={"order": made["order"]}, drawn=k).reducers["order"] for k in (1, 2)}
    return s.createDataFrame([(run["order"], ",".join(map(str, run["maps"])), run["total"], len(loose) > 1)], "updates string, maps string, total long, unordered_varies boolean")


put("ordered_globals", _globals)
put_cost("container_costs", lambda log, g: costs.container_costs(log, g, 2, 4), f"select round, count(distinct step * 10 + v % 4) + max(step) + 1 + 4 as bags, (select count(*) from {_DEG} d) as flags_by_color, 2 * (select count(*) from {_DEG} d) as flags_flat, 8 as queues from {_STEP} l group by 1")


def _bound_sql(per_worker: bool) -> str:
    extra, work = ("log2(8)", "8 * count(distinct round)") if per_worker else ("0", "0")
    return f"""with l as {_STEP}, d as {_DEG}, t as (select count(distinct round) as rounds, count(*) as updates, sum(1 + deg) + {work} as work from l join d using (v)),
    sp as (select sum(s + {extra}) as span from (select round, sum(1 + case when n > 1 then log2(n) else 0 end + (select log2(max(deg)) from d)) as s from (select round, step, count(*) as n from l group by 1, 2) x group by 1) y)
    select rounds, updates, cast(work as bigint) as work, round(span, 6) as span, round(work / span, 6) as parallelism, round(greatest(work / 8, span), 6) as at_least, round(work / 8 + span, 6) as at_most, work / span >= 80 as enough from t, sp"""


put_cost("bound_run", lambda log, g: costs.run_bounds(log, g, 2, 8), _bound_sql(True))
put_cost("bound_ordered", lambda log, g: costs.run_bounds(log, g, 2, 8, per_worker=False), _bound_sql(False))
put_cost("parallelism", lambda log, g: costs.run_bounds(log, g, 2, 8).select("parallelism", "enough"), f"select parallelism, enough from ({_bound_sql(True)}) b")
put_cost("span_model", lambda log, g: costs.run_bounds(log, g, 2, 8).select("span"), f"select span from ({_bound_sql(True)}) b")
put_cost("speedup_bounds", lambda log, g: costs.run_bounds(log, g, 2, 8).select("at_least", "at_most"), f"select at_least, at_most from ({_bound_sql(True)}) b")
put_cost("scalability_rule", lambda log, g: costs.run_bounds(log, g, 2, 8).select("enough"), f"select enough from ({_bound_sql(True)}) b")
put_cost("bound_round", lambda log, g: costs.round_bounds(log, g, 8).select("round", "work", "bound"), f"select round, cast(sum(1 + deg) as bigint) as work, cast(sum(1 + deg) + 8 as bigint) as bound from {_STEP} l join {_DEG} d using (v) group by 1")
put_cost("gather_rows", lambda log, g: costs.round_bounds(log, g, 8).select("round", "gathered"), f"select round, cast(sum(deg) as bigint) as gathered from {_STEP} l join {_DEG} d using (v) group by 1")
for _name, _column in (("cost_bitvector_flat", "flags_flat"), ("cost_bitvector_grouped", "flags_by_color"), ("cost_worker_queues", "queues")):
    put_cost(_name, lambda log, g, c=_column: costs.container_costs(log, g, 2, 4).select("round", c), f"select round, {_column} from (select distinct round, 2 * (select count(*) from {_DEG} d) as flags_flat, (select count(*) from {_DEG} d) as flags_by_color, 8 as queues from {_STEP} l) t")
put("cost_bag_space", lambda s, d: _bags(s, d).items.agg((F.countDistinct("color") * 4 + F.count("*")).alias("cells")), f"select count(distinct color) * 4 + count(*) as cells from {BAGS} b")
_ALL = run_sql(edges_sql("user_event"), apps.min_label().activating_all(), HALVES, max_rounds=2, want="log")
_SENT = f"with l as (select round, v, v % 2 as step from ({_ALL}) x), e as ({edges_sql('user_event')}), t as (select l.round, e.dst, coalesce(o.step > l.step, false) as absorbed from l join e on e.src = l.v left join l o on o.round = l.round and o.v = e.dst)"


def _outcomes(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "user_event")
    return costs.activation_outcomes(kinds.run_chromatic(g, apps.min_label().activating_all(), None, halves(g), max_rounds=2).log, g)


put("activation_outcomes", _outcomes, f"{_SENT} select round, count(*) as sent, cast(count(*) filter (absorbed) as bigint) as absorbed, count(distinct case when not absorbed then dst end) as queued, count(*) filter (not absorbed) - count(distinct case when not absorbed then dst end) as duplicates from t group by 1")


def _drained(s: SparkSession, d: str) -> DataFrame:
    g = table_graph(s, d, "user_event")
    run = kinds.run_chromatic(g, apps.min_label().activating_all(), None, halves(g), max_rounds=2, dedupe="drain")
    return s.createDataFrame([(r, own, n) for r, n, own in run.drained], "round int, queued long, in_bags long")


put("activation_drain_dedupe", _drained, f"{_SENT} select round, count(distinct case when not absorbed then dst end) as queued, count(*) filter (not absorbed) as in_bags from t group by 1")
#: Name -> a group's two means, over and under, of which the ratio is averaged geometrically: quantities of returned and other lines by part, prices of the first and the later lines by order.
MEASURED = {
    "all_active": "select cast(sum(case when l_returnflag = 'R' then l_quantity end) as double) / count(case when l_returnflag = 'R' then 1 end) as a, cast(sum(case when l_returnflag <> 'R' then l_quantity end) as double) / count(case when l_returnflag <> 'R' then 1 end) as b from {lineitem} group by l_partkey having count(case when l_returnflag = 'R' then 1 end) > 0 and count(case when l_returnflag <> 'R' then 1 end) > 0",
    "ordered": "select cast(sum(case when l_linenumber = 1 then l_quantity end) as double) / count(case when l_linenumber = 1 then 1 end) as a, cast(sum(case when l_linenumber > 1 then l_quantity end) as double) / count(case when l_linenumber > 1 then 1 end) as b from {lineitem} group by l_orderkey having count(case when l_linenumber = 1 then 1 end) > 0 and count(case when l_linenumber > 1 then 1 end) > 0",
}
for _name, _means in MEASURED.items():
    put(f"geomean_{_name}", lambda s, d, m=_means: costs.geomean(spark_sql(s, d, lambda q: m), "a", "b"), f"select round(exp(avg(ln(a / b))), 6) as geomean from ({duck_sql(lambda q, m=_means: m)}) t where a > 0 and b > 0")
for _name, (_over, _under, _rows) in experiments.TIMES.items():
    if _name in MEASURED:
        continue
    put(f"geomean_{_name}", lambda s, d, r=_rows, o=_over, u=_under: costs.geomean(s.createDataFrame(r, f"{o} double, {u} double"), o, u), f"select round(exp(avg(ln(a / b))), 6) as geomean from (values {', '.join(f'({a}::double, {b}::double)' for a, b in _rows)}) t(a, b)")

QUERIES["geomean_ratio"], ORACLES["geomean_ratio"] = QUERIES["geomean_rw_lock"], ORACLES["geomean_rw_lock"]
relational.register(put)
QUERIES["scan_edge_list"], ORACLES["scan_edge_list"] = QUERIES["scan_edge_list_csv"], ORACLES["scan_edge_list_csv"]
feeds.register(put)
experiments.register(put)
ORACLES = {k: v for k, v in ORACLES.items() if v}
