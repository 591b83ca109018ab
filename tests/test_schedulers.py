from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from chroma_rounds.graph import from_pairs
from chroma_rounds.operators.coloring import color_graph
from chroma_rounds.schedulers import kinds
from chroma_rounds.updates import applications as apps

PAIRS = [(1, 2), (1, 3), (2, 3), (2, 4), (3, 5), (4, 5), (5, 6)]
START = {1: 10, 2: 20, 3: 30, 4: 40, 5: 50, 6: 0}


@pytest.fixture(scope="module")
def six(spark):
    return from_pairs(spark.createDataFrame(PAIRS, "src long, dst long").withColumn("w", F.lit(1)))


@pytest.fixture(scope="module")
def color(six):
    return color_graph(six).persist()


UPDATE = replace(apps.min_label(), start=lambda q: {"x": "case v " + " ".join(f"when {v} then {x}" for v, x in START.items()) + " end"})


def order(res):
    rows = sorted(((r["round"], r["step"], r["rank"] or 0, r["v"]) for r in res.log.collect()), key=lambda r: (r[0], r[1], r[2], r[3]))
    return [[v for k, _, _, v in rows if k == n] for n in range(max(r[0] for r in rows) + 1)]


def test_greedy_colours(color):
    assert dict(map(tuple, color.collect())) == {2: 0, 5: 0, 3: 1, 4: 1, 6: 1, 1: 2}


def test_all_seeded(six, color):
    res = kinds.run_chromatic(six, UPDATE, None, color)
    assert order(res) == [[2, 5, 3, 4, 6, 1], [2, 5, 3], [4, 1]]
    assert {r["x"] for r in res.state.collect()} == {0}


def test_one_seed_with_ranks(spark, six, color):
    res = kinds.run_ordered(six, UPDATE, spark.createDataFrame([(5,)], "v long"), color)
    assert order(res) == [[5], [3, 4, 6], [2, 5, 1], [2, 3, 4]]
    ranks = sorted(r["rank"] for r in res.log.collect())
    assert ranks == list(range(10))


def test_no_change_activates_nothing(spark, six, color):
    res = kinds.run_chromatic(six, UPDATE, spark.createDataFrame([(6,)], "v long"), color)
    assert order(res) == [[6]]


def test_plain_queue(six):
    res = kinds.run_serial(six, UPDATE)
    rows = sorted((r["round"], r["rank"], r["v"]) for r in res.log.collect())
    assert [[v for k, _, v in rows if k == n] for n in range(4)] == [[1, 2, 3, 4, 5, 6], [1, 2, 3, 4], [1, 2, 5], [3, 1, 4]]


def serial(update_order, rounds, x, near):
    """The whole-mean probe, one vertex at a time."""
    for _ in range(rounds):
        for v in update_order:
            x[v] = (x[v] + sum(x[u] for u in near[v])) // (1 + len(near[v]))
    return x


def test_static_rounds_equal_the_serial_run(six, color):
    near = {v: [b for a, b in PAIRS if a == v] + [a for a, b in PAIRS if b == v] for v in range(1, 7)}
    got = kinds.run_static(six, apps.mean_probe(), color, rounds=2).state.collect()
    assert {r["v"]: r["x"] for r in got} == serial([2, 5, 3, 4, 6, 1], 2, {v: v * 100 for v in near}, near)


def test_sweep_updates_in_the_same_sweep(six, color):
    res = kinds.run_sweep_colors(six, UPDATE, None, color, max_rounds=9)
    assert [len(x) for x in order(res)] == [6, 5]
    assert {r["x"] for r in res.state.collect()} == {0}


def test_budget_and_modes(six, color):
    res = kinds.run_chromatic(six, UPDATE, None, color, max_updates=4)
    assert res.log.count() == 4 and res.modes[0] == (0, 6, "bitmap")


def test_blocks_give_the_same_run_and_sparse_rounds_read_few_rows(spark):
    n = 60
    chain = from_pairs(spark.createDataFrame([(i, i + 1) for i in range(n - 1)], "src long, dst long").withColumn("w", F.lit(1)))
    color = chain.vertices.select("v", F.pmod("v", F.lit(2)).cast("int").alias("color"))
    seeds = spark.createDataFrame([(3,)], "v long")
    update = replace(apps.min_label(), start=lambda q: {"x": "case when v = 3 then 0 when v = 2 then 1 else 7 end"})
    runs = [kinds.run_ordered(chain, update, seeds, color, max_rounds=3, block_rows=k) for k in (2, 1000)]
    a, b = ({r["v"]: r["x"] for r in x.state.collect()} for x in runs)
    assert a == b
    assert sorted(map(tuple, runs[0].log.collect())) == sorted(map(tuple, runs[1].log.collect()))
    assert all(e == 2 * (n - 1) for _, e, _ in runs[1].reads)
    assert all(e < (n - 1) / 2 and v < n / 2 for _, e, v in runs[0].reads[:1])


def test_rounds_are_merged_into_the_base(spark, six, color):
    from chroma_rounds.schedulers import rounds

    old, rounds.MERGE = rounds.MERGE, 1000
    many = kinds.run_static(six, apps.mean_probe(), color, rounds=4).state.collect()
    rounds.MERGE = 0
    each = kinds.run_static(six, apps.mean_probe(), color, rounds=4).state.collect()
    rounds.MERGE = old
    assert sorted(map(tuple, many)) == sorted(map(tuple, each))


def test_globals_in_rank_order(spark, six, color):
    from chroma_rounds.operators import reducers

    value = "cast(v as string) || ','"
    got = [kinds.run_ordered(six, UPDATE, spark.createDataFrame([(5,)], "v long"), color, reducers={"order": (value, reducers.text()), "sum": ("x", reducers.add()), "map": ("v", reducers.affine())}) for _ in range(2)]
    assert got[0].reducers == got[1].reducers
    assert got[0].reducers["order"] == "5,3,4,6,2,5,1,2,3,4," and got[0].reducers["sum"] == sum(reducers_sum(got[0], UPDATE, six))
    pair = [1, 0]
    for v in (5, 3, 4, 6, 2, 5, 1, 2, 3, 4):
        pair = reducers.affine().join(pair, [v % 97 + 2, v % 89])
    assert got[0].reducers["map"] == pair
    loose = {kinds.run_chromatic(six, UPDATE, None, color, reducers={"order": (value, reducers.text())}, drawn=k).reducers["order"] for k in (1, 2, 3)}
    assert len(loose) > 1


def reducers_sum(res, update, g):
    """The values that the updates of a log write, one at a time."""
    near = {v: [b for a, b in PAIRS if a == v] + [a for a, b in PAIRS if b == v] for v in range(1, 7)}
    x = dict(START)
    for r in sorted(res.log.collect(), key=lambda r: r["rank"]):
        x[r["v"]] = min([x[r["v"]], *(x[u] for u in near[r["v"]])])
        yield x[r["v"]]


def test_flags_that_wait_for_the_next_sweep(spark, six, color):
    seeds = spark.createDataFrame([(5,)], "v long")
    runs = [kinds.run_sweep_colors(six, UPDATE, seeds, color, max_rounds=9, carry=c) for c in ("same_round", "next_round")]
    assert len(order(runs[0])[0]) > len(order(runs[1])[0]) == 1
    assert {r["x"] for x in runs for r in x.state.collect()} == {0}


def test_long_chains_take_no_job_a_step(spark, monkeypatch):
    from chroma_rounds.plans import store

    n = 40
    path = spark.createDataFrame([(a, b) for i in range(n - 1) for a, b in ((i, i + 1), (i + 1, i))], "src long, dst long")
    key = spark.range(n + 1).select(F.col("id").alias("v"), F.struct("id").alias("p"))
    labels, stored = [], store.stored
    monkeypatch.setattr(store, "stored", lambda df, label, by=None: labels.append(label) or stored(df, label, by))
    want = {**{v: v for v in range(n)}, n: 0}
    assert dict(map(tuple, kinds.longest_chains(path, key).collect())) == want
    assert len(labels) < 6
    monkeypatch.setattr(kinds, "FEW_PAIRS", -1)
    monkeypatch.setattr(kinds, "STEPS_BEFORE_TAIL", 3)
    assert dict(map(tuple, kinds.longest_chains(path, key).collect())) == want


@pytest.mark.parametrize("update", [apps.mean_probe(), apps.weighted_paths(3)])
def test_steps_of_one_task_give_the_same_run(spark, monkeypatch, update):
    import random

    from chroma_rounds.schedulers import rounds

    rng = random.Random(8)
    g = from_pairs(spark.createDataFrame([(rng.randrange(30), rng.randrange(30), rng.randrange(1, 9)) for _ in range(50)], "src long, dst long, w long"))
    runs = []
    for most in (rounds.SMALL_STEP, -1):
        monkeypatch.setattr(rounds, "SMALL_STEP", most)
        res = kinds.run_locks(g, update, max_rounds=2)
        runs.append((sorted(map(tuple, res.state.collect())), sorted(map(str, res.log.collect()))))
    assert runs[0] == runs[1]


def test_graphs_of_the_applications_are_stored_once(spark):
    from chroma_rounds.experiments import applications_of

    made = applications_of(spark, "/root/testdata/sf0.001")
    assert len(made) == 5 and all(hasattr(g.edges, "stored_path") for _, g, _, _ in made)


def test_runs_are_side_by_side_and_keep_their_order(spark):
    import threading

    from chroma_rounds.experiments import side_by_side

    both = threading.Barrier(2, timeout=60)
    assert [df.head()[0] for df in side_by_side(spark, [lambda k=k: (both.wait(), spark.range(k, k + 1))[1] for k in range(2)])] == [0, 1]
