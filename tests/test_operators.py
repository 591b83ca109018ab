import random

import pytest
from pyspark.sql import functions as F

from chroma_rounds.graph import from_csr, from_pairs
from chroma_rounds.operators import bags, coloring, costs, reducers
from chroma_rounds.operators.ordering import positions, prefix_sums
from chroma_rounds.queries import LOG_TREE


@pytest.fixture(scope="module")
def some(spark):
    rng = random.Random(3)
    return from_pairs(spark.createDataFrame([(rng.randrange(40), rng.randrange(40)) for _ in range(120)], "src long, dst long").withColumn("w", F.lit(1)))


def test_parallel_colouring_is_the_greedy_one(some):
    a = sorted(map(tuple, coloring.color_graph(some).collect()))
    assert a == sorted(map(tuple, coloring.greedy_color(some).collect()))
    top = max(r["deg"] for r in some.degrees().collect())
    assert max(c for _, c in a) <= top


@pytest.mark.parametrize("order", ["llf", "random", "id"])
def test_orders_give_valid_colourings(some, order):
    c = coloring.color_graph(some, order)
    assert coloring.violations(some.edges, c).count() == 0 and c.count() == some.vertices.count()


def test_recolouring_never_needs_more(some):
    c = coloring.color_graph(some, "random")
    again = coloring.iterated_greedy(some, c)
    assert coloring.violations(some.edges, again).count() == 0
    assert again.agg(F.max("color")).head()[0] <= c.agg(F.max("color")).head()[0]


def test_splits_stay_valid(some):
    c = coloring.split_colors(coloring.color_graph(some), 12)
    assert c.select("color").distinct().count() == 12 and coloring.violations(some.edges, c).count() == 0


def test_worked_example_of_bags(spark):
    held = {0: {0: [1, 2, 3], 1: [4]}, 2: {0: [11], 2: [12, 13]}, 3: {1: [21, 22, 23, 24, 25]}, 6: {0: [33, 44, 28], 1: [84], 2: [5, 79, 10]}}
    rows = [(v, k, p) for k, parts in held.items() for p, items in parts.items() for v in items]
    offsets, collected = bags.ColorBags(spark.createDataFrame(rows, "v long, color int, p int")).drain()
    assert sorted(map(tuple, offsets.collect())) == [(0, 0, 4), (2, 2, 3), (3, 4, 5), (6, 5, 7)]
    assert [(r["k"], r["p"], sorted(r["items"])) for r in sorted(collected.collect(), key=lambda r: r["pos"])] == [(k, p, sorted(i)) for k, parts in held.items() for p, i in parts.items()]


def test_log_tree_of_the_worked_example(spark):
    got = bags.flattened_log(spark.createDataFrame([x[1:] for x in LOG_TREE], "node int, left int, right int, size int")).orderBy("pos").collect()
    assert [LOG_TREE[r["node"]][0] for r in got] == ["e1", "e4", "e6", "e7", "e8"]


def test_priorities_order_the_next_vector(spark):
    pairs = spark.createDataFrame([("u", 0, 2, 0), ("v", 0, 1, 0), ("v", 0, 3, 0)], "v string, color int, rank long, pos int")
    got = sorted(bags.ordered_drain(pairs).collect(), key=lambda r: r["at"])
    assert [(r["v"], r["rank"]) for r in got] == [("v", 1), ("u", 2)]


@pytest.mark.parametrize("make", [reducers.add, reducers.least, reducers.greatest, reducers.affine, reducers.matrix, reducers.last])
def test_folds_don_t_depend_on_partitions(spark, make):
    rows = spark.range(200).withColumn("x", (F.col("id") * 37) % 101)
    assert reducers.fold(rows.repartition(7), "id", F.col("x"), make()) == reducers.fold(rows.coalesce(1), "id", F.col("x"), make())


def test_concatenation_by_rank(spark):
    rows = spark.createDataFrame([(k, chr(97 + k % 26)) for k in range(60)], "k long, x string").repartition(5)
    assert reducers.fold(rows, "k", F.col("x"), reducers.text()) == "".join(chr(97 + k % 26) for k in range(60))
    assert reducers.fold(rows.filter("k < 0"), "k", F.col("x"), reducers.text()) == ""


def test_prefix_sums_and_positions(spark):
    rows = spark.range(1000).select(F.col("id").alias("k"), (F.col("id") % 7).alias("x")).repartition(6)
    got = sorted(map(tuple, prefix_sums(rows, ["k"], "x", "before").select("k", "before").collect()))
    assert got == [(k, sum(i % 7 for i in range(k))) for k in range(1000)]
    assert sorted(r["at"] for r in positions(rows, ["x", "k"], "at").collect()) == list(range(1000))


def test_csr_round_trip(some):
    back = from_csr(some.csr())
    assert back.edges.select("src", "dst").exceptAll(some.edges.select("src", "dst")).count() == 0


@pytest.mark.parametrize("most", [1_000_000, 3])
def test_csr_of_shared_keys_makes_no_pairs(spark, tmp_path, monkeypatch, most):
    from chroma_rounds.operators import shared_keys
    from chroma_rounds.sources import tables

    rng = random.Random(4)
    html = {2**40 * (k % 3) + k: "".join(f'<a href="/p{rng.randrange(12)}">' for _ in range(k % 4)) + ('<a href="/all">' if k < 25 else "") for k in range(40)}
    spark.createDataFrame([*html.items(), (None, '<a href="/all">'), (99, None), (100, '<a href="/alone">')], "page_id long, html string").write.parquet(f"{tmp_path}/pages.parquet")
    g = tables.table_graph(spark, str(tmp_path), "page_colink")
    want = sorted(map(tuple, from_pairs(g.edges).csr().collect()))
    monkeypatch.setattr(shared_keys, "BATCH_TARGETS", 30)
    monkeypatch.setattr(shared_keys.csr_of_members, "__defaults__", (most,))
    if most > 3:
        g = type(g)(g.vertices.limit(0), g.edges.limit(0), g.members)
    assert sorted(map(tuple, g.csr().collect())) == want and len(want) > 25


def test_csr_without_shared_keys_is_empty(spark):
    from chroma_rounds.operators.shared_keys import csr_of_members

    assert csr_of_members(spark.createDataFrame([(1, "a"), (2, "b"), (2, "b")], "v long, key string")).count() == 0


def test_handshake_and_bounds(some):
    log = some.vertices.select(F.lit(0).alias("round"), F.pmod("v", F.lit(3)).cast("int").alias("step"), "v")
    size = costs.sizes(log, some).head()["size"]
    assert size == some.vertices.count() + some.edges.count()
    b = costs.run_bounds(log, some, 3, 4).head()
    assert b["at_least"] <= b["at_most"] and b["work"] == size + 4


def test_beliefs_of_trees_are_exact(spark):
    import itertools

    from chroma_rounds.graph import DataGraph
    from chroma_rounds.updates.messages import run_messages

    rng = random.Random(8)
    n = 9
    links = [(rng.randrange(i), i) for i in range(1, n)]
    own = {v: rng.randint(-3, 3) for v in range(n)}
    weight = {e: rng.randint(1, 2) for e in links}
    pairs = spark.createDataFrame([(a, b, weight[a, b]) for a, b in links], "src long, dst long, w long")
    g = DataGraph(spark.createDataFrame(list(own.items()), "v long, y long"), from_pairs(pairs).edges)
    got = {r["v"]: r["belief"] for r in run_messages(g, coloring.color_graph(g), cost=2).beliefs.collect()}
    scores = {x: sum(own[v] * x[v] for v in own) - sum(2 * w * (x[a] != x[b]) for (a, b), w in weight.items()) for x in itertools.product((0, 1), repeat=n)}
    assert got == {v: max(s for x, s in scores.items() if x[v]) - max(s for x, s in scores.items() if not x[v]) for v in own}


def test_singular_values_equal_those_of_numpy(spark):
    import numpy as np

    from chroma_rounds.experiments import singular_triplets

    m = np.random.default_rng(4).integers(1, 9, (4, 3))
    m[0] += 20
    pairs = spark.createDataFrame([(2 * i, 2 * j + 1, int(m[i, j])) for i in range(4) for j in range(3)], "src long, dst long, w long")
    found = singular_triplets(from_pairs(pairs), 2, sweeps=8)
    want = np.linalg.svd(m.astype(float))[1]
    assert abs(found[0].sigma - want[0]) < 1e-6 * want[0] and found[0].residual < 1e-4
    assert abs(found[1].sigma - want[1]) < 0.05 * want[1]


def test_two_sided_descent_settles_at_the_least_value(spark):
    from chroma_rounds.schedulers import kinds
    from chroma_rounds.updates.applications import coordinate_descent

    g = from_pairs(spark.createDataFrame([(1, 2, 1), (2, 3, 2), (1, 8, 1), (8, 10, 1)], "src long, dst long, w long"))
    run = kinds.run_chromatic(g, coordinate_descent(), None, None)
    x = {r["v"]: r["x"] for r in run.state.collect()}
    near = {}
    for r in g.edges.collect():
        near.setdefault(r["src"], []).append((r["dst"], r["w"]))
    for v, own in near.items():
        left = (v % 11 - 5) * 10_000_000 - sum(w * x[u] for u, w in own)
        assert abs(x[v] * (1 + sum(w for _, w in own)) - (0 if abs(left) <= 2_000 else left - 2_000 * (1 if left > 0 else -1))) < 400
    assert min(x.values()) < 0 < max(x.values())


def test_tail_of_a_long_colouring_runs_in_one_task(spark, monkeypatch):
    n = 45
    pairs = [(a, b, 1) for a in range(n) for b in range(a + 1, n)] + [(100 + k, k % n, 1) for k in range(30)] + [(100 + k, 101 + k, 1) for k in range(29)]
    g = from_pairs(spark.createDataFrame(pairs, "src long, dst long, w long"))
    made, whole = [], coloring.stored
    monkeypatch.setattr(coloring, "stored", lambda df, label: made.append(label) or whole(df, label))
    got = {r["v"]: r["color"] for r in coloring.color_graph(g).collect()}
    near = {}
    for a, b, _ in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {}
    for v in sorted(near, key=lambda v: (-len(near[v]), v)):
        used = {want[u] for u in near[v] if u in want}
        want[v] = next(k for k in range(len(near)) if k not in used)
    assert got == want and max(got.values()) == n - 1
    assert made.count("coloring-ready") <= 32
