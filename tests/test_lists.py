"""Packed neighbour lists, and colourings and rounds that pass over them."""

import numpy as np
import pytest

from chroma_rounds.graph import DataGraph, SharedGraph, from_pairs
from chroma_rounds.operators import coloring, lists
from chroma_rounds.schedulers import kinds, rounds
from chroma_rounds.sources.tables import table_graph
from chroma_rounds.updates import applications as apps
from chroma_rounds.updates.compiled import Reader, Unread, program


@pytest.fixture(scope="module")
def shared(spark):
    """Twelve vertices with a key in common, further keys on few, one with wide ids; repeated members, and some without a key or a vertex."""
    rows = [(v, "all") for v in range(12)] * 2 + [(v, f"k{v % 5}") for v in range(3, 30)] + [(1 << 60, "k1"), (99, "alone"), (None, "all"), (5, None)]
    members = spark.createDataFrame(rows, "v bigint, key string")
    one = members.distinct()
    pairs = one.alias("a").join(one.alias("b"), "key").filter("a.v < b.v").selectExpr("a.v as src", "b.v as dst", "1 as w")
    plain = from_pairs(pairs)
    return SharedGraph(plain.vertices, plain.edges, members)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_lists_hold_the_edges_of_the_pairs(shared, monkeypatch):
    monkeypatch.setattr(lists, "BATCH_PAIRS", 7)
    g = shared.listed()
    assert rows(g.edges.select("src", "dst", "w")) == rows(shared.edges.select("src", "dst", "w"))
    assert rows(g.vertices) == rows(shared.vertices) and rows(g.degrees()) == rows(shared.degrees())
    assert g.n_edges() == shared.edges.count() > 200


def test_parts_of_orders_have_lists(spark):
    shared = table_graph(spark, "/root/testdata/sf0.001", "copart")
    g = shared.listed()
    assert rows(g.edges.select("src", "dst", "w")) == rows(shared.edges.select("src", "dst", "w")) and g.n_edges() > 1000


def test_an_empty_table_gives_an_empty_graph(spark, shared):
    g = SharedGraph(shared.vertices, shared.edges, shared.members.limit(0)).listed()
    assert g.n_edges() == 0 and coloring.color_graph(g).count() == 0
    assert kinds.run_chromatic(g, apps.rank(), max_rounds=1).log.count() == 0


@pytest.mark.parametrize("order", ["lf", "random"])
def test_colours_of_lists_are_those_of_pairs(shared, monkeypatch, order):
    monkeypatch.setattr(lists, "PASS_PAIRS", 90)
    assert rows(coloring.color_graph(shared.listed(), order)) == rows(coloring.color_graph(shared, order))


def test_a_round_of_many_colours_takes_a_few_tables(shared, monkeypatch):
    g = shared.listed()
    color = coloring.color_graph(g)
    plain = DataGraph(g.vertices, g.edges)
    written = []
    stored = rounds.stored
    monkeypatch.setattr(rounds, "stored", lambda df, label, *a, **k: written.append(label) or stored(df, label, *a, **k))
    monkeypatch.setattr(lists, "PASS_PAIRS", 120)
    # The mean's result depends on the order of steps; the budget ends the second round within a step.
    got = kinds.run_chromatic(g, apps.mean_probe(), None, color, max_updates=50)
    assert 2 <= written.count("run-new") < 12
    want = kinds.run_chromatic(plain, apps.mean_probe(), None, color, max_updates=50)
    assert rows(got.state) == rows(want.state) and rows(got.log) == rows(want.log)
    assert got.modes == want.modes and got.reads == want.reads and len(got.modes) == 2


def test_weights_and_ranks_pass_too(shared, monkeypatch):
    g = shared.listed()
    color = coloring.color_graph(g)
    # A step with more pairs than a block runs by itself.
    monkeypatch.setattr(lists, "PASS_PAIRS", 40)
    got = kinds.run_ordered(g, apps.weighted_paths(2), None, color, max_rounds=2)
    want = kinds.run_ordered(DataGraph(g.vertices, g.edges), apps.weighted_paths(2), None, color, max_rounds=2)
    assert rows(got.state) == rows(want.state) and rows(got.log) == rows(want.log)


def test_formulas_over_arrays():
    value = lambda text, **env: Reader(text, False).formula({k: np.array(x) for k, x in env.items()}).tolist()
    assert value("case when x < 2 and not y = 1 then -x else (x div y) % 3 end", x=[1, 1, 8], y=[0 + 5, 1, 1]) == [-1, 1, 2]
    assert value("x div y", x=[-7, 7, -7], y=[2, -2, -2]) == [-3, -3, 3] and value("x % y", x=[-7, 7], y=[2, -2]) == [-1, 1]
    with pytest.raises(OverflowError):
        value("x * 4", x=[1 << 62])
    with pytest.raises(ZeroDivisionError):
        value("x div y", x=[1], y=[0])
    for text in ("x / 2", "x is null", "sum(x)", "x 1", "1.5 * x", "md5(x)"):
        with pytest.raises(Unread):
            Reader(text, False)
    assert program(apps.gibbs()) is None and program(apps.rank()) is not None
