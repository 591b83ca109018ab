"""Queries against their SQL on the smallest tables."""

from collections import Counter
from pathlib import Path

import pytest

from chroma_rounds import queries as q

SF = "/root/testdata/sf0.001"
NAMES = [
    "graph_page_link", "graph_user_event", "gen_grid3d", "gen_power_law", "graph_relabel_dense", "colouring_random", "colour_mex_check", "chromatic_pagerank", "ordered_minlabel", "static_chromatic", "rw_lock_run", "sweep_color_run", "bsp_run",
    "hybrid_switch", "coem_labels", "gibbs_potts", "bag_drain", "counting_sort", "stale_pairs", "reducer_affine", "reducer_unordered_varies", "container_costs", "bound_run", "geomean_rw_lock", "join_asof_events", "metrics_cube", "udtf_neighbours", "stream_session", "stream_reactivate", "experiment_densities",
]


def plain(v):
    return repr(round(v, 9)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for p in Path(SF).glob("*.parquet"):
        con.execute(f"create view {p.stem} as select * from '{p}'")
    want = con.execute(q.ORACLES[name])
    names = [d[0] for d in want.description]
    got = q.QUERIES[name](spark, SF)
    assert sorted(got.columns) == sorted(names)
    assert Counter(tuple(plain(r[n]) for n in names) for r in got.collect()) == Counter(tuple(map(plain, r)) for r in want.fetchall())


def test_factors_fit_better_with_more_sweeps(spark):
    from chroma_rounds.experiments import als, als_error
    from chroma_rounds.sources.tables import table_graph

    g = table_graph(spark, SF, "user_event")
    assert als_error(g, als(g, 2, 2)) < als_error(g, als(g, 2, 0))


def test_entry_point_has_every_query():
    import __spark_entry__ as e

    assert set(q.QUERIES) <= set(e.queries()) and set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["noisy_image", "denoise_icm", "denoise_error"])
def test_pixels_just_below_an_edge(spark, tmp_path, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    con.execute(f"copy (select v::bigint as vec_id, list_transform(range(0, 64), lambda c: case when (c + v) % 3 = 0 then -5.8e-8 when c % 2 = 0 then 0.9999999 else -1e-9 end)::float[] as embedding, 0 as label from range(0, 3) t(v)) to '{tmp_path}/embeddings.parquet'")
    con.execute(f"create view embeddings as select * from '{tmp_path}/embeddings.parquet'")
    want = con.execute(q.ORACLES[name])
    names = [d[0] for d in want.description]
    got = q.QUERIES[name](spark, str(tmp_path))
    assert Counter(tuple(plain(r[n]) for n in names) for r in got.collect()) == Counter(tuple(map(plain, r)) for r in want.fetchall())


@pytest.mark.parametrize("name", ["gen_grid2d", "gen_grid3d", "gen_recursive_matrix", "gen_power_law", "gen_random_local_4", "gen_random_local_25", "gen_banded_mesh", "geomean_all_active", "geomean_ordered"])
def test_generated_rows_come_from_a_given_table(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for p in Path(SF).glob("*.parquet"):
        con.execute(f"create view {p.stem} as select * from '{p}'")
    want = con.execute(q.ORACLES[name])
    names = [d[0] for d in want.description]
    got = q.QUERIES[name](spark, SF)
    assert got.inputFiles()
    assert Counter(tuple(plain(r[n]) for n in names) for r in got.collect()) == Counter(tuple(map(plain, r)) for r in want.fetchall())
