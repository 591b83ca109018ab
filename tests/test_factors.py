"""Least-squares factors against plain normal equations, on ids as wide as those made of text hashes."""

import random

import numpy as np

from chroma_rounds.experiments import als, als_error, solved_rows
from chroma_rounds.graph import from_pairs


def plain(edges, ids, factors, sweeps, ridge=1.0):
    x = {v: np.array([(v * 31 + k * 17) % 100 / 100 for k in range(1, factors + 1)]) for v in ids}
    for k in range(2 * sweeps):
        new = {}
        for v in ids:
            near = [(u, w) for a, u, w in edges if a == v]
            if v % 2 == k % 2 and near:
                q, r = np.stack([x[u] for u, _ in near]), np.array([w for _, w in near], float)
                new[v] = np.linalg.solve(q.T @ q + ridge * np.eye(factors), q.T @ r)
        x |= new
    return x


def test_factors_of_wide_ids_solve_the_normal_equations(spark):
    rng = random.Random(5)
    pairs = {(2 * i, 2 * rng.randrange(1 << 60) + 1): rng.randint(1, 9) for i in range(12) for _ in range(4)}
    pairs |= {(2 * i, (1 << 61) - 1): rng.randint(1, 9) for i in range(12)}
    g = from_pairs(spark.createDataFrame([(a, b, w) for (a, b), w in pairs.items()], "src long, dst long, w long"))
    edges = [(r["src"], r["dst"], r["w"]) for r in g.edges.collect()]
    want = plain(edges, {e[0] for e in edges}, 2, 2)
    state = als(g, 2, 2)
    got = {r["v"]: r["x"] for r in state.collect()}
    assert set(got) == set(want) and all(np.allclose(got[v], want[v]) for v in want)
    assert als_error(g, state) < als_error(g, als(g, 2, 0))


def test_a_vertex_goes_on_in_the_next_batch():
    import pyarrow as pa

    v, w, x = np.repeat([1, 2, 5], [3, 5, 1]), np.arange(9.0), np.arange(9.0) + 1
    batch = lambda a, b: pa.RecordBatch.from_arrays([pa.array(c[a:b]) for c in (v, w, x)], names=["v", "w", "x0"])
    rows = lambda cuts: {k: q[0] for out in solved_rows(1, 1.0)(batch(a, b) for a, b in zip(cuts, cuts[1:], strict=False)) for k, q in zip(*(c.to_pylist() for c in out.columns), strict=True)}
    want = {k: float((w * x)[v == k].sum() / (1 + (x * x)[v == k].sum())) for k in (1, 2, 5)}
    for cuts in ([0, 9], [0, 2, 4, 6, 9], [0, 3, 3, 8, 9]):
        got = rows(cuts)
        assert set(got) == set(want) and all(abs(got[k] - want[k]) < 1e-12 for k in want)
