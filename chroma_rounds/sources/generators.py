"""Generated graphs, all arithmetic and md5, so that any engine makes the same ones.

Cells and draws are numbered: by a counter, or with ``rows`` by the keys of a given table, ``i`` in a query over a
dialect. Then a graph grows with its table, and where ends are drawn among ``n`` vertices, ``n`` is its number of rows.
"""

from __future__ import annotations


def _range(q, n: int) -> str:
    return f"(select {q.each(f'range(0, {n})' if q.name == 'duck' else f'sequence(0, {n - 1})')} as i)"


def _cells(q, n: int, rows: str | None) -> str:
    return f"({rows})" if rows else _range(q, n)


def _size(n: int, rows: str | None) -> str:
    """The number of vertices: ``n``, or that of the rows."""
    return f"(select count(*) from ({rows}) z)" if rows else str(n)


def _draw(q, *parts: str) -> str:
    return q.draw(q.words(*parts))


def grid2d(q, h: int = 20, w: int = 30, rows: str | None = None) -> str:
    """With ``rows``, of ids: ``w`` cells wide, and a cell is linked to those beside and below it that are there."""
    if rows:
        a, there = f"(select cast(i as bigint) as v from ({rows}) s)", f"(select distinct cast(i as bigint) as u from ({rows}) s)"
        side = lambda cond, step: f"select v as src, u as dst, cast(1 as bigint) as w from {a} a join {there} b on u = v + {step}{cond}"
        return f"{side(f' and v % {w} + 1 < {w}', 1)} union all {side('', w)}"
    cells = f"select cast({q.div('i', str(w))} as bigint) as r, cast(i % {w} as bigint) as c from {_range(q, h * w)} t"
    return f"select r * {w} + c as src, r * {w} + c + 1 as dst, cast(1 as bigint) as w from ({cells}) a where c + 1 < {w} union all select r * {w} + c, (r + 1) * {w} + c, cast(1 as bigint) from ({cells}) b where r + 1 < {h}"


def grid3d(q, a: int = 6, b: int = 7, c: int = 8, rows: str | None = None) -> str:
    """With ``rows``, of ids: layers of ``b`` by ``c`` cells, as many as there are."""
    if rows:
        own, there = f"(select cast(i as bigint) as v from ({rows}) s)", f"(select distinct cast(i as bigint) as u from ({rows}) s)"
        link = lambda cond, step: f"select v as src, u as dst, cast(1 as bigint) as w from {own} a join {there} b on u = v + {step}{cond}"
        return " union all ".join([link(f" and v % {c} + 1 < {c}", 1), link(f" and {q.div('v', str(c))} % {b} + 1 < {b}", c), link("", b * c)])
    cells = f"select cast(i as bigint) as v, i % {c} as z, {q.div('i', str(c))} % {b} as y, {q.div('i', str(b * c))} as x from {_range(q, a * b * c)} t"
    side = lambda cond, step: f"select v as src, v + {step} as dst, cast(1 as bigint) as w from ({cells}) s where {cond}"
    return " union all ".join([side(f"z + 1 < {c}", 1), side(f"y + 1 < {b}", c), side(f"x + 1 < {a}", b * c)])


def recursive_matrix(q, scale: int = 8, edges: int = 1500, seed: int = 1, rows: str | None = None) -> str:
    """Each edge picks a quadrant for each bit: in hundredths 57, 19, 19, 5."""
    pick = (lambda k: f"p{k}") if rows else lambda k: f"({_draw(q, str(seed), 'i', str(k))} % 100)"
    if rows:
        # Four bits from the digits of one draw.
        draws = ", ".join(f"{_draw(q, str(seed), 'i', str(k))} as d{k}" for k in range(-(-scale // 4)))
        bits = ", ".join(q.div(f"d{k // 4}", str(100 ** (k % 4))) + f" % 100 as p{k}" for k in range(scale))
        rows = f"select {bits} from (select {draws} from ({rows}) s) u"
    row = " + ".join(f"case when {pick(k)} >= 76 then {1 << k} else 0 end" for k in range(scale))
    col = " + ".join(f"case when {pick(k)} >= 95 or {pick(k)} between 57 and 75 then {1 << k} else 0 end" for k in range(scale))
    return f"select cast({row} as bigint) as src, cast({col} as bigint) as dst, cast(1 as bigint) as w from {_cells(q, edges, rows)} t"


def power_law(q, n: int = 500, edges: int = 2500, seed: int = 2, rows: str | None = None, vertices: str | None = None) -> str:
    """One end at random, the other near 0 by the square of a draw."""
    n = _size(n, vertices)
    a = f"{_draw(q, str(seed), 'i', chr(39) + 'a' + chr(39))} % {n}"
    u = f"({_draw(q, str(seed), 'i', chr(39) + 'b' + chr(39))} % 100000)"
    cube = q.div(f"{q.div(f'{u} * {u}', '100000')} * {n}", "100000")
    return f"select cast({a} as bigint) as src, cast({cube} as bigint) as dst, cast(1 as bigint) as w from {_cells(q, edges, rows)} t"


def random_local(q, n: int = 400, reach: int = 4, degree: int = 5, seed: int = 3, rows: str | None = None) -> str:
    """Ends within ``reach * degree`` of each other."""
    step = f"1 + {_draw(q, str(seed), 'i')} % {reach * degree}"
    at = q.div("i", str(degree))
    each = f"(select i * {degree} + k as i from ({rows}) s, {_range(q, degree).replace(' as i)', ' as k)')} d)" if rows else _range(q, n * degree)
    return f"select cast({at} as bigint) as src, cast(({at} + {step}) % {_size(n, rows)} as bigint) as dst, cast(1 as bigint) as w from {each} t"


def banded_mesh(q, n: int = 300, band: int = 6, rows: str | None = None) -> str:
    """Each vertex meets the next ``band``."""
    if rows:
        own, there = f"(select cast(i as bigint) as v, k from ({rows}) s, {_range(q, band).replace(' as i)', ' as k)')} d)", f"(select distinct cast(i as bigint) as u from ({rows}) s)"
        return f"select v as src, u as dst, cast(1 as bigint) as w from {own} a join {there} b on u = v + 1 + k"
    at = q.div("i", str(band))
    return f"select cast({at} as bigint) as src, cast({at} + 1 + i % {band} as bigint) as dst, cast(1 as bigint) as w from {_range(q, n * band)} t where {at} + 1 + i % {band} < {n}"


GENERATED = {"grid2d": grid2d, "grid3d": grid3d, "recursive_matrix": recursive_matrix, "power_law": power_law, "random_local_4": random_local, "random_local_25": lambda q: random_local(q, 400, 25, 5, 4), "banded_mesh": banded_mesh}

#: The same graphs over the keys of given tables: vertices are customers or parts, and each order or, for 4,096 vertices of the recursive matrix, each customer draws an edge.
CUSTOMERS, PARTS, ORDERS = ("select c_custkey as i from {customer}", "select p_partkey as i from {part}", "select o_orderkey as i from {orders}")
OF_TABLES = {
    "grid2d": lambda q: grid2d(q, rows=PARTS),
    "grid3d": lambda q: grid3d(q, rows=PARTS),
    "recursive_matrix": lambda q: recursive_matrix(q, 12, rows=CUSTOMERS),
    "power_law": lambda q: power_law(q, rows=ORDERS, vertices=CUSTOMERS),
    "random_local_4": lambda q: random_local(q, rows=CUSTOMERS),
    "random_local_25": lambda q: random_local(q, 400, 25, 5, 4, rows=CUSTOMERS),
    "banded_mesh": lambda q: banded_mesh(q, rows=PARTS),
}
