"""The applications. All values are whole numbers, so no result depends on the order of a sum.

Fixed-point scale: ``S``.
"""

from __future__ import annotations

from chroma_rounds.updates.spec import Update

S = 1_000_000_000


def min_label() -> Update:
    """Each vertex takes the smallest label around it."""
    return Update("min_label", lambda q: {"x": "v"}, lambda q: {"m": "min(n_x)"}, lambda q: {"x": "least(o_x, coalesce(m, o_x))"})


def rank(eps: int = 10_000_000, damping: int = 85) -> Update:
    """Page rank; neighbours share their rank over their degree, and a change beyond ``eps`` goes on."""
    return Update(
        "rank",
        lambda q: {"x": f"cast({S} as bigint)", "d": "deg"},
        lambda q: {"m": f"cast(sum({q.div('n_x', 'n_d')}) as bigint)"},
        lambda q: {"x": f"{(100 - damping) * S // 100} + {q.div(f'{damping} * coalesce(m, 0)', '100')}", "d": "o_d"},
        lambda q: f"abs(x - o_x) > {eps}",
    )


def personal_rank(seed: int, eps: int = 10_000_000) -> Update:
    """Page rank whose base term goes to one vertex."""
    base = rank(eps)
    return Update("personal_rank", base.start, base.gather, lambda q: {"x": f"case when v = {seed} then {15 * S // 100} else 0 end + {q.div('85 * coalesce(m, 0)', '100')}", "d": "o_d"}, base.changed)


def hops(seed: int) -> Update:
    """Fewest edges from a vertex; 1000000 where none lead there."""
    return Update("hops", lambda q: {"x": f"case when v = {seed} then 0 else 1000000 end"}, lambda q: {"m": "min(n_x)"}, lambda q: {"x": "least(o_x, coalesce(m, 1000000) + 1)"})


def weighted_paths(seed: int) -> Update:
    """Smallest sum of weights from a vertex."""
    return Update("paths", lambda q: {"x": f"cast(case when v = {seed} then 0 else 1000000000 end as bigint)"}, lambda q: {"m": "min(n_x + w)"}, lambda q: {"x": "least(o_x, coalesce(m, o_x))"})


def k_core(k: int) -> Update:
    """1 while a vertex has ``k`` neighbours that are 1."""
    return Update("k_core", lambda q: {"x": "1"}, lambda q: {"m": "sum(n_x)"}, lambda q: {"x": f"case when o_x = 1 and coalesce(m, 0) >= {k} then 1 else 0 end"})


def mean_probe() -> Update:
    """Whole mean of a vertex and its neighbours: its result depends on the order of updates."""
    return Update("mean", lambda q: {"x": "v % 1000003 * 100"}, lambda q: {"m": "cast(sum(n_x) as bigint)", "c": "count(*)"}, lambda q: {"x": q.div("o_x + coalesce(m, 0)", "1 + coalesce(c, 0)")})


def icm(labels: int = 4, data: int = 2, smooth: int = 3, most: int = 6) -> Update:
    """Image denoising by conditional modes: the label of least data and smoothness cost, the smallest of equals. ``o`` is observed."""

    def gather(q) -> dict[str, str]:
        return {f"c{k}": f"cast(sum(least({smooth} * abs(n_x - {k}), {most})) as bigint)" for k in range(labels)}

    def apply(q) -> dict[str, str]:
        cost = [f"({data} * abs(o_o - {k}) + coalesce(c{k}, 0)) * {labels} + {k}" for k in range(labels)]
        return {"x": f"cast(least({', '.join(cost)}) % {labels} as bigint)", "o": "o_o"}

    return Update("icm", lambda q: {"x": "o", "o": "o"}, gather, apply)


def gibbs(labels: int = 3, seed: int = 7) -> Update:
    """Potts sampling: weight of a label is 1 + 2 ** (number of neighbours that have it, 10 at most), the draw an md5 of seed, round and vertex."""

    def gather(q) -> dict[str, str]:
        return {f"c{k}": f"least(10, count(case when n_x = {k} then 1 end))" for k in range(labels)}

    def apply(q) -> dict[str, str]:
        power = lambda k: "case coalesce(c%d, 0) %s end" % (k, " ".join(f"when {i} then {1 + 2**i}" for i in range(11)))
        sums = [" + ".join(f"({power(j)})" for j in range(k + 1)) for k in range(labels)]
        at = f"({q.draw(q.words(str(seed), 'round', 'v'))} % ({sums[-1]}))"
        return {"x": "case " + " ".join(f"when {at} < {s} then {k}" for k, s in enumerate(sums[:-1])) + f" else {labels - 1} end"}

    return Update("gibbs", lambda q: {"x": f"{q.draw(q.words(str(seed), 'v'))} % {labels}"}, gather, apply, lambda q: "true")


def co_em(eps: int = 1_000_000) -> Update:
    """Class weight from both views: labelled vertices (``y`` is 0 or 1, -1 for none) keep theirs, others take their neighbours' mean."""
    return Update(
        "co_em",
        lambda q: {"x": f"cast(case when y < 0 then {S // 2} else y * {S} end as bigint)", "y": "y"},
        lambda q: {"m": "cast(sum(n_x) as bigint)", "c": "count(*)"},
        lambda q: {"x": f"case when o_y >= 0 or m is null then o_x else {q.div('m', 'c')} end", "y": "o_y"},
        lambda q: f"abs(x - o_x) > {eps}",
    )


def als_rank_one(ridge: int = 1) -> Update:
    """Alternating least squares with one factor a vertex, in thousandths: ratings times factors over squares of factors."""
    return Update(
        "als",
        lambda q: {"x": "cast(1000 + v % 7 as bigint)"},
        lambda q: {"a": "cast(sum(w * n_x) as bigint)", "b": "cast(sum(n_x * n_x) as bigint)"},
        lambda q: {"x": f"coalesce({q.div('a * 1000000', f'{ridge} * 1000000 + b')}, o_x)"},
        lambda q: "abs(x - o_x) > 5",
    )


def coordinate_descent(soft: int = 2_000) -> Update:
    """Minimises a quadratic form with an absolute-value penalty, one coordinate an update: what is left of the target is drawn to 0 by ``soft`` from either side, over the diagonal 1 + sum of weights, which dominates."""

    def apply(q) -> dict[str, str]:
        left, own = "(o_b - coalesce(m, 0))", "1 + coalesce(d, 0)"
        up, down = q.div(f"greatest({left} - {soft}, 0)", own), q.div(f"greatest(-{left} - {soft}, 0)", own)
        return {"x": f"{up} - {down}", "b": "o_b"}

    return Update(
        "coordinate",
        lambda q: {"x": "cast(0 as bigint)", "b": "cast((v % 11 - 5) * 10000000 as bigint)"},
        lambda q: {"m": "cast(sum(w * n_x) as bigint)", "d": "cast(sum(w) as bigint)"},
        apply,
        lambda q: "abs(x - o_x) > 50",
    )


def diffusion() -> Update:
    """Fluid on cells: density moves to the whole mean of a cell and its neighbours, each weighted by 1."""
    return Update("diffusion", lambda q: {"x": "x0"}, lambda q: {"m": "cast(sum(n_x) as bigint)", "c": "count(*)"}, lambda q: {"x": q.div("o_x + coalesce(m, 0)", "1 + coalesce(c, 0)")}, lambda q: "true")


def grid_messages(labels: int = 4, data: int = 2, smooth: int = 3, most: int = 6) -> Update:
    """Belief propagation with one vertex a message from a pixel to a neighbour: least cost sums, whole numbers.

    An edge of weight 1 is read, one of weight 0 only activates. ``o`` is the sender's observed label.
    """
    ks = range(labels)

    def apply(q) -> dict[str, str]:
        held = [f"({data} * abs(o_o - {k}) + coalesce(s{k}, 0))" for k in ks]
        out = ["least(" + ", ".join(f"{held[j]} + {min(smooth * abs(j - k), most)}" for j in ks) + ")" for k in ks]
        return {**{f"m{k}": f"cast({out[k]} - least({', '.join(out)}) as bigint)" for k in ks}, "o": "o_o"}

    return Update(
        "messages",
        lambda q: {**{f"m{k}": "cast(0 as bigint)" for k in ks}, "o": "o"},
        lambda q: {f"s{k}": f"cast(sum(w * n_m{k}) as bigint)" for k in ks},
        apply,
        lambda q: " or ".join(f"m{k} <> o_m{k}" for k in ks),
    )
