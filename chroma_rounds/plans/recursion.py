"""Runs as recursive SQL over the whole state: an independent check of the schedulers."""

from __future__ import annotations

from chroma_rounds.functions.dialect import DUCK
from chroma_rounds.updates.spec import Update


def run_sql(
    edges: str,
    update: Update,
    colors: str,
    *,
    vertices: str = "select distinct src as v from e",
    seeds: str = "true",
    max_rounds: int | None = None,
    static: bool = False,
    live: bool = False,
    order_key: str | None = None,
    want: str = "state",
) -> str:
    """SQL of a run: ``state``, or ``log`` (round, v), or ``counts`` (round, updates).

    ``colors``: v, color; steps go through colours in turn. ``order_key``, over ``v`` and
    ``rnd``: instead, whoever has the smallest key among waiting neighbours runs.
    ``live``: one flag a vertex, so who is activated in time runs in the same sweep.
    """
    q = DUCK
    names = update.state()
    start = ", ".join(f"{f} as {n}" for n, f in update.start(q).items())
    own = ", ".join(f"o.{n} as o_{n}" for n in names)
    gathered = ", ".join(f"{f} as {n}" for n, f in update.gather(q).items())
    applied = ", ".join(f"{f} as {n}" for n, f in update.apply(q).items())
    kept = ", ".join(f"case when g.v is not null then g.{n} else a.{n} end as {n}" for n in names)
    cols = ", ".join(names)
    if order_key:
        key = lambda t: "(" + order_key.replace("rnd", f"{t}.rnd").replace("vtx", f"{t}.v") + ")"
        pick = f"o.cur and not exists (select 1 from e join s z on z.v = e.dst where e.src = o.v and z.cur and {key('z')} < {key('o')})"
    else:
        pick = "o.cur and o.color = o.step % k.chi"
    pairs = f"select o.v, {', '.join(f'n.{n} as n_{n}' for n in names)}, e.w, e.dst as u from s o cross join k join e on e.src = o.v join s n on n.v = e.dst where {pick}"
    body = f"""
      with b as (select v, {gathered} from ({pairs}) p group by v),
      g as (select v, {cols}, ({update.changed(q)}) as changed from (select *, {applied} from (select o.v, o.rnd as round, {own}, b.* exclude (v) from s o cross join k left join b on b.v = o.v where {pick}) x) y),
      act as (select distinct e.dst as v from g join e on e.src = g.v where g.changed),
      t as (select a.step, a.rnd, a.v, a.color, {kept}, g.v is not null as upd, a.cur and g.v is null as still, act.v is not null as told, a.nxt
            from s a left join g on g.v = a.v left join act on act.v = a.v),
      ends as (select {'not bool_or(still)' if order_key else 'bool_or((step + 1) % k.chi = 0)'} as done from t cross join k)
      select step + 1 as step, case when done then rnd + 1 else rnd end as rnd, v, color, {cols},
        {'still or told' if live else f'case when done then {"true" if static else "nxt or (told and not still)"} else still end'} as cur,
        {'false' if live else 'not done and (nxt or (told and not still))'} as nxt, upd
      from t cross join ends"""
    budget = f" and (select max(rnd) from s) < {max_rounds}" if max_rounds is not None else ""
    head = f"""with recursive e as materialized ({edges}), c as materialized ({colors}), k as materialized (select max(color) + 1 as chi from c),
    vx as materialized (select vs.*, coalesce(d.deg, 0) as deg from ({vertices}) vs left join (select src as v, count(*) as deg from e group by 1) d on d.v = vs.v),
    s as (select 0 as step, 0 as rnd, v, color, {start}, ({seeds}) as cur, false as nxt, false as upd from (select vx.*, c.color from vx join c on c.v = vx.v) i
    union all select * from ({body}) z where exists (select 1 from s where cur or nxt){budget})
    """
    last = "(select max(step) from s)"
    if want == "state":
        return head + f"select v, {cols} from s where step = {last}"
    # A row of an update carries the round that its step began in, unless the step ended the round.
    log = "select case when (select max(rnd) from s x where x.step = s.step - 1) is null then 0 else (select max(rnd) from s x where x.step = s.step - 1) end as round, v from s where upd"
    if want == "log":
        return head + f"select cast(round as integer) as round, v from ({log}) l"
    return head + f"select cast(round as integer) as round, count(*) as updates from ({log}) l group by 1"


def color_sql(edges: str, order: str = "lf", seed: int = 42) -> str:
    """v, color of the greedy colouring by priority."""
    keys = {"lf": "-deg, v", "id": "v", "random": f"md5('{seed}:' || v), v", "llf": f"-floor(log2(deg + 1)), md5('{seed}:' || v), v"}[order]
    return f"""select v, color from (with recursive ce as materialized ({edges}), pr as materialized (select v, row_number() over (order by {keys}) as p from (select src as v, count(*) as deg from ce group by 1) d),
    pe as materialized (select ce.src as v, ce.dst as u from ce join pr a on a.v = ce.src join pr b on b.v = ce.dst where b.p < a.p),
    cs as (select 0 as t, v, cast(null as integer) as color from pr
    union all select cs.t + 1, cs.v, case when cs.color is not null then cs.color when coalesce(g.blank, 0) = 0 then cast(coalesce(g.free, 0) as integer) end
      from cs left join (select pe.v, count(*) filter (h.color is null) as blank, list_min(list_filter(range(0, count(*) + 1), lambda x: not list_contains(list(coalesce(h.color, -1)), x))) as free
        from pe join cs h on h.v = pe.u group by pe.v) g on g.v = cs.v
      where exists (select 1 from cs z where z.color is null))
    select v, color from cs where t = (select max(t) from cs)) colored"""
