"""Max-product messages along edges: updates that read and write the data of their edges.

Vertices have two states and a preference ``y`` for state 1 over 0; an edge of weight w
costs ``cost * w`` where its ends differ. An edge holds one message for each direction,
the preference that its sender passes on: the sender's own and that of all messages to it,
without the one that came along this edge, cut to the edge's cost. On a tree the messages
settle and beliefs are exact: the best score with state 1 less that with state 0. On other
graphs they may go on for ever, so rounds can be limited.

An update of a vertex writes all messages that leave it. Vertices of one colour run side
by side, the colours of a round in turn; whoever gets a changed message runs again when
its colour's turn comes next. Messages are stored by the colours of both ends, so a round
reads each of them twice, and what two neighbours sent meets through sums, never in pairs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.graph import DataGraph
from chroma_rounds.plans.store import discard, stored
from chroma_rounds.schedulers.rounds import united


@dataclass
class Beliefs:
    """``beliefs(v, belief)``, ``messages(src, dst, w, m)``, and updates by round."""

    beliefs: DataFrame
    messages: DataFrame
    updates: list[int]


def run_messages(g: DataGraph, coloring: DataFrame, *, cost: int = 2, max_rounds: int | None = None) -> Beliefs:
    """Rounds on ``g`` with ``vertices(v, y)`` until no message changes, or as many as ``max_rounds``."""
    own = stored(g.vertices.select("v", F.col("y").cast("long").alias("y")).join(coloring.select("v", "color"), "v"), "belief-own")
    ends = own.select("v", "color")
    edges = g.edges.join(ends.select(F.col("v").alias("src"), F.col("color").alias("scolor")), "src").join(ends.select(F.col("v").alias("dst"), F.col("color").alias("dcolor")), "dst")
    start = stored(edges.select("src", "dst", F.col("w").cast("long").alias("w"), F.lit(0).cast("long").alias("m"), "scolor", "dcolor"), "belief-messages", by=["scolor", "dcolor"])
    colors = sorted(r["color"] for r in ends.select("color").distinct().collect())
    parts = {k: start.filter(F.col("scolor") == k).drop("scolor") for k in colors}
    waiting = {k: own.filter(F.col("color") == k).select("v") for k in colors}
    updates: list[int] = []
    while max_rounds is None or len(updates) < max_rounds:
        ran = 0
        for k in colors:
            mine = waiting[k]
            n = mine.count()
            if not n:
                continue
            ran += n
            came = united([parts[s].filter(F.col("dcolor") == k) for s in colors]).select("src", "dst", "m")
            sums = came.groupBy(F.col("dst").alias("src")).agg(F.sum("m").alias("total"))
            back = came.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("m").alias("back"))
            held = mine.join(own.select("v", "y"), "v").withColumnRenamed("v", "src").join(sums, "src", "left").withColumn("all", F.col("y") + F.coalesce("total", F.lit(0)))
            most = F.col("w") * cost
            fresh = F.greatest(-most, F.least(most, F.col("all") - F.col("back")))
            moved = parts[k].join(held.select("src", "all"), "src", "left").join(back, ["src", "dst"])
            moved = moved.select("src", "dst", "w", F.when(F.col("all").isNull(), F.col("m")).otherwise(fresh).cast("long").alias("m"), F.col("m").alias("old"), "dcolor")
            old, parts[k] = parts[k], stored(moved, "belief-messages", by=["dcolor"])
            told = stored(parts[k].filter("m <> old").select(F.col("dst").alias("v"), F.col("dcolor")).distinct(), "belief-told")
            parts[k] = _like(parts[k])
            waiting[k] = mine.limit(0)
            for c in colors:
                waiting[c] = stored(waiting[c].union(told.filter(F.col("dcolor") == c).select("v")).distinct(), "belief-waiting")
            if hasattr(old, "stored_path"):
                discard(old)
        if not ran:
            break
        updates.append(ran)
    messages = united(list(parts.values())).select("src", "dst", "w", "m")
    sums = messages.groupBy(F.col("dst").alias("v")).agg(F.sum("m").alias("total"))
    return Beliefs(own.select("v", "y").join(sums, "v", "left").select("v", (F.col("y") + F.coalesce("total", F.lit(0))).alias("belief")), messages, updates)


def _like(part: DataFrame) -> DataFrame:
    out = part.select("src", "dst", "w", "m", "dcolor")
    out.stored_path = part.stored_path
    return out


def messages_sql(edges: str, own: str, rounds: int, cost: int = 2) -> str:
    """v, belief after rounds of two sides, those of even ids first."""
    return f"""with recursive e as materialized ({edges}), o as materialized ({own}),
    s as (select 0 as t, src, dst, cast(w as bigint) as w, cast(0 as bigint) as m from e
    union all select s.t + 1, s.src, s.dst, s.w, case when s.src % 2 = s.t % 2 then cast(greatest(-{cost} * s.w, least({cost} * s.w, o.y + i.total - r.m)) as bigint) else s.m end
      from s join o on o.v = s.src join (select dst as v, sum(m) as total from s group by dst) i on i.v = s.src join s r on r.src = s.dst and r.dst = s.src where s.t < {2 * rounds})
    select o.v, cast(o.y + coalesce(b.total, 0) as bigint) as belief from o left join (select dst as v, sum(m) as total from s where t = {2 * rounds} group by dst) b on b.v = o.v"""


def chains_sql(cost: int = 2) -> str:
    """v, belief of the turns of conversations by trying all assignments of states."""
    return f"""with t as (select conv_id, turn, turn - min(turn) over (partition by conv_id) as k, length(text) % 5 - 2 as y from conversations),
    a as (select t.*, n.a, (n.a >> cast(k as integer)) & 1 as x from t, (select unnest(range(0, 256)) as a) n),
    p as (select a.*, lead(turn) over w as next_turn, lead(x) over w as next_x from a window w as (partition by conv_id, a order by turn)),
    sc as (select conv_id, a, sum(y * x) - {cost} * count(*) filter (next_turn = turn + 1 and next_x <> x) as score from p group by 1, 2),
    linked as (select conv_id, turn from t x where exists (select 1 from t y where y.conv_id = x.conv_id and abs(y.turn - x.turn) = 1))
    select 1000 * a.conv_id + a.turn as v, cast(max(score) filter (x = 1) - max(score) filter (x = 0) as bigint) as belief
    from a join sc using (conv_id, a) join linked l on l.conv_id = a.conv_id and l.turn = a.turn group by 1"""
