"""Graphs made of the given tables.

Each is one query over a dialect, which gives src, dst and w of pairs in one direction or
both; ``graph`` makes it a data graph. The two sides of bipartite graphs have even and odd
ids.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from chroma_rounds.functions.dialect import DUCK, SPARK
from chroma_rounds.graph import DataGraph, SharedGraph, from_pairs


def copart(q, least: int = 1) -> str:
    """Parts that share orders; the weight is how many."""
    one = "(select distinct l_orderkey as o, l_partkey as p from {lineitem})"
    return f"select a.p as src, b.p as dst, count(*) as w from {one} a join {one} b on a.o = b.o and a.p < b.p group by a.p, b.p having count(*) >= {least}"


def cust_part(q) -> str:
    """Customers and the parts they bought; the weight is the quantity."""
    return "select 2 * o_custkey as src, 2 * l_partkey + 1 as dst, cast(sum(l_quantity) as bigint) as w from {lineitem} join {orders} on l_orderkey = o_orderkey group by o_custkey, l_partkey"


def supp_part(q) -> str:
    """Suppliers and the parts they supplied."""
    return "select 2 * l_suppkey as src, 2 * l_partkey + 1 as dst, count(*) as w from {lineitem} group by l_suppkey, l_partkey"


def links(q) -> str:
    """page_id and path of each distinct link."""
    found = "regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)"
    return f"select distinct page_id, path from (select page_id, {q.each(found)} as path from {{pages}}) t"


def page_link(q) -> str:
    """Pages and the paths they link to."""
    return f"select 2 * page_id as src, 2 * {q.wide('path')} + 1 as dst, cast(1 as bigint) as w from ({links(q)}) l"


def page_colink(q) -> str:
    """Pages that share a link."""
    return f"select a.page_id as src, b.page_id as dst, count(*) as w from ({links(q)}) a join ({links(q)}) b on a.path = b.path and a.page_id < b.page_id group by a.page_id, b.page_id"


def user_event(q) -> str:
    """Users and the types of their events; the weight is how many."""
    return f"select 2 * user_id as src, 2 * {q.wide('event_type')} + 1 as dst, count(*) as w from {{events}} group by user_id, event_type"


def lines(q) -> str:
    """doc_id and line id of lines that two documents or more have."""
    split = "string_split(text, chr(10))" if q.name == "duck" else "split(text, '\\n')"
    rows = f"select distinct doc_id, line from (select doc_id, {q.each(split)} as line from {{documents}}) t where line <> ''"
    return f"select r.doc_id, {q.wide('r.line')} as line from ({rows}) r join (select line from ({rows}) s group by line having count(*) >= 2) m on m.line = r.line"


def doc_line(q) -> str:
    """Documents and the lines they share: variables and factors."""
    return f"select 2 * doc_id as src, 2 * line + 1 as dst, cast(1 as bigint) as w from ({lines(q)}) l group by doc_id, line"


def doc_dup(q) -> str:
    """Documents, each linked to the first that has one of its lines; the weight is how many lines lead there.

    A line of n documents is a star of n - 1 links, so its documents stay connected.
    """
    return f"select a.doc_id as src, b.first as dst, count(*) as w from ({lines(q)}) a join (select line, min(doc_id) as first from ({lines(q)}) l group by line) b on a.line = b.line and a.doc_id <> b.first group by a.doc_id, b.first"


def conv_chain(q) -> str:
    """Turns of a conversation and those that follow them."""
    return "select 1000 * a.conv_id + a.turn as src, 1000 * b.conv_id + b.turn as dst, cast(1 as bigint) as w from {conversations} a join {conversations} b on a.conv_id = b.conv_id and b.turn = a.turn + 1"


def nation_star(q) -> str:
    """Nations and their regions."""
    return "select cast(100 + n_nationkey as bigint) as src, cast(n_regionkey as bigint) as dst, cast(1 as bigint) as w from {nation}"


def order_star(q) -> str:
    """Customers and their orders."""
    return "select 2 * o_custkey as src, 2 * o_orderkey + 1 as dst, cast(1 as bigint) as w from {orders}"


def cells(q) -> str:
    column = q.each("range(0, 64)" if q.name == "duck" else "sequence(0, 63)")
    return f"select vec_id as r, {column} as c from {{embeddings}}"


def emb_grid(q) -> str:
    """Vectors as rows of an image of 64 columns; neighbours are the pixels beside and those of the next vector."""
    beside = f"select cast(r * 64 + c as bigint) as src, cast(r * 64 + c + 1 as bigint) as dst, cast(1 as bigint) as w from ({cells(q)}) x where c < 63"
    below = f"select cast(r * 64 + c as bigint) as src, cast((r + 1) * 64 + c as bigint) as dst, cast(1 as bigint) as w from ({cells(q)}) y join {{embeddings}} b on b.vec_id = y.r + 1"
    return f"{beside} union all {below}"


def grid_labels(q, labels: int = 4, noise: int = 6) -> str:
    """v, clean, o of each pixel: the label of its component, and the same with one in ``noise`` replaced by an md5 draw."""
    one = "unnest(embedding) as x, unnest(range(0, 64)) as c" if q.name == "duck" else "pos as c, x"
    source = f"select vec_id as r, {one} from {{embeddings}}" + ("" if q.name == "duck" else " lateral view posexplode(embedding) p as pos, x")
    # Single precision on both engines: a component just below a label's edge is rounded onto it.
    single = (lambda k: str(k)) if q.name == "duck" else lambda k: f"cast({k} as float)"
    clean = f"cast(least({labels - 1}, greatest(0, floor((x + {single(2)}) * {single(labels)} / 4))) as bigint)"
    draw = q.draw(q.words("'pixel'", "v"))
    return f"select v, clean, case when {draw} % {noise} = 0 then {q.div(draw, '64')} % {labels} else clean end as o from (select cast(r * 64 + c as bigint) as v, {clean} as clean from ({source}) s) t"


#: Cells along each of the three dimensions of ``space_cells``.
BINS = 8


def space_cells(q) -> str:
    """v, n: cells of a cube that hold vectors, by their first three components, and how many; the ids count cells row by row."""
    bin_ = lambda k: f"cast(least({BINS - 1}, greatest(0, floor(({q.at('embedding', k)} + 0.4) * {BINS} / 0.8))) as bigint)"
    return f"select v, count(*) as n from (select ({bin_(0)} * {BINS} + {bin_(1)}) * {BINS} + {bin_(2)} as v from {{embeddings}}) t group by v"


def cell_graph(q) -> str:
    """Cells and those of their 26 neighbours that hold vectors too."""
    three = q.each("[-1, 0, 1]" if q.name == "duck" else "array(-1, 0, 1)")
    xyz = f"select v, {q.div('v', str(BINS * BINS))} as x, {q.div('v', str(BINS))} % {BINS} as y, v % {BINS} as z from ({space_cells(q)}) c"
    near = f"select v, x, y, z + dz as z from (select v, x, y + dy as y, z, {three} as dz from (select v, x + dx as x, y, z, {three} as dy from (select v, x, y, z, {three} as dx from ({xyz}) a) b) d) e"
    near = f"select v, (x * {BINS} + y) * {BINS} + z as u from ({near}) f where x between 0 and {BINS - 1} and y between 0 and {BINS - 1} and z between 0 and {BINS - 1}"
    return f"select m.v as src, o.v as dst, cast(1 as bigint) as w from ({near}) m join ({space_cells(q)}) o on o.v = m.u where m.v < o.v"


def doc_line_evidence(q) -> str:
    """v, y of all vertices of ``doc_line``: a document's quality label, -1 for none and for lines."""
    return f"select g.v, cast(coalesce(l.quality, -1) as bigint) as y from (select distinct src as v from ({doc_line(q)}) a union select distinct dst as v from ({doc_line(q)}) b) g left join {{labels}} l on g.v = 2 * l.doc_id"


#: Ids of messages are sender * SIDE + receiver.
SIDE = 1 << 31


def message_graph(q) -> str:
    """Messages between neighbouring pixels: each reads those into its sender, but for its receiver's, with weight 1, and activates with weight 0."""
    side = f"select src, dst from ({emb_grid(q)}) a union all select dst as src, src as dst from ({emb_grid(q)}) b"
    reads = f"select {SIDE} * m.src + m.dst as reader, {SIDE} * i.src + i.dst as read from ({side}) m join ({side}) i on i.dst = m.src and i.src <> m.dst"
    return f"select reader as src, read as dst, cast(1 as bigint) as w from ({reads}) r union all select read as src, reader as dst, cast(0 as bigint) as w from ({reads}) t"


def message_labels(q) -> str:
    """v, o of each message: its sender's observed label."""
    side = f"select src, dst from ({emb_grid(q)}) a union all select dst as src, src as dst from ({emb_grid(q)}) b"
    return f"select {SIDE} * m.src + m.dst as v, g.o from ({side}) m join ({grid_labels(q)}) g on g.v = m.src"


PAIRS: dict[str, Callable] = {
    "copart": copart,
    "copart2": lambda q: copart(q, 2),
    "cust_part": cust_part,
    "supp_part": supp_part,
    "page_link": page_link,
    "page_colink": page_colink,
    "user_event": user_event,
    "doc_line": doc_line,
    "doc_dup": doc_dup,
    "conv_chain": conv_chain,
    "nation_star": nation_star,
    "order_star": order_star,
    "emb_grid": emb_grid,
    "cell_graph": cell_graph,
}

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def spark_sql(spark: SparkSession, sf_dir: str, query: Callable) -> DataFrame:
    """A dialect's query over the tables of a folder."""
    text = query(SPARK)
    used = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if f"{{{t}}}" in text}
    return spark.sql(text, **used)


def duck_sql(query: Callable) -> str:
    text = query(DUCK)
    for t in TABLES:
        text = text.replace(f"{{{t}}}", t)
    return text


def both_ways(pairs: str) -> str:
    """The edges of ``from_pairs`` in SQL."""
    one = f"select least(src, dst) as a, greatest(src, dst) as b, cast(sum(w) as bigint) as w from ({pairs}) p where src <> dst group by 1, 2"
    return f"select a as src, b as dst, w from ({one}) x union all select b as src, a as dst, w from ({one}) y"


#: Key and members of graphs whose neighbours share a key.
MEMBERS: dict[str, Callable] = {
    "copart": lambda q: "select l_partkey as v, l_orderkey as key from {lineitem}",
    "page_colink": lambda q: f"select page_id as v, path as key from ({links(q)}) l",
}


def table_graph(spark: SparkSession, sf_dir: str, name: str) -> DataGraph:
    g = from_pairs(spark_sql(spark, sf_dir, PAIRS[name]))
    return SharedGraph(g.vertices, g.edges, spark_sql(spark, sf_dir, MEMBERS[name])) if name in MEMBERS else g
