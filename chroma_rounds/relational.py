"""The relational operations around the methods: building graphs, seeds and reports."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chroma_rounds.plans.store import shared_dir

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def t(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def edge_list_round_trip(s: SparkSession, d: str, kind: str) -> DataFrame:
    """Edges of nations and regions written as ``csv``, ``json``, ``orc`` or ``parquet`` and read with a given schema."""
    rows = t(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("src"), F.col("n_regionkey").cast("long").alias("dst"))
    path = f"{shared_dir(s)}/edges-{uuid.uuid4().hex}"
    rows.write.format(kind).save(path)
    return s.read.schema("src long, dst long").format(kind).load(path)


def partitioned_round_trip(s: SparkSession, d: str) -> DataFrame:
    """State partitioned by colour, one colour replaced by a dynamic overwrite."""
    path = f"{shared_dir(s)}/state-{uuid.uuid4().hex}"
    rows = t(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_regionkey").alias("color"), F.lit(0).cast("long").alias("x"))
    rows.write.partitionBy("color").parquet(path)
    fresh = rows.filter("color = 2").withColumn("x", F.col("v") * 10)
    fresh.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("color").parquet(path)
    return s.read.schema("v long, x long, color int").parquet(path)


def salted_sum(rows: DataFrame, key: str, value: str, parts: int = 8) -> DataFrame:
    """Sums by key over ``parts`` partial keys first, so that a hot key spreads."""
    salt = F.pmod(F.xxhash64(value, F.spark_partition_id()), F.lit(parts))
    return rows.groupBy(key, salt.alias("_salt")).agg(F.sum(value).alias("_s")).groupBy(key).agg(F.sum("_s").alias("total"))


def range_cells(points: DataFrame, width: float) -> DataFrame:
    """Pairs of ``points(id, x)`` at most ``width`` apart, by a join on cells of that width."""
    a = points.select(F.col("id").alias("a"), F.col("x").alias("xa"), F.explode(F.array(*[F.floor(F.col("x") / width) + k for k in (-1, 0, 1)])).alias("cell"))
    b = points.select(F.col("id").alias("b"), F.col("x").alias("xb"), F.floor(F.col("x") / width).alias("cell"))
    return a.join(b, "cell").filter((F.col("a") < F.col("b")) & (F.abs(F.col("xa") - F.col("xb")) <= width)).select("a", "b")


def as_of(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """For each row of ``left(key, ts, id)``, the latest ``right(key, ts, id)`` of its key that isn't later, by one union and one window."""
    both = left.select(key, "ts", F.col("id"), F.lit(1).alias("side"), F.lit(None).cast("long").alias("r")).unionByName(right.select(key, "ts", F.lit(None).cast("long").alias("id"), F.lit(0).alias("side"), F.col("id").alias("r")))
    w = Window.partitionBy(key).orderBy("ts", "side", "r").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("before", F.last("r", ignorenulls=True).over(w)).filter("side = 1").select("id", "before")


def neighbours_udtf(s: SparkSession) -> None:
    from pyspark.sql.functions import udtf

    @udtf(returnType="dst bigint")
    class GridNeighbours:
        """The cells beside and below a cell of a grid ``w`` wide and ``h`` high."""

        def eval(self, v: int, w: int, h: int):
            if v % w + 1 < w:
                yield (v + 1,)
            if v // w + 1 < h:
                yield (v + w,)

    s.udtf.register("grid_neighbours", GridNeighbours)


def udf_scalar(s: SparkSession, d: str) -> DataFrame:
    initial = F.udf(lambda x: x[:1].lower() if x else "", T.StringType())
    return t(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"), initial("n_name").alias("i"))


def udf_pandas(s: SparkSession, d: str) -> DataFrame:
    scaled = F.pandas_udf(lambda x: (x * 2 + 1).astype("int64"), "bigint", F.PandasUDFType.SCALAR)
    return t(s, d, "supplier").select("s_suppkey", scaled("s_suppkey").alias("y"))


def udaf_ordered_fold(s: SparkSession, d: str) -> DataFrame:
    """An ordered fold as a grouped-map function: names' initials of a nation's suppliers by key."""

    def run(pdf):
        import pandas as pd

        pdf = pdf.sort_values("s_suppkey")
        return pd.DataFrame({"s_nationkey": pdf["s_nationkey"].iloc[:1], "keys": [",".join(map(str, pdf["s_suppkey"]))]})

    return t(s, d, "supplier").select("s_suppkey", "s_nationkey").groupBy("s_nationkey").applyInPandas(run, "s_nationkey int, keys string")


def udtf_neighbours(s: SparkSession, d: str) -> DataFrame:
    neighbours_udtf(s)
    return s.sql("select cast(i as bigint) as src, n.dst from (select explode(sequence(0, 19)) as i) g, lateral grid_neighbours(i, 5, 4) n")


def from_sql(text: str, *names: str) -> Callable:
    """Spark SQL over tables named in braces."""
    return lambda s, d: s.sql(text, **{n: t(s, d, n) for n in names})


def register(put: Callable) -> None:
    c = F.col
    nation = "nation"
    put("scan_parquet", lambda s, d: t(s, d, "part").filter("p_size > 40").select("p_partkey", "p_size"), "select p_partkey, p_size from part where p_size > 40")
    for kind in ("csv", "json", "orc", "parquet"):
        put(f"scan_edge_list_{kind}", lambda s, d, k=kind: edge_list_round_trip(s, d, k), "select cast(n_nationkey as bigint) as src, cast(n_regionkey as bigint) as dst from nation")
    put("sink_roundtrip", partitioned_round_trip, "select cast(n_nationkey as bigint) as v, case when n_regionkey = 2 then cast(n_nationkey as bigint) * 10 else 0 end as x, n_regionkey as color from nation")
    put("project_filter", lambda s, d: t(s, d, "customer").filter(c("c_mktsegment").isin("BUILDING", "MACHINERY") & c("c_nationkey").between(3, 12)).select("c_custkey", F.when(c("c_acctbal") > 0, "plus").otherwise("minus").alias("side")), "select c_custkey, case when c_acctbal > 0 then 'plus' else 'minus' end as side from customer where c_mktsegment in ('BUILDING', 'MACHINERY') and c_nationkey between 3 and 12")
    put("seed_predicate", lambda s, d: t(s, d, "part").filter(c("p_type").rlike("^[A-M]") & ~c("p_name").like("%x%") & c("p_size").eqNullSafe(7)).select("p_partkey"), "select p_partkey from part where regexp_matches(p_type, '^[A-M]') and p_name not like '%x%' and p_size = 7")
    joined = "select n_name, r_name from nation join region on n_regionkey = r_regionkey"
    for hint in ("shuffle_hash", "merge", "broadcast"):
        put(f"join_{hint.replace('shuffle_', '')}", lambda s, d, h=hint: t(s, d, nation).join(t(s, d, "region").hint(h), c("n_regionkey") == c("r_regionkey")).select("n_name", "r_name"), joined)
    put("join_theta", lambda s, d: t(s, d, nation).alias("a").join(t(s, d, "region"), c("n_nationkey") < c("r_regionkey")).select("n_nationkey", "r_regionkey"), "select n_nationkey, r_regionkey from nation join region on n_nationkey < r_regionkey")
    few = "(select o_custkey as k, count(*) as n from orders where o_totalprice >= 200000 group by 1)"
    some = lambda s, d: t(s, d, "orders").filter("o_totalprice >= 200000").groupBy(c("o_custkey").alias("k")).agg(F.count("*").alias("n"))
    custs = lambda s, d: t(s, d, "customer").filter("c_acctbal >= 0").select(c("c_custkey").alias("k"), "c_nationkey")
    for how in ("left", "right", "full"):
        put(f"join_outer_{how}", lambda s, d, h=how: custs(s, d).join(some(s, d), "k", h).select("k", "c_nationkey", "n"), f"select k, c_nationkey, n from (select c_custkey as k, c_nationkey from customer where c_acctbal >= 0) c {how} join {few} o using (k)")
    put("frontier_edges", lambda s, d: t(s, d, "orders").join(custs(s, d), c("o_custkey") == c("k"), "left_semi").select("o_orderkey"), "select o_orderkey from orders where o_custkey in (select c_custkey from customer where c_acctbal >= 0)")
    put("absorb_pending", lambda s, d: t(s, d, "customer").join(some(s, d), c("c_custkey") == c("k"), "left_anti").select("c_custkey"), f"select c_custkey from customer where c_custkey not in (select k from {few} o)")
    put("join_range_cells", lambda s, d: range_cells(t(s, d, "supplier").select(c("s_suppkey").alias("id"), c("s_acctbal").alias("x")), 50.0), "select a.s_suppkey as a, b.s_suppkey as b from supplier a join supplier b on a.s_suppkey < b.s_suppkey and abs(a.s_acctbal - b.s_acctbal) <= 50")
    ev = lambda s, d: t(s, d, "events")
    put(
        "join_interval_events",
        lambda s, d: ev(s, d).alias("a").join(ev(s, d).alias("b"), (c("a.user_id") == c("b.user_id")) & (c("b.ts") > c("a.ts")) & (c("b.ts") <= c("a.ts") + F.expr("interval 10 minutes"))).select(c("a.event_id").alias("a"), c("b.event_id").alias("b")),
        "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 10 minutes",
    )
    put(
        "join_asof_events",
        lambda s, d: as_of(ev(s, d).filter("event_type = 'purchase'").select("user_id", "ts", c("event_id").alias("id")), ev(s, d).filter("event_type = 'click'").select("user_id", "ts", c("event_id").alias("id")), "user_id"),
        "select p.event_id as id, (select arg_max(q.event_id, (q.ts, q.event_id)) from events q where q.event_type = 'click' and q.user_id = p.user_id and q.ts <= p.ts) as before from events p where p.event_type = 'purchase'",
    )
    put("agg_degree", lambda s, d: t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("deg")).agg(F.max("deg").alias("top"), F.count("*").alias("n")), "select max(deg) as top, count(*) as n from (select count(*) as deg from orders group by o_custkey) t")
    put("agg_salted", lambda s, d: salted_sum(t(s, d, "lineitem").select("l_returnflag", c("l_partkey")), "l_returnflag", "l_partkey"), "select l_returnflag, cast(sum(l_partkey) as bigint) as total from lineitem group by 1")
    put("agg_distinct", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.count(F.when(c("l_quantity") > 25, 1)).alias("many")), "select l_returnflag, count(distinct l_partkey) as parts, count(*) filter (l_quantity > 25) as many from lineitem group by 1")
    put("agg_max_by", lambda s, d: t(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest")), "select o_custkey, arg_max(o_orderkey, (o_orderdate, o_orderkey)) as latest from orders group by 1")
    put("agg_approx_distinct", lambda s, d: t(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("about")))
    base = lambda s, d: t(s, d, "customer").select("c_mktsegment", "c_nationkey")
    put("metrics_rollup", lambda s, d: base(s, d).rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n")), "select c_mktsegment, c_nationkey, count(*) as n from customer group by rollup (c_mktsegment, c_nationkey)")
    put("metrics_cube", lambda s, d: base(s, d).cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n")), "select c_mktsegment, c_nationkey, count(*) as n from customer group by cube (c_mktsegment, c_nationkey)")
    put("metrics_grouping_sets", from_sql("select c_mktsegment, c_nationkey, count(*) as n from {customer} group by grouping sets ((c_mktsegment), (c_nationkey), ())", "customer"), "select c_mktsegment, c_nationkey, count(*) as n from customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")
    put("metrics_pivot", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))), "select l_returnflag, nullif(count(*) filter (l_linestatus = 'F'), 0) as F, nullif(count(*) filter (l_linestatus = 'O'), 0) as O from lineitem group by 1")
    w = lambda: Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    put("win_ranking", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.row_number().over(w()).alias("rn"), F.rank().over(w()).alias("rk"), F.dense_rank().over(w()).alias("dr"), F.ntile(3).over(w()).alias("nt")), "select s_suppkey, cast(row_number() over w as integer) as rn, cast(rank() over w as integer) as rk, cast(dense_rank() over w as integer) as dr, cast(ntile(3) over w as integer) as nt from supplier window w as (partition by s_nationkey order by s_acctbal, s_suppkey)")
    put("win_analytic", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.lag("s_suppkey").over(w()).alias("lg"), F.lead("s_suppkey", 2).over(w()).alias("ld"), F.first("s_suppkey").over(w()).alias("fi")), "select s_suppkey, lag(s_suppkey) over w as lg, lead(s_suppkey, 2) over w as ld, first_value(s_suppkey) over w as fi from supplier window w as (partition by s_nationkey order by s_acctbal, s_suppkey)")
    put("win_rows_frame", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.sum("s_suppkey").over(w().rowsBetween(-2, 0)).alias("run")), "select s_suppkey, cast(sum(s_suppkey) over (partition by s_nationkey order by s_acctbal, s_suppkey rows between 2 preceding and current row) as bigint) as run from supplier")
    wr = lambda: Window.partitionBy("s_nationkey").orderBy("s_suppkey").rangeBetween(-20, 20)
    put("win_range_frame", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.count("*").over(wr()).alias("near")), "select s_suppkey, count(*) over (partition by s_nationkey order by s_suppkey range between 20 preceding and 20 following) as near from supplier")
    put("topk_hubs", lambda s, d: t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("deg")).orderBy(F.desc("deg"), "o_custkey").limit(10), "select o_custkey, count(*) as deg from orders group by 1 order by deg desc, o_custkey limit 10")
    put("topk_per_color", lambda s, d: t(s, d, "supplier").withColumn("k", F.row_number().over(Window.partitionBy("s_nationkey").orderBy(F.desc("s_suppkey")))).filter("k <= 2").select("s_nationkey", "s_suppkey", "k"), "select s_nationkey, s_suppkey, cast(k as integer) as k from (select s_nationkey, s_suppkey, row_number() over (partition by s_nationkey order by s_suppkey desc) as k from supplier) t where k <= 2")
    a = lambda s, d: t(s, d, "customer").filter("c_acctbal >= 0").select(c("c_nationkey").alias("v"))
    b = lambda s, d: t(s, d, "supplier").select(c("s_nationkey").alias("v"))
    sa, sb = "select c_nationkey as v from customer where c_acctbal >= 0", "select s_nationkey as v from supplier"
    put("set_union_active", lambda s, d: a(s, d).union(b(s, d)).distinct(), f"{sa} union {sb}")
    put("multiset_sum", lambda s, d: a(s, d).unionAll(b(s, d)), f"{sa} union all {sb}")
    put("set_intersect_rounds", lambda s, d: a(s, d).intersect(b(s, d)), f"{sa} intersect {sb}")
    put("set_except_pending", lambda s, d: a(s, d).exceptAll(b(s, d)), f"{sa} except all {sb}")
    put("fn_string_links", lambda s, d: t(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("n"), F.lower(F.substring("url", 1, 12)).alias("head")), "select page_id, cast(len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as integer) as n, lower(substring(url, 1, 12)) as head from pages")
    put("fn_url_host", lambda s, d: t(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")), "select page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) as host from pages")
    put("fn_date_edges", lambda s, d: ev(s, d).select("event_id", F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH").alias("hour"), F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("long").alias("days")), "select event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H') as hour, date_diff('day', date '2024-01-01', cast(ts as date)) as days from events")
    put("fn_math_costs", lambda s, d: t(s, d, "part").select("p_partkey", F.round(F.log2(c("p_size") + 1), 6).alias("lg"), F.pmod(-c("p_size"), F.lit(7)).alias("m"), F.expr("p_size div 4").alias("q"), F.greatest(c("p_size"), F.lit(10)).alias("g"), c("p_size").bitwiseXOR(5).alias("x")), "select p_partkey, round(log2(p_size + 1), 6) as lg, ((-p_size % 7) + 7) % 7 as m, cast(p_size // 4 as bigint) as q, greatest(p_size, 10) as g, xor(p_size, 5) as x from part")
    put("fn_array_mex", lambda s, d: t(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_linenumber").alias("u")).select("l_orderkey", F.array_min(F.array_except(F.sequence(F.lit(1), F.size("u") + 1), "u")).alias("mex")), "select l_orderkey, cast(list_min(list_filter(range(1, len(u) + 2), lambda x: not list_contains(u, x))) as integer) as mex from (select l_orderkey, list(distinct l_linenumber) as u from lineitem group by 1) t")
    put("fn_map_messages", lambda s, d: t(s, d, nation).groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size("m").alias("n"), F.element_at("m", F.array_max(F.map_keys("m"))).alias("last")), "select n_regionkey, cast(count(*) as integer) as n, arg_max(n_name, n_nationkey) as last from nation group by 1")
    put("fn_json_props", lambda s, d: ev(s, d).select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.k").alias("raw")), "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k, json_extract_string(props, '$.k') as raw from events")
    put("sql_exists", from_sql("select c_custkey from {customer} c where exists (select 1 from {orders} o where o.o_custkey = c.c_custkey and o.o_totalprice > (select avg(o_totalprice) from {orders}))", "customer", "orders"), "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > (select avg(o_totalprice) from orders))")
    hops = "with recursive h(v, n) as (select cast(0 as bigint), 0 union all select v + 7, n + 1 from h where n < 9) select v, n from h"
    put("sql_recursive_hops", lambda s, d: s.sql(hops), hops)
    put("sample_md5", lambda s, d: t(s, d, "part").filter(F.substring(F.md5(F.concat(F.lit("s:"), c("p_partkey").cast("string"))), 1, 1) < "4").select("p_partkey"), "select p_partkey from part where substring(md5('s:' || p_partkey), 1, 1) < '4'")
    put("udf_scalar", udf_scalar, "select cast(n_nationkey as bigint) as v, lower(substring(n_name, 1, 1)) as i from nation")
    put("udf_pandas", udf_pandas, "select s_suppkey, s_suppkey * 2 + 1 as y from supplier")
    put("udaf_ordered_fold", udaf_ordered_fold, "select s_nationkey, string_agg(s_suppkey::varchar, ',' order by s_suppkey) as keys from supplier group by 1")
    put("udtf_neighbours", udtf_neighbours, "select src, dst from (select i as src, i + 1 as dst from range(20) g(i) where i % 5 + 1 < 5 union all select i, i + 5 from range(20) g(i) where i // 5 + 1 < 4) t")
