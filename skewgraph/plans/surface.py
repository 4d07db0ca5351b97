"""Relational operators around the graphs, each with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import cuts
from ..operators import degrees as deg
from ..sources import graphs as g
from ..sources.graphs import SQL, table

FOUND: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def named(name: str, sql: str | None):
    def keep(f):
        FOUND[name] = (f, sql)
        return f

    return keep


COM, PS, CP, UF = f"({SQL['commerce']})", f"({SQL['part_supplier']})", f"({SQL['customer_part']})", f"({SQL['user_follow']})"
W = Window


def indeg(edges: DataFrame) -> DataFrame:
    return deg.degrees(edges)


# --- joins ---------------------------------------------------------------------------


@named("join_hash_edges_vertices", f"select src, dst, p_brand from {PS} e join part p on e.src = 2000000000000 + p.p_partkey")
def _(s, d):
    p = table(s, d, "part").select(g.node(g.PART, "p_partkey").alias("src"), "p_brand")
    return g.part_supplier(s, d).join(p.hint("shuffle_hash"), "src").select("src", "dst", "p_brand")


@named("join_smj_triplets", f"select e.src, e.dst, p_brand, s_name from {PS} e join part p on e.src = 2000000000000 + p.p_partkey join supplier s on e.dst = 3000000000000 + s.s_suppkey")
def _(s, d):
    p = table(s, d, "part").select(g.node(g.PART, "p_partkey").alias("src"), "p_brand")
    u = table(s, d, "supplier").select(g.node(g.SUPPLIER, "s_suppkey").alias("dst"), "s_name")
    return g.part_supplier(s, d).join(p.hint("merge"), "src").join(u.hint("merge"), "dst").select("src", "dst", "p_brand", "s_name")


@named("join_bcast_high", f"select src, dst from (select src, dst, count(*) over (partition by dst) as n from {COM}) where n > 100")
def _(s, d):
    e = g.commerce(s, d)
    return e.join(deg.high_ids(e, 100).withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")


@named("join_left_degree", f"select p_partkey, coalesce(n, 0)::bigint as n from part left join (select dst, count(*) as n from {CP} group by dst) on dst = 2000000000000 + p_partkey")
def _(s, d):
    n = indeg(g.customer_part(s, d))
    p = table(s, d, "part").select("p_partkey", g.node(g.PART, "p_partkey").alias("id"))
    return p.join(n, "id", "left").select("p_partkey", F.coalesce("deg", F.lit(0)).cast("long").alias("n"))


@named("join_right_degree", f"select dst as id, n, p_brand from (select dst, count(*) as n from {CP} group by dst) right join part on dst = 2000000000000 + p_partkey")
def _(s, d):
    p = table(s, d, "part").select(g.node(g.PART, "p_partkey").alias("pid"), "p_brand")
    n = indeg(g.customer_part(s, d))
    return n.join(p, n["id"] == p["pid"], "right").select("id", F.col("deg").alias("n"), "p_brand")


@named("join_full_in_out", f"select coalesce(a.id, b.id) as id, coalesce(i, 0)::bigint as indeg, coalesce(o, 0)::bigint as outdeg from (select dst as id, count(*) as i from {COM} group by dst) a full join (select src as id, count(*) as o from {COM} group by src) b on a.id = b.id")
def _(s, d):
    e = g.commerce(s, d)
    a, b = deg.degrees(e).withColumnRenamed("deg", "i"), deg.degrees(e, "out").withColumnRenamed("deg", "o")
    return a.join(b, "id", "full").select("id", F.coalesce("i", F.lit(0)).cast("long").alias("indeg"), F.coalesce("o", F.lit(0)).cast("long").alias("outdeg"))


@named("join_semi_active", f"select distinct dst as id from {COM} where src in (select 1000000000000 + c_custkey from customer where c_acctbal > 9000)")
def _(s, d):
    act = table(s, d, "customer").where("c_acctbal > 9000").select(g.node(g.CUSTOMER, "c_custkey").alias("src"))
    return g.commerce(s, d).join(act, "src", "left_semi").select(F.col("dst").alias("id")).distinct()


@named("join_anti_isolated", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
def _(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@named("join_two_hop", f"select a.src as id, count(*) as paths from {CP} a join {PS} b on a.dst = b.src group by a.src")
def _(s, d):
    # paths are counted by the middle's out-degree; they are not made
    out = deg.degrees(g.part_supplier(s, d), "out").withColumnRenamed("id", "dst")
    return g.customer_part(s, d).join(out, "dst").groupBy(F.col("src").alias("id")).agg(F.sum("deg").alias("paths"))


@named("join_common_neighbours", f"select a.dst as a, b.dst as b, count(*) as n from {PS} a join {PS} b on a.src = b.src and a.dst < b.dst group by all")
def _(s, d):
    e = g.part_supplier(s, d)
    return e.withColumnRenamed("dst", "a").join(e.withColumnRenamed("dst", "b"), "src").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))


@named("join_triangles", f"with u as (select distinct least(src, dst) as a, greatest(src, dst) as b from {UF}) select count(*) as triangles from u x join u y on x.b = y.a join u z on z.a = x.a and z.b = y.b")
def _(s, d):
    u = g.user_follow(s, d).select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    two = u.join(u.select(F.col("a").alias("b"), F.col("b").alias("c")), "b")
    return two.join(u.select("a", F.col("b").alias("c")), ["a", "c"]).agg(F.count("*").alias("triangles"))


@named("join_cross_theta", f"select theta, count(*) filter (where n > theta) as high from (select count(*) as n from {COM} group by dst), (values (0), (20), (50), (100), (200), (500)) t(theta) group by theta")
def _(s, d):
    grid = s.createDataFrame([(x,) for x in (0, 20, 50, 100, 200, 500)], "theta int")
    return indeg(g.commerce(s, d)).crossJoin(F.broadcast(grid)).groupBy("theta").agg(F.count_if(F.col("deg") > F.col("theta")).alias("high"))  # six rows


BUCKETS = "(values (0, 10), (10, 30), (30, 100), (100, 1000), (1000, 1000000)) b(lo, hi)"


@named("join_theta_range", f"select lo, count(*) as n from (select count(*) as deg from {COM} group by dst) join {BUCKETS} on deg >= lo and deg < hi group by lo")
def _(s, d):
    b = s.createDataFrame([(0, 10), (10, 30), (30, 100), (100, 1000), (1000, 1000000)], "lo int, hi int")
    return indeg(g.commerce(s, d)).join(F.broadcast(b), (F.col("deg") >= F.col("lo")) & (F.col("deg") < F.col("hi"))).groupBy("lo").agg(F.count("*").alias("n"))


@named("join_interval_events", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts")).withColumn("slot", F.floor(F.unix_timestamp("ts") / 3600))
    b = e.select("user_id", F.explode(F.array("slot", F.col("slot") - 1)).alias("slot"), F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    a = e.select("user_id", "slot", F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    return a.join(b, ["user_id", "slot"]).where("tb > ta and tb <= ta + interval 1 hour").select("a", "b")


_ASOF = "select o_orderkey, (select max(event_id) from events e where e.user_id = o_custkey % (select max(user_id) + 1 from events) and e.ts = (select max(ts) from events x where x.user_id = e.user_id and x.ts <= o_orderdate)) as event_id from orders"


@named("join_asof_event", "with n as (select max(user_id) + 1 as n from events), e as (select user_id, ts, max(event_id) as event_id from events group by 1, 2), o as (select o_orderkey, o_orderdate, o_custkey % n as u from orders, n) select o_orderkey, e.event_id from o asof left join e on o.u = e.user_id and o.o_orderdate >= e.ts")
def _(s, d):
    e = table(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id")
    n = e.agg((F.max("user_id") + 1).alias("n"))
    o = table(s, d, "orders").join(F.broadcast(n)).select("o_orderkey", F.col("o_orderdate").cast("timestamp").alias("ts"), (F.col("o_custkey") % F.col("n")).alias("user_id"))  # one row
    both = e.select("user_id", "ts", "event_id", F.lit(None).cast("long").alias("o_orderkey")).unionByName(o.withColumn("event_id", F.lit(None).cast("long")))
    w = W.partitionBy("user_id").orderBy("ts", F.col("o_orderkey").isNotNull(), "event_id").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("event_id", F.last("event_id", ignorenulls=True).over(w)).where("o_orderkey is not null").select("o_orderkey", "event_id")


# --- aggregates -----------------------------------------------------------------------


@named("agg_degree_partial_final", f"select dst as id, count(*) as deg from {COM} group by dst")
def _(s, d):
    return indeg(g.commerce(s, d))


@named("agg_distinct_neighbours", "select l_suppkey, count(distinct l_partkey) as n from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("n"))


@named("agg_approx_neighbours", None)
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey", 0.02).alias("n"))


@named("agg_weighted_degree", "select l_partkey, sum(l_quantity) as q from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_partkey").agg(F.sum("l_quantity").alias("q"))


@named("agg_minmax_weight", "select l_suppkey, min(l_extendedprice) as lo, max(l_extendedprice) as hi from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi"))


@named("agg_stats_degree", f"select count(*) as n, round(avg(deg), 6) as mean, round(stddev_samp(deg), 6) as sd from (select count(*) as deg from {COM} group by dst)")
def _(s, d):
    return indeg(g.commerce(s, d)).agg(F.count("*").alias("n"), F.round(F.avg("deg"), 6).alias("mean"), F.round(F.stddev_samp("deg"), 6).alias("sd"))


_KC = f"(select (dst // 1000000000000)::bigint as kind, n > 100 as high from (select dst, count(*) over (partition by dst) as n from {COM}))"


def _kind_class(s, d):
    e = g.commerce(s, d)
    return e.join(deg.classify(e, 100).withColumnRenamed("id", "dst"), "dst").select(F.floor(F.col("dst") / g.KIND).alias("kind"), "high")


@named("agg_cube_kind_class", f"select kind, high, count(*) as n from {_KC} group by cube (kind, high)")
def _(s, d):
    return _kind_class(s, d).cube("kind", "high").agg(F.count("*").alias("n"))


_RN = "(select r_name, n_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"


def _region_nation(s, d):
    c, n, r = table(s, d, "customer"), table(s, d, "nation"), table(s, d, "region")
    return c.join(n, c["c_nationkey"] == n["n_nationkey"]).join(r, n["n_regionkey"] == r["r_regionkey"]).select("r_name", "n_name")


@named("agg_rollup_region_nation", f"select r_name, n_name, count(*) as n from {_RN} group by rollup (r_name, n_name)")
def _(s, d):
    return _region_nation(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@named("agg_grouping_sets", f"select r_name, n_name, count(*) as n from {_RN} group by grouping sets ((r_name), (n_name), ())")
def _(s, d):
    from pyspark.sql import functions as f

    rows = _region_nation(s, d)
    return rows.groupingSets([[f.col("r_name")], [f.col("n_name")], []], f.col("r_name"), f.col("n_name")).agg(f.count("*").alias("n"))


@named("agg_pivot_flag", "select l_linestatus, count(*) filter (where l_returnflag = 'A') as \"A\", count(*) filter (where l_returnflag = 'N') as \"N\", count(*) filter (where l_returnflag = 'R') as \"R\" from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0)


@named("agg_filter_clause", "select l_suppkey, count(*) filter (where l_quantity > 25) as big, count(*) as n from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.count_if(F.col("l_quantity") > 25).alias("big"), F.count("*").alias("n"))


@named("agg_max_by", f"select src, max(dst) as best from (select src, dst, n, max(n) over (partition by src) as m from (select src, dst, count(*) over (partition by dst) as n from {PS})) where n = m group by src")
def _(s, d):
    e = g.part_supplier(s, d)
    return e.join(indeg(e).withColumnRenamed("id", "dst"), "dst").groupBy("src").agg(F.max_by("dst", F.struct("deg", "dst")).alias("best"))


@named("agg_collect_adjacency", f"select src as id, list_sort(list(dst)) as dsts from {UF} group by src")
def _(s, d):
    return g.user_follow(s, d).groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dst")).alias("dsts"))


@named("agg_bit_or_sketch", f"select dst as id, bit_or(1::bigint << (src % 48)::int) as bits from {UF} group by dst")
def _(s, d):
    return g.user_follow(s, d).groupBy(F.col("dst").alias("id")).agg(F.expr("bit_or(shiftleft(1L, cast(src % 48 as int)))").alias("bits"))


@named("agg_percentile_degree", f"select quantile_disc(deg, 0.5)::bigint as p50, max(deg)::bigint as top from (select count(*) as deg from {COM} group by dst)")
def _(s, d):
    return indeg(g.commerce(s, d)).agg(F.expr("percentile_disc(0.5) within group (order by deg)").cast("long").alias("p50"), F.max("deg").alias("top"))


# --- windows --------------------------------------------------------------------------

_DEG = f"(select dst as id, count(*) as deg from {COM} group by dst)"


def _ranked(column, partition=None):
    def f(s, d):
        rows = indeg(g.commerce(s, d)).withColumn("kind", F.floor(F.col("id") / g.KIND))
        return rows.select("id", "deg", column(W.partitionBy("kind").orderBy(F.desc("deg"), "id"), W.partitionBy("kind").orderBy(F.desc("deg"))).alias("r"))

    return f


for _name, _sql, _col in (
    ("win_row_number_local_id", "row_number() over (partition by id // 1000000000000 order by deg desc, id)::int", lambda full, ties: F.row_number().over(full)),
    ("win_rank_degree", "rank() over (partition by id // 1000000000000 order by deg desc)::int", lambda full, ties: F.rank().over(ties)),
    ("win_dense_rank", "dense_rank() over (partition by id // 1000000000000 order by deg desc)::int", lambda full, ties: F.dense_rank().over(ties)),
    ("win_ntile_degree", "ntile(10) over (partition by id // 1000000000000 order by deg desc, id)::int", lambda full, ties: F.ntile(10).over(full)),
    ("win_percent_rank", "round(percent_rank() over (partition by id // 1000000000000 order by deg desc), 9)", lambda full, ties: F.round(F.percent_rank().over(ties), 9)),
    ("win_cumulative_edges", "(sum(deg) over (partition by id // 1000000000000 order by deg desc, id rows unbounded preceding))::bigint", lambda full, ties: F.sum("deg").over(full.rowsBetween(W.unboundedPreceding, 0))),
    ("win_moving_avg_3", "round(avg(deg) over (partition by id // 1000000000000 order by deg desc, id rows 2 preceding), 6)", lambda full, ties: F.round(F.avg("deg").over(full.rowsBetween(-2, 0)), 6)),
    ("win_first_last", "first_value(deg) over (partition by id // 1000000000000 order by deg desc, id) - last_value(deg) over (partition by id // 1000000000000 order by deg desc, id rows between unbounded preceding and unbounded following)", lambda full, ties: F.first("deg").over(full) - F.last("deg").over(full.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))),
):
    FOUND[_name] = (_ranked(_col), f"select id, deg, {_sql} as r from {_DEG}")

FOUND["win_lag_order_chain"] = (
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("before")),
    "select o_orderkey, lag(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) as before from orders",
)
FOUND["win_lead_part_sequence"] = (lambda s, d: g.part_sequence(s, d), SQL["part_sequence"])
FOUND["win_range_1h"] = (
    lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("n")),
    "select event_id, count(*) over (partition by user_id order by ts range between interval 1 hour preceding and current row) as n from events",
)

# --- order, sets, projections -----------------------------------------------------------

EARLY, LATE = "o_orderdate < timestamp '1996-01-01'", "o_orderdate >= timestamp '1994-01-01'"


def _sub(s, d, cond):
    o = table(s, d, "orders").where(cond)
    li = table(s, d, "lineitem").select("l_orderkey", "l_partkey")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst"))


def _sub_sql(cond):
    return f"select o_custkey as src, l_partkey as dst from lineitem join orders on l_orderkey = o_orderkey where {cond}"


for _name, _f, _op in (
    ("set_union_all", lambda a, b: a.unionByName(b), "union all"), ("set_union_graphs", lambda a, b: a.unionByName(b).distinct(), "union"),
    ("set_intersect_edges", lambda a, b: a.intersect(b), "intersect"), ("set_intersect_all", lambda a, b: a.intersectAll(b), "intersect all"),
    ("set_except_edges", lambda a, b: a.subtract(b), "except"), ("set_except_all", lambda a, b: a.exceptAll(b), "except all"),
):
    FOUND[_name] = ((lambda op: lambda s, d: op(_sub(s, d, EARLY), _sub(s, d, LATE)))(_f), f"({_sub_sql(EARLY)}) {_op} ({_sub_sql(LATE)})")

FOUND |= {
    "set_distinct": (lambda s, d: _sub(s, d, EARLY).distinct(), f"select distinct * from ({_sub_sql(EARLY)})"),
    "sort_edges": (lambda s, d: g.user_follow(s, d).orderBy("dst", "src"), f"select * from {UF} order by dst, src"),
    "sort_within_shard": (lambda s, d: g.user_follow(s, d).repartition(8, "dst").sortWithinPartitions("dst", "src"), f"select * from {UF}"),
    "topk_degree": (lambda s, d: indeg(g.commerce(s, d)).orderBy(F.desc("deg"), "id").limit(20), f"select * from {_DEG} order by deg desc, id limit 20"),
    "topk_per_kind": (lambda s, d: _ranked(lambda full, ties: F.row_number().over(full))(s, d).where("r <= 5"), f"select id, deg, row_number() over (partition by id // 1000000000000 order by deg desc, id)::int as r from {_DEG} qualify r <= 5"),
    "limit_offset": (lambda s, d: indeg(g.commerce(s, d)).orderBy(F.desc("deg"), "id").offset(10).limit(10), f"select * from {_DEG} order by deg desc, id limit 10 offset 10"),
    "proj_edges": (lambda s, d: table(s, d, "lineitem").select(F.col("l_orderkey").alias("src"), (F.col("l_partkey") * 2).alias("dst2")), "select l_orderkey as src, l_partkey * 2 as dst2 from lineitem"),
    "filter_shipdate": (lambda s, d: table(s, d, "lineitem").where("l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01'").select("l_orderkey", "l_partkey"), "select l_orderkey, l_partkey from lineitem where l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01'"),
    "filter_in": (lambda s, d: table(s, d, "events").where(F.col("event_type").isin("click", "view", "purchase")).select("event_id"), "select event_id from events where event_type in ('click', 'view', 'purchase')"),
    "filter_like": (lambda s, d: table(s, d, "part").where(F.col("p_type").like("%A%")).select("p_partkey"), "select p_partkey from part where p_type like '%A%'"),
    "filter_null": (lambda s, d: table(s, d, "documents").where(F.col("text").isNotNull() & F.col("lang").isNotNull()).select("doc_id"), "select doc_id from documents where text is not null and lang is not null"),
    "filter_self_loop": (lambda s, d: _sub(s, d, EARLY).where("src <> dst").distinct(), f"select distinct * from ({_sub_sql(EARLY)}) where src <> dst"),
    "case_class": (lambda s, d: indeg(g.commerce(s, d)).select("id", F.when(F.col("deg") > 100, "high").when(F.col("deg") > 20, "mid").otherwise("low").alias("class")), f"select id, case when deg > 100 then 'high' when deg > 20 then 'mid' else 'low' end as class from {_DEG}"),
    "reverse_graph": (lambda s, d: g.user_follow(s, d).select(F.col("dst").alias("src"), F.col("src").alias("dst")), f"select dst as src, src as dst from {UF}"),
    "symmetrise": (lambda s, d: (lambda e: e.union(e.select("dst", "src")).distinct())(g.user_follow(s, d)), f"select src, dst from {UF} union select dst, src from {UF}"),
    "fn_href_extract": (lambda s, d: table(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("n")), "select page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as n from pages"),
    "fn_url_host": (lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1).alias("host")), "select page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) as host from pages"),
    "fn_line_split": (lambda s, d: table(s, d, "documents").select("doc_id", F.size(F.split("text", "\n")).cast("long").alias("n")), "select doc_id, len(string_split(text, chr(10))) as n from documents"),
    "fn_hash_md5": (lambda s, d: table(s, d, "documents").select("doc_id", F.md5("text").alias("h")), "select doc_id, md5(text) as h from documents"),
    "fn_levenshtein": (lambda s, d: table(s, d, "nation").alias("a").join(table(s, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("x"), F.col("b.n_name").alias("y"), F.levenshtein("a.n_name", "b.n_name").cast("long").alias("dist")), "select a.n_name as x, b.n_name as y, levenshtein(a.n_name, b.n_name) as dist from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey"),
    "fn_concat_pad": (lambda s, d: table(s, d, "part").select(F.concat(F.lit("part"), F.lpad(F.col("p_partkey").cast("string"), 8, "0")).alias("label")), "select 'part' || lpad(p_partkey::varchar, 8, '0') as label from part"),
    "fn_date_trunc": (lambda s, d: table(s, d, "orders").groupBy(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")).cast("date").alias("month")).agg(F.count("*").alias("n")), "select date_trunc('month', o_orderdate)::date as month, count(*) as n from orders group by 1"),
    "fn_datediff": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("days")), "select o_orderkey, date_diff('day', date '1992-01-01', o_orderdate::date) as days from orders"),
    "fn_year_month": (lambda s, d: table(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n")), "select year(o_orderdate) as y, month(o_orderdate) as m, count(*) as n from orders group by 1, 2"),
    "fn_pow_log": (lambda s, d: table(s, d, "part").select("p_partkey", F.round(F.log2(F.col("p_size") + 1) + F.pow(F.col("p_size"), 2), 6).alias("x")), "select p_partkey, round(log2(p_size + 1) + pow(p_size, 2), 6) as x from part"),
    "fn_bit_ops": (lambda s, d: table(s, d, "part").select("p_partkey", F.bit_count("p_partkey").cast("long").alias("ones"), F.shiftright("p_partkey", 2).alias("q"), F.col("p_partkey").bitwiseAND(7).alias("low")), "select p_partkey, bit_count(p_partkey)::bigint as ones, p_partkey >> 2 as q, p_partkey & 7 as low from part"),
    "fn_floor_sqrt": (lambda s, d: table(s, d, "part").select("p_partkey", F.floor(F.sqrt("p_partkey")).alias("r"), F.ceil(F.col("p_retailprice") / 7).alias("c")), "select p_partkey, floor(sqrt(p_partkey))::bigint as r, ceil(p_retailprice / 7)::bigint as c from part"),
    "fn_array_missing_colour": (lambda s, d: g.user_follow(s, d).groupBy(F.col("dst").alias("id")).agg(F.collect_set(F.col("src") % 7).alias("u")).select("id", F.array_min(F.array_except(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long")), "u")).alias("c")), f"select id, list_min(list_filter(range(0, 8), lambda x: not list_contains(u, x))) as c from (select dst as id, list(distinct src % 7) as u from {UF} group by dst)"),
    "fn_array_dot": (lambda s, d: table(s, d, "embeddings").select("vec_id", F.aggregate(F.transform("embedding", lambda x: F.floor(x.cast("double") * 1024).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x * x).alias("norm2")), "select vec_id, list_sum(list_transform(embedding, lambda x: (floor(1024 * x::double) * floor(1024 * x::double))::bigint))::bigint as norm2 from embeddings"),
    "fn_explode_adjacency": (lambda s, d: g.user_follow(s, d).groupBy("src").agg(F.collect_list("dst").alias("ds")).select("src", F.explode("ds").alias("dst")), f"select src, dst from {UF}"),
    "fn_posexplode": (lambda s, d: table(s, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n"))).select("doc_id", F.col("pos").cast("long").alias("pos"), F.md5("col").alias("h")), "select doc_id, i - 1 as pos, md5(l[i]) as h from (select doc_id, string_split(text, chr(10)) as l from documents), lateral (select unnest(range(1, len(l) + 1)) as i)"),
    "fn_sequence": (lambda s, d: table(s, d, "region").select("r_regionkey", F.explode(F.sequence(F.lit(1).cast("long"), F.col("r_regionkey").cast("long") + 1)).alias("k")), "select r_regionkey, unnest(range(1, r_regionkey + 2)) as k from region"),
    "fn_map_shard_counts": (lambda s, d: table(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.element_at(F.col("m"), F.lit("click")).alias("clicks"), F.size("m").cast("long").alias("kinds")), "select user_id, nullif(count(*) filter (where event_type = 'click'), 0) as clicks, count(distinct event_type) as kinds from events group by 1"),
    "fn_map_zip": (lambda s, d: table(s, d, "region").select("r_regionkey", F.map_zip_with(F.create_map(F.lit("a"), F.col("r_regionkey")), F.create_map(F.lit("a"), F.lit(10)), lambda k, x, y: x + y)["a"].cast("long").alias("v")), "select r_regionkey, (r_regionkey + 10)::bigint as v from region"),
    "fn_json_k": (lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")), "select event_id, json_extract_string(props, chr(36) || chr(46) || chr(107))::bigint as k from events"),
    "fn_struct_argmax": (lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.max(F.struct("l_quantity", "l_partkey")).alias("m")).select("l_suppkey", F.col("m.l_quantity").alias("q"), F.col("m.l_partkey").alias("p")), "select l_suppkey, (max(row(l_quantity, l_partkey)))[1] as q, (max(row(l_quantity, l_partkey)))[2] as p from lineitem group by 1"),
}


# --- SQL, sources, sinks, Python surface ------------------------------------------------


def _views(s, d):
    g.user_follow(s, d).createOrReplaceTempView("edges")
    table(s, d, "customer").createOrReplaceTempView("customer_v")
    table(s, d, "orders").createOrReplaceTempView("orders_v")


def _sql(text):
    def f(s, d):
        _views(s, d)
        return s.sql(text)

    return f


#: From each first turn along the chain of turns until no edge leads on.
_REACH = """with recursive c as (select src, dst from {chain}), r(root, id, n) as (
    select src, src, 0 from c where src not in (select dst from c) union all select r.root, c.dst, r.n + 1 from r join c on c.src = r.id)
    select root, id, n from r"""


def _reach(s, d):
    g.turn_chain(s, d).createOrReplaceTempView("turn_chain_v")
    return s.sql(_REACH.format(chain="turn_chain_v"))


FOUND |= {
    "sql_cte": (_sql("with d as (select dst, count(*) as n from edges group by dst) select dst, n from d where n > 50"), f"with d as (select dst, count(*) as n from {UF} group by dst) select dst, n from d where n > 50"),
    "sql_recursive_reach": (_reach, _REACH.format(chain=f"({SQL['turn_chain']})")),
    "sql_exists": (_sql("select c_custkey from customer_v c where exists (select 1 from orders_v o where o.o_custkey = c.c_custkey and o.o_totalprice > 300000)"), "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 300000)"),
    "sql_scalar_subquery": (_sql("select c_custkey from customer_v where c_acctbal > (select avg(c_acctbal) from customer_v)"), "select c_custkey from customer where c_acctbal > (select avg(c_acctbal) from customer)"),
    "sql_lateral": (_sql("select src, dst, k from edges, lateral (select (src + dst) % 3 as k) where k = 1"), f"select src, dst, (src + dst) % 3 as k from {UF} where (src + dst) % 3 = 1"),
}


def _folder(s) -> str:
    import uuid

    from ..operators.checkpoints import ready

    ready(s)
    root = s.conf.get("spark.checkpoint.dir", None) or s.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{root}/surface-{uuid.uuid4().hex}"


def _through(write, read):
    def f(s, d):
        path = _folder(s)
        write(g.user_follow(s, d), path)
        return read(s, path)

    return f


def _bucketed(s, d):
    import uuid

    name = f"edges_{uuid.uuid4().hex}"
    g.user_follow(s, d).write.bucketBy(8, "dst").sortBy("src").format("parquet").saveAsTable(name)
    return s.table(name)


FOUND |= {
    "src_parquet": (lambda s, d: table(s, d, "nation"), "select * from nation"),
    "src_csv_roundtrip": (_through(lambda e, p: e.write.csv(p, header=True), lambda s, p: g.read_edges(s, p, "csv", sep=",")), f"select * from {UF}"),
    "src_json_roundtrip": (_through(lambda e, p: e.write.json(p), lambda s, p: g.read_edges(s, p, "json")), f"select * from {UF}"),
    "src_text_roundtrip": (_through(lambda e, p: e.select(F.concat_ws("\t", F.col("src").cast("string"), F.col("dst").cast("string"))).write.text(p), lambda s, p: g.read_edges(s, p, "text")), f"select * from {UF}"),
    "src_orc_roundtrip": (_through(lambda e, p: e.write.orc(p), lambda s, p: g.read_edges(s, p, "orc")), f"select * from {UF}"),
    "src_adjacency_text": (_through(lambda e, p: g.to_adjacency_lines(e).write.text(p), lambda s, p: g.read_adjacency(s, p).select("dst", F.col("indeg").cast("long").alias("indeg"), F.explode("srcs").alias("src"))), f"select dst, count(*) over (partition by dst) as indeg, src from {UF}"),
    "sink_partitioned": (_through(lambda e, p: e.withColumn("part", F.col("dst") % 4).write.partitionBy("part").parquet(p), lambda s, p: s.read.parquet(p).where("part = 1").select("src", "dst")), f"select src, dst from {UF} where dst % 4 = 1"),
    "sink_bucketed": (_bucketed, f"select * from {UF}"),
}


@named("udf_pandas_scalar", f"select src, dst, (src * 3 + dst) % 1000 as x from {UF}")
def _(s, d):
    @F.pandas_udf("long")
    def f(a: pd.Series, b: pd.Series) -> pd.Series:
        return (a * 3 + b) % 1000

    return g.user_follow(s, d).select("src", "dst", f("src", "dst").alias("x"))


@named("udaf_fm_merge", f"select dst as id, bit_or(1::bigint << (src % 40)::int) as bits from {UF} group by dst")
def _(s, d):
    @F.pandas_udf("long")
    def merge(v: pd.Series) -> int:
        return int(np.bitwise_or.reduce(1 << (v.to_numpy() % 40)))

    return g.user_follow(s, d).groupBy(F.col("dst").alias("id")).agg(merge("src").alias("bits"))


@named("udtf_grid_cells", "select s_suppkey as id, unnest(range(0, 3)) * 4 + s_suppkey % 4 as cell from supplier")
def _(s, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="id long, cell long")
    class Cells:
        def eval(self, v: int):
            for r in range(3):
                yield v, r * 4 + v % 4

    s.udtf.register("grid_cells", Cells)
    return s.sql("select c.id, c.cell from {suppliers} r, lateral grid_cells(r.s_suppkey) c", suppliers=table(s, d, "supplier"))


@named("apply_in_arrow_shard", f"select dst % 8 as shard, count(*) as n, min(src) as least from {UF} group by 1")
def _(s, d):
    import pyarrow as pa
    import pyarrow.compute as pc

    def f(t: pa.Table) -> pa.Table:
        return pa.table({"shard": t["shard"].slice(0, 1), "n": [t.num_rows], "least": [pc.min(t["src"]).as_py()]})

    return g.user_follow(s, d).withColumn("shard", F.col("dst") % 8).groupBy("shard").applyInArrow(f, "shard long, n long, least long")


@named("cogroup_master_mirror", f"select a.id, a.i as indeg, coalesce(b.o, 0)::bigint as outdeg from (select dst as id, count(*) as i from {UF} group by dst) a left join (select src as id, count(*) as o from {UF} group by src) b on a.id = b.id")
def _(s, d):
    import pyarrow as pa

    e = g.user_follow(s, d)

    def f(a: pa.Table, b: pa.Table) -> pa.Table:
        n = a.num_rows
        return pa.table({"id": a["id"], "indeg": a["deg"], "outdeg": pa.array((b["deg"].to_pylist() or [0]) * n, pa.int64())})

    return deg.degrees(e).groupBy("id").cogroup(deg.degrees(e, "out").groupBy("id")).applyInArrow(f, "id long, indeg long, outdeg long")


_CELLS = "list_filter(range(0, 12), lambda c: c // 4 = {v} % 12 // 4 or c % 4 = {v} % 12 % 4)"


@named("fn_array_grid_candidates", f"select src, dst, array_to_string(list_sort(list_intersect({_CELLS.format(v='src')}, {_CELLS.format(v='dst')})), ',') as cells from {UF}")
def _(s, d):
    """Cells of a grid of 3 by 4 that the rows and columns of both ends' cells have in common."""
    cells = lambda v: F.filter(F.sequence(F.lit(0).cast("long"), F.lit(11).cast("long")), lambda c: (F.floor(c / 4) == F.floor(v % 12 / 4)) | (c % 4 == v % 12 % 4))
    both = F.array_sort(F.array_intersect(cells(F.col("src")), cells(F.col("dst"))))
    return g.user_follow(s, d).select("src", "dst", F.array_join(F.transform(both, lambda c: c.cast("string")), ",").alias("cells"))


_XY = "count(*) + 1.0 as a, sum(src % 7) as b, sum((src % 7) * (src % 7)) + 1.0 as c, sum(src % 5) as u, sum((src % 5) * (src % 7)) as v"


@named("udf_arrow_solve", f"select dst as id, round((c * u - b * v) / (a * c - b * b), 6) as w0, round((a * v - b * u) / (a * c - b * b), 6) as w1 from (select dst, {_XY} from {UF} group by dst)")
def _(s, d):
    """Ridge line of src % 5 over src % 7 for each target, solved a batch at a time."""
    import pyarrow as pa

    x, y = F.col("src") % 7, F.col("src") % 5
    sums = g.user_follow(s, d).groupBy(F.col("dst").alias("id")).agg(*[F.sum(v).cast("double").alias(n) for n, v in (("a", F.lit(1)), ("b", x), ("c", x * x), ("u", y), ("v", x * y))])

    def solve(batches):
        for batch in batches:
            a, b, c, u, v = (batch.column(k).to_numpy() for k in range(1, 6))
            m = np.stack([np.stack([a + 1, b], 1), np.stack([b, c + 1], 1)], 1)
            w = np.linalg.solve(m, np.stack([u, v], 1)[..., None])[..., 0] if len(a) else np.zeros((0, 2))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(w[:, 0]), pa.array(w[:, 1])], names=["id", "w0", "w1"])

    return sums.mapInArrow(solve, "id long, w0 double, w1 double").select("id", F.round("w0", 6).alias("w0"), F.round("w1", 6).alias("w1"))


@named("src_saved_partition", cuts.sql_cut(SQL["user_follow"], "hybrid", 6, 20))
def _(s, d):
    """A hybrid cut written once, a folder a shard, and read back."""
    path = _folder(s)
    cuts.save_partitioned(cuts.hybrid_cut(g.user_follow(s, d), 6, 20), path, 6)
    return cuts.load_partitioned(s, path).select("src", "dst", "shard")


@named("id_mapping", "select p_name as key, ('0x' || substr(md5(p_name), 1, 10))::bigint % 1000000000000 as id from (select distinct p_name from part)")
def _(s, d):
    """Opaque keys to numbers, refused where two keys would share one."""
    return g.id_map(table(s, d, "part"), "p_name")
