"""Registered queries for the relational operators, scalar functions and streaming operators."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blockgraph.functions import block_sql, cosine, dot, norm, register_sql
from blockgraph.operators import relational as ops
from blockgraph.storage import table, work_path
from blockgraph.streaming import events as st

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, f: Query, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


def _t(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: table(s, d, name)


line, orders, cust, part, supp, nation, ev = (_t(n) for n in ("lineitem", "orders", "customer", "part", "supplier", "nation", "events"))
_r = lambda c, n, k=4: F.round(c, k).alias(n)

# projection, filter, predicates
add("op_filter_range_in_like", lambda s, d: part(s, d).where(F.col("p_size").between(5, 15) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#13") & F.col("p_type").rlike("E")).select("p_partkey", "p_size"), "select p_partkey, p_size from part where p_size between 5 and 15 and p_brand in ('Brand#11', 'Brand#12', 'Brand#13') and regexp_matches(p_type, 'E')")
add("op_filter_case_null", lambda s, d: cust(s, d).select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal").isNull(), "none").otherwise("credit").alias("state")), "select c_custkey, case when c_acctbal < 0 then 'debt' when c_acctbal is null then 'none' else 'credit' end as state from customer")
# joins
add("op_join_broadcast", lambda s, d: ops.join_keyed(cust(s, d), nation(s, d).withColumnRenamed("n_nationkey", "c_nationkey"), ["c_nationkey"], strategy="broadcast").groupBy("n_name").agg(F.count("*").alias("n")), "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1")
add("op_join_merge", lambda s, d: ops.join_keyed(line(s, d).withColumnRenamed("l_orderkey", "o_orderkey"), orders(s, d), ["o_orderkey"], strategy="merge").groupBy("o_orderstatus").agg(_r(F.sum("l_quantity"), "q", 2)), "select o_orderstatus, round(sum(l_quantity), 2) as q from lineitem join orders on l_orderkey = o_orderkey group by 1")
add("op_join_shuffle_hash", lambda s, d: ops.join_keyed(line(s, d).withColumnRenamed("l_partkey", "p_partkey"), part(s, d), ["p_partkey"], strategy="shuffle_hash").groupBy("p_size").agg(F.count("*").alias("n")), "select p_size, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1")
add("op_join_salted", lambda s, d: ops.join_salted(line(s, d).select(F.col("l_suppkey").alias("s_suppkey"), "l_orderkey", "l_linenumber", "l_quantity"), supp(s, d).select("s_suppkey", "s_nationkey"), "s_suppkey").groupBy("s_nationkey").agg(F.count("*").alias("n")), "select s_nationkey, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by 1")
for _how, _sql in (("left", "left join"), ("full", "full join")):
    add(f"op_join_{_how}", lambda s, d, h=_how: orders(s, d).select("o_orderkey").join(line(s, d).select("l_orderkey").distinct(), F.col("o_orderkey") == F.col("l_orderkey"), h), f"select o_orderkey, l_orderkey from orders {_sql} (select distinct l_orderkey from lineitem) q on o_orderkey = l_orderkey")
add("op_join_semi", lambda s, d: orders(s, d).select("o_orderkey").join(line(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi"), "select o_orderkey from orders where o_orderkey in (select l_orderkey from lineitem)")
add("op_join_anti", lambda s, d: orders(s, d).select("o_orderkey").join(line(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti"), "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)")
add("op_join_self_order", lambda s, d: supp(s, d).alias("a").join(supp(s, d).alias("b"), F.expr("a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b")), "select a.s_suppkey as a, b.s_suppkey as b from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")
add("op_join_theta", lambda s, d: nation(s, d).alias("a").join(nation(s, d).alias("b"), F.expr("a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("u"), F.col("b.n_nationkey").alias("v")), "select a.n_nationkey as u, b.n_nationkey as v from nation a join nation b on a.n_nationkey < b.n_nationkey")
add("op_join_range", lambda s, d: ops.join_range(ev(s, d).select("event_id"), s.range(8).select((F.col("id") * 1250).alias("lo"), (F.col("id") * 1250 + 1249).alias("hi"), F.col("id").alias("pid")), "event_id", "lo", "hi", 1250).select("event_id", "pid"), "select event_id, p as pid from events join (select unnest(range(8)) as p) q on event_id between p * 1250 and p * 1250 + 1249")
add("op_join_asof", lambda s, d: ops.join_asof(ev(s, d).where("event_type = 'purchase'").select("user_id", "ts", "event_id"), ev(s, d).where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("click")), ["user_id"], "ts", "click").select("event_id", "asof_value"), "select p.event_id, c.click as asof_value from (select * from events where event_type = 'purchase') p asof left join (select user_id, ts, max(event_id) as click from events where event_type = 'click' group by 1, 2) c on p.user_id = c.user_id and p.ts > c.ts")
add("op_join_interval", lambda s, d: ops.join_interval(ev(s, d).select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("src")), ev(s, d).select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("dst")), "user_id", "t1", "t2", 3600).select("src", "dst"), "select a.event_id as src, b.event_id as dst from events a join events b on a.user_id = b.user_id and b.ts > a.ts and epoch(date_trunc('second', b.ts)) - epoch(date_trunc('second', a.ts)) <= 3600")
# aggregation
add("op_agg_basic", lambda s, d: line(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), _r(F.sum("l_quantity"), "q", 2), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"), _r(F.avg("l_discount"), "disc")), "select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as q, min(l_partkey) as lo, max(l_partkey) as hi, round(avg(l_discount), 4) as disc from lineitem group by 1, 2")
add("op_agg_distinct_having", lambda s, d: line(s, d).groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts")).where("parts > 400"), "select l_suppkey, count(distinct l_partkey) as parts from lineitem group by 1 having count(distinct l_partkey) > 400")
add("op_agg_max_by", lambda s, d: orders(s, d).groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best")), "select o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) as best from orders group by 1")
add("op_agg_collect", lambda s, d: supp(s, d).groupBy("s_nationkey").agg(F.concat_ws(",", F.sort_array(F.collect_list(F.lpad(F.col("s_suppkey").cast("string"), 6, "0")))).alias("keys")), "select s_nationkey, string_agg(k, ',' order by k) as keys from (select s_nationkey, lpad(cast(s_suppkey as varchar), 6, '0') as k from supplier) q group by 1")
add("op_agg_approx_distinct", lambda s, d: line(s, d).groupBy("l_returnflag").agg(F.approx_count_distinct("l_linenumber", 0.01).alias("lines"), F.approx_count_distinct("l_quantity", 0.01).between(45, 55).alias("about_fifty")), "select l_returnflag, count(distinct l_linenumber) as lines, count(distinct l_quantity) between 45 and 55 as about_fifty from lineitem group by 1")
add("op_agg_rollup", lambda s, d: line(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")
add("op_agg_cube", lambda s, d: line(s, d).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
add("op_agg_grouping_sets", lambda s, d: line(s, d).groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus))")
add("op_agg_pivot", lambda s, d: orders(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0), "select o_orderpriority, count(*) filter (o_orderstatus = 'F') as F, count(*) filter (o_orderstatus = 'O') as O, count(*) filter (o_orderstatus = 'P') as P from orders group by 1")
# windows
_w = lambda: Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
add("op_window_ranks", lambda s, d: cust(s, d).select("c_custkey", *[f().over(Window.partitionBy("c_nationkey").orderBy(F.col("c_mktsegment"))).alias(n) for f, n in ((F.rank, "rk"), (F.dense_rank, "dr"))], F.row_number().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey")).alias("rn")), "select c_custkey, cast(rank() over w as int) as rk, cast(dense_rank() over w as int) as dr, cast(row_number() over (partition by c_nationkey order by c_mktsegment, c_custkey) as int) as rn from customer window w as (partition by c_nationkey order by c_mktsegment)")
add("op_window_lead_lag", lambda s, d: orders(s, d).select("o_orderkey", F.lead("o_orderkey").over(_w()).alias("nxt"), F.lag("o_orderkey").over(_w()).alias("prv")), "select o_orderkey, lead(o_orderkey) over w as nxt, lag(o_orderkey) over w as prv from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
add("op_window_rows_frame", lambda s, d: orders(s, d).select("o_orderkey", F.count("*").over(_w().rowsBetween(-2, 0)).alias("n3"), F.round(F.sum("o_totalprice").over(_w().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("run")), "select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row) as n3, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding), 2) as run from orders")
add("op_window_range_frame", lambda s, d: part(s, d).select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-3, 3)).alias("near")), "select p_partkey, count(*) over (partition by p_brand order by p_size range between 3 preceding and 3 following) as near from part")
add("op_window_distribution", lambda s, d: supp(s, d).select("s_suppkey", F.ntile(4).over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")).alias("q"), F.round(F.percent_rank().over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")), 6).alias("pr"), F.round(F.cume_dist().over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")), 6).alias("cd")), "select s_suppkey, cast(ntile(4) over w as int) as q, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from supplier window w as (partition by s_nationkey order by s_suppkey)")
add("op_window_first_last_nth", lambda s, d: orders(s, d).select("o_orderkey", F.first("o_orderkey").over(_w()).alias("f"), F.last("o_orderkey").over(_w().rowsBetween(0, Window.unboundedFollowing)).alias("l"), F.nth_value("o_orderkey", 2).over(_w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("n2")), "select o_orderkey, first_value(o_orderkey) over w as f, last_value(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey rows between current row and unbounded following) as l, nth_value(o_orderkey, 2) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following) as n2 from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
# sort, top-k, sets, sampling, recursion
add("op_topk", lambda s, d: orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"), "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 20")
add("op_topk_per_group", lambda s, d: ops.top_per_group(orders(s, d), ["o_orderpriority"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_orderkey", "o_orderpriority"), "select o_orderkey, o_orderpriority from orders qualify row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) <= 3")
add("op_set_union_distinct", lambda s, d: cust(s, d).select(F.col("c_nationkey").alias("k")).union(supp(s, d).select("s_nationkey")).distinct(), "select c_nationkey as k from customer union select s_nationkey from supplier")
add("op_set_intersect", lambda s, d: line(s, d).select(F.col("l_partkey").alias("k")).intersect(part(s, d).where("p_size < 10").select("p_partkey")), "select l_partkey as k from lineitem intersect select p_partkey from part where p_size < 10")
add("op_set_except_all", lambda s, d: line(s, d).select(F.col("l_suppkey").alias("k")).exceptAll(supp(s, d).select("s_suppkey")).groupBy("k").agg(F.count("*").alias("n")), "select k, count(*) as n from (select l_suppkey as k from lineitem except all select s_suppkey from supplier) q group by 1")
add("op_sample_hash", lambda s, d: ops.hash_sample(orders(s, d), "o_orderkey", 100).select("o_orderkey"), f"select o_orderkey from orders where {block_sql('o_orderkey', 1000)} < 100")
_MONTHS = """with recursive c as (select cast(month(o_orderdate) as int) as n, count(*) as f from orders group by 1), r(n, f) as (
    select n, f from c where n = 1 union all select c.n, r.f + c.f from r join c on c.n = r.n + 1) select n, f from r"""


def _recursion(s: SparkSession, d: str) -> DataFrame:
    """Orders up to each month of the year, by recursion over the months."""
    view = "orders_" + uuid.uuid4().hex
    orders(s, d).createOrReplaceTempView(view)
    return s.sql(_MONTHS.replace("from orders", f"from {view}"))


add("op_recursion", _recursion, _MONTHS)
# scalar functions
add("op_fn_string", lambda s, d: part(s, d).select("p_partkey", F.upper(F.substring("p_name", 1, 4)).alias("a"), F.length("p_name").alias("n"), F.instr("p_name", "e").alias("at"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"), F.concat_ws("-", "p_brand", "p_type").alias("cat"), F.regexp_replace("p_brand", "[0-9]+", "").alias("bare")), "select p_partkey, upper(substr(p_name, 1, 4)) as a, length(p_name) as n, instr(p_name, 'e') as at, lpad(cast(p_size as varchar), 4, '0') as pad, concat_ws('-', p_brand, p_type) as cat, regexp_replace(p_brand, '[0-9]+', '', 'g') as bare from part")
add("op_fn_url", lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("links")), """select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, cast(len(regexp_extract_all(html, 'href="([^"]*)"', 1)) as int) as links from pages""")
add("op_fn_date", lambda s, d: orders(s, d).select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.col("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("mon")), "select o_orderkey, cast(year(o_orderdate) as int) as y, cast(month(o_orderdate) as int) as m, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as int) as days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as mon from orders")
add("op_fn_math", lambda s, d: line(s, d).select("l_orderkey", "l_linenumber", "l_partkey", F.round(F.log("l_quantity"), 6).alias("lg"), F.floor("l_extendedprice").alias("fl"), F.pmod(F.col("l_partkey"), F.lit(7)).alias("md"), F.greatest("l_discount", "l_tax").alias("g"), F.round(F.sqrt("l_quantity"), 6).alias("sq")), "select l_orderkey, l_linenumber, l_partkey, round(ln(l_quantity), 6) as lg, cast(floor(l_extendedprice) as bigint) as fl, l_partkey % 7 as md, greatest(l_discount, l_tax) as g, round(sqrt(l_quantity), 6) as sq from lineitem")
_words = lambda: F.split(F.lower("p_name"), " ")
add("op_fn_array", lambda s, d: part(s, d).select("p_partkey", F.size(F.array_distinct(_words())).alias("n"), F.array_min(_words()).alias("lo"), F.concat_ws("|", F.sort_array(_words())).alias("st"), F.concat_ws("|", F.transform(F.filter(_words(), lambda x: F.length(x) > 4), lambda x: F.substring(x, 1, 2))).alias("tr")), "select p_partkey, cast(len(list_distinct(w)) as int) as n, list_min(w) as lo, array_to_string(list_sort(w), '|') as st, array_to_string([substr(x, 1, 2) for x in w if length(x) > 4], '|') as tr from (select p_partkey, string_split(lower(p_name), ' ') as w from part) q")
add("op_fn_explode", lambda s, d: part(s, d).select(F.explode(_words()).alias("w")).groupBy("w").agg(F.count("*").alias("n")), "select w, count(*) as n from (select unnest(string_split(lower(p_name), ' ')) as w from part) q group by 1")
add("op_fn_map", lambda s, d: nation(s, d).groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size(F.map_keys("m")).alias("n"), F.array_min(F.map_values("m")).alias("lo")), "select n_regionkey, cast(count(*) as int) as n, min(n_name) as lo from nation group by 1")
add("op_fn_json", lambda s, d: ev(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2")), "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k, cast(json_extract_string(props, '$.k') as bigint) as k2 from events")
add("op_fn_hash_bits", lambda s, d: orders(s, d).select("o_orderkey", F.md5(F.col("o_orderkey").cast("string")).alias("h"), F.shiftright("o_orderkey", 3).alias("s"), F.col("o_orderkey").bitwiseAND(7).alias("b")), "select o_orderkey, md5(cast(o_orderkey as varchar)) as h, o_orderkey >> 3 as s, o_orderkey & 7 as b from orders")
add("op_fn_vector", lambda s, d: (lambda e: e.select("vec_id", _r(norm("embedding"), "len"), _r(dot("embedding", "embedding"), "sq"), _r(cosine("embedding", "embedding"), "one")))(table(s, d, "embeddings")), "select vec_id, round(sqrt(list_dot_product(v, v)), 4) as len, round(list_dot_product(v, v), 4) as sq, 1.0::double as one from (select vec_id, cast(embedding as double[]) as v from embeddings) q")


def _sql_functions(s: SparkSession, d: str) -> DataFrame:
    register_sql(s)
    orders(s, d).select("o_orderkey").createOrReplaceTempView("_orders_for_ids")
    return s.sql("select o_orderkey, make_vid(o_orderkey, 1) as vid, vid_key(make_vid(o_orderkey, 1)) as k, vid_tag(make_vid(o_orderkey, 1)) as tag, block_of(make_vid(o_orderkey, 1), 8) as pid from _orders_for_ids")


add("op_fn_ids_in_sql", _sql_functions, f"select o_orderkey, o_orderkey * 8 + 1 as vid, o_orderkey as k, 1 as tag, cast({block_sql('o_orderkey * 8 + 1', 8)} as int) as pid from orders")


# sources and sinks: a graph through each format
def _round_trip(fmt: str) -> Query:
    def f(s: SparkSession, d: str) -> DataFrame:
        from blockgraph.sources.graphs import build_graph, read_edges, write_result

        path = work_path(s, f"edges-{fmt}")
        write_result(build_graph(s, d, "part_supp", True).edges, path, fmt)
        return read_edges(s, path, fmt)

    return f


_WEIGHTED = "select l_partkey * 8 + 2 as src, l_suppkey * 8 + 3 as dst, count(*)::double as w from lineitem group by 1, 2"
for _fmt in ("parquet", "csv", "json", "orc"):
    add(f"io_edges_{_fmt}", _round_trip(_fmt), _WEIGHTED)


def _partitioned(s: SparkSession, d: str) -> DataFrame:
    from blockgraph.functions import block_of
    from blockgraph.sources.graphs import build_graph, write_result

    path = work_path(s, "edges-by-block")
    write_result(build_graph(s, d, "part_supp", True).edges.withColumn("pid", block_of("src", 4)), path, partition_by=["pid"])
    return s.read.parquet(path).where("pid = 2").select("src", "dst", "w")


add("io_edges_partitioned", _partitioned, f"select * from ({_WEIGHTED}) q where {block_sql('src', 4)} = 2")


def _adjacency(s: SparkSession, d: str) -> DataFrame:
    from blockgraph.sources.graphs import read_adjacency

    path = work_path(s, "adjacency")
    rows = supp(s, d).groupBy("s_nationkey").agg(F.concat_ws(" ", F.collect_list(F.col("s_suppkey").cast("string"))).alias("to"))
    rows.select(F.concat_ws(" ", F.col("s_nationkey").cast("string"), "to").alias("value")).write.text(path)
    return read_adjacency(s, path)


add("io_adjacency_text", _adjacency, "select s_nationkey::bigint as src, s_suppkey as dst from supplier")


# streaming operators, drained once over the events table
def _events_folder(s: SparkSession, d: str) -> DataFrame:
    path = work_path(s, "events")
    ev(s, d).repartitionByRange(4, "ts").write.parquet(path)
    return st.event_stream(s, path)


def _stream_table(name: str, build: Callable[[DataFrame], DataFrame], mode: str) -> Query:
    def f(s: SparkSession, d: str) -> DataFrame:
        return st.run_once(build(_events_folder(s, d)), f"{name}_{work_path(s, 'q').rsplit('-', 1)[-1]}", mode)

    return f


add("stream_windowed_counts", lambda s, d: _stream_table("windows", st.windowed_counts, "complete")(s, d).select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n"), "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as start, event_type, count(*) as n from events group by 1, 2")
add("stream_dedup", _stream_table("dedup", lambda e: st.deduplicated(e).select("event_id"), "append"), "select distinct event_id from events")
add("stream_static_join", lambda s, d: _stream_table("enriched", lambda e: e.join(s.range(8).select(F.col("id").alias("pid"), F.concat(F.lit("block"), F.col("id").cast("string")).alias("block")), F.pmod("user_id", F.lit(8)) == F.col("pid")).select("event_id", "block"), "append")(s, d), "select event_id, 'block' || cast(user_id % 8 as varchar) as block from events")


def _minute(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm")


add("stream_sliding_counts", lambda s, d: _stream_table("sliding", lambda e: st.windowed_counts(e, "2 hours", "1 hour"), "complete")(s, d).select(_minute("start").alias("start"), "event_type", "n"),
    "select strftime(date_trunc('hour', ts) - to_hours(k), '%Y-%m-%d %H:%M') as start, event_type, count(*) as n from events, (values (0), (1)) t(k) group by 1, 2")
add("stream_session_sizes", lambda s, d: _stream_table("sessions", st.session_sizes, "complete")(s, d).select("user_id", F.unix_micros("start").alias("start"), "n"),
    "with a as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts, event_id) <= interval 30 minutes then 0 else 1 end as fresh from events), b as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from a) select user_id, epoch_us(min(ts)) as start, count(*) as n from b group by user_id, k")
add("stream_replies", _stream_table("replies", st.replies, "append"),
    "select a.event_id as src, b.event_id as dst from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 1 hour")


def _late(s: SparkSession, d: str) -> DataFrame:
    """The later half arrives first, then the last event, then the earlier half.

    Lateness is judged by the watermark of the batch before, so the third batch is dropped whole.
    """
    path = work_path(s, "late-events")
    e = ev(s, d)
    low, high = e.agg(F.min(F.unix_micros(F.col("ts").cast("timestamp"))), F.max(F.unix_micros(F.col("ts").cast("timestamp")))).first()
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    half = low + (high - low) // 2
    for rows in (e.where((at >= half) & (at < high)), e.where(at == high), e.where(at < half)):
        rows.coalesce(1).write.mode("append").parquet(path)
    closed = st.run_once(st.windowed_counts(st.event_stream(s, path, 1)), "late", "append")
    return closed.select(_minute("start").alias("start"), "event_type", "n")


add("stream_late_data", _late,
    """with m as (select min(epoch_us(ts)) as low, max(epoch_us(ts)) as high from events) select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as start, event_type, count(*) as n from events, m
    where epoch_us(ts) >= low + (high - low) // 2 and epoch_us(date_trunc('hour', ts) + interval 1 hour) <= high - 3600000000 group by 1, 2""")
add("stream_chain_edges", _stream_table("chain", st.chain_edges, "append"), "select src, dst from (select event_id as src, lead(event_id) over (partition by user_id order by ts, event_id) as dst from events) q where dst is not null")


def _incremental(s: SparkSession, d: str) -> DataFrame:
    keeper = st.IncrementalComponents(s)
    e = _events_folder(s, d)
    q = e.select((F.col("user_id") * 8).alias("src"), (F.get_json_object("props", "$.k").cast("long") * 8 + 1).alias("dst")).writeStream.foreachBatch(keeper.update).trigger(availableNow=True).start()
    q.awaitTermination()
    return keeper.labels()


add(
    "stream_incremental_components", _incremental,
    """with recursive e as (select distinct user_id * 8 as src, cast(json_extract_string(props, '$.k') as bigint) * 8 + 1 as dst from events), u as (select src as a, dst as b from e union select dst, src from e),
    r(v, l) using key (v) as (select distinct a, a from u union select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b) select v as vid, l as component from r""",
)
