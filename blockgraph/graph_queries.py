"""Registered queries of the graph engine and their SQL over the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blockgraph.functions import block_sql, udfs
from blockgraph.model import Graph, PGraph, RunResult, graph, partition_graph, undirected
from blockgraph.operators import coarsen as co
from blockgraph.operators import components as cc
from blockgraph.operators import gp, partition, paths, rank
from blockgraph.plans.block import pack_blocks
from blockgraph.plans.vertex import combine_messages
from blockgraph.sources.graphs import EDGE_SQL, build_graph, write_bucketed
from blockgraph.storage import table, work_path

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def add(name: str, f: Query, sql: str | None = None) -> None:
    query(name, sql)(f)


K = 8
#: directed edges a block is meant to hold that keeps ranks through hundreds of supersteps
RANK_BLOCK_EDGES = 62_500


def assignment(spark: SparkSession, sf_dir: str, g: Graph, how: str, k: int = K) -> DataFrame:
    if how == "hash":
        return partition.hash_partition(g.vertices, k)
    if how == "range":
        return partition.range_partition(g.vertices, k, 1250)
    if how == "quantile":
        return partition.range_partition(g.vertices, k)
    if how == "user":
        return partition.custom_partition(g.vertices, table(spark, sf_dir, "events").select(F.col("event_id").alias("vid"), F.pmod("user_id", F.lit(k)).alias("pid")))
    if how == "one":
        return partition.custom_partition(g.vertices, F.lit(0))
    if how in ("gp", "sp"):
        both = Graph(g.vertices, undirected(g.edges)) if g.directed else g
        found = gp.graph_partition(both, k).df
        return found if how == "gp" else partition.perturb(found)
    raise ValueError(how)


def pgraph(spark: SparkSession, sf_dir: str, name: str, how: str = "hash", k: int | None = K, directed: bool | None = None) -> PGraph:
    """A graph in ``k`` blocks, or (None) in as many as ranks need: a block's state has four arrays of its vertices."""
    if k is None:
        return sized_pgraph(spark, sf_dir, name, how, directed, RANK_BLOCK_EDGES)
    g = build_graph(spark, sf_dir, name, directed)
    return partition_graph(g, assignment(spark, sf_dir, g, how, k), k)


#: directed edges a block is meant to hold where the answer does not depend on the blocks
BLOCK_EDGES = 500_000


def sized_pgraph(spark: SparkSession, sf_dir: str, name: str, how: str = "hash", directed: bool | None = None, block_edges: int = BLOCK_EDGES) -> PGraph:
    """``pgraph`` with as many blocks as the graph needs, ``K`` at least.

    For answers that are the same for every partitioning: one task holds one block, so blocks must
    not grow with the input.  Id ranges of fixed width would leave a large graph's rest in one
    block; it is cut at quantiles of the ids instead.
    """
    g = build_graph(spark, sf_dir, name, directed, store=True)
    m = g.edges.count()
    k = max(K, -(-m // block_edges))
    pg = partition_graph(g, assignment(spark, sf_dir, g, "quantile" if how == "range" and m > BLOCK_EDGES else how, k), k)
    g.close()
    return pg


# --- SQL pieces -----------------------------------------------------------------------------


def both_ways(name: str) -> str:
    """CTEs e (directed half) and u(a, b) (both directions) of a graph."""
    return f"e as ({EDGE_SQL[name]}), u as (select src as a, dst as b from e where src <> dst union select dst, src from e where src <> dst)"


def components_sql(name: str, extra: str = "") -> str:
    everything = {"event_chain": "select event_id as v from events", "conv_chain": "select conv_id * 64 + turn as v from conversations"}.get(name, "select a as v from u")
    return f"""with recursive {both_ways(name)}, r(v, l) using key (v) as (
      select distinct v, v from ({everything}) q
      union
      select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b)
    select v as vid, l as component from r{extra}"""


def rank_sql(name: str, k: int, directed: bool = False, digits: int = 6) -> str:
    edges = f"e0 as ({EDGE_SQL[name]}), u as (select distinct src as a, dst as b from e0)" if directed else both_ways(name)
    vertices = "select a as v from u union select b from u" + (" union select event_id from events" if name == "event_chain" else "")
    return f"""with recursive {edges}, vs as ({vertices}), dg as (select a, count(*) d from u group by a),
    r(k, v, x) as (
      select 0, v, cast(0.15 as double) from vs
      union all
      select max(r.k) + 1, u.b, 0.85 * sum(r.x / dg.d) from r join u on u.a = r.v join dg on dg.a = r.v where r.k < {k} group by u.b)
    select v as vid, round(sum(x), {digits}) as rank from r group by v"""


def blocks_sql(name: str, how: str = "hash", k: int = K, directed: bool = False) -> str:
    """CTEs ending in c(src_pid, src, dst, dst_pid) of all directed edges."""
    pid = {"hash": lambda v: block_sql(v, k), "range": lambda v: f"least({v} // 1250, {k - 1})", "one": lambda v: "0"}[how]
    edges = f"e0 as ({EDGE_SQL[name]}), u as (select distinct src as a, dst as b from e0)" if directed else both_ways(name)
    return f"with {edges}, c as (select {pid('a')} as src_pid, a as src, b as dst, {pid('b')} as dst_pid from u)"


# --- connected components -------------------------------------------------------------------

EVENT_CHAIN = "select event_id as vid, min(event_id) over (partition by user_id) as component from events"
CLOSED = {
    "event_chain": EVENT_CHAIN,
    "conv_chain": "select conv_id * 64 + turn as vid, min(conv_id * 64 + turn) over (partition by conv_id) as component from conversations",
}


def _cc(name: str, mode: str, how: str) -> None:
    run = {"vertex": cc.cc_vertex, "block": cc.cc_block, "hybrid": cc.cc_hybrid, "pull": cc.cc_pull_sync, "async": cc.cc_async_block, "star": cc.cc_star}[mode]
    add(f"cc_{mode}_{name}_{how}", lambda s, d: run(sized_pgraph(s, d, name, how)).df, CLOSED.get(name) or components_sql(name))


for _name, _mode, _how in [
    ("event_chain", "block", "range"), ("event_chain", "block", "user"), ("event_chain", "hybrid", "range"), ("event_chain", "block", "gp"), ("event_chain", "async", "range"),
    ("order_part", "vertex", "hash"), ("order_part", "block", "hash"), ("order_part", "hybrid", "hash"), ("order_part", "pull", "hash"), ("order_part", "star", "hash"),
    ("part_supp", "vertex", "hash"), ("part_supp", "block", "hash"), ("sparse_trade", "block", "hash"), ("conv_chain", "vertex", "hash"), ("conv_chain", "block", "hash"),
    ("order_tree", "block", "hash"), ("order_tree", "vertex", "hash"), ("hierarchy", "block", "hash"), ("hierarchy", "hybrid", "hash"), ("trade_flow", "star", "hash"),
]:
    _cc(_name, _mode, _how)

_LINES = """l as (select distinct doc_id, line from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) q where length(line) > 30),
    i as (select line, row_number() over (order by line) as id from (select distinct line from l) q),
    e as (select doc_id * 8 + 1 as src, id * 8 + 2 as dst from l join i using (line)), u as (select src as a, dst as b from e union select dst, src from e)"""
add(
    "cc_block_doc_lines_hash", lambda s, d: cc.cc_block(pgraph(s, d, "doc_lines")).df,
    f"""with recursive {_LINES}, r(v, l) using key (v) as (select distinct a, a from u union
      select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b) select v as vid, l as component from r""",
)
add("cc_size_histogram_sparse_trade", lambda s, d: cc.size_histogram(cc.cc_block(pgraph(s, d, "sparse_trade")).df), f"with f as ({components_sql('sparse_trade')}), g as (select component, count(*) as vertices from f group by 1) select vertices, count(*) as components from g group by 1")
add("cc_largest_sparse_trade", lambda s, d: cc.component_sizes(cc.cc_block(pgraph(s, d, "sparse_trade")).df).orderBy(F.desc("vertices"), "component").limit(10), f"with f as ({components_sql('sparse_trade')}) select component, count(*) as vertices from f group by 1 order by 2 desc, 1 limit 10")

# --- rank -----------------------------------------------------------------------------------


def _rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select("vid", F.round("rank", digits).alias("rank"))


add("rank_vertex_trade_flow_k20", lambda s, d: _rounded(rank.rank_vertex(pgraph(s, d, "trade_flow"), 20).df), rank_sql("trade_flow", 20, True))
add("rank_vertex_sparse_trade_k20", lambda s, d: _rounded(rank.rank_vertex(pgraph(s, d, "sparse_trade"), 20).df), rank_sql("sparse_trade", 20))
add("rank_classic_sparse_trade_k20", lambda s, d: _rounded(rank.rank_classic(build_graph(s, d, "sparse_trade"), 20).df), rank_sql("sparse_trade", 20))
add("rank_block_event_chain_range", lambda s, d: _rounded(rank.rank_block(sized_pgraph(s, d, "event_chain", "range"), 45, inner_sweeps=4).df, 5), rank_sql("event_chain", 160, False, 5))
add("rank_hybrid_event_chain_range", lambda s, d: _rounded(rank.rank_hybrid(sized_pgraph(s, d, "event_chain", "range"), 120).df, 5), rank_sql("event_chain", 160, False, 5))
add(
    "rank_biased_part_supp_k10", lambda s, d: _rounded(rank.rank_vertex(pgraph(s, d, "part_supp"), 10, base_set=table(s, d, "supplier").where("s_nationkey < 5").select((F.col("s_suppkey") * 8 + 3).alias("vid"))).df),
    f"""with recursive {both_ways('part_supp')}, vs as (select a as v from u union select b from u), dg as (select a, count(*) d from u group by a),
    r(k, v, x) as (select 0, v, case when v in (select s_suppkey * 8 + 3 from supplier where s_nationkey < 5) then cast(0.15 as double) else 0.0 end from vs
      union all select max(r.k) + 1, u.b, 0.85 * sum(r.x / dg.d) from r join u on u.a = r.v join dg on dg.a = r.v where r.k < 10 group by u.b)
    select v as vid, round(sum(x), 6) as rank from r group by v""",
)
add("rank_top10_part_supp", lambda s, d: _rounded(rank.top_ranks(rank.rank_vertex(pgraph(s, d, "part_supp"), 20).df, 10)), f"select * from ({rank_sql('part_supp', 20)}) q order by rank desc, vid limit 10")


@query("rank_l1_modes")
def rank_l1_modes(s: SparkSession, d: str) -> DataFrame:
    """L1 errors of three modes after 100 supersteps against the long block run."""
    pg = pgraph(s, d, "event_chain", "range", None)
    truth = rank.rank_truth(pg).df
    small = {"one_task_edges": rank.ONE_TASK_EDGES}
    rows = [(mode, *rank.l1_error(run(pg, 100, **options).df, truth).first()) for mode, run, options in (("vertex", rank.rank_vertex, {}), ("hybrid", rank.rank_hybrid, small), ("block", rank.rank_block, small))]
    return s.createDataFrame(rows, "mode string, mean_l1 double, total_l1 double")


add(
    "hits_part_supp_k5", lambda s, d: rank.hits(build_graph(s, d, "part_supp", True), 5).df.select("vid", F.round("hub", 6).alias("hub"), F.round("authority", 6).alias("authority")),
    "with e as (" + EDGE_SQL["part_supp"] + "), h0 as (select vid, 1.0 as h, 0.0 as a from (select src as vid from e union select dst from e) q)"
    + "".join(f""", a{i} as (select dst as vid, sum(h) as a from e join h{i - 1} on src = vid group by 1), an{i} as (select vid, a / sqrt(sum(a * a) over ()) as a from a{i}),
    b{i} as (select src as vid, sum(a) as h from e join an{i} on dst = vid group by 1), bn{i} as (select vid, h / sqrt(sum(h * h) over ()) as h from b{i}),
    h{i} as (select h0.vid, coalesce(bn{i}.h, 0) as h, coalesce(an{i}.a, 0) as a from h0 left join an{i} using (vid) left join bn{i} using (vid))""" for i in range(1, 6))
    + " select vid, round(h, 6) as hub, round(a, 6) as authority from h5",
)

# --- traversals -----------------------------------------------------------------------------

_FROM = "with recursive %s, s as (select min(a) as v from u), r(v, l) using key (v) as (select v, 0 from s union select u.b, min(r.l) + 1 from r join u on u.a = r.v left join recurring.r o on o.v = u.b where o.v is null or r.l + 1 < o.l group by u.b)"


def _first(pg: PGraph) -> list[int]:
    return [pg.vertices.agg(F.min("vid")).first()[0]]


for _mode, _run in (("vertex", paths.sssp_vertex), ("block", paths.sssp_block), ("hybrid", paths.sssp_hybrid)):
    add(f"sssp_{_mode}_order_tree", lambda s, d, run=_run: run(pg := sized_pgraph(s, d, "order_tree"), _first(pg)).df, _FROM % both_ways("order_tree") + " select v as vid, cast(l as double) as distance from r")
add("reach_order_part", lambda s, d: paths.reach(pg := pgraph(s, d, "order_part"), s.createDataFrame([(_first(pg)[0],)], "vid long")).df, _FROM % both_ways("order_part") + " select v as vid, l as hops from r")
add("closure_hierarchy_depth2", lambda s, d: paths.closure(build_graph(s, d, "hierarchy", True).edges, 2), f"with e as ({EDGE_SQL['hierarchy']}), f as (select src, dst, 1 as hops from e union all select distinct a.src, b.dst, 2 from e a join e b on a.dst = b.src where a.src <> b.dst) select src, dst, min(hops) as hops from f group by 1, 2")

# --- partitions and measures ----------------------------------------------------------------

for _name, _how in (("event_chain", "hash"), ("event_chain", "range"), ("order_part", "hash"), ("sparse_trade", "hash"), ("conv_chain", "hash"), ("order_tree", "hash")):
    add(f"ncut_{_name}_{_how}8", lambda s, d, n=_name, h=_how: partition.ncut(pgraph(s, d, n, h)).select(F.round("ncut", 6).alias("ncut")), blocks_sql(_name, _how) + " select round(avg(x), 6) as ncut from (select src_pid, avg(case when src_pid <> dst_pid then 1.0 else 0.0 end) as x from c group by 1) q")
    add(f"imbalance_{_name}_{_how}8", lambda s, d, n=_name, h=_how: partition.imbalance(pgraph(s, d, n, h)).select(F.round("imbalance", 6).alias("imbalance")), blocks_sql(_name, _how) + f" select round(max(m) * {K} / sum(m), 6) as imbalance from (select src_pid, count(*) as m from c group by 1) q")
add("ghosts_order_part_hash8", lambda s, d: pgraph(s, d, "order_part").ghosts, blocks_sql("order_part") + " select distinct cast(src_pid as int) as pid, dst as vid, cast(dst_pid as int) as owner_pid from c where src_pid <> dst_pid")
add("hash_partition_order_part", lambda s, d: partition.hash_partition(build_graph(s, d, "order_part").vertices, K), f"with {both_ways('order_part')} select distinct a as vid, cast({block_sql('a', K)} as int) as pid from u")
add("range_partition_event_chain", lambda s, d: partition.range_partition(build_graph(s, d, "event_chain").vertices, K, 1250), "select event_id as vid, cast(least(event_id // 1250, 7) as int) as pid from events")
add("custom_partition_event_user", lambda s, d: assignment(s, d, build_graph(s, d, "event_chain"), "user"), "select event_id as vid, cast(user_id % 8 as int) as pid from events")


@query("perturb_swaps_a_fifth", "select cast(user_id % 8 as int) as pid, count(*) as n, true as about_a_fifth from events group by 1")
def perturb_swaps(s: SparkSession, d: str) -> DataFrame:
    """Block sizes stay; of the fifth that is chosen, those paired with another block's vertex moved."""
    before = assignment(s, d, build_graph(s, d, "event_chain"), "user")
    both = partition.perturb(before).join(before.withColumnRenamed("pid", "old"), "vid")
    share = F.avg((F.col("pid") != F.col("old")).cast("double"))
    return both.groupBy("pid").agg(F.count("*").alias("n"), share.between(0.12, 0.22).alias("about_a_fifth"))


add("range_partition_quantiles_event_chain", lambda s, d: partition.range_partition(build_graph(s, d, "event_chain").vertices, K).groupBy("pid").agg((F.max("vid") - F.min("vid") + 1 == F.count("*")).alias("in_a_row"), F.count("*").alias("n")).select("pid", "in_a_row", F.round(F.col("n") * K / F.sum("n").over(Window.partitionBy()), 1).alias("share")),
    f"select cast(pid as int) as pid, true as in_a_row, 1.0::double as share from (select event_id, ntile({K}) over (order by event_id) - 1 as pid from events) q group by 1")
add("degree_stats_trade_flow", lambda s, d: partition.degree_stats(build_graph(s, d, "trade_flow")).select("vertices", "edges", F.round("avg_degree", 6).alias("avg_degree"), "max_out", "max_in"),
    f"with e as ({EDGE_SQL['trade_flow']}), v as (select src as vid from e union select dst from e), o as (select src as vid, count(*) as o from e group by 1), i as (select dst as vid, count(*) as i from e group by 1) select count(*) as vertices, cast(sum(coalesce(o, 0)) as bigint) as edges, round(avg(coalesce(o, 0)), 6) as avg_degree, max(o) as max_out, max(i) as max_in from v left join o using (vid) left join i using (vid)")
add("degree_histogram_order_tree", lambda s, d: partition.degree_histogram(build_graph(s, d, "order_tree")), f"with {both_ways('order_tree')}, g as (select a, count(*) as degree from u group by 1) select degree, count(*) as vertices from g group by 1")
add("undirected_event_chain", lambda s, d: build_graph(s, d, "event_chain").edges.select("src", "dst"), f"with {both_ways('event_chain')} select a as src, b as dst from u")
add("weights_part_supp", lambda s, d: build_graph(s, d, "part_supp").edges, "with e as (select l_partkey * 8 + 2 as a, l_suppkey * 8 + 3 as b, cast(count(*) as double) as w from lineitem group by 1, 2) select a as src, b as dst, w from e union all select b, a, w from e")
add("blocks_order_part", lambda s, d: pack_blocks(pgraph(s, d, "order_part")).select("pid", F.size("owned").alias("owned"), F.size("ghosts").alias("ghosts"), F.size("targets").alias("edges")),
    blocks_sql("order_part") + ", o as (select src_pid, count(distinct src) as owned, count(*) as edges from c group by 1), g as (select src_pid, count(distinct dst) as ghosts from c where src_pid <> dst_pid group by 1) select cast(src_pid as int) as pid, cast(owned as int) as owned, cast(ghosts as int) as ghosts, cast(edges as int) as edges from o join g using (src_pid)")
_SIZED = {"customer": "c_custkey", "events": "event_id", "orders": "o_orderkey"}


@query("suggest_k", "with t as (" + " union all ".join(f"select '{t}' as name, count(distinct {c}) as n from {t}" for t, c in _SIZED.items()) + ") select name, n, cast(greatest(1, ceil(greatest(1, ceil(n / 125000.0)) / 59.0)) * 59 as int) as k from t")
def suggested_blocks(s: SparkSession, d: str) -> DataFrame:
    """Blocks for 59 workers and as many vertices as three tables have keys."""
    rows = [(name, table(s, d, name).agg(F.countDistinct(key)).first()[0]) for name, key in _SIZED.items()]
    return s.createDataFrame([(name, n, partition.suggest_k(n, 59)) for name, n in rows], "name string, n long, k int")

# --- messages -------------------------------------------------------------------------------

add("messages_vertex_step0_order_part", lambda s, d: s.createDataFrame([(int(cc.cc_vertex(pgraph(s, d, "order_part")).metrics[0]["msg_raw"]),)], "messages long"), f"with {both_ways('order_part')} select count(*) as messages from u")
add("messages_block_step0_order_part", lambda s, d: s.createDataFrame([(int(cc.cc_block(pgraph(s, d, "order_part")).metrics[0]["msg_raw"]),)], "messages long"), blocks_sql("order_part") + " select count(*) as messages from (select distinct src_pid, dst from c where src_pid <> dst_pid) q")
add("messages_rank_block_event_chain", lambda s, d: s.createDataFrame([(int(rank.rank_block(pgraph(s, d, "event_chain", "range"), 3).metrics[1]["msg_raw"]),)], "messages long"), blocks_sql("event_chain", "range") + " select count(*) as messages from (select distinct src_pid, dst from c where src_pid <> dst_pid) q")

# --- aggregation of graphs ------------------------------------------------------------------

_NATION = "select c_custkey * 8 as vid, c_nationkey * 8 + 4 as target from customer union all select s_suppkey * 8 + 3, s_nationkey * 8 + 4 from supplier"


def _by_nation(s: SparkSession, d: str) -> DataFrame:
    c, u = table(s, d, "customer"), table(s, d, "supplier")
    return c.select((F.col("c_custkey") * 8).alias("vid"), (F.col("c_nationkey").cast("long") * 8 + 4).alias("target")).union(u.select(F.col("s_suppkey") * 8 + 3, F.col("s_nationkey").cast("long") * 8 + 4))


add("contract_trade_flow_by_nation", lambda s, d: co.contract(build_graph(s, d, "trade_flow").edges, _by_nation(s, d)), f"with e as ({EDGE_SQL['trade_flow']}), m as ({_NATION}) select coalesce(p.target, src) as src, coalesce(q.target, dst) as dst, cast(count(*) as double) as w from e left join m p on p.vid = src left join m q on q.vid = dst where coalesce(p.target, src) <> coalesce(q.target, dst) group by 1, 2")
add("leaf_merges_hierarchy", lambda s, d: co.leaf_merges(build_graph(s, d, "hierarchy").edges), f"with {both_ways('hierarchy')}, g as (select a, count(*) as n from u group by 1) select u.a as vid, u.b as target from u join g x on x.a = u.a join g y on y.a = u.b where x.n = 1 and (y.n > 1 or u.a > u.b)")
add("summarize_hierarchy_sizes", lambda s, d: co.summarize(build_graph(s, d, "hierarchy"), _by_nation(s, d))[0], f"with m as ({_NATION}) select target as vid, count(*) as weight from m group by 1")
add("sparsify_top2_part_supp", lambda s, d: co.sparsify(build_graph(s, d, "part_supp").edges, top=2), "with e as (select l_partkey * 8 + 2 as a, l_suppkey * 8 + 3 as b, cast(count(*) as double) as w from lineitem group by 1, 2), u as (select a as src, b as dst, w from e union all select b, a, w from e) select src, dst, w from u qualify row_number() over (partition by src order by w desc, dst) <= 2")
add("add_remove_edges_conv_chain", lambda s, d: co.remove_edges(co.add_edges(build_graph(s, d, "conv_chain").edges, build_graph(s, d, "conv_chain").edges), build_graph(s, d, "conv_chain").edges.where("src > dst")), f"with {both_ways('conv_chain')} select a as src, b as dst, 2.0::double as w from u where a < b")


def coarsening_facts(pg: PGraph, run: RunResult) -> list[tuple[str, int]]:
    """What any right coarsening satisfies, as (name, value)."""
    log, coarse = run.info["merge_log"], run.df
    reused = sum(co.check_matching(log.where(F.col("round") == r["round"]).select("vid", F.col("merged_to").alias("host"))).count() for r in log.where("round > 0").select("round").distinct().collect())
    roots = gp.project(log, coarse.select("vid", F.col("vid").alias("pid"))).select("vid", F.col("pid").alias("target"))
    fine = co.contract(pg.edges.select("src", "dst", "w"), roots)
    kept = run.info["edges"].select("src", "dst", "w")
    sizes = roots.groupBy(F.col("target").alias("vid")).agg(F.count("*").alias("weight"))
    return [
        ("weight", coarse.agg(F.sum("weight")).first()[0]), ("vertices", coarse.count() + log.count()), ("matched twice in a round", reused),
        ("edges other than those of the merged graph", fine.exceptAll(kept).count() + kept.exceptAll(fine).count()),
        ("weights other than the members' number", sizes.exceptAll(coarse.select("vid", "weight")).count()),
        ("merged over an edge that is not there", log.where("round <= 1").join(pg.edges.select("src", "dst"), (F.col("vid") == F.col("src")) & (F.col("merged_to") == F.col("dst")), "left_anti").count() if not log.where("round = 0").count() else 0),
        ("no smaller than before", int(coarse.count() >= pg.vertices.count())),
    ]


for _mode in ("block", "vertex"):
    for _name in ("order_tree", "part_supp"):
        add(
            f"coarsen_{_mode}_{_name}_facts", lambda s, d, m=_mode, n=_name: s.createDataFrame(coarsening_facts(pg := pgraph(s, d, n), co.coarsen(pg, m, 2, leaf_rule=n != "part_supp")), "fact string, value long"),
            f"""with {both_ways(_name)}, v as (select count(distinct a) as n from u) select 'weight' as fact, n as value from v union all select 'vertices', n from v
            union all select unnest(['matched twice in a round', 'edges other than those of the merged graph', 'weights other than the members'' number', 'merged over an edge that is not there', 'no smaller than before']), 0""",
        )
add("coarsen_one_block_sends_nothing", lambda s, d: s.createDataFrame([(m["superstep"] < 2, int(m["msg_network"])) for m in co.coarsen(pgraph(s, d, "conv_chain", "one"), "block", 1).metrics], "leaf_rule boolean, messages long").groupBy("leaf_rule").agg(F.sum("messages").alias("messages")), "select * from (values (true, 0::bigint), (false, 0::bigint)) t(leaf_rule, messages)")
add("coarsen_leaves_order_tree", lambda s, d: co.coarsen(pgraph(s, d, "order_tree"), "block", 0).df.select("vid", "weight"),
    f"with {both_ways('order_tree')}, g as (select a, count(*) as n from u group by 1), m as (select u.a as vid, u.b as target from u join g x on x.a = u.a join g y on y.a = u.b where x.n = 1 and (y.n > 1 or u.a > u.b)) select coalesce(m.target, g.a) as vid, count(*) as weight from g left join m on m.vid = g.a group by 1")


@query("graph_partition_event_chain", f"select count(*) as vertices, {K} as blocks, true as cuts_less_than_a_tenth_of_hash, true as balanced from events")
def graph_partition_measures(s: SparkSession, d: str) -> DataFrame:
    """The coarsening-based partitioner against the hash partitioner: cut and balance."""
    g = build_graph(s, d, "event_chain")
    good, plain = partition_graph(g, gp.graph_partition(g, K).df, K), partition_graph(g, partition.hash_partition(g.vertices, K), K)
    cut, base, load = (partition.ncut(good).first()[0], partition.ncut(plain).first()[0], partition.imbalance(good).first()[0])
    return good.vertices.agg(F.count("*").alias("vertices"), F.countDistinct("pid").cast("int").alias("blocks")).select("*", F.lit(cut < base / 10).alias("cuts_less_than_a_tenth_of_hash"), F.lit(load < 1.5).alias("balanced"))


@query(
    "metrics_modes_conv_chain",
    """with c as (select conv_id, count(*) as n from conversations group by 1), t as (select max(n) as longest, sum(case when n > 1 then 1 + n + (n - 2) * (n + 1) else 0 end) as messages from c)
    select 'vertex' as mode, 'hash' as partitioning, cast(longest + 1 as int) as supersteps, cast(messages as bigint) as messages from t
    union all select 'block', 'one', 1, 0 union all select 'hybrid', 'one', 2, 0""",
)
def metrics_modes(s: SparkSession, d: str) -> DataFrame:
    """Supersteps and messages of three modes; chains have closed forms (a chain's k-th vertex changes k times)."""
    rows = []
    for mode, how, run in (("vertex", "hash", cc.cc_vertex), ("block", "one", cc.cc_block), ("hybrid", "one", cc.cc_hybrid)):
        r = run(pgraph(s, d, "conv_chain", how))
        rows.append((mode, how, r.supersteps, int(r.total("msg_raw"))))
    return s.createDataFrame(rows, "mode string, partitioning string, supersteps int, messages long")


# --- web and vector graphs ------------------------------------------------------------------


def _web_sql(paths_only: bool) -> str:
    name = "href" if paths_only else "host || href"
    return f"""h as (select 'page:' || page_id as src, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) as href from pages),
    named as (select distinct src, {name} as dst from h), nm as (select name, row_number() over (order by name) as id from (select src as name from named union select dst from named) q where name is not null),
    e as (select x.id as src, y.id as dst from named join nm x on x.name = src join nm y on y.name = dst)"""


_BOTH = "u as (select src as a, dst as b from e where src <> dst union select dst, src from e where src <> dst)"
_CC = """r(v, l) using key (v) as (select distinct a, a from u union
      select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b) select v as vid, l as component from r"""
add("cc_block_web_paths_hash", lambda s, d: cc.cc_block(pgraph(s, d, "web_paths")).df, f"with recursive {_web_sql(True)}, {_BOTH}, {_CC}")
add("cc_hybrid_web_links_hash", lambda s, d: cc.cc_hybrid(pgraph(s, d, "web_links", directed=False)).df, f"with recursive {_web_sql(False)}, {_BOTH}, {_CC}")
add("rank_vertex_web_links_k10", lambda s, d: _rounded(rank.rank_vertex(pgraph(s, d, "web_links"), 10).df),
    f"""with recursive {_web_sql(False)}, vs as (select src as v from e union select dst from e), dg as (select src, count(*) as d from e group by src),
    r(k, v, x) as (select 0, v, cast(0.15 as double) from vs union all select max(r.k) + 1, e.dst, 0.85 * sum(r.x / dg.d) from r join e on e.src = r.v join dg on dg.src = r.v where r.k < 10 group by e.dst)
    select v as vid, round(sum(x), 6) as rank from r group by v""")  # fmt: skip
_KNN = """p as (select a.vec_id as src, b.vec_id as dst, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 12) as c from embeddings a join embeddings b on a.vec_id <> b.vec_id),
    e as (select src, dst from p qualify row_number() over (partition by src order by c desc, dst) <= 3)"""
add("knn_embeddings", lambda s, d: build_graph(s, d, "knn", True).edges.select("src", "dst"), f"with {_KNN} select src, dst from e")
add("cc_block_knn_hash", lambda s, d: cc.cc_block(pgraph(s, d, "knn")).df, f"with recursive {_KNN}, {_BOTH}, {_CC}")

# --- large ids ------------------------------------------------------------------------------

_FAR = 1 << 55  # ids that a 64-bit float cannot tell apart


def _far(s: SparkSession, d: str) -> PGraph:
    """part_supp with odd ids above 2^55: neighbouring ids differ by 1."""
    e = build_graph(s, d, "part_supp").edges.where("src < dst or src > dst").select((F.col("src") + _FAR + 1).alias("src"), (F.col("dst") + _FAR + 1).alias("dst"))
    g = graph(e)
    return partition_graph(g, partition.hash_partition(g.vertices, K), K)


_FAR_SQL = f"with recursive {both_ways('part_supp')}, r(v, l) using key (v) as (select distinct a, a from u union select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b) select v + {_FAR + 1} as vid, l + {_FAR + 1} as component from r"
for _mode, _run in (("vertex", cc.cc_vertex), ("block", cc.cc_block), ("hybrid", cc.cc_hybrid), ("async", cc.cc_async_block), ("pull", cc.cc_pull_sync), ("star", cc.cc_star)):
    add(f"cc_{_mode}_large_ids", lambda s, d, run=_run: run(_far(s, d)).df, _FAR_SQL)

# --- rank measures --------------------------------------------------------------------------


@query(
    "rank_l1_curve_vertex",
    f"""with recursive {both_ways('sparse_trade')}, vs as (select distinct a as v from u), dg as (select a, count(*) d from u group by a),
    r(k, v, x) as (select 0, v, cast(0.15 as double) from vs union all select max(r.k) + 1, u.b, 0.85 * sum(r.x / dg.d) from r join u on u.a = r.v join dg on dg.a = r.v where r.k < 160 group by u.b),
    n as (select count(*) as n from vs)
    select steps, round(sum(x) / any_value(n), 5) as mean_l1 from r, n, (values (5), (10), (20)) t(steps) where k > steps group by 1""",
)
def rank_l1_curve(s: SparkSession, d: str) -> DataFrame:
    """Mean L1 error of the per-vertex form after some supersteps, read off one run."""
    pg = pgraph(s, d, "sparse_trade")
    truth = rank.rank_truth(pg, 100).df
    curve = rank.convergence_curve(lambda k, **o: rank.rank_vertex(pg, k, **o), truth, (5, 10, 20))
    return s.createDataFrame([(r["steps"], round(r["mean_l1"], 5)) for r in curve], "steps int, mean_l1 double")


add("rank_classic_web_links_uniform_k10", lambda s, d: _rounded(rank.rank_classic(build_graph(s, d, "web_links"), 10, dangling="uniform").df),
    f"with {_web_sql(False)}, vs as (select src as v from e union select dst from e), n as (select count(*) as n from vs), dg as (select src, count(*) as d from e group by src), r0 as (select v, cast(0.15 as double) as x from vs)"
    + "".join(f""", l{i} as (select 0.85 * coalesce(sum(x), 0) / (select n from n) as m from r{i - 1} where v not in (select src from dg)), f{i} as (select e.dst as v, sum(x / d) as y from e join r{i - 1} r on r.v = e.src join dg on dg.src = e.src group by 1),
    r{i} as (select vs.v, 0.15 + (select m from l{i}) + 0.85 * coalesce(y, 0) as x from vs left join f{i} on f{i}.v = vs.v)""" for i in range(1, 11)) + " select v as vid, round(x, 6) as rank from r10")  # fmt: skip
add("rank_normalised_part_supp", lambda s, d: _rounded(rank.top_ranks(rank.rank_vertex(pgraph(s, d, "part_supp"), 20).df, 10, normalize=True), 8), f"select vid, round(rank / (select sum(rank) from ({rank_sql('part_supp', 20, digits=12)}) z), 8) as rank from ({rank_sql('part_supp', 20, digits=12)}) q order by rank desc, vid limit 10")

# --- messages folded, the interfaces for SQL ------------------------------------------------


@query(
    "messages_by_combiner_level", blocks_sql("order_part") + " select 'none' as level, count(*) as messages, cast(sum(src) as bigint) as total from c union all select 'sender', count(*), cast(sum(m) as bigint) from (select min(src) as m from c group by src_pid, dst) q union all select 'full', count(*), cast(sum(m) as bigint) from (select min(src) as m from c group by dst) q",
)
def combiner_levels(s: SparkSession, d: str) -> DataFrame:
    """The first messages of components, folded not at all, per sending block, and per receiver."""
    m = pgraph(s, d, "order_part").edges.select("src_pid", "dst", F.col("src").alias("msg"))
    rows = [combine_messages(m, "min", level).agg(F.count("*").alias("messages"), F.sum("msg").alias("total")).select(F.lit(level).alias("level"), "messages", "total") for level in ("none", "sender", "full")]
    return rows[0].union(rows[1]).union(rows[2])


def _in_sql(text: str) -> Query:
    def f(s: SparkSession, d: str) -> DataFrame:
        pg = pgraph(s, d, "conv_chain")
        udfs.register_graph(s, pg, "chain")
        pack_blocks(pg).createOrReplaceTempView("chain_blocks")
        return s.sql(text)

    return f


add("sql_graph_neighbours", _in_sql("select v.vid as origin, n.vid, n.hops from (select vid from chain_vertices where vid < 640) v, lateral chain_neighbors(v.vid, 2) n"),
    f"with {both_ways('conv_chain')}, f as (select a, b, 1 as hops from u union all select x.a, y.b, 2 from u x join u y on x.b = y.a where x.a <> y.b) select a as origin, b as vid, min(hops) as hops from f where a < 640 group by 1, 2")
add("sql_unpack_block", _in_sql("select t.src, t.dst, t.w from chain_blocks b, lateral unpack_block(b.owned, b.ghosts, b.indptr, b.targets, b.weights) t"), f"with {both_ways('conv_chain')} select a as src, b as dst, 1.0::double as w from u")
add("sql_label_union", _in_sql("select least_label as component, count(*) as n from (select explode(map_values(m)) as least_label from (select map_from_arrays(transform(sequence(0, size(x) div 2 - 1), i -> x[2 * i]), transform(sequence(0, size(x) div 2 - 1), i -> x[2 * i + 1])) as m from (select label_union_agg(src, dst) as x from chain_edges) q) r) t group by 1"),
    "select min(conv_id * 64 + turn) as component, count(*) as n from conversations group by conv_id having count(*) > 1")


@query("io_bucketed_edges", blocks_sql("conv_chain") + " select cast(src_pid as int) as src_pid, count(*) as edges, true as read_without_shuffle from c group by 1")
def bucketed_edges(s: SparkSession, d: str) -> DataFrame:
    """The topology as a bucketed table: grouping by owner block needs no exchange."""
    path = work_path(s, "bucketed")
    name = "bucketed_" + path.rsplit("-", 1)[-1]
    write_bucketed(pgraph(s, d, "conv_chain").edges, name, 4, path)
    counts = s.table(name).groupBy("src_pid").agg(F.count("*").alias("edges"))
    plan = counts._jdf.queryExecution().executedPlan().toString()
    return counts.withColumn("read_without_shuffle", F.lit("Exchange" not in plan))
