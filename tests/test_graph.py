"""Worked examples, exact baselines and measures of the graph engine."""

import random

import pytest
from pyspark.sql import functions as F

from blockgraph.functions.kernels import LabelUnion, bfs_components, greedy_matching, heavy_matching, kway, local_components, multilevel_kway
from blockgraph.model import graph, partition_graph
from blockgraph.operators import coarsen as co
from blockgraph.operators import components as cc
from blockgraph.operators import gp, partition, paths, rank
from blockgraph.plans.block import ModeNotSupported, pack_blocks
from blockgraph.plans.hybrid import run_hybrid, vertex_as_block
from blockgraph.plans.block import run_block
from blockgraph.plans.loop import Checkpointer, InjectedFailure
from blockgraph.storage import work_path


def make(spark, edges, blocks=None, k=2, directed=False, vertices=None):
    rows = spark.createDataFrame(edges, "src long, dst long")
    v = spark.createDataFrame([(x,) for x in vertices], "vid long") if vertices else None
    g = graph(rows, v, directed)
    a = partition.custom_partition(g.vertices, spark.createDataFrame(list(blocks.items()), "vid long, pid int")) if blocks else partition.hash_partition(g.vertices, k)
    return partition_graph(g, a, k)


PATH = [(i, i + 1) for i in range(1, 6)]


def answer(run):
    return {r[0]: r[1] for r in run.df.collect()}


def test_path_of_six(spark):
    pg = make(spark, PATH, {i: 0 if i < 4 else 1 for i in range(1, 7)})
    v, b, h = cc.cc_vertex(pg), cc.cc_block(pg), cc.cc_hybrid(pg)
    assert answer(v) == answer(b) == answer(h) == dict.fromkeys(range(1, 7), 1)
    assert (v.supersteps, v.total("msg_raw"), v.total("msg_combined")) == (7, 35, 30)
    assert (b.supersteps, b.total("msg_raw")) == (3, 3)
    assert b.supersteps <= h.supersteps <= v.supersteps
    assert partition.ncut(pg).first()[0] == pytest.approx(0.2)
    assert partition.imbalance(pg).first()[0] == pytest.approx(1.0)


def test_components_agree_on_random_graphs(spark):
    rng = random.Random(4)
    edges = [(rng.randrange(40), rng.randrange(40)) for _ in range(30)] + [(1 << 40, -7), (3, 3), (3, 3)]
    pg = make(spark, edges, k=5, vertices=[*range(45)])
    label = {v: v for v in [*range(45), 1 << 40, -7]}
    for _ in range(60):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    for run in (cc.cc_vertex, cc.cc_block, cc.cc_hybrid, cc.cc_async_block, cc.cc_pull_sync, cc.cc_star):
        assert answer(run(pg)) == label, run.__name__
    assert answer(cc.cc_block(pg, local="bfs")) == label


def test_empty_graph_and_one_block(spark):
    empty = make(spark, [(1, 1)], k=3)
    assert answer(cc.cc_block(empty)) == {}
    one = make(spark, PATH, dict.fromkeys(range(1, 7), 0), k=1)
    r = cc.cc_block(one)
    assert r.total("msg_raw") == 0 and r.supersteps == 1


def test_rank_forms_agree(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(30), rng.randrange(30)) for _ in range(90)]
    pg = make(spark, edges, k=4, directed=True)
    g = graph(spark.createDataFrame(edges, "src long, dst long"), directed=True)
    classic, term = answer(rank.rank_classic(g, 8)), answer(rank.rank_vertex(pg, 8))
    assert all(abs(classic[v] - term[v]) < 1e-9 for v in classic)
    out = {}
    for a, b in set(edges):
        out.setdefault(a, []).append(b)
    limit = dict.fromkeys(classic, 0.15)
    for _ in range(200):
        flow = dict.fromkeys(limit, 0.0)
        for a, to in out.items():
            for b in to:
                flow[b] += limit[a] / len(to)
        limit = {v: 0.15 + 0.85 * x for v, x in flow.items()}
    for run in (rank.rank_block(pg, 15, inner_sweeps=4), rank.rank_block(pg, 25, order="degree"), rank.rank_hybrid(pg, 25)):
        assert all(abs(limit[v] - x) < 0.05 * limit[v] for v, x in answer(run).items())
    b, h = rank.rank_block(pg, 4), rank.rank_hybrid(pg, 4)
    assert [m["msg_raw"] for m in b.metrics] == [m["msg_raw"] for m in h.metrics]
    bound = rank.error_bound(b)
    assert bound == sorted(bound, reverse=True)
    with pytest.raises(ModeNotSupported):
        run_hybrid(pg, rank.classic_rank_program())


def rank_limit(edges, directed=True):
    out = {}
    for a, b in {*edges, *(() if directed else ((b, a) for a, b in edges))}:
        if directed or a != b:
            out.setdefault(a, []).append(b)
    limit = dict.fromkeys({x for e in edges for x in e}, 0.15)
    for _ in range(400):
        flow = dict.fromkeys(limit, 0.0)
        for a, to in out.items():
            for b in to:
                flow[b] += limit[a] / len(to)
        limit = {v: 0.15 + 0.85 * x for v, x in flow.items()}
    return limit


def test_long_rank_runs_reach_the_limit(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(30), rng.randrange(30)) for _ in range(90)]
    pg = make(spark, edges, k=4, directed=True)
    limit = rank_limit(edges)
    for run in (rank.rank_block(pg, 90), rank.rank_block(pg, 90, order="degree"), rank.rank_hybrid(pg, 90)):
        assert all(abs(limit[v] - x) < 1e-4 for v, x in answer(run).items())


def test_rank_l1_modes_returns_errors_of_long_runs(spark, monkeypatch):
    from blockgraph import graph_queries
    from blockgraph.model import RunResult

    steps = []

    def stub(value):
        def run(pg, max_iter, **_):
            steps.append(max_iter)
            return RunResult(spark.createDataFrame([(1, value), (2, 1.0)], "vid long, rank double"), [])

        return run

    monkeypatch.setattr(graph_queries, "pgraph", lambda *_: None)
    for name, value in (("rank_vertex", 1.5), ("rank_hybrid", 1.25), ("rank_block", 1.0)):
        monkeypatch.setattr(rank, name, stub(value))
    rows = [tuple(r) for r in graph_queries.rank_l1_modes(spark, "").collect()]
    assert rows == [("vertex", 0.25, 0.5), ("hybrid", 0.125, 0.25), ("block", 0.0, 0.0)]
    assert steps == [200, 100, 100, 100] and "rank_l1_modes" not in graph_queries.SQL


def test_hybrid_rank_converges_across_range_blocks(spark):
    edges = [(i, i + 1) for i in range(40)] + [(3, 30), (11, 25)]
    g = graph(spark.createDataFrame(edges, "src long, dst long"))
    pg = partition_graph(g, partition.range_partition(g.vertices, 4, 11), 4)
    run = rank.rank_hybrid(pg, 120)
    limit, got = rank_limit(edges, directed=False), answer(run)
    assert run.total("msg_raw") > 0 and got.keys() == limit.keys()
    assert all(abs(limit[v] - x) < 5e-6 for v, x in got.items())


def test_rank_hybrid_event_chain_range_gives_all_ranks():
    from blockgraph.graph_queries import QUERIES, SQL, rank_sql

    assert "rank_hybrid_event_chain_range" in QUERIES and SQL["rank_hybrid_event_chain_range"] == rank_sql("event_chain", 160, False, 5)


def test_uniform_dangling_keeps_mass(spark):
    g = graph(spark.createDataFrame([(1, 2), (2, 3)], "src long, dst long"), directed=True)
    total = sum(answer(rank.rank_classic(g, 12, dangling="uniform")).values())
    assert total == pytest.approx(3 * (1 - 0.85**13), abs=1e-6)


def test_block_imitates_vertex(spark):
    pg = make(spark, PATH, {i: i % 3 for i in range(1, 7)}, k=3)
    run = run_block(pg, vertex_as_block(cc.SCALAR_LABELS))
    assert {v: int(x) for v, x in answer(run).items()} == dict.fromkeys(range(1, 7), 1)
    assert run.supersteps == cc.cc_vertex(pg).supersteps


def test_distances(spark):
    pg = make(spark, [*PATH, (1, 5), (8, 9)], k=3)
    want = {1: 0.0, 2: 1.0, 3: 2.0, 4: 2.0, 5: 1.0, 6: 2.0}
    for run in (paths.sssp_vertex, paths.sssp_block, paths.sssp_hybrid):
        assert answer(run(pg, [1])) == want
    assert answer(paths.reach(pg, spark.createDataFrame([(1,)], "vid long"))) == {k: int(v) for k, v in want.items()}


FAR = (1 << 53) + 1  # ids that a 64-bit float cannot hold


def test_components_of_ids_beyond_floats(spark):
    pg = make(spark, [(FAR, FAR + 2), (FAR + 2, FAR + 5), (FAR + 4, FAR + 7)], k=3)
    want = {FAR: FAR, FAR + 2: FAR, FAR + 5: FAR, FAR + 4: FAR + 4, FAR + 7: FAR + 4}
    for run in (cc.cc_vertex, cc.cc_block, cc.cc_hybrid, cc.cc_async_block, cc.cc_pull_sync, cc.cc_star):
        assert answer(run(pg)) == want, run.__name__
    assert answer(run_block(pg, vertex_as_block(cc.SCALAR_LABELS))) == want


def test_resting_blocks_reach_no_task(spark):
    # a chain over the blocks 0..5, and block 6 apart
    pg = make(spark, [(i, i + 1) for i in range(11)] + [(20, 21)], {**{i: i // 2 for i in range(12)}, 20: 6, 21: 6}, k=7)
    r = cc.cc_hybrid(pg)
    computed = [m["computed"] for m in r.metrics]
    assert computed[:2] == [7, 7] and computed[2] == 6 and computed == sorted(computed, reverse=True) and computed[-1] <= 2
    assert answer(r) == {**dict.fromkeys(range(12), 0), 20: 20, 21: 20}
    r.close()


JOBS = {
    "vertex components": lambda pg, **o: cc.cc_vertex(pg, **o), "block components": lambda pg, **o: cc.cc_block(pg, **o), "hybrid components": lambda pg, **o: cc.cc_hybrid(pg, **o),
    "vertex rank": lambda pg, **o: rank.rank_vertex(pg, 8, **o), "block rank": lambda pg, **o: rank.rank_block(pg, 8, **o), "hybrid rank": lambda pg, **o: rank.rank_hybrid(pg, 8, **o),
}


@pytest.mark.parametrize("name", JOBS)
def test_recovery_gives_the_same_result(spark, name):
    pg = make(spark, [(i, i + 1) for i in range(12)], {i: (i * 5) % 3 for i in range(13)}, k=3)
    job = JOBS[name]
    plain = job(pg)
    ckpt = Checkpointer(work_path(spark, "ckpt"), every=2)
    with pytest.raises(InjectedFailure):
        job(pg, ckpt=ckpt, fail_at=3)
    again = job(pg, ckpt=Checkpointer(ckpt.folder, every=2), resume=True)
    assert answer(again) == answer(plain) and ckpt.written == [2] and ckpt.bytes > 0 and ckpt.worker_seconds > 0
    assert again.supersteps == plain.supersteps


@pytest.mark.parametrize("mode", ["block", "vertex"])
def test_coarsening_resumes_from_a_checkpoint(spark, mode):
    rng = random.Random(3)
    pg = make(spark, [(rng.randrange(30), rng.randrange(30)) for _ in range(50)], k=3)
    plain = co.coarsen(pg, mode, 2, phases=2)
    ckpt = Checkpointer(work_path(spark, "ckpt"), every=3)
    with pytest.raises(InjectedFailure):
        co.coarsen(pg, mode, 2, phases=2, ckpt=ckpt, fail_at=5)
    again = co.coarsen(pg, mode, 2, phases=2, ckpt=Checkpointer(ckpt.folder, every=3), resume=True)
    assert sorted(again.df.collect()) == sorted(plain.df.collect()) and again.supersteps == plain.supersteps
    assert sorted(again.info["merge_log"].collect()) == sorted(plain.info["merge_log"].collect())
    assert co.coarsen(pg, mode, None, max_supersteps=7).supersteps == 7


def test_only_ghosts_are_sent(spark):
    import numpy as np

    from blockgraph.plans.block import BlockView

    v = BlockView(0, np.array([1, 5]), np.array([7]), np.array([1], np.int32), np.array([0, 2, 3]), np.array([1, 2, 0]), np.ones(3))
    v.send(np.array([2]), np.array([1.0]))
    with pytest.raises(ValueError, match="ghost"):
        v.send(np.array([1]), np.array([1.0]))
    assert v.is_owned(5) and v.is_ghost(7) and not v.contains(6) and v.vertex(1)["neighbours"].tolist() == [5, 7] and v.vertex(7)["degree"] == 0
    assert v.owned_indexes().tolist() == [0, 1] and v.ghost_indexes().tolist() == [2] and v.all_indexes().tolist() == [0, 1, 2] and v.active_indexes().tolist() == [0, 1]
    v.superstep, v.inbox_index = 1, np.array([1])
    assert v.active_indexes().tolist() == [1]


def test_combiner_is_an_option(spark):
    pg = make(spark, [(1, 9), (2, 9), (3, 9)], {1: 0, 2: 0, 3: 0, 9: 1})
    with_it, without = cc.cc_vertex(pg), cc.cc_vertex(pg, combiner=False)
    assert answer(with_it) == answer(without)
    assert with_it.total("msg_raw") == without.total("msg_raw") == without.total("msg_combined") > with_it.total("msg_combined")


def test_hubs_are_split(spark):
    star = [(0, i) for i in range(1, 40)] + [(50, 51), (39, 50)]
    pg = make(spark, star, k=3)
    plain, split = cc.cc_vertex(pg), cc.cc_vertex(pg, hub_edges=5)
    assert answer(plain) == answer(split) == dict.fromkeys([*range(40), 50, 51], 0)
    assert [m["msg_raw"] for m in plain.metrics] == [m["msg_raw"] for m in split.metrics]


def test_vertex_program_facets(spark):
    from blockgraph.plans.vertex import VertexProgram, run_vertex

    pg = make(spark, [(1, 2), (2, 3), (3, 4)], k=2)
    # collect: every vertex gets the list of its neighbours' ids
    heard = VertexProgram(init=F.array(F.col("vid")), send=F.array(F.element_at("value", 1)), update=lambda v, box: F.coalesce(F.sort_array(F.flatten(box)), v), combine="collect", steps=1)
    assert answer(run_vertex(pg, heard)) == {1: [2], 2: [1, 3], 3: [2, 4], 4: [3]}
    # direct: everyone writes to vertex 1, whatever its edges; the superstep number is a column
    counted = VertexProgram(init=F.lit(0).cast("long"), send=F.lit(None).cast("long"), update=lambda v, box: v + F.coalesce(box, F.lit(0)) * (F.col("superstep") + 1), combine="sum", steps=2, active=lambda v, box: F.lit(True),
                            direct=F.array(F.struct(F.lit(1).cast("long").alias("dst"), F.lit(1).cast("long").alias("msg"))))
    assert answer(run_vertex(pg, counted)) == {1: 4 + 8, 2: 0, 3: 0, 4: 0}
    # mutate: without the edge 2-3 the labels stay apart
    cut = VertexProgram(init=F.col("vid"), send=F.when(F.col("superstep") > 0, F.col("value")), update=lambda v, box: F.least(v, box), steps=4, active=lambda v, box: F.lit(True),
                        mutate=lambda n, state, edges: edges.where("not (least(src, dst) = 2 and greatest(src, dst) = 3)") if n == 0 else None)
    assert answer(run_vertex(pg, cut)) == {1: 1, 2: 1, 3: 3, 4: 3}


def test_rank_options_truth_and_bound(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(20), rng.randrange(20)) for _ in range(60)]
    edges = [e for e in edges if e[0] != e[1]]
    pg = make(spark, edges, k=3)
    limit = rank_limit(edges, directed=False)
    truth = rank.rank_truth(pg, 120)
    assert all(abs(limit[v] - x) < 1e-6 for v, x in answer(truth).items())
    short = rank.rank_block(pg, 6, order="random")
    error = rank.l1_error(short.df, truth.df).first()["total_l1"]
    assert error == pytest.approx(rank.error_bound(short)[-1], rel=1e-3)  # no vertex without out-edges: the bound is the error
    stopped = rank.rank_block(pg, 100, tol=0.5)
    assert stopped.supersteps < 60 and stopped.metrics[-1]["residual_l1"] < 0.5
    total = rank.top_ranks(truth.df, 20, normalize=True).agg(F.sum("rank")).first()[0]
    assert total == pytest.approx(1.0)
    for run in (rank.rank_vertex, rank.rank_block, rank.rank_hybrid):
        curve = rank.convergence_curve(lambda k, run=run, **o: run(pg, k, **o), truth.df, (2, 5, 9))
        assert [c["steps"] for c in curve] == [2, 5, 9] and curve[0]["mean_l1"] > curve[1]["mean_l1"] > curve[2]["mean_l1"]
        assert curve[0]["seconds"] < curve[2]["seconds"] and all(c["total_l1"] <= c["bound"] * 1.001 for c in curve)


def test_every_vertex_needs_a_block(spark):
    g = graph(spark.createDataFrame(PATH, "src long, dst long"))
    few = spark.createDataFrame([(1, 0), (2, 1)], "vid long, pid int")
    with pytest.raises(ValueError, match="4 vertices have no block"):
        partition_graph(g, partition.custom_partition(g.vertices, few), 2)
    assert partition_graph(g, partition.custom_partition(g.vertices, few, default=1), 2).vertices.where("pid = 1").count() == 5
    low = spark.createDataFrame([(-5,), (0,), (99,)], "vid long")
    assert sorted(r["pid"] for r in partition.range_partition(low, 3, 10).collect()) == [0, 0, 2]
    even = partition.range_partition(spark.range(0, 800).select((F.col("id") ** 2).cast("long").alias("vid")), 4).groupBy("pid").count().collect()
    assert len(even) == 4 and all(190 <= r["count"] <= 210 for r in even)


def test_original_matching_and_the_greedy_oracle(spark):
    rng = random.Random(8)
    edges = sorted({tuple(sorted(rng.sample(range(40), 2))) for _ in range(90)})
    pg = make(spark, edges, k=3)
    greedy = greedy_matching([(u, v, 1.0) for u, v in edges])
    assert not [e for e in edges if not {*e} & {x for p in greedy for x in p}]  # the oracle is maximal
    for mode in ("block", "vertex"):
        run = co.coarsen(pg, mode, 1, leaf_rule=False, hub_damping=False, stop_matched=0.5, phases=12)
        pairs = run.info["merge_log"].collect()
        asked = [m for m in run.metrics if "pairs" in m]
        assert sum(m["pairs"] for m in asked) * 2 >= 0.5 * 40 and sum(m["pairs"] for m in asked[:-1]) * 2 < 0.5 * 40
        assert all(tuple(sorted((p["vid"], p["merged_to"]))) in edges for p in pairs)
        assert len(greedy) >= len(pairs) >= len(greedy) / 2 * 0.5
        free = {r["vid"] for r in run.info["match"].where("status = 'FREE'").collect()}
        assert co.free_edges(run.info["match"], pg.edges).count() == sum(1 for u, v in edges if u in free and v in free) * 2


def test_local_coarsening_sends_nothing(spark):
    pg = make(spark, [(i, i + 1) for i in range(20)], dict.fromkeys(range(21), 0), k=1)
    block, vertex = co.coarsen(pg, "block", 1), co.coarsen(pg, "vertex", 1)
    assert block.total("msg_network") == 0 < vertex.total("msg_network")


def test_schedule_gives_the_scan(spark):
    import numpy as np

    from blockgraph.functions.kernels import schedule

    rng = np.random.default_rng(3)
    for n in (1, 7, 40):
        m = rng.integers(0, n, (3 * n, 2))
        order = np.lexsort((m[:, 1], m[:, 0]))
        indptr = np.concatenate([[0], np.cumsum(np.bincount(m[:, 0], minlength=n))])
        position = rng.permutation(n)
        scan, ends = schedule(indptr, m[order, 1], n, position)
        wave = np.empty(n, int)
        wave[scan] = np.searchsorted(ends, np.arange(n), side="right")
        assert sorted(scan.tolist()) == list(range(n))
        assert all(wave[a] < wave[b] for a, b in m if a != b and position[a] < position[b])


def test_star_settles_on_a_long_path(spark):
    from blockgraph.operators.star import star_components

    edges = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 200)], "src long, dst long")
    got = {r[0]: r[1] for r in star_components(edges).collect()}
    assert got == {**dict.fromkeys(range(301), 0), **dict.fromkeys(range(1000, 1200), 1000)}


def test_nearest_vectors_recall(spark):
    import numpy as np

    from blockgraph.sources.graphs import nearest

    rng = np.random.default_rng(2)
    x = rng.normal(size=(12, 16))[rng.integers(0, 12, 600)] + 0.4 * rng.normal(size=(600, 16))
    v = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)] + [(9999, None)], "vec_id long, embedding array<double>")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    score = u @ u.T
    np.fill_diagonal(score, -9)
    want = {(i, int(j)) for i in range(600) for j in np.argsort(-score[i])[:3]}
    exact = {tuple(r) for r in nearest(v).collect()}
    assert exact == want
    some = {tuple(r) for r in nearest(v, cell_rows=50, probes=4).collect()}
    assert len(some & want) >= 0.9 * len(want)


def test_graph_close_removes_its_files(spark):
    pg = make(spark, PATH)
    assert pg.vertices.count() == 6 and len(pg.paths) == 3
    pg.close()
    with pytest.raises(Exception):
        spark.read.parquet(*pg.vertices.inputFiles()).count()


def test_leaf_rule_star_and_pair(spark):
    star = make(spark, [(0, i) for i in range(1, 21)], k=3)
    assert co.coarsen(star, "block", 0).df.select("vid", "weight").collect() == [(0, 21)]
    pair = make(spark, [(5, 9)], k=2)
    assert co.coarsen(pair, "vertex", 0).df.select("vid", "weight").collect() == [(5, 2)]


@pytest.mark.parametrize("mode", ["block", "vertex"])
def test_coarsening_conserves_weight(spark, mode):
    rng = random.Random(9)
    edges = list({(rng.randrange(60), rng.randrange(60)) for _ in range(160)})
    pg = make(spark, edges, k=4)
    run = co.coarsen(pg, mode, 2, leaf_rule=False)
    n = pg.vertices.count()
    assert run.df.agg(F.sum("weight")).first()[0] == n
    active = [m["active"] for m in run.metrics]
    assert active == sorted(active, reverse=True) and run.info["vertices"] < n
    for r in (1, 2):
        log = run.info["merge_log"].where(F.col("round") == r).select("vid", F.col("merged_to").alias("host"))
        assert co.check_matching(log).count() == 0
    kept = run.info["edges"].agg(F.sum("w")).first()[0] or 0
    assert kept <= pg.edges.count()
    with pytest.raises(ModeNotSupported):
        co.coarsen(pg, "hybrid")


def test_partitioner_beats_hash_on_a_chain(spark):
    g = graph(spark.createDataFrame([(i, i + 1) for i in range(400) if i % 40 != 39], "src long, dst long"))
    hp = partition_graph(g, partition.hash_partition(g.vertices, 4), 4)
    a = gp.graph_partition(g, 4, rounds=3).df
    assert a.count() == g.vertices.count() == a.select("vid").distinct().count()
    good = partition_graph(g, a, 4)
    swapped = partition_graph(g, partition.perturb(a, 0.2), 4)
    assert partition.ncut(good).first()[0] < partition.ncut(swapped).first()[0] < partition.ncut(hp).first()[0]
    assert cc.cc_block(good).total("msg_raw") < cc.cc_block(hp).total("msg_raw")


def test_partitioner_leaves_no_table_to_the_driver(spark, monkeypatch):
    """Broadcasts are built in the driver, which the ids of a few million vertices did not fit."""
    from blockgraph import model

    plans = []

    def noted(write):
        def run(df, *rest, **options):
            plans.append(df._jdf.queryExecution().executedPlan().toString())
            return write(df, *rest, **options)

        return run

    for module, name in ((co, "cut"), (gp, "materialize"), (model, "materialize")):
        monkeypatch.setattr(module, name, noted(getattr(module, name)))
    g = graph(spark.range(60).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")).where("dst % 6 > 0"), spark.range(60).withColumnRenamed("id", "vid"))
    found = gp.graph_partition(g, 2, rounds=1, target_coarse=4).df
    assert found.count() == found.select("vid").distinct().count() == 60
    assert len(plans) > 10 and not [x for x in plans if "Broadcast" in x]


def test_partitioner_leaves_a_small_coarse_graph_to_one_task(spark, monkeypatch):
    """Every superstep costs the driver the same, however small the graph has become."""
    n = 3000
    g = graph(spark.createDataFrame([(i, i + 1) for i in range(n) if i % 100 != 99], "src long, dst long"), spark.range(n + 1).withColumnRenamed("id", "vid"))
    run = gp.graph_partition(g, 4, target_coarse=60)
    assert run.supersteps <= 2 + 9 and run.df.count() == run.df.select("vid").distinct().count() == n + 1
    good, plain = partition_graph(g, run.df, 4), partition_graph(g, partition.hash_partition(g.vertices, 4), 4)
    assert partition.ncut(good).first()[0] < partition.ncut(plain).first()[0] / 10 and partition.imbalance(good).first()[0] < 1.5
    monkeypatch.setattr(gp, "MOST_COARSE_EDGES", 2500)
    more = gp.graph_partition(g, 4, target_coarse=60)
    assert more.supersteps > run.supersteps and more.info["edges"].count() <= 2500 < run.info["edges"].count()


def test_multilevel_partition_of_a_path():
    import numpy as np

    n, at = 5000, np.random.default_rng(1).permutation(5000)
    src, dst = np.concatenate([at[:-1], at[1:]]), np.concatenate([at[1:], at[:-1]])
    part = multilevel_kway(np.ones(n), src, dst, np.ones(2 * n - 2), 4, 200)
    assert len(part) == n and np.bincount(part, minlength=4).max() <= 1.3 * n / 4 and (part[src] != part[dst]).sum() < n / 20
    mate = heavy_matching(n, at[:-1], at[1:], np.ones(n - 1), np.random.default_rng(2))
    held = np.flatnonzero(mate >= 0)
    assert (mate[mate[held]] == held).all() and not ((mate[at[:-1]] < 0) & (mate[at[1:]] < 0)).any()
    assert heavy_matching(4, np.array([0, 1, 2]), np.array([1, 2, 3]), np.array([1.0, 5.0, 1.0]), np.random.default_rng(0)).tolist() == [-1, 2, 1, -1]


def test_projection_follows_merges(spark):
    log = spark.createDataFrame([(1, 2, 1), (2, 3, 2)], "vid long, merged_to long, round int")
    assert dict(gp.project(log, spark.createDataFrame([(3, 7)], "vid long, pid int")).collect()) == {1: 7, 2: 7, 3: 7}


def test_kernels():
    import numpy as np

    src, dst = np.array([0, 1, 3]), np.array([1, 2, 4])
    assert local_components(6, src, dst).tolist() == [0, 0, 0, 3, 3, 5]
    assert bfs_components(np.array([0, 1, 3, 4, 5, 6]), np.array([1, 0, 2, 1, 4, 3]), 5).tolist() == [0, 0, 0, 3, 3]
    u = LabelUnion()
    u.add(5, 3), u.add(9, 5)
    assert u.consolidate() == {5: 3, 3: 3, 9: 3} and u.of(4) == 4
    assert greedy_matching([(1, 2, 1.0), (2, 3, 5.0), (3, 4, 1.0)]) == [(2, 3)]
    part = kway(np.ones(6), np.array([0, 1, 3, 4, 5, 7, 8]), np.array([1, 0, 2, 1, 4, 3, 5, 4]), np.ones(8), 2)
    assert len(set(part[:3])) == len(set(part[3:])) == 1 and sorted(np.bincount(part)) == [3, 3]


def test_blocks_and_topology_stay_put(spark):
    pg = make(spark, PATH, {i: 0 if i < 4 else 1 for i in range(1, 7)})
    row = {r["pid"]: r for r in pack_blocks(pg).collect()}
    assert row[0]["owned"] == [1, 2, 3] and row[0]["ghosts"] == [4] and row[0]["ghost_owner"] == [1]
    from blockgraph.plans.loop import layout

    edges = layout(pg.edges.select("src", "dst"), "src")
    edges.count()
    plan = spark.range(10).withColumnRenamed("id", "src").repartition(4, "src").join(edges, "src")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") <= 2


def test_every_query_is_registered_with_sql():
    import __spark_entry__ as e

    q, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(q) and len(q) > 100


def test_degree_rules():
    assert partition.suggest_k(18_520_486, 59) == 177


def test_suggest_k_and_recursion_follow_their_tables(spark, tmp_path):
    from blockgraph import graph_queries, relational_queries

    for name, key, n in (("customer", "c_custkey", 40), ("events", "event_id", 125_001), ("orders", "o_orderkey", 59 * 125_000 + 1)):
        spark.range(n).withColumnRenamed("id", key).selectExpr("*", "timestamp_seconds(0) as o_orderdate").write.parquet(f"{tmp_path}/{name}.parquet")
    assert [tuple(r) for r in graph_queries.QUERIES["suggest_k"](spark, str(tmp_path)).collect()] == [("customer", 40, 59), ("events", 125_001, 59), ("orders", 59 * 125_000 + 1, 118)]
    assert [tuple(r) for r in relational_queries.QUERIES["op_recursion"](spark, str(tmp_path)).collect()] == [(1, 59 * 125_000 + 1)]


def test_one_task_runs_like_the_superstep_loop(spark):
    rng = random.Random(4)
    pg = make(spark, [(rng.randrange(40), rng.randrange(40)) for _ in range(70)], k=4)
    names = ("active", "computed", "msg_raw", "msg_network")
    for run in (lambda **o: rank.rank_block(pg, 9, **o), lambda **o: rank.rank_hybrid(pg, 9, **o), lambda **o: cc.cc_hybrid(pg, **o)):
        loop, one = run(), run(one_task_edges=1000)
        assert one.df.inputFiles()[0].split("/")[-2].startswith("state-one-task") and answer(one) == pytest.approx(answer(loop), abs=1e-12)
        assert [[m[c] for c in names] for m in one.metrics] == [[m[c] for c in names] for m in loop.metrics]
        assert [m["residual_l1"] for m in one.metrics] == pytest.approx([m["residual_l1"] for m in loop.metrics])


def test_knn_graph_is_exact_past_the_probed_cells(spark, tmp_path, monkeypatch):
    import numpy as np

    from blockgraph.sources import graphs

    x = np.random.default_rng(5).normal(size=(700, 24))
    x[50:90] = x[50]  # equal vectors: the least ids win
    spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    score = np.round(u @ u.T, 12)
    np.fill_diagonal(score, -9)
    want = {(i, int(j)) for i in range(700) for j in np.argsort(-score[i], kind="stable")[:3]}
    monkeypatch.setattr(graphs, "EXACT_ROWS", 50)
    assert {tuple(r) for r in graphs._BUILDERS["knn"](spark, str(tmp_path)).collect()} == want
    some = {tuple(r) for r in graphs.nearest(spark.read.parquet(f"{tmp_path}/embeddings.parquet"), cell_rows=50).collect()}
    assert some != want  # what the graph was built of


def test_blocks_grow_in_number_not_in_size(spark):
    from blockgraph import graph_queries as q

    d = "/root/testdata/sf0.001"
    for name, how in (("event_chain", "range"), ("order_tree", "hash")):
        plain, sized = q.pgraph(spark, d, name, how), q.sized_pgraph(spark, d, name, how, block_edges=100)
        assert sized.k > q.K and sized.vertices.count() == plain.vertices.count() and sized.edges.count() == plain.edges.count()
        assert sized.edges.groupBy("src_pid").count().agg(F.max("count")).first()[0] < 300
        assert q.sized_pgraph(spark, d, name, how).k == q.K


def test_rank_l1_modes_cuts_large_graphs_into_small_blocks(spark, monkeypatch):
    """Past the bound, ranges of ids hold about equal shares; none holds the rest of the graph."""
    from blockgraph import graph_queries
    from blockgraph.model import RunResult

    seen, small = [], "/root/testdata/sf0.001"

    def stub(pg, max_iter, **_):
        seen.append(pg)
        return RunResult(spark.createDataFrame([(1, 1.0)], "vid long, rank double"), [])

    for name in ("rank_vertex", "rank_hybrid", "rank_block"):
        monkeypatch.setattr(rank, name, stub)
    graph_queries.rank_l1_modes(spark, small)
    before = seen[0]
    monkeypatch.setattr(graph_queries, "BLOCK_EDGES", 1000)
    monkeypatch.setattr(graph_queries, "RANK_BLOCK_EDGES", 100)
    graph_queries.rank_l1_modes(spark, small)
    m = seen[-1].edges.count()
    heaviest = lambda pg: max(r["count"] for r in pg.edges.groupBy("src_pid").count().collect())
    assert before.k == 8 and before.edges.count() == m > 1000 and seen[-1].k == -(-m // 100)
    assert heaviest(seen[-1]) <= 300 < heaviest(before)


def test_parts_of_a_block_run_follow_from_the_edges(spark, monkeypatch):
    from blockgraph.plans import block

    rng = random.Random(4)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(200)]
    pg = make(spark, edges, k=6, directed=True)
    few = rank.rank_block(pg, 12)
    monkeypatch.setattr(block, "TASK_EDGES", 25)
    many = rank.rank_block(pg, 12)
    assert few.held[0].rdd.getNumPartitions() == 2 and many.held[0].rdd.getNumPartitions() == -(-pg.edges.count() // 25)
    assert answer(many) == pytest.approx(answer(few)) and [x["residual_l1"] for x in many.metrics] == pytest.approx([x["residual_l1"] for x in few.metrics])
