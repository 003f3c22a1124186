"""The engine where it once did less than the whole job."""

import random

import numpy as np
from pyspark.sql import functions as F

from spark_influence.functions import coins
from spark_influence.operators import cover, diffusion, graph_queries, kernels, relatives
from spark_influence.plans import baselines, loops, workloads
from spark_influence.sources import graphs


def test_lines_that_very_many_documents_share_make_arcs(spark, tmp_path):
    n, common, rare = 1100, "this line is in every document", "this line is in two documents"
    rows = [(i, f"{common}\n{rare}" if i in (3, 7) else common, f"s{i % 2}") for i in range(n)]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(str(tmp_path / "documents.parquet"))
    got = graphs.doc_lineage(spark, str(tmp_path)).selectExpr("count(*) as arcs", "count(distinct src, dst) as pairs", "sum(w) as w", "bool_and(src < dst) as forward").first()
    assert tuple(got) == (n * (n - 1) // 2, n * (n - 1) // 2, n * (n - 1) // 2 + 1, True)
    assert graphs.doc_lineage(spark, str(tmp_path), same_source=True).count() == 2 * (n // 2 * (n // 2 - 1) // 2)


def test_dense_graphs_are_coloured(spark):
    rnd = random.Random(5)
    e = spark.createDataFrame([(a, b) for a in range(9) for b in range(9) if rnd.random() < 0.6], "src long, dst long")
    one, rounds = (sorted(map(tuple, relatives.colour(e, one_task=n).collect())) for n in (1000, 0))
    c = dict(one)
    assert one == rounds and all(c[r.src] != c[r.dst] for r in e.collect() if r.src != r.dst)
    assert tuple(graph_queries.QUERIES["colour_conflicts"](spark, "/root/testdata/sf0.001").first()) == (0, 15)


def test_comparisons_run_the_distributed_baseline(monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "comparison", lambda s, d, eps, k, engines, g="g4": asked.append(engines))
    monkeypatch.setattr(workloads.measures, "speedup", lambda rows, base: rows)
    for name in ("w02_comparison_loose", "w03_comparison_tight"):
        workloads.QUERIES[name](None, "")
    assert len(asked) == 2 and all("distributed" in e for e in asked)


def _modularity(edges, label):
    both = [(a, b) for a, b in edges] + [(b, a) for a, b in edges]
    d, inside = {}, 0
    for a, b in both:
        d[label[a]] = d.get(label[a], 0) + 1
        inside += label[a] == label[b]
    return inside / len(both) - sum((x / len(both)) ** 2 for x in d.values())


def _by_gain(edges, patience=3):
    """The same schedule of moves, node by node in plain Python."""
    both = [(a, b) for a, b in edges] + [(b, a) for a, b in edges]
    m2, nodes = len(both), sorted({a for a, _ in both})
    d = {x: sum(a == x for a, _ in both) for x in nodes}
    label, best, kept, stale, r = {x: x for x in nodes}, float("-inf"), None, 0, 0
    while True:
        wish = {}
        for x in nodes:
            options = {label[x]: 0}
            for a, b in both:
                if a == x != b:
                    options[label[b]] = options.get(label[b], 0) + 1
            mass = {c: sum(d[y] for y in nodes if label[y] == c and y != x) for c in options}
            wish[x] = max(options, key=lambda c: (m2 * options[c] - d[x] * mass[c], c == label[x], -c))
        now = _modularity(edges, label)
        if now > best + 1e-12:
            best, kept, stale = now, dict(label), 0
        else:
            stale += 1
        if wish == label or stale >= patience:
            return kept
        coin = dict(zip(nodes, coins.coin_np(r, np.array(nodes), 0, coins.TAG_ROOT).tolist()))
        label = {x: wish[x] if coin[x] < coins.M // 2 else label[x] for x in nodes}
        r += 1


def test_communities_by_gain_equal_plain_moves(spark):
    rnd = random.Random(11)
    cliques = [(a, b) for g in range(3) for a in range(6 * g, 6 * g + 6) for b in range(a) if b >= 6 * g] + [(0, 6), (6, 12)]
    dense = [(a, b) for a in range(14) for b in range(14) if rnd.random() < 0.15] + [(3, 3), (1, 2), (1, 2)]
    for edges in (cliques, dense):
        log, e = [], spark.createDataFrame(edges, "src long, dst long")
        found, want = relatives.communities_by_gain(e, one_task=0, log=log), _by_gain(edges)
        for x in (found, relatives.communities_by_gain(e)):
            assert dict(map(tuple, x.collect())) == want
        q = relatives.modularity(e, found).first()[0]
        assert abs(q - _modularity(edges, want)) < 1e-6 and abs(max(x["modularity"] for x in log) - q) < 1e-6
    assert len({want[x] for x in want}) < len(want)
    assert relatives.communities_by_gain(spark.createDataFrame([], "src long, dst long")).count() == 0


def test_bucketed_sets_are_counted_without_an_exchange(spark):
    counts = graph_queries.QUERIES["sets_bucketed"](spark, "/root/testdata/sf0.001")
    plan = counts._jdf.queryExecution().executedPlan().toString()
    assert "Bucketed: true" in plan and "Exchange" not in plan and counts.count() > 0


def test_picks_leave_small_plans(spark, monkeypatch):
    """Every histogram once held the plan of the one before twice over, so twenty picks took all of the driver's memory."""
    rr = spark.createDataFrame([(s, v) for s in range(120) for v in {s % 24, s % 11, (s * s) % 17}], "sid long, node long")
    want = [tuple(r) for r in cover.greedy_batched(rr, 10).collect()]
    sizes, persist = [], type(rr).persist
    monkeypatch.setattr(type(rr), "persist", lambda df, *a: sizes.append(len(df._jdf.queryExecution().toString())) or persist(df, *a))
    monkeypatch.setattr(cover, "ROUNDS_IN_PLAN", 3, raising=False)
    assert [tuple(r) for r in cover.greedy(rr, 10, "decrement").collect()] == want
    assert max(sizes) < 100_000


def test_counts_of_few_nodes_are_not_written_for_every_pick(spark, monkeypatch):
    rr = spark.createDataFrame([(s, v) for s in range(120) for v in {s % 24, s % 11, (s * s) % 17}], "sid long, node long")
    want, written, write = [tuple(r) for r in cover.greedy_batched(rr, 8).collect()], [], cover.materialise
    monkeypatch.setattr(cover, "materialise", lambda df, tag: written.append(tag) or write(df, tag))
    for update in ("adaptive", "rebuild", "decrement"):
        assert [tuple(r) for r in cover.greedy(rr, 8, update).collect()] == want
        assert [tuple(r) for r in cover.greedy_tiers(rr, 8, 100, update=update).collect()] == want
    assert not written
    monkeypatch.setattr(cover, "DRIVER_NODES", 5)  # more nodes than that: counts stay in the shared folder
    for update in ("adaptive", "rebuild", "decrement"):
        assert [tuple(r) for r in cover.greedy(rr, 8, update).collect()] == want
    assert written.count("hist") == 3 * 8
    assert cover.greedy(rr.where("false"), 3).count() == 0


def test_the_serial_baseline_tosses_plain_integers(monkeypatch):
    rnd = random.Random(3)
    ids = [(rnd.randrange(2**47), rnd.randrange(2**47), rnd.randrange(2**47)) for _ in range(200)]
    assert all(coins.toss_int(coins.sample_key_int(s, 2), coins.edge_key_int(a, b)) == int(coins.coin_np(s, a, b, 2)) for s, a, b in ids)
    monkeypatch.setattr(coins, "coin_np", None)  # slow on single numbers
    edges = [(a, (a * a + j) % 30, coins.M // 3) for a in range(30) for j in range(3)]
    intervals = [(a, (a + 1) % 30, 0, coins.M // 2) for a in range(30)]
    for model, e in (("ic", edges), ("lt", intervals)):
        assert len(baselines.serial_reference(e, 3, 0.5, model=model)["seeds"]) == 3


def test_late_rounds_of_a_frontier_read_few_folders(spark, monkeypatch):
    monkeypatch.setattr(loops, "FOLDERS", 3, raising=False)
    arcs = spark.createDataFrame([(i, i + 1) for i in range(12)], "node long, nxt long")
    init = spark.createDataFrame([(0, 0)], "node long, depth int")
    found = loops.frontier(init, lambda f, v, r: f.select("node").join(arcs, "node").selectExpr("nxt as node", f"{r} as depth"), ["node"])
    assert sorted(map(tuple, found.collect())) == [(i, i) for i in range(13)]
    assert len({f.rsplit("/", 1)[0] for f in found.inputFiles()}) <= 7


def test_a_step_of_visits_examines_few_arcs_at_once(monkeypatch):
    """A dense graph once had all arcs of ten thousand visits in memory together."""
    n, rnd = 60, np.random.default_rng(2)
    src, dst = (x.ravel() for x in np.meshgrid(np.arange(n), np.arange(n)))
    g = kernels.build(src, dst, np.arange(n), p31=rnd.integers(0, coins.M // 4, n * n), ekey=coins.edge_key_np(src, dst))
    sids, most, spread = np.arange(40), [], kernels._spread
    want = kernels.visit_ic(g, sids, sids)
    monkeypatch.setattr(kernels, "_spread", lambda ptr, at: most.append(int((ptr[at + 1] - ptr[at]).sum())) or spread(ptr, at))
    monkeypatch.setattr(kernels, "STEP_ARCS", 500, raising=False)
    assert all((a == b).all() for a, b in zip(kernels.visit_ic(g, sids, sids), want)) and max(most) <= 600


def test_a_world_is_searched_once_for_all_candidates(spark, monkeypatch):
    rnd = random.Random(1)
    monkeypatch.setattr(kernels, "REACH_CELLS", 90)
    for n, m, most in ((30, 60, 0.5), (30, 200, 0.3), (40, 50, 0.9)):
        e = sorted({(a, b) for a, b in ((rnd.randrange(n), rnd.randrange(n)) for _ in range(m)) if a != b})
        src, dst = (np.array(x, np.int64) for x in zip(*e))
        g = kernels.build(dst, src, np.arange(n), p31=np.array([int(rnd.random() * most * coins.M) for _ in e]), ekey=coins.edge_key_np(src, dst))
        for chosen in ([], [3], [3, 7]):
            for sid in range(5):
                got = kernels.reach(g, sid, np.array(chosen, np.int64), np.arange(n))
                own = [np.array(sorted({*chosen, c})) for c in range(n)]
                assert got.tolist() == [len(kernels.visit_ic(g, np.array([sid]), None, starts=(np.zeros(len(x), np.int64), x))[0]) for x in own]
    edges = spark.createDataFrame([(0, 1, coins.M // 2), (1, 2, coins.M // 2), (3, 1, coins.M)], "src long, dst long, p31 long").withColumn("ekey", coins.edge_key(F.col("src"), F.col("dst")))
    forward = diffusion.Forward(edges)
    for chosen in ([], [0], [9], [0, 9]):  # nodes 8 and 9 have no arcs
        groups = [[*chosen, c] for c in (1, 3, 8, 2)]
        want = {r.grp: r.active for r in forward.cascades(groups, 20, count=True).groupBy("grp").agg(F.sum("active").alias("active")).collect()}
        assert {r.grp: r.active for r in forward.gains(chosen, [1, 3, 8, 2], 20).collect()} == want


def test_sparse_worlds_are_not_searched_by_tables(monkeypatch):
    """A world of many small components once had a table of all nodes by all candidates, so large sparse graphs never ended."""
    n, rnd, cells, zeros = 4000, random.Random(6), [], np.zeros
    e = sorted({(a, (a + d) % n) for a in range(n) for d in (1, rnd.randrange(2, n))})
    src, dst = (np.array(x, np.int64) for x in zip(*e))
    g = kernels.build(dst, src, np.arange(n), p31=np.array([int(rnd.random() * 0.6 * coins.M) for _ in e]), ekey=coins.edge_key_np(src, dst))
    want = [len(kernels.visit_ic(g, np.array([0]), None, starts=(np.array([0, 0]), np.array([7, c])))[0]) for c in range(8, n)]
    monkeypatch.setattr(kernels.np, "zeros", lambda shape, *a: cells.append(int(np.prod(shape))) or zeros(shape, *a))
    got = kernels.reach(g, 0, np.array([7]), np.arange(8, n))
    assert got.tolist() == want and max(want) > 20 and sum(cells) < 100 * n
