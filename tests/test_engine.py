"""Micro graphs with known answers, equality of engines and modes, and statistics of the coins."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from spark_influence.functions import coins
from spark_influence.operators import cover, diffusion, exact, kernels, relatives, reverse
from spark_influence.plans import baselines, bounds, solve
from spark_influence.sources import graphs

HALF = (coins.M + 1) // 2
D = "/root/testdata/sf0.001"


def edges_of(spark, rows):
    df = spark.createDataFrame(rows, "src long, dst long, p31 long")
    return df.withColumn("w", F.lit(1.0)).withColumn("ekey", coins.edge_key(F.col("src"), F.col("dst")))


@pytest.fixture(scope="module")
def g4(spark):
    return solve.problem(graphs.user_succession(spark, D).persist(), "ic")


def test_coin_values_and_uniformity():
    assert [int(coins.coin_np(*a)) for a in ((0, 0, 0, 1), (1, 2, 3, 1), (99999, 1499, 7, 2))] == [176944845, 578681080, 2008102236]
    u = coins.coin_np(np.arange(200_000), 17, 5, 1) / coins.M
    assert abs(u.mean() - 0.5) < 0.004 and abs(u.std() - math.sqrt(1 / 12)) < 0.004
    bins = np.histogram(u, 20, (0, 1))[0]
    assert ((bins - 10_000) ** 2 / 10_000).sum() < 60
    assert abs(np.corrcoef(u[:-1], u[1:])[0, 1]) < 0.01


def test_coin_twins(spark):
    rnd = random.Random(1)
    rows = [(rnd.randrange(2**47), rnd.randrange(2**47), rnd.randrange(2**47)) for _ in range(200)]
    df = spark.createDataFrame(rows, "s long, a long, b long").select("*", coins.coin_col(F.col("s"), F.col("a"), F.col("b"), 1).alias("c"))
    assert all(r.c == int(coins.coin_np(r.s, r.a, r.b, 1)) for r in df.collect())


@pytest.mark.parametrize("workers", [1, 2, 3, 5])
def test_leapfrog_deals_one_sequence(workers):
    one = coins.leapfrog(9, 1, 0, 60).tolist()
    lanes = [coins.leapfrog(9, workers, w, 60 // workers).tolist() for w in range(workers)]
    assert [x for row in zip(*lanes) for x in row] == one[: 60 // workers * workers]
    assert coins.leapfrog(9, workers, 0, 5, rotate=1).tolist() == coins.leapfrog(9, workers, 1 % workers, 5).tolist()


@pytest.mark.parametrize(("edges", "seeds", "ic", "lt"), [
    ([(0, 1, 0.5), (1, 2, 0.5)], [0], 1.75, 1.75),
    ([(0, 1, 0.5), (1, 2, 0.5)], [0, 2], 2.5, 2.5),
    ([(0, 1, 0.5), (0, 2, 0.5), (1, 3, 0.5), (2, 3, 0.5)], [0], 2.4375, 2.5),
    ([(0, 1, 0.5), (0, 2, 0.5), (1, 3, 0.5), (2, 3, 0.5)], [0, 1], 3.125, 3.25),
    ([(0, 2, 0.3), (1, 2, 0.5)], [0, 1], 2.65, 2.8),
    ([(0, 1, 0.5), (1, 2, 0.5), (2, 0, 0.5)], [0], 1.75, 1.75),
])
def test_exact_spreads(edges, seeds, ic, lt):
    assert exact.spread_of(edges, seeds, "ic") == pytest.approx(ic) and exact.spread_of(edges, seeds, "lt") == pytest.approx(lt)


def test_exact_spread_as_dataframe(spark):
    e = edges_of(spark, [(0, 1, HALF), (0, 2, HALF), (1, 3, HALF), (2, 3, HALF)])
    assert exact.spread(e, spark.createDataFrame([(0,)], "node long")).first().spread == pytest.approx(2.4375, abs=1e-4)


def test_simulation_agrees_with_exact(spark):
    e = edges_of(spark, [(0, 1, HALF), (0, 2, HALF), (1, 3, HALF), (2, 3, HALF)])
    r = diffusion.spread(e, spark.createDataFrame([(0,)], "node long"), "ic", 1500).first()
    assert abs(r["mean"] - 2.4375) < 4 * r.stderr


def test_modes_draw_the_same_sets(spark, g4):
    want = sorted(map(tuple, g4.draw(0, 80).collect()))
    assert sorted(map(tuple, reverse.ic_join(g4.edges, reverse.roots(g4.nodes, 0, 80)).select("sid", "node").collect())) == want
    assert sorted(map(tuple, g4.replica.ic(0, 80, chunk=7).collect())) == want
    assert sorted(map(tuple, g4.replica.mixed(0, 80, 0.5).collect())) == want
    assert sorted(map(tuple, g4.draw(0, 30).unionByName(g4.draw(30, 80)).collect())) == want


def test_forward_and_reverse_see_one_world(spark, g4):
    """u reaches v forward in a world exactly if v's reverse set in it holds u."""
    root = {r.sid: r.root for r in reverse.roots(g4.nodes, 0, 20).collect()}
    rr = {(r.sid, r.node) for r in g4.draw(0, 20).collect()}
    for node in [r.node for r in g4.nodes.limit(4).collect()]:
        hit = {(r.sim, r.node) for r in diffusion.cascade(g4.edges, spark.createDataFrame([(node,)], "node long"), 20).collect()}
        assert all(((s, root[s]) in hit) == ((s, node) in rr) for s in range(20))


def test_walks_are_paths_and_capped_walks_replay(spark):
    p = solve.problem(graphs.user_succession(spark, D).persist(), "lt", "full_mass")
    walks = p.replica.lt(0, 200, keep_step=True).collect()
    by = {}
    for r in walks:
        by.setdefault(r.sid, []).append((r.step, r.node))
    assert all([s for s, _ in sorted(v)] == list(range(len(v))) and len({n for _, n in v}) == len(v) for v in by.values())
    want = sorted((r.sid, r.node) for r in walks)
    assert sorted(map(tuple, p.replica.lt_two_pass(0, 200, cap=2).collect())) == want
    assert sorted((r.sid, r.node) for r in reverse.lt_join(p.edges, reverse.roots(p.nodes, 0, 200)).collect()) == want
    capped = p.replica.lt_capped(0, 200, 8).collect()
    assert all(r.overflow == (len(by[r.sid]) > 8) and r.n == (0 if r.overflow else len(by[r.sid])) for r in capped)


def test_thresholds_in_two_forms(spark):
    p = solve.problem(graphs.user_succession(spark, D).persist(), "lt")
    seeds = p.nodes.select("node").limit(2)
    a, b = (sorted(map(tuple, diffusion.threshold(p.edges, seeds, 25, mode=m).collect())) for m in ("incremental", "sweep"))
    assert a == b


def test_all_update_schemes_pick_the_same(spark, g4):
    rr = g4.draw(0, 150).persist()
    want = list(map(tuple, cover.greedy(rr, 4, "rebuild").collect()))
    log: list[dict] = []
    for u in ("decrement", "lazy"):
        assert list(map(tuple, cover.greedy(rr, 4, u).collect())) == want
    assert list(map(tuple, cover.greedy(rr, 4, "adaptive", log=log).collect())) == want
    assert all(x["branch"] == ("rebuild" if x["rebuild"] < x["decrement"] else "decrement") for x in log)
    for width in (1, 3, 48):
        assert list(map(tuple, cover.greedy_batched(rr, 4, width).collect())) == want
    assert list(map(tuple, cover.greedy_tiers(rr, 4, 100).collect())) == want
    gains = [r[2] for r in want]
    assert gains == sorted(gains, reverse=True) and want[-1][3] == sum(gains)


def test_greedy_is_near_the_best(spark):
    rng = random.Random(4)
    rr = spark.createDataFrame([(s, n) for s in range(25) for n in rng.sample(range(9), rng.randint(1, 3))], "sid long, node long")
    best = exact.best_cover(rr, 2).first().covered
    assert cover.greedy(rr, 2).agg(F.max("covered")).first()[0] >= (1 - 1 / math.e) * best


def test_pad_and_stop(spark):
    rr = spark.createDataFrame([(0, 5), (1, 5)], "sid long, node long")
    nodes = spark.createDataFrame([(1,), (5,), (7,)], "node long")
    assert [r.node for r in cover.greedy(rr, 3, nodes=nodes).collect()] == [5, 1, 7]
    assert [r.node for r in cover.greedy(rr, 3, nodes=nodes, on_exhausted="stop").collect()] == [5]


def test_partitioning_keeps_every_set(spark, g4):
    sets = cover.to_list(g4.draw(0, 60))
    out = cover.partition_cover(sets, 3).collect()
    assert sorted((r.sid, tuple(r.members)) for r in out) == sorted((r.sid, tuple(r.members)) for r in sets.collect())
    assert all(r.covered == (3 in r.members) for r in out)


def test_any_reduction_tree_ends_at_the_root(spark):
    links = spark.createDataFrame([(0, 1), (1, 2), (2, 3), (0, 4)], "a int, b int")
    rows = cover.reduction_plan(links, 0).collect()
    total = {i: 1 for i in range(5)}
    for r in sorted(rows, key=lambda r: r.step):
        total[r.parent] += total[r.child]
    assert total[0] == 5


def test_bounds():
    assert bounds.schedule(1500, 10, 0.5)[0][2] == 676 and bounds.schedule(2000, 10, 0.5)[0][2] == 708
    assert bounds.lambda_star(1500, 10, 0.13) / bounds.lambda_star(1500, 10, 0.5) == pytest.approx((0.5 / 0.13) ** 2)
    assert bounds.guarantee(0.5) == pytest.approx(0.1321, abs=1e-4) and bounds.hill_climb_runs(27770, 100, 0.13, 27770) > 1e6


def test_golden_run_and_serial_twin(spark):
    p = solve.problem(graphs.vector_knn(spark, "/root/testdata/sf0.01").persist(), "ic")
    run = solve.influence_max(p, 10, 0.5)
    assert (run.theta, run.drawn, len(run.rounds)) == (3591, 3591, 3) and run.influence == pytest.approx(104.15, abs=0.01)
    assert [(r.node, r.gain) for r in run.seeds.limit(5).collect()] == [(8, 118), (384, 109), (162, 92), (151, 78), (157, 69)]
    assert [r.node for r in run.seeds.collect()] == [n for n, _ in baselines.serial_compact(reverse.csr_of(p.edges, p.nodes), 10, 3591)]


def test_serial_reference_equals_solver(spark, g4):
    ref = baselines.serial_reference([(r.src, r.dst, r.p31) for r in g4.edges.collect()], 3, 0.5)
    run = solve.influence_max(g4, 3, 0.5)
    assert ref["seeds"] == [(r.node, r.gain) for r in run.seeds.collect() if r.gain] and ref["drawn"] == run.drawn


def test_lazy_hill_climbing_finds_the_same(spark):
    p = solve.problem(graphs.region_ring(spark, D).persist(), "ic", "three_level")
    a, b = (list(map(tuple, baselines.hill_climb(p.edges, p.nodes, 2, "ic", 40, lazy=z).collect())) for z in (False, True))
    assert a == b


def test_tiny_graphs(spark):
    one = spark.createDataFrame([(1, 2, 1)], "src long, dst long, w long")
    run = solve.influence_max(solve.problem(one, "ic"), 5, 0.5)
    assert {r.node for r in run.seeds.collect()} == {1, 2}
    none = spark.createDataFrame([], "src long, dst long, w long")
    assert solve.influence_max(solve.problem(none, "ic"), 3, 0.5).seeds.count() == 0
    lonely = spark.createDataFrame([(7,), (8,)], "node long")
    assert {r.node for r in solve.influence_max(solve.problem(none, "ic", nodes=lonely), 2, 0.5).seeds.collect()} == {7, 8}


def test_kernels_at_the_extremes():
    nodes = np.arange(4)
    src, dst = np.array([0, 1, 2]), np.array([1, 2, 3])
    for p, sizes in ((coins.M, [1, 2, 3, 4]), (0, [1, 1, 1, 1])):
        g = kernels.build(src, dst, nodes, p31=np.full(3, p), ekey=coins.edge_key_np(src, dst))
        row, _, _, _ = kernels.visit_ic(g, np.arange(4), np.arange(4))
        assert np.bincount(row).tolist() == sizes


def test_relatives(spark):
    e = spark.createDataFrame([(0, 1, 4), (0, 2, 1), (2, 1, 1), (1, 3, 1)], "src long, dst long, w long")
    want = {0: 0, 1: 2, 2: 1, 3: 3}
    for mode in ("frontier", "sweep"):
        assert {r.node: r.dist for r in relatives.sssp(e, 0, mode).collect()} == want
    assert {r.node: r.level for r in relatives.topo_levels(e).collect()} == {0: 0, 2: 1, 1: 2, 3: 3}
    c = {r.node: r.colour for r in relatives.colour(e).collect()}
    assert len(c) == 4 and all(c[r.src] != c[r.dst] for r in e.collect())
    with pytest.raises(ValueError, match="negative"):
        relatives.sssp(spark.createDataFrame([(0, 1, -1), (1, 0, -1)], "src long, dst long, w long"), 0)


def test_merge_parallel(spark):
    e = spark.createDataFrame([(0, 0, 0.5), (0, 1, 0.5), (0, 1, 0.5)], "src long, dst long, w double")
    assert graphs.merge_parallel(e, "noisy_or").first().w == pytest.approx(0.75) and graphs.merge_parallel(e, "sum").first().w == 1.0
