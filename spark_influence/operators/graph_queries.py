"""Queries over the methods, variants, baselines and measures, and their DuckDB twins."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import coins
from ..plans import baselines, bounds, oracle, solve
from ..sources import edge_list, graphs
from ..sources.storage import shared_dir, table
from . import cover, diffusion, exact, measures, relatives, reverse

THETA, K = 600, 5
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def arcs(spark: SparkSession, d: str, g: str) -> DataFrame:
    return graphs.BUILDERS[g](spark, d).persist(StorageLevel.MEMORY_AND_DISK)


def problem(spark: SparkSession, d: str, g: str, model: str = "ic", scheme: str | None = None, mode: str = "auto") -> solve.Problem:
    return solve.problem(arcs(spark, d, g), model, scheme, mode=mode)


for _g in graphs.BUILDERS:
    query(f"graph_stats_{_g}", oracle.stats(_g))(lambda s, d, g=_g: measures.graph_stats(graphs.BUILDERS[g](s, d)))
    query(f"graph_arcs_{_g}", oracle.ARCS[_g])(lambda s, d, g=_g: graphs.BUILDERS[g](s, d))
for _n, _s in (("p1", "uniform_random"), ("p2", "constant"), ("p3", "inverse_indegree"), ("p4", "three_level"), ("p5", "frequency")):
    query(f"weights_{_n}", oracle.weights("g1", _s))(lambda s, d, x=_s: graphs.weigh(graphs.buyer_succession(s, d), x))
for _n, _s, _mu in (("t1", "full_mass", 1.0), ("t2", "random_mass", 1.0), ("t3", "fixed_mass", 0.5)):
    query(f"lt_intervals_{_n}", oracle.intervals("g1", _s, _mu))(lambda s, d, x=_s, mu=_mu: graphs.lt_intervals(graphs.buyer_succession(s, d), x, mu))

_PARITY = f"SELECT event_id, {coins.coin_duckdb('event_id', 'user_id', '7', 1)} AS coin, {coins.sample_key_sql('event_id', 2)} AS skey, {coins.edge_key_sql('user_id', 'event_id')} AS ekey FROM events"


@query("coin_parity", _PARITY)
def coin_parity(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id")
    return e.select("event_id", coins.coin_col(F.col("event_id"), F.col("user_id"), F.lit(7), 1).alias("coin"), coins.sample_key(F.col("event_id"), 2).alias("skey"), coins.edge_key(F.col("user_id"), F.col("event_id")).alias("ekey"))


@query("coin_sql_functions", _PARITY)
def coin_sql_functions(spark, d):
    coins.register(spark)
    table(spark, d, "events").createOrReplaceTempView("coin_events")
    return spark.sql("SELECT event_id, coin(event_id, user_id, 7, 1) AS coin, skey(event_id, 2) AS skey, ekey(user_id, event_id) AS ekey FROM coin_events")


@query("leapfrog_union", "SELECT true AS same, 1000 AS draws")
def leapfrog_union(spark, d):
    """Whatever the number of workers, their sub-sequences together are the one sequence."""
    one = coins.leapfrog(5, 1, 0, 1000).tolist()
    same = all([x for row in zip(*[coins.leapfrog(5, t, i, 1000 // t).tolist() for i in range(t)]) for x in row] == one[: 1000 // t * t] for t in (2, 4, 5, 8))
    return spark.createDataFrame([(same, 1000)], "same boolean, draws int")


for _g in ("g1", "g4", "g5"):
    query(f"rr_ic_{_g}", oracle.rr(_g, THETA) + " SELECT sid, node FROM rr")(lambda s, d, g=_g: problem(s, d, g).draw(0, THETA))
for _g in ("g1", "g5"):
    query(f"rr_lt_{_g}", oracle.rr(_g, THETA, "lt") + " SELECT sid, node FROM rr")(lambda s, d, g=_g: problem(s, d, g, "lt").draw(0, THETA))
_G5, _G5LT = oracle.rr("g5", THETA), oracle.rr("g5", THETA, "lt")


@query("roots", oracle.rr("g5", THETA) + " SELECT sid, node AS root FROM s")
def roots(spark, d):
    p = problem(spark, d, "g5")
    return reverse.roots(p.nodes, 0, THETA)


@query("rr_ic_join", oracle.rr("g5", 120) + " SELECT sid, node FROM rr")
def rr_ic_join(spark, d):
    return problem(spark, d, "g5", mode="join").draw(0, 120)


@query("rr_lt_join", oracle.rr("g5", 120, "lt") + " SELECT sid, node FROM rr")
def rr_lt_join(spark, d):
    return problem(spark, d, "g5", "lt", mode="join").draw(0, 120)


@query("rr_ic_mixed_lanes", _G5 + " SELECT sid, node FROM rr")
def rr_ic_mixed_lanes(spark, d):
    return problem(spark, d, "g5").replica.mixed(0, THETA, 0.25)


@query("rr_ic_mask_compact", _G5 + " SELECT sid, node FROM rr")
def rr_ic_mask_compact(spark, d):
    r = problem(spark, d, "g5").replica
    return r.compact(r.masks(0, THETA))


@query("rr_ic_depth")
def rr_ic_depth(spark, d):
    return problem(spark, d, "g5").replica.ic(0, THETA, keep_depth=True)


@query("rr_extend", _G5 + " SELECT sid, node FROM rr")
def rr_extend(spark, d):
    p = problem(spark, d, "g5")
    return reverse.extend(p.draw(0, 250), 250, THETA, p.draw)


@query("rr_ic_uniform_weights", oracle.rr("g5", 60, "ic", "uniform_random") + " SELECT sid, node FROM rr")
def rr_ic_uniform(spark, d):
    return problem(spark, d, "g5", scheme="uniform_random").draw(0, 60)


@query("sets_by_range", _G5 + " SELECT sid, node FROM rr WHERE sid >= 200 AND sid < 300")
def sets_by_range(spark, d):
    """Sets appended draw by draw under their range of sample ids, of which one range alone is read back."""
    path, p = f"{shared_dir(spark)}/sets-{uuid.uuid4().hex}", problem(spark, d, "g5")
    for lo, hi in ((0, 250), (250, THETA)):
        p.draw(lo, hi - lo).withColumn("range", F.floor(F.col("sid") / 100).cast("int")).write.mode("append").partitionBy("range").parquet(path)
    return spark.read.parquet(path).where("range = 2").select("sid", "node")


@query("sets_bucketed", _G5 + " SELECT node, count(*) AS sets FROM rr GROUP BY node")
def sets_bucketed(spark, d, buckets=8):
    """Sets in a table bucketed by node, whose counts need no exchange."""
    name = f"sets_by_node_{uuid.uuid4().hex}"
    problem(spark, d, "g5").draw(0, THETA).select("sid", "node").write.bucketBy(buckets, "node").sortBy("node").saveAsTable(name)
    return spark.table(name).groupBy("node").agg(F.count("*").alias("sets"))


@query("rr_lt_capped", oracle.rr("g1", THETA, "lt") + " SELECT sid, CAST(CASE WHEN count(*) > 8 THEN 0 ELSE count(*) END AS INTEGER) AS n, count(*) > 8 AS overflow FROM rr GROUP BY sid")
def rr_lt_capped(spark, d):
    return problem(spark, d, "g1", "lt").replica.lt_capped(0, THETA).select("sid", "n", "overflow")


@query("rr_lt_overflow_replay", oracle.rr("g1", THETA, "lt") + " SELECT sid, node FROM rr")
def rr_lt_replay(spark, d):
    return problem(spark, d, "g1", "lt").replica.lt_two_pass(0, THETA, cap=3)


@query("rr_lt_overflow_redraw")
def rr_lt_redraw(spark, d):
    return measures.size_shares(problem(spark, d, "g1", "lt").replica.lt_two_pass(0, 5000, cap=3, redo="redraw"))


@query("rr_targeted", oracle.rr("g1", THETA, "ic", None, "WHERE node IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')") + " SELECT sid, node FROM rr")
def rr_targeted(spark, d):
    """Roots from one market segment only; members may be anyone."""
    p = problem(spark, d, "g1")
    seg = table(spark, d, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("node"))
    some = graphs.dense_index(p.nodes.select("node").join(seg, "node", "left_semi"))
    return reverse.ic_join(p.edges, reverse.roots(some, 0, THETA)).select("sid", "node")


@query("size_hist_ic", oracle.rr("g1", 2000) + ", z AS (SELECT count(*) AS size FROM rr GROUP BY sid) SELECT size, count(*) AS sets FROM z GROUP BY size")
def size_hist_ic(spark, d):
    return measures.size_hist(problem(spark, d, "g1").draw(0, 2000))


@query("size_hist_lt", oracle.rr("g1", 5000, "lt") + ", z AS (SELECT count(*) AS size FROM rr GROUP BY sid) SELECT size, count(*) AS sets FROM z GROUP BY size")
def size_hist_lt(spark, d):
    return measures.size_hist(problem(spark, d, "g1", "lt").draw(0, 5000))


_SHARES = ", z AS (SELECT count(*) AS size FROM rr GROUP BY sid) SELECT count(*) AS sets, round(avg(size), 4) AS mean, max(size) AS largest, round(100 * avg(CAST(size < 10 AS INTEGER)), 4) AS below_ten, round(100 * avg(CAST(size > 8 AS INTEGER)), 4) AS above_cap FROM z"
for _n, _s in (("t1", "full_mass"), ("t2", "random_mass")):
    query(f"size_shares_lt_{_n}", oracle.rr("g1", 2000, "lt", _s) + _SHARES)(lambda s, d, x=_s: measures.size_shares(problem(s, d, "g1", "lt", x).draw(0, 2000)))
query("size_shares_ic_p3", oracle.rr("g1", 2000) + _SHARES)(lambda s, d: measures.size_shares(problem(s, d, "g1").draw(0, 2000)))

_HIST = _G5 + " SELECT node, count(*) AS cnt FROM rr GROUP BY node"
for _n, _f in (("initial", cover.histogram), ("intervals", partial(cover.count_intervals, parts=4)), ("partial", cover.count_partial), ("tree", cover.tree_hist)):
    query(f"hist_{_n}", _HIST)(lambda s, d, f=_f: f(problem(s, d, "g5").draw(0, THETA)))


@query("layout_list", _G5 + " SELECT sid, string_agg(CAST(node AS VARCHAR), ',' ORDER BY node) AS members FROM rr GROUP BY sid")
def layout_list(spark, d):
    return cover.to_list(problem(spark, d, "g5").draw(0, THETA)).select("sid", F.array_join(F.transform("members", lambda x: x.cast("string")), ",").alias("members"))


@query("layout_coo", _G5 + " SELECT sid, node FROM rr")
def layout_coo(spark, d):
    return cover.to_coo(cover.to_list(problem(spark, d, "g5").draw(0, THETA)))


@query("inverted_index", _G5 + " SELECT node, string_agg(CAST(sid AS VARCHAR), ',' ORDER BY sid) AS sids FROM rr GROUP BY node")
def inverted_index(spark, d):
    return cover.invert(problem(spark, d, "g5").draw(0, THETA)).select("node", F.array_join(F.transform("sids", lambda x: x.cast("string")), ",").alias("sids"))


@query("partition_cover", _G5 + ", h AS (SELECT sid, bool_or(node = 48) AS covered, count(*) AS size FROM rr GROUP BY sid) SELECT * FROM h")
def partition_cover(spark, d):
    return cover.partition_cover(cover.to_list(problem(spark, d, "g5").draw(0, THETA)), 48).select("sid", "covered", F.size("members").cast("long").alias("size"))


@query("split_even_sets", _G5 + ", z AS (SELECT sid, count(*) AS m FROM rr GROUP BY sid) SELECT CAST(sid % 4 AS INTEGER) AS part, count(*) AS sets, CAST(sum(m) AS BIGINT) AS members FROM z GROUP BY 1")
def split_even_sets(spark, d):
    return cover.split_even(cover.to_list(problem(spark, d, "g5").draw(0, THETA)), 4).groupBy("part").agg(F.count("*").alias("sets"), F.sum(F.size("members")).alias("members"))


@query("split_even_members")
def split_even_members(spark, d):
    return cover.split_even(cover.to_list(problem(spark, d, "g5").draw(0, THETA)), 4, "members").groupBy("part").agg(F.count("*").alias("sets"), F.sum(F.size("members")).alias("members"))


_GREEDY = oracle.greedy(_G5, K)
for _u in ("rebuild", "decrement", "adaptive", "lazy"):
    query(f"greedy_{_u}", _GREEDY)(lambda s, d, u=_u: cover.greedy(problem(s, d, "g5").draw(0, THETA), K, u))
query("greedy_batched", _GREEDY)(lambda s, d: cover.greedy_batched(problem(s, d, "g5").draw(0, THETA), K))
query("greedy_tiers", _GREEDY)(lambda s, d: cover.greedy_tiers(problem(s, d, "g5").draw(0, THETA), K, 2000))
query("greedy_lt", oracle.greedy(_G5LT, K))(lambda s, d: cover.greedy_batched(problem(s, d, "g5", "lt").draw(0, THETA), K))
query("greedy_g1", oracle.greedy(oracle.rr("g1", THETA), K))(lambda s, d: cover.greedy_batched(problem(s, d, "g1").draw(0, THETA), K))


@query("cover_log")
def cover_log(spark, d):
    """Members that each scheme would examine by round, and the branch taken."""
    log: list[dict] = []
    cover.greedy(problem(spark, d, "g5").draw(0, THETA), K, "adaptive", log=log)
    return spark.createDataFrame([(x["round"], x["rebuild"], x["decrement"], x["branch"]) for x in log], "round int, rebuild long, decrement long, branch string")


@query("coverage_of_seeds", _G5 + ", c AS (SELECT count(DISTINCT sid) AS covered FROM rr WHERE node IN (48, 320, 116)) SELECT covered, round(covered / 600, 6) AS fraction, round(covered / 600 * (SELECT count(*) FROM nodes), 6) AS influence FROM c")
def coverage_of_seeds(spark, d):
    p = problem(spark, d, "g5")
    return cover.coverage(p.draw(0, THETA), spark.createDataFrame([(48,), (320,), (116,)], "node long"), p.n, THETA)


@query("theta_schedule", oracle.schedule("g5", 10, 0.5))
def theta_schedule(spark, d):
    n = graphs.nodes_of(arcs(spark, d, "g5")).count()
    return bounds.schedule_table(spark, n, 10, 0.5).select("i", F.round("x", 6).alias("x"), "theta")


@query("guarantee", "SELECT eps, round(1 - exp(-1) - eps, 6) AS factor FROM (SELECT unnest(CAST([0.5, 0.13] AS DOUBLE[])) AS eps)")
def guarantee(spark, d):
    return spark.createDataFrame([(e, round(bounds.guarantee(e), 6)) for e in (0.5, 0.13)], "eps double, factor double")


@query("hill_climb_runs", "SELECT round(((8 * 100 * 100 + 2 * 100 * 0.13) * 27770 * (2 * ln(27770) + ln(100)) / (0.13 * 0.13 * 27770)) / 1000000, 3) AS million_runs")
def hill_climb_runs(spark, d):
    return spark.createDataFrame([(round(bounds.hill_climb_runs(27770, 100, 0.13, 27770) / 1e6, 3),)], "million_runs double")


#: Samples that the solver ends with at sf0.01, from an independent run of the bounds outside this engine.
DRAWN = {("g5", "ic"): 3591, ("g5", "lt"): 12539, ("g4", "ic"): 1676, ("g4", "lt"): 3594}
for (_g, _m), _n in DRAWN.items():
    query(f"solve_{_m}_{_g}", oracle.greedy(oracle.rr(_g, _n, _m), 10))(lambda s, d, g=_g, m=_m: solve.influence_max(problem(s, d, g, m), 10, 0.5).seeds)
query("solve_ic_g1")(lambda s, d: solve.influence_max(problem(s, d, "g1"), 10, 0.5).seeds)


@query("solve_rounds")
def solve_rounds(spark, d):
    """Estimation rounds by graph and model; linear thresholds take more than independent cascades."""
    rows = []
    for g in ("g4", "g5"):
        for m in ("ic", "lt"):
            r = solve.influence_max(problem(spark, d, g, m), 10, 0.5)
            rows.append((g, m, len(r.rounds), r.theta, r.drawn, round(r.influence, 4)))
    return spark.createDataFrame(rows, "graph string, model string, rounds int, theta long, drawn long, influence double")


@query("solve_fresh_samples")
def solve_fresh(spark, d):
    return solve.influence_max(problem(spark, d, "g5"), 10, 0.5, reuse=False).seeds


@query("solve_exhausted")
def solve_exhausted(spark, d):
    """One seed covers every set under uniform weights; the rest are padding."""
    return solve.influence_max(problem(spark, d, "g4", scheme="uniform_random"), 5, 0.5).seeds


@query("reverse_sampling_fixed", oracle.greedy(_G5, K))
def reverse_sampling_fixed(spark, d):
    return solve.reverse_sampling(problem(spark, d, "g5"), K, theta=THETA).seeds


@query("reverse_sampling_budget")
def reverse_sampling_budget(spark, d):
    return solve.reverse_sampling(problem(spark, d, "g5"), K, edge_budget=50_000).seeds


_SEEDS = "48, 320"


def _two(spark):
    return spark.createDataFrame([(48,), (320,)], "node long")


@query("cascade_ic", oracle.cascade("g5", _SEEDS, 50) + " SELECT sim, node FROM v")
def cascade_ic(spark, d):
    return diffusion.cascade(problem(spark, d, "g5").edges, _two(spark), 50).select("sim", "node")


@query("spread_ic", oracle.cascade("g5", _SEEDS, 50) + ", c AS (SELECT sim, count(*) AS c FROM v GROUP BY sim) SELECT round(avg(c), 6) AS mean, round(stddev_samp(c) / sqrt(count(*)), 6) AS stderr, count(*) AS sims FROM c")
def spread_ic(spark, d):
    return diffusion.spread(problem(spark, d, "g5").edges, _two(spark), "ic", 50)


@query("cascade_steps")
def cascade_steps(spark, d):
    return diffusion.steps(diffusion.cascade(problem(spark, d, "g5").edges, _two(spark), 50))


@query("live_edge_lt", oracle.live_edge("g5", _SEEDS, 50) + " SELECT sim, node FROM v")
def live_edge_lt(spark, d):
    return diffusion.threshold(problem(spark, d, "g5", "lt").edges, _two(spark), 50, mode="live_edge").select("sim", "node")


@query("threshold_lt")
def threshold_lt(spark, d):
    return diffusion.threshold(problem(spark, d, "g5", "lt").edges, _two(spark), 50)


@query("threshold_lt_sweep")
def threshold_sweep(spark, d):
    return diffusion.threshold(problem(spark, d, "g5", "lt").edges, _two(spark), 50, mode="sweep")


#: The diamond of four arcs of one half, and the sets that mislead greedy selection.
DIAMOND = [(0, 1), (0, 2), (1, 3), (2, 3)]
TRAP = [(0, 7), (0, 1), (1, 7), (1, 1), (2, 7), (2, 2), (3, 7), (3, 2), (4, 1), (5, 2)]


#: The diamond's sixteen worlds: ``a`` to ``d`` tell which arcs are there.
_WORLDS = "w AS (SELECT a, b, c, d FROM (VALUES (0), (1)) q(a), (VALUES (0), (1)) r(b), (VALUES (0), (1)) s(c), (VALUES (0), (1)) t(d))"
_OF_SEED = "x AS (SELECT avg(1 + a + b + greatest(a * c, b * d)) AS s0, avg(1 + c) AS s1, avg(1 + d) AS s2, 1.0 AS s3 FROM w)"


def _diamond(spark):
    half = (coins.M + 1) // 2
    return spark.createDataFrame([(a, b, half) for a, b in DIAMOND], "src long, dst long, p31 long")


@query("exact_spread", f"WITH {_WORLDS}, {_OF_SEED} SELECT round(s0, 4) AS spread FROM x")
def exact_spread(spark, d):
    return exact.spread(_diamond(spark), spark.createDataFrame([(0,)], "node long")).select(F.round("spread", 4).alias("spread"))


@query("exact_spread_lt", f"WITH {_WORLDS} SELECT round(avg(1 + a + b + CASE WHEN c = 1 THEN a ELSE b END), 4) AS spread FROM w")
def exact_spread_lt(spark, d):
    """Under linear thresholds the last node follows one of its two neighbours, each half of the time."""
    return spark.createDataFrame([(round(exact.spread_of([(a, b, 0.5) for a, b in DIAMOND], [0], "lt"), 4),)], "spread double")


@query("exact_optimum", f"WITH {_WORLDS}, {_OF_SEED}, y AS (SELECT 0 AS node, s0 AS s FROM x UNION ALL SELECT 1, s1 FROM x UNION ALL SELECT 2, s2 FROM x UNION ALL SELECT 3, s3 FROM x) SELECT CAST(node AS BIGINT) AS node, round(s, 4) AS spread FROM y ORDER BY s DESC, node LIMIT 1")
def exact_optimum(spark, d):
    best, s = exact.best_seeds([(a, b, 0.5) for a, b in DIAMOND], 1)
    return spark.createDataFrame([(best[0], round(s, 4))], "node long, spread double")


@query("ratio_to_optimum", f"WITH {_WORLDS}, {_OF_SEED} SELECT CAST(0 AS BIGINT) AS node, round(s0 / greatest(s0, s1, s2, s3), 4) AS ratio FROM x")
def ratio_to_optimum(spark, d):
    """The solver's seed on the diamond against the best one, by exact spreads."""
    arcs = spark.createDataFrame([(a, b, 1) for a, b in DIAMOND], "src long, dst long, w long")
    run = solve.influence_max(solve.problem(arcs, "ic", "constant"), 1, 0.5)
    edges = [(a, b, 0.5) for a, b in DIAMOND]
    return spark.createDataFrame([(r.node, round(exact.ratio(edges, [r.node]), 4)) for r in run.seeds.collect()], "node long, ratio double")


@query("world_arcs", f"WITH e AS ({oracle.weights('g5', 'inverse_indegree')}) SELECT sid, src, dst FROM e, (SELECT unnest(range(5)) AS sid) WHERE {coins.toss_sql(coins.sample_key_sql('sid', coins.TAG_IC), 'ekey')} < p31")
def world_arcs(spark, d):
    """The live arcs of five worlds."""
    return reverse.world(problem(spark, d, "g5").edges, spark.range(5).withColumnRenamed("id", "sid"))


@query("rr_of_world", oracle.rr("g5", 20) + " SELECT node FROM rr WHERE sid = 7")
def rr_of_world(spark, d):
    """The reverse-reachable set of a given world and root, without a coin."""
    p = problem(spark, d, "g5")
    root = reverse.roots(p.nodes, 7, 8).first().root
    live = reverse.world(p.edges, spark.range(7, 8).withColumnRenamed("id", "sid")).select("src", "dst")
    return reverse.rr_fixed(live, root).select("node")


@query("fast_coin")
def fast_coin(spark, d):
    """Spark's own hash as a coin: mean and spread of its tenths over the events."""
    c = coins.coin_col(F.col("event_id"), F.col("user_id"), F.lit(7), 1, fast=True)
    tenth = table(spark, d, "events").select(F.floor(c * 10 / coins.M).alias("tenth")).groupBy("tenth").agg(F.count("*").alias("n"))
    return tenth.select("tenth", "n")


_TRAP_SQL = "rr AS (SELECT * FROM (VALUES " + ", ".join(f"({s}, {n})" for s, n in TRAP) + ") t(sid, node))"


@query("best_cover", f"WITH {_TRAP_SQL}, c AS (SELECT a.node AS x, b.node AS y FROM (SELECT DISTINCT node FROM rr) a JOIN (SELECT DISTINCT node FROM rr) b ON a.node < b.node), h AS (SELECT x, y, count(DISTINCT sid) AS covered FROM c JOIN rr ON node IN (x, y) GROUP BY x, y) SELECT x || ',' || y AS members, covered FROM h ORDER BY covered DESC, x, y LIMIT 1")
def best_cover(spark, d):
    rr = spark.createDataFrame(TRAP, "sid long, node long")
    return exact.best_cover(rr, 2).select(F.array_join(F.transform("members", lambda x: x.cast("string")), ",").alias("members"), "covered")


@query("greedy_trap", "SELECT * FROM (VALUES (1, 7, 4, 4), (2, 1, 1, 5)) t(rank, node, gain, covered)")
def greedy_trap(spark, d):
    """Greedy takes the bait and covers 5 of 6 sets, within 1 - 1/e of the best."""
    return cover.greedy(spark.createDataFrame(TRAP, "sid long, node long"), 2).select(F.col("rank").cast("int"), F.col("node").cast("int"), F.col("gain").cast("int"), F.col("covered").cast("int"))


@query("hill_climb")
def hill_climb(spark, d):
    p = problem(spark, d, "g9", scheme="constant")
    return baselines.hill_climb(p.edges, p.nodes, 3, "ic", 200)


@query("hill_climb_lazy")
def hill_climb_lazy(spark, d):
    p = problem(spark, d, "g9", scheme="constant")
    return baselines.hill_climb(p.edges, p.nodes, 3, "ic", 200, lazy=True)


@query("top_degree", f"WITH a AS ({oracle.ARCS['g1']}) SELECT CAST(row_number() OVER (ORDER BY degree DESC, node) AS INTEGER) AS rank, node, degree FROM (SELECT src AS node, count(*) AS degree FROM a GROUP BY src ORDER BY degree DESC, node LIMIT 10)")
def top_degree(spark, d):
    return baselines.top_degree(arcs(spark, d, "g1"), 10)


query("degree_discount")(lambda s, d: baselines.degree_discount(arcs(s, d, "g5"), 10))


@query("random_seeds", f"SELECT node FROM (SELECT src AS node FROM ({oracle.ARCS['g5']}) UNION SELECT dst FROM ({oracle.ARCS['g5']})) ORDER BY {coins.coin_duckdb('0', 'node', '0', coins.TAG_ROOT)}, node LIMIT 10")
def random_seeds(spark, d):
    return baselines.random_seeds(graphs.nodes_of(arcs(spark, d, "g5")), 10)


@query("serial_compact", _GREEDY)
def serial_compact(spark, d):
    p = problem(spark, d, "g5")
    picks, covered, rows = baselines.serial_compact(reverse.csr_of(p.edges, p.nodes), K, THETA), 0, []
    for i, (node, gain) in enumerate(picks):
        covered += gain
        rows.append((i + 1, node, gain, covered))
    return spark.createDataFrame(rows, cover.SEEDS)


@query("serial_reference", oracle.greedy(oracle.rr("g4", 1676), 10))
def serial_reference(spark, d):
    """The golden run in plain Python on the small event graph."""
    e = [(r.src, r.dst, r.p31) for r in problem(spark, d, "g4").edges.collect()]
    out, covered, rows = baselines.serial_reference(e, 10, 0.5), 0, []
    for i, (node, gain) in enumerate(out["seeds"]):
        covered += gain
        rows.append((i + 1, node, gain, covered))
    return spark.createDataFrame(rows, cover.SEEDS)


@query("serial_reference_lt", oracle.greedy(oracle.rr("g4", 3594, "lt"), 10))
def serial_reference_lt(spark, d):
    """The golden run in plain Python under linear thresholds."""
    e = [(r.src, r.dst, r.lo31, r.hi31) for r in problem(spark, d, "g4", "lt").edges.collect()]
    out, covered, rows = baselines.serial_reference(e, 10, 0.5, model="lt"), 0, []
    for i, (node, gain) in enumerate(out["seeds"]):
        covered += gain
        rows.append((i + 1, node, gain, covered))
    return spark.createDataFrame(rows, cover.SEEDS)


@query("serial_compact_lt", oracle.greedy(_G5LT, K))
def serial_compact_lt(spark, d):
    p = problem(spark, d, "g5", "lt")
    picks, covered, rows = baselines.serial_compact(reverse.csr_of(p.edges, p.nodes), K, THETA, model="lt"), 0, []
    for i, (node, gain) in enumerate(picks):
        covered += gain
        rows.append((i + 1, node, gain, covered))
    return spark.createDataFrame(rows, cover.SEEDS)


@query("bfs", f"WITH RECURSIVE a AS ({oracle.ARCS['g8']}), v AS (SELECT DISTINCT src AS node, 0 AS depth FROM a WHERE src NOT IN (SELECT dst FROM a) UNION ALL SELECT a.dst, depth + 1 FROM v JOIN a ON a.src = v.node) SELECT node, CAST(min(depth) AS INTEGER) AS depth FROM v GROUP BY node")
def bfs(spark, d):
    a = arcs(spark, d, "g8")
    heads = a.select(F.col("src").alias("node")).join(a.select(F.col("dst").alias("node")), "node", "left_anti")
    return relatives.bfs(a, heads)


@query("topo_levels", f"WITH RECURSIVE a AS ({oracle.ARCS['g8']}), v AS (SELECT DISTINCT src AS node, 0 AS level FROM a WHERE src NOT IN (SELECT dst FROM a) UNION ALL SELECT a.dst, level + 1 FROM v JOIN a ON a.src = v.node) SELECT node, CAST(max(level) AS INTEGER) AS level FROM v GROUP BY node")
def topo_levels(spark, d):
    return relatives.topo_levels(arcs(spark, d, "g8"))


@query("topo_cycle", "SELECT CAST(n_nationkey AS BIGINT) AS node, CAST(NULL AS INTEGER) AS level FROM nation")
def topo_cycle(spark, d):
    """Rings have no order: every node is reported without a level."""
    return relatives.topo_levels(arcs(spark, d, "g9"))


_SSSP = f"WITH RECURSIVE a AS ({oracle.ARCS['g9']}), v AS (SELECT CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS dist, 0 AS hops UNION ALL SELECT a.dst, dist + a.w, hops + 1 FROM v JOIN a ON a.src = v.node WHERE hops < 8) SELECT node, CAST(min(dist) AS BIGINT) AS dist FROM v GROUP BY node"
query("sssp_frontier", _SSSP)(lambda s, d: relatives.sssp(arcs(s, d, "g9"), 0))
query("sssp_sweep", _SSSP)(lambda s, d: relatives.sssp(arcs(s, d, "g9"), 0, "sweep"))


@query("colour_conflicts", f"SELECT 0 AS conflicts, count(*) AS nodes FROM (SELECT src FROM ({oracle.ARCS['g4']}) UNION SELECT dst FROM ({oracle.ARCS['g4']}))")
def colour_conflicts(spark, d, g="g4"):
    a = arcs(spark, d, g)
    c = relatives.colour(a)
    x, y = c.select(F.col("node").alias("src"), F.col("colour").alias("x")), c.select(F.col("node").alias("dst"), F.col("colour").alias("y"))
    bad = a.join(x, "src").join(y, "dst").where("x = y").agg(F.count("*").cast("int").alias("conflicts"))
    return bad.crossJoin(c.agg(F.count("*").alias("nodes")))


query("colour_conflicts_g8", f"SELECT 0 AS conflicts, count(*) AS nodes FROM (SELECT src FROM ({oracle.ARCS['g8']}) UNION SELECT dst FROM ({oracle.ARCS['g8']}))")(partial(colour_conflicts, g="g8"))

query("communities")(lambda s, d: relatives.communities(arcs(s, d, "g5")))
query("communities_gain")(lambda s, d: relatives.communities_by_gain(arcs(s, d, "g5")))


@query("community_quality")
def community_quality(spark, d):
    """``method, labels, modularity`` of both methods on the nearest-vector graph."""
    a, rows = arcs(spark, d, "g5"), None
    for name, method in (("votes", relatives.communities), ("gain", relatives.communities_by_gain)):
        found = method(a)
        row = relatives.modularity(a, found).crossJoin(found.agg(F.countDistinct("label").alias("labels"))).select(F.lit(name).alias("method"), "labels", "modularity")
        rows = row if rows is None else rows.unionByName(row)
    return rows


@query("modularity", f"""WITH a AS ({oracle.ARCS['g9']}), b AS (SELECT src AS a, dst AS b FROM a UNION ALL SELECT dst, src FROM a), t AS (SELECT x.n_regionkey AS x, y.n_regionkey AS y FROM b JOIN nation x ON x.n_nationkey = a JOIN nation y ON y.n_nationkey = b),
p AS (SELECT x, count(*) AS d, sum(CAST(x = y AS INTEGER)) AS i FROM t GROUP BY x) SELECT round(sum(i / (SELECT sum(d) FROM p) - (d / (SELECT sum(d) FROM p)) * (d / (SELECT sum(d) FROM p))), 6) AS modularity FROM p""")
def modularity(spark, d):
    labels = table(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("node"), F.col("n_regionkey").alias("label"))
    return relatives.modularity(arcs(spark, d, "g9"), labels)


#: Eight devices in two full blocks of four, joined by one link.
LINKS = [(a, b) for g in (0, 4) for a in range(g, g + 4) for b in range(a + 1, g + 4)] + [(0, 4)]


@query("reduction_plan", "SELECT * FROM (VALUES (1, 0, 2), (2, 0, 2), (3, 0, 2), (4, 0, 2), (5, 4, 1), (6, 4, 1), (7, 4, 1)) t(child, parent, step)")
def reduction_plan(spark, d):
    return cover.reduction_plan(spark.createDataFrame(LINKS, "a int, b int"), 0)


@query("footprint", _G5 + ", z AS (SELECT sid, count(*) AS m FROM rr GROUP BY sid), t AS (SELECT count(*) AS theta, CAST(sum(m) AS BIGINT) AS members, (SELECT count(*) FROM nodes) AS n FROM z) SELECT theta, members, members * 16 AS long_bytes, members * 8 + theta * 16 AS list_bytes, theta * (n + 8) AS mask_bytes, theta * n AS worst_members FROM t")
def footprint(spark, d):
    p = problem(spark, d, "g5")
    return measures.footprint(p.draw(0, THETA), p.n)


@query("work_per_visit", _G5 + ", i AS (SELECT dst AS node, count(*) AS d FROM e GROUP BY dst) SELECT sid, CAST(coalesce(sum(d), 0) AS BIGINT) AS examined FROM rr LEFT JOIN i USING (node) GROUP BY sid")
def work_per_visit(spark, d):
    p = problem(spark, d, "g5")
    return measures.work(p.draw(0, THETA), p.edges)


@query("work_of_kernel", _G5 + ", i AS (SELECT dst AS node, count(*) AS d FROM e GROUP BY dst) SELECT sid, CAST(coalesce(sum(d), 0) AS BIGINT) AS examined FROM rr LEFT JOIN i USING (node) GROUP BY sid")
def work_of_kernel(spark, d):
    return problem(spark, d, "g5").replica.work(0, THETA)


query("load_balance")(lambda s, d: measures.balance(problem(s, d, "g5").draw(0, THETA)))
query("communication")(lambda s, d: measures.comm(problem(s, d, "g5").draw(0, THETA), K))
query("frontier_profile")(lambda s, d: measures.frontier_profile(problem(s, d, "g1").replica.ic(0, THETA, keep_depth=True)))


@query("seed_agreement")
def seed_agreement(spark, d):
    """Seeds under the two models, compared as sets."""
    a = solve.influence_max(problem(spark, d, "g5"), 10, 0.5).seeds
    b = solve.influence_max(problem(spark, d, "g5", "lt"), 10, 0.5).seeds
    return measures.agreement(a, b)


@query("seed_rank_overlap")
def seed_rank_overlap(spark, d):
    a = cover.greedy_batched(problem(spark, d, "g5").draw(0, THETA), 10)
    b = cover.greedy_batched(problem(spark, d, "g5", "lt").draw(0, THETA), 10)
    return measures.rank_overlap(a, b)


@query("spread_gap")
def spread_gap(spark, d):
    p = problem(spark, d, "g5")
    run = solve.influence_max(p, 5, 0.5)
    return measures.spread_gap(run.influence, diffusion.spread(p.edges, run.seeds, "ic", 200, seed=7))


@query("edge_checks", f"SELECT count(*) FILTER (src IS NULL OR dst IS NULL) AS null_ids, count(*) FILTER (src = dst) AS loops, CAST(0 AS BIGINT) AS bad_probability FROM ({oracle.ARCS['g1']})")
def edge_checks(spark, d):
    return edge_list.validate_edges(graphs.weigh(arcs(spark, d, "g1")))


@query("edge_list_text", f"SELECT src, dst, CAST(w AS DOUBLE) AS w FROM ({oracle.ARCS['g4']})")
def edge_list_text(spark, d):
    """Written as text and read back by the edge-list source."""
    path = f"{shared_dir(spark)}/edges-{spark.sparkContext.applicationId}-{abs(hash(d))}.txt"
    arcs(spark, d, "g4").select(F.concat_ws("\t", "src", "dst", "w")).write.mode("overwrite").text(path)
    return edge_list.edge_list(spark, path)


@query("parallel_merge", "SELECT o_custkey AS src, l_suppkey AS dst, CAST(sum(l_quantity) AS DOUBLE) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_custkey <> l_suppkey GROUP BY 1, 2")
def parallel_merge(spark, d):
    items = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return graphs.merge_parallel(items.join(orders, items.l_orderkey == orders.o_orderkey).select(F.col("o_custkey").alias("src"), F.col("l_suppkey").alias("dst"), F.col("l_quantity").alias("w")))


@query("region_cliques", "SELECT CAST(a.n_nationkey AS BIGINT) AS src, CAST(b.n_nationkey AS BIGINT) AS dst, CAST(1 AS BIGINT) AS w FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey")
def region_cliques(spark, d):
    return graphs.region_clique(spark, d)
