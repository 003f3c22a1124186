"""The paper's experiments re-expressed on the given tables; each returns a table of what it measured.

Seconds depend on the machine; sizes, rounds, seeds and counts do not.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import coins
from ..operators import cover, measures, reverse
from ..sources import graphs
from ..sources.storage import table
from . import baselines, bounds, oracle, solve

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _problem(spark, d, g, model="ic", scheme=None, mode="auto"):
    return solve.problem(graphs.BUILDERS[g](spark, d).persist(), model, scheme, mode=mode)


def _phases(run: solve.Run) -> list[tuple[str, float]]:
    return [(k, round(v, 4)) for k, v in run.seconds.items()]


@query("w01_input_statistics", " UNION ALL ".join(f"SELECT '{g}' AS graph, nodes, edges, avg_deg_ev, avg_deg_2ev, max_total FROM ({oracle.stats(g)})" for g in graphs.BUILDERS))
def w01(spark, d):
    """Both definitions of the average degree, for every graph."""
    out = None
    for g, f in graphs.BUILDERS.items():
        s = measures.graph_stats(f(spark, d)).select(F.lit(g).alias("graph"), "nodes", "edges", "avg_deg_ev", "avg_deg_2ev", "max_total")
        out = s if out is None else out.unionByName(s)
    return out


def comparison(spark: SparkSession, d: str, eps: float, k: int, engines: tuple[str, ...] = ("serial", "compact", "local", "distributed"), g: str = "g4") -> DataFrame:
    """Seconds of each engine on one graph, as run rows."""
    p, rows = _problem(spark, d, g), []
    theta = None
    for e in engines:
        t = time.time()
        if e == "serial":
            theta = baselines.serial_reference([(r.src, r.dst, r.p31) for r in p.edges.collect()], k, eps)["drawn"]
        elif e == "compact":
            size = theta or solve.influence_max(p, k, eps).drawn
            t = time.time()
            baselines.serial_compact(reverse.csr_of(p.edges, p.nodes), k, size)
        elif e == "local":
            baselines.local_parallel(p, k, eps)
        elif e == "distributed":
            baselines.distributed(graphs.BUILDERS[g](spark, d), k, eps)
        else:
            solve.influence_max(p, k, eps)
        workers = 1 if e in ("serial", "compact") else spark.sparkContext.defaultParallelism
        rows.append((f"{g}-{e}-{eps}", g, "ic", eps, k, e, workers, "total", time.time() - t))
    return measures.run_rows(spark, rows)


query("w02_comparison_loose")(lambda s, d: measures.speedup(comparison(s, d, 0.5, 10, ("serial", "compact", "local", "batched", "distributed")), "serial"))
query("w03_comparison_tight")(lambda s, d: measures.speedup(comparison(s, d, 0.13, 20, ("compact", "batched", "distributed"), "g5"), "compact"))


@query("w04_quality")
def w04(spark, d):
    """Twice the seeds at the tighter guarantee, and what that costs in samples."""
    p, rows = _problem(spark, d, "g5"), []
    for eps, k in ((0.5, 10), (0.13, 20)):
        r = solve.influence_max(p, k, eps)
        rows.append((eps, k, round(bounds.guarantee(eps), 6), r.theta, r.drawn, round(r.influence, 4)))
    return spark.createDataFrame(rows, "eps double, k int, factor double, theta long, drawn long, influence double")


@query("w05_hill_climbing")
def w05(spark, d):
    """Hill climbing with 1,000 simulations a candidate against the solver, on uniform weights: seeds, spread on fresh worlds,
    seconds, simulations it would need."""
    p, rows = _problem(spark, d, "g4", scheme="uniform_random"), []
    k, eps = 5, 0.13
    for name, f in (("lazy_hill_climbing", lambda: baselines.hill_climb(p.edges, p.nodes, k, "ic", 1000, lazy=True)), ("adaptive_solver", lambda: solve.influence_max(p, k, eps).seeds)):
        t = time.time()
        seeds = f().select("node").persist()
        seeds.count()
        s = time.time() - t
        rows.append((name, ",".join(str(r.node) for r in seeds.collect()), baselines.spread_of(p, seeds, 300), round(s, 3), bounds.hill_climb_runs(p.n, k, eps, p.n)))
    return spark.createDataFrame(rows, "method string, seeds string, spread double, seconds double, runs_for_guarantee double")


def selection_engines(spark: SparkSession, d: str, model: str, names: tuple[str, ...], engines: tuple[str, ...], k: int = 5, eps: float = 0.5) -> DataFrame:
    """Seconds of each selection engine on each graph by phase, the share of the final selection, whether the engine was the
    fastest on its graph, and its seeds, which are the same for all. The resident tier holds 5,000 members."""
    rows = []
    for g in names:
        p = _problem(spark, d, g, model)
        p.draw(0, 8).count()  # the first run pays for the broadcast
        runs = {e: solve.influence_max(p, k, eps, engine=e, resident_members=5_000) for e in engines}
        best = min(runs, key=lambda e: sum(runs[e].seconds.values()))
        for e, run in runs.items():
            total = sum(run.seconds.values())
            seeds = ",".join(str(r.node) for r in run.seeds.orderBy("rank").collect())  # k rows
            rows.append((g, model, eps, k, e, len(run.rounds), run.theta, *(round(run.seconds[x], 3) for x in ("estimate", "sample", "select")), round(run.seconds["select"] / max(total, 1e-9), 3), e == best, seeds))
    return spark.createDataFrame(rows, "graph string, model string, eps double, k int, engine string, rounds int, theta long, estimate_s double, sample_s double, select_s double, select_share double, fastest boolean, seeds string")


query("w06_w07_selection_ic")(lambda s, d: selection_engines(s, d, "ic", ("g1", "g4", "g5", "g6"), ("tiers", "sql", "batched")))
query("w09_selection_lt")(lambda s, d: selection_engines(s, d, "lt", ("g4", "g5"), ("tiers", "sql", "batched")))


@query("w06_lane_mix", oracle.rr("g1", 400) + ", h AS (SELECT count(*) AS members, CAST(sum(sid * 31 + node) AS BIGINT) AS mark FROM rr) SELECT share, members, mark FROM h, (SELECT unnest(CAST([0.0, 0.25, 0.5, 1.0] AS DOUBLE[])) AS share)")
def w06_lanes(spark, d):
    """Scalar and vector lanes in any proportion give the same sets; share 0 is the vector lane alone, 1 the scalar one."""
    r, rows = _problem(spark, d, "g1").replica, []
    for share in (0.0, 0.25, 0.5, 1.0):
        x = r.mixed(0, 400, share).agg(F.count("*").alias("m"), F.sum(F.col("sid") * 31 + F.col("node")).alias("h")).first()
        rows.append((share, x.m, x.h))
    return spark.createDataFrame(rows, "share double, members long, mark long")


def strong_scaling(spark: SparkSession, d: str, model: str, g: str, k: int, eps: float, tasks: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """Whole runs with as many tasks in each stage as workers are to be used: seconds by phase, rounds, samples, members merged
    by the counts, and how much faster than with the fewest tasks."""
    p, rows, first = _problem(spark, d, g, model), [], None
    p.draw(0, 8).count()  # the first run pays for the broadcast
    was = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        for n in tasks:
            spark.conf.set("spark.sql.shuffle.partitions", n)
            p.tasks = n
            t = time.time()
            run = solve.influence_max(p, k, eps)
            total = time.time() - t
            first = first or total
            merged = measures.comm(p.draw(0, run.drawn), k).first().merged_rows
            rows.append((g, model, eps, k, n, len(run.rounds), run.drawn, *(round(run.seconds[x], 3) for x in ("estimate", "sample", "select")), merged, round(total, 3), round(first / total, 3)))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", was)
    return spark.createDataFrame(rows, "graph string, model string, eps double, k int, tasks int, rounds int, drawn long, estimate_s double, sample_s double, select_s double, merged_rows long, total_s double, scaling double")


query("w08_scaling_ic")(lambda s, d: strong_scaling(s, d, "ic", "g5", 10, 0.13))
query("w10_scaling_lt")(lambda s, d: strong_scaling(s, d, "lt", "g5", 10, 0.13))


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


_SIZES = ", z AS (SELECT count(*) AS size FROM rr GROUP BY sid)"
_MEAN = "round(avg(size), 4) AS mean, max(size) AS largest, round(100 * avg(CAST(size < 10 AS INTEGER)), 4) AS below_ten"
_W11 = _union([f"{oracle.rr('g1', 1500, 'lt', x)}{_SIZES} SELECT '{x}' AS mass, CAST(cap AS INTEGER) AS cap, {_MEAN}, round(100 * avg(CAST(size > cap AS INTEGER)), 4) AS above_cap FROM z, (SELECT unnest([2, 4, 8, 16]) AS cap) GROUP BY cap" for x in ("full_mass", "random_mass", "fixed_mass")])
_W12 = _union([f"{oracle.rr('g1', 200, 'ic', x)}{_SIZES} SELECT '{x}' AS weights, count(*) AS sets, {_MEAN} FROM z" for x in ("uniform_random", "constant", "inverse_indegree", "three_level")])
_W13 = _union([f"{oracle.rr('g1', n)}{_SIZES}, t AS (SELECT count(*) AS theta, CAST(sum(size) AS BIGINT) AS members, (SELECT count(*) FROM nodes) AS n FROM z) SELECT theta, members, members * 16 AS long_bytes, members * 8 + theta * 16 AS list_bytes, theta * (n + 8) AS mask_bytes, theta * n AS worst_members FROM t" for n in (500, 1000, 2000)])


@query("w11_lt_sizes_by_cap", _W11)
def w11(spark, d):
    """Set sizes under three mass rules, and the share beyond caps of 2 to 16."""
    out = None
    for scheme in ("full_mass", "random_mass", "fixed_mass"):
        rr = _problem(spark, d, "g1", "lt", scheme).draw(0, 1500).persist()
        for cap in (2, 4, 8, 16):
            s = measures.size_shares(rr, cap).select(F.lit(scheme).alias("mass"), F.lit(cap).alias("cap"), "mean", "largest", "below_ten", "above_cap")
            out = s if out is None else out.unionByName(s)
    return out


@query("w12_ic_sizes", _W12)
def w12(spark, d):
    out = None
    for scheme in ("uniform_random", "constant", "inverse_indegree", "three_level"):
        s = measures.size_shares(_problem(spark, d, "g1", "ic", scheme).draw(0, 200)).select(F.lit(scheme).alias("weights"), "sets", "mean", "largest", "below_ten")
        out = s if out is None else out.unionByName(s)
    return out


@query("w13_memory_growth", _W13)
def w13(spark, d):
    """Members and bytes against the number of samples."""
    p, out = _problem(spark, d, "g1"), None
    for theta in (500, 1000, 2000):
        s = measures.footprint(p.draw(0, theta), p.n)
        out = s if out is None else out.unionByName(s)
    return out


query("w14_rounds_by_model")(lambda s, d: s.createDataFrame([(g, m, len(solve.influence_max(_problem(s, d, g, m), 10, 0.5).rounds)) for g in ("g4", "g5") for m in ("ic", "lt")], "graph string, model string, rounds int"))


def _marks(model: str, modes: list[tuple[str, int]]) -> str:
    rows = ", ".join(f"('{m}', {n})" for m, n in modes)
    return f"{oracle.rr('g5', 300, model)}, h AS (SELECT count(*) AS members, CAST(sum(sid * 31 + node) AS BIGINT) AS mark FROM rr) SELECT '{model}' AS model, mode, CAST(tasks AS INTEGER) AS tasks, members, mark FROM h, (VALUES {rows}) t(mode, tasks)"


_MODES = [("batch", 1), ("batch", 2), ("batch", 7), ("join", 0)]


@query("w15_reproducibility", _union([_marks("ic", [*_MODES, ("mixed", 0)]), _marks("lt", _MODES)]))
def w15(spark, d):
    """The same sets from any number of tasks, from joins and from mixed lanes."""
    rows = []
    for model in ("ic", "lt"):
        p = _problem(spark, d, "g5", model)
        runs = [("batch", n, (p.replica.ic if model == "ic" else p.replica.lt)(0, 300, chunk=-(-300 // n))) for n in (1, 2, 7)]
        runs.append(("join", 0, reverse.sample(p.edges, p.nodes, 0, 300, model, "join")))
        if model == "ic":
            runs.append(("mixed", 0, p.replica.mixed(0, 300, 0.25)))
        for mode, n, rr in runs:
            x = rr.agg(F.count("*").alias("m"), F.sum(F.col("sid") * 31 + F.col("node")).alias("h")).first()
            rows.append((model, mode, n, x.m, x.h))
    return spark.createDataFrame(rows, "model string, mode string, tasks int, members long, mark long")


@query("w16_update_schemes")
def w16(spark, d):
    """Members examined by rebuilding, by decrementing and by the smaller of both; passes of batched picks."""
    rr = _problem(spark, d, "g1").draw(0, 600).persist()
    log: list[dict] = []
    cover.greedy(rr, 8, "adaptive", log=log)
    batched: list[dict] = []
    cover.greedy_batched(rr, 8, log=batched)
    total = lambda f: sum(map(f, log))
    return spark.createDataFrame([("rebuild", total(lambda x: x["rebuild"])), ("decrement", total(lambda x: x["decrement"])), ("adaptive", total(lambda x: min(x["rebuild"], x["decrement"]))), ("batched_passes", batched[-1]["passes"])], "scheme string, examined long")


@query("w17_scheduling")
def w17(spark, d):
    """Members a task for one task a core and for chunks of several sizes."""
    p, out = _problem(spark, d, "g1"), None
    for name, chunk in (("static", 250), ("chunk_100", 100), ("chunk_25", 25)):
        s = measures.balance(p.replica.ic(0, 1000, chunk=chunk)).select(F.lit(name).alias("schedule"), "tasks", "largest", "imbalance")
        out = s if out is None else out.unionByName(s)
    return out


@query("w18_models_compared")
def w18(spark, d):
    """Seeds of one model judged under the other."""
    rows, seeds, ps = [], {}, {m: _problem(spark, d, "g4", m) for m in ("ic", "lt")}
    for m, p in ps.items():
        seeds[m] = solve.influence_max(p, 5, 0.5).seeds.select("node").persist()
    for chosen in seeds:
        for judge, p in ps.items():
            rows.append((chosen, judge, baselines.spread_of(p, seeds[chosen], 100)))
    return spark.createDataFrame(rows, "seeds_from string, judged_under string, spread double")


@query("w19_segment", oracle.greedy(oracle.rr("g1", 200, "ic", None, "WHERE node IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')"), 3))
def w19(spark, d):
    """Seeds that reach one market segment."""
    p = _problem(spark, d, "g1")
    seg = table(spark, d, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("node"))
    some = graphs.dense_index(p.nodes.select("node").join(seg, "node", "left_semi"))
    rr = reverse.ic_join(p.edges, reverse.roots(some, 0, 200)).select("sid", "node")
    return cover.greedy_batched(rr, 3)


@query("heuristics_compared")
def heuristics(spark, d):
    """Spread of the solver's seeds against degree and random seeds, on fresh worlds."""
    arcs = graphs.vector_knn(spark, d).persist()
    p = solve.problem(arcs, "ic")
    every = {"adaptive_solver": solve.influence_max(p, 5, 0.5).seeds, "top_degree": baselines.top_degree(arcs, 5), "degree_discount": baselines.degree_discount(arcs, 5), "random": baselines.random_seeds(p.nodes, 5)}
    return spark.createDataFrame([(n, baselines.spread_of(p, s.select("node"), 100)) for n, s in every.items()], "method string, spread double")


@query("leapfrog_balance")
def leapfrog_balance(spark, d):
    """With rotation, every worker consumes every sub-sequence equally often."""
    rows = [(w, lane, sum(1 for v in range(12) if (w + v) % 4 == lane)) for w in range(4) for lane in range(4)]
    firsts = [int(coins.leapfrog(1, 4, w, 1, rotate=1)[0]) == int(coins.leapfrog(1, 4, (w + 1) % 4, 1)[0]) for w in range(4)]
    return spark.createDataFrame([(*r, all(firsts)) for r in rows], "worker int, lane int, visits int, shifted boolean")


