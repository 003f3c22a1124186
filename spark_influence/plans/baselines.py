"""What the solver is compared with: serial solvers, local and distributed engines, hill climbing and cheap heuristics."""

from __future__ import annotations


import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import coins
from ..operators import kernels
from ..operators import reverse
from ..operators.diffusion import Forward, activate
from . import bounds
from .solve import Problem, Run, influence_max


def serial_reference(edges: list[tuple], k: int, eps: float, seed: int = coins.SEED, model: str = "ic") -> dict:
    """The solver in plain Python, one thread, no Spark: arcs (src, dst, p31), or (src, dst, lo31, hi31) for LT, in, the golden result out."""
    nodes = sorted({x for e in edges for x in e[:2]})
    n, into = len(nodes), {}
    for a, b, *p in edges:  # an LT coin belongs to the node
        into.setdefault(b, []).append((a, *p, coins.edge_key_int(b, 0) if model == "lt" else coins.edge_key_int(a, b)))
    origin, tag = coins.edge_key_int(0, 0), coins.TAG_LT if model == "lt" else coins.TAG_IC

    def sample(sid: int) -> set[int]:
        root = nodes[coins.toss_int(coins.sample_key_int(sid, coins.TAG_ROOT, seed), origin) % n]
        seen, todo, key = {root}, [root], coins.sample_key_int(sid, tag, seed)
        while todo:
            v = todo.pop()
            if model == "lt":  # one in-arc at most
                arcs = into.get(v, ())
                c = coins.toss_int(key, arcs[0][3]) if arcs else 0
                todo = [u for u, lo, hi, _ in arcs if lo <= c < hi and u not in seen]
                seen.update(todo)
                continue
            for u, p, e in into.get(v, ()):
                if u not in seen and coins.toss_int(key, e) < p:
                    seen.add(u)
                    todo.append(u)
        return seen

    def select(sets: list[set[int]]) -> tuple[list[tuple[int, int]], int]:
        alive, picks = list(sets), []
        for _ in range(min(k, n)):
            count: dict[int, int] = {}
            for s in alive:
                for v in s:
                    count[v] = count.get(v, 0) + 1
            if not count:
                break
            v = min(count, key=lambda x: (-count[x], x))
            picks.append((v, count[v]))
            alive = [s for s in alive if v not in s]
        return picks, len(sets) - len(alive)

    sets: list[set[int]] = []
    lb, rounds = 1.0, 0
    for _, x, size in bounds.schedule(n, k, eps):
        rounds += 1
        sets += [sample(i) for i in range(len(sets), size)]
        found = bounds.lower_bound(n, select(sets)[1] / size, x, eps)
        if found is not None:
            lb = found
            break
    theta = bounds.theta(n, k, eps, lb)
    sets += [sample(i) for i in range(len(sets), theta)]
    picks, covered = select(sets)
    return {"seeds": picks, "theta": theta, "drawn": len(sets), "rounds": rounds, "influence": n * covered / len(sets)}


def serial_compact(g: kernels.Csr, k: int, theta: int, seed: int = coins.SEED, model: str = "ic", cells: int = reverse.MAP_CELLS) -> list[tuple[int, int]]:
    """Sampling and selection over NumPy arrays in one thread, samples by blocks of at most ``cells`` cells of the visited map."""
    rows, ats, per = [], [], max(1, cells // max(g.n, 1))
    for lo in range(0, theta, per):
        sids = np.arange(lo, min(theta, lo + per))
        visit = kernels.visit_ic if model == "ic" else kernels.walk_lt
        row, at, _, _ = visit(g, sids, coins.coin_np(sids, 0, 0, coins.TAG_ROOT, seed) % g.n, seed)
        rows.append(row + lo)
        ats.append(at)
    row, at = np.concatenate(rows), np.concatenate(ats)
    alive, picks = np.ones(theta, bool), []
    for _ in range(min(k, g.n)):
        count = np.bincount(at[alive[row]], minlength=g.n)
        v = int(count.argmax())
        if not count[v]:
            break
        picks.append((int(g.nodes[v]), int(count[v])))
        alive[row[at == v]] = False
    return picks


def local_parallel(p: Problem, k: int, eps: float) -> Run:
    """Shared-memory role: batch kernels over a replicated graph on the session's cores."""
    return influence_max(p, k, eps, engine="sql")


def distributed(arcs: DataFrame, k: int, eps: float, model: str = "ic") -> Run:
    """Distributed role: the graph is not replicated, sets come from frontier joins and counts from SQL aggregation."""
    from .solve import problem

    return influence_max(problem(arcs, model, mode="join"), k, eps, engine="sql")


def hill_climb(edges: DataFrame, nodes: DataFrame, k: int, model: str = "ic", sims: int = 100, lazy: bool = False, seed: int = coins.SEED, log: list | None = None) -> DataFrame:
    """Monte-Carlo greedy: ``rank, node, gain``; every pick is the node of the largest mean extra spread, ties to the smaller.

    All candidates of a pick are simulated in one job on common worlds, so gains are exact on the sampled worlds and
    ``lazy`` (recount only what an old gain lets hope) finds the same seeds.
    """
    spark = edges.sparkSession
    chosen: list[int] = []
    base, gains, rows = 0.0, {}, []
    every = [r.node for r in nodes.select("node").orderBy("node").collect()]  # candidates of a small graph

    forward = Forward(edges) if model == "ic" and reverse.replicable(edges) else None

    def means(cand: list[int]) -> dict[int, float]:
        if forward is not None:
            return {cand[r.grp]: r.active / sims for r in forward.gains(chosen, cand, sims, seed).collect()}
        # simulation number = candidate position * sims + s, keyed by s so that worlds are common
        seeds = spark.createDataFrame([(i, v) for i, c in enumerate(cand) for v in [*chosen, c]], "cand long, node long").distinct()
        out = _simulate(edges, seeds, model, sims, seed).groupBy("cand").agg((F.count("*") / F.lit(sims)).alias("m")).collect()
        return {cand[r.cand]: r.m for r in out}

    for rank in range(1, min(k, len(every)) + 1):
        left = [v for v in every if v not in chosen]
        if lazy and gains:
            known: dict[int, float] = {}
            ask = []
            while True:
                order = sorted(left, key=lambda v: (-known.get(v, gains[v]), v))
                if order[0] in known:
                    break
                ask = [v for v in order if v not in known][: max(8, len(left) // 20, 2 * len(ask))]  # few jobs also where every gain has fallen
                for v, m in means(ask).items():
                    known[v] = m - base
            gains |= known
            if log is not None:
                log.append({"rank": rank, "simulated": len(known)})
            best = order[0]
        else:
            gains = {v: m - base for v, m in means(left).items()}
            if log is not None:
                log.append({"rank": rank, "simulated": len(left)})
            best = min(gains, key=lambda v: (-round(gains[v], 9), v))
        chosen.append(best)
        rows.append((rank, best, round(gains[best], 6)))
        base += gains.pop(best)
    return spark.createDataFrame(rows, "rank int, node long, gain double")


def _simulate(edges: DataFrame, seeds: DataFrame, model: str, sims: int, seed: int) -> DataFrame:
    """``cand, sim, node`` active in simulation ``sim`` from the seeds of each candidate set."""
    from ..plans.loops import frontier

    tag = coins.TAG_IC if model == "ic" else coins.TAG_LT
    spark = edges.sparkSession
    s = spark.range(sims).select(F.col("id").alias("sim"), coins.sample_key(F.col("id"), tag, seed).alias("skey"))
    init = seeds.crossJoin(F.broadcast(s))
    if model == "ic":
        arcs = edges.select(F.col("src").alias("node"), "dst", "p31", "ekey")
        win = coins.toss(F.col("skey"), F.col("ekey")) < F.col("p31")
    else:
        from ..sources.storage import materialise

        arcs = materialise(edges.select(F.col("src").alias("node"), "dst", "lo31", "hi31", coins.edge_key(F.col("dst"), 0).alias("ekey")), "lt")
        c = coins.toss(F.col("skey"), F.col("ekey"))
        win = (F.col("lo31") <= c) & (c < F.col("hi31"))
    step = lambda f, v, r: f.join(arcs, "node").where(win).select("cand", F.col("dst").alias("node"), "sim", "skey")
    return frontier(init, step, ["cand", "node", "sim"])


def top_degree(arcs: DataFrame, k: int) -> DataFrame:
    """``rank, node, degree``: the most out-arcs."""
    top = arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "node").limit(k)
    return top.select(F.row_number().over(Window.orderBy(F.desc("degree"), "node")).alias("rank"), "node", "degree")  # k rows


def degree_discount(arcs: DataFrame, k: int, p: float = 0.01) -> DataFrame:
    """``rank, node, score``: degree less what chosen neighbours already cover, recomputed a pick at a time."""
    spark = arcs.sparkSession
    degree = arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("d")).persist()
    picks: list[tuple[int, int, float]] = []
    for rank in range(1, k + 1):
        chosen = [x[1] for x in picks]
        t = arcs.where(F.col("src").isin(chosen)).groupBy(F.col("dst").alias("node")).agg(F.countDistinct("src").alias("t")) if chosen else spark.createDataFrame([], "node long, t long")
        score = F.round(F.col("d") - 2 * F.col("t") - (F.col("d") - F.col("t")) * F.col("t") * p, 6)
        scored = degree.join(t, "node", "left").fillna(0, ["t"])
        scored = scored.where(~F.col("node").isin(chosen)) if chosen else scored
        best = scored.select("node", score.alias("s")).orderBy(F.desc("s"), "node").first()
        if best is None:
            break
        picks.append((rank, best.node, float(best.s)))
    return spark.createDataFrame(picks, "rank int, node long, score double")


def random_seeds(nodes: DataFrame, k: int, seed: int = coins.SEED) -> DataFrame:
    """``k`` nodes in the order of their coins."""
    c = coins.coin_col(0, F.col("node"), F.lit(0), coins.TAG_ROOT, seed)
    return nodes.select("node", c.alias("c")).orderBy("c", "node").limit(k).select("node")


def spread_of(p: Problem, seeds: DataFrame, sims: int = 100, seed: int = 7) -> float:
    """Mean simulated spread of seeds, with worlds other than those that were sampled."""
    n = activate(p.edges, seeds, p.model, sims, seed).count()
    return n / sims


