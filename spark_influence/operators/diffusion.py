"""Forward diffusion: independent cascades, linear thresholds in three forms, and spread estimates."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import coins
from ..plans.loops import frontier
from ..sources.storage import materialise
from . import kernels, reverse


def _start(seeds: DataFrame, sims: int, tag: int, seed: int) -> DataFrame:
    spark = seeds.sparkSession
    s = spark.range(sims).select(F.col("id").alias("sim"), coins.sample_key(F.col("id"), tag, seed).alias("skey"))
    return s.crossJoin(F.broadcast(seeds.select("node").distinct())).select("sim", "node", "skey", F.lit(0).alias("step"))  # k seeds a simulation


class Forward:
    """A broadcast graph with its arcs turned round, for cascades inside tasks; its size has been checked by the caller."""

    def __init__(self, edges: DataFrame):
        e = edges.select("src", "dst", "p31", "ekey").toArrow()
        src, dst, p31, ekey = (e[c].to_numpy().astype(np.int64) for c in ("src", "dst", "p31", "ekey"))
        self.spark = edges.sparkSession
        g = kernels.build(dst, src, np.unique(np.concatenate([src, dst])), p31=p31, ekey=ekey)
        self.shared = self.spark.sparkContext.broadcast(g)

    def cascades(self, groups: list[list[int]], sims: int, seed: int = coins.SEED, max_steps: int | None = None, count: bool = False) -> DataFrame:
        """``grp, sim, node, step`` of every group of seeds in the worlds 0..sims-1; with ``count`` only ``grp, sim, active``."""
        shared, total = self.shared, len(groups) * sims

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            per = max(1, reverse.MAP_CELLS // max(g.n, 1))
            known = [[x for x in sorted(set(own)) if g.n and (i := np.searchsorted(g.nodes, x)) < g.n and g.nodes[i] == x] for own in groups]
            alone = [sorted(set(own) - set(k)) for own, k in zip(groups, known)]  # seeds without arcs activate themselves only
            for b in batches:
                ids = b.column(0).to_numpy().astype(np.int64)
                for lo in range(0, len(ids), per):
                    of, sim = ids[lo : lo + per] // sims, ids[lo : lo + per] % sims
                    row = np.repeat(np.arange(len(of)), [len(known[x]) for x in of])
                    at = np.searchsorted(g.nodes, np.array([x for f in of for x in known[f]], np.int64))
                    row, at, depth, _ = kernels.visit_ic(g, sim, None, seed, max_depth=max_steps, starts=(row, at))
                    if count:
                        active = np.bincount(row, minlength=len(of)) + np.array([len(alone[x]) for x in of], np.int64)
                        yield pa.RecordBatch.from_arrays([pa.array(of), pa.array(sim), pa.array(active.astype(np.int64))], ["grp", "sim", "active"])
                        continue
                    more = [(i, x) for i, f in enumerate(of) for x in alone[f]]
                    rows = np.concatenate([row, np.array([i for i, _ in more], np.int64)])
                    nodes = np.concatenate([g.nodes[at], np.array([x for _, x in more], np.int64)])
                    steps = np.concatenate([depth, np.zeros(len(more), np.int32)])
                    yield pa.RecordBatch.from_arrays([pa.array(of[rows]), pa.array(sim[rows]), pa.array(nodes), pa.array(steps)], ["grp", "sim", "node", "step"])

        ids = self.spark.range(0, total, 1, max(1, min(total, 4 * self.spark.sparkContext.defaultParallelism)))
        return ids.mapInArrow(run, "grp long, sim long, active long" if count else "grp long, sim long, node long, step int")


    def gains(self, chosen: list[int], cand: list[int], sims: int, seed: int = coins.SEED) -> DataFrame:
        """``grp, active``: nodes that candidate number ``grp`` and ``chosen`` activate together, added up over the worlds 0..sims-1.

        A task searches a world once for all candidates rather than once for each.
        """
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            place = {int(x): i for i, x in enumerate(g.nodes)}
            known, lone = np.array([place[x] for x in chosen if x in place], np.int64), {x for x in chosen if x not in place}
            inside = np.array([i for i, x in enumerate(cand) if x in place], np.int64)
            at = np.array([place[cand[i]] for i in inside] + known[:1].tolist(), np.int64)  # the last tells what chosen reaches alone
            total = np.zeros(len(cand), np.int64)
            for b in batches:
                for sim in b.column(0).to_pylist():
                    n = kernels.reach(g, sim, known, at, seed)
                    alone = int(n[-1]) if len(known) else 0
                    total += alone + len(lone)  # seeds without arcs activate themselves only
                    total[inside] += n[: len(inside)] - alone
                    total += np.array([x not in place and x not in lone for x in cand], np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cand))), pa.array(total)], ["grp", "active"])

        ids = self.spark.range(0, sims, 1, max(1, min(sims, 4 * self.spark.sparkContext.defaultParallelism)))
        return ids.mapInArrow(run, "grp long, active long").groupBy("grp").agg(F.sum("active").alias("active"))


def cascade(edges: DataFrame, seeds: DataFrame, sims: int, seed: int = coins.SEED, max_steps: int | None = None, mode: str = "auto") -> DataFrame:
    """IC: ``sim, node, step``. A node activated in one step tries each of its arcs once in the next.

    A graph that can be replicated is run in tasks (``batch``), any other by frontier joins (``join``); the worlds are the same.
    """
    if mode == "batch" or (mode == "auto" and reverse.replicable(edges)):
        own = [r.node for r in seeds.select("node").distinct().collect()]  # k seeds
        return Forward(edges).cascades([own], sims, seed, max_steps).select("sim", "node", "step")
    arcs = edges.select(F.col("src").alias("node"), "dst", "p31", "ekey").where("p31 > 0")

    def step(front: DataFrame, visited: DataFrame, r: int) -> DataFrame:
        tried = front.select("sim", "node", "skey").join(arcs, "node").where(coins.toss(F.col("skey"), F.col("ekey")) < F.col("p31"))
        return tried.select("sim", F.col("dst").alias("node"), "skey", F.lit(r).alias("step"))

    return frontier(_start(seeds, sims, coins.TAG_IC, seed), step, ["sim", "node"], max_steps).select("sim", "node", "step")


def threshold(lt_edges: DataFrame, seeds: DataFrame, sims: int, seed: int = coins.SEED, mode: str = "incremental", strict: bool = True, max_steps: int = 10_000) -> DataFrame:
    """LT: ``sim, node, step``. A node is active once the weight of its active in-neighbours exceeds its threshold.

    ``incremental`` adds the weight of the newly active to running sums; ``sweep`` sums over all active
    in-neighbours every step; ``live_edge`` lets each node pick one in-arc at most and follows those, which is equal
    in distribution though not sample by sample. ``strict=False`` lets a sum equal to the threshold suffice.
    """
    start = _start(seeds, sims, coins.TAG_THRESHOLD, seed)
    key = coins.edge_key(F.col("node"), 0)
    arcs = materialise(lt_edges.select(F.col("src").alias("from"), F.col("dst").alias("node"), (F.col("hi31") - F.col("lo31")).alias("w"), "lo31", "hi31").withColumn("nkey", key), "lt")
    passes = (lambda w, t: w > t) if strict else (lambda w, t: w >= t)
    if mode == "live_edge":
        start = _start(seeds, sims, coins.TAG_LT, seed)

        def follow(front: DataFrame, visited: DataFrame, r: int) -> DataFrame:
            c = coins.toss(F.col("skey"), F.col("nkey"))
            tried = front.select("sim", F.col("node").alias("from"), "skey").join(arcs, "from").where((F.col("lo31") <= c) & (c < F.col("hi31")))
            return tried.select("sim", "node", "skey", F.lit(r).alias("step"))

        return frontier(start, follow, ["sim", "node"], max_steps).select("sim", "node", "step")

    if mode == "sweep":
        def again(front: DataFrame, visited: DataFrame, r: int) -> DataFrame:
            sums = visited.select("sim", F.col("node").alias("from"), "skey").join(arcs, "from").groupBy("sim", "node", "skey", "nkey").agg(F.sum("w").alias("w"))
            won = sums.where(passes(F.col("w"), coins.toss(F.col("skey"), F.col("nkey"))))
            return won.select("sim", "node", "skey", F.lit(r).alias("step"))

        return frontier(start, again, ["sim", "node"], max_steps).select("sim", "node", "step")

    active = front = materialise(start, "active")
    sums = None
    for r in range(1, max_steps + 1):
        new = front.select("sim", F.col("node").alias("from"), "skey").join(arcs, "from").groupBy("sim", "node", "skey", "nkey").agg(F.sum("w").alias("w"))
        sums = materialise(new if sums is None else sums.unionByName(new).groupBy("sim", "node", "skey", "nkey").agg(F.sum("w").alias("w")), "sums")
        won = sums.where(passes(F.col("w"), coins.toss(F.col("skey"), F.col("nkey")))).join(active.select("sim", "node"), ["sim", "node"], "left_anti")
        front = materialise(won.select("sim", "node", "skey", F.lit(r).alias("step")), "front")
        if front.limit(1).count() == 0:
            break
        active = materialise(active.unionByName(front), "active")
    return active.select("sim", "node", "step")


def activate(edges: DataFrame, seeds: DataFrame, model: str, sims: int, seed: int = coins.SEED) -> DataFrame:
    return cascade(edges, seeds, sims, seed) if model == "ic" else threshold(edges, seeds, sims, seed, "live_edge")


def spread(edges: DataFrame, seeds: DataFrame, model: str = "ic", sims: int = 200, seed: int = coins.SEED) -> DataFrame:
    """``mean, stderr, sims`` of the number of active nodes."""
    per = activate(edges, seeds, model, sims, seed).groupBy("sim").agg(F.count("*").alias("c"))
    return per.agg(F.round(F.avg("c"), 6).alias("mean"), F.round(F.stddev_samp("c") / F.sqrt(F.count("*")), 6).alias("stderr"), F.count("*").alias("sims"))


def steps(activation: DataFrame) -> DataFrame:
    """``sim, steps`` until nothing more is activated."""
    return activation.groupBy("sim").agg(F.max("step").alias("steps"))


