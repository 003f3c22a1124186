"""The adaptive reverse-sampling solver: size the sample, draw it, select seeds; and fixed-size reverse sampling."""

from __future__ import annotations

import functools
import time
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import coins
from ..operators import cover, reverse
from ..sources import graphs
from . import bounds


@dataclass
class Problem:
    """A weighted graph, its dense nodes and a diffusion model. The replica is made when first used."""

    edges: DataFrame
    nodes: DataFrame
    model: str
    n: int
    batch: bool = False
    seed: int = coins.SEED
    tasks: int | None = None  # sampling tasks at most; by default small ones that free cores take as they come

    @functools.cached_property
    def replica(self) -> reverse.Replica | None:
        return reverse.Replica(self.edges, self.nodes) if self.batch else None

    def draw(self, first: int, last: int) -> DataFrame:
        if self.batch and self.tasks:
            chunk = max(1, -(-(last - first) // self.tasks))
            return (self.replica.ic if self.model == "ic" else self.replica.lt)(first, last, self.seed, chunk)
        return reverse.sample(self.edges, self.nodes, first, last, self.model, "batch" if self.batch else "join", self.seed, self.replica)


def problem(arcs: DataFrame, model: str = "ic", scheme: str | None = None, nodes: DataFrame | None = None, mode: str = "auto", seed: int = coins.SEED) -> Problem:
    """Weigh ``arcs`` for the model and decide whether the graph is replicated or joined."""
    edges = graphs.weigh(arcs, scheme or "inverse_indegree") if model == "ic" else graphs.lt_intervals(arcs, scheme or "random_mass")
    edges = edges.persist(StorageLevel.MEMORY_AND_DISK)
    dense = graphs.dense_index(graphs.nodes_of(arcs, nodes)).persist(StorageLevel.MEMORY_AND_DISK)
    batch = mode == "batch" or (mode == "auto" and reverse.replicable(edges))
    return Problem(edges, dense, model, dense.count(), batch, seed)


@dataclass
class Run:
    """What a solver did: seeds, sample size, rounds and seconds by phase."""

    seeds: DataFrame
    theta: int
    drawn: int
    covered: int
    influence: float
    lb: float
    rounds: list[tuple[int, float, int, int]] = field(default_factory=list)
    seconds: dict[str, float] = field(default_factory=dict)


def estimate_theta(p: Problem, k: int, eps: float, ell: float = 1.0, clock: dict | None = None, engine: str = "batched", resident_members: int = cover.RESIDENT_MEMBERS) -> tuple[DataFrame, int, int, float, list]:
    """Rounds of sampling and selection until the bound holds: collection, samples drawn, theta, bound and round log."""
    clock = clock if clock is not None else {"sample": 0.0, "select": 0.0}
    rr, drawn, lb, log = None, 0, 1.0, []
    for i, x, size in bounds.schedule(p.n, k, eps, ell):
        t = time.time()
        new = p.draw(drawn, size).persist(StorageLevel.MEMORY_AND_DISK)
        rr = new if rr is None else rr.unionByName(new)
        new.count()
        clock["sample"] += time.time() - t
        drawn, t = size, time.time()
        last = cover.select(rr, k, p.nodes, engine=engine, resident_members=resident_members).agg(F.max("covered").alias("c")).first()
        clock["select"] += time.time() - t
        log.append((i, x, size, int(last.c or 0)))
        found = bounds.lower_bound(p.n, (last.c or 0) / size, x, eps)
        if found is not None:
            lb = found
            break
    return rr, drawn, bounds.theta(p.n, k, eps, lb, ell), lb, log


def influence_max(p: Problem, k: int, eps: float = 0.5, ell: float = 1.0, reuse: bool = True, engine: str = "batched", resident_members: int = cover.RESIDENT_MEMBERS) -> Run:
    """Seeds within 1 - 1/e - eps of the best, with probability at least 1 - n^-ell.

    Samples of the estimation are kept and only what is missing to theta is drawn; when nothing is missing the
    selection runs over all that was drawn. ``reuse=False`` selects on fresh samples, independent of the bound.
    """
    clock = {"estimate": 0.0, "sample": 0.0, "select": 0.0}
    spark = p.nodes.sparkSession
    if p.n == 0:
        return Run(spark.createDataFrame([], cover.SEEDS), 0, 0, 0, 0.0, 0.0, [], clock)
    k = min(k, p.n)
    t = time.time()
    rr, drawn, theta, lb, log = estimate_theta(p, k, eps, ell, {"sample": 0.0, "select": 0.0}, engine, resident_members)
    clock["estimate"] = time.time() - t
    t = time.time()
    if not reuse:
        rr, drawn = p.draw(drawn, drawn + theta), theta
    elif drawn < theta:
        new = p.draw(drawn, theta)
        rr, drawn = (new if rr is None else rr.unionByName(new)), theta
    rr = rr.persist(StorageLevel.MEMORY_AND_DISK)
    rr.count()
    clock["sample"] = time.time() - t
    t = time.time()
    seeds = cover.select(rr, k, p.nodes, engine=engine, resident_members=resident_members)
    covered = int(seeds.agg(F.max("covered").alias("c")).first().c or 0)
    clock["select"] = time.time() - t
    return Run(seeds, theta, drawn, covered, p.n * covered / max(drawn, 1), lb, log, clock)


def reverse_sampling(p: Problem, k: int, theta: int | None = None, edge_budget: int | None = None, step: int = 4096) -> Run:
    """The predecessor: a given number of samples, or as many as examine ``edge_budget`` arcs in order of sid.

    Samples are tried ``step`` at a time until the budget is used up; a graph whose visits examine no arc ends at
    one sample for each arc of the budget.
    """
    t = time.time()
    if theta is None:
        theta, spent = 0, 0
        while theta < edge_budget:
            work = p.replica.work(theta, theta + step).persist(StorageLevel.MEMORY_AND_DISK)
            upto = F.sum("examined").over(Window.orderBy("sid").rowsBetween(Window.unboundedPreceding, 0))  # ``step`` rows
            within = work.select("sid", upto.alias("u")).where(F.col("u") <= edge_budget - spent).count()
            spent += work.agg(F.sum("examined").alias("s")).first().s or 0
            work.unpersist()
            theta += within
            if within < step:
                break
        theta = max(1, theta)
    rr = p.draw(0, theta).persist(StorageLevel.MEMORY_AND_DISK)
    seeds = cover.select(rr, min(k, p.n), p.nodes)
    covered = int(seeds.agg(F.max("covered").alias("c")).first().c or 0)
    return Run(seeds, theta, theta, covered, p.n * covered / theta, 0.0, [], {"total": time.time() - t})
