"""Exact answers on tiny graphs by enumerating live-edge worlds, node sets and coverages."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce
from itertools import combinations, product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.coins import M


def _reach(live: Iterable[tuple[int, int]], seeds: Iterable[int]) -> int:
    live, seen = list(live), set(seeds)
    grown = True
    while grown:
        new = {b for a, b in live if a in seen} - seen
        seen |= new
        grown = bool(new)
    return len(seen)


def worlds(edges: list[tuple[int, int, float]], model: str) -> Iterable[tuple[float, list[tuple[int, int]]]]:
    """Every live-edge world with its probability: each arc there or not, or one in-arc at most a node."""
    if model == "ic":
        for bits in product((0, 1), repeat=len(edges)):
            pr = 1.0
            for (_, _, p), b in zip(edges, bits):
                pr *= p if b else 1 - p
            if pr:
                yield pr, [(a, c) for (a, c, _), b in zip(edges, bits) if b]
    else:
        into: dict[int, list[tuple[int, float]]] = {}
        for a, b, p in edges:
            into.setdefault(b, []).append((a, p))
        options = [[(None, 1 - sum(p for _, p in v)), *((a, p) for a, p in v)] for v in into.values()]
        for pick in product(*options):
            pr = reduce(lambda x, y: x * y[1], pick, 1.0)
            if pr > 0:
                yield pr, [(a, b) for b, (a, _) in zip(into, pick) if a is not None]


def spread_of(edges: list[tuple[int, int, float]], seeds: Iterable[int], model: str = "ic") -> float:
    """The exact expected number of active nodes; at most 16 arcs under IC."""
    return sum(pr * _reach(live, seeds) for pr, live in worlds([e for e in edges if e[0] != e[1]], model))


def best_seeds(edges: list[tuple[int, int, float]], k: int, model: str = "ic") -> tuple[tuple[int, ...], float]:
    nodes = sorted({x for a, b, _ in edges for x in (a, b)})
    return min(((s, spread_of(edges, s, model)) for s in combinations(nodes, k)), key=lambda t: (-round(t[1], 12), t[0]))


def ratio(edges: list[tuple[int, int, float]], seeds: Iterable[int], model: str = "ic") -> float:
    """The exact spread of seeds over that of the best seeds of their number."""
    own = list(seeds)
    return spread_of(edges, own, model) / best_seeds(edges, len(own), model)[1]


def spread(edges: DataFrame, seeds: DataFrame) -> DataFrame:
    """Exact IC spread as a DataFrame: worlds by bit pattern crossed with arcs, closed over, weighted.

    ``edges(src, dst, p31)`` of at most 16 arcs; the closure takes as many joins as there are nodes.
    """
    spark = edges.sparkSession
    rows = edges.orderBy("src", "dst").select("src", "dst", "p31").collect()
    m = len(rows)
    if m > 16:
        raise ValueError("too many arcs to enumerate")
    arcs = spark.createDataFrame([(i, r.src, r.dst, r.p31 / M) for i, r in enumerate(rows)], "i int, src long, dst long, p double")
    w = spark.range(2**m).withColumnRenamed("id", "world")
    bits = w.crossJoin(F.broadcast(arcs)).withColumn("on", F.expr("shiftright(world, i) & 1") == 1)
    weight = bits.groupBy("world").agg(F.product(F.when(F.col("on"), F.col("p")).otherwise(1 - F.col("p"))).alias("pr"))
    live = bits.where("on").select("world", "src", "dst")
    seen = w.crossJoin(F.broadcast(seeds.select("node")))
    for _ in range(len({x for r in rows for x in (r.src, r.dst)})):
        nxt = seen.join(live, (seen.world == live.world) & (seen.node == live.src)).select(seen.world, F.col("dst").alias("node"))
        seen = seen.unionByName(nxt).distinct()
    return seen.groupBy("world").agg(F.count("*").alias("c")).join(weight, "world").agg(F.round(F.sum(F.col("c") * F.col("pr")), 6).alias("spread"))


def best_cover(rr: DataFrame, k: int) -> DataFrame:
    """The best ``k`` nodes by enumeration, ``members, covered``; the smallest combination among equals. For tiny collections."""
    nodes = rr.select("node").distinct()
    combos = nodes.select(F.array("node").alias("members"), F.col("node").alias("last"))
    for _ in range(k - 1):
        combos = combos.join(nodes, nodes.node > combos["last"]).select(F.concat("members", F.array("node")).alias("members"), F.col("node").alias("last"))
    hit = combos.select("members", F.explode("members").alias("node")).join(rr, "node").groupBy("members").agg(F.countDistinct("sid").alias("covered"))
    return hit.orderBy(F.desc("covered"), "members").limit(1)
