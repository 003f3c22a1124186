"""Random reverse-reachable sets: distributed frontier joins, batch kernels, capped walks and their recomputation."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import coins
from ..plans.loops import frontier
from ..sources.storage import materialise
from . import kernels

#: A graph is replicated to the workers up to this many arcs (24 bytes each); larger ones are joined.
REPLICATE_ARCS, ARC_BYTES = 40_000_000, 40
#: Cells of the visited map that a batch of visits may take.
MAP_CELLS = 16_000_000
RR = "sid long, node long"


def roots(nodes: DataFrame, first: int, last: int, seed: int = coins.SEED) -> DataFrame:
    """``sid, root`` for samples first..last-1: node number coin(sid) mod n of ``nodes(node, idx)``."""
    spark, n = nodes.sparkSession, nodes.count()
    sids = spark.range(first, last).select(F.col("id").alias("sid"), (coins.coin_col(F.col("id"), 0, 0, coins.TAG_ROOT, seed) % n).alias("idx"))
    return sids.join(nodes, "idx").select("sid", F.col("node").alias("root"))


def plan_chunks(theta: int, chunk: int, cores: int, static: bool = False) -> int:
    """Tasks for ``theta`` visits: many small ones that free cores take as they come, or one a core."""
    return max(1, min(cores, theta) if static else -(-theta // max(1, chunk)))


def csr_of(edges: DataFrame, nodes: DataFrame) -> kernels.Csr:
    """The graph on the driver, for broadcasting; its size has been checked by the caller."""
    cols = [c for c in ("p31", "ekey", "lo31", "hi31") if c in edges.columns]
    e = edges.select("src", "dst", *cols).toArrow()
    ids = np.sort(nodes.select("node").toArrow()["node"].to_numpy().astype(np.int64))
    return kernels.build(e["src"].to_numpy().astype(np.int64), e["dst"].to_numpy().astype(np.int64), ids, **{c: e[c].to_numpy().astype(np.int64) for c in cols})


def replicable(edges: DataFrame, limit: int = REPLICATE_ARCS) -> bool:
    """Whether the arcs fit both the limit and what the session lets the driver collect."""
    most = edges.sparkSession.conf.get("spark.driver.maxResultSize", "1g").lower().rstrip("b")
    size = int(most[:-1] or 0) << {"k": 10, "m": 20, "g": 30, "t": 40}[most[-1]] if most[-1] in "kmgt" else int(most)
    return edges.count() <= (min(limit, size // ARC_BYTES) if size else limit)


class Replica:
    """A broadcast graph and the visits over it; each method is one narrow stage."""

    def __init__(self, edges: DataFrame, nodes: DataFrame):
        self.spark: SparkSession = edges.sparkSession
        g = csr_of(edges, nodes)
        self.n, self.m, self.shared = g.n, g.m, self.spark.sparkContext.broadcast(g)

    def _range(self, first: int, last: int, chunk: int | None) -> DataFrame:
        cores = self.spark.sparkContext.defaultParallelism
        size = chunk or max(1, min(4096, -(-(last - first) // cores)))
        return self.spark.range(first, last, 1, plan_chunks(last - first, size, cores)).withColumnRenamed("id", "sid")

    def ic(self, first: int, last: int, seed: int = coins.SEED, chunk: int | None = None, keep_depth: bool = False, sids: DataFrame | None = None, lane: str = "vector") -> DataFrame:
        """``sid, node`` (and ``depth``). ``lane`` "scalar" visits one sample at a time, "vector" many together."""
        shared, cells = self.shared, 1 if lane == "scalar" else MAP_CELLS

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            per = max(1, cells // max(g.n, 1))
            for b in batches:
                all_sids = b.column(0).to_numpy().astype(np.int64)
                for i in range(0, len(all_sids), per):
                    s = all_sids[i : i + per]
                    row, at, depth, _ = kernels.visit_ic(g, s, coins.coin_np(s, 0, 0, coins.TAG_ROOT, seed) % g.n, seed)
                    cols = [pa.array(s[row]), pa.array(g.nodes[at])] + ([pa.array(depth)] if keep_depth else [])
                    yield pa.RecordBatch.from_arrays(cols, ["sid", "node", "depth"][: len(cols)])

        src = (sids.select("sid") if sids is not None else self._range(first, last, chunk)) if self.n else self.spark.createDataFrame([], "sid long")
        return src.mapInArrow(run, RR + (", depth int" if keep_depth else ""))

    def lt(self, first: int, last: int, seed: int = coins.SEED, chunk: int | None = None, keep_step: bool = False, sids: DataFrame | None = None, tag: int = coins.TAG_LT) -> DataFrame:
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            for b in batches:
                s = b.column(0).to_numpy().astype(np.int64)
                row, at, step, _ = kernels.walk_lt(g, s, coins.coin_np(s, 0, 0, coins.TAG_ROOT, seed) % g.n, seed, tag)
                cols = [pa.array(s[row]), pa.array(g.nodes[at])] + ([pa.array(step)] if keep_step else [])
                yield pa.RecordBatch.from_arrays(cols, ["sid", "node", "step"][: len(cols)])

        src = sids.select("sid") if sids is not None else self._range(first, last, chunk)
        return src.mapInArrow(run, RR + (", step int" if keep_step else ""))

    def lt_capped(self, first: int, last: int, cap: int = 8, seed: int = coins.SEED) -> DataFrame:
        """``sid, root, n, members, overflow``: walks of at most ``cap`` members; longer ones empty, with their root."""
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            for b in batches:
                s = b.column(0).to_numpy().astype(np.int64)
                start = coins.coin_np(s, 0, 0, coins.TAG_ROOT, seed) % g.n
                row, at, step, over = kernels.walk_lt(g, s, start, seed, coins.TAG_LT, cap)
                keep = ~over[row]
                row, at, step = row[keep], at[keep], step[keep]
                order = np.lexsort((step, row))
                n = np.bincount(row, minlength=len(s))
                members = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(g.nodes[at[order]]))
                yield pa.RecordBatch.from_arrays([pa.array(s), pa.array(g.nodes[start]), pa.array(n.astype(np.int32)), members, pa.array(over)], ["sid", "root", "n", "members", "overflow"])

        return self._range(first, last, None).mapInArrow(run, "sid long, root long, n int, members array<long>, overflow boolean")

    def lt_two_pass(self, first: int, last: int, cap: int = 8, redo: str = "replay", seed: int = coins.SEED) -> DataFrame:
        """Capped walks, and those beyond the cap walked anew without it: with the same draws, or with fresh ones."""
        capped = materialise(self.lt_capped(first, last, cap, seed), "capped")
        good = capped.where("not overflow").select("sid", F.explode("members").alias("node"))
        again = self.lt(first, last, seed, sids=capped.where("overflow"), tag=coins.TAG_LT if redo == "replay" else coins.TAG_REDO)
        return good.unionByName(again)

    def mixed(self, first: int, last: int, scalar_share: float = 0.5, seed: int = coins.SEED) -> DataFrame:
        """Samples dealt by hash to the scalar and the vector lane; the sets don't depend on the share."""
        lane = F.pmod(F.xxhash64("sid"), F.lit(1000)) < int(scalar_share * 1000)
        every = self._range(first, last, None)
        return self.ic(first, last, seed, sids=every.where(lane), lane="scalar").unionByName(self.ic(first, last, seed, sids=every.where(~lane)))

    def work(self, first: int, last: int, seed: int = coins.SEED) -> DataFrame:
        """``sid, examined``: arcs that each visit looks at."""
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            per = max(1, MAP_CELLS // max(g.n, 1))
            for b in batches:
                all_sids = b.column(0).to_numpy().astype(np.int64)
                for i in range(0, len(all_sids), per):
                    s = all_sids[i : i + per]
                    work = kernels.visit_ic(g, s, coins.coin_np(s, 0, 0, coins.TAG_ROOT, seed) % g.n, seed)[3]
                    yield pa.RecordBatch.from_arrays([pa.array(s), pa.array(work)], ["sid", "examined"])

        return self._range(first, last, None).mapInArrow(run, "sid long, examined long")

    def masks(self, first: int, last: int, seed: int = coins.SEED) -> DataFrame:
        """``sid, visited``: one byte a node, in ascending order, as a device would hand it back."""
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            for b in batches:
                for s in b.column(0).to_numpy().astype(np.int64):
                    one = np.array([s])
                    _, at, _, _ = kernels.visit_ic(g, one, coins.coin_np(one, 0, 0, coins.TAG_ROOT, seed) % g.n, seed)
                    mask = np.zeros(g.n, np.uint8)
                    mask[at] = 1
                    yield pa.RecordBatch.from_arrays([pa.array(one), pa.array([mask.tobytes()], pa.binary())], ["sid", "visited"])

        return self._range(first, last, 256).mapInArrow(run, "sid long, visited binary")

    def compact(self, masks: DataFrame) -> DataFrame:
        """Masks scanned to ``sid, node``."""
        shared = self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g = shared.value
            for b in batches:
                for s, m in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    at = np.flatnonzero(np.frombuffer(m, np.uint8))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), s)), pa.array(g.nodes[at])], ["sid", "node"])

        return masks.mapInArrow(run, RR)


def ic_join(edges: DataFrame, start: DataFrame, seed: int = coins.SEED, max_depth: int | None = None, log: list[dict] | None = None) -> DataFrame:
    """IC sets by frontier joins, ``sid, node, depth``: for graphs that no worker holds.

    ``start(sid, root)``. The frontier moves to the arcs (hash of ``dst``), each sample's key travels with its rows,
    and a coin is one expression of two columns.
    """
    init = start.select("sid", F.col("root").alias("node"), coins.sample_key(F.col("sid"), coins.TAG_IC, seed).alias("skey"), F.lit(0).alias("depth"))
    arcs = edges.select("src", F.col("dst").alias("node"), "p31", "ekey").where("p31 > 0")

    def step(front: DataFrame, visited: DataFrame, r: int) -> DataFrame:
        tried = front.select("sid", "node", "skey").join(arcs, "node").where(coins.toss(F.col("skey"), F.col("ekey")) < F.col("p31"))
        return tried.select("sid", F.col("src").alias("node"), "skey", F.lit(r).alias("depth"))

    return frontier(init, step, ["sid", "node"], max_depth, log).select("sid", "node", "depth")


def rr_fixed(live: DataFrame, node: int) -> DataFrame:
    """The nodes with a path to ``node`` over the arcs ``live(src, dst)`` of a given world."""
    init = live.sparkSession.createDataFrame([(node, 0)], "node long, depth int")
    arcs = live.select("src", F.col("dst").alias("node"))
    return frontier(init, lambda f, v, r: f.select("node").join(arcs, "node").select(F.col("src").alias("node"), F.lit(r).alias("depth")), ["node"])


def world(edges: DataFrame, sids: DataFrame, seed: int = coins.SEED) -> DataFrame:
    """The live arcs of the samples' IC worlds; as large as samples times arcs, for tests and small graphs."""
    keyed = sids.select("sid", coins.sample_key(F.col("sid"), coins.TAG_IC, seed).alias("skey"))
    return edges.join(keyed, coins.toss(F.col("skey"), F.col("ekey")) < F.col("p31")).select("sid", "src", "dst")


def lt_join(lt_edges: DataFrame, start: DataFrame, seed: int = coins.SEED, max_steps: int | None = None) -> DataFrame:
    """LT walks by joins, ``sid, node, depth``: each node's in-arcs are one row with sorted bounds, searched by the coin."""
    bounds = lt_edges.groupBy("dst").agg(F.array_sort(F.collect_list(F.struct("lo31", "hi31", "src"))).alias("arcs"))
    bounds = materialise(bounds.select(F.col("dst").alias("node"), "arcs", coins.edge_key(F.col("dst"), 0).alias("nkey")), "bounds")
    init = start.select("sid", F.col("root").alias("node"), coins.sample_key(F.col("sid"), coins.TAG_LT, seed).alias("skey"), F.lit(0).alias("depth"))

    def step(front: DataFrame, visited: DataFrame, r: int) -> DataFrame:
        tried = front.select("sid", "node", "skey").join(bounds, "node").withColumn("c", coins.toss(F.col("skey"), F.col("nkey")))
        pick = F.get(F.filter("arcs", lambda a: (a.lo31 <= F.col("c")) & (F.col("c") < a.hi31)), 0)
        return tried.select("sid", pick["src"].alias("node"), "skey", F.lit(r).alias("depth")).where("node is not null")

    return frontier(init, step, ["sid", "node"], max_steps).select("sid", "node", "depth")


def sample(edges: DataFrame, nodes: DataFrame, first: int, last: int, model: str = "ic", mode: str = "auto", seed: int = coins.SEED, replica: Replica | None = None) -> DataFrame:
    """``sid, node`` of samples first..last-1 by the batch kernels where the graph can be replicated, else by joins."""
    if mode == "auto":
        mode = "batch" if replica is not None or replicable(edges) else "join"
    if mode == "batch":
        r = replica or Replica(edges, nodes)
        return r.ic(first, last, seed) if model == "ic" else r.lt(first, last, seed)
    start = roots(nodes, first, last, seed)
    return (ic_join if model == "ic" else lt_join)(edges, start, seed).select("sid", "node")


def extend(rr: DataFrame, have: int, theta: int, draw) -> DataFrame:
    """A collection of ``have`` samples grown to ``theta``; ``draw(first, last)`` samples the missing ones."""
    return rr if theta <= have else rr.unionByName(draw(have, theta))
