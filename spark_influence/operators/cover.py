"""Greedy maximum coverage over reverse-reachable sets, in the update schemes that differ in what a round examines."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.storage import materialise

#: Members that the resident tier holds unless told otherwise, 8 bytes each.
RESIDENT_MEMBERS = 1_000_000
#: Rounds after which the remaining sets are written to the shared folder, so that no plan holds more rounds than that.
ROUNDS_IN_PLAN = 10
#: Nodes whose counts the driver holds while it picks, 24 bytes each; those of more nodes stay in the shared folder.
DRIVER_NODES = 1_000_000
SEEDS = "rank int, node long, gain long, covered long"


def to_list(rr: DataFrame) -> DataFrame:
    """``sid, members`` with sorted members."""
    return rr.groupBy("sid").agg(F.array_sort(F.collect_list("node")).alias("members"))


def to_coo(rr_list: DataFrame) -> DataFrame:
    return rr_list.select("sid", F.explode("members").alias("node"))


def invert(rr: DataFrame) -> DataFrame:
    """``node, sids``: the inverted index."""
    return rr.groupBy("node").agg(F.array_sort(F.collect_list("sid")).alias("sids"))


def histogram(rr: DataFrame) -> DataFrame:
    """``node, cnt`` by partial and final aggregation."""
    return rr.groupBy("node").agg(F.count("*").alias("cnt"))


def count_intervals(rr: DataFrame, parts: int) -> DataFrame:
    """The histogram with the nodes cut into ranges, each counted by one task without partial counts."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = [b for b in batches if b.num_rows]
        if tables:
            nodes, n = np.unique(np.concatenate([b.column(0).to_numpy() for b in tables]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(n.astype(np.int64))], ["node", "cnt"])

    return rr.select("node").repartitionByRange(parts, "node").mapInArrow(run, "node long, cnt long")


def count_partial(rr: DataFrame) -> DataFrame:
    """Local histograms of the partitions by NumPy, merged by a final aggregation."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nodes, n = np.unique(b.column(0).to_numpy(), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(n.astype(np.int64))], ["node", "cnt"])

    return rr.select("node").mapInArrow(run, "node long, cnt long").groupBy("node").agg(F.sum("cnt").alias("cnt"))


def tree_hist(rr: DataFrame, depth: int = 2) -> DataFrame:
    """The histogram by a reduction tree of ``depth`` levels: local counts are merged in ever fewer groups."""
    out, parts = rr.select("node", F.spark_partition_id().alias("g")).groupBy("g", "node").agg(F.count("*").alias("cnt")), 64
    for level in range(depth):
        parts = max(1, parts // 8)
        g = F.col("g") % parts if level < depth - 1 else F.lit(0)
        out = out.groupBy(g.alias("g"), "node").agg(F.sum("cnt").alias("cnt"))
    return out.select("node", "cnt")


def reduction_plan(links: DataFrame, root: int) -> DataFrame:
    """``child, parent, step``: a breadth-first tree over peer links; children send to parents, the deepest first."""
    rows = links.select("a", "b").collect()  # one row a pair of devices
    near: dict[int, set[int]] = {}
    for r in rows:
        near.setdefault(r.a, set()).add(r.b)
        near.setdefault(r.b, set()).add(r.a)
    level, order, parent = {root: 0}, [root], {}
    for x in order:
        for y in sorted(near.get(x, ())):
            if y not in level:
                level[y], parent[y] = level[x] + 1, x
                order.append(y)
    deepest = max(level.values())
    return links.sparkSession.createDataFrame([(c, p, deepest - level[c] + 1) for c, p in sorted(parent.items())], "child int, parent int, step int")


def split_even(rr_list: DataFrame, parts: int, by: str = "sets") -> DataFrame:
    """``rr_list`` with ``part``: equal numbers of sets, or parts balanced by members, dealt in order of size."""
    if by == "sets":
        return rr_list.withColumn("part", (F.col("sid") % parts).cast("int"))
    bucket = F.pmod(F.xxhash64("sid"), F.lit(64))
    w = Window.partitionBy(bucket).orderBy(F.desc(F.size("members")), "sid")
    r = F.row_number().over(w) - 1
    snake = F.when((r / parts).cast("long") % 2 == 0, r % parts).otherwise(parts - 1 - r % parts)
    return rr_list.withColumn("part", snake.cast("int"))


def partition_cover(rr_list: DataFrame, node: int) -> DataFrame:
    """Within each partition, sets without ``node`` first and those with it after, each in their order; nothing moves elsewhere."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        later = []
        for b in batches:
            hit = pa.array([node in m for m in b.column(1).to_pylist()], pa.bool_())
            keep = pa.compute.invert(hit) if len(hit) else hit
            left = b.filter(keep)
            if left.num_rows:
                yield left.append_column("covered", pa.array([False] * left.num_rows))
            right = b.filter(hit)
            if right.num_rows:
                later.append(right.append_column("covered", pa.array([True] * right.num_rows)))
        yield from later

    import pyarrow.compute  # noqa: F401

    return rr_list.select("sid", "members").mapInArrow(run, "sid long, members array<long>, covered boolean")


def _finish(spark, picks: list[tuple[int, int, int]], k: int, all_nodes: DataFrame | None, on_exhausted: str) -> DataFrame:
    rows, covered = [], 0
    for i, (node, gain) in enumerate(picks):
        covered += gain
        rows.append((i + 1, node, gain, covered))
    if on_exhausted == "pad" and len(rows) < k and all_nodes is not None:
        used = {r[1] for r in rows}
        for r in all_nodes.select("node").orderBy("node").limit(k + len(used)).collect():
            if len(rows) < k and r.node not in used:
                rows.append((len(rows) + 1, r.node, 0, covered))
    return spark.createDataFrame(rows, SEEDS)


def greedy(rr: DataFrame, k: int, update: str = "adaptive", nodes: DataFrame | None = None, on_exhausted: str = "pad", log: list[dict] | None = None) -> DataFrame:
    """``rank, node, gain, covered`` of ``k`` picks, ties to the smaller node.

    ``rebuild`` counts the remaining sets anew each round, ``decrement`` subtracts the members of the sets just covered,
    and ``adaptive`` takes the smaller of the two; ``lazy`` recounts only nodes whose last count could still be the
    largest. When all sets are covered early, ``pad`` goes on with the smallest unused nodes of ``nodes`` and ``stop`` ends.
    """
    if update == "lazy":
        return _lazy(rr, k, nodes, on_exhausted, log)
    return _rounds([(to_list(rr), StorageLevel.MEMORY_AND_DISK)], k, update, nodes, on_exhausted, log)


def _counted(tiers: list[DataFrame]) -> DataFrame:
    """``node, cnt, mem``: sets that hold the node and all their members; each tier counts for itself and the counts are added."""
    out = None
    for t in tiers:
        own = t.select(F.explode("members").alias("node"), F.size("members").cast("long").alias("size")).groupBy("node").agg(F.count("*").alias("cnt"), F.sum("size").alias("mem"))
        out = own if out is None else out.unionByName(own)
    return out if len(tiers) == 1 else out.groupBy("node").agg(F.sum("cnt").alias("cnt"), F.sum("mem").alias("mem"))


class _Held:
    """A histogram on the driver: an update brings back one row for each node that it changes."""

    def __init__(self, counts: pa.Table):
        node, cnt, mem = (counts[c].to_numpy().astype(np.int64) for c in ("node", "cnt", "mem"))
        order = np.argsort(node)
        self.node, self.cnt, self.mem = node[order], cnt[order], mem[order]

    def total(self) -> int:
        return int(self.cnt.sum())

    def top(self) -> tuple[int, int, int] | None:
        i = int(self.cnt.argmax()) if len(self.cnt) else 0  # the first of the largest is the smallest node
        return (int(self.node[i]), int(self.cnt[i]), int(self.mem[i])) if len(self.cnt) and self.cnt[i] > 0 else None

    def rebuilt(self, counts: DataFrame) -> _Held:
        return _Held(counts.toArrow())

    def less(self, counts: DataFrame) -> _Held:
        t = counts.toArrow()
        at = np.searchsorted(self.node, t["node"].to_numpy().astype(np.int64))
        self.cnt[at] -= t["cnt"].to_numpy()
        self.mem[at] -= t["mem"].to_numpy()
        return self


class _Shared:
    """A histogram in the shared folder: a plan that holds the one before, which holds the one before, doubles every round."""

    def __init__(self, counts: DataFrame):
        self.hist = materialise(counts, "hist")

    def total(self) -> int:
        return int(self.hist.agg(F.sum("cnt").alias("s")).first().s or 0)

    def top(self) -> tuple[int, int, int] | None:
        t = self.hist.where("cnt > 0").agg(F.max(F.struct("cnt", (-F.col("node")).alias("neg"), "mem")).alias("t")).first().t
        return None if t is None else (-t.neg, t.cnt, t.mem)

    def rebuilt(self, counts: DataFrame) -> _Shared:
        return _Shared(counts)

    def less(self, counts: DataFrame) -> _Shared:
        gone = counts.select("node", F.col("cnt").alias("c2"), F.col("mem").alias("m2"))
        return _Shared(self.hist.join(gone, "node", "left").select("node", (F.col("cnt") - F.coalesce("c2", F.lit(0))).alias("cnt"), (F.col("mem") - F.coalesce("m2", F.lit(0))).alias("mem")))


def _rounds(tiers: list[tuple[DataFrame, StorageLevel]], k: int, update: str, nodes: DataFrame | None, on_exhausted: str, log: list[dict] | None) -> DataFrame:
    """Picks one a job: the histogram carries how many members the sets of a node have, which decides the next update.

    The remaining sets are those of the last written ones that hold none of the picks made since.
    """
    levels = [level for _, level in tiers]
    held, since = [t.persist(level) for t, level in tiers], []
    counts = _counted(held)
    first = counts.limit(DRIVER_NODES + 1).toArrow()
    hist = _Held(first) if first.num_rows <= DRIVER_NODES else _Shared(counts)
    total, picks = hist.total(), []
    without = lambda done: ~F.arrays_overlap("members", F.array(*[F.lit(v).cast("long") for v in done])) if done else F.lit(True)
    for r in range(k):
        top = hist.top()
        if top is None:
            break
        node, cnt, mem = top
        picks.append((node, cnt))
        if r == k - 1:
            break
        minus, plus = int(mem), total - int(mem)
        branch = update if update != "adaptive" else ("rebuild" if plus < minus else "decrement")
        if log is not None:
            log.append({"round": r + 1, "rebuild": plus, "decrement": minus, "branch": branch})
        if branch == "rebuild":
            hist = hist.rebuilt(_counted([t.where(without([*since, node])) for t in held]))
        else:
            hist = hist.less(_counted([t.where(F.array_contains("members", F.lit(node).cast("long")) & without(since)) for t in held]))
        since.append(node)
        total = plus
        if len(since) == ROUNDS_IN_PLAN:
            left = [materialise(t.where(without(since)), "sets").persist(level) for t, level in zip(held, levels)]
            for t in held:
                t.unpersist()
            held, since = left, []
    for t in held:
        t.unpersist()
    return _finish(tiers[0][0].sparkSession, picks, k, nodes, on_exhausted)


def _lazy(rr: DataFrame, k: int, nodes: DataFrame | None, on_exhausted: str, log: list[dict] | None, width: int = 32) -> DataFrame:
    """Counts only fall, so an old count is an upper bound: recount the best ``width`` by old count until one is certain."""
    spark = rr.sparkSession
    rr = rr.persist(StorageLevel.MEMORY_AND_DISK)
    bound = histogram(rr).persist(StorageLevel.MEMORY_AND_DISK)
    covered = spark.createDataFrame([], "sid long")
    picks: list[tuple[int, int]] = []
    known: dict[int, int] = {}  # recounted since the start; still upper bounds
    for r in range(k):
        recounted = 0
        fresh: dict[int, int] = {}
        while True:
            stale = bound.orderBy(F.desc("cnt"), "node").limit(width + len(known)).collect()
            bounds = {x.node: known.get(x.node, x.cnt) for x in stale}
            rest = stale[-1] if len(stale) == width + len(known) else None
            ask = [n for n, c in sorted(bounds.items(), key=lambda t: (-t[1], t[0])) if n not in fresh][:width]
            if ask:
                recounted += len(ask)
                got = rr.where(F.col("node").isin(ask)).join(covered, "sid", "left_anti").groupBy("node").agg(F.count("*").alias("c")).collect()
                found = {x.node: x.c for x in got}
                for n in ask:
                    fresh[n] = known[n] = found.get(n, 0)
            best = min(fresh, key=lambda n: (-fresh[n], n), default=None)
            outside = [(known.get(n, c), n) for n, c in bounds.items() if n not in fresh] + ([(rest.cnt, rest.node)] if rest else [])
            if best is None or all((-fresh[best], best) <= (-c, n) for c, n in outside) or not ask:
                break
        if log is not None:
            log.append({"round": r + 1, "recounted": recounted})
        if best is None or fresh[best] == 0:
            break
        picks.append((best, fresh[best]))
        covered = covered.union(rr.where(F.col("node") == best).select("sid")).distinct()
    return _finish(spark, picks, k, nodes, on_exhausted)


def greedy_batched(rr: DataFrame, k: int, width: int = 48, nodes: DataFrame | None = None, on_exhausted: str = "pad", log: list[dict] | None = None, most_masks: int = 100_000) -> DataFrame:
    """The same picks in few passes over the sets.

    A pass takes the ``width`` nodes of the largest exact counts, reduces every set to a bit mask over them and
    groups equal masks; the driver picks from the masks while its best count beats every node outside, whose counts can
    only have fallen. Ties are settled as elsewhere. Where more than ``most_masks`` masks differ, the pass is repeated with half as
    many nodes, so what reaches the driver is bounded.
    """
    spark = rr.sparkSession
    rr = rr.persist(StorageLevel.MEMORY_AND_DISK)
    alive, picks, passes, held = rr, [], 0, [rr]
    while len(picks) < k:
        passes += 1
        top = histogram(alive).orderBy(F.desc("cnt"), "node").limit(width + 1).collect()
        if not top:
            break
        many = width
        while True:  # fewer candidates have fewer masks; one has a single mask
            cand, outside = [x.node for x in top[:many]], (top[many] if len(top) > many else None)
            bit = spark.createDataFrame([(n, 1 << i) for i, n in enumerate(cand)], "node long, bit long")
            masks = alive.join(F.broadcast(bit), "node").groupBy("sid").agg(F.bit_or("bit").alias("mask")).groupBy("mask").agg(F.count("*").alias("c")).limit(most_masks + 1).collect()
            if len(masks) <= most_masks or many == 1:
                break
            many = max(1, many // 2)
        mask, left = np.array([x["mask"] for x in masks], np.int64), np.array([x["c"] for x in masks], np.int64)
        new = []
        while len(picks) < k:
            count = [int(left[mask >> i & 1 == 1].sum()) for i in range(len(cand))]
            i = min(range(len(cand)), key=lambda j: (-count[j], cand[j]))
            if count[i] == 0 or (outside is not None and (-count[i], cand[i]) > (-outside.cnt, outside.node)):
                break
            picks.append((cand[i], count[i]))
            new.append(cand[i])
            keep = mask >> i & 1 == 0
            mask, left = mask[keep], left[keep]
        if not new:
            break
        hit = alive.where(F.col("node").isin(new)).select("sid").distinct()
        alive = alive.join(hit, "sid", "left_anti").persist(StorageLevel.MEMORY_AND_DISK)
        held.append(alive)
        if len(held) > 3:
            held.pop(1).unpersist()
    for d in held[1:]:
        d.unpersist()
    if log is not None:
        log.append({"passes": passes})
    return _finish(spark, picks, k, nodes, on_exhausted)


def greedy_tiers(rr: DataFrame, k: int, resident_members: int, nodes: DataFrame | None = None, on_exhausted: str = "pad", update: str = "adaptive", log: list[dict] | None = None) -> DataFrame:
    """Sets in order of sid stay in memory until ``resident_members`` are reached, the others on disk; each tier counts
    for itself and the counts are added. The capacity decides where sets are, not what is picked."""
    sets = to_list(rr)
    bucket = (F.col("sid") / 1024).cast("long")
    size = sets.groupBy(bucket.alias("b")).agg(F.sum(F.size("members")).alias("m"))
    upto = size.select("b", F.sum("m").over(Window.orderBy("b").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))  # a row per 1,024 sets
    last = upto.where(F.col("upto") <= resident_members).agg(F.max("b").alias("b")).first().b
    inside = bucket <= (last if last is not None else -1)
    return _rounds([(sets.where(inside), StorageLevel.MEMORY_ONLY), (sets.where(~inside), StorageLevel.DISK_ONLY)], k, update, nodes, on_exhausted, log)


def coverage(rr: DataFrame, seeds: DataFrame, n: int, theta: int) -> DataFrame:
    """``covered, fraction, influence``: the share of sets that the seeds hit, and n times it."""
    hit = rr.join(seeds.select("node"), "node", "left_semi").agg(F.countDistinct("sid").alias("covered"))
    f = F.col("covered") / F.lit(theta)
    return hit.select("covered", F.round(f, 6).alias("fraction"), F.round(f * n, 6).alias("influence"))


def select(rr: DataFrame, k: int, nodes: DataFrame | None = None, on_exhausted: str = "pad", engine: str = "batched", log: list[dict] | None = None, resident_members: int = RESIDENT_MEMBERS) -> DataFrame:
    """Switch of the selection engines: ``batched`` masks, plain ``sql`` rounds (adaptive), or ``tiers``, of which the first
    holds ``resident_members``."""
    if engine == "batched":
        return greedy_batched(rr, k, nodes=nodes, on_exhausted=on_exhausted, log=log)
    if engine == "tiers":
        return greedy_tiers(rr, k, resident_members, nodes, on_exhausted, log=log)
    return greedy(rr, k, "adaptive", nodes, on_exhausted, log)
