"""Graph operations of the same two patterns: breadth-first levels, topological levels, shortest paths, colouring, communities."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import coins
from ..plans.loops import frontier
from ..sources.storage import materialise


def bfs(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """``node, depth`` from the nearest source."""
    init = sources.select("node", F.lit(0).alias("depth")).distinct()
    arcs = edges.select(F.col("src").alias("node"), "dst")
    return frontier(init, lambda f, v, r: f.select("node").join(arcs, "node").select(F.col("dst").alias("node"), F.lit(r).alias("depth")), ["node"])


def topo_levels(edges: DataFrame) -> DataFrame:
    """``node, level``: rounds of peeling nodes without in-arcs; nodes on or behind a cycle have no level (null)."""
    nodes = edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()
    left = materialise(edges.select("src", "dst").distinct(), "topo")
    done, todo, level = None, materialise(nodes, "topo"), 0
    while True:
        ready = todo.join(left.select(F.col("dst").alias("node")), "node", "left_anti").select("node", F.lit(level).alias("level"))
        ready = materialise(ready, "topo")
        if ready.limit(1).count() == 0:
            break
        done = ready if done is None else done.unionByName(ready)
        todo = materialise(todo.join(ready, "node", "left_anti"), "topo")
        left = materialise(left.join(ready.select(F.col("node").alias("src")), "src", "left_anti"), "topo")
        level += 1
    rest = todo.select("node", F.lit(None).cast("int").alias("level"))
    return rest if done is None else done.unionByName(rest)


def sssp(edges: DataFrame, source: int, mode: str = "frontier", max_rounds: int | None = None) -> DataFrame:
    """``node, dist`` over ``edges(src, dst, w)`` with integer weights.

    ``frontier`` relaxes arcs of nodes whose distance changed; ``sweep`` relaxes every arc each round. More rounds than
    there are nodes mean a cycle of negative weight.
    """
    spark = edges.sparkSession
    arcs = edges.select("src", "dst", F.col("w").cast("long").alias("w"))
    n = max_rounds or edges.select("src").union(edges.select("dst")).distinct().count()
    dist = materialise(spark.createDataFrame([(source, 0)], "node long, dist long"), "sssp")
    front = dist
    for _ in range(n + 1):
        base = front if mode == "frontier" else dist
        tried = base.join(arcs, base.node == arcs.src).groupBy(F.col("dst").alias("node")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        better = tried.join(dist, "node", "left").where(F.col("dist").isNull() | (F.col("new") < F.col("dist"))).select("node", F.col("new").alias("dist"))
        front = materialise(better, "sssp")
        if front.limit(1).count() == 0:
            return dist
        dist = materialise(dist.unionByName(front).groupBy("node").agg(F.min("dist").alias("dist")), "sssp")
    raise ValueError("a cycle of negative weight")


#: Arcs, both ways, of a graph that one task colours.
ONE_TASK_ARCS = 2_000_000


def colour(edges: DataFrame, seed: int = coins.SEED, one_task: int = ONE_TASK_ARCS) -> DataFrame:
    """``node, colour``: no two neighbours alike. Nodes whose coin beats all uncoloured neighbours take the smallest free colour.

    Rounds give each node the smallest colour that no neighbour of a higher coin has. So does one pass in the order of the
    coins, which a graph of at most ``one_task`` arcs gets: rounds are at least as many as colours.
    """
    both = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    both = materialise(both.union(both.select("b", "a")).where("a <> b").distinct(), "colour")
    if both.count() <= one_task:
        return materialise(both.coalesce(1).mapInArrow(lambda batches: _colour_in_order(batches, seed), "node long, colour int"), "colour")
    prio = lambda c: F.struct(coins.coin_col(0, F.col(c), F.lit(0), coins.TAG_ROOT, seed), F.col(c))
    todo = materialise(both.select(F.col("a").alias("node")).distinct().withColumn("prio", prio("node")), "colour")
    done = None
    # arcs to rivals still without a colour shrink as nodes are coloured
    while todo.limit(1).count():
        rival = both.join(todo.select(F.col("node").alias("b"), F.col("prio").alias("theirs")), "b").groupBy("a").agg(F.max("theirs").alias("theirs"))
        win = todo.join(rival, todo.node == rival.a, "left").where(F.col("theirs").isNull() | (F.col("prio") > F.col("theirs"))).select("node", "prio")
        if done is not None:
            used = both.join(done.select(F.col("node").alias("b"), "colour"), "b").groupBy("a").agg(F.collect_set("colour").alias("used"))
            win = win.join(used, win.node == used.a, "left")
        else:
            win = win.withColumn("used", F.lit(None).cast("array<int>"))
        used = F.coalesce(F.col("used"), F.array().cast("array<int>"))
        free = F.array_min(F.array_except(F.sequence(F.lit(0), F.size(used)), used))
        new = materialise(win.select("node", free.alias("colour")), "colour")
        done = new if done is None else materialise(done.unionByName(new), "colour")
        todo = materialise(todo.join(new, "node", "left_anti"), "colour")
    return done if done is not None else edges.sparkSession.createDataFrame([], "node long, colour int")


def _colour_in_order(batches: Iterator[pa.RecordBatch], seed: int) -> Iterator[pa.RecordBatch]:
    arcs = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if not arcs:
        return
    nodes, a = np.unique(np.concatenate([x for x, _ in arcs]), return_inverse=True)
    b = np.searchsorted(nodes, np.concatenate([y for _, y in arcs]))
    b = b[np.argsort(a, kind="stable")]
    start = np.concatenate([[0], np.cumsum(np.bincount(a, minlength=len(nodes)))])
    coin = coins.coin_np(0, nodes, 0, coins.TAG_ROOT, seed).astype(np.int64)
    out = np.full(len(nodes), -1, np.int64)
    for i in np.lexsort((nodes, coin))[::-1].tolist():
        near = out[b[start[i] : start[i + 1]]]
        taken = np.zeros(len(near) + 1, bool)
        taken[near[(near >= 0) & (near < len(taken))]] = True
        out[i] = int(np.argmin(taken))
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(out, pa.int32())], ["node", "colour"])


def modularity(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """``modularity`` of ``labels(node, label)`` on the arcs taken as undirected."""
    both = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    both = both.union(both.select("b", "a"))
    la, lb = labels.select(F.col("node").alias("a"), F.col("label").alias("x")), labels.select(F.col("node").alias("b"), F.col("label").alias("y"))
    t = both.join(la, "a").join(lb, "b")
    per = t.groupBy("x").agg(F.count("*").alias("d"), F.sum((F.col("x") == F.col("y")).cast("long")).alias("inside"))
    m2 = per.agg(F.sum("d").alias("m2"))
    return per.crossJoin(m2).agg(F.round(F.sum(F.col("inside") / F.col("m2") - (F.col("d") / F.col("m2")) * (F.col("d") / F.col("m2"))), 6).alias("modularity"))


def communities(edges: DataFrame, rounds: int = 5) -> DataFrame:
    """``node, label``: each round, every node takes the commonest label around it, itself included, ties to the smaller."""
    both = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    both = materialise(both.union(both.select("b", "a")).where("a <> b").distinct(), "communities")
    both = both.union(both.select("a", F.col("a").alias("b")).distinct())
    labels = both.select(F.col("a").alias("node"), F.col("a").alias("label")).distinct()
    for _ in range(rounds):
        votes = both.join(labels, both.b == labels.node).groupBy("a", "label").agg(F.count("*").alias("c"))
        w = Window.partitionBy("a").orderBy(F.desc("c"), "label")
        labels = materialise(votes.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.col("a").alias("node"), "label"), "communities")
    return labels


def communities_by_gain(edges: DataFrame, patience: int = 3, seed: int = coins.SEED, one_task: int = ONE_TASK_ARCS, log: list[dict] | None = None) -> DataFrame:
    """``node, label`` of the best modularity met while nodes move to the neighbouring label that raises it most.

    Arcs count both ways and as often as they occur, as in :func:`modularity`. In each round the nodes whose coin falls
    below one half move, so that two neighbours do not swap labels for ever; ties go to the own label, then to the smaller.
    Ends when no node would gain by a move, or after ``patience`` rounds without a better modularity. A graph of at most
    ``one_task`` arcs makes the same moves in one task; else each round is written to the shared folder, and ``log`` gets
    its modularity. Without arcs the result is empty.
    """
    exact = "decimal(18,0)"  # products of two of them are exact
    both = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    near = materialise(both.union(both.select("b", "a")).groupBy("a", "b").agg(F.count("*").alias("w")), "gain-arcs")
    arcs, m2, loops = near.agg(F.count("*"), F.sum("w"), F.sum(F.when(F.col("a") == F.col("b"), F.col("w")).otherwise(0))).first()
    if arcs <= one_task:
        return materialise(near.coalesce(1).mapInArrow(lambda batches: _gain_in_one(batches, patience, seed), "node long, label long"), "gain")
    degrees = materialise(near.groupBy("a").agg(F.sum("w").alias("d")).select(F.col("a").alias("node"), "d"), "gain-degrees")
    near = materialise(near.where("a <> b").join(degrees, F.col("a") == F.col("node")).select("a", "b", "w", "d"), "gain-near")
    labels = degrees.select("node", F.col("node").alias("label"), "d")
    best, kept, stale, r = float("-inf"), labels, 0, 0
    while True:
        mass = labels.groupBy("label").agg(F.sum("d").alias("mass"))
        around = near.join(labels.select(F.col("node").alias("b"), "label"), "b").select(F.col("a").alias("node"), "label", "w", "d", F.lit(False).alias("own"))
        around = around.unionByName(labels.select("node", "label", F.lit(0).cast("long").alias("w"), "d", F.lit(True).alias("own")))
        options = around.groupBy("node", "label", "d").agg(F.sum("w").alias("k"), F.max("own").alias("stays")).join(mass, "label")
        others = F.col("mass") - F.when(F.col("stays"), F.col("d")).otherwise(0)
        score = F.lit(m2).cast(exact) * F.col("k").cast(exact) - F.col("d").cast(exact) * others.cast(exact)
        top = F.max(F.struct(score.alias("score"), "stays", (-F.col("label")).alias("minus")))["minus"]
        of_own = [F.max(F.when(F.col("stays"), F.col(c))).alias(n) for c, n in (("label", "own"), ("k", "inside"))]
        state = materialise(options.groupBy("node", "d").agg(*of_own, (-top).alias("wish")), "gain-state")
        per = state.groupBy("own").agg(F.sum("d").alias("d"), F.sum("inside").alias("inside"), F.sum((F.col("wish") != F.col("own")).cast("long")).alias("restless"))
        share = F.col("d") / F.lit(m2)
        inside, squares, restless = per.agg(F.sum("inside"), F.sum(share * share), F.sum("restless")).first()
        now = (inside + loops) / m2 - squares
        if log is not None:
            log.append({"round": r, "modularity": round(now, 9), "restless": restless})
        if now > best + 1e-12:
            best, kept, stale = now, state.select("node", F.col("own").alias("label")), 0
        else:
            stale += 1
        if restless == 0 or stale >= patience:
            return kept
        moves = coins.coin_col(F.lit(r), F.col("node"), F.lit(0), coins.TAG_ROOT, seed) < coins.M // 2
        labels = state.select("node", F.when(moves, F.col("wish")).otherwise(F.col("own")).alias("label"), "d")
        r += 1


def _gain_in_one(batches: Iterator[pa.RecordBatch], patience: int, seed: int) -> Iterator[pa.RecordBatch]:
    """The moves of :func:`communities_by_gain` on all arcs ``a, b, w`` at once; labels are places in the sorted nodes."""
    held = [b for b in batches if b.num_rows]
    if not held:
        return
    a, b, w = (np.concatenate([x.column(i).to_numpy() for x in held]) for i in range(3))
    nodes, a = np.unique(a, return_inverse=True)
    b, n = np.searchsorted(nodes, b), len(nodes)
    d = np.zeros(n, np.int64)
    np.add.at(d, a, w)
    m2, loops = int(w.sum()), int(w[a == b].sum())
    a, b, w = a[a != b], b[a != b], w[a != b]
    label, best, kept, stale, r = np.arange(n), float("-inf"), np.arange(n), 0, 0
    while True:
        mass = np.zeros(n, np.int64)
        np.add.at(mass, label, d)
        pair, at = np.unique(np.concatenate([a * n + label[b], np.arange(n) * n + label]), return_inverse=True)
        k = np.zeros(len(pair), np.int64)
        np.add.at(k, at[: len(a)], w)
        who, to = pair // n, pair % n
        stays = to == label[who]
        score = m2 * k - d[who] * (mass[to] - np.where(stays, d[who], 0))
        order = np.lexsort((-to, stays, score, who))
        wish = to[order[np.append(np.flatnonzero(np.diff(who[order])), len(who) - 1)]]
        now = (int(k[stays].sum()) + loops) / m2 - float(((mass / m2) ** 2).sum())
        if now > best + 1e-12:
            best, kept, stale = now, label, 0
        else:
            stale += 1
        if (wish == label).all() or stale >= patience:
            break
        label = np.where(coins.coin_np(r, nodes, 0, coins.TAG_ROOT, seed) < coins.M // 2, wish, label)
        r += 1
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(nodes[kept], pa.int64())], ["node", "label"])
