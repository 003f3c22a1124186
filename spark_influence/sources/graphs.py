"""Graphs derived from the tables, edge weights, linear-threshold intervals and dense node numbers."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import coins
from .storage import table

TURNS = 65536


def _arcs(pairs: DataFrame) -> DataFrame:
    """Loops dropped, parallel arcs merged by adding up; ``w`` is the number of times."""
    return pairs.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("w"))


def buyer_succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """u -> v when v is the next buyer of a part after u."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    sold = items.join(orders, items.l_orderkey == orders.o_orderkey)
    w = Window.partitionBy("l_partkey").orderBy("o_orderdate", "o_orderkey")
    return _arcs(sold.select(F.lag("o_custkey").over(w).alias("src"), F.col("o_custkey").alias("dst")))


def co_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of the same order, both ways."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = items.select("l_orderkey", F.col("l_partkey").alias("dst"))
    return _arcs(items.join(other, "l_orderkey").select(F.col("l_partkey").alias("src"), "dst"))


def supplier_reach(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supplier -> customer; supplier s is node 2s, customer c is node 2c + 1."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return _arcs(items.join(orders, items.l_orderkey == orders.o_orderkey).select((F.col("l_suppkey") * 2).alias("src"), (F.col("o_custkey") * 2 + 1).alias("dst")))


def user_succession(spark: SparkSession, sf_dir: str, per: str | None = None) -> DataFrame:
    """u -> v when v's event follows u's in time, ties by event_id; with ``per`` within each value of that column.

    Without ``per`` the order runs over the whole table: events are lagged within a day, and the first of a day
    follows the last of the day before, so that no task sorts more than a day.
    """
    events = table(spark, sf_dir, "events")
    if per:
        w = Window.partitionBy(per).orderBy("ts", "event_id")
        return _arcs(events.select(F.lag("user_id").over(w).alias("src"), F.col("user_id").alias("dst")))
    daily = events.select(F.to_date("ts").alias("day"), "ts", "event_id", "user_id")
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    within = daily.select(F.lag("user_id").over(w).alias("src"), F.col("user_id").alias("dst"))
    ends = daily.groupBy("day").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("head"), F.max(F.struct("ts", "event_id", "user_id")).alias("tail"))
    across = ends.select(F.lag("tail.user_id").over(Window.orderBy("day")).alias("src"), F.col("head.user_id").alias("dst"))  # a row a day
    return _arcs(within.unionByName(across).where("src is not null"))


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 10, block: int = 2048) -> DataFrame:
    """The ``k`` nearest by cosine -> point; ``w`` is the cosine in millionths, halves up.

    Vectors are dealt to blocks, and each pair of blocks is one matrix product in a task of its own, of which only what can
    still be among a point's nearest is kept; the cosines are rounded and ranked afterwards.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    blocks = max(1, -(-v.count() // block))
    v = v.withColumn("own", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    points = v.select("vec_id", "e", F.col("own").alias("i"), every.alias("j"), F.lit(True).alias("point"))
    others = v.select("vec_id", "e", every.alias("i"), F.col("own").alias("j"), F.lit(False).alias("point"))

    def nearest(t: pa.Table) -> pa.Table:
        mine = np.array(t["point"].to_pylist(), bool)
        ids, m = t["vec_id"].to_numpy().astype(np.int64), np.array(t["e"].to_pylist(), np.float64).reshape(len(t), -1)
        with np.errstate(all="ignore"):
            m = m / np.sqrt((m * m).sum(1))[:, None]
            cos = m[mine] @ m[~mine].T
        cos[ids[mine][:, None] == ids[~mine][None, :]] = -np.inf
        if cos.shape[1] > k:
            kth = np.partition(cos, cos.shape[1] - k, axis=1)[:, cos.shape[1] - k]
            cos[cos < kth[:, None] - 2e-6] = -np.inf  # rounding to millionths changes no more than that
        row, col = np.nonzero(cos > -np.inf)
        return pa.table({"src": ids[~mine][col], "dst": ids[mine][row], "cos": cos[row, col]})

    pairs = points.unionByName(others).groupBy("i", "j").applyInArrow(nearest, "src long, dst long, cos double")
    pairs = pairs.select("src", "dst", F.round("cos", 6).alias("cos"))
    w = Window.partitionBy("dst").orderBy(F.desc("cos"), "src")
    return pairs.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("src", "dst", F.floor(F.col("cos") * 1000000 + 0.5).alias("w"))


def links(pages: DataFrame) -> DataFrame:
    """``page_id, target``: one row for each link in the HTML."""
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page -> link target; page p is node 2p, a target node 2h + 1 with h the first 32 bits of its MD5."""
    h = F.conv(F.substring(F.md5(F.col("target").cast("binary")), 1, 8), 16, 10).cast("long")
    return _arcs(links(table(spark, sf_dir, "pages").select("page_id", "html")).select((F.col("page_id") * 2).alias("src"), (h * 2 + 1).alias("dst")))


def doc_lineage(spark: SparkSession, sf_dir: str, same_source: bool = False, shortest: int = 20, block: int = 256) -> DataFrame:
    """Earlier -> later document with a trimmed line of ``shortest`` characters in common; acyclic.

    A line's earlier documents are dealt to blocks of about ``block``, each joined to all of its documents, so that no task
    holds all pairs of a line that very many share.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", F.explode(F.split("text", "\n")).alias("line"))
    lines = docs.select("doc_id", "source", F.trim("line").alias("line")).where(F.length("line") >= shortest)
    lines = lines.select("doc_id", "source", F.md5(F.col("line").cast("binary")).alias("line")).distinct()
    often = lines.groupBy("line").agg(F.count("*").alias("c")).where("c > 1").select("line", F.ceil(F.col("c") / block).alias("blocks"))
    lines = lines.join(often, "line")
    earlier = lines.select("line", F.pmod(F.xxhash64("doc_id"), F.col("blocks")).alias("block"), "doc_id", "source")
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    later = lines.select("line", every.alias("block"), F.col("doc_id").alias("dst"), F.col("source").alias("source2"))
    pairs = earlier.join(later, ["line", "block"]).where("doc_id < dst")
    if same_source:
        pairs = pairs.where("source = source2")
    return _arcs(pairs.select(F.col("doc_id").alias("src"), "dst"))


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn t -> t + 1 of a conversation; turn t of conversation c is node 65536 c + t."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn")
    nxt = c.select("conv_id", (F.col("turn") - 1).alias("turn"))
    return _arcs(c.join(nxt, ["conv_id", "turn"]).select((F.col("conv_id") * TURNS + F.col("turn")).alias("src"), (F.col("conv_id") * TURNS + F.col("turn") + 1).alias("dst")))


def region_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each nation -> the next of its region, the last -> the first."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("src"), "n_regionkey")
    w = Window.partitionBy("n_regionkey").orderBy("src")
    whole = Window.partitionBy("n_regionkey")
    return _arcs(n.select("src", F.coalesce(F.lead("src").over(w), F.min("src").over(whole)).alias("dst")))


def region_clique(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All nations of a region, both ways."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("src"), "n_regionkey")
    return _arcs(n.join(n.select(F.col("src").alias("dst"), "n_regionkey"), "n_regionkey").select("src", "dst"))


BUILDERS = {
    "g1": buyer_succession, "g2": co_order, "g3": supplier_reach, "g4": user_succession, "g5": vector_knn,
    "g6": page_links, "g7": doc_lineage, "g8": turn_chain, "g9": region_ring,
}


def merge_parallel(edges: DataFrame, how: str = "sum", w: str = "w") -> DataFrame:
    """One arc for parallel ones: ``sum``, ``max``, or ``noisy_or`` of probabilities."""
    agg = {"sum": F.sum(w), "max": F.max(w), "noisy_or": 1 - F.exp(F.sum(F.log(1 - F.col(w))))}[how]
    return edges.where("src <> dst").groupBy("src", "dst").agg(agg.alias(w))


def weigh(arcs: DataFrame, scheme: str = "inverse_indegree", p: float = 0.1) -> DataFrame:
    """Arcs with IC probabilities as integers, ``src, dst, w, p31, ekey``; an arc fires when its coin is below ``p31``.

    Schemes: ``uniform_random``, ``constant``, ``inverse_indegree``, ``three_level`` and ``frequency``.
    """
    into = Window.partitionBy("dst")
    div = lambda: F.expr("__num div __den")
    m = F.lit(coins.M).cast("long")
    if scheme == "uniform_random":
        out = arcs.withColumn("p31", coins.coin_col(0, F.col("src"), F.col("dst"), coins.TAG_WEIGHT))
    elif scheme == "constant":
        out = arcs.withColumn("p31", F.lit(int(p * coins.M)).cast("long"))
    elif scheme == "inverse_indegree":
        out = arcs.withColumn("__num", m).withColumn("__den", F.count("*").over(into)).withColumn("p31", div()).drop("__num", "__den")
    elif scheme == "three_level":
        level = coins.coin_col(0, F.col("src"), F.col("dst"), coins.TAG_LEVEL) % 3
        out = arcs.withColumn("p31", F.when(level == 0, F.lit(coins.M // 10)).when(level == 1, F.lit(coins.M // 100)).otherwise(F.lit(coins.M // 1000)).cast("long"))
    elif scheme == "frequency":
        out = arcs.withColumn("__num", m * F.col("w").cast("long")).withColumn("__den", F.sum(F.col("w").cast("long")).over(into)).withColumn("p31", div()).drop("__num", "__den")
    else:
        raise ValueError(scheme)
    return out.withColumn("ekey", coins.edge_key(F.col("src"), F.col("dst"))).select("src", "dst", F.col("w").cast("double").alias("w"), "p31", "ekey")


def lt_intervals(arcs: DataFrame, scheme: str = "random_mass", mu: float = 1.0) -> DataFrame:
    """Arcs with half-open intervals ``lo31, hi31`` of the LT pick; what they leave of [0, 2^31-1) is no pick.

    ``full_mass``: the intervals into a node fill the range. ``random_mass``: they fill a share drawn by the node's
    coin. ``fixed_mass``: they fill ``mu`` of it. Weights must be positive integers with sums below 2^32 into a node.
    """
    order = Window.partitionBy("dst").orderBy("src")
    w = F.col("w").cast("long")
    mass = {
        "full_mass": F.lit(coins.M).cast("long"),
        "random_mass": coins.coin_col(F.col("dst"), F.lit(0), F.lit(0), coins.TAG_MASS),
        "fixed_mass": F.lit(int(mu * coins.M)).cast("long"),
    }[scheme]
    out = arcs.select("src", "dst", w.alias("w"), mass.alias("mass"), F.sum(w).over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"), F.sum(w).over(Window.partitionBy("dst")).alias("total"))
    return out.select("src", "dst", F.expr("(mass * (upto - w)) div total").alias("lo31"), F.expr("(mass * upto) div total").alias("hi31"))


def nodes_of(edges: DataFrame, more: DataFrame | None = None) -> DataFrame:
    """All ends of edges, and isolated nodes from ``more``."""
    ends = edges.select(F.col("src").alias("node")).union(edges.select("dst"))
    return (ends.union(more.select("node")) if more is not None else ends).distinct()


def dense_index(nodes: DataFrame, parts: int = 64) -> DataFrame:
    """``node, idx`` with idx 0..n-1 in ascending order of node, by ranges: rank in a range plus the sizes of those before."""
    cuts = nodes.agg(F.percentile_approx("node", [i / parts for i in range(1, parts)]).alias("c")).first().c or []
    cuts = sorted(set(cuts))
    rng = F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda c: c < F.col("node"))) if cuts else F.lit(0)
    placed = nodes.select("node", rng.cast("int").alias("r"))
    sizes = {x.r: x.c for x in placed.groupBy("r").agg(F.count("*").alias("c")).collect()}  # one row a range
    before, total = [], 0
    for r in range(len(cuts) + 1):
        before.append(total)
        total += sizes.get(r, 0)
    offset = F.get(F.array(*[F.lit(b).cast("long") for b in before]), F.col("r"))
    local = F.row_number().over(Window.partitionBy("r").orderBy("node")) - 1
    return placed.select("node", (offset + local).alias("idx"))
