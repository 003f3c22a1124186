"""Cost and accuracy measures of runs, collections and graphs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

RUNS = "run_id string, graph string, model string, eps double, k int, engine string, workers int, phase string, seconds double"


def timed(run: Callable) -> tuple[object, float]:
    t = time.time()
    out = run()
    return out, time.time() - t


def run_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RUNS)


def speedup(runs: DataFrame, base: str) -> DataFrame:
    """Seconds of the base engine over each run's; ``same_config`` says whether eps and k are the base's."""
    total = runs.groupBy("graph", "engine", "workers", "eps", "k").agg(F.sum("seconds").alias("seconds"))
    b = total.where(F.col("engine") == base).groupBy("graph").agg(F.first("seconds").alias("base_s"), F.first("eps").alias("base_eps"), F.first("k").alias("base_k"))
    return total.join(b, "graph").select("graph", "engine", "workers", "eps", "k", F.round("seconds", 6).alias("seconds"), F.round(F.col("base_s") / F.col("seconds"), 2).alias("speedup"), ((F.col("eps") == F.col("base_eps")) & (F.col("k") == F.col("base_k"))).alias("same_config"))


def scaling(runs: DataFrame, base_workers: int) -> DataFrame:
    """Speedup over ``base_workers`` and efficiency."""
    total = runs.groupBy("graph", "engine", "workers").agg(F.sum("seconds").alias("seconds"))
    b = total.where(F.col("workers") == base_workers).select("graph", "engine", F.col("seconds").alias("base_s"))
    s = F.col("base_s") / F.col("seconds")
    return total.join(b, ["graph", "engine"]).select("graph", "engine", "workers", F.round(s, 4).alias("scaling"), F.round(s * base_workers / F.col("workers"), 4).alias("efficiency"))


def size_hist(rr: DataFrame) -> DataFrame:
    """``size, sets``."""
    return rr.groupBy("sid").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("sets"))


def size_shares(rr: DataFrame, cap: int = 8) -> DataFrame:
    """Number of sets, mean and largest size, shares below ten and above the cap in per cent."""
    s = rr.groupBy("sid").agg(F.count("*").alias("size"))
    pct = lambda c: F.round(100 * F.avg(c.cast("double")), 4)
    return s.agg(F.count("*").alias("sets"), F.round(F.avg("size"), 4).alias("mean"), F.max("size").alias("largest"), pct(F.col("size") < 10).alias("below_ten"), pct(F.col("size") > cap).alias("above_cap"))


def footprint(rr: DataFrame, n: int) -> DataFrame:
    """Members and bytes of the collection in long, list and mask form, and the worst case theta times n."""
    s = rr.groupBy("sid").agg(F.count("*").alias("size"))
    return s.agg(F.count("*").alias("theta"), F.sum("size").alias("members")).select("theta", "members", (F.col("members") * 16).alias("long_bytes"), (F.col("members") * 8 + F.col("theta") * 16).alias("list_bytes"), (F.col("theta") * (n + 8)).alias("mask_bytes"), (F.col("theta") * n).alias("worst_members"))


def balance(rr: DataFrame) -> DataFrame:
    """Largest over mean members a partition."""
    per = rr.groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("members"))
    return per.agg(F.count("*").alias("tasks"), F.max("members").alias("largest"), F.round(F.max("members") / F.avg("members"), 4).alias("imbalance"))


def graph_stats(edges: DataFrame) -> DataFrame:
    """``nodes, edges, avg_deg_ev, avg_deg_2ev, max_out, max_in, max_total``."""
    deg = edges.select(F.col("src").alias("node"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(edges.select("dst", F.lit(0), F.lit(1)))
    per = deg.groupBy("node").agg(F.sum("o").alias("o"), F.sum("i").alias("i"))
    m = F.sum("o")
    n = F.count("*")
    return per.agg(n.alias("nodes"), m.alias("edges"), F.round(m / n, 6).alias("avg_deg_ev"), F.round(2 * m / n, 6).alias("avg_deg_2ev"), F.max("o").alias("max_out"), F.max("i").alias("max_in"), F.max(F.col("o") + F.col("i")).alias("max_total"))


def work(rr: DataFrame, edges: DataFrame) -> DataFrame:
    """``sid, examined``: arcs into the members of each set."""
    indeg = edges.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("d"))
    return rr.join(indeg, "node", "left").groupBy("sid").agg(F.coalesce(F.sum("d"), F.lit(0)).cast("long").alias("examined"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """``common, together, jaccard`` of two seed sets."""
    x, y = a.select("node").distinct(), b.select("node").distinct()
    both, either = x.intersect(y).agg(F.count("*").alias("common")), x.union(y).distinct().agg(F.count("*").alias("together"))
    return both.crossJoin(either).select("common", "together", F.round(F.col("common") / F.col("together"), 6).alias("jaccard"))


def rank_overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """``depth, common``: nodes that the first ``depth`` picks of both share."""
    both = a.select("node", F.col("rank").alias("ra")).join(b.select("node", F.col("rank").alias("rb")), "node").select(F.greatest("ra", "rb").alias("depth")).groupBy("depth").agg(F.count("*").alias("new"))
    depths = a.select(F.col("rank").alias("depth")).union(b.select("rank")).distinct()
    return depths.join(both, "depth", "left").select("depth", F.sum(F.coalesce("new", F.lit(0))).over(Window.orderBy("depth").rowsBetween(Window.unboundedPreceding, 0)).alias("common"))  # k rows


def frontier_profile(rr_depth: DataFrame) -> DataFrame:
    """``depth, members, visits``: how frontiers grow and shrink."""
    return rr_depth.groupBy("depth").agg(F.count("*").alias("members"), F.countDistinct("sid").alias("visits"))


def spread_gap(estimated: float, simulated: DataFrame) -> DataFrame:
    """Estimate from the sets, simulated mean, and their distance in standard errors."""
    return simulated.select(F.round(F.lit(estimated), 6).alias("estimated"), "mean", "stderr", F.round(F.abs(F.col("mean") - F.lit(estimated)) / F.col("stderr"), 4).alias("errors_apart"))


def comm(rr: DataFrame, k: int) -> DataFrame:
    """Rows of partial histograms merged in one count, driver round trips of k plain picks."""
    local = rr.groupBy(F.spark_partition_id().alias("p"), "node").agg(F.count("*").alias("c"))
    return local.agg(F.count("*").alias("merged_rows"), (F.count("*") * 16).alias("merged_bytes"), F.lit(2 * k).alias("round_trips"))
