"""Mixing sources to target weights by fitting token budgets exactly.

The documents of a source are counted by exact length. The budget of a source is first spent on whole epochs, then the
rest on a subset of documents: an even share of each length's count, and what rounding leaves open is closed by
bounded-knapsack dynamic programming over the remaining counts, whose table is a bit set of reachable sums. Which
documents of a length are taken is decided by a seeded hash.

Only the histogram (source, length, count) meets in one place per source; it has no more rows than there are
different lengths. Documents are ranked within (source, length, hash range), so a length that a third of a source
shares is spread over many tasks.

Defined results. Null and empty texts: size 0, never worth a word, ``taken`` 0. Null source: a source of its own, last
in order. Null or repeated ids: each row counts by itself; rows equal in all columns are told apart by nothing and
share the hash, so which of them is taken is immaterial. Very long texts: counted whole. Empty table: no rows.
Columns of the same names as those added are replaced.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType
from pyspark.sql.window import Window

from .common import spill, table

#: Words left to the dynamic programme; its table has so many bits.
DP_WORDS = 1 << 17
#: Hash ranges a (source, length) group is ranked in.
RANGES = 256
ADDED = ("size", "source_size", "target", "times", "taken")


def n_words(text: Column) -> Column:
    """Number of ``[^\\x20\\x09-\\x0D]+`` in the text; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def fill_targets(sizes: Sequence[int], weights: Sequence[float], share: float, most: float) -> list[float]:
    """Share ``share`` of all sizes by weight; none above ``most`` times its size, the excess reshared."""
    target, open_, budget = [0.0] * len(sizes), set(range(len(sizes))), share * sum(sizes)
    while open_:
        unit = budget / sum(weights[i] for i in open_)
        full = [i for i in open_ if unit * weights[i] > most * sizes[i]]
        if not full:
            for i in open_:
                target[i] = unit * weights[i]
            break
        for i in full:
            target[i] = most * sizes[i]
            budget -= target[i]
            open_.discard(i)
    return target


def fit_counts(lengths: np.ndarray, counts: np.ndarray, budget: int, dp_words: int = DP_WORDS) -> np.ndarray:
    """How many documents of each length to take so that their words sum to ``budget``, or as near below as can be found."""
    total = int((lengths * counts).sum())
    if budget <= 0 or not total:
        return np.zeros_like(counts)
    if budget >= total:
        return counts.copy()
    take = np.array([int(c) * budget // total for c in counts.tolist()], dtype=np.int64)
    left = budget - int((lengths * take).sum())
    for i in np.argsort(-lengths, kind="stable"):  # long ones first, down to what the table can hold
        if left <= dp_words // 2:
            break
        more = min(int(counts[i] - take[i]), (left - dp_words // 4) // max(int(lengths[i]), 1))
        if more > 0:
            take[i] += more
            left -= more * int(lengths[i])
    items: list[tuple[int, int, int]] = []  # length index, copies, words; copies by binary splitting
    for i in np.argsort(lengths, kind="stable"):
        w, free, k = int(lengths[i]), int(counts[i] - take[i]), 1
        free = min(free, left // w) if w else 0
        while free > 0:
            k = min(k, free)
            items.append((int(i), k, k * w))
            free -= k
            k *= 2
    reach, mask = 1, (1 << (left + 1)) - 1
    first = {0: -1}
    for j, (_, _, words) in enumerate(items):
        new = (reach << words) & mask & ~reach
        if new:
            bits = np.flatnonzero(np.unpackbits(np.frombuffer(new.to_bytes(left // 8 + 1, "little"), np.uint8), bitorder="little"))
            first.update(dict.fromkeys(bits.tolist(), j))
            reach |= new
        if reach >> left & 1:
            break
    s = reach.bit_length() - 1
    while s:
        i, k, words = items[first[s]]
        take[i] += k
        s -= words
    return take


def plan_sources(hist: DataFrame, source: str, weights: Sequence[float], share: float, most: float) -> DataFrame:
    """``(source, source_size, target)``, one row a source; the number of sources is that of a catalogue."""
    rows = hist.groupBy(source).agg(F.sum(F.col("size") * F.col("n")).alias("s")).collect()
    rows.sort(key=lambda r: (r[source] is None, (r[source] or "").encode("utf-8", "surrogatepass")))
    sizes = [int(r.s) for r in rows]
    targets = fill_targets(sizes, [weights[i % len(weights)] for i in range(len(rows))], share, most)
    return hist.sparkSession.createDataFrame([(r[source], s, float(t)) for r, s, t in zip(rows, sizes, targets, strict=True)], f"{source} string, source_size long, target double")


def mix(df: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, most: float = 2.0, seed: int = 11, text: str = "text", source: str = "source", id_col: str = "doc_id", size: Column | None = None) -> DataFrame:
    """``df`` with ``size, source_size, target, times`` (copies that the mix takes) and ``taken`` (their words).

    ``size`` may be given as a column expression of ``df``; else it is the number of words of ``text``.
    """
    base = df.drop(*ADDED).withColumn("size", n_words(F.col(text)) if size is None else size)
    h = F.xxhash64(F.lit(seed), F.col(id_col), *([F.xxhash64(F.col(text))] if text in df.columns else []))
    base = base.withColumn("__h", h).withColumn("__range", F.shiftrightunsigned(F.col("__h"), 56).cast("int"))
    hist = spill(base.groupBy(source, "size").agg(F.count("*").alias("n")), "lengths")
    sources = plan_sources(hist, source, weights, share, most)

    def close(t: pa.Table) -> pa.Table:
        t = t.sort_by("size")
        lengths, counts = t["size"].to_numpy().astype(np.int64), t["n"].to_numpy().astype(np.int64)
        whole, goal = int(t["source_size"][0].as_py()), float(t["target"][0].as_py())
        epochs = min(int(goal // whole) if whole else 0, int(most))
        rest = 0 if epochs >= most else round(goal - epochs * whole)
        return t.append_column("epochs", pa.array(np.full(len(t), epochs, np.int32))).append_column("extra", pa.array(fit_counts(lengths, counts, rest)))

    chosen = hist.join(sources, hist[source].eqNullSafe(sources[source])).drop(sources[source])
    plan = spill(chosen.groupBy(source).applyInArrow(close, StructType([*chosen.schema.fields, StructField("epochs", IntegerType()), StructField("extra", LongType())])), "plan")

    # rank only where some but not all of a length are taken: rank = rows of lower ranges + place in its own range
    g = ["__s", "size"]
    rows = base.withColumn("__s", F.coalesce(F.concat(F.lit("="), F.col(source)), F.lit("")))
    plan = plan.select(F.coalesce(F.concat(F.lit("="), F.col(source)), F.lit("")).alias("__s"), "size", "source_size", "target", F.col("epochs").alias("__epochs"), F.col("extra").alias("__extra"))
    per_range = rows.groupBy(*g, "__range").agg(F.count("*").alias("__k"))
    lower = per_range.withColumn("__before", F.sum("__k").over(Window.partitionBy(*g).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)))
    lower = lower.join(plan, g).select(*g, "__range", F.coalesce("__before", F.lit(0)).alias("__before"), "source_size", "target", "__epochs", "__extra")
    place = F.row_number().over(Window.partitionBy(*g, "__range").orderBy("__h", id_col))
    out = rows.withColumn("__place", place).join(lower, [*g, "__range"])
    times = (F.col("__epochs") + (F.col("__before") + F.col("__place") <= F.col("__extra")).cast("int")).alias("times")
    kept = [c for c in df.columns if c not in ADDED]
    return out.select(*kept, "size", "source_size", "target", times).withColumn("taken", F.col("size") * F.col("times"))


def op4_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    # texts are read once; the mix works on what is left of them
    slim = spill(docs.select("doc_id", "source", n_words(F.col("text")).alias("size"), F.crc32(F.col("text").cast("binary")).alias("c")), "sizes")
    out = mix(slim.withColumnRenamed("size", "words").withColumnRenamed("c", "check"), size=F.col("words"), text="check")
    return out.select("doc_id", "size", "source_size", "target", "taken")


QUERIES = {"op4_mix": op4_mix}
ORACLES: dict[str, str] = {}
