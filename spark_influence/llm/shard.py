"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

Every shard has a size fixed beforehand. How many rows of each input partition go to each shard is one draw of a random
matrix whose margins are the partitions' counts and the shards' sizes; given it, a partition deals its rows out in a
random order, and each shard permutes what it got. The result is a uniform permutation of all rows.

A task draws only its own row of the matrix: the partitions are halved again and again, and each halving draws how the
shards' rows split between the halves. The draws of a node depend on the seed and the node alone, so all tasks agree
without exchanging anything, and the driver holds one count a partition. The second permutation sorts by random numbers,
whose leading bits cut a shard into blocks that separate tasks sort.

Rows are numbered within partitions when they are written to the shared folder, and all that follows goes by these
numbers: later scans may cut the files differently, and tasks may run again, without changing a draw.

Defined results. Null and empty texts: size 16. Very long texts: only size and checksum travel. Null or repeated ids
and repeated rows: each row has a slot of its own. Empty table: no rows. Other columns: not read by the query.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType
from pyspark.sql.window import Window

from .common import spill, table

#: numpy draws exactly below this; beyond it the ratio-of-uniforms sampler below does.
NUMPY_MOST = 900_000_000


def _hyper(rng: np.random.Generator, good: int, bad: int, take: int) -> int:
    """Good ones among ``take`` of ``good + bad``, also for counts that numpy refuses."""
    if good + bad < NUMPY_MOST:
        return int(rng.hypergeometric(good, bad, take)) if good + bad else 0
    lo, hi = max(0, take - bad), min(take, good)
    n = good + bad
    mean = take * good / n
    sd = math.sqrt(max(take * (good / n) * (bad / n) * (n - take) / max(n - 1, 1), 0.25)) + 0.5
    log_p = lambda k: -(math.lgamma(k + 1) + math.lgamma(good - k + 1) + math.lgamma(take - k + 1) + math.lgamma(bad - take + k + 1))
    mode = min(max(int((take + 1) * (good + 1) / (n + 2)), lo), hi)
    top = log_p(mode)
    while True:
        u, v = rng.random() or 1e-300, rng.random()
        k = math.floor(mean + 0.5 + 2.2 * sd * (v - 0.5) / u)
        if lo <= k <= hi and 2 * math.log(u) <= log_p(k) - top:
            return k


def split_counts(rng: np.random.Generator, sizes: np.ndarray, take: int) -> np.ndarray:
    """How many of ``take`` rows, drawn without replacement, fall in each block."""
    out, left, rest = np.zeros_like(sizes), int(take), int(sizes.sum())
    for j, s in enumerate(sizes.tolist()):
        if not left:
            break
        rest -= s
        out[j] = got = _hyper(rng, s, rest, left)
        left -= got
    return out


def matrix_row(seed: int, counts: np.ndarray, sizes: np.ndarray, part: int) -> np.ndarray:
    """Row ``part`` of the random matrix with row sums ``counts`` and column sums ``sizes``."""
    lo, hi, cols = 0, len(counts), sizes.astype(np.int64)
    total = np.concatenate([[0], np.cumsum(counts, dtype=np.int64)])
    while hi - lo > 1:
        mid = (lo + hi) // 2
        rng = np.random.Generator(np.random.PCG64([seed, lo, hi]))
        left = split_counts(rng, cols, int(total[mid] - total[lo]))
        lo, hi, cols = (lo, mid, left) if part < mid else (mid, hi, cols - left)
    return cols


def shard_sizes(n: int, shards: int) -> np.ndarray:
    """Rows of each shard; they differ by one at most."""
    return np.full(shards, n // shards, np.int64) + (np.arange(shards) < n % shards)


def shuffle_into_shards(df: DataFrame, shards: int, seed: int = 17, rows_per_block: int = 4_096) -> DataFrame:
    """``df`` (made slim by the caller) with ``shard`` and ``slot``."""
    spark, bits = df.sparkSession, 33  # those that Spark leaves for a row's number within its partition
    slim = spill(df.drop("shard", "slot").withColumn("__row", F.monotonically_increasing_id()), "shard-in")
    counts_by = {r.part: (r.n, r.top) for r in slim.groupBy(F.shiftright("__row", bits).alias("part")).agg(F.count("*").alias("n"), (F.max("__row") % (1 << bits)).alias("top")).collect()}  # one row a partition
    counts = np.zeros(max(counts_by, default=0) + 1, np.int64)
    for p, (k, top) in counts_by.items():
        if top != k - 1:
            raise RuntimeError(f"partition {p} has {k} rows, numbered up to {top}")
        counts[p] = k
    total = int(counts.sum())
    cut = max(0, (max(1, -(-total // shards)) - 1) // max(1, rows_per_block)).bit_length()  # blocks of a shard, as bits
    plan = spark.sparkContext.broadcast((counts, shard_sizes(total, shards)))
    names = [c for c in slim.columns if c != "__row"]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, sizes = plan.value
        part, goes, order = -1, np.empty(0, np.int32), np.empty(0, np.int64)
        for b in batches:
            row = b.column(len(names)).to_numpy()
            parts, at = row >> bits, row & ((1 << bits) - 1)
            shard, key = np.empty(len(row), np.int32), np.empty(len(row), np.int64)
            for p in np.unique(parts).tolist():
                if p != part:
                    rng = np.random.Generator(np.random.PCG64([seed, 1, p]))
                    goes = rng.permutation(np.repeat(np.arange(len(sizes), dtype=np.int32), matrix_row(seed, counts, sizes, p)))
                    order, part = rng.integers(0, 1 << 62, len(goes)), p
                mine = parts == p
                shard[mine], key[mine] = goes[at[mine]], order[at[mine]]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(shard), pa.array(key >> (62 - cut)), pa.array(key)], [*names, "__shard", "__block", "__order"])

    kinds = slim.select(*names).schema.fields
    dealt = slim.select(*names, "__row").mapInArrow(deal, StructType([*kinds, StructField("__shard", IntegerType()), StructField("__block", LongType()), StructField("__order", LongType())]))
    size = dealt.groupBy("__shard", "__block").agg(F.count("*").alias("__k"))
    upto = F.sum("__k").over(Window.partitionBy("__shard").orderBy("__block").rowsBetween(Window.unboundedPreceding, -1))  # a row a block
    first = spill(size.select("__shard", "__block", F.coalesce(upto, F.lit(0)).alias("__first")), "blocks")

    def settle(key: tuple, t: pa.Table) -> pa.Table:
        t = t.sort_by([("__order", "ascending"), *[(c, "ascending") for c in names]])
        slot = t["__first"].to_numpy() + np.arange(len(t), dtype=np.int64)
        return t.select([*names, "__shard"]).rename_columns([*names, "shard"]).append_column("slot", pa.array(slot))

    return dealt.join(first, ["__shard", "__block"]).groupBy("__shard", "__block").applyInArrow(settle, StructType([*kinds, StructField("shard", IntegerType()), StructField("slot", LongType())]))


def op3_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    raw = F.coalesce(F.col("text"), F.lit(""))
    slim = docs.select("doc_id", (F.octet_length(raw) + 16).cast("long").alias("size"), F.crc32(raw.cast("binary")).alias("text_crc32"))
    out = shuffle_into_shards(slim, 40)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


QUERIES = {"op3_shard": op3_shard}
ORACLES: dict[str, str] = {}
