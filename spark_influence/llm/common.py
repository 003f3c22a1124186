"""Shared plumbing of the corpus operators: reading tables, spilling to the shared folder, components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, or one of our own where a single local JVM has none."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        jsc = spark.sparkContext._jsc.sc()
        if jsc.getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith(("local[", "local*")) and spark.sparkContext.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ckpt-"))
        path = jsc.getCheckpointDir().get()
    return path.rstrip("/")


#: With this setting a query's shuffle files go when the query ends, not when the driver's JVM next collects garbage.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def _write(df: DataFrame, path: str) -> DataFrame:
    spark = df.sparkSession
    before = spark.conf.get(TIDY, None)
    spark.conf.set(TIDY, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(TIDY) if before is None else spark.conf.set(TIDY, before)
    return spark.read.schema(df.schema).parquet(path)


def spill(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage with a Parquet table in the shared folder; it survives the loss of any executor."""
    return _write(df, f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}")


class Scratch:
    """Spilled tables that are deleted once what is made of them is written: all of them when the block ends, or sooner by tag."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, dict[str, list[str]]()

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        self.drop(*list(self.paths))

    def spill(self, df: DataFrame, tag: str) -> DataFrame:
        path = f"{shared_dir(self.spark)}/{tag}-{uuid.uuid4().hex}"
        self.paths.setdefault(tag, []).append(path)
        return _write(df, path)

    def drop(self, *tags: str) -> None:
        sc = self.spark.sparkContext
        for tag in tags:
            for name in self.paths.pop(tag, []):
                path = sc._jvm.org.apache.hadoop.fs.Path(name)
                path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def slices(batch: pa.RecordBatch, column: int, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The batch in pieces of about ``most`` bytes of one binary or string column, one row at least."""
    upto = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
    cuts = [0, *(np.flatnonzero(np.diff(upto // most)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield batch.slice(a, b - a)


def release() -> None:
    """Give a worker's freed memory back to the system: workers outlive their tasks and would hold on to their largest."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def row_key(*cols: str) -> Column:
    """A 64-bit key of a row that also holds for null or repeated ids; identical rows share it on purpose."""
    return F.xxhash64(*[F.col(c) for c in cols])


def stars(edges: DataFrame, scratch: Scratch, per_task: int = 200_000) -> DataFrame:
    """``edges(a, b)`` thinned: each task ties the nodes that its edges connect to the smallest of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [b for b in batches if b.num_rows]
        if not found:
            return
        a, b = (np.concatenate([x.column(i).to_numpy() for x in found]) for i in (0, 1))
        names, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = list(range(len(names)))

        def find(x: int) -> int:
            while root[x] != x:
                root[x] = x = root[root[x]]
            return x

        for x, y in zip(at[: len(a)].tolist(), at[len(a) :].tolist()):
            x, y = find(x), find(y)
            root[max(x, y)] = min(x, y)
        top = np.array([find(x) for x in range(len(names))])
        out = np.flatnonzero(top != np.arange(len(names)))
        yield pa.RecordBatch.from_arrays([pa.array(names[top[out]]), pa.array(names[out])], ["a", "b"])
        release()

    held = scratch.spill(edges.select("a", "b").where("a <> b"), "edges")
    return held.coalesce(max(1, -(-held.count() // per_task))).mapInArrow(run, "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """Connected components of ``edges(a, b)`` as ``(node, comp)`` with comp the smallest node reachable.

    Tasks first thin their edges to stars. Every round then offers the smallest label around a node to the node and to
    what the node is labelled with, and halves the pointer chains; each round is written to the shared folder. The rounds end when
    none changes a label; halving makes them grow with the logarithm of the longest chain.
    """
    with Scratch(edges.sparkSession) as held:
        both = stars(edges, held)
        both = held.spill(both.union(both.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "arcs")
        held.drop("edges")
        labels = held.spill(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("comp")).select(F.col("a").alias("node"), "comp"), "labels")
        while True:
            near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("comp").alias("near"))
            seen = labels.join(near, labels.node == near.a).select("node", "comp", "near")
            offers = seen.select("node", "near").unionByName(seen.where("near < comp").select(F.col("comp").alias("node"), "near")).groupBy("node").agg(F.min("near").alias("near"))
            hooked = labels.join(offers, "node", "left").select("node", F.col("comp").alias("old"), F.least("comp", F.coalesce("near", "comp")).alias("comp"))
            hooked = held.spill(hooked, "hooked")
            held.drop("labels")
            jump = hooked.select(F.col("node").alias("p"), F.col("comp").alias("pp"))
            new = hooked.join(jump, hooked.comp == jump.p, "left").select("node", "old", F.least("comp", F.coalesce("pp", "comp")).alias("comp"))
            new = held.spill(new, "labels")
            held.drop("hooked")
            labels = new.select("node", "comp")
            if new.where("comp <> old").limit(1).count() == 0:
                return spill(labels, "components")
