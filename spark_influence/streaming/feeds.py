"""Structured Streaming over the event table: windows, late rows, duplicates, and a growing succession graph."""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.storage import materialise, shared_dir, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def source(spark: SparkSession, d: str, files: int = 1) -> DataFrame:
    """The event files as a stream; ``ts`` is made a TIMESTAMP, which watermarks need. With ``files`` the events are first
    dealt by time to so many files in the shared folder, of which a trigger takes one."""
    events = table(spark, d, "events")
    if files == 1:
        folder, one = (f"{d}/" if not d.endswith("/") else d), spark.readStream.option("pathGlobFilter", "events.parquet")
    else:
        folder = f"{shared_dir(spark)}/feed-{uuid.uuid4().hex}"
        for i in range(files):
            events.where(F.pmod(F.xxhash64("event_id"), F.lit(files)) == i).coalesce(1).write.mode("append").parquet(folder)
        one = spark.readStream.option("maxFilesPerTrigger", 1)
    return one.schema(events.schema).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", keys: list[str] | None = None, progress: list[dict] | None = None) -> DataFrame:
    """Run a stream over what is there now and return what it wrote.

    In ``update`` mode every batch is kept under its number, and of the rows of a key that of the last batch counts.
    """
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)

    def keep(batch: DataFrame, epoch: int) -> None:
        to = f"{base}/out" if mode == "complete" else f"{base}/out/epoch={epoch}"
        batch.write.mode("overwrite").parquet(to)  # a repeated batch writes the same again

    q = writer.format("parquet").option("path", f"{base}/out").start() if mode == "append" else writer.foreachBatch(keep).start()
    q.awaitTermination()
    if progress is not None:
        progress += [dict(p) if isinstance(p, dict) else json.loads(p.json) for p in q.recentProgress]
    if mode != "update":
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    rows = spark.read.schema(stream.schema.add("epoch", "long")).parquet(f"{base}/out")
    last = Window.partitionBy(*keys).orderBy(F.desc("epoch"))
    return rows.withColumn("__r", F.row_number().over(last)).where("__r = 1").drop("__r", "epoch")


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sliding(events: DataFrame, size: str = "1 day", slide: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", "1 day").groupBy(F.window("ts", size, slide)).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


query("stream_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: drain(tumbling(source(s, d)), "complete"))
query("stream_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts), time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 12 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 18 HOUR]) AS start FROM events) GROUP BY 1")(lambda s, d: drain(sliding(source(s, d)), "complete"))
_SESSIONS = "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS no FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, no"
query("stream_sessions", _SESSIONS)(lambda s, d: drain(sessions(source(s, d)), "complete"))  # those still open too
query("stream_update", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")(lambda s, d: drain(source(s, d, 3).groupBy("event_type").agg(F.count("*").alias("n")), "update", ["event_type"]))
query("stream_append", "SELECT event_id, user_id FROM events WHERE value > 90")(lambda s, d: drain(source(s, d).where("value > 90").select("event_id", "user_id")))


@query("stream_dedup", "SELECT event_id FROM events")
def stream_dedup(spark, d):
    """Each event twice in, once out."""
    e = source(spark, d).select("event_id", "ts")
    return drain(e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


@query("stream_rate", "SELECT range AS value, range // 100 AS batch FROM range(300)")
def stream_rate(spark, d, rows=100, batches=3):
    """The rate source of fixed batches into the memory sink, stopped once ``batches`` of them are in the sink's table."""
    name = f"rate_{uuid.uuid4().hex}"
    feed = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).option("numPartitions", 2).load()
    q = feed.select("value", F.expr(f"value div {rows}").alias("batch")).writeStream.format("memory").queryName(name).start()
    try:
        while q.isActive and ((last := q.lastProgress) is None or last["batchId"] < batches):
            q.awaitTermination(0.05)
    finally:
        q.stop()
    return spark.table(name).where(F.col("value") < rows * batches)


@query("stream_static_join", "SELECT event_id, n_name FROM events JOIN nation ON user_id % 25 = n_nationkey")
def stream_static(spark, d):
    nation = table(spark, d, "nation").select("n_nationkey", "n_name")
    return drain(source(spark, d).join(F.broadcast(nation), F.col("user_id") % 25 == F.col("n_nationkey")).select("event_id", "n_name"))


@query("stream_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def stream_interval(spark, d):
    e = source(spark, d).select("event_id", "ts", "user_id", "event_type")
    a = e.where("event_type = 'purchase'").select(F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.col("user_id").alias("ua")).withWatermark("ta", "60 days")
    b = e.where("event_type = 'click'").select(F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.col("user_id").alias("ub")).withWatermark("tb", "60 days")
    return drain(a.join(b, F.expr("ua = ub AND tb BETWEEN ta AND ta + INTERVAL 1 HOUR")).select("a", "b"))


@query("stream_succession", "SELECT src, dst, count(*) AS w FROM (SELECT lag(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS src, user_id AS dst FROM events) WHERE src <> dst GROUP BY 1, 2")
def stream_succession(spark, d):
    """Succession arcs per event type by a stateful operator that remembers the last user of each type."""
    def follow(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        last = state.get[0] if state.exists else None
        users = rows["user_id"].tolist()
        before = [last, *users[:-1]]
        state.update((users[-1],))
        out = [(a, b) for a, b in zip(before, users) if a is not None and a != b]
        yield pd.DataFrame({"src": [int(a) for a, _ in out], "dst": [int(b) for _, b in out]})

    e = source(spark, d).select("event_type", "ts", "event_id", "user_id")
    arcs = e.groupBy("event_type").applyInPandasWithState(follow, "src long, dst long", "last long", "append", "NoTimeout")
    return drain(arcs).groupBy("src", "dst").agg(F.count("*").alias("w"))


@query("stream_late_rows", "SELECT 1 AS seen_late, count(*) AS kept FROM events")
def stream_late(spark, d):
    """A row older than the watermark, fed after all others, is dropped and counted as such."""
    folder = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    events = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    for half in (0, 1):  # a trigger drops rows by the watermark that the trigger before it ran with
        events.where(F.pmod("event_id", F.lit(2)) == half).coalesce(1).write.mode("append").parquet(folder)
    late = events.agg(F.min("event_id").alias("event_id"), F.min("ts").alias("ts")).withColumn("ts", F.col("ts") - F.expr("INTERVAL 90 DAYS"))
    late.coalesce(1).write.mode("append").parquet(folder)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    seen: list[dict] = []
    counts = stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    kept = drain(counts.select(F.col("w.start").alias("start"), "n"), "update", ["start"], seen)
    dropped = sum(o["numRowsDroppedByWatermark"] for p in seen for o in p["stateOperators"])
    return kept.agg(F.lit(int(dropped)).alias("seen_late"), F.sum("n").alias("kept"))


def stale_sets(rr: DataFrame, changed: DataFrame) -> DataFrame:
    """Samples to draw again after arcs changed: a set is invalid only if it holds the ``dst`` of a changed arc."""
    return rr.join(changed.select(F.col("dst").alias("node")).distinct(), "node", "left_semi").select("sid").distinct()


def refresh_per_trigger(spark: SparkSession, d: str, samples: int, k: int, triggers: int = 3) -> list[tuple[int, int, int, str]]:
    """``(trigger, arcs, stale sets, seeds)``: events arrive in shares; each trigger adds its arcs to the graph,
    draws anew only the sets that the changed arcs can touch, and selects again."""
    from ..operators import cover
    from ..plans import solve
    from ..sources import graphs

    held: dict = {"rr": None, "events": None, "rows": []}

    def step(batch: DataFrame, epoch: int) -> None:
        new = materialise(batch.select("ts", "event_id", "user_id"), "feed")
        held["events"] = new if held["events"] is None else held["events"].unionByName(new)
        w = Window.partitionBy(F.to_date("ts")).orderBy("ts", "event_id")
        arcs = graphs._arcs(held["events"].select(F.lag("user_id").over(w).alias("src"), F.col("user_id").alias("dst")))
        nodes = table(spark, d, "events").select(F.col("user_id").alias("node")).distinct()  # all users are nodes from the start
        p = solve.problem(arcs, "ic", nodes=nodes)
        weights = materialise(p.edges.select("src", "dst", "p31"), "weights")
        if held["rr"] is None:
            stale, rr = samples, p.draw(0, samples)
        else:
            changed = weights.exceptAll(held["weights"]).unionByName(held["weights"].exceptAll(weights)).select("dst").distinct()
            sids = materialise(stale_sets(held["rr"], changed), "stale")
            stale, rr = sids.count(), held["rr"].join(sids, "sid", "left_anti").unionByName(p.replica.ic(0, 0, sids=sids))
        held["rr"], held["weights"] = materialise(rr, "sets"), weights
        seeds = cover.greedy_batched(held["rr"], k).orderBy("rank").collect()  # k rows
        held["rows"].append((epoch, arcs.count(), stale, ",".join(str(r.node) for r in seeds)))

    base = f"{shared_dir(spark)}/refresh-{uuid.uuid4().hex}"
    q = source(spark, d, triggers).writeStream.foreachBatch(step).option("checkpointLocation", base).trigger(availableNow=True).start()
    q.awaitTermination()
    return held["rows"]


@query("stream_refresh_sets")
def stream_refresh(spark, d):
    """Per trigger: arcs so far, the sets that its new arcs made stale, and the seeds selected after they were drawn anew."""
    return spark.createDataFrame(refresh_per_trigger(spark, d, 400, 5), "trigger long, arcs long, stale long, seeds string")
