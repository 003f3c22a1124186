"""Exact top-k by inner product: ball trees, one a shard, searched by branch and bound.

Shards are balls: a bounded sample of the vectors is halved at medians, and every vector goes down the halvings to a ball with
a centre from the sample and a radius measured over all its vectors. No inner product with a vector of a ball exceeds q.c + |q| r.
A ball with more vectors than a shard holds is dealt to several shards by hash. Within a shard a tree of smaller balls is
built in the same manner, and a block of queries walks it together: nodes are taken in order of their best bound, and a
query drops out of a node as soon as its bound falls below the query's k-th score so far. That score is shared: a first
round searches one shard of the query's own ball, and what it finds for the k-th place decides which other shards the
query travels to at all, and what these return.

Scores are inner products of integers, floor(64 x), and exact: sums stay below 2^53 by a check of the values' size, beyond
which Python's integers are used.

Defined results. Null vectors and vectors with null or non-finite components: no part, as query or candidate. Components and
scores beyond 64 bits: the nearest 64-bit integer, by which scores are ranked too. Empty vectors and other lengths: only
vectors of equal length have a product. Null ids: no query, no candidate. Repeated ids: rows of equal id and vector are one
query; every row of another id is a candidate. Ties: smaller vec_id first. Fewer candidates than k: all of them. Empty
table: no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import spill, table

LEAF, SHARD_ROWS, QUERY_BLOCK = 256, 8192, 4096
#: Vectors of the sample that balls are cut by, and balls of one length at most.
SAMPLE, BALLS = 16_384, 1024


class BallTree:
    """Nodes in arrays: centre, radius, slice of the reordered points, children."""

    def __init__(self, points: np.ndarray, leaf: int = LEAF):
        self.points, self.order = points.astype(np.float64), np.arange(len(points))
        self.centre: list[np.ndarray] = []
        self.radius: list[float] = []
        self.span: list[tuple[int, int]] = []
        self.children: list[tuple[int, int] | None] = []
        if len(points):
            self._build(0, len(points), leaf)

    def _build(self, lo: int, hi: int, leaf: int) -> int:
        me, todo = len(self.span), [(lo, hi, -1, 0)]
        while todo:
            lo, hi, parent, side = todo.pop()
            at = len(self.span)
            own = self.points[self.order[lo:hi]]
            c = own.mean(0)
            self.centre.append(c)
            self.radius.append(float(np.sqrt(((own - c) ** 2).sum(1).max())))
            self.span.append((lo, hi))
            self.children.append(None)
            if parent >= 0:
                kids = list(self.children[parent] or (-1, -1))
                kids[side] = at
                self.children[parent] = (kids[0], kids[1])
            spread = own.max(0) - own.min(0) if len(own) else np.zeros(1)
            if hi - lo > leaf and spread.max() > 0:  # equal points stay together
                axis = int(spread.argmax())
                mid = (hi - lo) // 2
                self.order[lo:hi] = self.order[lo:hi][np.argpartition(own[:, axis], mid)]
                todo += [(lo + mid, hi, at, 1), (lo, lo + mid, at, 0)]
        return me

    def finish(self) -> None:
        self.points = self.points[self.order]


def search(tree: BallTree, ids: np.ndarray, queries: np.ndarray, query_ids: np.ndarray, floor: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best ``k`` of the tree for each query, none below its ``floor``: row of the query, id, score.

    ``tree.finish()`` has been called and ``ids`` follow its order.
    """
    nq = len(queries)
    q = queries.astype(np.float64)
    length = np.sqrt((q**2).sum(1))
    kth = floor.astype(np.float64).copy()
    best_s = np.full((nq, k), -np.inf)
    best_i = np.full((nq, k), np.iinfo(np.int64).max)
    if not len(tree.span):
        return np.array([], int), np.array([], np.int64), np.array([])
    centres, radii = np.stack(tree.centre), np.array(tree.radius)
    bounds = q @ centres.T + length[:, None] * radii[None, :]
    bounds += 1e-9 * np.abs(bounds) + 1e-6  # rounding never hides a point
    todo = [(0, np.arange(nq))]
    while todo:
        node, who = todo.pop()
        who = who[bounds[who, node] >= kth[who]]
        if not len(who):
            continue
        kids = tree.children[node]
        if kids is None:
            lo, hi = tree.span[node]
            for at in range(lo, hi, 4 * LEAF):  # equal points can make a leaf large
                to = min(hi, at + 4 * LEAF)
                s = q[who] @ tree.points[at:to].T
                s[ids[None, at:to] == query_ids[who, None]] = -np.inf
                s[s < kth[who, None]] = -np.inf
                live = np.flatnonzero(s.max(1) > -np.inf)
                if not len(live):
                    continue
                rows = who[live]
                all_s = np.hstack([best_s[rows], s[live]])
                all_i = np.hstack([best_i[rows], np.broadcast_to(ids[at:to], (len(live), to - at))])
                order = np.lexsort((all_i, -all_s), axis=1)[:, :k]
                best_s[rows] = np.take_along_axis(all_s, order, 1)
                best_i[rows] = np.take_along_axis(all_i, order, 1)
                kth[rows] = np.maximum(kth[rows], best_s[rows, -1])
        else:
            # the child that promises more is searched first (the stack's top)
            promise = [float(np.median(bounds[who, c])) for c in kids]
            for c in sorted(kids, key=lambda c: promise[kids.index(c)]):
                todo.append((c, who))
    row, col = np.nonzero(best_s > -np.inf)
    return row, best_i[row, col], best_s[row, col]


def _search_shard(k: int):
    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        empty = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.int64())})
        if not len(left) or not len(right):
            return empty
        tree_points = _matrix(left)
        tree = BallTree(tree_points)
        tree.finish()
        ids = left["vec_id"].to_numpy().astype(np.int64)[tree.order]
        queries, query_ids = _matrix(right), right["query_id"].to_numpy().astype(np.int64)
        floor = right["floor"].to_numpy().astype(np.float64)
        most = [float(np.abs(m.astype(np.float64)).max(initial=0)) for m in (tree_points, queries)]
        if most[0] * most[1] * max(tree_points.shape[1], 1) >= 2.0**52:
            return _plain(tree_points[tree.order], ids, queries, query_ids, k)
        parts = []
        for at in range(0, len(queries), QUERY_BLOCK // 8):
            sl = slice(at, at + QUERY_BLOCK // 8)
            row, vec, score = search(tree, ids, queries[sl], query_ids[sl], floor[sl], k)
            parts.append(pa.table({"query_id": query_ids[sl][row], "vec_id": vec.astype(np.int64), "score": score.astype(np.int64)}))
        return pa.concat_tables([empty, *parts])

    return run


_MOST = (1 << 63) - 1


def _plain(points: np.ndarray, ids: np.ndarray, queries: np.ndarray, query_ids: np.ndarray, k: int) -> pa.Table:
    """For values too large for exact doubles: Python integers, no tree."""
    out: list[tuple[int, int, int]] = []
    for q, me in zip(queries.tolist(), query_ids.tolist()):
        scored = sorted((-max(-_MOST, min(_MOST, sum(int(a) * int(b) for a, b in zip(q, p)))), i) for p, i in zip(points.tolist(), ids.tolist()) if i != me)[:k]
        out += [(me, i, -s) for s, i in scored]
    return pa.table({"query_id": pa.array([r[0] for r in out], pa.int64()), "vec_id": pa.array([r[1] for r in out], pa.int64()), "score": pa.array([r[2] for r in out], pa.int64())})


def _matrix(t: pa.Table) -> np.ndarray:
    flat = t["v"].combine_chunks()
    flat = flat.chunk(0) if isinstance(flat, pa.ChunkedArray) else flat
    return flat.flatten().to_numpy().reshape(len(t), -1)


def ball_of(points: np.ndarray, cuts: list[tuple[int, float, int, int]]) -> np.ndarray:
    """The ball of each point by ``cuts``: (axis, value, next cut or ~ball below, the same above)."""
    out, todo = np.zeros(len(points), np.int32), [(0 if cuts else ~0, np.arange(len(points)))]
    while todo:
        at, who = todo.pop()
        if at < 0:
            out[who] = ~at
        elif len(who):
            axis, value, below, above = cuts[at]
            low = points[who, axis] < value
            todo += [(below, who[low]), (above, who[~low])]
    return out


def cut_balls(sample: np.ndarray, balls: int) -> tuple[list[tuple[int, float, int, int]], np.ndarray]:
    """Cuts at medians along the widest axis into at most ``balls`` balls, and the balls' centres."""
    cuts: list[tuple[int, float, int, int]] = []
    centres: list[np.ndarray] = []

    def add(own: np.ndarray, many: int) -> int:
        spread = own.max(0) - own.min(0) if own.size else np.zeros(1)
        axis = int(spread.argmax())
        value = float(np.median(own[:, axis])) if many > 1 and len(own) > 1 and spread.max() > 0 else None
        low = own[:, axis] < value if value is not None else np.zeros(len(own), bool)
        if value is None or not low.any() or low.all():
            centres.append(own.mean(0))
            return ~(len(centres) - 1)
        me = len(cuts)
        cuts.append((axis, value, 0, 0))
        cuts[me] = (axis, value, add(own[low], many // 2), add(own[~low], many - many // 2))
        return me

    add(sample, balls)
    return cuts, np.stack(centres)


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """``vectors(vec_id, v array<bigint>)`` against ``queries(query_id, v)``: ``query_id, rank, vec_id, score``.

    A candidate with the query's own id is left out. Both are read several times, so the caller writes them first.
    """
    spark = vectors.sparkSession
    cand = vectors.select("vec_id", "v", F.size("v").alias("dim"))
    fits: dict[int, tuple] = {}
    for r in cand.groupBy("dim").agg(F.count("*").alias("n")).collect():  # a row a length of vectors
        sample = cand.where(F.col("dim") == r.dim).orderBy(F.xxhash64("vec_id"), "vec_id").select("v").limit(SAMPLE).toArrow()
        fits[r.dim] = cut_balls(_matrix(sample).astype(np.float64), max(1, min(BALLS, -(-r.n // shard_rows))))
    plan = spark.sparkContext.broadcast(fits)  # at most BALLS centres a length

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            t = pa.Table.from_batches([b])
            dim, ball, far = t["dim"].to_numpy(), np.zeros(len(t), np.int32), np.zeros(len(t))
            for d in np.unique(dim).tolist():
                if d not in plan.value:
                    continue  # a query without candidates of its length
                cuts, centres = plan.value[d]
                who = np.flatnonzero(dim == d)
                points = _matrix(t.take(pa.array(who))).astype(np.float64)
                ball[who] = ball_of(points, cuts)
                far[who] = np.sqrt(((points - centres[ball[who]]) ** 2).sum(1))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(ball), pa.array(far)], [*b.schema.names, "ball", "far"])

    cand = spill(cand.mapInArrow(place, "vec_id long, v array<bigint>, dim int, ball int, far double"), "balls")
    sizes = cand.groupBy("dim", "ball").agg(F.count("*").alias("n"), F.max("far").alias("radius")).collect()  # a row a ball
    shares = {(r.dim, r.ball): (-(-r.n // shard_rows), r.radius) for r in sizes}
    known = spark.sparkContext.broadcast(shares)
    of = spark.createDataFrame([(d, b, n) for (d, b), (n, _) in shares.items()], "dim int, ball int, shares long")
    cand = cand.drop("far").join(F.broadcast(of), ["dim", "ball"]).withColumn("part", F.pmod(F.xxhash64("vec_id", F.lit(5)), F.col("shares"))).drop("shares")
    asked = queries.select(F.col("query_id").alias("vec_id"), "v", F.size("v").alias("dim")).mapInArrow(place, "vec_id long, v array<bigint>, dim int, ball int, far double")
    asked = spill(asked.drop("far").withColumnRenamed("vec_id", "query_id"), "asked")
    place_of = ["dim", "ball", "part"]
    out = "query_id long, vec_id long, score long"

    def against(a: DataFrame) -> DataFrame:
        # the vectors of a shard are copied once for each block of the queries that come to it
        many = a.groupBy(*place_of).agg(F.ceil(F.count("*") / QUERY_BLOCK).alias("blocks"))
        a = a.join(F.broadcast(many), place_of).withColumn("block", F.pmod(F.xxhash64("query_id", F.lit(7)), F.col("blocks"))).drop("blocks")
        c = cand.join(F.broadcast(many), place_of).withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))).drop("blocks")
        c, a = c.toDF(*c.columns), a.toDF(*a.columns)  # queries may come from the vectors: columns of their own for both
        return c.groupBy(*place_of, "block").cogroup(a.groupBy(*place_of, "block")).applyInArrow(_search_shard(k), out)

    floorless = F.lit(float("-inf"))
    own = asked.join(F.broadcast(of), ["dim", "ball"]).withColumn("part", F.pmod(F.xxhash64("query_id", F.lit(11)), F.col("shares"))).drop("shares")
    own = spill(own.withColumn("floor", floorless), "own")
    first = spill(against(own), "pilot")
    if len(shares) == 1 and next(iter(shares.values()))[0] == 1:
        found = first
    else:
        kth = first.groupBy("query_id").agg(F.min("score").alias("m"), F.count("*").alias("c")).where(F.col("c") >= k)
        informed = own.select("query_id", "v", "dim", F.col("ball").alias("own_ball"), F.col("part").alias("own_part")).join(kth, "query_id", "left")
        informed = informed.select("query_id", "v", "dim", "own_ball", "own_part", F.coalesce(F.col("m").cast("double"), floorless).alias("floor"))

        def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """A row for each shard that a query has to see: those of balls whose bound reaches its k-th score."""
            for b in batches:
                t = pa.Table.from_batches([b])
                dim = t["dim"].to_numpy()
                for d in np.unique(dim).tolist():
                    mine = t.take(pa.array(np.flatnonzero(dim == d)))
                    balls = sorted(x for (y, x) in known.value if y == d)
                    if not balls:
                        continue
                    centres = plan.value[d][1][balls]
                    radii = np.array([known.value[d, x][1] for x in balls])
                    for at in range(0, len(mine), 256):
                        some = mine.slice(at, 256)
                        q = _matrix(some).astype(np.float64)
                        bound = q @ centres.T + np.sqrt((q**2).sum(1))[:, None] * radii[None, :]
                        bound += 1e-9 * np.abs(bound) + 1e-6  # rounding never hides a point
                        row, col = np.nonzero(~(bound < some["floor"].to_numpy()[:, None]))
                        many = np.array([known.value[d, x][0] for x in balls])[col]
                        row, col = np.repeat(row, many), np.repeat(col, many)
                        part = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
                        ball = np.array(balls, np.int32)[col]
                        new = (ball != some["own_ball"].to_numpy()[row]) | (part != some["own_part"].to_numpy()[row])
                        rows = some.select(["query_id", "v", "dim", "floor"]).take(pa.array(row[new]))
                        rows = rows.append_column("ball", pa.array(ball[new])).append_column("part", pa.array(part[new].astype(np.int64)))
                        yield from rows.combine_chunks().to_batches()

        found = first.unionByName(against(spill(informed.mapInArrow(route, "query_id long, v array<bigint>, dim int, floor double, ball int, part long"), "routed")))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def quantised(df: DataFrame, scale: int = 64) -> DataFrame:
    """``vec_id, v`` with v = floor(scale * x); vectors that take no part are gone."""
    x = F.col("embedding")
    fine = x.isNotNull() & F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    return df.where(fine & F.col("vec_id").isNotNull()).select("vec_id", F.transform(x, lambda e: F.floor(e.cast("double") * scale).cast("long")).alias("v"))


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spill(quantised(table(spark, sf_dir, "embeddings").select("vec_id", "embedding")), "vectors")
    queries = vectors.where("vec_id % 20 = 0").select(F.col("vec_id").alias("query_id"), "v").distinct()
    return top_k(vectors, queries)


QUERIES = {"op10_topk": op10_topk}
ORACLES = {
    "op10_topk": """
WITH v AS (
  SELECT vec_id, [floor(64 * CAST(x AS DOUBLE)) for x in embedding] AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len([x for x in embedding if x IS NULL OR NOT isfinite(x)]) = 0 AND vec_id IS NOT NULL
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q, v c WHERE q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id AND len(q.e) = len(c.e)
), r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 20
"""
}
