"""Exact self-join of documents on the Jaccard similarity of their word n-grams, with count-vector R-trees.

Documents with equal shingle sets form one class. Different sets are routed to cells: the shingles of
a set are hashed into so many parts that two sets of the wanted similarity must agree on a whole part. Within a cell,
and then within what cells connect, R-trees are searched: shingles are hashed into groups, a set's group counts are a
point, and a node of the tree keeps the largest count of each group below it. The sum over the groups of the smaller of
two counts bounds the overlap, so nodes and points whose bound stays under the overlap needed are left out. Pairs
of a cell that pass tie sets to families, which no link leaves; within a family the pairs that pass are verified on the
sets themselves, except where links already connect them, since only the components are asked for. So cells route, trees
bound, sets verify.

Copies never multiply: a class has one representative. Large cells are dealt to several tasks, large families are cut
into blocks by hash, and nothing holds all pairs of either. The slim rows (cell, set hash) of one cell meet in one
task, which streams through them.

Sets are compared by 64-bit shingle hashes, and classes by 64-bit hashes of sets: among 10^9 different sets
about 0.03 pairs are expected to be taken for equal.

Defined results. Null and empty texts, and texts of blanks: no shingles, linked with nothing, a component of their own.
Fewer words than the shingle has: one shingle of all words. Very long texts: whole. Null ids: linked as any others, but never
the name of a component unless it has no other. Repeated rows: the same class. Empty table: no rows. Other columns: not
read by the query.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, components, release, row_key, slices, spill, table

#: Sets of a block of a family, their bytes, and sets of a cell that one task searches.
GROUPS, LEAF, BLOCK, BLOCK_BYTES, CELL = 64, 16, 1024, 4 << 20, 2048
#: Groups of the points by which pairs of a cell are let pass, at least; longer sets have more, one for each ``PER_GROUP`` shingles or fewer.
POINT_GROUPS, PER_GROUP = 256, 8
#: Copies of sets, in bytes, that one round of comparing what is left of large families may write, or twice those families if that is more.
ROUND_BYTES = 64 << 20
#: A class list up to this many rows may be broadcast (12 bytes each); a longer one is joined by sorting.
BROADCAST_ROWS = 1_000_000
_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _M1
    x = (x ^ (x >> np.uint64(29))) * _M2
    return x ^ (x >> np.uint64(32))


class _Words(dict):
    """Hash of each word met, as eight bytes."""

    def __missing__(self, word: bytes) -> bytes:
        if len(self) > 150_000:
            self.clear()
        got = self[word] = xxhash.xxh3_64_digest(word)
        return got


_WORDS = _Words()


def shingles(text: bytes | None, k: int) -> np.ndarray:
    """Sorted distinct hashes of the text's ``k``-word shingles; bytes.split() cuts at x20 and x09-x0D, lower() takes A-Z."""
    words = text.lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    h = np.frombuffer(b"".join(map(_WORDS.__getitem__, words)), np.uint64)
    n = len(h) - k + 1
    if n < 1:  # all words as one, apart from any full shingle
        return np.array([xxhash.xxh3_64_intdigest(h.tobytes(), seed=len(h) + 1)], np.uint64)
    acc = h[:n]
    for j in range(1, k):
        acc = _mix(acc) + h[j : j + n]
    return np.unique(_mix(acc))


def set_hash(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63)


def size_classes(percent: int, most: int = 1 << 40) -> np.ndarray:
    """Lower ends of size classes; a set links only within its class or with a neighbouring one."""
    ends = [1]
    while ends[-1] < most:
        ends.append(max(ends[-1] + 1, ends[-1] * 100 // percent))
    return np.array(ends, np.int64)


@functools.cache
def class_parts(percent: int, least: int, most: int) -> tuple[int, int]:
    """(d, m) for sets of ``least`` to ``most`` shingles: how many they may differ in, and how many parts to cut them in.

    The parts beyond d + 1 are slack for those that stay empty, as many as the smallest sets are likely to have.
    """
    d = (100 - percent) * 2 * most // (100 + percent)
    slack = 1
    for _ in range(20):
        empty = (d + 1 + slack) * math.exp(-least / (d + 1 + slack))
        want = math.ceil(empty + 3 * math.sqrt(empty))
        if slack >= want or slack >= d:
            break
        slack = min(want, max(d, 1))
    return d, d + 1 + slack


def parts(s: np.ndarray, percent: int, ends: np.ndarray) -> np.ndarray:
    """The set's cells: hashes of (class, part, the shingles in it), complete for links of different sets.

    Two sets of a class pair that link differ in at most d shingles, so of m parts they agree on m - d at least. Parts
    without shingles say nothing and are left out; a set with as many such parts enters a further level with another
    hash, and the last level has a cell for what is left.
    """
    n = len(s)
    k = int(np.searchsorted(ends, n, "right")) - 1
    out = []
    for cl in (k, k + 1):
        d, m = class_parts(percent, int(ends[max(cl - 1, 0)]), int(ends[cl + 1]) - 1)
        if d == 0:
            continue  # sets of these sizes link only when equal
        for level in range(3):
            mixed = _mix(s + np.uint64(level * 7919 + 1))
            where = (mixed >> np.uint64(20)) % np.uint64(m)
            order = np.argsort(where, kind="stable")
            where = where[order]
            starts = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]]))
            folded = np.add.reduceat(_mix(mixed[order]), starts)
            tag = np.uint64((cl * 4 + level) * 2654435761)
            out.append(_mix(_mix(folded + tag) + where[starts]))
            if m - len(starts) < m - d:
                break
        else:
            out.append(_mix(np.array([cl + (1 << 50)], np.uint64)))
    return np.concatenate(out) if out else np.empty(0, np.uint64)


class _Met:
    """Set hashes that a task has met, as far as it remembers; forgetting costs repeated rows, nothing else."""

    def __init__(self, most: int = 200_000):
        self.seen, self.most = set[int](), most

    def first(self, h: int) -> bool:
        if h in self.seen:
            return False
        if len(self.seen) > self.most:
            self.seen.clear()
        self.seen.add(h)
        return True


def point_groups(n: int) -> int:
    """Groups of the point of a set of ``n`` shingles, a power of two: with too few, the counts of any two long sets look alike."""
    return max(POINT_GROUPS, 1 << (max(-(-n // PER_GROUP), 1) - 1).bit_length())


def pack(point: np.ndarray) -> bytes:
    """Group counts in one byte each, or in four where one is above 255."""
    return point.astype(np.uint8 if point.max() < 256 else np.uint32).tobytes()


def unpack(points: list[bytes], groups: int = POINT_GROUPS) -> np.ndarray:
    """The counts that :func:`pack` wrote, a row for each."""
    return np.stack([np.frombuffer(v, np.uint8 if len(v) == groups else np.uint32) for v in points]).astype(np.uint32) if points else np.empty((0, groups), np.uint32)


def folded(points: list[bytes], sizes: list[int]) -> np.ndarray:
    """The packed counts of sets of these sizes, a row for each, all folded to the groups of the smallest set."""
    few = point_groups(min(sizes))
    return np.concatenate([unpack([v], point_groups(n)).reshape(-1, few).sum(0, dtype=np.uint32, keepdims=True) for v, n in zip(points, sizes)])


def _sets(docs: DataFrame, k: int) -> DataFrame:
    """A row ``key, doc_id, n, h, v`` of each of ``docs(key, doc_id, raw)``: set size and hash, and its point.

    A task gives the point of a set that it has met before only once, as far as it remembers.
    """
    names = ["key", "doc_id", "n", "h", "v"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _Met()
        for whole in batches:
            for b in slices(whole, 2, 1 << 20):
                n, hs, vs = [], [], []
                for t in b.column(2).to_pylist():
                    s = shingles(t, k)
                    n.append(len(s))
                    hs.append(set_hash(s))
                    vs.append(pack(count_vectors([s], point_groups(len(s)))[0]) if len(s) and met.first(hs[-1]) else None)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n, pa.int64()), pa.array(hs, pa.int64()), pa.array(vs, pa.binary())], names)
            release()

    return docs.mapInArrow(run, "key long, doc_id long, n long, h long, v binary")


def _cells(docs: DataFrame, k: int, percent: int) -> DataFrame:
    """Rows ``cell, h`` of the sets of ``docs(raw)``, those of a set that a task has met before only once, as far as it remembers."""
    ends = size_classes(percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _Met()
        for whole in batches:
            for b in slices(whole, 0, 1 << 20):  # a slice's cells are sent before the next one's are made
                sig, own = [np.empty(0, np.uint64)], [np.empty(0, np.int64)]
                for t in b.column(0).to_pylist():
                    s = shingles(t, k)
                    if len(s) and met.first(h := set_hash(s)):
                        sig.append(parts(s, percent, ends))
                        own.append(np.full(len(sig[-1]), h, np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sig).view(np.int64)), pa.array(np.concatenate(own))], ["cell", "h"])
            release()

    return docs.select("raw").mapInArrow(run, "cell long, h long")


def shared_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by cell and set, those of cells with two sets or more; the last row waits for what follows."""
    cell, h, sent = np.empty(0, np.int64), np.empty(0, np.int64), False
    for batch in batches:
        cell = np.concatenate([cell, batch.column(0).to_numpy()])
        h = np.concatenate([h, batch.column(1).to_numpy()])
        if not len(cell):
            continue
        fresh = np.concatenate([[True], (cell[1:] != cell[:-1]) | (h[1:] != h[:-1])])
        cell, h = cell[fresh], h[fresh]
        tied = cell[1:] == cell[:-1]
        out = np.concatenate([[False], tied]) | np.concatenate([tied, [False]])
        last = bool(out[-1]) or (len(out) == 1 and sent)
        if len(out) > 1 or not sent:
            out[0] &= not sent
        if out.any():
            yield pa.RecordBatch.from_arrays([pa.array(cell[out]), pa.array(h[out])], ["cell", "h"])
        cell, h, sent = cell[-1:], h[-1:], last


def groups_of(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Rows sorted by the first ``keys`` columns, as tables of whole groups, several small ones together."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        changed = np.zeros(batch.num_rows - 1, bool)
        for c in range(keys):
            v = batch.column(c).to_numpy()
            changed |= v[1:] != v[:-1]
        first, last = held[0].slice(held[0].num_rows - 1, 1), batch.slice(0, 1)
        apart = len(held) > 1 and any(first.column(c)[0].as_py() != last.column(c)[0].as_py() for c in range(keys))
        if changed.any():
            at = int(np.flatnonzero(changed)[-1]) + 1
            yield pa.Table.from_batches([*held[:-1], batch.slice(0, at)])
            held = [batch.slice(at)]
        elif apart:
            yield pa.Table.from_batches(held[:-1])
            held = [batch]
    if held:
        yield pa.Table.from_batches(held)


class _Ties:
    """What a task has tied so far, by set hash; forgetting costs repeated edges, nothing else."""

    def __init__(self):
        self.root: dict[int, int] = {}

    def find(self, x: int) -> int:
        root = self.root
        while (up := root.get(x, x)) != x:
            root[x] = root.get(up, up)
            x = up
        return x

    def tie(self, x: int, y: int) -> bool:
        x, y = self.find(x), self.find(y)
        if x == y:
            return False
        if len(self.root) > 1_000_000:
            self.root.clear()
        self.root[max(x, y)] = min(x, y)
        return True


def may_link(x: np.ndarray, n: int, y: np.ndarray, m: int, percent: int) -> bool:
    """Whether the count vectors allow a link of sets of ``n`` and ``m`` shingles."""
    return 100 * min(n, m) >= percent * max(n, m) and (100 + percent) * int(np.minimum(x, y).sum(dtype=np.int64)) >= percent * (n + m)


def _ties(sets: DataFrame, docs: DataFrame, k: int, percent: int, held: Scratch) -> DataFrame:
    """Edges ``a, b`` between set hashes that share a cell and whose count vectors allow a link, enough of them to hold
    what they connect together.

    Cells of more than ``CELL`` sets are dealt to parts by hash. A part also returns, for each of its components, the
    box around its points, and a second step ties components whose boxes allow a link. That ties more than the points
    would, which costs comparisons later and changes no result.
    """

    def possible(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ties = _Ties()
        for t in groups_of(batches, 2):
            cell, part, large, h, n = (t[c].to_numpy() for c in ("cell", "part", "large", "h", "n"))
            packed, count = t["v"].to_pylist(), n.tolist()
            cuts = np.concatenate([[0], np.flatnonzero((cell[1:] != cell[:-1]) | (part[1:] != part[:-1])) + 1, [len(cell)]])
            edges, boxes = [], []
            for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                if not large[lo]:
                    roots = {ties.find(x) for x in h[lo:hi].tolist()}
                    if len(roots) == 1:
                        continue
                    if hi - lo == 2:
                        x, y = folded(packed[lo:hi], count[lo:hi])
                        if may_link(x, count[lo], y, count[lo + 1], percent):
                            ties.tie(int(h[lo]), int(h[lo + 1]))
                            edges.append((int(h[lo]), int(h[lo + 1])))
                        continue
                points, sizes = folded(packed[lo:hi], count[lo:hi]), n[lo:hi]
                comp, pairs = forest(points, sizes, percent, np.array([ties.find(x) for x in h[lo:hi].tolist()]))
                for x, y in pairs:
                    a, b = int(h[lo + x]), int(h[lo + y])
                    if ties.tie(a, b):
                        edges.append((a, b))
                if large[lo]:
                    for c in np.unique(comp):
                        who = comp == c
                        boxes.append((int(cell[lo]), int(h[lo:hi][who].min()), int(sizes[who].min()), int(sizes[who].max()), points[who].max(0).astype(np.uint32).tobytes()))
            none = [None] * len(boxes)
            cols = [[None] * len(edges) + [x[0] for x in boxes], [e[0] for e in edges] + [x[1] for x in boxes], [e[1] for e in edges] + none]
            cols += [[None] * len(edges) + [x[i] for x in boxes] for i in (2, 3)]
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols), pa.array([None] * len(edges) + [x[4] for x in boxes], pa.binary())], ["cell", "a", "b", "least", "most", "box"])
            release()

    def join_boxes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in groups_of(batches, 1):
            cell, a, least, most = (t[c].to_numpy() for c in ("cell", "a", "least", "most"))
            boxes = [np.frombuffer(v, np.uint32) for v in t["box"].to_pylist()]
            cuts = np.concatenate([[0], np.flatnonzero(cell[1:] != cell[:-1]) + 1, [len(cell)]])
            out: list[tuple[int, int]] = []
            for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                few = min(map(len, boxes[lo:hi]))  # parts of a cell may have folded to different groups
                box = np.stack([v.reshape(-1, few).sum(0, dtype=np.int64) for v in boxes[lo:hi]])
                comp = np.arange(lo, hi)
                for x in range(lo, hi):
                    y = np.arange(x + 1, hi)
                    y = y[comp[y - lo] != comp[x - lo]]
                    small = np.maximum(np.minimum(least[x], least[y]), 1)
                    fits = (100 * most[y] >= percent * least[x]) & (100 * most[x] >= percent * least[y])
                    fits &= (100 + percent) * np.minimum(box[x - lo], box[y - lo]).sum(1) >= percent * (np.maximum(least[x], least[y]) + small)
                    for z in y[fits].tolist():
                        if comp[z - lo] != comp[x - lo]:
                            out.append((int(a[x]), int(a[z])))
                            comp[comp == comp[z - lo]] = comp[x - lo]
            yield pa.RecordBatch.from_arrays([pa.array([e[0] for e in out], pa.int64()), pa.array([e[1] for e in out], pa.int64())], ["a", "b"])

    found = _cells(docs, k, percent).repartition("cell").sortWithinPartitions("cell", "h")
    tied = held.spill(found.mapInArrow(shared_cells, "cell long, h long"), "tied")
    # near copies share many cells with the very same sets: one cell of each such group says it all; 128 bits tell groups apart
    sign = tied.groupBy("cell").agg(F.count("*").alias("c"), F.bit_xor(F.xxhash64("h", F.lit(1))).alias("x"), F.bit_xor(F.xxhash64("h", F.lit(2))).alias("y"))
    once = sign.groupBy("c", "x", "y").agg(F.min("cell").alias("cell")).select("cell")
    tied = held.spill(tied.join(once, "cell", "left_semi"), "tied-once")
    held.drop("tied")
    large = tied.groupBy("cell").agg(F.ceil(F.count("*") / CELL).alias("shares")).where("shares > 1")
    some = tied.select("h").distinct()
    vectors = sets.where("v is not null").select("h", "n", "v").join(some, "h", "left_semi").dropDuplicates(["h"])
    dealt = tied.join(held.spill(large, "large"), "cell", "left").select("cell", "h", F.coalesce(F.pmod(F.xxhash64("h"), "shares"), F.lit(0)).alias("part"), F.col("shares").isNotNull().alias("large"))
    ready = dealt.join(held.spill(vectors, "points"), "h").repartition("cell", "part").sortWithinPartitions("cell", "part", "h")
    got = held.spill(ready.select("cell", "part", F.col("large").cast("int").alias("large"), "h", "n", "v").mapInArrow(possible, "cell long, a long, b long, least long, most long, box binary"), "ties")
    held.drop("tied-once", "large", "points")
    boxes = got.where("box is not null").repartition("cell").sortWithinPartitions("cell", "a")
    across = boxes.select("cell", "a", "least", "most", "box").mapInArrow(join_boxes, "a long, b long")
    return got.where("b is not null").select("a", "b").unionByName(across).distinct()


class RTree:
    """Points packed by halving along the widest group; a node keeps the largest counts and the range of set sizes."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray, leaf: int = LEAF):
        self.points, self.sizes = points, sizes
        self.nodes: list[tuple[np.ndarray, int, int, np.ndarray | None, tuple[int, int] | None]] = []
        self.below: list[np.ndarray] = []  # all points under a node
        if len(points):
            self._add(np.arange(len(points)), leaf)

    def _add(self, own: np.ndarray, leaf: int) -> int:
        at = len(self.nodes)
        p, n = self.points[own], self.sizes[own]
        self.nodes.append((p.max(0), int(n.min()), int(n.max()), own, None))
        self.below.append(own)
        spread = p.max(0) - p.min(0)
        if len(own) > leaf and spread.max() > 0:
            split = np.argpartition(p[:, int(spread.argmax())], len(own) // 2)
            kids = (self._add(own[split[: len(own) // 2]], leaf), self._add(own[split[len(own) // 2 :]], leaf))
            self.nodes[at] = (*self.nodes[at][:3], None, kids)
        return at

    def candidates(self, points: np.ndarray, sizes: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pairs (row of ``points``, row of the tree) whose bound reaches the overlap needed, and the bound."""
        a, b, bound = [], [], []
        todo = [(0, np.arange(len(points)))] if self.nodes else []
        while todo:
            node, who = todo.pop()
            top, least, most, own, kids = self.nodes[node]
            n = sizes[who]
            fits = (100 * most >= percent * n) & (100 * n >= percent * least)
            who = who[fits]
            if not len(who):
                continue
            n = sizes[who]
            smallest = np.maximum(least, -(-percent * n // 100))
            who = who[(100 + percent) * np.minimum(points[who], top).sum(1, dtype=np.int64) >= percent * (n + smallest)]
            if not len(who):
                continue
            if kids is not None:
                todo += [(c, who) for c in kids]
                continue
            for c in range(0, len(who), 512):
                rows = who[c : c + 512]
                both = np.stack([np.minimum(points[rows], self.points[j]).sum(1, dtype=np.int64) for j in own], 1)
                i, j = np.nonzero((100 + percent) * both >= percent * (sizes[rows][:, None] + self.sizes[own][None, :]))
                a.append(rows[i])
                b.append(own[j])
                bound.append(both[i, j])
        if not a:
            return np.empty(0, int), np.empty(0, int), np.empty(0, int)
        return np.concatenate(a), np.concatenate(b), np.concatenate(bound)

    def reach(self, who: np.ndarray, left: np.ndarray, percent: int) -> Iterator[tuple[int, int]]:
        """(x, y) for each point ``y`` still ``left`` that a point ``x`` of ``who`` may link with; nodes with none left are passed over."""
        stack = [(0, who)]
        while stack:
            node, who = stack.pop()
            if not left[self.below[node]].any():
                continue
            top, least, most, own, kids = self.nodes[node]
            size = self.sizes[who]
            who = who[(100 * most >= percent * size) & (100 * size >= percent * least)]
            if len(who):
                size = self.sizes[who]
                smallest = np.maximum(least, -(-percent * size // 100))
                who = who[(100 + percent) * np.minimum(self.points[who], top).sum(1, dtype=np.int64) >= percent * (size + smallest)]
            if not len(who):
                continue
            if kids is not None:
                stack += [(c, who) for c in kids]
                continue
            some = own[left[own]]
            yield from _allowed(self.points, self.sizes, who, some, percent)


def _allowed(points: np.ndarray, sizes: np.ndarray, who: np.ndarray, some: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """For each point of ``some`` that the counts allow to link with one of ``who``, the first such pair."""
    both = np.minimum(points[who][:, None, :], points[some][None, :, :]).sum(2, dtype=np.int64)
    n, m = sizes[who][:, None], sizes[some][None, :]
    fits = ((100 + percent) * both >= percent * (n + m)) & (100 * np.minimum(n, m) >= percent * np.maximum(n, m))
    hit = np.flatnonzero(fits.any(0))
    return list(zip(who[fits[:, hit].argmax(0)].tolist(), some[hit].tolist()))


def forest(points: np.ndarray, sizes: np.ndarray, percent: int, tied: np.ndarray | None = None, step: int = 64) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """A component label of every point, and pairs that the counts allow and that tie the components together.

    Points of one label in ``tied`` are together from the start. A point that is tied is searched for no more, so copies of
    one text cost a few passes over them; the tree is built when more than a few points are left to search.
    """
    n = len(points)
    tied = np.arange(n) if tied is None else tied
    left, comp, out, tree = np.ones(n, bool), np.arange(n), [], None
    for x in range(n):
        if not left[x]:
            continue
        todo = [x]
        first = np.flatnonzero(tied == tied[x])
        left[first], comp[first] = False, x
        todo += [y for y in first.tolist() if y != x]
        ask, todo = todo[:1], todo[1:]
        while ask:
            some = np.flatnonzero(left)
            if not len(some):
                break
            if len(ask) * len(some) <= 8192:
                found = _allowed(points, sizes, np.array(ask), some, percent)
            else:
                tree = tree or RTree(points, sizes)
                found = tree.reach(np.array(ask), left, percent)
            for a, y in found:
                if left[y]:
                    out.append((a, y))
                    more = np.flatnonzero(left & (tied == tied[y]))
                    left[more], comp[more] = False, x
                    todo += more.tolist()
            ask, todo = todo[:step], todo[step:]
    return comp, out


def count_vectors(sets: list[np.ndarray], groups: int = GROUPS) -> np.ndarray:
    return np.stack([np.bincount((s % np.uint64(groups)).astype(np.int64), minlength=groups) for s in sets]).astype(np.int32) if sets else np.empty((0, groups), np.int32)


def overlap(x: np.ndarray, y: np.ndarray) -> int:
    """Common elements of two sorted arrays without repeats."""
    if len(x) > len(y):
        x, y = y, x
    at = np.searchsorted(y, x)
    return int((y[np.minimum(at, len(y) - 1)] == x).sum())


def link(left: list[int], right: list[int], sets: list[np.ndarray], percent: int, tied: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links between ``left`` and ``right`` (indices; the same list for links within), as few as hold its components together.

    ``tied`` are labels of what is connected already. Candidates are taken from the tree for some rows of ``left`` at a
    time, the likeliest first, and those that earlier links connect are passed over, so no more of them is held at once.
    """
    points, sizes = count_vectors(sets), np.fromiter(map(len, sets), np.int64, len(sets))
    root = np.arange(len(sets))
    if tied is not None:
        _, first, at = np.unique(tied, return_index=True, return_inverse=True)
        root = first[at]
    tree_rows, out = np.array(right), []
    tree = RTree(points[tree_rows], sizes[tree_rows])

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = int(root[x])
        return x

    def settle() -> None:
        nonlocal root
        while (up := root[root]).tolist() != root.tolist():
            root = up

    for at in range(0, len(left), 128):
        rows = np.array(left[at : at + 128])
        settle()
        if (root[tree_rows] == root[tree_rows[0]]).all():
            rows = rows[root[rows] != root[tree_rows[0]]]
            if not len(rows):
                continue
        i, j, bound = tree.candidates(points[rows], sizes[rows], percent)
        a, b = rows[i], tree_rows[j]
        order = np.argsort(-(bound / (sizes[a] + sizes[b])), kind="stable")  # the likeliest first: they spare others
        a, b = a[order], b[order]
        for cut in range(0, len(a), 2048):
            settle()
            x2, y2 = a[cut : cut + 2048], b[cut : cut + 2048]
            apart = root[x2] != root[y2]
            for x, y in zip(x2[apart].tolist(), y2[apart].tolist()):
                rx, ry = find(x), find(y)
                if rx == ry:
                    continue
                both = overlap(sets[x], sets[y])
                if 100 * both >= percent * (len(sets[x]) + len(sets[y]) - both):
                    root[max(rx, ry)] = min(rx, ry)
                    out.append((x, y))
    return out


def _search(left: DataFrame, right: DataFrame | None, percent: int) -> DataFrame:
    """Links ``a, b`` of each group (family, i, j): within ``left(s, h, c, family, i, j)``, or between it and ``right``; ``c`` labels what is tied."""
    side, one_sided = left.withColumn("mine", F.lit(True)), right is None
    if right is not None:
        side = side.unionByName(right.withColumn("mine", F.lit(False)))

    def search(t: pa.Table) -> pa.Table:
        rows: dict[tuple[int, bool], tuple[bytes, int]] = dict(zip(zip(t["h"].to_pylist(), t["mine"].to_pylist()), zip(t["s"].to_pylist(), t["c"].to_pylist())))  # repeated rows once
        keys = sorted(rows)
        sets = [np.frombuffer(rows[x][0], np.uint64) for x in keys]
        mine = [x for x, (_, m) in enumerate(keys) if m]
        other = mine if one_sided else [x for x, (_, m) in enumerate(keys) if not m]
        found = link(mine, other, sets, percent, np.array([rows[x][1] for x in keys])) if mine and other else []
        release()
        return pa.table({"a": pa.array([keys[x][0] for x, _ in found], pa.int64()), "b": pa.array([keys[y][0] for _, y in found], pa.int64())})

    return side.groupBy("family", "i", "j").applyInArrow(search, "a long, b long")


def _links(docs: DataFrame, members: DataFrame, k: int, percent: int, held: Scratch) -> DataFrame:
    """Links ``a, b`` between set hashes. ``members(key, h, family, blocks)``: one row of ``docs`` for each set of a family.

    First every block of a family is searched by itself and against the family's first block, which ties copies of one text
    with work in proportion to their number. What the largest component of a family then lacks is compared with all of it.
    """
    n = members.count()
    side = F.broadcast(members) if n <= BROADCAST_ROWS else members
    texts = docs.select("key", "raw").join(side, "key").select("raw", "h", "family", "blocks")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, 0, 1 << 20):
                sets = [shingles(t, k).tobytes() for t in b.column(0).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(sets, pa.binary()), *b.columns[1:]], ["s", "h", "family", "blocks"])
            release()

    block = F.pmod(F.xxhash64("h"), F.col("blocks"))
    placed = held.spill(texts.mapInArrow(place, "s binary, h long, family long, blocks long").withColumn("block", block).dropDuplicates(["h"]), "family-sets")
    cols = ["s", "h", "family"]
    own = placed.select(*cols, F.col("h").alias("c"), F.col("block").alias("i"), F.col("block").alias("j"))
    within = held.spill(_search(own, None, percent), "links")
    more = placed.where("blocks > 1")
    if more.limit(1).count() == 0:
        return within
    # the first block against each other one
    known = components(within)
    labelled = held.spill(more.join(known, more.h == known.node, "left").select(*cols, "blocks", "block", F.coalesce("comp", "h").alias("c")), "labelled")
    others = F.explode(F.sequence(F.lit(1).cast("long"), F.col("blocks") - 1))
    hub = labelled.where("block = 0").withColumn("i", others).select(*cols, "c", "i", F.lit(0).cast("long").alias("j"))
    rim = labelled.where("block > 0").select(*cols, "c", F.col("block").alias("i"), F.lit(0).cast("long").alias("j"))
    within = within.unionByName(held.spill(_search(rim, hub, percent), "links"))
    # what is not in the largest component of its family, against all of the family
    known = components(within)
    labelled = held.spill(more.join(known, more.h == known.node, "left").select(*cols, "blocks", "block", F.coalesce("comp", "h").alias("c")), "labelled")
    size = labelled.groupBy("family", "c").agg(F.count("*").alias("m"))
    largest = size.groupBy("family").agg(F.max(F.struct("m", "c"))["c"].alias("top"))
    rest = held.spill(labelled.join(largest, "family").where("c <> top").drop("top"), "rest")
    if rest.limit(1).count() == 0:
        return within
    shares = held.spill(rest.groupBy("family").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("shares"), F.sum(F.length("s")).alias("bytes")), "shares")
    rows = rest.join(shares.drop("bytes"), "family").withColumn("i", F.pmod(F.xxhash64("h"), F.col("shares")))
    rows = rows.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))).select(*cols, "c", "i", "j")
    every = labelled.join(shares.drop("bytes"), "family").withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shares") - 1))).select(*cols, "c", "i", F.col("block").alias("j"))
    # copies grow with the square of a family, so they are made in rounds, each one's deleted before the next
    whole = labelled.groupBy("family").agg(F.sum(F.length("s")).alias("all"), F.max("blocks").alias("blocks")).join(shares, "family")
    sums = whole.agg(F.sum("all").alias("all"), F.sum(F.col("bytes") * F.col("blocks") + F.col("all") * F.col("shares")).alias("copies")).first()
    rounds = -(-sums["copies"] // max(ROUND_BYTES, 2 * sums["all"]))
    mine = F.pmod(F.xxhash64("family", "i", "j"), F.lit(rounds))
    for r in range(rounds):
        within = within.unionByName(held.spill(_search(rows.where(mine == r), every.where(mine == r), percent), "links"))
    return within


def similarity_components(df: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``key, doc_id, class, n_shingles, component, component_id`` for each row of ``df``; ``key`` is that of :func:`row_key` over id and text.

    ``component`` is a label that rows without ids have too; it is null for texts without shingles.
    """
    docs = df.select(row_key(id_col, text_col).alias("key"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("raw"))
    sets = spill(_sets(docs, k), "sets")
    classes = spill(sets.where("n > 0").groupBy("h").agg(F.min("doc_id").alias("first"), F.min("key").alias("key"), F.min("n").alias("n")), "classes")
    with Scratch(df.sparkSession) as held:
        tied = components(_ties(sets, docs, k, percent, held))
        held.drop("ties")
        families = held.spill(tied.join(classes, F.col("node") == classes.h).select("key", "h", "n", F.col("comp").alias("family")), "families")
        blocks = F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("n") * 8 / BLOCK_BYTES)).cast("long")
        size = families.groupBy("family").agg(blocks.alias("blocks"))
        members = held.spill(families.join(size, "family").select("key", "h", "family", "blocks"), "members")
        links = components(_links(docs, members, k, percent, held))
    # name components by the smallest id in them
    named = classes.join(links, classes.h == links.node, "left").select("h", "first", F.coalesce("comp", "h").alias("c"))
    linked = named.where("c is not null").groupBy("c").agg(F.min("first").alias("component_id"))
    names = named.join(linked, "c").select("h", F.col("c").alias("component"), "component_id")
    return sets.join(names, "h", "left").select("key", "doc_id", F.col("h").alias("class"), F.col("n").alias("n_shingles"), "component", F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def op5_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_components(table(spark, sf_dir, "documents"), k=3, percent=90).select("doc_id", "n_shingles", "component_id")


QUERIES = {"op5_ngram_join": op5_ngram_join}
ORACLES: dict[str, str] = {}
