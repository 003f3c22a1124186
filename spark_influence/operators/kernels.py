"""NumPy kernels that run many visits of a replicated graph at once."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions import coins

#: Arcs that a step of many visits examines at once, some 100 bytes each, and cells of a table of candidates by components, or pairs
#: of the two that are searched together.
STEP_ARCS, REACH_CELLS = 1_000_000, 2_000_000


@dataclass
class Csr:
    """In-arcs by destination: ``nodes`` ascending, slices of ``src`` (positions in ``nodes``) between ``ptr``."""

    nodes: np.ndarray
    ptr: np.ndarray
    src: np.ndarray
    p31: np.ndarray | None = None
    ekey: np.ndarray | None = None
    lo31: np.ndarray | None = None
    hi31: np.ndarray | None = None

    @property
    def n(self) -> int:
        return len(self.nodes)

    @property
    def m(self) -> int:
        return len(self.src)


def build(src: np.ndarray, dst: np.ndarray, nodes: np.ndarray, **cols: np.ndarray) -> Csr:
    s, d = np.searchsorted(nodes, src), np.searchsorted(nodes, dst)
    order = np.lexsort((s, d))
    ptr = np.concatenate([[0], np.cumsum(np.bincount(d, minlength=len(nodes)))]).astype(np.int64)
    return Csr(nodes, ptr, s[order].astype(np.int64), **{k: v[order] for k, v in cols.items()})


def _spread(ptr: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all arcs into the nodes ``at``, and for each the row of ``at`` it belongs to."""
    n = ptr[at + 1] - ptr[at]
    row = np.repeat(np.arange(len(at)), n)
    first = np.cumsum(n) - n
    return ptr[at][row] + np.arange(int(n.sum())) - first[row], row


def _pieces(n: np.ndarray, most: int) -> list[tuple[int, int]]:
    """Slices of ``n`` that sum up to about ``most``; a single larger value is a slice of its own."""
    cuts = np.flatnonzero(np.diff((np.cumsum(n) - n) // most)) + 1
    ends = [0, *cuts.tolist(), len(n)]
    return list(zip(ends, ends[1:]))


def visit_ic(g: Csr, sids: np.ndarray, roots: np.ndarray, seed: int = coins.SEED, tag: int = coins.TAG_IC, max_depth: int | None = None, starts: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """IC visits: sample row, node position, depth of each member, and arcs examined by sample row.

    A visit starts from its root, or from all its nodes in ``starts`` (sample rows, positions). Over a graph with its arcs
    turned round these are forward cascades. All visits advance together, ``STEP_ARCS`` arcs at a time; the visited masks are one
    bit map of visits by nodes.
    """
    seen = np.zeros((len(sids), g.n), bool)
    key = coins.sample_key_np(sids, tag, seed)
    row, at = (np.arange(len(sids)), roots.astype(np.int64)) if starts is None else starts
    depth = 0
    seen[row, at] = True
    rows, ats, depths = [row], [at], [np.zeros(len(row), np.int32)]
    work = np.zeros(len(sids), np.int64)
    while len(row) and (max_depth is None or depth < max_depth):
        depth += 1
        n = g.ptr[at + 1] - g.ptr[at]
        np.add.at(work, row, n)
        found = [np.zeros(0, np.int64)]
        for lo, hi in _pieces(n, STEP_ARCS):
            arc, of = _spread(g.ptr, at[lo:hi])
            r = row[lo:hi][of]
            win = coins.toss_np(key[r], g.ekey[arc]) < g.p31[arc]
            r, to = r[win], g.src[arc[win]]
            fresh = ~seen[r, to]
            both = np.unique(r[fresh] * g.n + to[fresh])
            seen[both // g.n, both % g.n] = True
            found.append(both)
        both = np.sort(np.concatenate(found))
        row, at = both // g.n, both % g.n
        rows.append(row)
        ats.append(at)
        depths.append(np.full(len(row), depth, np.int32))
    return np.concatenate(rows), np.concatenate(ats), np.concatenate(depths), work


def walk_lt(g: Csr, sids: np.ndarray, roots: np.ndarray, seed: int = coins.SEED, tag: int = coins.TAG_LT, cap: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """LT walks: sample row, node position, step of each member, and whether the walk went beyond ``cap`` members.

    A walk picks at most one in-arc of its node and ends without a pick or on a node that it has been to.
    """
    nodekey = coins.edge_key_np(g.nodes, 0)
    key = coins.sample_key_np(sids, tag, seed)
    into = np.repeat(np.arange(g.n), np.diff(g.ptr))
    scaled = into * (coins.M + 1) + g.hi31  # ascending: intervals of a node follow one another
    row, at, step = np.arange(len(sids)), roots.astype(np.int64), 0
    over = np.zeros(len(sids), bool)
    trail = [(row, at)]
    been: list[np.ndarray] = [at.copy()]  # by step, the node of each live walk
    live = row
    while len(live) and g.m:
        step += 1
        c = coins.toss_np(key[live], nodekey[at])
        arc = np.searchsorted(scaled, at * (coins.M + 1) + c, "right")
        safe = np.minimum(arc, g.m - 1)
        hit = (arc < g.m) & (into[safe] == at) & (g.lo31[safe] <= c) & (c < g.hi31[safe])
        to = g.src[safe]
        for b in been:
            hit &= b != to
        live, at = live[hit], to[hit]
        been = [b[hit] for b in been]
        if cap is not None and step + 1 > cap:
            over[live] = True
            break
        been.append(at)
        trail.append((live, at))
    steps = np.concatenate([np.full(len(r), i, np.int32) for i, (r, _) in enumerate(trail)])
    return np.concatenate([r for r, _ in trail]), np.concatenate([a for _, a in trail]), steps, over


def _components(n: int, ptr: np.ndarray, to: np.ndarray) -> np.ndarray:
    """The strong component of each node of 0..n-1; arcs between components lead to smaller numbers."""
    ptr, to = ptr.tolist(), to.tolist()
    comp, index, low, stack, count, made = [-1] * n, [-1] * n, [0] * n, [], 0, 0
    for start in range(n):
        if index[start] >= 0:
            continue
        path, pos = [start], [ptr[start]]
        index[start] = low[start] = count
        count += 1
        stack.append(start)
        while path:
            v, i = path[-1], pos[-1]
            end = ptr[v + 1]
            while i < end:
                u = to[i]
                i += 1
                if index[u] < 0:
                    break
                if comp[u] < 0 and index[u] < low[v]:
                    low[v] = index[u]
            else:
                path.pop()
                pos.pop()
                if path and low[v] < low[path[-1]]:
                    low[path[-1]] = low[v]
                if low[v] == index[v]:
                    while True:
                        u = stack.pop()
                        comp[u] = made
                        if u == v:
                            break
                    made += 1
                continue
            pos[-1] = i
            index[u] = low[u] = count
            count += 1
            stack.append(u)
            path.append(u)
            pos.append(ptr[u])
    return np.array(comp, np.int64)


def _starts(n: int, tail: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(np.bincount(tail, minlength=n))])


def _reached(ptr: np.ndarray, to: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Whether each node is reached from ``start``, itself included."""
    seen = np.zeros(len(ptr) - 1, bool)
    front = np.unique(start)
    seen[front] = True
    while len(front):
        found = []
        for lo, hi in _pieces(ptr[front + 1] - ptr[front], STEP_ARCS):
            heads = to[_spread(ptr, front[lo:hi])[0]]
            found.append(np.unique(heads[~seen[heads]]))
            seen[found[-1]] = True
        front = np.concatenate(found)
    return seen


def _weigh_few(size: np.ndarray, ptr: np.ndarray, to: np.ndarray, rows: np.ndarray, most: int) -> np.ndarray | None:
    """Sizes that each of ``rows`` reaches, all searched together as pairs of row and node; None if many rows reach beyond ``most`` pairs."""
    n, out = len(size), size[rows]
    front = np.arange(len(rows)) * n + rows
    runs, held = [front], len(front)  # the pairs so far in sorted runs, each at least twice as long as the next
    while len(front):
        found = [np.zeros(0, np.int64)]
        for lo, hi in _pieces(ptr[front % n + 1] - ptr[front % n], STEP_ARCS):
            arc, of = _spread(ptr, front[lo:hi] % n)
            new = np.unique(front[lo:hi][of] // n * n + to[arc])
            for run in [*runs, *found[1:]]:
                new = new[run[np.minimum(np.searchsorted(run, new), len(run) - 1)] != new]
            found += [new] * bool(len(new))
            held += len(new)
            if held > most and len(rows) > 1:
                return None
        front = np.sort(np.concatenate(found))
        np.add.at(out, front // n, size[front % n])
        runs += [front] * bool(len(front))
        while len(runs) > 1 and len(runs[-2]) < 2 * len(runs[-1]):
            last = runs.pop()
            runs[-1] = np.sort(np.concatenate([runs[-1], last]))
    return out


def _weigh_many(size: np.ndarray, ptr: np.ndarray, to: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """The same by a table of nodes by rows, ``REACH_CELLS`` cells at a time; arcs lead to smaller numbers."""
    out, width, tails = np.zeros(len(rows), np.int64), max(1, REACH_CELLS // len(size)), np.flatnonzero(np.diff(ptr))[::-1].tolist()
    for lo in range(0, len(rows), width):
        some = rows[lo : lo + width]
        reached = np.zeros((len(size), len(some)), bool)
        reached[some, np.arange(len(some))] = True
        for c in tails:
            reached[to[ptr[c] : ptr[c + 1]]] |= reached[c]
        out[lo : lo + width] = np.rint(size.astype(float) @ reached.astype(float))
    return out


def _weigh(size: np.ndarray, tail: np.ndarray, head: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Sizes that each of ``rows`` reaches, itself included, over distinct arcs sorted by tail that lead to smaller numbers.

    A node of one arc reaches itself and what its head reaches. The others are searched together while they reach few nodes;
    rows for which a table is quicker have a table.
    """
    n = len(size)
    ptr = _starts(n, tail)
    of = np.diff(ptr)
    asked = np.zeros(n, bool)
    asked[rows] = True
    single = np.flatnonzero(of == 1)
    way = list(zip(single.tolist(), head[ptr[single]].tolist()))
    for c, h in reversed(way):
        asked[h] |= asked[c]
    total, ask = size.copy(), np.flatnonzero(asked & (of > 1))
    passes = max(1, REACH_CELLS // (8 * int((of > 0).sum()) + 1))  # of a table, in the time of a search of that many pairs
    lo, least = 0, max(1, REACH_CELLS // n) * passes
    wide = least
    while lo < len(ask):
        some = ask[lo : lo + wide]
        found = _weigh_few(size, ptr, head, some, REACH_CELLS)
        if found is None and wide > least:
            wide = least
            continue
        wide = least if found is None else min(4 * wide, REACH_CELLS)
        total[some] = _weigh_many(size, ptr, head, some) if found is None else found
        lo += len(some)
    for c, h in way:
        total[c] += total[h]
    return total[rows]


def reach(g: Csr, sid: int, chosen: np.ndarray, cand: np.ndarray, seed: int = coins.SEED, tag: int = coins.TAG_IC) -> np.ndarray:
    """For each position in ``cand``, how many nodes it and ``chosen`` reach together in world ``sid``, over arcs turned round as in
    forward cascades.

    The world's coins are tossed once for all candidates. What ``chosen`` reaches is taken out; strong components of the rest
    are searched as one node, and what the largest of them reaches is counted once for all that reach it.
    """
    key = coins.sample_key_np(np.array([sid]), tag, seed)
    live = np.concatenate([np.zeros(0, bool), *(coins.toss_np(key, g.ekey[i : i + STEP_ARCS]) < g.p31[i : i + STEP_ARCS] for i in range(0, g.m, STEP_ARCS))])
    tail, head = np.repeat(np.arange(g.n), np.diff(g.ptr))[live], g.src[live]
    ptr = _starts(g.n, tail)
    seen = _reached(ptr, head, chosen)
    out = np.full(len(cand), int(seen.sum()), np.int64)
    mine = np.flatnonzero(~seen[cand])
    inside = _reached(ptr, head, cand[mine]) & ~seen
    left = np.flatnonzero(inside)
    if not len(left):
        return out
    place = np.full(g.n, -1)
    place[left] = np.arange(len(left))
    keep = inside[tail] & inside[head]
    tail, head = place[tail[keep]], place[head[keep]]
    comp = _components(len(left), _starts(len(left), tail), head)
    size = np.bincount(comp)
    arcs = np.unique(comp[tail] * len(size) + comp[head])
    a, b = arcs // len(size), arcs % len(size)
    a, b = a[a != b], b[a != b]
    hub = size.argmax()
    below = _reached(_starts(len(size), a), b, np.array([hub]))
    back = np.argsort(b, kind="stable")
    above = _reached(_starts(len(size), b), a[back], np.array([hub]))
    every, which = np.unique(comp[place[cand[mine]]], return_inverse=True)
    gain, up = np.zeros(len(every), np.int64), above[every]
    apart = ~below[a] & ~below[b]
    gain[up] = size[below].sum() + _weigh(np.where(below, 0, size), a[apart], b[apart], every[up])
    gain[~up] = _weigh(size, a, b, every[~up])
    out[mine] += gain[which]
    return out
