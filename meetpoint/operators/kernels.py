"""One query at a time over a packed tree in numpy: exact node accesses, distances and CPU time of every method.

The distributed methods answer; these kernels measure as one process with a tree does (best-first or depth-first), and
many queries are spread over tasks by workload.py.
"""

from __future__ import annotations

import heapq
import time
from collections import OrderedDict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np

from meetpoint.functions.bounds import lb_box, lb_centre, lb_pairs, np_lb_block, np_lb_sum, np_lb_tangent, reach
from meetpoint.functions.curves import np_hilbert
from meetpoint.functions.geometry import np_box_min, np_norm, np_totals
from meetpoint.operators.scans import np_centre


@dataclass
class Counts:
    nodes: int = 0
    distances: int = 0
    retrieved: int = 0
    pairs: int = 0
    heap_peak: int = 0
    state_peak: int = 0
    blocks_loaded: int = 0
    pruned_box: int = 0
    pruned_sum: int = 0
    status: str = "complete"
    accesses: list = field(default_factory=list)
    trace: list = field(default_factory=list)
    cpu: float = 0.0

    def visit(self, key) -> None:
        self.nodes += 1
        self.accesses.append(key)

    def misses(self, pages: int) -> int:
        """Accesses that a buffer of so many pages, least recently used out first, does not hold."""
        held, n = OrderedDict(), 0
        for a in self.accesses:
            if a in held:
                held.move_to_end(a)
                continue
            n += 1
            if pages:
                held[a] = 1
                if len(held) > pages:
                    held.popitem(last=False)
        return n


class Tree:
    """Points packed along a Hilbert curve into leaves; levels of rectangles above. levels[0] are the leaves."""

    def __init__(self, ids: np.ndarray, points: np.ndarray, leaf: int = 50, fanout: int = 50):
        lo, hi = points.min(axis=0), points.max(axis=0)
        d = points.shape[1]
        bits = max(1, min(16, 62 // min(d, 62)))
        used = points[:, : min(d, 62)]
        span = np.where(hi > lo, hi - lo, 1.0)[: used.shape[1]]
        grid = np.minimum(((used - lo[: used.shape[1]]) / span * (1 << bits)).astype(np.int64), (1 << bits) - 1)
        order = np.lexsort((ids, np_hilbert(grid, bits) if used.shape[1] > 1 else grid[:, 0]))
        self.ids, self.points, self.levels = ids[order], points[order], []
        starts = np.arange(0, len(points), leaf)
        low, high = np.minimum.reduceat(self.points, starts), np.maximum.reduceat(self.points, starts)
        ends = np.append(starts[1:], len(points))
        self.levels.append((low, high, starts, ends))
        while len(low) > 1:
            starts = np.arange(0, len(low), fanout)
            ends = np.append(starts[1:], len(low))
            low, high = np.minimum.reduceat(low, starts), np.maximum.reduceat(high, starts)
            self.levels.append((low, high, starts, ends))

    def children(self, level: int, i: int) -> slice:
        return slice(self.levels[level][2][i], self.levels[level][3][i])


class Top:
    """k best (total rounded, id), each id once."""

    def __init__(self, k: int):
        self.k, self.rows = k, []

    def add(self, ids, totals) -> None:
        have = {p for _, p in self.rows}
        self.rows += [(round(float(t), 4), int(i)) for i, t in zip(ids, totals, strict=True) if int(i) not in have]
        self.rows = sorted(self.rows)[: self.k]

    @property
    def bar(self) -> float:
        return self.rows[-1][0] if len(self.rows) == self.k else float("inf")


def _timed(f):
    def run(*a, **b):
        t = time.process_time()
        rows, c = f(*a, **b)
        c.cpu = time.process_time() - t
        return rows, c

    return run


def _walk(tree: Tree, c: Counts, bound, leaf, bar, traversal: str, order=None) -> None:
    """bound(lo, hi, bar): bounds of rectangles. order(lo, hi): what depth-first sorts by, a bound itself; only it ends a list."""
    top = len(tree.levels) - 1
    if traversal == "best_first":
        heap = [(0.0, top, 0)]
        while heap:
            b, level, i = heapq.heappop(heap)
            if b > reach(bar()):
                break
            c.visit((level, i))
            s = tree.children(level, i)
            if level == 0:
                leaf(s)
                continue
            lbs = bound(tree.levels[level - 1][0][s], tree.levels[level - 1][1][s], bar())
            for j in np.flatnonzero(lbs <= reach(bar())):
                heapq.heappush(heap, (float(lbs[j]), level - 1, int(s.start + j)))
            c.heap_peak = max(c.heap_peak, len(heap))
        return
    order = order or (lambda lo, hi: bound(lo, hi, float("inf")))

    def down(level: int, i: int) -> None:
        c.visit((level, i))
        s = tree.children(level, i)
        if level == 0:
            leaf(s)
            return
        lo, hi = tree.levels[level - 1][0][s], tree.levels[level - 1][1][s]
        first = order(lo, hi)
        for j in np.argsort(first, kind="stable"):
            if first[j] > reach(bar()):
                break
            if bound(lo[j : j + 1], hi[j : j + 1], bar())[0] <= reach(bar()):
                down(level - 1, int(s.start + j))

    down(top, 0)


@_timed
def exhaustive(tree: Tree, q: np.ndarray, k: int = 1):
    top, c = Top(k), Counts()
    top.add(tree.ids, np_totals(tree.points, q))
    c.distances = len(tree.ids) * len(q)
    return top.rows, c


@_timed
def box_scan(tree: Tree, q: np.ndarray, k: int = 1, bounds=("box", "sum"), traversal: str = "best_first"):
    top, c, n = Top(k), Counts(), len(q)
    mlo, mhi = q.min(axis=0), q.max(axis=0)
    mid = np_centre(q, np.ones(n)) if "tangent" in bounds else None

    def box(lo, hi):
        return lb_box(np_box_min(lo, hi, mlo, mhi), n)

    def bound(lo, hi, bar):
        lbs = box(lo, hi) if "box" in bounds else np.zeros(len(lo))
        c.distances += len(lo)
        if "sum" in bounds:
            live = np.flatnonzero(lbs <= reach(bar))
            c.pruned_box += len(lo) - len(live)
            sums = np_lb_sum(lo[live], hi[live], q)
            c.distances += len(live) * n
            lbs[live] = np.maximum(lbs[live], sums)
            c.pruned_sum += int((sums > reach(bar)).sum())
        if "tangent" in bounds:
            for j in np.flatnonzero(lbs <= reach(bar)):
                lbs[j] = max(lbs[j], np_lb_tangent(lo[j], hi[j], q, mid))
        return lbs

    def leaf(s):
        x = tree.points[s]
        near = np_box_min(x, x, mlo, mhi)
        for j in np.argsort(near, kind="stable"):
            if lb_box(near[j], n) > reach(top.bar):
                break
            top.add(tree.ids[s][j : j + 1], np_totals(x[j : j + 1], q))
            c.distances += n
            c.retrieved += 1

    _walk(tree, c, bound, leaf, lambda: top.bar, traversal, box if "box" in bounds else None)
    return top.rows, c


@_timed
def centre_scan(tree: Tree, q: np.ndarray, k: int = 1, centre="gradient", traversal: str = "best_first"):
    top, c, n = Top(k), Counts(), len(q)
    at = np_centre(q, np.ones(n), centre) if isinstance(centre, str) else np.asarray(centre, float)
    total = float(np_norm(q - at).sum())

    def bound(lo, hi, bar):
        c.distances += len(lo)
        return lb_centre(np_box_min(lo, hi, at, at), n, total)

    def leaf(s):
        x = tree.points[s]
        near = np_norm(x - at)
        for j in np.argsort(near, kind="stable"):
            if lb_centre(near[j], n, total) > reach(top.bar):
                break
            top.add(tree.ids[s][j : j + 1], np_totals(x[j : j + 1], q))
            c.distances += n
            c.retrieved += 1

    _walk(tree, c, bound, leaf, lambda: top.bar, traversal)
    return top.rows, c


def nearest(tree: Tree, c: Counts, bound, exact) -> Iterator[tuple[float, int]]:
    """(value, row) in ascending order, by a heap of nodes and points; how many are wanted need not be known."""
    heap: list[tuple[float, int, int]] = [(0.0, len(tree.levels) - 1, 0)]
    while heap:
        v, level, i = heapq.heappop(heap)
        if level < 0:
            yield v, i
            continue
        c.visit((level, i))
        s = tree.children(level, i)
        if level == 0:
            vs = exact(s)
        else:
            vs = bound(tree.levels[level - 1][0][s], tree.levels[level - 1][1][s])
        for j, x in enumerate(vs):
            heapq.heappush(heap, (float(x), level - 1, int(s.start + j)))
        c.heap_peak = max(c.heap_peak, len(heap))


@_timed
def point_merge(tree: Tree, q: np.ndarray, k: int = 1, order: str = "hilbert"):
    top, c, n = Top(k), Counts(), len(q)
    if order == "hilbert" and n > 1 and q.shape[1] > 1:
        span = np.where(q.max(axis=0) > q.min(axis=0), q.max(axis=0) - q.min(axis=0), 1.0)
        bits = max(1, min(16, 62 // q.shape[1])) if q.shape[1] <= 62 else 1
        q = q[np.argsort(np_hilbert(np.minimum(((q - q.min(axis=0)) / span * (1 << bits)).astype(np.int64), (1 << bits) - 1)[:, :62], bits), kind="stable")]

    def stream(p):
        def exact(s):
            c.distances += s.stop - s.start
            return np_norm(tree.points[s] - p)

        return nearest(tree, c, lambda lo, hi: np_box_min(lo, hi, p, p), exact)

    streams, t, seen, done = [stream(p) for p in q], np.zeros(n), set(), False
    while not done:
        for i, s in enumerate(streams):
            got = next(s, None)
            if got is None:  # this cursor has met every point
                done = True
                break
            t[i] = got[0]
            c.retrieved += 1
            if got[1] not in seen:
                seen.add(got[1])
                top.add(tree.ids[got[1] : got[1] + 1], np_totals(tree.points[got[1] : got[1] + 1], q))
                c.distances += n
            c.trace.append(float(t.sum()))
            if t.sum() > reach(top.bar):
                done = True
                break
    return top.rows, c


def pair_stream(tree: Tree, other: Tree, c: Counts) -> Iterator[tuple[float, int, int]]:
    """(distance, row, row of other) ascending; the heap may come to hold the whole product."""
    heap = [(0.0, len(tree.levels) - 1, 0, len(other.levels) - 1, 0)]
    while heap:
        v, a, i, b, j = heapq.heappop(heap)
        if a < 0 and b < 0:
            yield v, i, j
            continue
        if a >= b:  # open the larger
            c.visit((0, a, i))
            s = tree.children(a, i)
            lo, hi = (tree.points[s], tree.points[s]) if a == 0 else (tree.levels[a - 1][0][s], tree.levels[a - 1][1][s])
            lo2, hi2 = (other.points[j], other.points[j]) if b < 0 else (other.levels[b][0][j], other.levels[b][1][j])
            for m, x in enumerate(np_box_min(lo, hi, lo2, hi2)):
                heapq.heappush(heap, (float(x), a - 1, int(s.start + m), b, j))
        else:
            c.visit((1, b, j))
            s = other.children(b, j)
            lo, hi = (other.points[s], other.points[s]) if b == 0 else (other.levels[b - 1][0][s], other.levels[b - 1][1][s])
            lo2, hi2 = (tree.points[i], tree.points[i]) if a < 0 else (tree.levels[a][0][i], tree.levels[a][1][i])
            for m, x in enumerate(np_box_min(lo2, hi2, lo, hi)):
                heapq.heappush(heap, (float(x), a, i, b - 1, int(s.start + m)))
        c.heap_peak = max(c.heap_peak, len(heap))


def accumulate(pairs: Iterator[tuple[float, int, int]], n: int, k: int, c: Counts, max_pairs: int | None = None) -> list[tuple[float, int]]:
    """Totals from ascending (distance, point, query) pairs. The rows are (total, point)."""
    state: dict[int, list] = {}
    out: list[tuple[float, int]] = []
    closed, limit = False, float("inf")
    for d, p, _ in pairs:
        c.pairs += 1
        if max_pairs and c.pairs > max_pairs:
            c.status = "aborted"
            return []
        if closed and (d > reach(limit) or not state) and n * d > reach(out[-1][0]):
            break
        if p not in state:
            if closed and n * d > reach(out[-1][0]):  # a new point may only tie
                continue
            state[p] = [0, 0.0]
        s = state[p]
        s[0], s[1] = s[0] + 1, s[1] + d
        c.state_peak = max(c.state_peak, len(state))
        if s[0] == n:
            del state[p]
            out = sorted([*out, (round(s[1], 4), p)])[:k]
            c.trace.append((p, round(s[1], 4)))
            if len(out) == k:
                closed = True
                bar = out[-1][0]
                for x in [x for x, (m, acc) in state.items() if lb_pairs(acc, m, n, d) > reach(bar)]:
                    c.trace.append((x, "dropped"))
                    del state[x]
                limit = max(((bar - acc) / (n - m) for m, acc in state.values()), default=0.0)
                c.trace.append(("T", limit))
        elif closed and lb_pairs(s[1], s[0], n, d) > reach(out[-1][0]):
            c.trace.append((p, "dropped"))
            del state[p]
        elif closed:  # a distance below its threshold raises it: a limit kept from the last completion would end too early
            limit = max(limit, (out[-1][0] - s[1]) / (n - s[0]))
    return out


@_timed
def pair_accumulate(tree: Tree, q: np.ndarray, k: int = 1, max_pairs: int | None = 5_000_000):
    c = Counts()
    other = Tree(np.arange(len(q)), q)
    rows = accumulate(((d, int(tree.ids[i]), j) for d, i, j in pair_stream(tree, other, c)), len(q), k, c, max_pairs)
    return rows, c


def cut_blocks(q: np.ndarray, size: int | None = None, n: int | None = None) -> list[np.ndarray]:
    """Consecutive blocks along the curve."""
    t = Tree(np.arange(len(q)), q, leaf=max(1, len(q)))
    n = n or -(-len(q) // size)
    return [b for b in np.array_split(t.points, n) if len(b)]


@_timed
def block_merge(tree: Tree, blocks: list[np.ndarray], k: int = 1):
    """One neighbour of one block at a time; a neighbour is complete when it has been with every block."""
    top, c, m = Top(k), Counts(), len(blocks)

    def stream(b):
        lo_, hi_ = b.min(axis=0), b.max(axis=0)

        def exact(s):
            c.distances += (s.stop - s.start) * len(b)
            return np_totals(tree.points[s], b)

        def bound(lo, hi):
            return np.maximum(lb_box(np_box_min(lo, hi, lo_, hi_), len(b)), np_lb_sum(lo, hi, b))

        return nearest(tree, c, bound, exact)

    streams, t, pending, known, at, dry = [stream(b) for b in blocks], np.zeros(m), {}, set(), 0, False
    while True:
        j = at % m
        at += 1
        c.blocks_loaded += 1
        for row, state in list(pending.items()):  # what waits meets the block that is loaded
            if j not in state[0]:
                state[0].add(j)
                state[1] += float(np_totals(tree.points[row : row + 1], blocks[j])[0])
                c.distances += len(blocks[j])
        got = next(streams[j], None)
        if got is None:
            dry = True
        else:
            t[j] = got[0]
            c.retrieved += 1
            if got[1] not in known:
                known.add(got[1])
                pending[got[1]] = [{j}, got[0]]
        for row in [r for r, s in pending.items() if len(s[0]) == m]:
            top.add(tree.ids[row : row + 1], [pending.pop(row)[1]])
        c.state_peak = max(c.state_peak, len(pending))
        if (at >= m and t.sum() > reach(top.bar)) or (dry and not pending):
            return top.rows, c


@_timed
def block_box_scan(tree: Tree, blocks: list[np.ndarray], k: int = 1, bounds=("block", "running"), order: str = "far_first", traversal: str = "best_first"):
    top, c = Top(k), Counts()
    sizes = np.array([len(b) for b in blocks], float)
    blo, bhi = np.array([b.min(axis=0) for b in blocks]), np.array([b.max(axis=0) for b in blocks])

    def bound(lo, hi, bar):
        c.distances += len(lo) * len(blocks)
        return np_lb_block(lo, hi, sizes, blo, bhi)

    def leaf(s):
        x = tree.points[s]
        near = np_box_min(x.min(axis=0), x.max(axis=0), blo, bhi)
        steps = {"far_first": np.argsort(-near, kind="stable"), "near_first": np.argsort(near, kind="stable"), "id": np.arange(len(blocks))}[order]
        each = np_box_min(x[:, None], x[:, None], blo[None], bhi[None]) * sizes
        rest, acc, alive = each.sum(axis=1), np.zeros(len(x)), np.arange(len(x))
        for b in steps:
            if "running" in bounds:
                alive = alive[acc[alive] + rest[alive] <= reach(top.bar)]
            if not len(alive):
                return
            c.blocks_loaded += 1
            acc[alive] += np_totals(x[alive], blocks[b])
            c.distances += len(alive) * len(blocks[b])
            rest[alive] -= each[alive, b]
        top.add(tree.ids[s][alive], acc[alive])
        c.retrieved += len(alive)

    _walk(tree, c, bound, leaf, lambda: top.bar, traversal)
    return top.rows, c
