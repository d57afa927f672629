"""Walks and core distances over many points in one task, by blocks of near points.

Points are dealt into blocks by halving the widest dimension. A block is left out of a step where even its nearest
corner is too far to matter, so the results are those of comparing all points with each other. Coordinates that are
whole numbers (micro-units) give exact squared distances in doubles.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable

import numpy as np

#: Points of a block.
BLOCK = 128
#: Reachability of points that nothing has reached; visited ones are at infinity.
UNREACHED = 1e300


def halved(x: np.ndarray, block: int = BLOCK) -> list[np.ndarray]:
    """Positions of the points of each block, in the order of the halving."""
    out, todo = [], [np.arange(len(x))]
    while todo:
        own = todo.pop()
        if len(own) <= block:
            out.append(own)
            continue
        at = x[own]
        axis = int(np.ptp(at, axis=0).argmax())
        middle = (len(own) // 2 + block - 1) // block * block if len(own) > 2 * block else len(own) // 2
        cut = np.argpartition(at[:, axis], middle)
        todo += [own[cut[middle:]], own[cut[:middle]]]
    return out


class Blocks:
    """Points in blocks: ``x`` (blocks, places, d), ``at`` the point's position or -1 at a place that is empty, ``norm`` its squared length."""

    def __init__(self, x: np.ndarray, block: int = BLOCK):
        self.middle = np.round(x.mean(axis=0)) if len(x) else np.zeros(x.shape[1])
        x = x - self.middle
        parts = halved(x, block)
        self.at = np.full((len(parts), block), -1)
        for k, own in enumerate(parts):
            self.at[k, : len(own)] = np.sort(own)
        self.x = x[self.at]
        self.full = self.at >= 0
        self.norm = (self.x**2).sum(axis=2)
        self.norm[~self.full] = np.inf
        self.low = np.where(self.full[:, :, None], self.x, np.inf).min(axis=1)
        self.high = np.where(self.full[:, :, None], self.x, -np.inf).max(axis=1)
        self.place = np.empty((len(x), 2), int)
        b, i = np.nonzero(self.full)
        self.place[self.at[b, i]] = np.column_stack([b, i])

    def corners(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Squared distance from a box to the nearest corner of each block."""
        gap = np.maximum(np.maximum(self.low - high, low - self.high), 0.0)
        return np.einsum("ij,ij->i", gap, gap) * (1 - 1e-12)


def cores(x: np.ndarray, eps: float, min_pts: int, blocks: Blocks | None = None) -> np.ndarray:
    """Distance to the ``min_pts``-th nearest point (the point itself counts), infinity if it is above ``eps``."""
    b = blocks or Blocks(x)
    out = np.full(len(x), np.inf)
    if len(x) < min_pts:
        return out
    width = -(-min_pts // b.at.shape[1]) + 2
    for k in range(len(b.at)):
        own = b.x[k][b.full[k]]
        norm = b.norm[k][b.full[k]]
        far = b.corners(b.low[k], b.high[k])
        near = np.argpartition(far, min(width, len(far)) - 1)[: min(width, len(far))] if len(far) > width else np.arange(len(far))
        if b.full[near].sum() < min_pts:
            near = np.arange(len(far))
        d2 = _squares(own, norm, b, near)
        bound = np.partition(d2, min_pts - 1, axis=1)[:, min_pts - 1].max()
        more = np.flatnonzero(far <= min(bound, eps * eps * (1 + 1e-9)))
        more = more[~np.isin(more, near)]
        kept = np.partition(d2, min_pts - 1, axis=1)[:, :min_pts]
        for start in range(0, len(more), 64):  # a bounded table of distances at a time
            kept = np.hstack([kept, _squares(own, norm, b, more[start : start + 64])])
            kept = np.partition(kept, min_pts - 1, axis=1)[:, :min_pts]
        core = np.sqrt(kept[:, min_pts - 1])
        out[b.at[k][b.full[k]]] = np.where(core <= eps, core, np.inf)
    return out


def _squares(own: np.ndarray, norm: np.ndarray, b: Blocks, which: np.ndarray) -> np.ndarray:
    """Squared distances of points to all places of the blocks; infinite at empty places."""
    other = b.x[which].reshape(-1, own.shape[1])
    d2 = own @ other.T
    d2 *= -2
    d2 += norm[:, None]
    d2 += b.norm[which].reshape(-1)[None]
    return np.maximum(d2, 0.0, out=d2)


def prim(x: np.ndarray, core: np.ndarray, eps: float, mutual: bool = False, block: int = BLOCK) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Points in the order of a walk, each with its reachability (infinity where a walk opens) and the point that reached it.

    The next point is the reached one of least reachability, the earlier position first; a new walk opens at the
    first position that is left. A core point reaches points within ``eps``, at its core distance at least; with
    ``mutual`` also at theirs, which gives a minimum spanning tree.
    """
    n = len(x)
    b = Blocks(x, block)
    order, reached, source = np.empty(n, int), np.empty(n), np.full(n, -1)
    reach = np.where(b.full, UNREACHED, np.inf)
    by = np.full(b.at.shape, -1)
    floor = np.where(b.full, core[b.at], np.inf) if mutual else None
    least = reach.min(axis=1)
    most = np.full(len(reach), UNREACHED)
    first = np.where(b.full, b.at, n).min(axis=1)
    for k in range(n):
        best = int(least.argmin())
        ties = np.flatnonzero(least == least[best])
        if len(ties) > 1:
            best = int(ties[first[ties].argmin()])
        i = int(first[best])
        slot = int(b.place[i, 1])
        r = reach[best, slot]
        order[k], reached[k], source[k] = i, (np.inf if r >= UNREACHED else r), by[best, slot]
        reach[best, slot] = np.inf
        c = core[i]
        changed = np.array([best])
        if c <= eps:
            at = b.x[best, slot]
            near = b.corners(at, at)
            near = np.flatnonzero((near < most * most) & (c < most) & (near <= eps * eps)) if most.max() < 1e150 else np.flatnonzero((c < most) & (near <= eps * eps))
            if len(near):
                d2 = b.x[near] @ at
                d2 *= -2
                d2 += b.norm[near]
                d2 += b.norm[best, slot]
                d = np.sqrt(np.maximum(d2, 0.0))
                held = reach[near]
                new = np.maximum(d, c)
                if mutual:
                    new = np.maximum(new, floor[near])
                better = (new < held) & (held < np.inf) & (d <= eps)
                hit = better.any(axis=1)
                if hit.any():
                    rows = near[hit]
                    held, better = held[hit], better[hit]
                    reach[rows] = np.where(better, new[hit], held)
                    by[rows] = np.where(better, i, by[rows])
                    changed = rows if best in rows else np.append(rows, best)
        own = reach[changed]
        low = own.min(axis=1)
        least[changed] = low
        first[changed] = np.where((own == low[:, None]) & (own < np.inf), b.at[changed], n).min(axis=1)
        most[changed] = np.where(own < np.inf, own, -1.0).max(axis=1)
    return order, reached, source


def visits(x: np.ndarray, core: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """The first two results of ``prim``, by one product of a matrix and a vector a step over the points that are left.

    The product is in single precision and only names points that may be near enough (by a bound on its error); these are compared exactly.
    A visited point's row is taken by the last one.
    """
    n, d = x.shape
    x = x - np.round(x.mean(axis=0)) if n else x
    scale = float(np.abs(x).max(initial=0.0)) or 1.0
    norm = ((x / scale) ** 2).sum(axis=1)
    slack = (d + 4) * 5e-7 * float(norm.max(initial=0.0))
    far = min(eps / scale, 1e15) ** 2
    part = np.column_stack([x / scale, np.ones(n), norm]).astype(np.float32)
    at, reach = np.arange(n), np.full(n, np.inf)
    near2 = np.full(n, far * (1 + 1e-6) + slack, np.float32)
    order, reached = np.empty(n, int), np.empty(n)
    for k in range(n):
        m = n - k
        slot = int(reach[:m].argmin())
        ties = np.flatnonzero(reach[:m] == reach[slot])
        if len(ties) > 1:
            slot = int(ties[at[ties].argmin()])
        i, c = int(at[slot]), core[at[slot]]
        order[k], reached[k] = i, reach[slot]
        for held in (part, at, reach, near2):
            held[slot] = held[m - 1]
        if c > eps or m == 1:
            continue
        own = np.append(x[i] / scale * -2, [norm[i], 1.0]).astype(np.float32)
        near = np.flatnonzero(part[: m - 1] @ own <= near2[: m - 1])
        length = np.sqrt(((x[at[near]] - x[i]) ** 2).sum(axis=1))
        new = np.maximum(length, c)
        better = (new < reach[near]) & (length <= eps)
        near, new = near[better], new[better]
        reach[near] = new
        near2[near] = np.minimum((new / scale) ** 2, far) * (1 + 1e-6) + slack
    return order, reached


def tree(x: np.ndarray, floor: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Minimum spanning tree of points, an edge as long as the larger floor of its ends at least (Prim): both ends as positions, and lengths.

    Squared lengths of a step come from one product of a matrix and a vector; points that have joined are taken out of the matrix from time to time.
    """
    n = len(x)
    x = x - np.round(x.mean(axis=0))
    full = np.column_stack([x, np.ones(n), (x**2).sum(axis=1)])
    at, part, low = np.arange(n), full.copy(), floor**2
    best, source, left = np.full(n, UNREACHED), np.zeros(n, int), n
    a, b = np.zeros(max(n - 1, 0), int), np.zeros(max(n - 1, 0), int)
    i = slot = 0
    for k in range(n - 1):
        best[slot] = np.inf
        left -= 1
        if left < 0.9 * len(at):
            kept = best < np.inf
            at, part, low, best, source = at[kept], part[kept], low[kept], best[kept], source[kept]
        own = np.append(-2 * x[i], [full[i, -1], 1.0])
        d2 = part @ own
        np.maximum(d2, low, out=d2)
        np.maximum(d2, floor[i] ** 2, out=d2)
        nearer = np.flatnonzero((d2 < best) & (best < np.inf))
        best[nearer], source[nearer] = d2[nearer], i
        slot = int(best.argmin())
        a[k], b[k] = source[slot], at[slot]
        i = int(at[slot])
    w = np.sqrt(((x[a] - x[b]) ** 2).sum(axis=1))
    return a, b, np.maximum(w, np.maximum(floor[a], floor[b]))


def nearest(x: np.ndarray, y: np.ndarray, n: np.ndarray, k: int, rows: int = 500, tile: int = 10_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For points x the places of y (``n`` points at each) that hold the nearest ``k`` points: position in x, squared distance, n, by distance.

    A first tile of places bounds how far they are; of the others only nearer ones are kept.
    """
    middle = np.round(y.mean(axis=0))
    x, y = x - middle, y - middle
    norm = (y**2).sum(axis=1)
    data = np.column_stack([y, norm]).T.copy()
    at, d2s, ns = [], [], []
    for start in range(0, len(x), rows):
        own = x[start : start + rows]
        query = np.column_stack([-2 * own, np.ones(len(own))])
        size = (own**2).sum(axis=1)
        slack = 1e-12 * (size + norm.max(initial=0.0))
        bound = np.full(len(own), np.inf)
        found = []
        for t in range(0, y.shape[0], tile):
            d2 = query @ data[:, t : t + tile]  # less the query's own squared length
            if t == 0 and d2.shape[1] > k:
                bound = np.partition(d2, k - 1, axis=1)[:, k - 1] + slack
            i, j = np.nonzero(d2 <= bound[:, None])
            found.append((i, j + t))
        i, j = (np.concatenate(f) for f in zip(*found, strict=True))
        exact = ((own[i] - y[j]) ** 2).sum(axis=1)
        order = np.lexsort((exact, i))
        i, j, exact = i[order], j[order], exact[order]
        first = np.searchsorted(i, np.arange(len(own)))
        held = np.cumsum(n[j])
        before = held - n[j]
        kept = before - before[first][i] < k
        at.append(i[kept] + start)
        d2s.append(exact[kept])
        ns.append(n[j[kept]])
    return np.concatenate(at), np.concatenate(d2s), np.concatenate(ns)


def within(x: np.ndarray, y: np.ndarray, n: np.ndarray, k: int, eps: float, rows: int = 256, tile: int = 1_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For places x: the distance that holds ``k`` points of y (``n`` at each place; infinity above ``eps``), and all places of y up to it
    (up to eps where it is infinite), ties included: their numbers in y one after another, and how many each place of x has.

    Products in single precision name the places that may be near enough (by a bound on their error); these are compared exactly.
    """
    middle = np.round(y.mean(axis=0))
    x, y = x - middle, y - middle
    scale = float(max(np.abs(y).max(initial=0.0), np.abs(x).max(initial=0.0))) or 1.0
    norm, size = ((y / scale) ** 2).sum(axis=1), ((x / scale) ** 2).sum(axis=1)
    slack = (x.shape[1] + 4) * 5e-7 * float(max(norm.max(initial=0.0), size.max(initial=0.0)))
    far = min(eps / scale, 1e15) ** 2 * (1 + 1e-6) + slack
    mixed = np.random.default_rng(1).permutation(len(y))  # so the first tiles bound all places alike
    y, n = y[mixed], n[mixed]
    data = np.column_stack([y / scale, norm[mixed]]).T.astype(np.float32)
    core, found, counts = np.full(len(x), np.inf), [], np.zeros(len(x), int)
    room, mask = np.empty(rows * tile, np.float32), np.empty(rows * tile, bool)
    for start in range(0, len(x), rows):
        own = x[start : start + rows]
        query = np.column_stack([own / scale * -2, np.ones(len(own))]).astype(np.float32)
        own2 = size[start : start + rows]
        bound = np.full(len(own), far)
        if len(y) > k:  # the k-th nearest of the first tiles
            head = query @ data[:, : max(8 * tile, 2 * k)]
            bound = np.minimum(bound, np.partition(head, min(k, head.shape[1]) - 1, axis=1)[:, min(k, head.shape[1]) - 1] + own2 + 2 * slack)
            del head
        kept_i, kept_j, kept_v, size_kept = [], [], [], 0
        for t in range(0, len(y), tile):
            wide = min(tile, len(y) - t)
            d2, hits = room[: len(own) * wide].reshape(len(own), wide), mask[: len(own) * wide].reshape(len(own), wide)
            np.matmul(query, data[:, t : t + wide], out=d2)
            np.less_equal(d2, (bound - own2 + slack).astype(np.float32)[:, None], out=hits)
            hit = np.flatnonzero(hits)
            i = hit // wide
            kept_i.append(i)
            kept_j.append(hit - i * wide + t)
            kept_v.append(d2.ravel()[hit])
            size_kept += len(hit)
            if size_kept > 3 * k * len(own) + 20_000 or t + tile >= len(y):  # the k-th nearest so far bounds the others
                who, at, value = np.concatenate(kept_i), np.concatenate(kept_j), np.concatenate(kept_v)
                order = np.lexsort((value, who))
                who, at, value = who[order], at[order], value[order]
                first = np.searchsorted(who, np.arange(len(own) + 1))
                many = np.flatnonzero(np.diff(first) >= k)
                bound[many] = np.minimum(bound[many], value[first[many] + k - 1] + own2[many] + 2 * slack)
                kept = value <= (bound - own2 + slack)[who]
                who, at, value = who[kept], at[kept], value[kept]
                kept_i, kept_j, kept_v, size_kept = [who], [at], [value], len(who)
        exact = ((own[who] - y[at]) ** 2).sum(axis=1)
        order = np.lexsort((exact, who))
        who, at, exact = who[order], at[order], exact[order]
        held = np.cumsum(n[at])
        first = np.searchsorted(who, np.arange(len(own) + 1))
        before = np.append(0, held)[first[:-1]]
        full = np.searchsorted(held, before + k)  # the place with the k-th point
        enough = full < first[1:]
        limit = np.full(len(own), float(eps) ** 2)
        limit[enough] = exact[full[enough]]
        inside = enough & (limit <= float(eps) ** 2)
        core[start : start + rows][inside] = np.sqrt(limit[inside])
        limit = np.where(inside, limit, float(eps) ** 2)
        kept = exact <= limit[who]
        found.append(mixed[at[kept]])
        counts[start : start + rows] = np.bincount(who[kept], minlength=len(own))
    return core, np.concatenate(found) if found else np.zeros(0, int), counts


class Lists:
    """Near places of each place, as ``within`` gives them, gathered from rows in any order."""

    def __init__(self, m: int):
        self.core, self.begin, self.end = np.full(m, np.inf), np.zeros(m, int), np.zeros(m, int)
        self.near, self.size = [], 0

    def add(self, node: np.ndarray, core: np.ndarray, near: Iterable[bytes]) -> None:
        """Rows: the place, its core distance (NaN for none), its near places as numbers of 4 bytes."""
        near = list(near)
        if not near:
            return
        counts = np.array([len(b) // 4 for b in near])
        ends = self.size + np.cumsum(counts)
        self.core[node] = np.where(np.isnan(core), np.inf, core)
        self.begin[node], self.end[node], self.size = ends - counts, ends, int(ends[-1])
        self.near.append(np.frombuffer(b"".join(near), np.int32))

    def lists(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """First and last (not included) index of each place's near places, and these."""
        return self.begin, self.end, np.concatenate(self.near) if self.near else np.zeros(0, np.int32)


def merges(core: np.ndarray, begin: np.ndarray, end: np.ndarray, near: np.ndarray, links: list[tuple[int, int, float]], eps: float) -> tuple[np.ndarray, list[tuple[int, int, float]]]:
    """How groups of core places grow together as the level rises: position of each place (-1 if it is no core), and for each group that a
    larger one takes up its first and last position and the level.

    A place joins its neighbours (``near[begin[i]:end[i]]``) at the larger core distance of both; ``links`` are pairs further apart than both.
    At the end all groups but the largest are taken up at ``eps``.
    """
    label, members, taken = np.full(len(core), -1), {}, []
    cores = np.flatnonzero(core <= eps)
    events = sorted([(float(core[i]), 0, int(i), 0) for i in cores] + [(w, 1, a, b) for a, b, w in links])
    for level, kind, i, other in events:
        if kind:
            groups = [int(label[i]), int(label[other])]
            if groups[0] == groups[1]:
                continue
        else:
            held = label[near[begin[i] : end[i]]]
            held = held[held >= 0]
            if not len(held):
                label[i], members[i] = i, [i]
                continue
            one = int(held[0])
            if (held == one).all():
                label[i] = one
                members[one].append(i)
                continue
            groups = np.unique(held).tolist()
        largest = max(groups, key=lambda g: len(members[g]))
        for g in groups:
            if g != largest:
                own = members.pop(g)
                taken.append((own[0], own[-1], level))
                label[own] = largest
                members[largest] += own
        if not kind:
            label[i] = largest
            members[largest].append(i)
    rest = sorted(members, key=lambda g: len(members[g]))
    taken += [(members[g][0], members[g][-1], eps) for g in rest[:-1]]
    place = np.full(len(core), -1)
    order = [i for g in rest for i in members[g]]
    place[order] = np.arange(len(order))
    return place, [(int(place[a]), int(place[b]), float(w)) for a, b, w in taken]


def crossings(x: np.ndarray, core: np.ndarray, events: list[tuple[int, int, float]], own: list[tuple[int, int, int]], rows: int = 256, tile: int = 1_000) -> list[tuple[int, int, int, float]]:
    """Nearest pairs that leave a group: (event, position in it, position outside it, distance), ties included.

    Places are in the order of ``merges``. An event is a group, by its first and last position, and a level; a pair counts that is no
    further apart than the level and further than both core distances. ``own`` are the places to ask for: (event, first position, last position).
    """
    middle = np.round(x.mean(axis=0))
    x = x - middle
    scale = float(np.abs(x).max(initial=0.0)) or 1.0
    norm = ((x / scale) ** 2).sum(axis=1)
    slack = (x.shape[1] + 4) * 5e-7 * float(norm.max(initial=0.0))
    data = np.column_stack([x / scale, norm]).T.astype(np.float32)
    least = np.array([w for _, _, w in events], float)
    found: dict[int, list[tuple[int, int, float]]] = {}
    asks_e, asks_i = [], []
    room, mask = np.empty(rows * tile, np.float32), np.empty(rows * tile, bool)
    for e, a, b in own:
        at = np.arange(a, b + 1)
        at = at[core[at] < events[e][2]]
        asks_e.append(np.full(len(at), e))
        asks_i.append(at)
    asks_e, asks_i = np.concatenate(asks_e or [np.zeros(0, int)]), np.concatenate(asks_i or [np.zeros(0, int)])
    low, high = np.array([a for a, _, _ in events]), np.array([b for _, b, _ in events])
    for start in range(0, len(asks_i), rows):
        e, i = asks_e[start : start + rows], asks_i[start : start + rows]
        query = np.column_stack([x[i] / scale * -2, np.ones(len(i))]).astype(np.float32)
        a, b = int(low[e].max()), int(high[e].min())  # what lies inside of all groups is left out
        spans = [(s, min(s + tile, stop)) for begin, stop in (((0, a), (b + 1, len(x))) if a <= b else ((0, len(x)),)) for s in range(begin, stop, tile)]
        for s, stop in spans:
            limit = np.minimum(least[e] / scale, 1e15) ** 2 * (1 + 1e-6) + 2 * slack - norm[i]
            size = len(i) * (stop - s)
            d2, hits = room[:size].reshape(len(i), -1), mask[:size].reshape(len(i), -1)
            np.matmul(query, data[:, s:stop], out=d2)
            np.less_equal(d2, limit.astype(np.float32)[:, None], out=hits)
            hit = np.flatnonzero(hits)
            if not len(hit):
                continue
            q = hit // (stop - s)
            j = hit - q * (stop - s) + s
            out = (j < low[e[q]]) | (j > high[e[q]])
            q, j = q[out], j[out]
            for c in range(0, len(q), 500_000):
                cq, cj = q[c : c + 500_000], j[c : c + 500_000]
                d = np.sqrt(((x[i[cq]] - x[cj]) ** 2).sum(axis=1))
                good = np.flatnonzero((d > core[i[cq]]) & (d > core[cj]) & (d <= least[e[cq]]))
                cq, cj, d = e[cq[good]], np.column_stack([i[cq[good]], cj[good]]), d[good]
                nearest = least.copy()
                np.minimum.at(nearest, cq, d)
                for m in np.flatnonzero(d == nearest[cq]):
                    g = int(cq[m])
                    if d[m] < least[g]:
                        found[g], least[g] = [], d[m]
                    found.setdefault(g, []).append((int(cj[m, 0]), int(cj[m, 1]), float(d[m])))
    return [(g, *pair) for g, pairs in found.items() for pair in pairs]


def wander(x: np.ndarray, core: np.ndarray, begin: np.ndarray, end: np.ndarray, near: np.ndarray, links: list[tuple[int, int, float]], pid: np.ndarray, at: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """The walk of ``visits`` along neighbours alone: positions of the points (``pid`` rising, ``at`` their places) in its order, and their reachability.

    ``near`` and ``core`` are those of ``within``, ``links`` the pairs of ``crossings`` for all groups. Any other pair is longer than each step of some
    way between its ends, so it never comes first. Places are visited once; their further points follow by ``pid``.
    """
    m = len(core)
    held = np.argsort(begin, kind="stable")
    held = np.repeat(held.astype(np.int32), (end - begin)[held])
    parts = []
    for s in range(0, len(held), 2_000_000):  # a place reaches those that have it among their near ones
        back = s + np.flatnonzero(core[held[s : s + 2_000_000]] > core[near[s : s + 2_000_000]])
        parts.append((held[back], near[back]))
    target, back = (np.concatenate(c) if parts else np.zeros(0, np.int32) for c in (zip(*parts, strict=True) if parts else ((), ())))
    del held, parts
    order = np.argsort(back, kind="stable")
    target, start = target[order], np.searchsorted(back[order], np.arange(m + 1))
    del back, order
    more: dict[int, list[int]] = {}
    for a, b, _ in links:
        more.setdefault(a, []).append(b)
        more.setdefault(b, []).append(a)
    points = np.argsort(at, kind="stable")
    nth = np.searchsorted(at[points], np.arange(m + 1))
    following, last = nth[:-1].copy(), nth[1:]
    least = points[following]  # the earliest unvisited point of a place; earlier positions have smaller pids
    reach = np.full(m, np.inf)
    n, opened = len(pid), 0
    out, reached = np.empty(n, int), np.empty(n)
    seen, heap = np.zeros(n, bool), []
    for k in range(n):
        while heap:
            r, i, p = heapq.heappop(heap)
            if not seen[i] and reach[p] == r and least[p] == i:
                break
        else:
            while seen[opened]:
                opened += 1
            r, i, p = np.inf, opened, int(at[opened])
        seen[i] = True
        out[k], reached[k] = i, r
        fresh = following[p] == nth[p]
        following[p] += 1
        c = float(core[p])
        rest = following[p] < last[p]
        if rest:
            least[p] = points[following[p]]
            reach[p] = min(float(reach[p]), c if c <= eps else np.inf)
            if reach[p] < np.inf:
                heapq.heappush(heap, (float(reach[p]), int(least[p]), p))
        else:
            reach[p] = -1.0
        if not fresh or c > eps:
            continue
        to = near[begin[p] : end[p]]
        to = to[reach[to] > c]
        to = to[to != p]
        if len(to):
            reach[to] = c
            for i, q in zip(least[to].tolist(), to.tolist(), strict=True):
                heapq.heappush(heap, (c, i, q))
        to = target[start[p] : start[p + 1]]
        if p in more:
            to = np.append(to, more[p])
        to = to[reach[to] > c]
        if len(to):
            d = np.sqrt(((x[to] - x[p]) ** 2).sum(axis=1))
            new = np.maximum(d, c)
            better = (new < reach[to]) & (d <= eps)
            to, new = to[better], new[better]
            reach[to] = new
            for r, i, q in zip(new.tolist(), least[to].tolist(), to.tolist(), strict=True):
                heapq.heappush(heap, (r, i, q))
    return out, reached


def ordering(x: np.ndarray, n: np.ndarray, pid: np.ndarray, at: np.ndarray, eps: float, min_pts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``wander`` with all that it needs, for few places: positions of the points in its order, their reachability, and the core distance of each place."""
    core, near, counts = within(x, x, n, min_pts, eps)
    end, near = np.cumsum(counts), near.astype(np.int32)
    links: dict[tuple[int, int], float] = {}
    fresh = True
    while fresh:
        known = [(a, b, w) for (a, b), w in links.items()]
        place, events = merges(core, end - counts, end, near, known, eps)
        order = np.argsort(place, kind="stable")[int((place < 0).sum()) :]
        found = crossings(x[order], core[order], events, [(e, a, b) for e, (a, b, _) in enumerate(events)]) if events else []
        pairs = {tuple(sorted((int(order[i]), int(order[j])))): d for _, i, j, d in found}
        fresh = not pairs.keys() <= links.keys()
        links |= pairs
    return *wander(x, core, end - counts, end, near, known, pid, at, eps), core
