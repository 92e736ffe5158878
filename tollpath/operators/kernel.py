"""In-memory searches over one graph (or fragment) that fits a worker.

Priority queues do not fit relational operators; tasks are distributed as rows
and each is answered here.  Labels order by (arrival, toll, path), so results do
not depend on the order of rows or partitions.
"""

from __future__ import annotations

import heapq
from bisect import bisect_right
from collections import defaultdict

import numpy as np

INF = float("inf")


class LocalGraph:
    """Adjacency with evaluable functions; rows are (arc, u, v, tf, wf)."""

    def __init__(self, rows, period: float):
        self.period = float(period)
        self.arcs: dict[int, tuple] = {}
        self.out: dict[int, list[int]] = defaultdict(list)
        self.into: dict[int, list[int]] = defaultdict(list)
        self._bounds: dict[tuple, dict] = {}
        for arc, u, v, tf, wf in rows:
            ts, fs = [p[0] for p in tf], [p[1] for p in tf]
            arr = [t + f for t, f in zip(ts, fs)]
            self.arcs[arc] = (u, v, ts, fs, arr, max(fs), min(fs), [p[0] for p in wf], [p[1] for p in wf])
            self.out[u].append(arc)
            self.into[v].append(arc)

    @classmethod
    def of_arrays(cls, flat: dict, period: float) -> "LocalGraph":
        """From arrays of arcs, of the points of their functions one after another, and of where each arc's points end."""
        parts = []
        for kind, x, y in (("tf", "tft", "tff"), ("wf", "wft", "wfw")):
            pairs = list(zip(flat[x].tolist(), flat[y].tolist()))
            ends = flat[f"{kind}_ends"].tolist()
            parts.append([pairs[lo:hi] for lo, hi in zip([0, *ends[:-1]], ends)])
        return cls(zip(flat["arc"].tolist(), flat["u"].tolist(), flat["v"].tolist(), *parts), period)

    def arrive(self, arc: int, t: float) -> float:
        _, _, ts, fs, *_ = self.arcs[arc]
        x = t % self.period
        i = bisect_right(ts, x) - 1
        return t + fs[i] + (fs[i + 1] - fs[i]) * (x - ts[i]) / (ts[i + 1] - ts[i])

    def toll(self, arc: int, t: float) -> int:
        a = self.arcs[arc]
        return a[8][bisect_right(a[7], t % self.period) - 1]

    def depart(self, arc: int, tau: float) -> float:
        """The latest departure that arrives at tau."""
        _, _, ts, _, arr, most, *_ = self.arcs[arc]
        k = tau // self.period
        while k >= (tau - most) // self.period - 1:
            y = tau - k * self.period
            if arr[0] <= y:
                i = bisect_right(arr, y) - 1
                if i + 1 < len(ts):
                    return k * self.period + ts[i] + (y - arr[i]) * (ts[i + 1] - ts[i]) / (arr[i + 1] - arr[i])
            k -= 1
        raise ValueError("no departure found")

    def earliest(self, s: int, t: float, goals: set | None = None, latest: float = INF, near: dict | None = None) -> dict:
        """node -> (arrival, toll, path); stops when all goals are settled or arrivals pass `latest`.

        `near` holds lower bounds of the time from nodes to the one goal: it
        steers the search and leaves out nodes that cannot reach it.
        """
        done: dict[int, tuple] = {}
        heap = [(t + (near.get(s, INF) if near else 0.0), t, 0, (), s)]
        left = set(goals) if goals else None
        while heap:
            _, a, w, path, x = heapq.heappop(heap)
            if x in done or a > latest:
                continue
            done[x] = (a, w, path)
            if left is not None:
                left.discard(x)
                if not left:
                    break
            for arc in self.out.get(x, ()):
                v = self.arcs[arc][1]
                if v not in done and (near is None or v in near):
                    b = self.arrive(arc, a)
                    if b < INF:
                        heapq.heappush(heap, (b + near[v] if near else b, b, w + self.toll(arc, a), (*path, arc), v))
        return done

    def latest(self, d: int, tau: float, goals: set | None = None, earliest: float = -INF, near: dict | None = None) -> dict:
        """node -> (latest departure that reaches d by tau, path to d); `near` bounds the time from the one goal to nodes."""
        done: dict[int, tuple] = {}
        heap = [(-tau + (near.get(d, INF) if near else 0.0), -tau, (), d)]
        left = set(goals) if goals else None
        while heap:
            _, neg, path, x = heapq.heappop(heap)
            if x in done or -neg < earliest:
                continue
            done[x] = (-neg, path)
            if left is not None:
                left.discard(x)
                if not left:
                    break
            for arc in self.into.get(x, ()):
                u = self.arcs[arc][0]
                if u not in done and (near is None or u in near):
                    b = -self.depart(arc, -neg)
                    if b < INF:
                        heapq.heappush(heap, (b + near[u] if near else b, b, (arc, *path), u))
        return done

    def bounds(self, x: int, back: bool) -> dict:
        """Least possible times from x to all nodes (or from all to x), remembered for some nodes."""
        if (x, back) not in self._bounds:
            if len(self._bounds) > 64:
                self._bounds.clear()
            self._bounds[x, back] = self.distances(x, lambda a: self.arcs[a][6], back)
        return self._bounds[x, back]

    def distances(self, x: int, cost, back: bool = False) -> dict:
        """node -> distance for one number per arc, forwards or to x, without paths."""
        done: dict[int, float] = {}
        heap, ends, side = [(0.0, x)], (self.into if back else self.out), (0 if back else 1)
        while heap:
            c, n = heapq.heappop(heap)
            if n not in done:
                done[n] = c
                for arc in ends.get(n, ()):
                    y = self.arcs[arc][side]
                    if y not in done:
                        heapq.heappush(heap, (c + cost(arc), y))
        return done

    def static(self, s: int, cost, goals: set | None = None, back: bool = False, inside: set | None = None) -> dict:
        """node -> (distance, path) for one number per arc, forwards or to s."""
        done: dict[int, tuple] = {}
        heap = [(0.0, (), s)]
        left = set(goals) if goals else None
        while heap:
            c, path, x = heapq.heappop(heap)
            if x in done:
                continue
            done[x] = (c, path)
            if left is not None:
                left.discard(x)
                if not left:
                    break
            for arc in (self.into if back else self.out).get(x, ()):
                y = self.arcs[arc][0 if back else 1]
                if y not in done and (inside is None or y in inside):
                    heapq.heappush(heap, (c + cost(arc), (arc, *path) if back else (*path, arc), y))
        return done

    def traverse(self, path, t: float) -> tuple[float, int]:
        w = 0
        for arc in path:
            w += self.toll(arc, t)
            t = self.arrive(arc, t)
        return t, w

    def constrained(self, s: int, d: int, t: float, delta: int | None, pruning: str = "pareto", bounds: bool = True, max_labels: int = 1_000_000, epsilon: float = 0.0, max_hops: int | None = None, priority: str = "arrival") -> tuple[tuple | None, str, int]:
        """((arrival, toll, path) or None, status, labels made) of a budget-constrained point query.

        "pareto" drops labels with no earlier arrival and no smaller toll; it is
        exact when tolls are constant in time.  "same_arrival" drops only at
        equal arrivals and is exact.  `bounds` discards what cannot reach d
        within the budget; `epsilon` rounds tolls up to a grid when comparing.
        `priority` "toll" asks for the least toll first, then the earliest arrival.
        """
        cheapest = priority == "toll"
        limit = INF if delta is None else delta
        if s == d:
            return (t, 0, ()) if limit >= 0 else None, "ok", 1
        cheap = self.distances(d, lambda a: min(self.arcs[a][8]), True) if bounds and delta is not None else {}
        if bounds and delta is not None and cheap.get(s, INF) > limit:
            return None, "ok", 0
        step = max(1.0, epsilon * limit / max(1, len(self.out))) if epsilon and delta is not None else 0.0
        kept: dict[int, list] = defaultdict(list)
        heap, made = [(0, t, (), s) if cheapest else (t, 0, (), s)], 1
        while heap:
            a, w, path, x = heapq.heappop(heap)
            if cheapest:
                a, w = w, a
            if x == d:
                return (a, w, path), "ok", made
            mine = kept[x]
            key = -(-w // step) if step else w
            hops = len(path) if max_hops is not None else 0  # a label with fewer hops left is not dominated by one with more used
            if pruning == "pareto":
                if any((b <= a if cheapest else q <= key) and h <= hops for b, q, h in mine):
                    continue
            elif any(b == a and q <= key and h <= hops for b, q, h in mine):
                continue
            mine.append((a, key, hops))
            if max_hops is not None and len(path) >= max_hops:
                continue
            for arc in self.out.get(x, ()):
                v = self.arcs[arc][1]
                nw = w + self.toll(arc, a)
                if nw + (cheap.get(v, INF) if cheap else 0) > limit:
                    continue
                made += 1
                if made > max_labels:
                    return None, "capped", made
                b = self.arrive(arc, a)
                heapq.heappush(heap, (nw, b, (*path, arc), v) if cheapest else (b, nw, (*path, arc), v))
        return None, "ok", made

    def hop_pieces(self, arc: int, lo: float, hi: float) -> list[tuple]:
        """(lo, hi, arr_lo, arr_hi, toll) of an arc for departures in [lo, hi]."""
        a = self.arcs[arc]
        cuts, k = {lo, hi}, int(lo // self.period)
        while k * self.period <= hi:
            for t in (*a[2][:-1], *a[7]):
                x = k * self.period + t
                if lo < x < hi:
                    cuts.add(x)
            k += 1
        at = sorted(cuts)
        if len(at) == 1:
            return [(lo, lo, self.arrive(arc, lo), self.arrive(arc, lo), self.toll(arc, lo))]
        return [(x, y, self.arrive(arc, x), self.arrive(arc, y), self.toll(arc, x)) for x, y in zip(at, at[1:])]

    def extend(self, pieces: list[tuple], arc: int) -> list[tuple]:
        """Compose (lo, hi, arr_lo, arr_hi, wgh) pieces with one more arc."""
        out = []
        for lo, hi, alo, ahi, w in pieces:
            for x, y, p, q, c in self.hop_pieces(arc, alo, ahi):
                if ahi > alo:
                    back = (hi - lo) / (ahi - alo)
                    out.append((lo + (x - alo) * back, lo + (y - alo) * back, p, q, w + c))
                else:
                    out.append((lo, hi, p, p, w + c))
        return out

    def path_function(self, path, lo: float, hi: float) -> list[tuple]:
        """Exact pieces of a path for departures in [lo, hi], neighbours joined where they continue."""
        pieces = [(lo, hi, lo, hi, 0)]
        for arc in path:
            pieces = self.extend(pieces, arc)
        out: list[tuple] = []
        for p in pieces:
            if out and out[-1][4] == p[4] and out[-1][1] == p[0] and out[-1][3] == p[2]:
                q = out[-1]
                if (q[3] - q[2]) * (p[1] - p[0]) == (p[3] - p[2]) * (q[1] - q[0]):
                    out[-1] = (q[0], p[1], q[2], p[3], p[4])
                    continue
            out.append(p)
        return out

    def label_functions(self, s: int, lo: float, hi: float, delta: int | None, max_hops: int, pruning: str = "same_arrival", max_labels: int = 200_000) -> tuple[dict, str, int]:
        """node -> [(path, pieces)]: function labels from s to every node, the exact forward baseline.

        A label's pieces over budget go; a whole label goes when another one of
        its node is everywhere no later and no dearer ("pareto") or equal in
        arrival and no dearer ("same_arrival"); "time_only" ignores tolls.
        """
        limit = INF if delta is None else delta
        best: dict[int, list] = defaultdict(list)
        best[s] = [((), [(lo, hi, lo, hi, 0)])]
        wave, made = [(s, (), [(lo, hi, lo, hi, 0)])], 1
        for _ in range(max_hops):
            fresh = []
            for x, path, pieces in wave:
                seen = {s, *(self.arcs[a][1] for a in path)}
                for arc in self.out.get(x, ()):
                    v = self.arcs[arc][1]
                    if v in seen:
                        continue
                    got = [p for p in self.extend(pieces, arc) if p[4] <= limit]
                    made += 1
                    if made > max_labels:
                        return best, "capped", made
                    if not got or any(_covers(q, got, pruning) for _, q in best[v]):
                        continue
                    best[v] = [(p, q) for p, q in best[v] if not _covers(got, q, pruning)]
                    best[v].append(((*path, arc), got))
                    fresh.append((v, (*path, arc), got))
            alive = {(v, p) for v, ls in best.items() for p, _ in ls}
            wave = [w for w in fresh if (w[0], w[1]) in alive]
            if not wave:
                break
        return best, "ok", made


#: Labels (a source with a node) that one step of PriceNet holds, and the least price it takes.
LABELS_AT_ONCE, LEAST_PRICE = 2_000_000, 0.01


class PriceNet:
    """One positive number per arc, as arrays: shortest paths from several sources at once.

    Labels settle in layers of cost narrower than the least price, so nothing in a
    layer depends on the rest of it and each layer is a few array operations.
    Places of arcs and nodes take four bytes each, since every worker holds them.
    """

    def __init__(self, u: np.ndarray, v: np.ndarray, price: np.ndarray):
        self.nodes = np.union1d(np.unique(u), np.unique(v))
        self.order = np.argsort(u, kind="stable").astype(np.int32)
        self.head, self.price = np.searchsorted(self.nodes, v[self.order]).astype(np.int32), price[self.order]
        tail = u[self.order]
        self.first = np.searchsorted(tail, self.nodes, "left").astype(np.int32)
        self.many = np.searchsorted(tail, self.nodes, "right").astype(np.int32) - self.first
        self.width = 0.999 * float(price.min()) if len(price) else 1.0

    def _out(self, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(arc, which of the labels it leaves, label it leads to) of all arcs out of some labels."""
        node = labels % len(self.nodes)
        many = self.many[node]
        owner = np.repeat(np.arange(len(labels)), many)
        arc = np.arange(len(owner)) + np.repeat(self.first[node] - (np.cumsum(many) - many), many)
        return arc, owner, (labels - node)[owner] + self.head[arc]

    def shares(self, sources: np.ndarray, digits: int, score: np.ndarray) -> None:
        """Add to each arc's score, over all nodes that the sources reach, the share of their shortest paths that use it."""
        n, scale = len(self.nodes), 10.0**digits
        at = np.searchsorted(self.nodes, sources)
        at = at[(at < n) & (self.nodes[np.minimum(at, n - 1)] == sources)]
        roots = np.arange(len(at)) * n + at
        cost = np.full(len(at) * n, np.inf)
        cost[roots] = 0.0
        waiting, heap, layers = {0: [roots]}, [0], []
        while heap:
            k = heapq.heappop(heap)
            labels = np.unique(np.concatenate(waiting.pop(k)))
            labels = labels[(cost[labels] // self.width).astype(np.int64) == k]  # the others were settled earlier
            layers.append(labels)
            arc, owner, to = self._out(labels)
            made = cost[labels][owner] + self.price[arc]
            better = np.flatnonzero(made < cost[to])
            to = to[better]
            np.minimum.at(cost, to, made[better])
            layer = (cost[to] // self.width).astype(np.int64)
            order = np.argsort(layer, kind="stable")
            layer, to = layer[order], to[order]
            for part in np.split(np.arange(len(to)), np.flatnonzero(np.diff(layer)) + 1):
                if len(part):
                    j = int(layer[part[0]])
                    if j not in waiting:
                        waiting[j] = []
                        heapq.heappush(heap, j)
                    waiting[j].append(to[part])
        grid = np.floor(cost * scale + 0.5)
        ways, behind, on = np.zeros(len(cost)), np.ones(len(cost)), []
        ways[roots] = 1.0
        for labels in layers:
            arc, owner, to = self._out(labels)
            good = np.flatnonzero(np.floor(((grid[labels] / scale)[owner] + self.price[arc]) * scale + 0.5) == grid[to])
            on.append((arc[good], owner[good], to[good]))
            np.add.at(ways, to[good], ways[labels[owner[good]]])
        for labels, (arc, owner, to) in zip(reversed(layers), reversed(on)):
            part = behind[to] * ways[labels[owner]] / ways[to]
            behind[labels] += np.bincount(owner, part, len(labels))
            np.add.at(score, self.order[arc], part)


class SliceGraph(LocalGraph):
    """All arcs, but their functions only for departures in one window of the period; what lies outside is unknown."""

    def __init__(self, rows, period: float, start: float, length: float):
        super().__init__(rows, period)
        self.start, self.length = start, length

    def knows(self, t: float) -> bool:
        return (t - self.start) % self.period < self.length or self.length >= self.period

    def arrive(self, arc: int, t: float) -> float:
        return super().arrive(arc, t) if self.knows(t) else INF

    def depart(self, arc: int, tau: float) -> float:
        _, _, ts, _, arr, most, *_ = self.arcs[arc]
        k = tau // self.period
        while k >= (tau - most) // self.period - 1:
            y = tau - k * self.period
            if arr[0] <= y:
                i = bisect_right(arr, y) - 1
                if i + 1 < len(ts):
                    t = k * self.period + ts[i] + (y - arr[i]) * (ts[i + 1] - ts[i]) / (arr[i + 1] - arr[i])
                    if self.knows(t):
                        return t
            k -= 1
        return -INF


def _covers(a: list[tuple], b: list[tuple], pruning: str) -> bool:
    """Whether pieces a are everywhere at least as good as pieces b on b's domain."""
    for lo, hi, alo, ahi, w in b:
        at = lo
        for x, y, p, q, c in a:
            if y <= at and not (x == y == at):
                continue
            if x > at:
                return False
            end = min(y, hi)
            val = lambda t, x=x, y=y, p=p, q=q: p if y == x else p + (q - p) * (t - x) / (y - x)
            own = lambda t, lo=lo, hi=hi, alo=alo, ahi=ahi: alo if hi == lo else alo + (ahi - alo) * (t - lo) / (hi - lo)
            if c > w and pruning != "time_only":
                return False
            if pruning in ("pareto", "time_only"):
                if val(at) > own(at) or val(end) > own(end):
                    return False
            elif val(at) != own(at) or val(end) != own(end):
                return False
            at = end
            if at >= hi:
                break
        if at < hi:
            return False
    return True


def value_at(pieces: list[tuple], t: float) -> tuple[float, int] | None:
    """(arrival, toll) of path pieces at a departure: left-closed, the last one closed."""
    got = None
    for lo, hi, a, b, w in pieces:
        if lo <= t < hi or (t == hi and got is None) or lo == t == hi:
            got = (a if hi == lo else a + (b - a) * (t - lo) / (hi - lo), w)
            if t < hi:
                return got
    return got
