"""Search kernels in the memory of one task, for segments whose hull fits.

Edges are arrays sorted by their ends, and neighbours are offsets into them: about 50 bytes a run and 40 an edge. Searches
without weights go level by level over these arrays, and so do their eccentricities; those with weights and closeness take
dictionaries, which are made from the arrays on first use. Ties go to the smallest parent, so results do not depend on the order of rows.
"""

from __future__ import annotations

import heapq
import time
from collections import defaultdict
from functools import cached_property

import numpy as np

Adj = dict[int, dict[int, int]]
#: Bytes of member graphs that a segment keeps; beyond them they are made again when asked for.
KEPT_BYTES = 256 << 20
#: Words of 64 sources times edges that a search of many sources holds at once (8 bytes each).
SPREAD_WORDS = 4 << 20
RULES = ("no_hull_path", "tight_bracket", "hull_path_survives", "core_path_unbeaten", "detour_splice")


def bfs(adj: Adj, source: int, target: int | None = None, deepest: int | None = None) -> tuple[dict[int, int], dict[int, int]]:
    """Distances and parents from a source; stops once the target's level is complete."""
    dist, parent, level = {source: 0}, {source: source}, [source]
    d = 0
    while level and (target is None or target not in dist) and (deepest is None or d < deepest):
        d += 1
        new: dict[int, int] = {}
        for v in level:
            for w in adj.get(v, ()):
                if w not in dist and (w not in new or v < new[w]):
                    new[w] = v
        for w, v in new.items():
            dist[w], parent[w] = d, v
        level = list(new)
    return dist, parent


def dijkstra(adj: Adj, source: int, target: int | None = None, deepest: int | None = None) -> tuple[dict[int, int], dict[int, int]]:
    dist, parent, heap = {}, {}, [(0, source, source)]
    while heap:
        d, p, v = heapq.heappop(heap)
        if v in dist:
            continue
        dist[v], parent[v] = d, p
        if v == target:
            break
        for w, c in adj.get(v, {}).items():
            if w not in dist:
                heapq.heappush(heap, (d + c, v, w))
    return dist, parent


def path(parent: dict[int, int], target: int) -> list[int]:
    out = [target]
    while parent[out[-1]] != out[-1]:
        out.append(parent[out[-1]])
    return out[::-1]


class Graph:
    """Neighbours of vertices 0 to n - 1: those of x are to[start[x] : start[x + 1]], over the edges of the same places."""

    def __init__(self, n: int, a: np.ndarray, b: np.ndarray, edge: np.ndarray) -> None:
        """Edges must be sorted by a."""
        self.start = np.concatenate([[0], np.cumsum(np.bincount(a, minlength=n))])
        self.to, self.edge = b, edge

    def levels(self, source: int, target: int = -1, deepest: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Distance (-1: not reached) of each vertex, and the edge it was reached by; as `bfs`."""
        n = len(self.start) - 1
        dist, via = np.full(n, -1, np.int32), np.full(n, -1, np.int64)
        if source < 0:
            return dist, via
        dist[source], level, d = 0, np.array([source]), 0
        while len(level) and (target < 0 or dist[target] < 0) and (deepest is None or d < deepest):
            d += 1
            x = self.start[level]
            many = self.start[level + 1] - x
            at = np.repeat(x - np.cumsum(many) + many, many) + np.arange(many.sum())
            to = self.to[at]
            fresh = dist[to] < 0
            to, at = to[fresh], at[fresh]
            dist[to] = d
            via[to[::-1]] = self.edge[at[::-1]]  # the last write stays: that of the smallest parent
            level = np.unique(to)
        return dist, via

    def mark(self, source: int, seen: np.ndarray) -> None:
        """Sets `seen` for all that is reached from a source without crossing what is seen already."""
        seen[source], level = True, np.array([source])
        while len(level):
            x = self.start[level]
            many = self.start[level + 1] - x
            to = self.to[np.repeat(x - np.cumsum(many) + many, many) + np.arange(many.sum())]
            level = np.unique(to[~seen[to]])
            seen[level] = True


def _reach_all(there: Graph, back: Graph, own: np.ndarray) -> np.ndarray:
    """Those of `own` (sorted) from which every one of `own` is reached. They reach each other, so one of them tells the rest
    by a search each way; where two vertices are reached by nobody there are none."""
    unreached = own[back.start[own + 1] == back.start[own]]
    if len(unreached) > 1 and len(own) > 1:
        return own[:0]
    root = int(own[0])
    if len(unreached):
        root = int(unreached[0])
    else:  # a vertex that reaches all is reached by no root before it, so the last root is the only one to try
        seen = np.zeros(len(there.start) - 1, bool)
        for x in own.tolist():
            if not seen[x]:
                root = x
                there.mark(x, seen)
    if (there.levels(root)[0][own] < 0).any():
        return own[:0]
    return own[back.levels(root)[0][own] >= 0]


def _spread(there: Graph, back: Graph, sources: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Eccentricities over `own` of sources that reach all of it, 64 searches a word side by side."""
    many = np.diff(back.start)
    has, starts = np.flatnonzero(many), back.start[:-1][many > 0]
    words = max(1, min(16, SPREAD_WORDS // max(1, len(back.to))))
    out = np.zeros(len(sources), np.int64)
    for at in range(0, len(sources), 64 * words):
        x = sources[at : at + 64 * words]
        k = np.arange(len(x))
        front = np.zeros((len(many), (len(x) + 63) // 64), np.uint64)
        front[x, k // 64] = np.uint64(1) << (k % 64).astype(np.uint64)
        seen, d, open_ = front.copy(), 0, len(own) > 1
        while open_:
            d += 1
            new = np.bitwise_or.reduceat(front[back.to], starts, axis=0) & ~seen[has]
            front[:] = 0
            front[has] = new
            seen[has] |= new
            left = ~np.bitwise_and.reduce(seen[own], axis=0)  # sources that still miss a vertex
            missing = (left[k // 64] >> (k % 64).astype(np.uint64)) & np.uint64(1) > 0
            out[at : at + len(x)][missing] = d
            open_ = missing.any()
        out[at : at + len(x)] += len(own) > 1
    return out


def eccentricities(there: Graph, back: Graph, own: np.ndarray, far: int, want: str = "all", searches: int | None = None) -> tuple[np.ndarray, tuple[int, int]]:
    """Greatest distance from each of `own` (sorted places) to any of them, `far` where one is not reached or further (as in a
    hull, by way of others), and two places at the greatest of all. With want "max" or "min" only the greatest or least value is exact and the others are bounds
    beyond which they cannot be; with a number of searches the greatest is a lower bound where those do not settle it.

    Vertices that reach all are searched one by one while a search settles many others by its bounds, e(u) <= d(u, w) + e(w)
    and e(u) >= d(u, x), and then many at once.
    """
    able = _reach_all(there, back, own)
    value = np.full(len(own), far, np.int64)
    pair = (int(own[0]), int(own[0]))
    lost = np.setdiff1d(own, able, assume_unique=True)
    if len(lost):  # the first that misses one, and the first that it misses
        pair = int(lost[0]), int(own[np.argmax(there.levels(int(lost[0]))[0][own] < 0)])
        if want == "max" or not len(able):
            return value, pair
    low, high = np.zeros(len(able), np.int64), np.full(len(able), len(there.start), np.int64)

    def unsettled() -> np.ndarray:
        more = low < high
        if want != "all":
            more &= high > low.max() if want == "max" else low < high.min()
        return np.flatnonzero(more)

    greatest, steps, mark = -1, 0, len(able)
    while len(rest := unsettled()) and steps != searches:
        if steps % 64 == 63:
            if mark - len(rest) < 640:
                break
            mark = len(rest)
        k = int(rest[np.argmax(high[rest])] if steps % 2 == 0 else rest[np.argmin(low[rest])])
        d = there.levels(int(able[k]))[0][own]
        x = int(own[np.argmax(d)])
        e = int(d.max())
        if e > greatest and not len(lost):
            greatest, pair = e, (int(able[k]), x)
        np.minimum(high, back.levels(int(able[k]))[0][able] + e, out=high)
        np.maximum(low, back.levels(x)[0][able], out=low)
        low[k] = high[k] = e
        steps += 1
    if len(rest) and searches is None:
        low[rest] = high[rest] = _spread(there, back, able[rest], own)
    k = int(np.argmax(low))
    if low[k] > greatest and not len(lost):  # settled without a search of its own
        pair = int(able[k]), int(own[np.argmax(there.levels(int(able[k]))[0][own])])
    value[np.searchsorted(own, able)] = low if want != "min" or searches is not None else high
    return np.minimum(value, far), pair


class Segment:
    """One segment: the runs of each edge inside it, and hull, core and member graphs made from them on demand.

    Rows are (src, dst, first, last, w), clipped to the segment.
    """

    def __init__(self, s: int, e: int, rows, weighted: bool = False) -> None:
        began = time.perf_counter()
        self.s, self.e, self.weighted = s, e, weighted
        rows = np.asarray(rows, np.int64).reshape(-1, 5)
        rows = rows[np.lexsort(rows.T[2::-1])] if len(rows) else rows
        self.x, self.y, self.w = rows[:, 2], rows[:, 3], rows[:, 4] if weighted else np.ones(len(rows), np.int64)
        self.names, ends = np.unique(rows[:, :2], return_inverse=True)
        a, b = ends.reshape(-1, 2).T
        fresh = np.ones(len(rows), bool)
        fresh[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
        self.begin = np.flatnonzero(fresh)  # first run of each edge
        self.of = np.cumsum(fresh) - 1  # edge of each run
        self.a, self.b = a[self.begin], b[self.begin]
        covered = np.bincount(self.of, self.y - self.x + 1, len(self.begin))
        self.always = covered == e - s + 1  # edges of the core
        self.search = dijkstra if weighted else bfs
        self._members: dict[int, Adj] = {}
        self._kept: dict[int, tuple[np.ndarray, np.ndarray, Graph]] = {}
        self._extras: dict[int, list[tuple[int, int, int]]] | None = None
        #: Seconds spent on the first searches of hull and core, and on searches of members (without weights).
        self.spent = {"probe": 0.0, "recompute": 0.0}
        self.built = time.perf_counter() - began

    @cached_property
    def runs(self) -> dict[tuple[int, int], list[tuple[int, int, int]]]:
        out: dict[tuple[int, int], list[tuple[int, int, int]]] = defaultdict(list)
        src, dst = self.names[self.a[self.of]].tolist(), self.names[self.b[self.of]].tolist()
        for a, b, x, y, w in zip(src, dst, self.x.tolist(), self.y.tolist(), self.w.tolist(), strict=True):
            out[a, b].append((x, y, w))
        return out

    def _dict(self, edges: np.ndarray, w: np.ndarray, back: bool = False) -> Adj:
        out: Adj = {}
        a, b = (self.b, self.a) if back else (self.a, self.b)
        for x, y, c in zip(self.names[a[edges]].tolist(), self.names[b[edges]].tolist(), w[edges].tolist(), strict=True):
            out.setdefault(x, {})[y] = c
        return out

    @cached_property
    def lightest(self) -> np.ndarray:
        return np.minimum.reduceat(self.w, self.begin) if len(self.begin) else self.w

    @cached_property
    def heaviest(self) -> np.ndarray:
        return np.maximum.reduceat(self.w, self.begin) if len(self.begin) else self.w

    @cached_property
    def hull(self) -> Adj:
        return self._dict(np.arange(len(self.a)), self.lightest)

    @cached_property
    def back(self) -> Adj:
        return self._dict(np.arange(len(self.a)), self.lightest, True)

    @cached_property
    def core(self) -> Adj:
        return self._dict(np.flatnonzero(self.always), self.heaviest)

    @cached_property
    def core_w(self) -> dict[tuple[int, int], int]:
        return {(a, b): w for a, own in self.core.items() for b, w in own.items()}

    def _graph(self, edges: np.ndarray) -> Graph:
        return Graph(len(self.names), self.a[edges], self.b[edges], edges)

    @cached_property
    def hull_graph(self) -> Graph:
        return self._graph(np.arange(len(self.a)))

    def _back(self, edges: np.ndarray) -> Graph:
        edges = edges[np.argsort(self.b[edges], kind="stable")]
        return Graph(len(self.names), self.b[edges], self.a[edges], edges)

    @cached_property
    def back_graph(self) -> Graph:
        return self._back(np.arange(len(self.a)))

    @cached_property
    def core_graph(self) -> Graph:
        return self._graph(np.flatnonzero(self.always))

    def living(self, i: int) -> tuple[np.ndarray, np.ndarray, Graph]:
        """Of a member: whether each edge is alive, its edges outside the core, its graph."""
        got = self._kept.get(i)
        if got is None:
            alive = np.zeros(len(self.a), bool)
            alive[self.of[(self.x <= i) & (i <= self.y)]] = True
            edges = np.flatnonzero(alive)
            got = alive, np.flatnonzero(alive & ~self.always), self._graph(edges)
            if (len(self._kept) + 1) * (len(alive) + 24 * len(edges) + 8 * len(self.names)) > KEPT_BYTES:
                self._kept.clear()
            self._kept[i] = got
        return got

    def vertices(self, i: int) -> np.ndarray:
        """Places of the vertices that have an edge in a member, sorted."""
        edges = np.flatnonzero(self.living(i)[0])
        return np.unique(np.concatenate([self.a[edges], self.b[edges]]))

    def far_apart(self, own: np.ndarray, far: int, where: int | str, want: str = "all", searches: int | None = None) -> tuple[np.ndarray, tuple[int, int]]:
        """`eccentricities` (without weights) over some places in the hull, the core or a member."""
        edges = np.arange(len(self.a)) if where == "hull" else np.flatnonzero(self.always if where == "core" else self.living(where)[0])
        return eccentricities(self._graph(edges), self._back(edges), own, far, want, searches)

    def place(self, name: int) -> int:
        k = int(np.searchsorted(self.names, name))
        return k if k < len(self.names) and self.names[k] == name else -1

    def weight(self, a: int, b: int, i: int) -> int | None:
        return next((w for x, y, w in self.runs.get((a, b), ()) if x <= i <= y), None)

    def length(self, p: list[int], i: int) -> int | None:
        total = 0
        for a, b in zip(p, p[1:]):
            w = self.weight(a, b, i)
            if w is None:
                return None
            total += w
        return total

    def member(self, i: int) -> Adj:
        if i not in self._members:
            adj: Adj = {}
            for (a, b), own in self.runs.items():
                for x, y, w in own:
                    if x <= i <= y:
                        adj.setdefault(a, {})[b] = w
            self._members[i] = adj
        return self._members[i]

    def extras(self) -> dict[int, list[tuple[int, int, int]]]:
        """Edges of each member outside the core, or lighter there than their core weight."""
        if self._extras is not None:
            return self._extras
        out: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
        for (a, b), own in self.runs.items():
            cw = self.core_w.get((a, b))
            for x, y, w in own:
                if cw is None or w < cw:
                    for i in range(x, y + 1):
                        out[i].append((a, b, w))
        self._extras = out
        return out

    def answer(self, u: int, v: int, eps: float = 0.0, rules: tuple[str, ...] = RULES) -> list[tuple[int, int | None, list[int] | None, str]]:
        """(snap, dist, path, rule) of every member. With eps, a path may be longer than the best by the factor 1 + eps."""
        if u == v:
            return [(i, 0, [u], "tight_bracket") for i in range(self.s, self.e + 1)]
        return self._weighted(u, v, eps, rules) if self.weighted else self._plain(u, v, rules)

    def _steps(self, via: np.ndarray, end: int, back: bool = False) -> list[int]:
        """Edges of a tree path in walking order; with `back`, of a tree of reversed edges, from `end` to its root."""
        out, near = [], self.b if back else self.a
        while via[end] >= 0:
            out.append(int(via[end]))
            end = int(near[out[-1]])
        return out if back else out[::-1]

    def _walk(self, edges: list[int]) -> list[int]:
        return self.names[[self.a[edges[0]], *self.b[edges]]].tolist()

    def _where(self, edges: list[int]) -> np.ndarray:
        """In which members all the edges are alive."""
        out = np.ones(self.e - self.s + 1, bool)
        for k in edges:
            if not self.always[k]:
                end = self.begin[k + 1] if k + 1 < len(self.begin) else len(self.x)
                own = np.zeros(len(out), bool)
                for r in range(self.begin[k], end):
                    own[self.x[r] - self.s : self.y[r] - self.s + 1] = True
                out &= own
        return out

    def _lives(self, via: np.ndarray, ends: np.ndarray, alive: np.ndarray, back: bool = False) -> np.ndarray:
        """Whether the whole tree path of each of the vertices is alive."""
        ok, at, near = np.ones(len(ends), bool), ends.copy(), self.b if back else self.a
        while True:
            k = via[at]
            more = k >= 0
            if not more.any():
                return ok
            ok[more] &= alive[k[more]]
            at[more] = near[k[more]]

    def _plain(self, u: int, v: int, rules: tuple[str, ...]) -> list[tuple[int, int | None, list[int] | None, str]]:
        span, inf = range(self.s, self.e + 1), float("inf")
        began = time.perf_counter()
        pu, pv = self.place(u), self.place(v)
        linked = pu >= 0 and pv >= 0
        hd, via = self.hull_graph.levels(pu, pv) if linked else (None, None)
        h = int(hd[pv]) if linked and hd[pv] >= 0 else inf
        if h == inf and "no_hull_path" in rules:
            self.spent["probe"] += time.perf_counter() - began
            return [(i, None, None, "no_hull_path") for i in span]
        hull_steps = self._steps(via, pv) if h < inf else []
        c, core_steps = inf, []
        if hull_steps and self.always[hull_steps].all():  # the hull's path lies in the core, so no search there is needed
            c, core_steps = h, hull_steps
        elif linked:
            cd, via = self.core_graph.levels(pu, pv)
            if cd[pv] >= 0:
                c, core_steps = int(cd[pv]), self._steps(via, pv)
        self.spent["probe"] += time.perf_counter() - began
        core_path = self._walk(core_steps) if core_steps else None
        if core_path and c == h and "tight_bracket" in rules:
            return [(i, h, core_path, "tight_bracket") for i in span]
        hull_path = self._walk(hull_steps) if hull_steps else None
        survives = self._where(hull_steps) if hull_path and "hull_path_survives" in rules else np.zeros(len(span), bool)
        bounded = {"core_path_unbeaten", "detour_splice"} & set(rules)
        out, bound = [], None
        for i in span:
            if survives[i - self.s]:
                out.append((i, h, hull_path, "hull_path_survives"))
                continue
            if not bounded:
                out.append(self.recompute(u, v, i))
                continue
            if not linked:
                out.append((i, None, None, "core_path_unbeaten"))
                continue
            if bound is None:  # only once a member is still open
                deep = None if c == inf else c - 2
                (du, vu), (dv, vv) = self.hull_graph.levels(pu, -1, deep), self.back_graph.levels(pv, -1, deep)
                near, far = du[self.a], dv[self.b]
                bound = np.where((near >= 0) & (far >= 0), near + far + 1, np.iinfo(np.int32).max)
            alive, extra, _ = self.living(i)
            own = bound[extra]
            least = int(own.min(initial=np.iinfo(np.int32).max))
            least = inf if least == np.iinfo(np.int32).max else least
            floor = max(h, min(c, least))
            if floor == inf:
                out.append((i, None, None, "core_path_unbeaten"))
                continue
            best = (c, core_path, "core_path_unbeaten") if core_path and "core_path_unbeaten" in rules else (inf, None, "")
            if best[0] > floor and least < best[0] and "detour_splice" in rules:
                ties = extra[own == least]
                ties = ties[self._lives(vu, self.a[ties], alive) & self._lives(vv, self.b[ties], alive, True)]
                if len(ties):
                    k = int(ties[0])
                    best = (least, self._walk([*self._steps(vu, int(self.a[k])), k, *self._steps(vv, int(self.b[k]), True)]), "detour_splice")
            out.append((i, int(best[0]), best[1], best[2]) if best[1] and best[0] <= floor else self.recompute(u, v, i))
        return out

    def _weighted(self, u: int, v: int, eps: float, rules: tuple[str, ...]) -> list[tuple[int, int | None, list[int] | None, str]]:
        span = range(self.s, self.e + 1)
        hd, hp = self.search(self.hull, u, v)
        if v not in hd and "no_hull_path" in rules:
            return [(i, None, None, "no_hull_path") for i in span]
        cd, cp = self.search(self.core, u, v)
        h, c, inf = hd.get(v, float("inf")), cd.get(v, float("inf")), float("inf")
        core_path = path(cp, v) if v in cd else None
        if core_path and c <= (1 + eps) * h and "tight_bracket" in rules:
            return [(i, self.length(core_path, i), core_path, "tight_bracket") for i in span]
        hull_path = path(hp, v) if v in hd else None
        out, maps, extras = [], None, None
        for i in span:
            best: tuple[float, list[int] | None, str] = (inf, None, "")
            if hull_path and "hull_path_survives" in rules:
                n = self.length(hull_path, i)
                if n is not None:
                    best = (n, hull_path, "hull_path_survives")
                    if n <= (1 + eps) * h:
                        out.append((i, n, hull_path, best[2]))
                        continue
            if not {"core_path_unbeaten", "detour_splice"} & set(rules):
                out.append(self.recompute(u, v, i))
                continue
            if maps is None:  # only once a member is still open
                maps = self.search(self.hull, u), self.search(self.back, v)
                extras = self.extras()
            (du, pu), (dv, pv) = maps
            bound = [(du[a] + w + dv[b], a, b) for a, b, w in extras.get(i, ()) if a in du and b in dv]
            least = min((x[0] for x in bound), default=inf)
            floor = max(h, min(c, least))
            if floor == inf:
                out.append((i, None, None, "core_path_unbeaten"))
                continue
            if core_path and "core_path_unbeaten" in rules:
                n = self.length(core_path, i)
                if n < best[0]:
                    best = (n, core_path, "core_path_unbeaten")
            if best[0] > (1 + eps) * floor and "detour_splice" in rules:
                for x, a, b in sorted(t for t in bound if t[0] == least):
                    whole = path(pu, a) + path(pv, b)[::-1]
                    n = self.length(whole, i)
                    if n is not None and n < best[0]:
                        best = (n, whole, "detour_splice")
                        break
            out.append((i, int(best[0]), best[1], best[2]) if best[1] and best[0] <= (1 + eps) * floor else self.recompute(u, v, i))
        return out

    def recompute(self, u: int, v: int, i: int) -> tuple[int, int | None, list[int] | None, str]:
        if u == v:
            return i, 0, [u], "recompute"
        if not self.weighted:
            began = time.perf_counter()
            pu, pv = self.place(u), self.place(v)
            if pu < 0 or pv < 0:
                return i, None, None, "recompute"
            dist, via = self.living(i)[2].levels(pu, pv)
            self.spent["recompute"] += time.perf_counter() - began
            return (i, int(dist[pv]), self._walk(self._steps(via, pv)), "recompute") if dist[pv] >= 0 else (i, None, None, "recompute")
        d, p = self.search(self.member(i), u, v)
        return (i, d[v], path(p, v), "recompute") if v in d else (i, None, None, "recompute")
