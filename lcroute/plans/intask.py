"""The parts of the method that are sequential by nature, for one Arrow task.

A frontier here is a list of entries (dist, mask, via, m1, m2, eid) sorted by (dist, bits,
mask): via = -1 marks an original edge (eid), otherwise the entry joins the entries of mask
m1 and m2 on the two sides of the vertex via.
"""

from __future__ import annotations

import heapq
from collections import defaultdict

Entry = tuple[int, int, int, int, int, int]
EDGE = -1


def prune(entries: list[Entry]) -> list[Entry]:
    entries.sort(key=lambda e: (e[0], e[1].bit_count(), e[1]))
    kept: list[Entry] = []
    for e in entries:
        mask = e[1]
        for k in kept:
            if k[1] & ~mask == 0:
                break
        else:
            kept.append(e)
    return kept


def join(a: list[Entry], b: list[Entry], via: int) -> list[Entry]:
    return [(x[0] + y[0], x[1] | y[1], via, x[1], y[1], 0) for x in a for y in b]


def lookup(f: list[Entry], mask: int):
    for e in f:
        if e[1] & ~mask == 0:
            return e
    return None


def salted(v: int) -> int:
    x = (v + 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF
    x = (x ^ (x >> 30)) * 0xBF58476D1CE4E5B9 & 0xFFFFFFFFFFFFFFFF
    x = (x ^ (x >> 27)) * 0x94D049BB133111EB & 0xFFFFFFFFFFFFFFFF
    return x ^ (x >> 31)


def strict_order(adjacency: dict[int, set], order: str = "degree", last: set | None = None) -> list[tuple[int, list[int]]]:
    """Minimum-degree elimination: (vertex, its neighbours when it goes) in order, ties by
    id. order="fill" counts the edges that a removal adds instead. Vertices in last stay."""
    graph = {v: set(n) for v, n in adjacency.items()}
    last = last or set()

    def cost(v):
        if order == "degree":
            return len(graph[v])
        near = list(graph[v])
        return sum(1 for i, a in enumerate(near) for b in near[i + 1 :] if b not in graph[a])

    heap = [(cost(v), v) for v in graph if v not in last]
    heapq.heapify(heap)
    out = []
    while heap:
        c, v = heapq.heappop(heap)
        if v not in graph:
            continue
        now = cost(v)
        if now != c:
            heapq.heappush(heap, (now, v))
            continue
        near = graph.pop(v)
        for a in near:
            graph[a].discard(v)
            graph[a] |= near
            graph[a].discard(a)
        for a in near:
            if a not in last:
                heapq.heappush(heap, (cost(a), a))
        out.append((v, sorted(near)))
    return out


def round_order(adjacency: dict[int, set], last: set | None = None) -> tuple[list[tuple[int, list[int]]], dict[int, int]]:
    """Batched elimination: each round removes every vertex whose (degree, salt, id) is
    smallest among its neighbours, an independent set. Also the round of each vertex. Vertices
    in last stay and are no rivals."""
    graph = {v: set(n) for v, n in adjacency.items()}
    last = last or set()
    out, number, at = [], {}, 0
    while len(graph) > len(last):
        key = {v: (len(n), salted(v), v) for v, n in graph.items() if v not in last}
        chosen = sorted((v for v in key if all(a in last or key[v] < key[a] for a in graph[v])), key=key.get)
        for v in chosen:
            near = graph.pop(v)
            for a in near:
                graph[a].discard(v)
                graph[a] |= near
                graph[a].discard(a)
            out.append((v, sorted(near)))
            number[v] = at
        at += 1
    return out, number


def adjacency(pairs) -> dict[int, set]:
    near = defaultdict(set)
    for a, b in pairs:
        if a != b:
            near[a].add(b)
            near[b].add(a)
    return near


def united(pairs) -> dict[int, int]:
    """The smallest vertex that each vertex of some edges can reach."""
    above: dict = {}

    def top(v):
        while (p := above.setdefault(v, v)) != v:
            above[v] = above[p]  # halves the way for the next one
            v = p
        return v

    for a, b in pairs:
        a, b = top(a), top(b)
        if a < b:
            above[b] = a
        else:
            above[a] = b
    return {v: top(v) for v in above}


class Tree:
    """Bags with parents, depths, levels and heavy paths of an elimination sequence.

    A tree may be made in parts: outer has the places of vertices that go later, in another
    part, which ends the parent's chains here; hung has the (size, level) of vertices that
    stand for a subtree of another part."""

    def __init__(self, sequence: list[tuple[int, list[int]]], outer: dict[int, int] | None = None, hung: dict[int, tuple[int, int]] | None = None):
        self.rank = {v: i for i, (v, _) in enumerate(sequence)}
        self.order = [v for v, _ in sequence]
        place = {v: len(sequence) + i for v, i in (outer or {}).items()} | self.rank
        self.up = {v: sorted(near, key=place.__getitem__) for v, near in sequence}
        self.parent = {v: (near[0] if near and near[0] in self.rank else None) for v, near in self.up.items()}
        self.depth, self.level, self.size = {}, {v: 1 for v in self.order}, {v: 1 for v in self.order}
        for v, (size, level) in (hung or {}).items():
            self.size[v], self.level[v] = size, level
        self.root, self.head, self.pos, self.light = {}, {}, {}, {}
        for v in self.order:
            p = self.parent[v]
            if p is not None:
                self.level[p] = max(self.level[p], self.level[v] + 1)
                self.size[p] += self.size[v]
        heavy: dict = {}
        for v in self.order:
            p = self.parent[v]
            if p is not None and (p not in heavy or self.size[v] > self.size[heavy[p]]):
                heavy[p] = v
        for v in reversed(self.order):
            p = self.parent[v]
            self.depth[v] = 0 if p is None else self.depth[p] + 1
            self.root[v] = v if p is None else self.root[p]
            if p is not None and heavy[p] == v:
                self.head[v], self.pos[v], self.light[v] = self.head[p], self.pos[p] + 1, self.light[p]
            else:
                self.head[v], self.pos[v], self.light[v] = v, 0, 0 if p is None else self.light[p] + 1

    def cut(self, largest: int) -> dict[int, int]:
        """Subtree of each vertex: the highest ancestor over at most `largest` vertices, or
        -1 for the core above all of them."""
        out: dict = {}
        for v in reversed(self.order):
            p = self.parent[v]
            out[v] = -1 if self.size[v] > largest else v if p is None or out[p] == -1 else out[p]
        return out

    def even(self, least: int, slots: int) -> int:
        """A size of subtrees, `least` or a doubling of it, by the time that a build takes on
        `slots` cores: the core alone, then the subtrees side by side. Work goes with the
        square of a bag. In a high tree a small cut leaves most vertices to the core."""
        work = {v: len(near) ** 2 + 1 for v, near in self.up.items()}
        best = None
        while True:
            parts: dict = defaultdict(int)
            for v, x in self.cut(least).items():
                parts[x] += work[v]
            core = parts.pop(-1, 0)
            took = core + max(max(parts.values(), default=0), sum(parts.values()) // slots)
            if best is None or took < best[0]:
                best = (took, least)
            if not core:
                return best[1]
            least *= 2

    def printed_levels(self) -> dict[int, int]:
        """Levels by the smallest child instead of the largest: not a valid schedule, kept
        to show that it isn't."""
        least: dict = {}
        for v in self.order:
            least.setdefault(v, 1)
            p = self.parent[v]
            if p is not None:
                least[p] = min(least.get(p, 1 << 60), least[v] + 1)
        return least

    def lca(self, a: int, b: int):
        if self.root[a] != self.root[b]:
            return None
        while self.head[a] != self.head[b]:
            if self.depth[self.head[a]] < self.depth[self.head[b]]:
                a, b = b, a
            a = self.parent[self.head[a]]
        return a if self.depth[a] <= self.depth[b] else b


def seed(edges, directed: bool = False) -> dict[tuple[int, int], list[Entry]]:
    """Initial frontiers per ordered pair from (eid, u, v, w, mask)."""
    found = defaultdict(list)
    for eid, u, v, w, mask in edges:
        found[u, v].append((w, mask, EDGE, 0, 0, eid))
        if not directed:
            found[v, u].append((w, mask, EDGE, 0, 0, eid))
    return {k: prune(v) for k, v in found.items()}


def partials(vertices, up, f: dict, work: dict | None = None) -> None:
    """Bottom-up phase: the vertices go in order, each joining its pairs of neighbours."""
    for v in vertices:
        near = up[v]
        for u in near:
            into = f.get((u, v))
            if not into:
                continue
            for w in near:
                if u != w and (out := f.get((v, w))):
                    if work is not None:
                        work["joins"] = work.get("joins", 0) + len(into) * len(out)
                    f[u, w] = prune(f.get((u, w), []) + join(into, out, v))


def mirrored(f: list[Entry]) -> list[Entry]:
    return [(d, m, via, m2, m1, e) for d, m, via, m1, m2, e in f]


def completes(vertices, up, f: dict, directed: bool = False, work: dict | None = None) -> None:
    """Top-down phase: reversed order; pairs among the neighbours are already complete."""
    for v in vertices:
        near = up[v]
        for u in near:
            for forward in (True, False) if directed else (True,):
                a, b = (v, u) if forward else (u, v)
                grown = list(f.get((a, b), []))
                for w in near:
                    if w == u:
                        continue
                    x, y = f.get((a, w)), f.get((w, b))
                    if x and y:
                        grown += join(x, y, w)
                        if work is not None:
                            work["joins"] = work.get("joins", 0) + len(x) * len(y)
                if grown:
                    f[a, b] = prune(grown)
                    if not directed:
                        f[b, a] = mirrored(f[a, b])


def _collect(best: dict, x: list[Entry], y: list[Entry], via: int) -> bool:
    """Put the joins of x and y among the best entries of each mask; whether any is new."""
    fresh = False
    for dx, mx, *_ in x:
        for dy, my, *_ in y:
            d, m = dx + dy, mx | my
            e = best.get(m)
            if e is None or d < e[0]:
                best[m] = (d, m, via, mx, my, 0)
                fresh = True
    return fresh


def _undominated(best: dict) -> list[Entry]:
    """The frontier among entries of different masks. A subset of a mask is the smaller
    number, so the order (dist, mask) puts what dominates first."""
    if len(best) == 1:
        return list(best.values())
    kept: list[Entry] = []
    masks: list[int] = []
    for e in sorted(best.values()):
        m = e[1]
        for k in masks:
            if k & ~m == 0:
                break
        else:
            kept.append(e)
            masks.append(m)
    return kept


def rise(vertices, up, f: dict) -> None:
    """Bottom-up phase of an undirected graph. f has each pair once, its lower vertex first;
    up lists are in elimination order, so pairs of neighbours come the same way round."""
    for v in vertices:
        near = [(u, f[v, u]) for u in up[v] if (v, u) in f]
        for i, (a, x) in enumerate(near):
            for b, y in near[i + 1 :]:
                best = {e[1]: e for e in f.get((a, b), ())}
                if _collect(best, x, y, v):
                    f[a, b] = _undominated(best)


def sink(vertices, up, f: dict) -> None:
    """Top-down phase of an undirected graph, in reversed order, on pairs as in rise."""
    none: list[Entry] = []
    for v in vertices:
        near = up[v]
        own = [f.get((v, u), none) for u in near]
        done = []
        for i, u in enumerate(near):
            best = {e[1]: e for e in own[i]}
            fresh = False
            for j, w in enumerate(near):
                if i != j and own[j] and (between := f.get((w, u) if j < i else (u, w))):
                    fresh |= _collect(best, own[j], between, w)
            if fresh:
                done.append((u, _undominated(best)))
        for u, total in done:
            f[v, u] = total


def dijkstra(arcs: dict, s: int, mask: int, t: int | None = None, ends=(), most: int = 1 << 62) -> tuple[dict, int]:
    """Label-filtered search: settled distances and how many vertices were settled. It ends
    at t, or once all of the ends or as many vertices as asked for are settled; vertices
    settle in the order of distance and number."""
    best, heap, settled, left = {s: 0}, [(0, s)], {}, set(ends)
    while heap:
        d, v = heapq.heappop(heap)
        if v in settled:
            continue
        settled[v] = d
        if v == t or len(settled) == most:
            break
        if v in left:
            left.remove(v)
            if not left:
                break
        for u, w, m in arcs.get(v, ()):
            if m & ~mask == 0 and u not in settled and d + w < best.get(u, 1 << 62):
                best[u] = d + w
                heapq.heappush(heap, (d + w, u))
    return settled, len(settled)


def walk(arcs: dict, s: int, ends: set) -> tuple[list[tuple[int, int, int]], int]:
    """(vertex, distance, place behind its branch) of the ends that s reaches, in the order of
    a walk through the tree of shortest routes, and how many vertices were settled."""
    best, heap, far, above, below, left = {s: 0}, [(0, s, s)], {}, {}, defaultdict(list), len(ends)
    while heap and left:
        d, v, before = heapq.heappop(heap)
        if v in far:
            continue
        far[v] = d
        above[v] = v if v in ends else above.get(before, s)  # the last end on the way
        if v in ends:
            left -= 1
            if v != s:
                below[above.get(before, s)].append(v)
        for u, w, _ in arcs.get(v, ()):
            if u not in far and d + w < best.get(u, 1 << 62):
                best[u] = d + w
                heapq.heappush(heap, (d + w, u, v))
    out, stack = [], [(s, False)]
    opened: dict = {}
    while stack:
        v, leave = stack.pop()
        if leave:
            u, d, _ = out[opened[v]]
            out[opened[v]] = (u, d, len(out))
            continue
        if v in ends:
            opened[v] = len(out)
            out.append((v, far[v], 0))
            stack.append((v, True))
        stack += [(u, False) for u in reversed(below.get(v, ()))]
    return out, len(far)


#: Seen but not entered vertices around a region, beyond which its growth goes on.
WIDE = 64


def grow(u, v, size: int, weights: dict | None = None):
    """(vertices, their regions) of edges between arrays of vertices, grown from the smallest
    vertex that is left; a region goes by that vertex. Next to enter is the vertex seen that
    adds least unseen ones, so that a hub's leaves go with it. A region ends where least were
    seen around it for those in it, at an eighth of `size` vertices at the earliest and at
    `size` at the latest, or, where too many are around it, at four times that. With weights,
    a vertex counts for as many as it stands for."""
    import numpy as np

    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    many = [1] * len(ids) if weights is None else [weights.get(x, 1) for x in ids.tolist()]
    tail, head = at, np.concatenate([at[len(u) :], at[: len(u)]])
    order = np.argsort(tail, kind="stable")
    near, start = head[order].tolist(), np.searchsorted(tail[order], np.arange(len(ids) + 1)).tolist()
    region, seen = [-1] * len(ids), [-1] * len(ids)
    for first in range(len(ids)):
        if region[first] >= 0:
            continue
        seen[first], queue, heap, total, best, told = first, [], [(0, 0, first)], 0, (float("inf"), 0, 0), 0
        while heap:
            x = heapq.heappop(heap)[2]
            queue.append(x)
            fresh = [y for y in set(near[start[x] : start[x + 1]]) if region[y] < 0 and seen[y] != first]
            for y in fresh:
                seen[y] = first
            for y in sorted(fresh):
                told += 1
                heapq.heappush(heap, (sum(1 for z in near[start[y] : start[y + 1]] if region[z] < 0 and seen[z] != first), told, y))
            total += many[x]
            if (8 * total >= size or not heap) and len(heap) / total <= best[0]:
                best = (len(heap) / total, len(heap), len(queue))
            if total >= 4 * size or total >= size and best[1] <= WIDE:
                break
        for x in queue[: best[2]]:
            region[x] = first
    return ids, ids[region]


def absorb(u, v, ids, region, size: int, weights: dict | None = None):
    """The regions of ids that grow left, after those of less than an eighth of `size` vertices
    have joined the neighbour with most edges to them that stays below four times the size: what is
    left between grown regions would be little but border."""
    import numpy as np

    total: dict = defaultdict(int)
    for x, r in zip(ids.tolist(), region.tolist()):
        total[r] += 1 if weights is None else weights.get(x, 1)
    a, b = region[np.searchsorted(ids, u)], region[np.searchsorted(ids, v)]
    apart = a != b
    links: dict = defaultdict(lambda: defaultdict(int))
    for x, y in zip(a[apart].tolist(), b[apart].tolist()):
        links[x][y] += 1
        links[y][x] += 1
    into: dict = {}
    small = [(n, r) for r, n in total.items() if n < size / 8]
    heapq.heapify(small)
    while small:
        n, r = heapq.heappop(small)
        if r in into or n != total[r]:
            continue
        fits = [(c, -o) for o, c in links[r].items() if total[o] + n <= 4 * size]
        if not fits:
            continue
        to = -max(fits)[1]
        into[r] = to
        total[to] += n
        for o, c in links.pop(r).items():
            del links[o][r]
            if o != to:
                links[o][to] += c
                links[to][o] += c
        if total[to] < size / 8:
            heapq.heappush(small, (total[to], to))

    def last(r):
        while r in into:
            r = into[r]
        return r

    names, at = np.unique(region, return_inverse=True)
    return np.array([last(r) for r in names.tolist()])[at]


def cross(arc_rows, entered, admits) -> list[tuple]:
    """(qid, v, region, d): least distances at which queries leave a region, and of their
    ends in it. entered has the known distances of a query's entries to the region; those
    that aren't fresh have been searched from before and are bounds only."""
    arcs, own = defaultdict(list), None
    for u, v, w, x, own, beyond in arc_rows:  # noqa: B007
        arcs[u].append((v, w, x, beyond))
    out = []
    for qid, rows in entered.groupby("qid"):
        first = rows.iloc[0]
        test, t, most, allowed = admits(first["allowed"]), int(first["t"]), int(first["most"]), {}
        best = dict(zip(rows["v"].tolist(), rows["d"].tolist()))
        heap = [(d, v) for v, d, fresh in zip(rows["v"].tolist(), rows["d"].tolist(), rows["fresh"].tolist()) if fresh]
        heapq.heapify(heap)
        left: dict = {}
        while heap:
            d, v = heapq.heappop(heap)
            if d > best[v]:
                continue
            if v == t:
                left[v, own] = d
                most = min(most, d)
            for u, w, x, beyond in arcs.get(v, ()):
                if x not in allowed:
                    allowed[x] = test(x)
                far = d + w
                if not allowed[x] or far > most:
                    continue
                if beyond != own:
                    if far < left.get((u, beyond), 1 << 62):
                        left[u, beyond] = far
                elif far < best.get(u, 1 << 62):
                    best[u] = far
                    heapq.heappush(heap, (far, u))
        out += [(int(qid), v, region, d) for (v, region), d in left.items()]
    return out


def for_every_mask(arcs: dict, s: int, masks: list[int], ends) -> dict[int, list[Entry]]:
    """For each of the ends its (dist, mask) under each mask, by a search a mask. Between a
    mask and the labels that its routes use nothing changes, so masks there share a search."""
    out: dict = {}
    known: list = []
    for mask in sorted(masks, key=lambda m: (-m.bit_count(), m)):
        for used, allowed, far in known:
            if used & ~mask == 0 and mask & ~allowed == 0:
                break
        else:
            best, heap, labels, far, left = {s: 0}, [(0, s, 0)], {}, {}, set(ends)
            used = 0
            while heap and left:
                d, v, on = heapq.heappop(heap)
                if v in labels:
                    continue
                labels[v] = on
                if v in left:
                    left.remove(v)
                    far[v] = d
                    used |= on
                for u, w, m in arcs.get(v, ()):
                    if m & ~mask == 0 and u not in labels and d + w < best.get(u, 1 << 62):
                        best[u] = d + w
                        heapq.heappush(heap, (d + w, u, on | m))
            known.append((used, mask, far))
        for u, d in far.items():
            out.setdefault(u, []).append((d, mask, 0, 0, 0, 0))
    return out


def arcs_of(edges, directed: bool = False) -> dict:
    out = defaultdict(list)
    for _, u, v, w, m in edges:
        out[u].append((v, w, m))
        if not directed:
            out[v].append((u, w, m))
    return out
