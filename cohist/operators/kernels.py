"""Local kernels on arrays: union-find, the maximum forest under insertions, priority search tree, minimum cut."""

from __future__ import annotations

import bisect

import numpy as np

NONE, REJECTED = -1, -2


def dense(*columns: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """(vertex ids, columns as indices into them)."""
    ids, back = np.unique(np.concatenate(columns) if columns else np.empty(0, np.int64), return_inverse=True)
    return ids, np.split(back, np.cumsum([len(c) for c in columns])[:-1])


def component_labels(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest member index of each vertex's component: labels spread over edges and jump along themselves."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        while True:
            jump = new[new]
            if np.array_equal(jump, new):
                break
            new = jump
        if np.array_equal(new, label):
            return label
        label = new


class MaxForest:
    """Forest of greatest total strength under insertions.

    Vertices have random ranks. A vertex hangs below one of higher rank by one link, and links on the way up get weaker, so the way from a
    vertex is short and the weakest link of any path is where two ways meet. Inserting climbs both ends past stronger links, hangs the lower
    rank below the other and goes on with the link that was displaced; what is displaced last, or meets itself, is the link that leaves.
    """

    def __init__(self, n: int, strength, seed: int = 1):
        self.up, self.by = [NONE] * n, [NONE] * n
        self.rank = np.random.default_rng(seed).permutation(n).tolist()
        self.strength = strength

    def insert(self, u: int, v: int, link: int) -> int:
        """The link that leaves the forest: ``NONE``, an earlier link, or ``link`` itself."""
        up, by, rank, strength = self.up, self.by, self.rank, self.strength
        while True:
            s = strength[link]
            while up[u] != NONE and strength[by[u]] > s:
                u = up[u]
            while up[v] != NONE and strength[by[v]] > s:
                v = up[v]
            if u == v:
                return link
            if rank[u] > rank[v]:
                u, v = v, u
            above, displaced = up[u], by[u]
            up[u], by[u] = v, link
            if above == NONE:
                return NONE
            u, v, link = v, above, displaced

    def weakest(self, u: int, v: int) -> int:
        """The weakest link between two vertices, ``NONE`` if they are apart: of the two ways up, the stronger next link is taken until they meet.

        One way may pass the meeting point by links stronger than one still ahead of the other, which does not change the least."""
        up, by, strength, least = self.up, self.by, self.strength, NONE
        while u != v:
            if up[u] == NONE and up[v] == NONE:
                return NONE
            if up[u] == NONE or (up[v] != NONE and strength[by[v]] > strength[by[u]]):
                u, v = v, u
            if least == NONE or strength[by[u]] < strength[least]:
                least = by[u]
            u = up[u]
        return least

    def links(self) -> list[int]:
        return [e for e in self.by if e != NONE]


def sweep(n: int, u: np.ndarray, v: np.ndarray, strength: np.ndarray) -> np.ndarray:
    """For links in order: the link that drives each one out, ``NONE`` if it stays, ``REJECTED`` if it never enters."""
    out = np.full(len(u), NONE, np.int64)
    forest = MaxForest(n, strength.tolist())
    insert = forest.insert
    for i, (a, b) in enumerate(zip(u.tolist(), v.tolist())):
        gone = insert(a, b, i)
        if gone == i:
            out[i] = REJECTED
        elif gone != NONE:
            out[gone] = i
    return out


def sweep_by_paths(n: int, u: np.ndarray, v: np.ndarray, strength: np.ndarray) -> np.ndarray:
    """The same by walking paths in an explicit forest: the plain method, for comparison."""
    out = np.full(len(u), NONE, np.int64)
    near: list[dict[int, int]] = [{} for _ in range(n)]
    for i, (a, b) in enumerate(zip(u.tolist(), v.tolist())):
        came = {a: (NONE, NONE)}
        stack = [a]
        while stack and b not in came:
            x = stack.pop()
            for y, e in near[x].items():
                if y not in came:
                    came[y] = (x, e)
                    stack.append(y)
        if b in came:
            weak, ends, x = NONE, None, b
            while x != a:
                p, e = came[x]
                if weak == NONE or strength[e] < strength[weak]:
                    weak, ends = e, (p, x)
                x = p
            if strength[i] < strength[weak]:
                out[i] = REJECTED
                continue
            out[weak] = i
            del near[ends[0]][ends[1]], near[ends[1]][ends[0]]
        near[a][b] = near[b][a] = i
    return out


def max_forest(n: int, u: np.ndarray, v: np.ndarray, strength: np.ndarray) -> np.ndarray:
    """Indices of the maximum forest (one pass in the order of falling strength)."""
    order = np.argsort(-strength, kind="stable")
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    kept = []
    for i, a, b in zip(order.tolist(), u[order].tolist(), v[order].tolist()):
        a, b = find(a), find(b)
        if a != b:
            root[a] = b
            kept.append(i)
    return np.array(kept, np.int64)


def min_forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Places of the forest that prefers earlier links, in order: each part takes its earliest link out, until there is none."""
    at, kept, here = np.arange(len(a)), [], np.arange(n)
    while len(at):
        best = np.full(n, -1)
        back = slice(None, None, -1)
        best[a[back]] = np.arange(len(a))[back]  # the last write is the earliest link
        other = np.full(n, -1)
        other[b[back]] = np.arange(len(b))[back]
        best = np.where((best < 0) | ((other >= 0) & (other < best)), other, best)
        parts = np.flatnonzero(best >= 0)
        link = best[parts]
        kept.append(at[link])
        label = here.copy()
        label[parts] = np.where(a[link] == parts, b[link], a[link])
        both = (label[label] == here) & (here < label)
        label[both] = here[both]  # of two parts that take the same link one is the root
        while True:
            jump = label[label]
            if np.array_equal(jump, label):
                break
            label = jump
        a, b = label[a], label[b]
        on = a != b
        at, a, b = at[on], a[on], b[on]
    return _distinct(np.concatenate(kept)) if kept else at


class PrioritySearchTree:
    """Points (x, y): report those with x in [lo, hi] and y >= least, visiting few others. A heap in y over halves in x."""

    def __init__(self, x, y):
        order = np.argsort(np.asarray(x), kind="stable")
        self.x, self.y = np.asarray(x)[order].tolist(), np.asarray(y)[order].tolist()
        self.order, self.visited = order.tolist(), 0
        self.root = self._build(list(range(len(self.x))))

    def _build(self, at: list[int]):
        if not at:
            return None
        top = max(range(len(at)), key=lambda i: self.y[at[i]])
        rest = at[:top] + at[top + 1 :]
        mid = len(rest) // 2
        return at[top], self.x[rest[mid]] if rest else self.x[at[top]], self._build(rest[:mid]), self._build(rest[mid:])

    def query(self, lo, hi, least) -> list[int]:
        out, stack, self.visited = [], [self.root], 0
        while stack:
            node = stack.pop()
            if node is None:
                continue
            self.visited += 1
            top, split, left, right = node
            if self.y[top] < least:
                continue
            if lo <= self.x[top] <= hi:
                out.append(self.order[top])
            if lo <= split:
                stack.append(left)
            if hi >= split:
                stack.append(right)
        return sorted(out)


def steps_at(change: list[int], values: list[int], at: int, missing):
    """Value of a step function whose pieces start at ``change``."""
    i = bisect.bisect_right(change, at) - 1
    return values[i] if i >= 0 else missing


def _spread(begin: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, owner): the places ``begin``..``begin + size - 1`` of each range, side by side, and which range each belongs to."""
    owner = np.repeat(np.arange(len(size)), size)
    return np.arange(len(owner)) + (begin - (np.cumsum(size) - size))[owner], owner


def _distinct(x: np.ndarray) -> np.ndarray:
    """Distinct numbers in order, by a sort, which takes less than hashing here."""
    x = np.sort(x)
    return x[np.append(True, x[1:] != x[:-1])] if len(x) else x


class CoreTimes:
    """Core times of the vertices of one graph while the start rises: from which end on a vertex is in the k-core.

    ``contact`` is the next contact of each static edge (a, b), ``never`` where there is none left. For one start the times come from ends that
    fall: edges go with their contact, vertices with fewer than k neighbours go with them, and a vertex's time is the contact with which it went. When
    contacts move on, only vertices that counted on one of them are looked at again, then those that counted on these; a start for
    which that is more work than the whole graph is done from falling ends again.
    """

    def __init__(self, n: int, a: np.ndarray, b: np.ndarray, never: int):
        self.n, self.a, self.b, self.never = n, a, b, never
        order = np.argsort(np.concatenate([a, b]), kind="stable")
        self.dst = np.concatenate([b, a])[order]
        self.edge = np.concatenate([np.arange(len(a))] * 2)[order]
        self.degree = np.bincount(a, minlength=n) + np.bincount(b, minlength=n)
        self.first = np.cumsum(self.degree) - self.degree

    def by_falling_ends(self, contact: np.ndarray, k: int, among: np.ndarray) -> np.ndarray:
        """``among``: vertices that can be in a core at all."""
        a, b, n = self.a, self.b, self.n
        ct = np.full(n, self.never, np.int64)
        alive = among & (self.degree >= k)
        on = alive[a] & alive[b] & (contact < self.never)
        degree = np.bincount(a[on], minlength=n) + np.bincount(b[on], minlength=n)
        held = np.flatnonzero(on)
        held = held[np.argsort(-contact[held], kind="stable")]
        ends = contact[held]
        cut = np.append(np.flatnonzero(np.append(True, ends[1:] != ends[:-1])), len(held)) if len(held) else np.zeros(1, np.int64)

        def leave(low: np.ndarray, at: int) -> None:
            while len(low):
                alive[low], ct[low] = False, at
                place, _ = _spread(self.first[low], self.degree[low])
                e = self.edge[place]
                e = _distinct(e[on[e]])
                on[e] = False
                ends_of = np.concatenate([a[e], b[e]])
                np.subtract.at(degree, ends_of, 1)
                low = _distinct(ends_of[alive[ends_of] & (degree[ends_of] < k)])

        leave(np.flatnonzero(alive & (degree < k)), self.never)
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist()):
            e = held[lo:hi]
            e = e[on[e]]
            if not len(e):
                continue
            on[e] = False
            ends_of = np.concatenate([a[e], b[e]])
            np.subtract.at(degree, ends_of, 1)
            leave(_distinct(ends_of[alive[ends_of] & (degree[ends_of] < k)]), int(ends[lo]))
        return ct

    def moved_on(self, ct: np.ndarray, contact: np.ndarray, moved: np.ndarray, old: np.ndarray, k: int) -> np.ndarray:
        """The times after the contacts of the edges ``moved`` went from ``old`` to what ``contact`` says; ``ct`` is written over."""
        x, y = np.concatenate([self.a[moved], self.b[moved]]), np.concatenate([self.b[moved], self.a[moved]])
        was, now = np.concatenate([old, old]), np.concatenate([contact[moved]] * 2)
        look = _distinct(x[(np.maximum(ct[y], was) <= ct[x]) & (ct[x] < np.maximum(ct[y], now))])
        allowed = 2 * len(self.dst) + (1 << 18)
        while len(look):
            place, owner = _spread(self.first[look], self.degree[look])
            allowed -= len(place)
            if allowed < 0:
                return self.by_falling_ends(contact, k, ct < self.never)
            key = np.sort(owner << 31 | np.maximum(ct[self.dst[place]], contact[self.edge[place]]))
            kth = key[np.cumsum(self.degree[look]) - self.degree[look] + k - 1] & 0x7FFFFFFF
            up = kth > ct[look]
            v, before, after = look[up], ct[look[up]], kth[up]
            ct[v] = after
            place, owner = _spread(self.first[v], self.degree[v])
            w, c = self.dst[place], contact[self.edge[place]]
            look = _distinct(w[(np.maximum(before[owner], c) <= ct[w]) & (ct[w] < np.maximum(after[owner], c))])
        return ct


class DenseCoreTimes:
    """The same for a graph in which a great part of all pairs meet: the next contacts are a matrix, and a vertex is looked at as a row of it.

    ``ticks``: per tick its contacts, as one pair of arrays (a, b) or as cliques (arrays of members), whose links are never listed one by one. The matrix is that of
    start ``lo``; ``forward`` takes the contacts of a tick up to ``hi`` away, ``back`` puts them in again (latest first).
    """

    ROWS = 128
    NEVER = 2**15 - 1

    def __init__(self, n: int, ticks: dict, lo: int, hi: int):
        self.n, self.ticks, self.saved = n, ticks, {}
        self.contact = np.full((n, n), self.NEVER, np.int16)
        for t in sorted((t for t in ticks if t >= lo), reverse=True):
            if t <= hi:
                self.saved[t] = []
            self.back(t)

    def _cells(self, t: int) -> list:
        at = self.ticks.get(t, [])
        return [(np.concatenate(at), np.concatenate(at[::-1]))] if isinstance(at, tuple) else [np.ix_(m, m) for m in at]

    def back(self, t: int) -> None:
        new = t in self.saved and not self.saved[t]
        for x, y in self._cells(t):
            if new:
                self.saved[t].append(self.contact[x, y])
            self.contact[x, y] = t
            if x.ndim == 2:
                self.contact[x[:, 0], x[:, 0]] = self.NEVER

    def forward(self, t: int) -> None:
        for (x, y), was in reversed(list(zip(self._cells(t), self.saved.get(t, [])))):
            self.contact[x, y] = was

    def _chunks(self, at: np.ndarray):
        return (at[i : i + self.ROWS] for i in range(0, len(at), self.ROWS))

    def _whole(self, t: int, k: int, alive: np.ndarray) -> np.ndarray | None:
        """The degrees by the contacts up to ``t``, if all of ``alive`` have k among them."""
        degree = np.zeros(self.n, np.int64)
        for own in self._chunks(np.flatnonzero(alive)):
            degree[own] = d = np.count_nonzero((self.contact[own] <= t) & alive, axis=1)
            if (d < k).any():
                return None
        return degree

    def by_falling_ends(self, k: int, among: np.ndarray, hint: int = 0) -> np.ndarray:
        """``among``: vertices that can be in a core at all. ``hint``: an end at which all may still be in it; ends at which nobody leaves are jumped over."""
        ct, alive = np.full(self.n, self.NEVER, np.int16), among.copy()
        degree = np.zeros(self.n, np.int64)
        for own in self._chunks(np.flatnonzero(alive)):
            degree[own] = np.count_nonzero((self.contact[own] < self.NEVER) & alive, axis=1)

        def leave(at: int) -> None:
            low = np.flatnonzero(alive & (degree < k))
            while len(low):
                alive[low], ct[low] = False, at
                for own in self._chunks(low):
                    degree[:] -= np.count_nonzero(self.contact[own] < at, axis=0)
                low = np.flatnonzero(alive & (degree < k))

        leave(self.NEVER)
        ends = sorted(self.ticks)
        low, high = -1, len(ends) - 1
        tried = bisect.bisect_left(ends, hint) if hint else (low + high) // 2
        while alive.any() and high - low > 8 and low < tried < high:
            if (found := self._whole(ends[tried], k, alive)) is None:
                low = tried
            else:
                degree[:], high = found, tried
                if hint:
                    break
            hint, tried = 0, (low + high) // 2
        for t in reversed(ends[: high + 1]):
            if not alive.any():
                break
            if isinstance(self.ticks[t], tuple):
                ((x, y),) = self._cells(t)
                degree -= np.bincount(x[(self.contact[x, y] == t) & alive[y]], minlength=self.n)
            elif self.ticks[t]:
                own = _distinct(np.concatenate(self.ticks[t]))
                own = own[alive[own]]
                degree[own] -= np.count_nonzero(self.contact[np.ix_(own, own)] == t, axis=1)
            leave(t)
        return ct

    def moved_on(self, ct: np.ndarray, t: int, k: int) -> np.ndarray:
        """The times after ``forward(t)``; ``ct`` is written over."""
        hit = np.zeros(self.n, bool)
        for x, y in self._cells(t):
            rely = (np.maximum(ct[y], np.int16(t)) <= ct[x]) & (ct[x] < np.maximum(ct[y], self.contact[x, y]))
            if x.ndim == 2:
                np.fill_diagonal(rely, False)
                hit[x[:, 0]] |= rely.any(1)
            else:
                hit[x[rely]] = True
        look, allowed = np.flatnonzero(hit), 4 * self.n
        while len(look):
            allowed -= len(look)
            if allowed < 0:
                return self.by_falling_ends(k, ct < self.NEVER, int(ct[ct < self.NEVER].max(initial=0)) + 12)
            rose, to = [], []
            for own in self._chunks(look):
                row = np.maximum(self.contact[own], ct)
                few = np.count_nonzero(row <= ct[own][:, None], axis=1) < k
                rose.append(own[few])
                to.append(np.partition(row[few], k - 1, axis=1)[:, k - 1])
            v, after = np.concatenate(rose), np.concatenate(to)
            before, hit = ct[v], np.zeros(self.n, bool)
            ct[v] = after
            for i in range(0, len(v), self.ROWS):
                part = slice(i, i + self.ROWS)
                row = self.contact[v[part]]
                hit |= ((np.maximum(row, before[part][:, None]) <= ct) & (ct < np.maximum(row, after[part][:, None]))).any(0)
            look = np.flatnonzero(hit)
        return ct


def clique_k_max(n: int, cliques: list[np.ndarray]) -> int:
    """The greatest k with a core in the union of some cliques."""
    near = np.zeros((n, n), bool)
    for m in cliques:
        near[np.ix_(m, m)] = True
    np.fill_diagonal(near, False)
    degree, alive, top = np.count_nonzero(near, axis=1), np.ones(n, bool), 0
    while alive.any():
        top = max(top, int(degree[alive].min()))
        low = np.flatnonzero(alive & (degree <= top))
        while len(low):
            alive[low] = False
            for i in range(0, len(low), 128):
                degree -= np.count_nonzero(near[low[i : i + 128]], axis=0)
            low = np.flatnonzero(alive & (degree <= top))
    return top


def k_edge_sets(a: np.ndarray, b: np.ndarray, n: int, k: int) -> list[list[int]]:
    """Maximal vertex sets that stay connected after any k - 1 edges go: split along cuts smaller than k until there is none."""
    near: list[dict[int, int]] = [{} for _ in range(n)]
    for x, y in zip(a.tolist(), b.tolist()):
        near[x][y] = near[y][x] = 1
    out, waiting = [], [list(range(n))]
    while waiting:
        part = waiting.pop()
        inside = set(part)
        label, seen = [], set()
        for start in part:
            if start in seen:
                continue
            seen.add(start)
            comp, stack = [], [start]
            while stack:
                x = stack.pop()
                comp.append(x)
                for y in near[x]:
                    if y in inside and y not in seen:
                        seen.add(y)
                        stack.append(y)
            label.append(comp)
        if len(label) > 1:
            waiting += [c for c in label if len(c) > 1]
            continue
        if len(part) < 2:
            continue
        cut = _small_cut({x: {y: w for y, w in near[x].items() if y in inside} for x in part}, k)
        if cut is None:
            out.append(sorted(part))
        else:
            waiting += [list(cut), [x for x in part if x not in cut]]
    return sorted(out)


def _small_cut(g: dict[int, dict[int, int]], k: int) -> set[int] | None:
    """One side of a cut of weight below k, by maximum-adjacency orders and contractions."""
    g = {x: dict(n) for x, n in g.items()}
    held = {x: {x} for x in g}
    while len(g) > 1:
        start = next(iter(g))
        tied = dict.fromkeys(g, 0)
        left, order, last = set(g), [], 0
        x = start
        while left:
            left.discard(x)
            order.append(x)
            last = tied[x]
            for y, w in g[x].items():
                if y in left:
                    tied[y] += w
            if left:
                x = max(left, key=tied.__getitem__)
        t, s = order[-1], order[-2]
        if last < k:
            return held[t]
        held[s] |= held.pop(t)
        for y, w in g.pop(t).items():
            del g[y][t]
            if y != s:
                g[s][y] = g[s].get(y, 0) + w
                g[y][s] = g[s][y]
    return None
