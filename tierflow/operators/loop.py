"""The fill loop of one query, in a task: take the cheapest route, drain its levels, re-price what they touch.

All keys are compared as (weight, route), so every variant gives the same fills.
"""

from __future__ import annotations

import hashlib
import heapq
import math
from collections.abc import Iterator

import numpy as np

from .sizing import Controller

DEAD = 1 << 50  # of a ladder that ended, and of any route through it
ID_BITS = 24  # a route's place among the candidates; key and place are one number, ordered by key, then place
MOST_ROUTES = 1 << ID_BITS
TOP = (1 << 63) - 1
FEWEST = 64  # routes of a band where the hot set starts smaller and grows


class Book:
    """Ladders and what was taken from them. The last one is a stand-in for missing hops: weightless and endless."""

    def __init__(self, weights: list[list[int]], volumes: list[list[int]]):
        self.weights, self.volumes = [*weights, [0]], [*volumes, [DEAD]]
        self.place = [0] * len(self.weights)
        self.front = np.array([w[0] for w in self.weights], dtype=np.int64)
        self.left = [c[0] for c in self.volumes]

    def take(self, ladders: list[int], amount: int) -> dict[int, int]:
        """Drain ``amount`` from every ladder: the rise of each front that changed, DEAD where a ladder ended."""
        rise = {}
        for g in ladders:
            self.left[g] -= amount
            if not self.left[g]:
                self.place[g] += 1
                if self.place[g] < len(self.weights[g]):
                    new = self.weights[g][self.place[g]]
                    rise[g] = new - int(self.front[g])
                    self.front[g], self.left[g] = new, self.volumes[g][self.place[g]]
                else:
                    rise[g] = DEAD
                    self.front[g] = DEAD
        return rise

    def keys(self, hops: np.ndarray) -> np.ndarray:
        """Keys of routes; DEAD where a hop's ladder ended."""
        return self.keys_by_hop(hops.T)

    def keys_by_hop(self, hops: np.ndarray) -> np.ndarray:
        """The same for hops as rows."""
        sums = self.front[hops[0]].copy()
        for h in hops[1:]:
            sums += self.front[h]
        return np.where(sums >= DEAD >> 1, DEAD, sums)


def ladders_of(hops: np.ndarray, sentinel: int) -> list[int]:
    return [g for g in hops.tolist() if g != sentinel]


def rerank(book: Book, hops: np.ndarray, q: int) -> Iterator[tuple]:
    """Every candidate priced for every fill: the plain reference."""
    end, step, n = len(book.front) - 1, 0, len(hops)
    while q > 0 and n:
        keys = book.keys(hops)
        r = int(keys.argmin())
        if keys[r] == DEAD:
            return
        mine = ladders_of(hops[r], end)
        amount = min(q, *(book.left[g] for g in mine))
        step += 1
        yield step, step, r, amount, int(keys[r]), n, n, n, 1, n
        book.take(mine, amount)
        q -= amount


def band_sizes(n: int, k: int, bands: int, rule: str) -> list[int]:
    """Ends of the bands of n ranked candidates: equal counts of at least k, or counts that double from k on."""
    if bands <= 1 or not n:
        return [n]
    if rule == "geometric":
        ends, size = [], k
        while not ends or ends[-1] < n:
            ends.append(min(n, (ends[-1] if ends else 0) + size))
            size = size * 2 if len(ends) < bands else n
        return ends
    size = max(k, -(-n // bands))
    return [min(n, i + size) for i in range(0, n, size)]


def routed(book: Book, hops: np.ndarray, q: int, k: int = 160, bands: int = 1, policy: str = "fixed", capped: bool = True, rule: str = "rank", incidence: bool = True, lazy: bool = True) -> Iterator[tuple]:
    """Fills (step, epoch, route, amount, key, k, admitted, priced, first of its epoch, routes re-keyed) from a hot set over weight-ordered bands.

    One band is the two-set method. ``priced`` counts the candidates read for the epoch's hot set. Bands are
    slices of one ranking, and routes that left the hot set lie over them. ``capped=False`` stops reading at k
    live routes wherever they lie now, which is wrong with more than one band and kept for tests. Without
    ``incidence`` all hot routes are re-keyed after every fill, and without ``lazy`` their bottlenecks are kept
    up to date too: the same fills with more work.
    """
    end, n = len(book.front) - 1, len(hops)
    if not n or q <= 0:
        return
    if n > MOST_ROUTES:
        raise ValueError(f"{n} candidates are too many for one task")
    by_hop = np.ascontiguousarray(hops.T)
    keys = book.keys_by_hop(by_hop)
    ranks = np.sort(((keys << ID_BITS) + np.arange(n))[keys < DEAD])
    order = ranks & (MOST_ROUTES - 1)
    ends = band_sizes(len(order), k if policy == "fixed" else max(k, FEWEST), bands, rule)
    starts = [0, *ends[:-1]]
    tops = np.array([*(int(ranks[e - 1]) for e in ends[:-1]), TOP], dtype=np.int64)
    edges = tops.tolist()
    fresh = [True] * len(ends)  # the band's slice is still unread
    over: list[list[np.ndarray]] = [[] for _ in ends]
    single: list[list[int]] = [[] for _ in ends]
    control = Controller(policy, k, n)
    step = epoch = 0
    while q > 0:
        # gather from the lowest bands until k routes lie below the edge of what was read
        read, known, priced, edge, below = np.empty(0, np.int64), np.empty(0, np.int64), 0, TOP, 0
        for b, edge in enumerate(edges):
            more = [order[starts[b] : ends[b]]] if fresh[b] else []
            more += over[b]
            if single[b]:
                more.append(np.array(single[b], dtype=np.int64))
            if more:
                fresh[b], over[b], single[b] = False, [], []
                at = np.concatenate(more)
                priced += len(at)
                now = book.keys_by_hop(by_hop[:, at])
                read, known = np.concatenate([read, at]), np.concatenate([known, now])
                alive = known < DEAD
                read, known = read[alive], known[alive]
                below = len(read) if not capped else int((((known << ID_BITS) + read) <= edge).sum())
                if below >= control.k:
                    break
        live = np.sort((known << ID_BITS) + read)
        admitted = live[: min(control.k, below)]
        rest = live[len(admitted) :]
        if len(rest):
            place = np.searchsorted(tops, rest)
            cuts = np.flatnonzero(np.diff(place)) + 1
            for part, where in zip(np.split(rest & (MOST_ROUTES - 1), cuts), place[[0, *cuts.tolist()]].tolist()):
                over[where].append(part)
        if not len(admitted):
            return
        bound = edge if capped and below == len(admitted) else int(admitted[-1])  # the edge, where nothing below it waits
        epoch += 1
        heap = admitted.tolist()
        hot = {x & (MOST_ROUTES - 1): x for x in heap}
        of = dict(zip(hot, by_hop[:, admitted & (MOST_ROUTES - 1)].T.tolist()))
        posts: dict[int, list[int]] = {}
        for r, mine in of.items():
            for g in mine:
                posts.setdefault(g, []).append(r)
        room: dict[int, int] = {} if lazy else {r: min(book.left[g] for g in mine) for r, mine in of.items()}
        fills = 0
        while heap and q > 0:
            x = heap[0]
            r = x & (MOST_ROUTES - 1)
            if hot.get(r) != x:
                heapq.heappop(heap)
                continue
            mine = [g for g in of[r] if g != end]
            amount = min(q, min(book.left[g] for g in mine) if lazy else room[r])
            step += 1
            fills += 1
            q -= amount
            moved: dict[int, int] = {}
            rises = book.take(mine, amount)
            if incidence:
                for g, rise in rises.items():
                    for o in posts.get(g, ()):
                        if o in hot:
                            moved[o] = moved.get(o, 0) + rise
            else:
                moved = {o: sum(rises.get(g, 0) for g in of[o]) for o in hot}
            for o, rise in moved.items():
                if not rise:
                    continue
                if rise >= DEAD >> 1:
                    del hot[o]
                    continue
                new = hot[o] + (rise << ID_BITS)
                if new <= bound:
                    hot[o] = new
                    heapq.heappush(heap, new)
                else:
                    del hot[o]
                    single[int(np.searchsorted(tops, new))].append(o)
            if not lazy:
                room = {o: min(book.left[g] for g in of[o]) for o in hot}
            yield step, epoch, r, amount, x >> ID_BITS, control.k, len(admitted), priced, int(fills == 1), len(moved)
        control.ended(fills, len(admitted), priced if len(ends) == 1 else 0)


def drawn(seed: int, step: int, n: int) -> int:
    """A number below n from seed and step: the first eight hexadecimal digits of a digest, which SQL can take as well."""
    return int(hashlib.md5(f"{seed}-{step}".encode()).hexdigest()[:8], 16) % n


def sampled(book: Book, hops: np.ndarray, q: int, seed: int = 1) -> Iterator[tuple]:
    """A random live route for every fill."""
    end, step = len(book.front) - 1, 0
    live = np.arange(len(hops))
    while q > 0:
        keys = book.keys(hops[live])
        live, keys = live[keys < DEAD], keys[keys < DEAD]
        if not len(live):
            return
        step += 1
        i = drawn(seed, step, len(live))
        mine = ladders_of(hops[live[i]], end)
        amount = min(q, *(book.left[g] for g in mine))
        yield step, step, int(live[i]), amount, int(keys[i]), 1, 1, len(live), 1, 0
        book.take(mine, amount)
        q -= amount


def single(book: Book, hops: np.ndarray, q: int, direct: bool = False) -> Iterator[tuple]:
    """All on one route: the cheapest at first, or the direct ladder."""
    pick = hops[:1] if direct else hops
    if not len(pick) or (direct and len(ladders_of(hops[0], len(book.front) - 1)) > 1):
        return
    keys = book.keys(pick)
    r = int(keys.argmin())
    for step, epoch, _, *rest in rerank(book, pick[r : r + 1], q):
        yield step, epoch, r, *rest


class Graph:
    """Adjacency for the path methods, which look for the next route in the graph, not among candidates."""

    def __init__(self, ends: list[tuple[int, int]]):
        self.out: dict[int, list[tuple[int, int]]] = {}
        for g, (u, v) in enumerate(ends):
            self.out.setdefault(u, []).append((v, g))


def by_rounds(book: Book, graph: Graph, s: int, t: int, hops: int) -> tuple | None:
    """Relaxation in rounds, one label per vertex and round. Labels that would repeat a vertex are passed over."""
    labels = {s: (0, (s,), ())}
    best = None
    for _ in range(hops):
        new: dict[int, tuple] = {}
        for u, (x, path, ladders) in labels.items():
            for v, g in graph.out.get(u, ()):
                w = int(book.front[g])
                if w < DEAD and v not in path:
                    label = (x + w, (*path, v), (*ladders, g))
                    if v not in new or label < new[v]:
                        new[v] = label
        if t in new and (best is None or new[t] < best):
            best = new[t]
        new.pop(t, None)
        labels = new
    return best


def by_queue(book: Book, graph: Graph, s: int, t: int, hops: int) -> tuple | None:
    """Relaxation from a queue of improved vertices, one label per vertex."""
    labels, queue = {s: (0, (s,), ())}, [s]
    for u in queue:
        x, path, ladders = labels[u]
        if len(ladders) == hops or u == t:
            continue
        for v, g in graph.out.get(u, ()):
            w = int(book.front[g])
            if w < DEAD and v not in path:
                label = (x + w, (*path, v), (*ladders, g))
                if v not in labels or label[0] < labels[v][0]:
                    labels[v] = label
                    queue.append(v)
    return labels.get(t)


def by_greed(book: Book, graph: Graph, s: int, t: int, hops: int, beam: int = 1) -> tuple | None:
    """The cheapest next hops of every kept path, ``beam`` paths a length; the best completed path wins."""
    kept, best = [(0, (s,), ())], None
    for _ in range(hops):
        grown = [(x + int(book.front[g]), (*path, v), (*ladders, g)) for x, path, ladders in kept for v, g in graph.out.get(path[-1], ()) if book.front[g] < DEAD and v not in path]
        done = [x for x in grown if x[1][-1] == t]
        best = min([*done, *([best] if best else [])], default=None)
        kept = sorted(x for x in grown if x[1][-1] != t)[:beam]
    return best


def least_rest(book: Book, graph: Graph, t: int, hops: int) -> list[dict[int, int]]:
    """By hops left, the least weight of a walk from a vertex to t, where there is one. A simple path weighs no less than the least walk."""
    ladders = [(u, v, w) for u, es in graph.out.items() if u != t for v, g in es if (w := int(book.front[g])) < DEAD]
    rest: list[dict[int, int]] = [{t: 0}]
    for _ in range(hops):
        before, now = rest[-1], {t: 0}
        for u, v, w in ladders:
            if v in before and w + before[v] < now.get(u, DEAD):
                now[u] = w + before[v]
        rest.append(now)
    return rest


def by_depth(book: Book, graph: Graph, s: int, t: int, hops: int) -> tuple | None:
    """Simple paths depth first, cheaper hops first. A path is left where no walk on to t can tie the best one found, so the best of all is the same."""
    rest = least_rest(book, graph, t, hops)
    best, stack = None, [(0, (s,), ())]
    while stack:
        x, path, ladders = stack.pop()
        onward = rest[hops - len(ladders) - 1]
        more = []
        for v, g in graph.out.get(path[-1], ()):
            w = int(book.front[g])
            if w < DEAD and v in onward and v not in path and (best is None or x + w + onward[v] <= best[0]):
                label = (x + w, (*path, v), (*ladders, g))
                if v == t:
                    if best is None or (label[0], len(label[2]), label[1]) < (best[0], len(best[2]), best[1]):
                        best = label
                else:
                    more.append((w, label))
        stack += [label for _, label in sorted(more, key=lambda e: -e[0])]
    return best


class Numbers:
    """Places of candidates by their ladders: looked up hop by hop, as a search asks for few of them."""

    def __init__(self, hops: np.ndarray, sentinel: int):
        self.by_hop, self.sentinel = np.ascontiguousarray(hops.T), sentinel

    def __getitem__(self, ladders: tuple[int, ...]) -> int:
        at = np.flatnonzero(self.by_hop[0] == ladders[0])
        for j, column in enumerate(self.by_hop[1:], 1):
            at = at[column[at] == (ladders[j] if j < len(ladders) else self.sentinel)]
        if len(at) != 1 or len(ladders) > len(self.by_hop):
            raise KeyError(ladders)
        return int(at[0])


FINDERS = {"round_relax": by_rounds, "queue_relax": by_queue, "greedy_hops": by_greed, "depth_first": by_depth}


def searched(book: Book, graph: Graph, finder: str, s: int, t: int, hops: int, q: int, number: dict[tuple, int] | Numbers) -> Iterator[tuple]:
    """Fills of a path method: the graph is searched anew for every fill."""
    step = 0
    while q > 0 and (found := FINDERS[finder](book, graph, s, t, hops)):
        key, _, ladders = found
        amount = min(q, *(book.left[g] for g in ladders))
        step += 1
        yield step, step, number[ladders], amount, key, 1, 1, 0, 1, 0
        book.take(list(ladders), amount)
        q -= amount


def output(amount: int, key: int) -> float:
    return amount * math.exp(-key / 1e6)
