"""Partition-local kernel: a whole instance in one task, with resumable searches and heaps.

Everything is exact integer arithmetic.  A customer's candidates come from a resumable shortest-path search in
nondecreasing distance (ties by candidate id); matching is successive shortest paths with node potentials over the
pairs revealed so far; the selection loop, top-up, repair, baselines and exact references stand on these.
"""

from __future__ import annotations

import heapq
import time
from itertools import combinations

import numpy as np

from netfacility.functions.portable import mix_py

INF = float("inf")
FAR = np.iinfo(np.int64).max // 4  # a distance out of reach, in columns

KEPT = 1 << 20  # arcs up to which the pairs of a node stay once they are made
WIDE = 200_000  # nodes from which on few candidates search for the customers, and searches go by waves
MANY = 2_000  # customers' nodes from which on their searches are not kept, in wide networks
SIDE_BY_SIDE = 150_000_000  # nodes in all that searches of wide networks keep a distance of (four bytes)
WORDS = 8  # 64 customers each, up to which the plain alternative keeps its matches in columns
AHEAD = 1 << 22  # distances that searches side by side hold
FIRST = 8  # candidates that searches begun anew have from the start, found side by side
BLOCK = 1 << 21  # arcs handled at once while a network is built
SLAB = 1 << 23  # arcs that wait in one piece of memory, which goes back to the system as a whole


def compact(column) -> np.ndarray:
    """Integers in four bytes each where they fit."""
    column = np.asarray(column)
    if column.dtype == np.int32:
        return column
    column = column.astype(np.int64, copy=False)
    fits = not len(column) or (column.min() >= -(1 << 31) and column.max() < 1 << 31)
    return column.astype(np.int32) if fits else column


class Slab:
    def __init__(self, to, w):
        size = max(SLAB, len(to))
        self.to, self.w, self.used, self.heads = np.empty(size, to.dtype), np.empty(size, w.dtype), 0, []


class Runs:
    """Arcs as they come packed: every piece names a source once, with the number of its arcs; their ends and weights wait in slabs."""

    def __init__(self):
        self.slabs: list[Slab] = []

    def __len__(self) -> int:
        return sum(s.used for s in self.slabs)

    def add(self, names, counts, to, w) -> None:
        last = self.slabs[-1] if self.slabs else None
        if last is None or last.used + len(to) > len(last.to) or (last.to.dtype, last.w.dtype) != (to.dtype, w.dtype):
            last = Slab(to, w)
            self.slabs.append(last)
        last.to[last.used : last.used + len(to)], last.w[last.used : last.used + len(to)] = to, w
        last.used += len(to)
        last.heads.append((names.copy(), counts.copy()))

    def ends(self) -> list[np.ndarray]:
        return [x for s in self.slabs for x in (*(names for names, _ in s.heads), s.to[: s.used])]

    def columns(self) -> list[np.ndarray]:
        """src, dst, w of every arc."""
        heads = [h for s in self.slabs for h in s.heads]
        if not heads:
            return [np.zeros(0, np.int64) for _ in range(3)]
        return [np.concatenate([np.repeat(*h) for h in heads]), *(np.concatenate([getattr(s, c)[: s.used] for s in self.slabs]) for c in ("to", "w"))]


class Arcs:
    """The arcs of every node in two flat columns (a list of pairs a node would take some 200 bytes an arc)."""

    def __init__(self, at, to, w, n: int):
        count = np.zeros(n, np.int64)
        for i in range(0, len(at), BLOCK):
            count += np.bincount(at[i : i + BLOCK], minlength=n)
        self.start = np.concatenate([[0], np.cumsum(count)])
        self.to, self.w = np.empty(len(at), to.dtype), np.empty(len(at), w.dtype)
        lo = 0
        while lo < n:  # a range of nodes at a time, so that no order of all arcs is held
            hi = max(lo + 1, int(np.searchsorted(self.start, self.start[lo] + BLOCK, "right")) - 1)
            mine = np.flatnonzero((at >= lo) & (at < hi))
            mine = mine[np.argsort(at[mine], kind="stable")]
            self.to[self.start[lo] : self.start[hi]], self.w[self.start[lo] : self.start[hi]] = to[mine], w[mine]
            lo = hi
        self._ready()

    @classmethod
    def of_runs(cls, runs: Runs, place, n: int) -> Arcs:
        """The same from runs, whose slabs are given up on the way; place: positions of nodes."""
        self, count = cls.__new__(cls), np.zeros(n, np.int64)
        for s in runs.slabs:
            s.heads = [(place(names), counts) for names, counts in s.heads]
            for at, counts in s.heads:
                count[at] += counts
        self.start = np.concatenate([[0], np.cumsum(count)])
        for column in ("to", "w"):
            free, kinds = self.start[:-1].copy(), {getattr(s, column).dtype for s in runs.slabs}
            out = np.empty(self.start[-1], np.int32 if column == "to" and n < 1 << 31 or kinds <= {np.dtype(np.int32)} else np.int64)
            for s in runs.slabs:
                lo, whole = 0, getattr(s, column)
                for at, counts in s.heads:
                    ends = np.cumsum(counts, dtype=np.int64)
                    some = whole[lo : lo + ends[-1]]
                    out[np.arange(ends[-1]) + np.repeat(free[at] - ends + counts, counts)] = place(some) if column == "to" else some
                    free[at] += counts
                    lo += ends[-1]
                setattr(s, column, None)
                del whole, some
            setattr(self, column, out)
        runs.slabs.clear()
        self._ready()
        return self

    def _ready(self) -> None:
        self.ends = self.start.tolist() if len(self.start) <= 2 * WIDE else self.start
        self.kept = {} if len(self.to) <= KEPT else None
        self.step = max(1, 2 * int(self.w.mean())) if len(self.to) else 1

    def symmetric(self) -> bool:
        """Whether every arc has its like in the other direction (unsure: no)."""
        n, start, far = len(self.start) - 1, self.start, 1 + int(self.w.max()) if len(self.w) else 1
        lo = 0
        while lo < n:
            hi = max(lo + 1, int(np.searchsorted(start, start[lo] + BLOCK, "right")) - 1)
            if (hi - lo) * n * far >= 1 << 62 or (len(self.w) and self.w.min() < 0):
                return False
            mine = [i + np.flatnonzero((some >= lo) & (some < hi)) for i in range(0, len(self.to), BLOCK) if len(some := self.to[i : i + BLOCK])]
            mine = np.concatenate(mine) if mine else np.zeros(0, np.int64)
            if len(mine) != start[hi] - start[lo]:
                return False
            there = self.to[mine].astype(np.int64) - lo
            there *= n
            there += np.searchsorted(start, mine, "right") - 1
            there *= far
            there += self.w[mine]
            here = np.repeat(np.arange(hi - lo), np.diff(start[lo : hi + 1]))
            here *= n
            here += self.to[start[lo] : start[hi]]
            here *= far
            here += self.w[start[lo] : start[hi]]
            there.sort()
            here.sort()
            if not np.array_equal(here, there):
                return False
            lo = hi
        return True

    def waves(self, dist: np.ndarray, front: np.ndarray, limit: int | None = None, gone: list | None = None) -> np.ndarray:
        """Improve dist from the places in front (each once) until nothing changes; all places within a step of the least go at once.

        Place i stands for node i % n, so that several searches run side by side.  limit: places farther off stay in front, which is
        then returned; `gone` gets the places that went (some more than once).
        """
        n, start, to, w = len(self.start) - 1, self.start, self.to, self.w
        queued, turn = np.zeros(len(dist), bool), np.empty(len(dist), np.int32)
        queued[front] = True
        while len(front):
            level = dist[front]
            least = int(level.min())
            if limit is not None and least > limit:
                break
            near = level <= (least + self.step if limit is None else min(least + self.step, limit))
            now, level, front = front[near], level[near], front[~near]
            if gone is not None:
                gone.append(now)
            queued[now] = False
            at = now if len(dist) == n else now % n
            lo = start[at]
            count = start[at + 1] - lo
            ends = np.cumsum(count)
            arc = np.arange(ends[-1])
            arc += np.repeat(lo - ends + count, count)
            v, d = to[arc], np.repeat(level, count)
            if len(dist) > n:
                v = v + np.repeat(now - at, count)
            d += w[arc]
            better = np.flatnonzero(d < dist[v])
            v = v[better]
            np.minimum.at(dist, v, d[better])
            v = v[~queued[v]]
            turn[v] = np.arange(len(v), dtype=np.int32)
            v = v[turn[v] == np.arange(len(v))]  # each place once
            queued[v] = True
            front = np.concatenate([front, v])
        return dist if limit is None else front

    def __getitem__(self, u: int):
        if self.kept is not None and u in self.kept:
            return self.kept[u]
        a, b = self.ends[u], self.ends[u + 1]
        pairs = zip(self.to[a:b].tolist(), self.w[a:b].tolist(), strict=True)
        if self.kept is None:
            return pairs
        self.kept[u] = pairs = list(pairs)
        return pairs


class Network:
    """Adjacency of one network; forward for customers' searches, backward for distances to a set of facilities."""

    def __init__(self, src, dst=None, w=None, extra_nodes=(), spend: bool = False):
        """src: sources, or all arcs as Runs.  spend: the columns are the network's own, and may be overwritten while it is built (Runs always are)."""
        if runs := isinstance(src, Runs):
            columns = src.ends()
        else:
            src, dst, w = compact(src), compact(dst), compact(w)
            columns = [src, dst]
        arcs, extra = len(src), np.asarray(list(extra_nodes), np.int64)
        columns.append(extra)
        ends = [x for c in columns if len(c) for x in (int(c.min()), int(c.max()))]
        self._least, width = (min(ends), max(ends) - min(ends) + 1) if ends else (0, 0)
        if width <= 4 * arcs + (1 << 22):  # dense numbers are looked up in a table
            mark = np.zeros(width, bool)
            for c in columns:
                for i in range(0, len(c), BLOCK):
                    mark[c[i : i + BLOCK].astype(np.int64) - self._least] = True
            self.names = np.flatnonzero(mark)
            self.names += self._least
            self._table = np.cumsum(mark, dtype=np.int32)
            self._table -= 1
            del mark
        else:
            self.names, self._table = np.unique(np.concatenate([np.unique(c).astype(np.int64) for c in columns])), None
        del columns
        self.n = len(self.names)
        self.forward = Arcs.of_runs(src, self._places, self.n) if runs else Arcs(self._places(src, spend), self._places(dst, spend), w, self.n)
        self._table = None
        self._backward = self._components = self._ends = None

    def _places(self, nodes, spend: bool = False) -> np.ndarray:
        kind, names = np.int32 if self.n < 1 << 31 else np.int64, self.names
        out = nodes if spend and nodes.dtype == kind and nodes.flags.writeable else np.empty(len(nodes), kind)
        for i in range(0, len(nodes), BLOCK):
            some = nodes[i : i + BLOCK]
            out[i : i + BLOCK] = np.searchsorted(names, some) if self._table is None else self._table[some.astype(np.int64) - self._least]
        return out

    @property
    def backward(self) -> Arcs:
        if self._backward is None:
            f = self.forward
            self._backward = f if f.symmetric() else Arcs(f.to, np.repeat(np.arange(self.n, dtype=f.to.dtype), np.diff(f.start)), f.w, self.n)
        return self._backward

    def at(self, nodes):
        return np.searchsorted(self.names, np.asarray(nodes, np.int64))

    def components(self) -> np.ndarray:
        """Weak components: for each node the least position in its component."""
        if self._components is None:
            comp, start, to = np.arange(self.n, dtype=np.int32 if self.n < 1 << 31 else np.int64), self.forward.start, self.forward.to
            joined = True
            while joined:
                joined, lo = False, 0
                while lo < self.n:
                    hi = max(lo + 1, int(np.searchsorted(start, start[lo] + BLOCK, "right")) - 1)
                    a, b = np.repeat(comp[lo:hi], np.diff(start[lo : hi + 1])), comp[to[start[lo] : start[hi]]]
                    differ = a != b
                    if differ.any():
                        joined = True
                        a, b = a[differ], b[differ]
                        np.minimum.at(comp, np.maximum(a, b), np.minimum(a, b))
                        while not np.array_equal(root := comp[comp], comp):
                            comp = root
                    lo = hi
            self._components = comp
        return self._components

    def distances(self, sources, backward: bool = False, known=None) -> list:
        """Shortest distances from the sources (to them, if backward); `known`: distances to improve on.

        Nodes out of reach: INF, in a wide network (whose distances are a column) FAR.
        """
        adj = self.backward if backward else self.forward
        if self.n > WIDE:
            dist = np.full(self.n, FAR) if known is None else known
            front = np.unique(np.asarray(list(sources), np.int64))
            front = front[dist[front] > 0]
            dist[front] = 0
            return adj.waves(dist, front)
        dist = [INF] * self.n if known is None else known
        heap = []
        for s in sources:
            if dist[s] > 0:
                dist[s] = 0
                heap.append((0, s))
        heapq.heapify(heap)
        while heap:
            d, u = heapq.heappop(heap)
            if d > dist[u]:
                continue
            for v, w in adj[u]:
                if d + w < dist[v]:
                    dist[v] = d + w
                    heapq.heappush(heap, (d + w, v))
        return dist

    def nearest(self, sources: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For every node the distance from the nearest source and its owner (ties: the least); FAR and -1 out of reach."""
        dist = np.full(self.n, FAR)
        front = np.unique(sources)
        dist[front] = 0
        dist, none = self.forward.waves(dist, front), np.iinfo(np.int64).max
        owner, start, to, w = np.full(self.n, none), self.forward.start, self.forward.to, self.forward.w
        np.minimum.at(owner, sources, owners)
        while len(front):  # owners go on along arcs of shortest paths, a round an arc
            new = []
            for i in range(0, len(front), BLOCK // 16):
                at = front[i : i + BLOCK // 16]
                count = start[at + 1] - start[at]
                ends = np.cumsum(count)
                arc = np.arange(ends[-1]) + np.repeat(start[at] - ends + count, count)
                v, mine = to[arc], np.repeat(owner[at], count)
                better = (np.repeat(dist[at], count) + w[arc] == dist[v]) & (mine < owner[v])
                np.minimum.at(owner, v[better], mine[better])
                new.append(v[better])
            front = np.unique(np.concatenate(new))
        owner[owner == none] = -1
        return dist, owner

    def between(self, sources, targets, backward: bool = False, narrow: bool = False) -> np.ndarray:
        """Distances from every source (to it, if backward) to the targets, a row a source; -1: out of reach.  narrow: four bytes each where they fit."""
        out, targets = np.full((len(sources), len(targets)), -1, np.int32 if narrow and self.n > WIDE else np.int64), np.asarray(targets, np.int64)
        if self.n <= WIDE:
            for row, s in zip(out, sources, strict=True):
                d = np.array(self.distances([s], backward))[targets] if len(targets) else np.zeros(0)
                row[:] = np.where(np.isinf(d), -1, d)
            return out
        adj, beside = self.backward if backward else self.forward, max(1, AHEAD // self.n)
        ends, new = (backward, targets.tobytes()), []
        if ends != self._ends:  # rows to the targets asked for last are kept: matchers of one instance ask again
            self._ends, self._rows = ends, {}
        for i, s in enumerate(sources):
            if s in self._rows:
                out[i] = self._rows[s]
            else:
                new.append(i)
        for i in range(0, len(new), beside):
            at = new[i : i + beside]
            some = np.array([sources[j] for j in at], np.int64)
            dist, front = np.full(len(some) * self.n, FAR), np.arange(len(some)) * self.n + some
            dist[front] = 0
            d = adj.waves(dist, front).reshape(-1, self.n)[:, targets]
            d[d == FAR] = -1
            if out.dtype == np.int32 and d.size and d.max() >= 1 << 31:
                out = out.astype(np.int64)
            out[at] = d
            if (len(self._rows) + len(at)) * len(targets) <= AHEAD:
                self._rows.update((sources[j], out[j].copy()) for j in at)
        return out


    def forget(self) -> None:
        """Drop the rows that between() keeps."""
        self._ends, self._rows = None, {}


class Stream:
    """A node's candidates in nondecreasing distance, found only as far as they are asked for."""

    def __init__(self, net: Network, node: int, fac_at: dict[int, int]):
        self.adj, self.fac_at = net.forward, fac_at
        self.dist, self.heap, self.done = {node: 0}, [(0, node)], set()
        self.found: list[tuple[int, int]] = []

    def get(self, i: int):
        """The i-th (distance, candidate), or None."""
        found, heap, dist, done, fac_at = self.found, self.heap, self.dist, self.done, self.fac_at
        while len(found) <= i and heap:
            level, batch = heap[0][0], []
            while heap and heap[0][0] == level:  # all at one distance, so that ties go by candidate
                _, u = heapq.heappop(heap)
                if u in done:
                    continue
                done.add(u)
                f = fac_at.get(u)
                if f is not None:
                    batch.append((level, f))
                for v, w in self.adj[u]:
                    nd = level + w
                    if v not in done and nd < dist.get(v, INF):
                        dist[v] = nd
                        heapq.heappush(heap, (nd, v))
            batch.sort()
            found.extend(batch)
        return found[i] if i < len(found) else None


class Rings:
    """The same by waves, ring after ring, for few customers that search far in a wide network: a bit a node, and columns for what is found and what comes next."""

    def __init__(self, net: Network, node: int, fac_of: np.ndarray):
        self.net, self.fac_of, self.limit = net, fac_of, 0
        self.reach = int(net.forward.w.max()) if len(net.forward.w) else 0
        self.done = np.zeros(-(-net.n // 8), np.uint8)
        self.front, self.ahead = np.array([node]), np.zeros(1, np.int64)
        self.away, self.fac, self.count = np.zeros(0, np.int64), np.zeros(0, np.int32), 0

    def get(self, i: int):
        while i >= self.count and len(self.front):
            self._ring()
        return (int(self.away[i]), int(self.fac[i])) if i < self.count else None

    def _ring(self) -> None:
        limit = max(self.limit + self.limit // 4, self.limit + 4 * self.net.forward.step)
        kind = np.int32 if limit + self.reach < np.iinfo(np.int32).max else np.int64
        done = np.unpackbits(self.done, count=self.net.n)
        dist = np.full(self.net.n, np.iinfo(np.int32).max if kind == np.int32 else FAR, kind)  # for this ring alone
        dist[done.view(bool)] = -1
        dist[self.front] = self.ahead
        gone: list = []
        self.front = self.net.forward.waves(dist, self.front, limit, gone)
        self.limit, self.ahead = limit, dist[self.front]
        if gone:
            at = np.unique(np.concatenate(gone))
            done[at] = 1
            self.done = np.packbits(done)
            at = at[self.fac_of[at] >= 0]
            d, f = dist[at], self.fac_of[at]
            order = np.lexsort((f, d))
            self.away, self.fac = np.concatenate([self.away, d[order]]), np.concatenate([self.fac, f[order]])
            self.count = len(self.fac)


class Rows:
    """The cover of few customers in columns, kept from round to round.

    Candidates that hold the same customers are one row: circles around few customers overlap in few ways.
    """

    def __init__(self, m: int, order: dict[int, int] | None, tie: str):
        self.m, self.order, self.recent = m, order, tie == "recency"
        self.held: dict[int, int] = {}  # a candidate's customers, a bit each
        self.changed: set[int] = set()  # candidates not in the row of their customers yet
        self.row_of: dict[int, int] = {}  # by candidate
        self.row: dict[int, int] = {}  # by customers
        self.bits, self.rows, self.free = np.zeros((0, max(1, -(-m // 64))), np.uint64), [], []
        self.last: dict[int, int] = {}

    def flip(self, f: int, c: int) -> None:
        """Customer c comes to candidate f, or leaves it."""
        self.held[f] = self.held.get(f, 0) ^ 1 << c
        self.changed.add(f)

    def _move(self, f: int) -> None:
        """Put a candidate into the row of its customers; a row is (customers, candidates in it, heap of them, with some that left)."""
        was, mine = self.row_of.get(f), self.held[f]
        if was is not None:
            if self.rows[was][0] == mine:
                return
            self.rows[was][1] -= 1
            if not self.rows[was][1]:
                del self.row[self.rows[was][0]]
                self.rows[was], self.bits[was] = None, 0
                self.free.append(was)
        at = self.row.get(mine)
        if at is None:
            if not self.free:
                self.free = list(range(len(self.bits), 2 * len(self.bits) + 64))
                self.rows += [None] * len(self.free)
                self.bits = np.concatenate([self.bits, np.zeros((len(self.free), self.bits.shape[1]), np.uint64)])
            self.row[mine] = at = self.free.pop()
            self.rows[at] = [mine, 0, []]
            self.bits[at] = np.frombuffer(mine.to_bytes(8 * self.bits.shape[1], "little"), "<u8")
        self.row_of[f] = at
        self.rows[at][1] += 1
        heapq.heappush(self.rows[at][2], self._key(f))

    def _key(self, f: int) -> tuple[int, int, int]:
        return self.last.get(f, -1) if self.recent else 0, self.order.get(f, f) if self.order else f, f

    def _first(self, at: int) -> tuple[int, int, int]:
        heap = self.rows[at][2]
        while self.row_of[heap[0][2]] != at or heap[0] != self._key(heap[0][2]):
            heapq.heappop(heap)
        return heap[0]

    def cover(self, k: int, it: int) -> tuple[list[tuple[int, int]], set]:
        """What greedy_cover picks."""
        for f in self.changed:
            self._move(f)
        self.changed.clear()
        left, picks = np.full(self.bits.shape[1], ~np.uint64(0)), []
        while len(picks) < k:
            gain = np.bitwise_count(self.bits & left).sum(1, dtype=np.int32) if len(left) > 1 else np.bitwise_count(self.bits[:, 0] & left[0])
            most = int(gain.max()) if len(gain) else 0
            if not most:
                break
            f = min(self._first(at) for at in np.flatnonzero(gain == most).tolist())[2]
            picks.append((f, most))
            left &= ~self.bits[self.row_of[f]]
        for f, _ in picks:
            self.last[f] = it
            if self.recent:
                heapq.heappush(self.rows[self.row_of[f]][2], self._key(f))
        return picks, {c for c in range(self.m) if int(left[c // 64]) >> (c % 64) & 1}


class Turns(Rows):
    """The plain alternative in columns: customers in turn take their nearest candidates with room, nobody moves.

    Rebuilt every round, a match is what comes of offers that candidates take from the customers first in turn: who is put out by
    an earlier one goes on to its next, and nothing else changes when demands grow.  incremental: who has a place keeps it.
    """

    def __init__(self, streams: list, cap, turn, incremental: bool, order: dict[int, int] | None, tie: str):
        m = len(streams)
        super().__init__(m, order, tie)
        self.streams, self.turn, self.incremental = streams, list(turn), incremental
        self.room, self.rank = list(cap), {c: i for i, c in enumerate(self.turn)}
        self.load: dict[int, list[int]] = {}  # turns held, the last one first (negative, a heap)
        self.seen, self.count, self.exhausted = [0] * m, [0] * m, [False] * m
        self.searches = self.rewired = self.augmentations = self.work = 0

    @property
    def pairs(self) -> int:
        return sum(self.seen)

    def grow(self, demand: list[int]) -> None:
        """Offers until every customer has its demand, or has asked all."""
        before = sum(self.count)
        for first in self.turn:
            open_ = [first]
            while open_:
                c = open_.pop()
                while self.count[c] < demand[c] and not self.exhausted[c]:
                    got = self.streams[c].get(self.seen[c])
                    if got is None:
                        self.exhausted[c] = True
                        break
                    self.seen[c] += 1
                    f, mine = got[1], -self.rank[c]
                    held = self.load.setdefault(f, [])
                    if len(held) < self.room[f]:
                        heapq.heappush(held, mine)
                    elif held and not self.incremental and mine > held[0]:
                        out = self.turn[-heapq.heapreplace(held, mine)]
                        self.count[out] -= 1
                        self.flip(f, out)
                        open_.append(out)
                    else:
                        continue
                    self.count[c] += 1
                    self.flip(f, c)
        self.augmentations += sum(self.count) - (before if self.incremental else 0)


class Known:
    """A stream whose candidates are all known."""

    def __init__(self, found: list[tuple[int, int]]):
        self.found = found

    def get(self, i: int):
        return self.found[i] if i < len(self.found) else None


class Again(Stream):
    """The same for wide networks with many customers: a search is begun anew for twice as many candidates, and not kept between."""

    def __init__(self, net: Network, node: int, fac_at: dict[int, int], found: list[tuple[int, int]] | None = None, ended: bool = False):
        self.net, self.node, self.fac_at, self.found, self.ended = net, node, fac_at, found or [], ended

    def get(self, i: int):
        if i >= len(self.found) and not self.ended:
            one = Stream(self.net, self.node, self.fac_at)
            one.get(max(i, 2 * len(self.found)))
            self.found, self.ended = one.found, not one.heap
        return self.found[i] if i < len(self.found) else None


def nearest_together(net: Network, nodes: list[int], fac_of: np.ndarray, want: int):
    """For every node its nearest (distance, candidate), `want` of them at least where it reaches so many, and whether these are all.

    Searches go side by side by waves, ring after ring; one that has enough leaves the others.
    """
    adj, n, beside = net.forward, net.n, max(1, AHEAD // net.n)
    dist, first = np.full(min(beside, len(nodes)) * n, FAR), adj.step
    for lo in range(0, len(nodes), beside):
        some = np.asarray(nodes[lo : lo + beside], np.int64)
        size, limit, half = len(some), first, None
        front, away = np.arange(size) * n + some, dist[: size * n]
        away[front] = 0
        touched, found = [], []
        count, enough = np.zeros(size, np.int64), np.zeros(size, bool)
        while len(front):
            gone: list = []
            front = adj.waves(away, front, limit, gone)
            if gone:
                at = np.unique(np.concatenate(gone))
                touched.append(at)
                found.append(at[fac_of[at % n] >= 0])
                count += np.bincount(found[-1] // n, minlength=size)
            enough |= (count >= want) & np.isin(np.arange(size), front // n)  # others have ended
            if half is None and 2 * int((count >= want).sum()) >= size:
                half = limit
            stay = ~enough[front // n]
            touched.append(front[~stay])
            front, limit = front[stay], max(limit + limit // 2, limit + adj.step)
        first = half or first
        at = np.concatenate(found) if found else np.zeros(0, np.int64)
        d, f = away[at], fac_of[at % n]
        order = np.lexsort((f, d, at // n))
        pairs, ends = list(zip(d[order].tolist(), f[order].tolist(), strict=True)), np.cumsum(count).tolist()
        for i, (c, end) in enumerate(zip(count.tolist(), ends, strict=True)):
            yield pairs[end - c : end][: 2 * want], not enough[i] and c <= 2 * want
        for places in touched:
            away[places] = FAR


def streams_from_candidates(net: Network, cust_node, fac_node) -> dict[int, Known]:
    """The same streams by one search a candidate, backward: few far candidates would make every customer search most of the network."""
    nodes = sorted(set(cust_node))
    dist = net.between(fac_node, nodes, backward=True)
    return {n: Known(sorted((d, f) for f, d in enumerate(dist[:, i].tolist()) if d >= 0)) for i, n in enumerate(nodes)}


def few_candidates(net: Network, customers: int, candidates: int) -> bool:
    """Whether the candidates had better search: theirs cover the whole network (by waves, some 20 times as fast a node as
    one place at a time), a customer's about the part of it that holds its nearest few candidates."""
    most = 3 if customers * net.n <= SIDE_BY_SIDE else 160  # few customers search by waves, too
    return net.n > WIDE and candidates * candidates <= most * customers and candidates * customers <= 1 << 22


def streams_of(net: Network, cust_node, fac_at: dict[int, int], shared: dict) -> list:
    """A search for every customer; those of one node share one."""
    distinct = len(set(cust_node))
    far = net.n > WIDE and distinct * net.n <= SIDE_BY_SIDE
    again = net.n > WIDE and distinct > MANY and not far
    if (far or again) and len(shared) < distinct:
        fac_of = np.full(net.n, -1, np.int32)
        fac_of[list(fac_at)] = list(fac_at.values())
        new = [n for n in dict.fromkeys(cust_node) if n not in shared] if again else []
        for n, (found, ended) in zip(new, nearest_together(net, new, fac_of, FIRST), strict=True):
            shared[n] = Again(net, n, fac_at, found, ended)
    for n in cust_node:
        if n not in shared:
            shared[n] = Rings(net, n, fac_of) if far else Stream(net, n, fac_at)
    return [shared[n] for n in cust_node]


class Loads(dict):
    """Customers by candidate; most of a wide network's candidates are never asked, and have no set."""

    def __missing__(self, f: int) -> set:
        self[f] = found = set()
        return found


class Matcher:
    """Min-cost matching of customers to candidates over lazily revealed pairs."""

    def __init__(self, net: Network, cust_node, fac_node, cap, pruning: str = "local", streams: dict | None = None, method: str = "exact"):
        if pruning not in ("local", "global", "none"):
            raise ValueError(f"pruning is local, global or none, not {pruning}")
        self.net, self.cust_node, self.cap, self.pruning, self.method = net, cust_node, cap, pruning, method
        fac_at = {n: f for f, n in enumerate(fac_node)}
        shared = streams if streams is not None else {}
        distinct = len(set(cust_node))
        if not shared and few_candidates(net, distinct, len(fac_node)):
            shared.update(streams_from_candidates(net, cust_node, fac_node))
        self.streams = streams_of(net, cust_node, fac_at, shared)
        m, ell = len(cust_node), len(fac_node)
        self.seen = [0] * m  # pairs revealed, a prefix of the stream
        self.weight: list[dict[int, int]] = [{} for _ in range(m)]
        self.spare: list[dict[int, int]] = [{} for _ in range(m)]  # the pairs revealed and not held
        self.rows: Rows | None = None  # told of every change of the loads
        self.held: list[set] = [set() for _ in range(m)]
        self.load = Loads()
        self.pc, self.pf = [0] * m, [0] * ell
        self.saturated = [False] * m
        self.cursor = [0] * m
        self.searches = self.augmentations = self.rewired = self.work = 0
        if pruning == "none":
            for c in range(m):
                while self.reveal(c):
                    pass

    def unseen(self, c: int):
        return self.streams[c].get(self.seen[c])

    def reveal(self, c: int):
        nxt = self.unseen(c)
        if nxt is not None:
            self.seen[c] += 1
            self.weight[c][nxt[1]] = nxt[0]
            if self.method != "greedy":
                self.spare[c][nxt[1]] = nxt[0]
        return nxt

    @property
    def pairs(self) -> int:
        return sum(self.seen)

    def match_one(self, c: int) -> bool:
        """One more candidate for customer c; False if none can be reached (saturated)."""
        if self.method == "greedy":
            return self._take_nearest(c)
        self.searches += 1
        pc, pf, cap, load, held, weight, spare = self.pc, self.pf, self.cap, self.load, self.held, self.weight, self.spare
        dist_c, dist_f, from_f, from_c = {c: 0}, {}, {}, {}
        done_c, done_f = {}, {}
        heap = [(0, 1, c)]
        waiting: list = []  # settled customers with an unseen pair, by the key of the pruning rule
        most = 0
        goal = None

        def bound():
            if not waiting:
                return INF
            return waiting[0][0] - (most if self.pruning == "global" else 0)

        def wait(u):
            nxt = self.unseen(u)
            if nxt is not None:
                key = done_c[u] + nxt[0] - (pc[u] if self.pruning == "local" else 0)
                heapq.heappush(waiting, (key, u))

        def offer(u, f, w):
            nd = done_c[u] + w - pc[u] + pf[f]
            if f not in done_f and nd < dist_f.get(f, INF):
                dist_f[f] = nd
                from_c[f] = u
                heapq.heappush(heap, (nd, 0, f))

        while True:
            # the nearest settled place is final only while no unseen pair could come before it
            while waiting and bound() < (heap[0][0] if heap else INF):
                _, u = heapq.heappop(waiting)
                w, f = self.reveal(u)
                offer(u, f, w)
                wait(u)
            if not heap:
                self.saturated[c] = True
                return False
            self.work += 1
            d, kind, x = heapq.heappop(heap)
            if kind == 0:
                if x in done_f or d > dist_f[x]:
                    continue
                done_f[x] = d
                if len(load[x]) < cap[x]:
                    goal = x
                    break
                most = max(most, pf[x])
                for u in load[x]:
                    nd = d - weight[u][x] - pf[x] + pc[u]
                    if u not in done_c and nd < dist_c.get(u, INF):
                        dist_c[u] = nd
                        from_f[u] = x
                        heapq.heappush(heap, (nd, 1, u))
            else:
                if x in done_c or d > dist_c[x]:
                    continue
                done_c[x] = d
                most = max(most, pc[x])
                for f, w in spare[x].items():
                    offer(x, f, w)
                wait(x)
        length = done_f[goal]
        for u, d in done_c.items():
            if d < length:
                pc[u] += length - d
        for f, d in done_f.items():
            if d < length:
                pf[f] += length - d
        f = goal
        while True:
            u = from_c[f]
            held[u].add(f)
            load[f].add(u)
            del spare[u][f]
            if self.rows is not None:
                self.rows.flip(f, u)
            if u == c:
                break
            f = from_f[u]
            held[u].discard(f)
            load[f].discard(u)
            spare[u][f] = weight[u][f]
            if self.rows is not None:
                self.rows.flip(f, u)
            self.rewired += 1
        self.augmentations += 1
        return True

    def _take_nearest(self, c: int) -> bool:
        """The plain alternative: the nearest candidate with room, nobody moves."""
        i = self.cursor[c]  # loads only grow until the next restart, so what was passed over stays full
        while True:
            while i >= self.seen[c]:
                if self.reveal(c) is None:
                    self.saturated[c] = True
                    return False
            f = self.streams[c].get(i)[1]
            i += 1
            self.work += 1
            if f not in self.held[c] and len(self.load[f]) < self.cap[f]:
                self.cursor[c] = i
                self.held[c].add(f)
                self.load[f].add(c)
                self.augmentations += 1
                return True

    def restart(self) -> None:
        """Drop all matches of the plain alternative."""
        self.cursor = [0] * len(self.held)
        for s in self.held:
            s.clear()
        self.load.clear()

    def cost(self) -> int:
        return sum(self.weight[c][f] for c, fs in enumerate(self.held) for f in fs)

    def certificate(self) -> int:
        """Primal minus dual over the revealed pairs: 0 proves the matching least."""
        dual = sum(len(h) * u for h, u in zip(self.held, self.pc, strict=True)) - sum(k * p for k, p in zip(self.cap, self.pf, strict=True))
        for c, pairs in enumerate(self.weight):
            u = self.pc[c]
            dual -= sum(max(0, u - w - self.pf[f]) for f, w in pairs.items())
        return self.cost() - dual


def greedy_cover(match: list[set] | dict[int, set], k: int, last_pick: dict[int, int], order: dict[int, int] | None = None, tie: str = "recency") -> tuple[list[tuple[int, int]], set]:
    """Up to k candidates, each with the most customers still uncovered: [(candidate, gain)], uncovered customers.

    match: for each candidate its matched customers.  Ties: least recently picked (never picked first), then `order`, then id.
    Gains that other picks made stale are refreshed when they come up.
    """
    rank = lambda f: (last_pick.get(f, -1) if tie == "recency" else 0, order.get(f, f) if order else f)
    covered: set = set()
    sets = match.items() if isinstance(match, dict) else enumerate(match)
    heap = [(-len(s), rank(f), f) for f, s in sets if s]
    heapq.heapify(heap)
    picks = []
    while heap and len(picks) < k:
        gain, r, f = heapq.heappop(heap)
        fresh = len(match[f] - covered)
        if fresh == 0:
            continue
        if fresh < -gain:
            heapq.heappush(heap, (-fresh, r, f))
            continue
        picks.append((f, fresh))
        covered |= match[f]
    every = match.values() if isinstance(match, dict) else match
    return picks, set().union(*every) - covered


class Infeasible(ValueError):
    pass


def least_picks(net: Network, cust_node, fac_node, cap) -> dict[int, int]:
    """For each component with customers the fewest candidates whose capacities hold them."""
    comp = net.components()
    need: dict[int, int] = {}
    for n in cust_node:
        need[int(comp[n])] = need.get(int(comp[n]), 0) + 1
    caps: dict[int, list[int]] = {}
    for n, c in zip(fac_node, cap, strict=True):
        caps.setdefault(int(comp[n]), []).append(c)
    out = {}
    for g, m in need.items():
        total = picks = 0
        for c in sorted(caps.get(g, ()), reverse=True):
            if total >= m:
                break
            total, picks = total + c, picks + 1
        if total < m:
            raise Infeasible(f"component of node {net.names[g]} has {m} customers and room for {total}")
        out[g] = picks
    return out


def fill_to_k(net: Network, cust_node, fac_node, streams, picked: list[int], k: int, rule: str = "farthest", attempts=None) -> list[int]:
    """Candidates added until k are held: the customer farthest from the picks gets its nearest unused candidate."""
    used, added = set(picked), []
    if len(used) >= min(k, len(fac_node)) or not cust_node:
        rest = [f for f in range(len(fac_node)) if f not in used]
        return rest[: max(0, k - len(used))] if not cust_node else []
    near = net.distances([fac_node[f] for f in picked], backward=True)
    stuck, free = set(), np.ones(len(cust_node), bool)
    wide = isinstance(near, np.ndarray)
    while len(used) < min(k, len(fac_node)):
        best = None
        if wide and free.any():
            far = near[cust_node]
            if rule != "farthest":
                asked = np.where(free, attempts, -1)
                far = np.where(asked == asked.max(), far, -1)
            best = (None, int(np.argmax(np.where(free, far, -1))))  # the first of those farthest
        for c, n in () if wide else enumerate(cust_node):
            if c in stuck:
                continue
            key = (near[n], -c) if rule == "farthest" else (attempts[c], near[n], -c)
            if best is None or key > best[0]:
                best = (key, c)
        if best is None:  # every component with customers is used up
            rest = [f for f in range(len(fac_node)) if f not in used]
            take = rest[: min(k, len(fac_node)) - len(used)]
            return added + take
        c, i = best[1], 0
        while (got := streams[c].get(i)) is not None and got[1] in used:
            i += 1
        if got is None:
            stuck.add(c)
            free[c] = False
            continue
        used.add(got[1])
        added.append(got[1])
        near = net.distances([fac_node[got[1]]], backward=True, known=near)
    return added


def repair(comp_of_fac: list[int], cap: list[int], need: dict[int, int], kg: dict[int, int], picked: list[int], rule: str = "guarded", log: list | None = None) -> list[int]:
    """Swap picks between components until each holds capacity for its customers.

    guarded: a component short of picks takes one from the richest of those above their least number, otherwise swaps inside;
    plain: always from the richest to the poorest, stopped (and then guarded) when a state comes back or the donor has none.
    """
    have: dict[int, set] = {g: set() for g in set(comp_of_fac) | set(need)}
    for f in picked:
        have[comp_of_fac[f]].add(f)
    by_comp: dict[int, list[int]] = {}
    for f, g in enumerate(comp_of_fac):
        by_comp.setdefault(g, []).append(f)
    surplus = {g: sum(cap[f] for f in fs) - need.get(g, 0) for g, fs in have.items()}
    seen: set = set()
    while min(surplus.values(), default=0) < 0:
        poor = min(surplus, key=lambda g: (surplus[g], g))
        unused = [f for f in by_comp.get(poor, ()) if f not in have[poor]]
        state = frozenset(f for fs in have.values() for f in fs)
        if rule == "plain":
            rich = max(surplus, key=lambda g: (surplus[g], -g))
            if state in seen or not have[rich] or not unused:
                rule = "guarded"
                if log is not None:
                    log.append("fallback")
                continue
            seen.add(state)
            out = min(have[rich], key=lambda f: (cap[f], f))
        else:
            out = None
            if len(have[poor]) < kg.get(poor, 0):
                donors = [g for g in have if g != poor and len(have[g]) > kg.get(g, 0)]
                if donors:
                    rich = max(donors, key=lambda g: (surplus[g], -g))
                    out = min(have[rich], key=lambda f: (cap[f], f))
            if out is None:
                rich = poor
                out = min(have[poor], key=lambda f: (cap[f], f), default=None)
            if out is None or not unused:
                raise Infeasible("repair has nothing to swap")
        new = max(unused, key=lambda f: (cap[f], -f))
        have[rich].discard(out)
        have[poor].add(new)
        surplus[rich] -= cap[out]
        surplus[poor] += cap[new]
        if log is not None:
            log.append((out, new))
    return [f for f in picked if f in have[comp_of_fac[f]]] + [f for g in sorted(have) for f in sorted(have[g]) if f not in picked]


class Problem:
    """One instance in positions: customers, candidates and capacities over a network."""

    def __init__(self, src, dst, w, cust, cust_node, fac, fac_node, cap, k: int, spend: bool = False):
        order = np.argsort(np.asarray(cust, np.int64), kind="stable")
        self.cust = np.asarray(cust, np.int64)[order]
        forder = np.argsort(np.asarray(fac, np.int64), kind="stable")
        self.fac = np.asarray(fac, np.int64)[forder]
        cnode, fnode = np.asarray(cust_node, np.int64)[order], np.asarray(fac_node, np.int64)[forder]
        if len(np.unique(fnode)) != len(fnode):
            raise ValueError("a node holds two candidates")
        self.net = Network(src, dst, w, np.concatenate([cnode, fnode]), spend)
        self.cust_node, self.fac_node = self.net.at(cnode).tolist(), self.net.at(fnode).tolist()
        self.cap = np.asarray(cap, np.int64)[forder].tolist()
        self.k = min(int(k), len(self.fac))
        self.shared: dict = {}

    def matcher(self, pruning="local", method="exact") -> Matcher:
        return Matcher(self.net, self.cust_node, self.fac_node, self.cap, pruning, self.shared, method)

    def least(self) -> dict[int, int]:
        kg = least_picks(self.net, self.cust_node, self.fac_node, self.cap)
        if sum(kg.values()) > self.k:
            raise Infeasible(f"needs {sum(kg.values())} candidates, k is {self.k}")
        return kg

    def leave_out(self) -> int:
        """Drop the customers for whom their component has no room (the last ones by id), whom no choice can place; how many."""
        comp, room, kept = self.net.components(), {}, []
        for n, c in zip(self.fac_node, self.cap, strict=True):
            room[int(comp[n])] = room.get(int(comp[n]), 0) + c
        for c, n in enumerate(self.cust_node):
            if room.get(int(comp[n]), 0):
                room[int(comp[n])] -= 1
                kept.append(c)
        lost = len(self.cust_node) - len(kept)
        self.cust, self.cust_node = self.cust[kept], [self.cust_node[c] for c in kept]
        return lost

    def turn(self, seed: int) -> list[int]:
        """Customers in random (repeatable) order."""
        return sorted(range(len(self.cust_node)), key=lambda c: (mix_py(int(self.cust[c]), seed), c))

    def assign_to(self, picks: list[int], final: str = "exact", seed: int = 0, dist: np.ndarray | None = None) -> tuple[list[tuple[int, int, int]], Matcher, list[int]]:
        """Unit-demand assignment to the picks: rows (customer, candidate, distance), the matcher, unplaced customers.

        greedy: in random order, each customer to its nearest pick with room; exact where that leaves somebody out.
        dist: the distance matrix, where it is known; nothing is searched then.
        """
        known = None
        if dist is not None:
            known = {n: Known(sorted((d, i) for i, d in enumerate(dist[c, picks].tolist()) if d >= 0)) for c, n in enumerate(self.cust_node)}
        m = Matcher(self.net, self.cust_node, [self.fac_node[f] for f in picks], [self.cap[f] for f in picks], streams=known, method=final)
        order = self.turn(seed) if final == "greedy" else range(len(self.cust_node))
        lost = [c for c in order if not m.match_one(c)]
        if lost and final == "greedy":
            return self.assign_to(picks, dist=dist)
        return [(c, picks[f], m.weight[c][f]) for c, fs in enumerate(m.held) for f in fs], m, lost

    def finish(self, picks: list[tuple[int, int, str]], rule: str = "guarded", check: bool = True, final: str = "exact", seed: int = 0, dist: np.ndarray | None = None):
        """Repair if a component is short, then the final assignment: (picks, assignment, certificate gap)."""
        comp = self.net.components()
        need: dict[int, int] = {}
        for n in self.cust_node:
            need[int(comp[n])] = need.get(int(comp[n]), 0) + 1
        comp_of_fac = [int(comp[n]) for n in self.fac_node]
        room: dict[int, int] = {}
        for f, _, _ in picks:
            room[comp_of_fac[f]] = room.get(comp_of_fac[f], 0) + self.cap[f]
        if any(room.get(g, 0) < n for g, n in need.items()):
            kept = repair(comp_of_fac, self.cap, need, self.least(), [f for f, _, _ in picks], rule)
            was = {f: (g, o) for f, g, o in picks}
            picks = [(f, *was.get(f, (0, "repair"))) for f in kept]
        rows, m, lost = self.assign_to([f for f, _, _ in picks], final, seed, dist)
        if lost and check:
            raise Infeasible(f"{len(lost)} customers cannot be placed")
        return picks, rows, m.certificate() if not lost and m.method == "exact" else -1

    # ---------------------------------------------------------------- the main method and its plain sibling
    def grow_and_cover(self, growth="selective", tie="recency", pruning="local", matcher="exact", fill_rule="farthest", repair_rule="guarded", max_rounds=None, order=None, incremental=True, seed=0, final="exact", rounds_log=None, max_work=None):
        """Selection by growing demands: returns (picks, assignment, trace rows, facts).

        max_work bounds the places that matching searches settle: growth ends there, and the best picks so far are topped up,
        repaired and assigned as always (fact `stopped` is 1).  Counted work, not time, so that results repeat.
        """
        if growth not in ("selective", "all") or tie not in ("recency", "arbitrary") or fill_rule not in ("farthest", "most_attempts"):
            raise ValueError("unknown option")
        mcount = len(self.cust_node)
        if mcount:
            self.least()
        columns = matcher == "greedy" and not max_work and mcount <= 64 * WORDS
        if columns:
            streams = streams_of(self.net, self.cust_node, {n: f for f, n in enumerate(self.fac_node)}, self.shared)
            m = Turns(streams, self.cap, self.turn(seed), incremental, order, tie)
        else:
            m = self.matcher(pruning, matcher)
            if matcher == "exact" and mcount <= 64 * WORDS:
                m.rows = Rows(mcount, order, tie)
        demand, exhausted = [1] * mcount, m.exhausted if columns else [False] * mcount
        last_pick: dict[int, int] = {}
        trace, picks, uncovered, it, saw, moved, units = [], [], set(), 0, 0, 0, 0
        turn = self.turn(seed) if matcher == "greedy" else range(mcount)
        best, stopped = None, False
        while mcount:
            it += 1
            began = time.perf_counter()
            if columns:
                m.grow(demand)
            elif matcher == "greedy" and not incremental:
                m.restart()
                exhausted = [False] * mcount
            for c in turn if not columns else ():
                while len(m.held[c]) < demand[c] and not exhausted[c]:
                    if max_work and m.work > max_work:
                        stopped = True
                        break
                    if not m.match_one(c):
                        exhausted[c] = True
            middle = time.perf_counter()
            if columns or m.rows is not None:
                picks, uncovered = (m if columns else m.rows).cover(self.k, it)
            else:
                picks, uncovered = greedy_cover(m.load, self.k, last_pick, order, tie)
                uncovered |= {c for c in range(mcount) if not m.held[c]}
            for f, _ in picks:
                last_pick[f] = it
            if rounds_log is not None:
                rounds_log.append(([int(self.fac[f]) for f, _ in picks], sorted(int(self.cust[c]) for c in uncovered)))
            trace.append((it, mcount - len(uncovered), len(uncovered), m.pairs - saw, m.rewired - moved, m.pairs, m.augmentations - units, int((middle - began) * 1e6), int((time.perf_counter() - middle) * 1e6)))
            saw, moved, units = m.pairs, m.rewired, m.augmentations
            if best is None or len(uncovered) < best[0]:
                best = (len(uncovered), picks)
            if not uncovered or stopped or (max_rounds and it >= max_rounds):
                break
            grow = [c for c in (uncovered if growth == "selective" else range(mcount)) if not exhausted[c] and m.streams[c].get(demand[c]) is not None]
            if not any(c in uncovered for c in grow):
                break
            for c in grow:
                demand[c] += 1
        if uncovered and best is not None:
            picks = best[1]
        chosen = [(f, g, "cover") for f, g in picks]
        fill = fill_to_k(self.net, self.cust_node, self.fac_node, m.streams, [f for f, _ in picks], self.k, fill_rule, demand)
        chosen += [(f, 0, "fill") for f in fill]
        chosen, rows, gap = self.finish(chosen, repair_rule, final=final, seed=seed)
        facts = {"rounds": it, "pairs": m.pairs, "all_pairs": mcount * len(self.fac), "searches": m.searches, "augmentations": m.augmentations, "rewired": m.rewired, "uncovered": len(uncovered), "stopped": int(stopped), "matching_gap": m.certificate() if matcher == "exact" and pruning != "global" else 0, "final_gap": gap}
        return chosen, rows, trace, facts

    def greedy_fill(self, seed=7, incremental=False, max_rounds=None, final="greedy", max_work=None):
        """The main loop without rewiring: matches rebuilt every round (or only added to), assignment by turns."""
        return self.grow_and_cover(matcher="greedy", seed=seed, incremental=incremental, max_rounds=max_rounds, final=final, max_work=max_work)

    def distance_matrix(self) -> np.ndarray:
        """Customers by candidates; -1: out of reach."""
        nodes, at = np.unique(np.array(self.cust_node, np.int64), return_inverse=True)
        if self.net.n > WIDE and len(self.fac_node) < len(nodes):
            return self.net.between(self.fac_node, nodes, backward=True).T[at]
        return self.net.between(nodes.tolist(), self.fac_node)[at]

    def influence(self):
        """k picks, each the candidate that is nearer than the nearest pick for most customers (ties: less distance, then id)."""
        nodes, times = np.unique(np.array(self.cust_node, np.int64), return_counts=True)  # customers of one node share a row
        if self.net.n > WIDE and len(self.fac_node) < len(nodes):
            d = self.net.between(self.fac_node, nodes, backward=True, narrow=True).T
        else:
            d = self.net.between(nodes.tolist(), self.fac_node, narrow=True)
        near = np.full(len(nodes), np.iinfo(np.int64).max, np.int64)
        picks, free = [], np.ones(len(self.fac), bool)
        count, total = np.zeros(len(self.fac), np.int64), np.zeros(len(self.fac), np.int64)
        some = max(1, AHEAD // max(1, len(nodes)))  # candidates at once
        while len(picks) < self.k:
            for lo in range(0, len(free), some):
                part = d[:, lo : lo + some]
                inside = (part >= 0) & (part < near[:, None])
                count[lo : lo + some] = times @ inside
                total[lo : lo + some] = times @ np.where(inside, part, 0)
            count[~free] = -1
            best = np.flatnonzero(count == count.max())
            best = int(best[np.argmin(total[best])])  # the least of those with the least total
            picks.append((best, int(max(count[best], 0)), "influence"))
            free[best] = False
            reach = d[:, best] >= 0
            near[reach] = np.minimum(near, d[:, best])[reach]
        return self.finish(picks)

    def random(self, seed=3, dist: np.ndarray | None = None):
        order = sorted(range(len(self.fac)), key=lambda f: (mix_py(int(self.fac[f]), seed), f))
        return self.finish([(f, 0, "random") for f in order[: self.k]], dist=dist)

    def average_first(self, **options):
        """Select with everybody at the mean capacity (rounded up), then assign once with the real ones."""
        real, mean = self.cap, -(-sum(self.cap) // max(1, len(self.cap)))
        self.cap = [mean] * len(real)
        try:
            picks, _, trace, facts = self.grow_and_cover(**options)
        finally:
            self.cap = real
        picks, rows, gap = self.finish(picks)
        return picks, rows, trace, facts | {"final_gap": gap}

    # ---------------------------------------------------------------- exact references and bounds
    def exact(self, method="branch", time_limit: float = 60.0):
        """The optimum (picks, assignment, objective), or None where the time limit ends the search."""
        until, best = time.perf_counter() + time_limit, None
        d = self.distance_matrix()
        far = np.where(d < 0, np.iinfo(np.int64).max // 4, d)
        ell = len(self.fac)
        if method == "enumerate":
            for subset in combinations(range(ell), self.k):
                if time.perf_counter() > until:
                    return None
                rows, _, lost = self.assign_to(list(subset))
                cost = sum(r[2] for r in rows)
                if not lost and (best is None or cost < best[2]):
                    best = (list(subset), rows, cost)
            return best
        need = len(self.cust_node)
        try:
            picks, rows, _, _ = self.grow_and_cover(max_work=100_000)
            best = ([f for f, _, _ in picks], rows, sum(r[2] for r in rows))
        except Infeasible:
            pass
        todo = [([], 0)]
        while todo:
            if time.perf_counter() > until:
                return None
            inside, at = todo.pop()
            left = self.k - len(inside)
            open_ = inside + list(range(at, ell))
            if not open_ or (far[:, open_].min(1) >= np.iinfo(np.int64).max // 4).any():
                continue
            caps = sum(self.cap[f] for f in inside) + sum(sorted((self.cap[f] for f in range(at, ell)), reverse=True)[:left])
            if caps < need or (best is not None and int(far[:, open_].min(1).sum()) >= best[2]):
                continue
            if left and len(open_) > self.k:
                rows, _, lost = self.assign_to(open_)  # all still possible candidates together: a lower bound
                if lost or (best is not None and sum(r[2] for r in rows) >= best[2]):
                    continue
                used = {r[1] for r in rows}
                if len(used | set(inside)) <= self.k:
                    best = (sorted(used | set(inside)), rows, sum(r[2] for r in rows))
                    continue
                todo += [(inside, at + 1), (inside + [at], at + 1)]
                continue
            rows, _, lost = self.assign_to(open_ if len(open_) <= self.k else inside)
            cost = sum(r[2] for r in rows)
            if not lost and (best is None or cost < best[2]):
                best = (open_ if len(open_) <= self.k else inside, rows, cost)
        return best

    def nearest_bound(self, nodes=()) -> int:
        """Sum of nearest distances: no assignment can cost less.  `nodes`: of all candidates, where the instance has some of them."""
        places = self.fac_node
        if len(nodes):
            places = np.minimum(self.net.at(nodes), self.net.n - 1)
            places = places[self.net.names[places] == nodes].tolist()  # others have no arc and are no customer's
        fac_at = {x: f for f, x in enumerate(places)}
        return sum((got := Stream(self.net, n, fac_at).get(0)) and got[0] or 0 for n in self.cust_node)

    def lagrange_bound(self, rounds: int = 60) -> int:
        """A lower bound from multipliers of the customers: every candidate's best savings, the k best candidates."""
        d = self.distance_matrix()
        target = sum(r[2] for r in self.random(dist=d)[1])
        d = d.astype(np.float64)
        d[d < 0] = np.inf
        cap = np.array(self.cap)
        u = np.sort(d, axis=1)[:, min(1, d.shape[1] - 1)]
        u[~np.isfinite(u)] = d.min(1)[~np.isfinite(u)]
        best, step = -np.inf, 1.0
        for _ in range(rounds):
            save = np.maximum(u[:, None] - d, 0)
            save[~np.isfinite(save)] = 0
            order = np.argsort(-save, axis=0, kind="stable")
            top = np.take_along_axis(save, order, 0)
            keep = np.arange(len(u))[:, None] < cap[None, :]
            value = (top * keep).sum(0)
            open_ = np.argsort(-value, kind="stable")[: self.k]
            bound = u.sum() - value[open_].sum()
            if bound > best:
                best = bound
            else:
                step *= 0.9
            served = np.zeros(len(u))
            for f in open_:
                who = order[: cap[f], f]
                served[who[save[who, f] > 0]] += 1
            slope = 1 - served
            if not slope.any():
                break
            u = np.maximum(u + step * max(target - bound, 1.0) / (slope**2).sum() * slope, 0)
        return int(np.floor(best + 1e-6))
