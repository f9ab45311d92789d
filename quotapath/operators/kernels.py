"""The local phase of a part: relax in distance order up to a quota, buffer what leaves the part."""

from __future__ import annotations

import heapq
import json
from collections import deque

import numpy as np
import pyarrow as pa

#: Kinds of rows that go in and out of a local phase.
STATE, MESSAGE, STATS, QUEUED, TRACE, KNOWN, SEEN = range(7)


class BucketQueue:
    """The vertices of each distance; distances in a heap, so sparse ones cost nothing.  Entries may be stale."""

    def __init__(self):
        self.lists: dict = {}
        #: What a superstep left of a distance, in order.
        self.rests: dict[object, np.ndarray] = {}
        self.order: list = []

    def push(self, d, v):
        held = self.lists.get(d)
        if held is None:
            self.lists[d] = [v]
            heapq.heappush(self.order, d)
        else:
            held.append(v)

    def least(self):
        return self.order[0] if self.order else None

    def take(self, d) -> tuple[list, np.ndarray | None]:
        """All entries of the distance ``d``, if it is the least."""
        if not self.order or self.order[0] != d:
            return [], None
        heapq.heappop(self.order)
        return self.lists.pop(d), self.rests.pop(d, None)

    def back(self, d, rest: np.ndarray):
        """Entries of ``d`` that were taken and not used."""
        if d not in self.lists:
            self.lists[d] = []
            heapq.heappush(self.order, d)
        held = self.rests.get(d)
        self.rests[d] = rest if held is None else np.union1d(held, rest)


class HeapQueue:
    """A binary heap with stale entries: for weights that are no integers."""

    def __init__(self):
        self.heap: list = []

    def push(self, d, v):
        heapq.heappush(self.heap, (d, v))

    def least(self):
        return self.heap[0][0] if self.heap else None

    def take(self, d) -> tuple[list, None]:
        out = []
        while self.heap and self.heap[0][0] == d:
            out.append(heapq.heappop(self.heap)[1])
        return out, None

    def back(self, d, rest):
        for v in rest.tolist() if isinstance(rest, np.ndarray) else rest:
            self.push(d, v)


class FifoQueue:
    """No order but that of arrival."""

    def __init__(self):
        self.items: deque = deque()

    def push(self, d, v):
        self.items.append((d, v))

    def pop(self):
        return self.items.popleft() if self.items else None


QUEUES = {"bucket": BucketQueue, "heap": HeapQueue, "unordered": FifoQueue}


#: A packed part: one row of arrays, of about 6 bytes an edge.  to: a target's place in the part's ids or, below zero, its place
#: (-1 - to) among the far ones, the targets on other parts by home and id; kind: the type of the weights, as narrow as they allow.
PACKED = "part int, slot int, edges long, ids binary, first binary, to binary, far binary, home binary, w binary, kind string"


def pack(slots: list[int], value: np.dtype):
    """(edges, owners) of one part -> its row of arrays: edges by source, lightest first."""

    def kernel(key, edges: pa.Table, owners: pa.Table) -> pa.Table:
        part = key[0].as_py()
        src, dst, w, home = (edges.column(c).to_numpy() for c in ("src", "dst", "w", "dst_part"))
        n = len(src)
        if value == np.int64:
            w = w.astype(np.min_scalar_type(int(w.max(initial=0))) if w.min(initial=0) >= 0 else value)
        else:
            w = w.astype(value)
        order = np.lexsort((dst, w, src))
        w, src = w[order], src[order]
        own = src[np.append(True, src[1:] != src[:-1])] if n else src
        ids = np.unique(np.concatenate((owners.column("id").to_numpy(), own))).astype(np.int64)
        first = np.searchsorted(src, np.append(ids, np.iinfo(np.int64).max)).astype(np.int64)
        del src, own
        dst, home = dst[order], home[order]
        del order
        to = np.empty(n, np.int32)
        for k in range(0, n, 1 << 20):
            to[k : k + (1 << 20)] = np.searchsorted(ids, dst[k : k + (1 << 20)])
        away = np.flatnonzero(home != part)
        dst, home = dst[away], home[away]
        by = np.lexsort((dst, home))
        dst, home = dst[by], home[by]
        head = np.append(True, (dst[1:] != dst[:-1]) | (home[1:] != home[:-1])) if len(by) else np.zeros(0, bool)
        to[away[by]] = -np.cumsum(head)
        arrays = (ids, first, to, dst[head].astype(np.int64), home[head].astype(np.int32), w)
        del by, away, dst, home, head
        pa.default_memory_pool().release_unused()  # the worker stays, beside those that solve
        return pa.table(
            [pa.array([part], pa.int32()), pa.array([slots[part]], pa.int32()), pa.array([n], pa.int64()), *(pa.array([x.tobytes()], pa.binary()) for x in arrays), pa.array([w.dtype.str], pa.string())],
            names=["part", "slot", "edges", "ids", "first", "to", "far", "home", "w", "kind"],
        )

    return kernel


class Adjacency:
    """A packed part, read in place: only the edges that are used become numbers of Python or of full width."""

    def __init__(self, t: pa.Table, value: np.dtype):
        read = lambda c, kind: np.frombuffer(t.column(c)[0].as_buffer(), kind)
        self.part, self.ids, self.value = t.column("part")[0].as_py(), read("ids", np.int64), value
        self.first, self.to, self.w = read("first", np.int64), read("to", np.int32), read("w", np.dtype(t.column("kind")[0].as_py()))
        self.far, self.home = read("far", np.int64), read("home", np.int32)
        self.unreached = np.iinfo(np.int64).max if value == np.int64 else np.inf

    def places(self, ids: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ids, ids)


#: Edges of vertices of one distance from which they are relaxed as arrays; fewer go one by one.
AS_ARRAYS = 48


class LocalPhase:
    """One source's vertices on one part; vertices go by their places in the part's ids.

    The order is by distance, then place; what an edge of weight 0 activates comes after the vertices of its distance that
    were active before.  The queue stays from one superstep to the next, so a superstep costs what it uses, not what is active.
    """

    def __init__(self, adjacency: Adjacency, queue: str):
        self.adj = adjacency
        self.dist = np.full(len(adjacency.ids), adjacency.unreached, adjacency.value)
        self.active = np.zeros(len(adjacency.ids), bool)
        self.n_active = 0
        self.cursor: dict = {}
        #: What was not sent yet, for each other part: least candidates by vertex, and a heap of (candidate, vertex) that may hold worse ones too.
        self.held: dict[int, tuple[dict, list]] = {}
        self.kind = queue
        self.queue = QUEUES[queue]()
        self._wait(np.zeros(0, np.int64))
        self.begin()

    def begin(self):
        """A new superstep."""
        #: What leaves the part: places among the far ones, and candidates, one by one and as arrays.
        self.out: tuple[list, list] = ([], [])
        self.outs: list[tuple[np.ndarray, np.ndarray]] = []
        self.remote = 0
        self.used = 0
        self.trace: list = []

    def _wait(self, places: np.ndarray):
        """Active vertices that a superstep begins with, in order: queued when their distance comes up."""
        d = self.dist[places]
        order = np.lexsort((places, d))
        self.waiting, self.waits, self.next = places[order], d[order], 0

    def load(self, active: np.ndarray, dist: np.ndarray, cursors: np.ndarray):
        self.dist = dist.copy()
        self.active[:] = False
        self.active[active] = True
        self.n_active = len(active)
        self.cursor = dict(cursors.reshape(-1, 2).tolist())
        self.queue = QUEUES[self.kind]()
        places = active.astype(np.int64)
        self._wait(places[~np.isin(places, list(self.cursor))] if self.cursor else places)

    def receive(self, ids: np.ndarray, cands: np.ndarray):
        """Candidates from elsewhere; a distance that drops makes a half-done vertex start again."""
        at = self.adj.places(ids)
        lower = cands < self.dist[at]
        self._lower(at[lower], cands[lower])

    def _lower(self, at: np.ndarray, cands: np.ndarray):
        if not len(at):
            return
        np.minimum.at(self.dist, at, cands)
        at = np.unique(at)
        self.n_active += len(at) - int(np.count_nonzero(self.active[at]))
        self.active[at] = True
        places = at.tolist()
        if self.cursor:
            for v in self.cursor.keys() & set(places):
                del self.cursor[v]
        if self.kind != "unordered":
            push = self.queue.push
            for d, v in zip(self.dist[at].tolist(), places, strict=True):
                push(d, v)

    def buffer(self, home: int, ids: np.ndarray, cands: np.ndarray):
        self._hold([home] * len(ids), ids.tolist(), cands.tolist())

    def _hold(self, homes: list, ids: list, cands: list):
        last, best, heap, push = None, {}, [], heapq.heappush
        for home, v, c in zip(homes, ids, cands, strict=True):
            if home != last:
                last, (best, heap) = home, self.held.setdefault(home, ({}, []))
            if v not in best or c < best[v]:
                best[v] = c
                push(heap, (c, v))

    def _least(self):
        """The least distance that is queued or waits; its entries may be stale."""
        d = self.queue.least()
        if self.next < len(self.waits):
            w = self.waits[self.next].item()
            return w if d is None or w < d else d
        return d

    def _take(self, d):
        """The active vertices of the distance ``d`` in order of their places, without those half done."""
        new, rest = self.queue.take(d)
        some = [] if rest is None else [rest]
        if self.next < len(self.waits) and self.waits[self.next] == d:
            end = self.next + int(np.searchsorted(self.waits[self.next :], d, "right"))
            some.append(self.waiting[self.next : end])
            self.next = end
        dist, active, cursor = self.dist, self.active, self.cursor
        if not some and len(new) <= 8:
            if len(new) > 1:
                new = sorted(set(new))
            return [v for v in new if active[v] and dist[v] == d and v not in cursor]
        at = np.concatenate((*some, np.array(new, np.int64)))
        at.sort(kind="stable")  # mostly in order
        at = at[np.append(True, at[1:] != at[:-1])] if len(at) else at
        at = at[active[at] & (dist[at] == d)]
        return at[~np.isin(at, list(cursor))] if cursor else at

    def least(self):
        """The least distance of an active vertex."""
        if not self.n_active:
            return None
        if self.kind == "unordered":
            return self.dist[self.active].min().item()
        half = min((self.dist[v].item() for v in self.cursor), default=None)
        while (d := self._least()) is not None and (half is None or d < half):
            at = self._take(d)
            if len(at):
                if isinstance(at, list):
                    for v in at:
                        self.queue.push(d, v)
                else:
                    self.queue.back(d, at)
                return d
        return half

    def run(self, quota: float, trace: bool) -> None:
        if self.kind == "unordered":
            return self._by_arrival(quota, trace)
        cursor, push, take, kept = self.cursor, self.queue.push, self._take, self.trace.append
        dist, active, first, to, w = (memoryview(x) for x in (self.dist, self.active, self.adj.first, self.adj.to, self.adj.w))
        far, send = self.out[0].append, self.out[1].append
        halves = deque(sorted(cursor))
        while self.used < quota:
            if halves:  # what the last superstep left half done comes first
                u = halves.popleft()
                if u not in cursor:  # its distance dropped, so it is queued again
                    continue
                d, at = dist[u], [u]
            else:
                d = self._least()
                if d is None:
                    break
                at = take(d)
            if not (isinstance(at, list) and (len(at) == 1 or sum([first[u + 1] - first[u] for u in at]) < AS_ARRAYS)):
                if len(at):
                    at = np.array(at, np.int64)
                    done = self._as_arrays(d, at, quota, trace)
                    if done < len(at):
                        self.queue.back(d, at[done:])
                continue
            for u in at:  # all of one distance
                if self.used >= quota:
                    push(d, u)
                    continue
                a, b = first[u], first[u + 1]
                if b - a >= AS_ARRAYS:
                    self._as_arrays(d, np.array([u]), quota, trace)
                    continue
                a0 = a + cursor[u] if u in cursor else a
                end = b if b - a0 <= quota - self.used else int(a0 + quota - self.used)
                for v, x in zip(to[a0:end].tolist(), w[a0:end].tolist(), strict=True):
                    c = d + x
                    if v < 0:
                        far(-1 - v)
                        send(c)
                    elif c < dist[v]:
                        dist[v] = c
                        if not active[v]:
                            active[v] = True
                            self.n_active += 1
                        if cursor:
                            cursor.pop(v, None)
                        push(c, v)
                self.used += end - a0
                if trace:  # every visit, with the edges that it used
                    kept((u, d, end - a0))
                if end < b:
                    cursor[u] = end - a
                else:
                    active[u] = False
                    self.n_active -= 1
                    cursor.pop(u, None)

    def _as_arrays(self, d, at: np.ndarray, quota: float, trace: bool) -> int:
        """Relax the vertices ``at``, all of distance ``d``, until the quota is used: how many were begun.  Vertices of one
        distance do not lower each other, so many edges go at once."""
        adj, cursor = self.adj, self.cursor
        done = 0
        while done < len(at) and self.used < quota:
            left = min(quota - self.used, 1 << 20)
            who = at[done : done + int(left * 2 * len(adj.ids) // max(1, len(adj.to))) + 16]
            a, b = adj.first[who], adj.first[who + 1]
            if cursor and len(at) == 1:
                a = a + cursor.get(int(at[0]), 0)
            n = b - a
            upto = np.cumsum(n)
            k = int(np.searchsorted(upto, left))
            if k < len(who):  # the quota, or enough for one go, ends with this one
                who, a, b, n, upto = who[: k + 1], a[: k + 1], b[: k + 1], n[: k + 1].copy(), upto[: k + 1].copy()
                n[k] -= upto[k] - left
                upto[k] = left
            total = int(upto[-1])
            e = np.arange(total) + np.repeat(a - (upto - n), n)
            to, c = adj.to[e], adj.w[e].astype(adj.value) + d
            here = to >= 0
            away = ~here
            self.outs.append((-1 - to[away], c[away]))
            to, c = to[here], c[here]
            lower = c < self.dist[to]
            half = int(a[-1] + n[-1]) < int(b[-1])
            whole = who[:-1] if half else who
            self.active[whole] = False
            self.n_active -= len(whole)
            if cursor and len(at) == 1:
                cursor.pop(int(at[0]), None)
            self._lower(to[lower], c[lower])
            if trace:
                self.trace += zip(who.tolist(), [d] * len(who), n.tolist(), strict=True)
            self.used += total
            done += len(whole)
            if half:
                u = int(who[-1])
                cursor[u] = int(a[-1] + n[-1] - adj.first[u])
                if self.used >= quota:
                    return done + 1
                at, done = np.array([u]), 0 if done + 1 == len(at) else done  # only without a quota: a vertex of very many edges goes on
        return done

    def _by_arrival(self, quota: float, trace: bool) -> None:
        """Without an order of distances: vertices that are active at the beginning go by place, later ones as they come."""
        adj, dist, active, cursor = self.adj, memoryview(self.dist), memoryview(self.active), self.cursor
        first, (to, cands) = memoryview(adj.first), self.out
        self.queue = FifoQueue()
        push, pop = self.queue.push, self.queue.pop
        halves = sorted(cursor)
        for u in (*halves, *(v for v in np.flatnonzero(self.active).tolist() if v not in cursor)):
            push(dist[u], u)
        while self.used < quota and (got := pop()) is not None:
            d, u = got
            if not active[u] or dist[u] != d:
                continue
            a, b = first[u], first[u + 1]
            a0 = a + cursor.get(u, 0)
            end = int(min(b, a0 + quota - self.used))
            for v, x in zip(adj.to[a0:end].tolist(), adj.w[a0:end].tolist(), strict=True):
                c = d + x
                if v < 0:
                    to.append(-1 - v)
                    cands.append(c)
                elif c < dist[v]:
                    dist[v] = c
                    self.n_active += not active[v]
                    active[v] = True
                    cursor.pop(v, None)
                    push(c, v)
            self.used += end - a0
            if trace:
                self.trace.append((u, d, end - a0))
            if end < b:
                cursor[u] = end - a
            else:
                active[u] = False
                self.n_active -= 1
                cursor.pop(u, None)

    def outbox(self, cap: int | None, parts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(home, ids, least candidates) by home, for each nearest first, at most ``cap``; the rest stays held."""
        adj = self.adj
        far = np.concatenate((*(x for x, _ in self.outs), np.array(self.out[0], np.int64)))
        c = np.concatenate((*(x for _, x in self.outs), np.array(self.out[1], adj.value)))
        #: Edges used to other parts.
        self.remote = len(far)
        if len(far) > 1:
            order = np.lexsort((c, far))
            far, c = far[order], c[order]
            head = np.append(True, far[1:] != far[:-1])
            far, c = far[head], c[head]
            order = np.lexsort((far, c, adj.home[far]))  # far ones are in order of home, then id
            far, c = far[order], c[order]
        home, ids = adj.home[far], adj.far[far]
        if cap is None or not (self.held or (len(ids) > cap and np.bincount(home, minlength=parts).max() > cap)):
            return home, ids, c
        count = np.bincount(home, minlength=parts)
        slow = count > cap
        slow[list(self.held)] = True
        now = slow[home]
        self._hold(home[now].tolist(), ids[now].tolist(), c[now].tolist())
        homes, names, cands = [], [], []
        for box in sorted(self.held):
            best, heap = self.held[box]
            room = cap
            while best and room:
                x, v = heapq.heappop(heap)
                if best.get(v) == x:
                    del best[v]
                    names.append(v)
                    cands.append(x)
                    room -= 1
            homes += [box] * (cap - room)
            if not best:
                del self.held[box]
        late = (np.array(homes, np.int32), np.array(names, np.int64), np.array(cands, adj.value))
        home, ids, c = (np.concatenate((x[~now], y)) for x, y in zip((home, ids, c), late, strict=True))
        order = np.argsort(home, kind="stable")
        return home[order], ids[order], c[order]

    def left(self, home: int) -> tuple[int, object]:
        """How many messages to a part are held back, and their least candidate."""
        best, heap = self.held[home]
        while best.get(heap[0][1]) != heap[0][0]:
            heapq.heappop(heap)
        return len(best), heap[0][0]


def step_schema(kind: str) -> str:
    """Rows of a superstep's table: a part's state, what it sends to or holds back for each other part, and
    its counts, each one row of arrays.  n: active vertices, or messages; least: of their distances."""
    return f"kind int, part int, slot int, source long, peer int, ids binary, dists binary, extra binary, n long, used long, local long, remote long, least {kind}, mark {kind}"


#: Columns of a superstep's table after ``kind``.
_NAMES = ["kind", "part", "slot", "source", "peer", "ids", "dists", "extra", "n", "used", "local", "remote", "least", "mark"]


def _table(rows: list[tuple], value: np.dtype) -> pa.Table:
    number = pa.int64() if value == np.int64 else pa.float64()
    kinds = [pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), number, number]
    cols = zip(*rows, strict=True) if rows else [[]] * len(_NAMES)
    return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=_NAMES)


class Part:
    """All sources' vertices on one part; what is known stays in memory from one superstep to the next."""

    def __init__(self, adjacency: Adjacency, slots: list[int], quota: int | None, queue: str, send_cap: float | None, trace: bool, target: int | None):
        self.adj, self.slots, self.queue, self.trace, self.target = adjacency, slots, queue, trace, target
        self.limit = float("inf") if quota is None else quota
        self.cap = None if send_cap is None or quota is None else max(1, int(send_cap * quota / len(slots)))
        self.phases: dict[int, LocalPhase] = {}
        #: Active vertices, messages held back, the least distance of both, and the target's distance.
        self.active, self.queued, self.least, self.late, self.mark = 0, 0, None, None, None

    def take(self, rows: list[tuple]):
        """Rows of (kind, source, peer, ids, dists, extra)."""
        mail: dict[int, list[tuple]] = {}
        for kind, source, peer, ids, dists, extra in sorted(rows, key=lambda r: (r[0] not in (STATE, KNOWN), r[0], r[1], r[2])):  # states before messages
            phase = self.phase(source)
            dists = np.frombuffer(dists, self.adj.value)
            if kind == STATE:
                phase.load(np.frombuffer(ids, np.int32), dists, np.frombuffer(extra, np.int64))
            elif kind == KNOWN:
                phase.dist[self.adj.places(np.frombuffer(ids, np.int64))] = dists
            elif kind == MESSAGE:
                mail.setdefault(source, []).append((np.frombuffer(ids, np.int64), dists))
            else:
                phase.buffer(peer, np.frombuffer(ids, np.int64), dists)
        for source, got in mail.items():
            self.phases[source].receive(*(np.concatenate(x) for x in zip(*got, strict=True)))

    def phase(self, source: int) -> LocalPhase:
        found = self.phases.get(source)
        if found is None:
            found = self.phases[source] = LocalPhase(self.adj, self.queue)
        return found

    def turn(self) -> tuple[list[tuple], list[tuple]]:
        """A superstep: what is counted, and what is sent as (source, homes, ids, candidates)."""
        out: list[tuple] = []
        mail: list[tuple] = []
        part, slots, cap, none = self.adj.part, self.slots, self.cap, b""
        self.active, self.queued, self.least, self.late = 0, 0, None, None
        for source in sorted(self.phases):
            p = self.phases[source]
            p.run(self.limit, self.trace)
            sent = 0
            home, ids, c = p.outbox(cap, len(slots))
            if len(ids):
                sent = len(ids)
                mail.append((source, home, ids, c))
            for box in p.held:
                n, least = p.left(box)
                self.queued += n
                self.late = least if self.late is None or least < self.late else self.late
            if p.n_active:
                least = p.least()
                self.active, self.least = self.active + p.n_active, least if self.least is None else min(self.least, least)
            out.append((STATS, part, slots[part], source, -1, none, none, none, sent, p.used, p.used - p.remote, p.remote, None, None))
            if p.trace:
                u, d, degree = zip(*p.trace, strict=True)
                out.append((TRACE, part, slots[part], source, -1, self.adj.ids[list(u)].tobytes(), np.array(d, self.adj.value).tobytes(), np.array(degree, np.int64).tobytes(), len(u), 0, 0, 0, None, None))
            if self.target is not None and len(self.adj.ids):
                at = min(int(self.adj.places(np.array([self.target]))[0]), len(self.adj.ids) - 1)
                if self.adj.ids[at] == self.target and p.dist[at] != self.adj.unreached:
                    self.mark = p.dist[at]
            p.begin()
        return out, mail

    def letters(self, mail: list[tuple]) -> list[tuple]:
        """What is sent, a row for each other part."""
        out = []
        for source, home, ids, c in mail:
            cut = np.flatnonzero(np.append(True, home[1:] != home[:-1])).tolist()
            for i, j in zip(cut, [*cut[1:], len(home)], strict=True):
                to = int(home[i])
                out.append((MESSAGE, to, self.slots[to], source, self.adj.part, ids[i:j].tobytes(), c[i:j].tobytes(), b"", j - i, 0, 0, 0, c[i:j].min(), None))
        return out

    def idle(self) -> list[tuple]:
        """A superstep of a part that has nothing to do."""
        return [(STATS, self.adj.part, self.slots[self.adj.part], source, -1, b"", b"", b"", 0, 0, 0, 0, None, None) for source in sorted(self.phases)]

    def held(self) -> list[tuple]:
        """What is held back, for a superstep in another task."""
        out = []
        for source, p in sorted(self.phases.items()):
            for home, (best, _) in sorted(p.held.items()):
                ids, c = np.array(list(best), np.int64), np.array(list(best.values()), self.adj.value)
                out.append((QUEUED, self.adj.part, self.slots[self.adj.part], source, home, ids.tobytes(), c.tobytes(), b"", len(ids), 0, 0, 0, c.min(), None))
        return out

    def states(self) -> list[tuple]:
        out = []
        for source in sorted(self.phases):
            p = self.phases[source]
            active = np.flatnonzero(p.active).astype(np.int32)
            least = p.dist[active].min() if len(active) else None
            out.append((STATE, self.adj.part, self.slots[self.adj.part], source, -1, active.tobytes(), p.dist.tobytes(), np.array(sorted(p.cursor.items()), np.int64).tobytes(), len(active), 0, 0, 0, least, self.mark))
        return out


def local_quota(slots: list[int], quota: int | None, queue: str, send_cap: float | None, trace: bool, value: np.dtype, target: int | None):
    """(state, or distances known from before, and inbox; adjacency) of one part -> its new state, messages, what it holds back, and statistics."""

    def kernel(key, left: pa.Table, right: pa.Table) -> pa.Table:
        part = Part(Adjacency(right, value), slots, quota, queue, send_cap, trace, target)
        cols = [left.column(c).to_pylist() for c in ("kind", "source", "peer", "ids", "dists", "extra")]
        part.take(list(zip(*cols, strict=True)))
        rows, mail = part.turn()
        return _table(rows + part.letters(mail) + part.held() + part.states(), value)

    return kernel


def ended(seen: dict, target: int | None, max_dist) -> bool:
    """Whether a superstep's counts end the run."""
    if not seen["active"] and not seen["messages"] and not seen["queued"]:
        return True
    if max_dist is not None and seen["least"] > max_dist:
        return True
    return target is not None and seen["mark"] is not None and seen["least"] >= seen["mark"]


def all_supersteps(slots: list[int], quota: int | None, queue: str, send_cap: float | None, trace: bool, value: np.dtype, target: int | None, max_dist, max_supersteps: int | None):
    """(first rows, adjacencies) of all parts of a small graph -> the whole run in one task, superstep by superstep as between
    tasks, with each part's state in place: a SEEN row each, its other rows without what only the next superstep needs, and the last states."""

    def kernel(key, left: pa.Table, right: pa.Table) -> pa.Table:
        adjacency = (Adjacency(right.slice(i, 1), value) for i in range(right.num_rows))
        parts = {a.part: Part(a, slots, quota, queue, send_cap, trace, target) for a in adjacency}
        box: dict[int, list[tuple]] = {}
        for part, *row in zip(*(left.column(c).to_pylist() for c in ("part", "kind", "source", "peer", "ids", "dists", "extra")), strict=True):
            box.setdefault(part, []).append(tuple(row))
        inbox: dict[int, list[tuple]] = {}
        kept: list[tuple] = []
        steps: list[int] = []
        k = 0
        plain = lambda x: x.item() if isinstance(x, np.generic) else x
        while max_supersteps is None or k < max_supersteps:
            rows: list[tuple] = []
            mail: list[tuple] = []
            for name in sorted(parts):
                part = parts[name]
                if name in box:
                    part.take(box[name])
                for source, ids, c in inbox.get(name, ()):
                    part.phase(source).receive(ids, c)
                if name in box or name in inbox or part.active or part.queued:
                    counted, sent = part.turn()
                    rows += counted
                    mail += sent
                else:
                    rows += part.idle()
            box, inbox, got = {}, {}, {}
            for source in dict.fromkeys(m[0] for m in mail):
                home, ids, c = (np.concatenate(x) for x in list(zip(*(m for m in mail if m[0] == source), strict=True))[1:])
                order = np.argsort(home, kind="stable")
                home, ids, c = home[order], ids[order], c[order]
                cut = np.flatnonzero(np.append(True, home[1:] != home[:-1])).tolist()
                for i, j in zip(cut, [*cut[1:], len(home)], strict=True):
                    inbox.setdefault(int(home[i]), []).append((source, ids[i:j], c[i:j]))
                    got[int(home[i])] = got.get(int(home[i]), 0) + j - i
            total = lambda kind, c: sum(r[c] for r in rows if r[0] == kind)  # noqa: B023, E731
            least = [x for x in (*(r[12] for r in rows), *(x for p in parts.values() for x in (p.least, p.late)), *(m[3].min() for m in mail)) if x is not None]
            mark, busy = [p.mark for p in parts.values() if p.mark is not None], [r[9] for r in rows if r[0] == STATS]
            seen = {"relaxations": total(STATS, 9), "local": total(STATS, 10), "remote": total(STATS, 11), "messages": sum(got.values()), "queued": sum(p.queued for p in parts.values()), "active": sum(p.active for p in parts.values())}
            seen |= {"least": plain(min(least, default=None)), "mark": plain(max(mark, default=None)), "busiest": max(busy, default=None)}
            told = [(SEEN, -1, -1, -1, -1, json.dumps(seen).encode(), b"", b"", 0, 0, 0, 0, None, None)]
            if trace:
                told += [r for r in rows if r[0] in (STATS, TRACE)]
                told += [(MESSAGE, part, -1, -1, -1, b"", b"", b"", n, 0, 0, 0, None, None) for part, n in got.items()]
            kept += told
            steps += [k] * len(told)
            k += 1
            if ended(seen, target, max_dist):
                break
        last = [r for name in sorted(parts) for r in parts[name].states()]
        return _table(kept + last, value).append_column("superstep", pa.array(steps + [k - 1] * len(last), pa.int32()))

    return kernel


def pack_state(slots: list[int], source: int, value: np.dtype):
    """(id, dist, active) rows of one part -> what is known of it, and its active vertices as messages."""

    def kernel(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        part, active = t.column("part")[0].as_py(), t.column("active").to_numpy(zero_copy_only=False)
        ids, dist = t.column("id").to_numpy(), t.column("dist").to_numpy().astype(value)
        rows = [(kind, ids[some].tobytes(), dist[some].tobytes(), int(some.sum()) * (kind == MESSAGE)) for kind, some in ((KNOWN, ~active), (MESSAGE, active)) if some.any()]
        kind, i, d, n = zip(*rows, strict=True)
        fixed = {"part": part, "slot": slots[part], "source": source, "peer": -1, "extra": b"", "used": 0, "local": 0, "remote": 0, "least": None, "mark": None}
        own = {"kind": kind, "ids": i, "dists": d, "n": n}
        number = pa.int64() if value == np.int64 else pa.float64()
        kinds = {"ids": pa.binary(), "dists": pa.binary(), "extra": pa.binary(), "least": number, "mark": number, **dict.fromkeys(("kind", "part", "slot", "peer"), pa.int32())}
        names = ["kind", "part", "slot", "source", "peer", "ids", "dists", "extra", "n", "used", "local", "remote", "least", "mark"]
        return pa.table([pa.array(own[c] if c in own else [fixed[c]] * len(rows), kinds.get(c, pa.int64())) for c in names], names=names)

    return kernel


def unpack(value: np.dtype):
    """(states, adjacency) of one part -> (source, id, dist) of reached vertices."""
    number = pa.int64() if value == np.int64 else pa.float64()

    def kernel(key, left: pa.Table, right: pa.Table) -> pa.Table:
        adjacency = Adjacency(right, value)
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, value))]
        for source, dists in zip(left.column("source").to_pylist(), left.column("dists").to_pylist(), strict=True):
            dist = np.frombuffer(dists, value)
            at = np.flatnonzero(dist != adjacency.unreached)
            found.append((np.full(len(at), source, np.int64), adjacency.ids[at], dist[at]))
        source, ids, dist = (np.concatenate(c) for c in zip(*found, strict=True))
        return pa.table([pa.array(source), pa.array(ids), pa.array(dist, number)], names=["source", "id", "dist"])

    return kernel


def unpack_trace(value: np.dtype):
    """mapInArrow: trace rows -> one row a relaxed vertex, in order of ``seq``."""

    def run(batches):
        for part in batches:
            rows = [part.column(c).to_pylist() for c in ("superstep", "source", "part", "ids", "dists", "extra")]
            for step, source, own, ids, dists, degree in zip(*rows, strict=True):
                ids, dists, degree = np.frombuffer(ids, np.int64), np.frombuffer(dists, value), np.frombuffer(degree, np.int64)
                n = len(ids)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(n, step, np.int32)), pa.array(np.full(n, source, np.int64)), pa.array(np.full(n, own, np.int32)), pa.array(np.arange(n, dtype=np.int32)), pa.array(ids), pa.array(dists), pa.array(degree)],
                    names=["superstep", "source", "part", "seq", "id", "d_used", "degree"],
                )

    return run
