"""Array kernel: one lane of a graph that fits into one task.

Nodes are numbered 0..n-1, left nodes first; ``start``/``nbr`` are compressed rows of the adjacency. A value
is ``reach << 32 | layer``; 0 means outside of the lane, NEVER means that the node does not leave.
A lane is (direction, fixed): A raises the left threshold, B the right one, K both.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np

NEVER = np.int64((1 << 31) - 1) << np.int64(32)
_LOW = np.int64((1 << 32) - 1)


#: Neighbours that are looked at at once where a step may look at all of them.
PART = 1 << 21


def _coded(ids: np.ndarray, extra: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """All distinct ids, sorted, and for each of ``ids`` its place there."""
    known = [x for x in (ids, extra) if x is not None and len(x)]
    if not known:
        return np.zeros(0, np.int64), np.zeros(0, np.int32)
    least = min(int(x.min()) for x in known)
    span = max(int(x.max()) for x in known) - least + 1
    if span > 8 * sum(map(len, known)) + PART:
        table = np.unique(np.concatenate(known)).astype(np.int64, copy=False)
        return table, np.searchsorted(table, ids).astype(np.int32)
    # ids that lie close together are marked and counted off
    seen = np.zeros(span, bool)
    for x in known:
        for k in range(0, len(x), PART):
            seen[x[k : k + PART].astype(np.int64) - least] = True
    number = np.cumsum(seen, dtype=np.int32)
    number -= 1
    place = np.empty(len(ids), np.int32)
    for k in range(0, len(ids), PART):
        place[k : k + PART] = number[ids[k : k + PART].astype(np.int64) - least]
    return np.flatnonzero(seen) + least, place


class Arrays:
    """Adjacency of a bipartite graph in compressed rows."""

    def __init__(self, left_ids: np.ndarray, right_ids: np.ndarray, u: np.ndarray, v: np.ndarray):
        self._set(left_ids, right_ids, [u, v])

    def _set(self, left_ids: np.ndarray, right_ids: np.ndarray, ends: list[np.ndarray]) -> None:
        """Takes the arrays out of ``ends`` as it goes, so that they can be freed. The rows come from sorted (node, neighbour) numbers."""
        self.left_ids, self.right_ids = left_ids, right_ids
        self.n_left, self.n = len(left_ids), len(left_ids) + len(right_ids)
        if self.n >= 1 << 31:
            raise ValueError("too many nodes for the array form")
        v, u = ends.pop().astype(np.int32, copy=False), ends.pop().astype(np.int32, copy=False)
        m = len(u)
        self.start = np.zeros(self.n + 1, np.int64)
        for codes, shift, width in ((u, 1, len(left_ids)), (v, 1 + self.n_left, len(right_ids))):
            if width:
                self.start[shift : shift + width] = np.bincount(codes, minlength=width)
        np.cumsum(self.start, out=self.start)
        pair = u.astype(np.int64)
        pair <<= 32
        pair |= v
        del u, v, codes
        low, high = (0, 1) if sys.byteorder == "little" else (1, 0)
        halves = pair.view(np.int32).reshape(-1, 2)
        self.nbr = np.empty(2 * m, np.int32)
        pair.sort()
        np.add(halves[:, low], self.n_left, out=self.nbr[:m])
        halves[:, [low, high]] = halves[:, [high, low]]
        pair.sort()
        self.nbr[m:] = halves[:, low]

    @classmethod
    def of(cls, u: np.ndarray, v: np.ndarray, left_ids: np.ndarray | None = None, right_ids: np.ndarray | None = None) -> Arrays:
        """From id pairs; extra ids give nodes without edges."""
        return cls.of_ends([u, v], left_ids, right_ids)

    @classmethod
    def of_ends(cls, ends: list[np.ndarray], left_ids: np.ndarray | None = None, right_ids: np.ndarray | None = None) -> Arrays:
        """As ``of``, from a list with both ends of the edges, which is emptied."""
        right, v = _coded(ends.pop(), right_ids)
        left, u = _coded(ends.pop(), left_ids)
        ends += [u, v]
        del u, v
        self = cls.__new__(cls)
        self._set(left, right, ends)
        return self

    def places(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in ``nbr`` of all neighbours of ``nodes``, and how many each has."""
        first = self.start[nodes]
        count = self.start[nodes + 1] - first
        first -= np.cumsum(count)
        first += count
        at = np.repeat(first, count)
        at += np.arange(len(at))
        return at, count

    def rows(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All neighbours of ``nodes``, and for each the place in ``nodes`` that it belongs to."""
        at, count = self.places(nodes)
        return self.nbr[at], np.repeat(np.arange(len(nodes)), count)

    def parts(self, nodes: np.ndarray, most: int = PART) -> Iterator[np.ndarray]:
        """``nodes`` in parts that have ``most`` neighbours at most, or one node."""
        upto = np.cumsum(self.start[nodes + 1] - self.start[nodes])
        first = 0
        while first < len(nodes):
            last = max(first + 1, int(np.searchsorted(upto, (upto[first - 1] if first else 0) + most, "right")))
            yield nodes[first:last]
            first = last

    def without(self, gone: np.ndarray, degree: np.ndarray) -> Iterator[np.ndarray]:
        """Lower the ``degree`` of the neighbours of nodes that leave, and give them, sorted; some are given again."""
        for part in self.parts(gone):
            touched, lost = np.unique(self.nbr[self.places(part)[0]], return_counts=True)
            degree[touched] -= lost
            yield touched

    def counts(self, mask: np.ndarray) -> np.ndarray:
        """For each node how many of its neighbours are in ``mask``."""
        if mask.all():
            return np.diff(self.start)
        out = np.empty(self.n, np.int64)
        first = 0
        while first < self.n:
            last = min(self.n, max(first + 1, int(np.searchsorted(self.start, self.start[first] + PART, "right")) - 1))
            at = self.start[first : last + 1] - self.start[first]
            before = np.zeros(at[-1] + 1, np.int64)
            np.cumsum(mask[self.nbr[self.start[first] : self.start[last]]], out=before[1:])
            out[first:last] = np.diff(before[at])
            first = last
        return out

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """All edges by node number: left ends, right ends."""
        return np.repeat(np.arange(self.n_left, dtype=self.nbr.dtype), np.diff(self.start[: self.n_left + 1])), self.nbr[: self.start[self.n_left]]

    def find(self, side: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Numbers of nodes by side and id; -1 for unknown ones."""
        out = np.full(len(ids), -1, np.int64)
        for s, table, shift in ((0, self.left_ids, 0), (1, self.right_ids, self.n_left)):
            own = np.flatnonzero(side == s)
            if len(own) and len(table):
                at = np.minimum(np.searchsorted(table, ids[own]), len(table) - 1)
                out[own] = np.where(table[at] == ids[own], at + shift, -1)
        return out

    def side_id(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        right = nodes >= self.n_left
        ids = np.empty(len(nodes), np.int64)
        ids[~right] = self.left_ids[nodes[~right]]
        ids[right] = self.right_ids[nodes[right] - self.n_left]
        return right.astype(np.int8), ids


def rising(graph: Arrays, direction: str) -> np.ndarray:
    """For each node whether the lane's direction raises its side's threshold."""
    right = np.arange(graph.n) >= graph.n_left
    return np.ones(graph.n, bool) if direction == "K" else right if direction == "B" else ~right


def core_mask(graph: Arrays, a: int, b: int, among: np.ndarray | None = None) -> np.ndarray:
    """Nodes of the (a, b)-core of the subgraph on ``among``."""
    alive = np.ones(graph.n, bool) if among is None else among.copy()
    need = np.where(np.arange(graph.n) < graph.n_left, a, b)
    degree = graph.counts(alive)
    gone = np.flatnonzero(alive & (degree < need))
    while len(gone):
        alive[gone] = False
        gone = np.unique(np.concatenate([t[alive[t] & (degree[t] < need[t])] for t in graph.without(gone, degree)]))
    return alive


def peel(graph: Arrays, direction: str, fixed: int, start: int, alive: np.ndarray | None = None) -> tuple[np.ndarray, int]:
    """Values of a whole lane from parameter ``start`` on, by removing batch after batch; and the number of batches.

    In direction A the lane is (start, fixed), (start + 1, fixed), ...; in B (fixed, start), ...; in K (start, start), ...
    """
    a, b = (start, start) if direction == "K" else (start, fixed) if direction == "A" else (fixed, start)
    alive = core_mask(graph, a, b, alive)
    value = np.zeros(graph.n, np.int64)
    up = rising(graph, direction)
    degree = graph.counts(alive)
    stage, batches, left = start, 0, int(alive.sum())
    while left:
        # stages in which nobody leaves are passed over
        stage = max(stage, int(degree[alive & up].min()))
        gone, layer = np.flatnonzero(alive & up & (degree <= stage)), 1
        while len(gone):
            alive[gone] = False
            value[gone] = np.int64(stage) << np.int64(32) | np.int64(layer)
            left -= len(gone)
            batches += 1
            need = np.array([fixed, stage + 1])
            gone = np.unique(np.concatenate([t[alive[t] & (degree[t] < need[up[t].view(np.int8)])] for t in graph.without(gone, degree)]))
            layer += 1
        stage += 1
    return value, batches


def evaluate(graph: Arrays, nodes: np.ndarray, value: np.ndarray, up: np.ndarray, fixed: int, start: int) -> np.ndarray:
    """What the values of their neighbours give ``nodes``: one more than the layer of the neighbour at the target rank.

    A node whose threshold rises survives the stages up to the h-index of its neighbours' reach.
    """
    nbr, owner = graph.rows(nodes)
    v = value[nbr]
    inside = v > 0
    v, owner = v[inside], owner[inside]
    order = np.lexsort((-v, owner))
    v, owner = v[order], owner[order]
    count = np.bincount(owner, minlength=len(nodes))
    first = np.cumsum(count) - count
    rank = np.arange(len(v)) - first[owner] + 1
    out = np.zeros(len(nodes), np.int64)
    flat = ~up[nodes]
    ok = np.flatnonzero(flat & (count >= fixed))
    at = v[first[ok] + fixed - 1] if len(ok) else v[:0]
    out[ok] = np.where(at >= NEVER, NEVER, at + 1)
    reach = v >> np.int64(32)
    h = np.zeros(len(nodes), np.int64)
    np.maximum.at(h, owner, np.minimum(reach, rank))
    ok = np.flatnonzero(up[nodes] & (h >= start))
    if len(ok):
        layer = np.ones(len(ok), np.int64)
        more = np.flatnonzero(count[ok] > h[ok])
        nxt = v[first[ok[more]] + h[ok[more]]]
        layer[more] = np.where(nxt >> np.int64(32) == h[ok[more]], (nxt & _LOW) + 1, 1)
        out[ok] = h[ok] << np.int64(32) | layer
    return out


def relax(graph: Arrays, value: np.ndarray, frontier: np.ndarray, up: np.ndarray, fixed: int, start: int) -> tuple[int, int]:
    """Lower ``value`` in place from an upper bound to the solution; rounds taken and nodes examined."""
    rounds = examined = 0
    frontier = np.unique(frontier)
    frontier = frontier[value[frontier] > 0]
    while len(frontier):
        rounds += 1
        examined += len(frontier)
        new = np.minimum(value[frontier], evaluate(graph, frontier, value, up, fixed, start))
        fell = new < value[frontier]
        changed = frontier[fell]
        value[changed] = new[fell]
        near, _ = graph.rows(changed)
        frontier = np.unique(near)
        frontier = frontier[value[frontier] > 0]
    return rounds, examined


def rise(graph: Arrays, old: np.ndarray, seeds: np.ndarray, domain: np.ndarray, up: np.ndarray, fixed: int, start: int) -> tuple[np.ndarray, int, list[tuple[int, int, int, int]]]:
    """New values after insertion, in the order of time, and the work done.

    Time is the value itself: a node's value depends on smaller ones only. A node is tested at the moment it used to leave,
    if it is an end of a new edge or a neighbour stayed on that used to leave before it. One that stays on is pending, and
    counts as staying for ever until its own time, an upper bound that is drawn back whenever a neighbour is settled, has
    come. Each change of a node looks at its neighbours once, so the work is bounded by the edges around the changed nodes.

    Returns the values, the number of evaluations, and for each moment (tested, raised, drawn back, waiting).
    """
    value = np.where(domain, old, 0)
    pending, due = domain & (old == 0), np.zeros(graph.n, bool)
    ever, time = pending.copy(), value.copy()
    risen = changed = np.flatnonzero(pending)
    value[risen] = time[risen] = NEVER
    seeds = seeds[domain[seeds] & (old[seeds] > 0)]
    due[seeds] = True
    active, examined, waves = np.unique(np.concatenate([risen, seeds])), 0, []
    tested = len(risen)  # nodes new to the lane
    while True:
        near, owner = graph.rows(risen)
        # neighbours that left later than the raised node used to
        later = near[domain[near] & ~ever[near] & (value[near] > old[risen][owner])]
        due[later] = True
        near, _ = graph.rows(changed)
        again = np.unique(np.concatenate([risen, near]))
        again = again[pending[again]]
        drawn = 0
        if len(again):
            new = evaluate(graph, again, value, up, fixed, start)
            examined += len(again)
            drawn = int((new < time[again]).sum())
            time[again] = new
        active = np.unique(np.concatenate([active, later, again]))
        active = active[due[active] | pending[active]]
        if tested or len(changed):
            waves.append((tested, len(risen), drawn, len(active)))
        if not len(active):
            return value, examined, waves
        now = time[active].min()
        first = active[time[active] == now]
        tests, settled = first[due[first]], first[pending[first]]
        due[tests] = False
        risen = tests[evaluate(graph, tests, value, up, fixed, start) > now] if len(tests) else tests
        tested = len(tests)
        examined += tested
        pending[settled] = False
        value[settled] = now
        pending[risen] = ever[risen] = True
        value[risen] = time[risen] = NEVER
        changed = np.concatenate([risen, settled])


def supported(graph: Arrays, nodes: np.ndarray, reach: np.ndarray, up: np.ndarray, fixed: int, start: int) -> np.ndarray:
    """The reach that their neighbours' reaches give ``nodes``."""
    nbr, owner = graph.rows(nodes)
    r = reach[nbr]
    inside = r > 0
    r, owner = r[inside], owner[inside]
    order = np.lexsort((-r, owner))
    r, owner = r[order], owner[order]
    count = np.bincount(owner, minlength=len(nodes))
    first = np.cumsum(count) - count
    out = np.zeros(len(nodes), np.int64)
    ok = np.flatnonzero(~up[nodes] & (count >= fixed))
    if len(ok):
        out[ok] = r[first[ok] + fixed - 1]
    h = np.zeros(len(nodes), np.int64)
    np.maximum.at(h, owner, np.minimum(r, np.arange(len(r)) - first[owner] + 1))
    rising_ = up[nodes]
    out[rising_] = np.where(h[rising_] >= start, h[rising_], 0)
    return out


def fall(graph: Arrays, old: np.ndarray, frontier: np.ndarray, domain: np.ndarray, up: np.ndarray, fixed: int, start: int) -> tuple[np.ndarray, int, int]:
    """First phase of a deletion: new reaches, lowered along a frontier from the old ones; rounds and nodes examined."""
    reach = np.where(domain, old, 0) >> np.int64(32)
    rounds = examined = 0
    frontier = np.unique(frontier)
    frontier = frontier[reach[frontier] > 0]
    while len(frontier):
        rounds += 1
        examined += len(frontier)
        new = np.minimum(reach[frontier], supported(graph, frontier, reach, up, fixed, start))
        lower = new < reach[frontier]
        reach[frontier[lower]] = new[lower]
        near, _ = graph.rows(frontier[lower])
        frontier = np.unique(near)
        frontier = frontier[reach[frontier] > 0]
    return reach, rounds, examined


#: A layer that no node can have: the bound from which layers of nodes with a new reach are lowered.
_LATE = np.int64(1 << 31)


def sink(graph: Arrays, old: np.ndarray, reach: np.ndarray, frontier: np.ndarray, up: np.ndarray, fixed: int, start: int) -> tuple[np.ndarray, int, int]:
    """Second phase of a deletion: values for known new reaches, as layers of nodes that keep their reach only fall; rounds and nodes examined."""
    fell = reach < old >> np.int64(32)
    value = np.where(reach == 0, 0, np.where(fell, reach << np.int64(32) | _LATE, old))
    changed = np.flatnonzero(fell)
    near, _ = graph.rows(changed)
    rounds, examined = relax(graph, value, np.concatenate([frontier, changed, near]), up, fixed, start)
    return value, rounds, examined
