"""The array kernel against the definitions, on random graphs."""

import random

import numpy as np
import pytest

from densecore.peel import kernel


def literal_core(edges, nodes, a, b):
    nodes = set(nodes)
    while True:
        degree = dict.fromkeys(nodes, 0)
        for u, v in edges:
            if (0, u) in nodes and (1, v) in nodes:
                degree[0, u] += 1
                degree[1, v] += 1
        bad = {n for n in nodes if degree[n] < (b if n[0] else a)}
        if not bad:
            return nodes
        nodes -= bad


def literal_layers(edges, point, direction):
    every = {(0, u) for u, _ in edges} | {(1, v) for _, v in edges}
    alive = literal_core(edges, every, *point)
    a, b = point[0] + (direction in "AK"), point[1] + (direction in "BK")
    out, layer = {}, 1
    while True:
        degree = dict.fromkeys(alive, 0)
        for u, v in edges:
            if (0, u) in alive and (1, v) in alive:
                degree[0, u] += 1
                degree[1, v] += 1
        bad = {n for n in alive if degree[n] < (b if n[0] else a)}
        if not bad:
            return out | dict.fromkeys(alive)
        out |= dict.fromkeys(bad, layer)
        alive -= bad
        layer += 1


def random_edges(rng, most=9):
    share = rng.random()
    return [(u, v) for u in range(rng.randint(2, most)) for v in range(rng.randint(2, most)) if rng.random() < share]


LANES = [("K", 0, 1), ("A", 2, 1), ("A", 2, 2), ("B", 2, 2), ("B", 1, 1), ("A", 3, 3)]


@pytest.mark.parametrize("seed", range(12))
def test_lanes_match_definition_and_relaxation(seed):
    rng = random.Random(seed)
    for _ in range(12):
        edges = list(set(random_edges(rng)))
        if not edges:
            continue
        u, v = np.array(edges).T
        graph = kernel.Arrays.of(u, v)
        for direction, fixed, start in LANES:
            point = (start, start) if direction == "K" else (start, fixed) if direction == "A" else (fixed, start)
            value, _ = kernel.peel(graph, direction, fixed, start)
            bound = np.where(kernel.core_mask(graph, *point), kernel.NEVER, 0)
            kernel.relax(graph, bound, np.arange(graph.n), kernel.rising(graph, direction), fixed, start)
            assert (bound == value).all()
            for at in range(start, start + 4):
                p = (at, at) if direction == "K" else (at, fixed) if direction == "A" else (fixed, at)
                want = literal_layers(edges, p, direction)
                for node in range(graph.n):
                    side, ids = graph.side_id(np.array([node]))
                    key, reach, layer = (int(side[0]), int(ids[0])), int(value[node] >> 32), int(value[node] & 0xFFFFFFFF)
                    assert (key in want) == (reach >= at)
                    if reach >= at:
                        assert want[key] == (layer if reach == at else None)


def settle(graph, old, domain, ends, direction, fixed, start, insert):
    from densecore.maintain.batch import settle as settled

    return settled(graph, old, domain, ends, direction, fixed, start, insert)[0]


@pytest.mark.parametrize("seed", range(20))
def test_maintained_diagonal_equals_peeled(seed):
    rng = random.Random(100 + seed)
    edges = list(set(random_edges(rng, 14)))
    if len(edges) < 6:
        return
    rng.shuffle(edges)
    change, base = edges[:4], edges[4:]
    ids = [np.arange(20), np.arange(20)]
    graphs = [kernel.Arrays.of(*np.array(e).T, *ids) for e in (base, edges)]
    values = [kernel.peel(g, "K", 0, 1)[0] for g in graphs]
    ends = np.unique(np.concatenate([graphs[0].find(np.zeros(4, int), np.array([u for u, _ in change])), graphs[0].find(np.ones(4, int), np.array([v for _, v in change]))]))
    for old, new, insert in ((0, 1, True), (1, 0, False)):
        domain = np.diff(graphs[new].start) > 0
        assert (settle(graphs[new], values[old], domain, ends, "K", 0, 1, insert) == values[new]).all()


def test_number_baseline_follows_changes():
    from densecore.baseline.numbers import NumberIndex

    rng = random.Random(5)
    for _ in range(25):
        edges = list(set(random_edges(rng, 12)))
        if len(edges) < 5:
            continue
        rng.shuffle(edges)
        change, base = edges[:3], edges[3:]
        states = [NumberIndex(set(e), {}) for e in (base, base, edges, edges)]
        for s in states:
            s._refresh(None)
        grown, less, full, shrunk = states
        for e in change:
            grown.insert(*e)
        shrunk.delete(change)
        plain = lambda s: {k: v for k, v in s.reach.items() if v}
        assert plain(grown) == plain(full)
        assert plain(shrunk) == plain(less)


def test_path_family_changes_many_layers_for_one_edge():
    """One edge moves about 2 n layers over the first stages, at every n, though few memberships change."""
    touched = []
    for n in (10, 40, 80):
        path = [(1, 1)] + [e for i in range(2, n + 1) for e in ((i - 1, i), (i, i))]
        u, v = np.array(path).T
        before = kernel.peel(kernel.Arrays.of(u, v), "A", 2, 1)[0]
        u, v = np.array([*path, (2, 1)]).T
        after = kernel.peel(kernel.Arrays.of(u, v), "A", 2, 1)[0]
        touched.append(int((before != after).sum()))
    assert touched[0] < touched[1] < touched[2]


def test_insertion_looks_at_changed_nodes_and_their_neighbours():
    """On the path family and on blocks, evaluations are bounded by the edges around changed nodes and the new edges' ends."""
    def counted(base, change, direction, fixed, start):
        left = np.arange(1 + max(u for u, _ in base + change))
        right = np.arange(1 + max(v for _, v in base + change))
        less, full = (kernel.Arrays.of(*np.array(e).T, left, right) for e in (base, base + change))
        domains = [np.diff(g.start) > 0 if direction == "K" else kernel.core_mask(g, *((start, fixed) if direction == "A" else (fixed, start))) for g in (less, full)]
        old, new = (kernel.peel(g, direction, fixed, start, d)[0] for g, d in zip((less, full), domains, strict=True))
        ends = np.unique(np.concatenate([full.find(np.full(len(change), s), np.array([e[s] for e in change])) for s in (0, 1)]))
        value, examined, waves = kernel.rise(full, old, ends, domains[1], kernel.rising(full, direction), fixed, start)
        assert (value == new).all()
        changed = np.flatnonzero(old != new)
        around = len(np.concatenate([changed, ends])) + len(full.rows(np.concatenate([changed, ends]))[0])
        assert sum(w[1] for w in waves) == len(changed)
        return examined, around, full.n

    for n in (10, 100, 400):
        path = [(1, 1)] + [e for i in range(2, n + 1) for e in ((i - 1, i), (i, i))]
        for lane in (("K", 0, 1), ("A", 2, 1), ("B", 2, 1)):
            examined, around, _ = counted(path, [(2, 1)], *lane)
            assert examined <= 4 * around
    rng = np.random.default_rng(7)
    blocks = sorted({(int(40 * b + rng.integers(40)), int(30 * b + rng.integers(30))) for b in range(60) for _ in range(200)})
    present = set(blocks)
    change = [(40 * b, v) for b in (3, 17) for v in range(30 * b, 30 * b + 30) if (40 * b, v) not in present][:5]
    for lane in (("K", 0, 1), ("A", 3, 3), ("B", 3, 3)):
        examined, around, n = counted(blocks, change, *lane)
        assert examined <= 4 * around and examined < n / 4


def test_phases_of_a_deletion():
    rng = random.Random(11)
    for _ in range(40):
        edges = list(set(random_edges(rng, 14)))
        rng.shuffle(edges)
        change, base = edges[:3], edges[3:]
        if not base:
            continue
        ids = [np.arange(20), np.arange(20)]
        less, full = (kernel.Arrays.of(*np.array(e).T, *ids) for e in (base, edges))
        old, new = kernel.peel(full, "K", 0, 1)[0], kernel.peel(less, "K", 0, 1)[0]
        ends = np.unique(np.concatenate([full.find(np.full(len(change), s), np.array([e[s] for e in change])) for s in (0, 1)]))
        up, domain = kernel.rising(less, "K"), np.diff(less.start) > 0
        left = full.rows(np.flatnonzero((old > 0) & ~domain))[0]
        frontier = np.concatenate([ends, left])
        reach, _, _ = kernel.fall(less, old, frontier, domain, up, 0, 1)
        assert (reach == new >> 32).all()
        assert (kernel.sink(less, old, reach, frontier, up, 0, 1)[0] == new).all()
