"""Machine trees, mappings, partition counts: exact values and brute force."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from placegraph.operators.partition import local_bisect, local_parts, partitioning_cost
from placegraph.plans import trees as T


def pods(*sizes, near=1.0, far=0.25):
    pod = [i for i, s in enumerate(sizes) for _ in range(s)]
    n = len(pod)
    return np.array([[0.0 if a == b else near if pod[a] == pod[b] else far for b in range(n)] for a in range(n)])


def test_top_split_finds_pods():
    assert T.bisect_machines(pods(4, 4), list(range(8)))[::2] == ([0, 1, 2, 3], 4.0)


def test_uneven_pods_cannot_be_followed():
    left, _, cut = T.bisect_machines(pods(6, 2), list(range(8)))
    assert cut == 10.0 and left == [0, 1, 2, 3]


def test_large_sets_use_swaps():
    bw = pods(16, 16)
    left, right, cut = T.bisect_machines(bw, list(range(32)))
    assert sorted(left) == list(range(16)) and cut == 64.0


def test_levels_and_counts():
    assert [T.tree_levels(p) for p in (1, 2, 4, 5, 64)] == [1, 2, 3, 4, 7]
    assert [T.count_mappings(i) for i in (1, 2, 3, 4)] == [1, 2, 8, 128]
    assert [T.count_mappings(i, "printed") for i in (1, 2, 3, 4)] == [1, 2, 8, 64]
    assert T.placement_space(4) == 24
    assert len(T.enumerate_mappings(3, T.build_mtree(pods(4, 4)))) == 128


def test_partitions_fit_memory_and_machines():
    assert T.choose_partitions(100, 10, 4) == 16
    assert T.choose_partitions(1, 10, 3) == 4
    with pytest.raises(ValueError):
        T.choose_partitions(1, 1, 8, wanted=4)


def test_mapping_on_three_machines_shares_one():
    placed = T.map_trees(2, T.build_mtree(pods(1, 2)))
    assert len(set(placed)) == 3 and T.colocated(placed)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 7), min_size=8, max_size=8), st.integers(0, 3))
def test_remap_is_minimal(current, seed):
    bw = np.random.default_rng(seed).random((8, 8))
    tree = T.build_mtree(bw + bw.T)
    best, cost = T.remap(3, tree, current)
    assert cost == sum(a != b for a, b in zip(best, current, strict=True))
    assert cost == min(sum(a != b for a, b in zip(m, current, strict=True)) for m in T.enumerate_mappings(3, tree))


def test_recovery_keeps_three_copies():
    bw = pods(4, 4)
    placed = T.map_trees(4, T.build_mtree(bw))
    reps = T.replicate(placed, list(range(8)), bw)
    plan = T.recover(4, bw, list(range(8)), reps, failed=2)
    assert all(len(h) >= 3 and 2 not in h for h in plan["held"].values()) and 2 not in plan["placement"]


def test_proximity_on_ideal_trees():
    for seed in range(5):
        rng = np.random.default_rng(seed)
        edges = [(a, b) for a, b in itertools.combinations(range(8), 2) if rng.random() < 0.4]
        leaf = T.ideal_tree(8, edges)
        cut = np.zeros((4, 4))
        for a, b in edges:
            cut[leaf[a] >> 1, leaf[b] >> 1] += leaf[a] >> 1 != leaf[b] >> 1
        assert T.proximity_holds(cut) == 1.0


def test_split_finds_two_cliques():
    edges = np.array([(a, b) for s in (0, 10) for a, b in itertools.combinations(range(s, s + 10), 2)] + [(3, 13)])
    side = local_bisect(edges[:, 0], edges[:, 1], np.ones(len(edges)), np.ones(20))
    assert len(set(side[:10])) == 1 and len(set(side[10:])) == 1 and side[0] != side[10]


def test_local_parts_are_balanced_and_follow_clusters():
    """Sixteen rings of 200 vertices with few edges between them, ids beyond 2**53: parts of like size, and a cut far below a random one."""
    rng = np.random.default_rng(3)
    n, base = 3200, (1 << 60) + 7
    ring = np.arange(n) // 200 * 200
    a = np.concatenate([np.arange(n)] * 3)
    b = np.concatenate([ring + (np.arange(n) - ring + k) % 200 for k in (1, 2, 3)])
    far = rng.random(len(b)) < 0.02
    b[far] = rng.integers(0, n, far.sum())
    keep = a != b
    a, b = a[keep], b[keep]
    part = local_parts(base + np.arange(n), base + a, base + b, np.ones(len(a)), 4)
    sizes = np.bincount(part, minlength=16)
    assert sizes.max() <= 1.35 * n / 16 and (part[a] == part[b]).mean() > 0.85


def test_local_split_of_awkward_graphs():
    star = np.stack((np.zeros(3000, int), np.arange(1, 3001)), 1)
    lone = np.zeros((0, 2), int)
    for n, e in ((3001, star), (500, lone), (2, np.array([[0, 1]])), (1, lone)):
        part = local_parts(np.arange(n), e[:, 0], e[:, 1], np.ones(len(e)), 2)
        assert len(part) == n and set(part.tolist()) <= {0, 1, 2, 3} and (n < 4 or np.bincount(part).max() <= 1.3 * n / 4)


def test_kary_paths():
    from placegraph.operators.partition import kary_path

    assert [kary_path(leaf, 3, 2) for leaf in (0, 4, 8)] == [[0, 0, 0], [0, 1, 4], [0, 2, 8]]


def test_remap_by_seconds_prefers_near_links():
    bw = pods(4, 4)
    tree = T.build_mtree(bw)
    current = [3, 2, 1, 0, 4, 5, 6, 7]
    moves = lambda m: sum(1 / bw[a, b] for a, b in zip(current, m, strict=True) if a != b)
    best, secs = T.remap(3, tree, current, bw=bw)
    assert secs == pytest.approx(moves(best)) == pytest.approx(min(moves(m) for m in T.enumerate_mappings(3, tree)))


def test_even_network_costs_the_same_either_way():
    bw = np.full((8, 8), 125.0)
    tree = [(0, 1, 100, 10), (1, 2, 50, 5), (1, 3, 50, 5), (2, 4, 25, 1)]
    from placegraph.operators.partition import machine_sets

    aware = partitioning_cost(tree, machine_sets(T.build_mtree(bw), 3), bw)
    blind = partitioning_cost(tree, machine_sets(T.random_mtree(list(range(8)), 3), 3), bw)
    assert aware == pytest.approx(blind)


def test_hier_never_costs_more_than_local_on_a_tree():
    """All contributor sets of an 8-machine tree: as many transfers, over links that are never higher."""
    cost = {0: 16, 1: 4, 2: 1}
    lca = lambda a, b: 3 - (a ^ b).bit_length()
    for mask in range(1, 256):
        holders = {m for m in range(8) if mask >> m & 1} | {0}
        local = sum(cost[lca(m, 0)] for m in holders if m)
        level, hier, n = holders, 0, 0
        for h in (2, 1, 0):
            up = {m >> 1 for m in level}
            hier += cost[h] * (len(level) - len(up))
            n += len(level) - len(up)
            level = up
        assert n == len(holders) - 1 and hier <= local
