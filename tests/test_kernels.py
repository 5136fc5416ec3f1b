import random

import numpy as np

from snaplane.kernels.dfs import search
from snaplane.kernels.lane_stack import LaneQueue, LaneSet, LaneStack, PrivateStacks
from snaplane.kernels.tarjan import components


def test_push_merges_only_like_entries_of_other_lanes():
    s = LaneStack()
    s.push(5, 1, 0, 0b01)
    s.push(5, 1, 0, 0b10)
    assert s.size() == 1
    s.push(5, 1, 0, 0b10)
    s.push(5, 2, 0, 0b01)
    assert s.size() == 3
    assert s.pop(0b10) == (5, 1, 0, 0b10) and s.pop(0b10) == (5, 1, 0, 0b10) and s.pop(0b10) is None
    assert s.pop(0b01) == (5, 2, 0, 0b01) and s.pop(0b11) == (5, 1, 0, 0b01) and s.pop(0b11) is None


def test_shared_stack_serves_each_lane_like_its_own():
    for seed in range(30):
        rng = random.Random(seed)
        shared, own = LaneStack(), [[] for _ in range(4)]
        for _ in range(60):
            if rng.random() < 0.6:
                v, lanes = rng.randrange(5), rng.randrange(1, 16)
                shared.push(v, 0, 0, lanes)
                for i in range(4):
                    if lanes >> i & 1:
                        own[i].append(v)
            else:
                i = rng.randrange(4)
                got = shared.pop(1 << i)
                assert (got[0] if got else None) == (own[i].pop() if own[i] else None)


def plain(near, s, depth):
    order, seen = [], set()

    def go(v, d, parent):
        seen.add(v)
        order.append((v, d, parent))
        if d < depth:
            for u in near.get(v, []):
                if u not in seen:
                    go(u, d + 1, v)

    go(s, 0, None)
    return order


def test_depth_first_search_of_all_lanes_equals_single_searches():
    for seed in range(25):
        rng = random.Random(seed)
        edges = {(a, b): rng.randrange(1, 8) for a in range(9) for b in range(9) if a != b and rng.random() < 0.3}
        near = {}
        for (a, b), m in sorted(edges.items()):
            near.setdefault(a, []).append((b, m))
        for kind in ("shared", "private"):
            found = search(near, 0, 0b111, 3, 3, kind)
            for lane in range(3):
                mine = {v: [u for u, m in e if m >> lane & 1] for v, e in near.items()}
                got = [(v, d, p) for _, v, _, d, p in sorted((x for x in found.visits if x[0] == lane), key=lambda x: x[2])]
                assert got == plain(mine, 0, 3)
        assert search(near, 0, 0b010, 3, 3).visits == [x for x in search(near, 0, 0b010, 3, 3, single=False).visits]


def test_shared_stack_is_not_larger():
    near = {0: [(i, 7) for i in range(1, 5001)]}
    assert search(near, 0, 0b111, 3, 2, "shared").bytes <= search(near, 0, 0b111, 3, 2, "private").bytes


def test_components_by_reach():
    for seed in range(20):
        rng = np.random.default_rng(seed)
        src, dst = rng.integers(0, 12, 20), rng.integers(0, 12, 20)
        ids, labels = components(src, dst)
        reach = {v: {v} for v in ids.tolist()}
        for _ in range(12):
            for a, b in zip(src.tolist(), dst.tolist(), strict=True):
                for v in reach:
                    if a in reach[v]:
                        reach[v].add(b)
        want = {v: min(u for u in reach[v] if v in reach[u]) for v in reach}
        assert dict(zip(ids.tolist(), labels.tolist(), strict=True)) == want


def test_queue_and_set():
    q, s = LaneQueue(), LaneSet()
    q.push(2.0, 7, 1), q.push(1.0, 8, 2), q.push(2.0, 7, 4)
    assert q.pop() == (1.0, 8, 2) and q.pop() == (2.0, 7, 5) and q.pop() is None
    assert s.add(3, 0b11) == 0b11 and s.add(3, 0b110) == 0b100 and 3 in s
    s.discard(3, 0b111)
    assert 3 not in s


def test_private_stacks_take_like_tops_together():
    p = PrivateStacks(3)
    p.push(4, 0, -1, 0b101)
    p.push(6, 0, -1, 0b010)
    assert p.pop(0b111) == (4, 0, -1, 0b101) and p.size() == 1


def test_the_cost_of_a_search_keeps_no_visits():
    rng = random.Random(5)
    near = {v: sorted({(rng.randrange(40), rng.randrange(1, 8)) for _ in range(9)}) for v in range(40)}
    near[0] += near[0][-1:] + [(41, 1), (41, 6), (41, 6)]  # edges of other lanes to the same vertex
    for kind in ("shared", "private"):
        for single in (True, False):
            kept, counted = search(near, 0, 0b111, 3, 6, kind, single), search(near, 0, 0b111, 3, 6, kind, single, keep=False)
            assert not counted.visits and counted.visited == kept.visited == len(kept.visits)
            assert (counted.pops, counted.pop_lanes, counted.reads, counted.bytes, counted.alone) == (kept.pops, kept.pop_lanes, kept.reads, kept.bytes, kept.alone)
