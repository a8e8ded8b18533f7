import random
from itertools import combinations

import pytest

from treeqr.plans.dag import access_frame, dag_profile, edge_frame, edges_of, widest_antichain
from treeqr.plans.plan import Layout, merge_stages, steps, task_counts, tasks, tree_pairs
from treeqr.plans.schedule import POLICIES, dynamic_schedule, faults, idle_profile, makespan, static_schedule

#: tasks, edges, depth, widest antichain
PROFILES = {(16, 2, 1): (47, 75, 18, 3), (16, 2, 2): (50, 79, 19, 5), (16, 2, 4): (56, 87, 13, 9), (16, 2, 8): (68, 103, 11, 16), (16, 2, 16): (91, 134, 11, 24), (5, 5, 1): (55, 110, 13, 9), (6, 3, 2): (38, 66, 14, 6), (3, 3, 1): (14, 21, 7, 3)}


@pytest.mark.parametrize("shape", PROFILES)
def test_profiles(shape):
    p = dag_profile(Layout(*shape))
    assert (p["tasks"], p["edges"], p["depth"], p["width"]) == PROFILES[shape]
    mt, nt, _ = shape
    assert p["work"] == 6 * mt * nt**2 - 2 * nt**3


@pytest.mark.parametrize("shape, tasks_, level, width", [((12, 6, 2), 238, 17, 19), ((10, 7, 3), 274, 21, 26)])
def test_width_of_a_large_graph_is_that_of_its_antichain(shape, tasks_, level, width):
    p = dag_profile(Layout(*shape))
    assert (p["tasks"], p["level_width"], p["width"]) == (tasks_, level, width)


def test_antichains_by_brute_force():
    for seed in range(40):
        draw = random.Random(seed)
        n = draw.randint(2, 9)
        edges = {tuple(sorted(draw.sample(range(n), 2))) for _ in range(draw.randint(0, 14))}
        after = {a: {b for x, b in edges if x == a} for a in range(n)}
        for a in range(n - 1, -1, -1):
            after[a] |= {c for b in after[a] for c in after[b]}
        apart = [s for k in range(1, n + 1) for s in combinations(range(n), k) if not any(b in after[a] for a in s for b in s)]
        assert widest_antichain(n, edges) == max(map(len, apart))


def test_panels_by_picture():
    lay = Layout(6, 3, 2)
    assert [x[:3] for x in steps(lay, 0)] == [("F", 0, -1), ("S", 0, 1), ("S", 0, 2), ("F", 3, -1), ("S", 3, 4), ("S", 3, 5), ("M", 0, 3)]
    assert [x[:3] for x in steps(lay, 2)] == [("F", 2, -1), ("F", 3, -1), ("S", 3, 4), ("S", 3, 5), ("M", 2, 3)]
    full = [x[:3] for x in steps(Layout(6, 3, 2, "full"), 0)]
    assert [x for x in full if x[0] == "M"] == [("M", 0, 1), ("M", 0, 2), ("M", 3, 4), ("M", 3, 5), ("M", 0, 3)]
    assert tree_pairs([0, 1, 2, 3]) == [[(0, 1), (2, 3)], [(0, 2)]] and merge_stages(5) == 3


@pytest.mark.parametrize("shape", [(7, 3, 3), (9, 5, 2), (3, 5, 2), (16, 2, 8)])
def test_counts_and_schedules(shape):
    for v in ("tile", "domain", "full", "tree_sync"):
        lay = Layout(*shape, v)
        todo = tasks(lay)
        assert {k: n for k, n in task_counts(lay).items() if n} == {k: sum(t.kind == k for t in todo) for k in {t.kind for t in todo}}
        assert faults(lay, static_schedule(lay, 4)) == 0
        for policy in POLICIES:
            trace = dynamic_schedule(lay, 4, policy)
            work = sum(t.weight for t in todo)
            assert faults(lay, trace) == 0 and work / 4 <= makespan(trace)


def test_identities():
    a, b = Layout(16, 2, 16), Layout(16, 2, 4, "full")
    assert sorted(t.kind for t in tasks(a)) == sorted(t.kind for t in tasks(b))
    with pytest.raises(ValueError):
        Layout(3, 3, 4)


def test_published_trends():
    spans = [makespan(dynamic_schedule(Layout(32, 2, p), 16)) for p in (1, 2, 4, 8, 16, 32)]
    assert spans[0] / min(spans) > 3 and spans[-1] == min(spans)
    assert 1.8 < makespan(dynamic_schedule(Layout(32, 4, 1), 16)) / makespan(dynamic_schedule(Layout(32, 4, 16), 16)) < 2.2
    assert idle_profile(dynamic_schedule(Layout(16, 2, 1), 8), 8)["inactive"] >= 2


def test_edges_by_windows(spark):
    for lay in (Layout(5, 5, 1, "tile"), Layout(7, 3, 3)):
        got = {tuple(r) for r in edge_frame(access_frame(spark, lay)).collect()}
        assert got == edges_of(tasks(lay))
