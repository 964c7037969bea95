"""Generators, graph and cover."""

from collections import Counter
from itertools import combinations

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from basketlab import counter, generate, graph


def brute(family):
    have = set(family)
    k = len(next(iter(have)))
    items = sorted({i for s in have for i in s})
    return [c for c in combinations(items, k + 1) if all(s in have for s in combinations(c, k))]


@settings(max_examples=50, deadline=None)
@given(st.integers(2, 4), st.sets(st.integers(0, 40), min_size=1))
def test_generators_agree(k, picks):
    all_sets = list(combinations(range(7), k))
    fam = sorted({all_sets[p % len(all_sets)] for p in picks})
    want = brute(fam)
    assert sorted(generate.classes(fam)) == want
    assert sorted(generate.one_by_one(fam)) == want
    assert sorted(generate.apriori(fam)) == want


def test_shared_searches():
    """One class of four under a common prefix; a partner lacks one extension, another class is absent."""
    fam = [(1, 2, 3, x) for x in (4, 5, 6, 7)] + [(1, 2, 4, 5), (1, 2, 4, 6), (1, 3, 4, 5), (1, 3, 4, 6), (1, 3, 4, 7), (2, 3, 4, 5), (2, 3, 4, 7)]
    probes = Counter()
    assert generate.classes(fam, probes) == [(1, 2, 3, 4, 5)] == brute(fam)
    naive = Counter()
    generate.one_by_one(fam, naive)
    assert probes["class looks"] < naive["class looks"]


def test_plan_form_agrees(spark):
    fam = [s for s in combinations(range(8), 3) if sum(s) % 5]
    frame = spark.createDataFrame([(list(s),) for s in fam], "items array<int>")
    assert sorted(tuple(r["items"]) for r in generate.candidates_frame(frame).collect()) == brute(fam)
    ones = spark.createDataFrame([([i],) for i in range(4)], "items array<int>")
    assert sorted(tuple(r["items"]) for r in generate.candidates_frame(ones).collect()) == list(combinations(range(4), 2))


def test_levels_stop_at_the_limit():
    fam = list(combinations(range(8), 2))
    full, top = generate.levels(fam, 2, 4)
    assert top == 4 and len(full[3]) == 56 and len(full[4]) == 70
    cut, top = generate.levels(fam, 2, 4, limit=60)
    assert top == 3 and list(cut) == [3]


def test_tid_by_tid_states():
    """Three lists, two pairs and their triple: the triple counts a tid when both pairs report it."""
    lists = [np.array([1, 4, 7]), np.array([1, 2, 4]), np.array([0, 1, 4, 9])]
    left, right = [-1, -1, -1, 0, 0, 3], [-1, -1, -1, 1, 2, 4]
    updates = Counter()
    assert counter.stream_counts(lists, left, right, 3, updates) == [3, 3, 4, 2, 2, 2]
    plan = {"left": np.array(left), "right": np.array(right), "level": np.array([0, 0, 0, 2, 2, 3]), "stored": 3, "first_candidate": 3}
    for form in ("list", "bits", "auto"):
        got, held = counter.BlockCounter(plan, 10, form).run(lists, np.array([False] * 5 + [True]))
        assert got.tolist() == [3, 3, 4, 2, 2, 2] and held[5].tolist() == [1, 4]


def test_covers_regenerate_their_tops():
    tops = [c for c in combinations(range(7), 4)]
    support = {s: 100 - sum(s) for s in combinations(range(7), 2)}
    sizes = {}
    for method in ("before", "overlapped", "greedy"):
        pairs = graph.cover(tops, 2, support, {t: support[t[:2]] for t in tops}, method)
        assert all(set(a) | set(b) == set(t) for t, (a, b) in pairs.items())
        sizes[method] = len({x for p in pairs.values() for x in p})
    assert sizes["greedy"] <= sizes["before"]
    five = graph.cover([(0, 1, 2, 3, 4)], 3, {})
    (a, b), = five.values()
    assert len(a) == len(b) == 3 and set(a) | set(b) == {0, 1, 2, 3, 4}


def test_trimming_keeps_intersections():
    lists = [np.arange(0, 60, k) for k in (1, 2, 3, 5)]
    pairs = list(combinations(range(4), 2))
    g = graph.AndGraph([0, 1, 2, 3], pairs, {p: p for p in pairs}, {3: list(combinations(range(4), 3)), 4: [(0, 1, 2, 3)]})
    top, a, b = g.node[0, 1, 2, 3], g.node[0, 1], g.node[2, 3]
    for form in ("list", "bits"):
        count, full = counter.BlockCounter(g.plan(), 60, form).run(lists, np.arange(len(g.left)) == a, None)
        _, cut = counter.BlockCounter(g.plan(), 60, form).run(lists, np.zeros(len(g.left), bool), {a: [top], b: [top]})
        assert set(cut[a]) <= set(full[a]) and set(cut[a]) & set(cut[b]) == {0, 30} and count[top] == 2
