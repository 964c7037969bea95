"""The miner against brute force, its baselines and its own variants."""

from itertools import combinations

import numpy as np
import pytest

from basketlab import baselines as bl
from basketlab import baskets as bk
from basketlab import counter, generate, graph, layout, miner, rules

ROWS = [(t, i) for t, items in enumerate(["abcde", "abce", "abde", "acde", "bcde", "abc", "ae", "f", "abcdef", "abcdef", "cf", "abcde"], 1) for i in items]


def brute(rows, need):
    tids = {}
    for t, i in rows:
        if t is not None and i is not None:
            tids.setdefault(i, set()).add(t)
    out = {}
    for k in range(1, len(tids) + 1):
        for c in combinations(sorted(tids), k):
            n = len(set.intersection(*(tids[i] for i in c)))
            if n >= need:
                out[",".join(c)] = n
    return out


def as_dict(frame):
    return {r.itemset: r.support for r in frame.collect()}


@pytest.fixture(scope="module")
def small(spark):
    return bk.from_columns(spark.createDataFrame([*ROWS, *ROWS[:5], (None, "a"), (3, None)], "t long, i string"), "t", "i").cache()


@pytest.mark.parametrize("options", [
    {}, {"write_policy": "all_leaves", "repr": "list"}, {"write_policy": "top"}, {"write_mode": "bottom_up", "cover": "before"}, {"write_mode": "frequent_only", "prefer": "low"},
    {"cover": "after"}, {"max_levels_per_pass": 1}, {"block_bits": 4, "w0": 0}, {"max_candidates": 12}, {"pair_method": "join", "pair_policy": "support"},
])
def test_variants(small, options):
    assert as_dict(miner.mine(small, 3, **options).frame()) == brute(ROWS, 3)


def test_passes_double(small):
    r = miner.mine(small, 3)
    assert [(p.start_level, p.top_level) for p in r.passes] == [(0, 1), (1, 2), (2, 4), (4, 5)]
    r = miner.mine(small, 3, max_levels_per_pass=1)
    assert [(p.start_level, p.top_level) for p in r.passes][2:] == [(2, 3), (3, 4), (4, 5)]


def test_one_store_serves_any_support(spark, small):
    store = miner.build_store(small)
    for need in (6, 2):
        assert as_dict(miner.mine_store(spark, store, need).frame()) == brute(ROWS, need)


def test_baselines(small):
    want = brute(ROWS, 3)
    p = bl.Prepared(small, 3)
    for f in (bl.apriori, bl.clique_tidlist, bl.column_wise, bl.bitvector, bl.fp_growth):
        assert as_dict(p.named(f(p))) == want, f.__name__
    ids = {n: i for i, n in enumerate(p.names)}
    known = [tuple(ids[x] for x in s.split(",")) for s in want]
    assert as_dict(p.named(bl.count_known(p, known))) == want
    floor = bl.FloorStore(small, 2)
    assert as_dict(floor.p.named(floor.query(3))) == want
    with pytest.raises(ValueError):
        floor.query(1.5)


def test_edges(spark):
    empty = spark.createDataFrame([], "tid long, item string")
    assert miner.mine(empty, 0.5).frequent == {}
    one = spark.createDataFrame([(1, "x"), (1, "y")], "tid long, item string")
    assert as_dict(miner.mine(one, 1.0).frame()) == {"x": 1, "y": 1, "x,y": 1}
    apart = spark.createDataFrame([(1, "x"), (2, "y")], "tid long, item string")
    assert miner.mine(apart, 1.0).frequent == {}


def test_threshold_is_exact():
    assert bk.threshold(0.01, 14743) == 148 and bk.threshold(0.0025, 14743) == 37 and bk.threshold(0.07, 100) == 7 and bk.threshold(5, 100) == 5


def test_layouts_round_trip(spark, small):
    rows, blocks, total = bk.blocked(small, 5)
    want = sorted((r.item_id, r.block, r.off) for r in rows.collect())
    assert total == 12
    assert sorted(map(tuple, layout.from_vtl(layout.to_vtl(rows)).collect())) == want
    assert sorted(map(tuple, layout.from_ctv(layout.to_ctv(rows, blocks)).collect())) == want
    pairs = sorted((r.tid, r.item_id) for r in rows.collect())
    assert sorted(map(tuple, layout.from_hil(layout.to_hil(rows)).collect())) == pairs
    assert sorted(map(tuple, layout.from_hiv(layout.to_hiv(rows)).collect())) == pairs
    assert sorted((r.tid, r.item_id) for r in layout.from_vtv(layout.to_vtv(rows)).collect()) == pairs


def test_condensed_families(small):
    x = miner.mine(small, 3).itemsets()
    want = brute(ROWS, 3)
    sets = {frozenset(s.split(",")): n for s, n in want.items()}
    top = {s for s in sets if not any(s < t for t in sets)}
    assert {frozenset(r.itemset.split(",")) for r in rules.maximal(x).collect()} == top
    shut = {s for s in sets if not any(s < t and sets[t] == sets[s] for t in sets)}
    assert {frozenset(r.itemset.split(",")) for r in rules.closed(x).collect()} == shut
    for r in rules.derive(x, 12, 0.7).collect():
        a, c = frozenset(r.antecedent.split(",")), frozenset(r.consequent.split(","))
        assert sets[a | c] == r.support and abs(r.confidence - sets[a | c] / sets[a]) < 1e-6 and r.confidence >= 0.7


def test_synthetic_baskets(spark):
    from basketlab import workloads

    b = workloads.synthesize(spark, n_items=50, length=6, patterns=30, baskets=300)
    s = bk.stats(b).first()
    assert s.n_baskets > 290 and 3 < s.mean_length < 9
    assert workloads.synthesize(spark, n_items=50, length=6, patterns=30, baskets=300).exceptAll(b).count() == 0


def test_driver_holds_frequent_items_only(spark, monkeypatch):
    """The dictionary of a wide view stays in its files."""
    rows = [(t, f"own{t}") for t in range(300)] + [(t, x) for t in range(300) for x in ("a", "b")]
    asked = []
    whole = miner.Store.frequent
    monkeypatch.setattr(miner.Store, "frequent", lambda self, need: asked.append(need) or whole(self, need))
    r = miner.mine(spark.createDataFrame(rows, "tid long, item string"), 0.35, write_mode="frequent_only")
    assert as_dict(r.frame()) == {"a": 300, "b": 300, "a,b": 300}
    assert asked == [105] and list(r.names.values()) == ["a", "b"] and r.passes[0].candidates == {1: 302}


def test_blocks_are_bounded_by_rows(spark, monkeypatch):
    rows = [(t, x) for t in range(40) for x in "abcde"]
    monkeypatch.setattr(miner.bk, "BLOCK_ROWS", 50)
    r = miner.mine(spark.createDataFrame(rows, "tid long, item string"), 40)
    assert spark.read.parquet(r.base).select("block").distinct().count() > 1 and len(r.frequent) == 31


def test_join_support_shuffles_by_basket(spark):
    """A basket's rows aren't multiplied by all candidates of its items."""
    rows = [(t, i) for t in range(60) for i in range(6) if (t * 7 + i * i) % 3]
    c = [[0, 1, 2], [2, 1, 0], [1, 3], [4], [0, 2, 3, 5], [7, 8], [1, 2, 4], [1, 2, 4]]
    got = counter.join_support(spark.createDataFrame(rows, "tid long, item_id int"), spark.createDataFrame([(x,) for x in c], "items array<int>"))
    held = {t: {i for u, i in rows if u == t} for t, _ in rows}
    want = {tuple(x): sum(set(x) <= h for h in held.values()) for x in c}
    assert sorted((tuple(r["items"]), r.support) for r in got.collect()) == sorted((x, n) for x, n in want.items() if n)
    empty = spark.createDataFrame([], "items array<int>")
    assert counter.join_support(spark.createDataFrame(rows, "tid long, item_id int"), empty).count() == 0


def test_baselines_compute_their_view_once(spark, tmp_path):
    """And clique lists meet as arrays."""
    seen = spark.sparkContext.accumulator(0)

    def watch(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    small = spark.createDataFrame(ROWS, "tid long, item string")
    p = bl.Prepared(small.mapInArrow(watch, small.schema), 3, block_bits=4)
    assert seen.value == len(ROWS)
    assert as_dict(p.named(bl.clique_tidlist(p))) == brute(ROWS, 3)


def test_sliced_bits_keep_unions(monkeypatch):
    """Counts, kept and trimmed vectors are those of the lists, whatever the slices; a node without
    a bit is not looked at."""
    r = np.random.default_rng(5)
    lists = [np.flatnonzero(r.random(1000) < 0.1).astype(np.int32) for _ in range(6)]
    pairs = list(combinations(range(6), 2))
    c, _ = generate.levels(pairs, 2, 4)
    g = graph.AndGraph(list(range(6)), pairs, {s: s for s in pairs}, c)
    trimmed = {g.node[s]: [g.node[t] for t in c[3] if set(s) <= set(t)] for s in pairs}
    keep = np.zeros(len(g.left), bool)
    monkeypatch.setattr(counter, "SLICE_BYTES", 16 * 20 * 3)
    looked = []
    monkeypatch.setattr(counter.BlockCounter, "_bit_slice", lambda self, *a, f=counter.BlockCounter._bit_slice: looked.append(a[3].tolist()) or f(self, *a))
    a, x = counter.BlockCounter(g.plan(), 1000, "bits").run(lists, keep, trimmed)
    b, y = counter.BlockCounter(g.plan(), 1000, "list").run(lists, keep, trimmed)
    assert a.tolist() == b.tolist() and {k: v.tolist() for k, v in x.items()} == {k: v.tolist() for k, v in y.items()}
    assert len(looked) > 1 and all(z == sorted({t for ts in trimmed.values() for t in ts}) for z in looked)
