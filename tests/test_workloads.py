"""Measures, experiments and ablations: the pieces that the queries don't reach."""

from collections import Counter

import numpy as np
import pytest

from basketlab import baselines as bl
from basketlab import baskets as bk
from basketlab import codec, counter, generate, graph, layout, measures, miner, workloads


@pytest.fixture(scope="module")
def tags(spark, data):
    return bk.view(spark, data, "order_tags").cache()


def test_methods_agree_at_every_support(spark, data, tags):
    for minsup in (0.02, 0.05):
        found = workloads.compare(tags, minsup, ("doubling", "kept store", "level-wise", "foreknowledge", "clique", "column-wise", "bit-vectors"))
        sets = [s for _, s in found.values()]
        assert all(s == sets[0] for s in sets) and all(t > 0 for t, _ in found.values())


def test_response_time_and_known_counter(spark, data):
    rows = workloads.response_time(spark, data, minsups=(0.1, 0.2), methods=("doubling", "clique", "apriori")).collect()
    assert len(rows) == 6 and all(r.seconds >= r.seconds_without_conversion > 0 for r in rows)
    for m in (0.1, 0.2):
        assert len({r.itemsets for r in rows if r.minsup == m}) == 1
    assert all(x > 0 for x in workloads.known_counter(spark, data, "order_tags", 0.1))


def test_scalability_is_relative_to_the_smallest(spark, data):
    rows = workloads.scalability(spark, [data.replace("sf0.001", "sf0.01"), data], minsup=0.1).collect()
    for m in ("doubling", "clique"):
        own = sorted((r for r in rows if r.method == m), key=lambda r: r.baskets)
        assert (own[0].size_ratio, own[0].time_ratio) == (1, 1) and own[1].size_ratio > 9
    assert measures.scaleup([(20, 5.0), (10, 2.0)]) == [(1.0, 1.0), (2.0, 2.5)]
    # Tid-lists of a clique grow with the data; the doubling miner's node state is bounded by blocks.
    clique = sorted((r.baskets, r.peak_bytes) for r in rows if r.method == "clique")
    assert clique[1][1] > 5 * clique[0][1]


def test_shared_work_is_less(spark):
    r = np.random.default_rng(3)
    family = [tuple(sorted(x)) for x in {frozenset(r.choice(14, 3, replace=False).tolist()) for _ in range(400)}]
    looks = measures.probe_counts(family)
    assert 0 < looks["classes"] < looks["one_by_one"]
    probes = Counter()
    assert generate.classes(family, probes) == generate.one_by_one(family)
    assert probes["released"] == len({s[:-1] for s in family})
    lists = {i: np.flatnonzero(r.random(200) < 0.6).astype(np.int32) for i in range(6)}
    pairs = [(a, b) for a in range(6) for b in range(a + 1, 6)]
    three, four = generate.classes(pairs), generate.classes(generate.classes(pairs))
    counts, work = counter.independent_counts(lists, three + four)
    plan = graph.AndGraph(list(lists), pairs, {p: p for p in pairs}, {3: three, 4: four})
    c = counter.BlockCounter(plan.plan(), 200, "list")
    got, _ = c.run([lists[i] for i in range(6)], np.zeros(len(plan.sets), bool))
    assert {s: int(got[plan.node[s]]) for s in three + four} == counts
    assert c.intersections < work + len(pairs)


@pytest.mark.parametrize("slice_bytes", [1 << 30, 4000, 16])
def test_bit_slices_change_nothing(monkeypatch, slice_bytes):
    monkeypatch.setattr(counter, "SLICE_BYTES", slice_bytes)
    r = np.random.default_rng(4)
    lists = [np.flatnonzero(r.random(1000) < 0.5).astype(np.int32) for _ in range(5)]
    pairs = [(a, b) for a in range(5) for b in range(a + 1, 5)]
    three, four = generate.classes(pairs), generate.classes(generate.classes(pairs))
    g = graph.AndGraph(list(range(5)), pairs, {p: p for p in pairs}, {3: three, 4: four})
    keep = np.zeros(len(g.sets), bool)
    keep[[g.node[p] for p in pairs[:4]]] = True
    trimmed = {g.node[four[0][:2]]: [g.node[four[0]]]}
    for t, k in ((None, keep), (trimmed, np.zeros(len(g.sets), bool))):
        a = counter.BlockCounter(g.plan(), 1000, "bits").run(lists, k, t)
        b = counter.BlockCounter(g.plan(), 1000, "list").run(lists, k, t)
        assert (a[0] == b[0]).all()
        assert all((a[1][n] == x).all() for n, x in b[1].items() if len(x))


@pytest.mark.parametrize("chunk", [1, 3, 7, 64, 1000])
def test_runs_close_over_seams(spark, chunk):
    r = np.random.default_rng(chunk)
    vectors = {0: range(40), 1: [0], 2: [39], 3: [6, 7, 8, 13, 14], 4: np.flatnonzero(r.random(40) < 0.7).tolist(), 5: [2, 3, 20, 21, 22]}
    frame = spark.createDataFrame([(k, 0, int(x)) for k, v in vectors.items() for x in v], "item_id int, block int, off int")
    from pyspark.sql import functions as F

    got = {x.item_id: x for x in codec.size_frame(frame, F.lit(40), 4, 1, chunk=chunk).collect()}
    for k, v in vectors.items():
        offs = np.array(list(v))
        assert got[k].bits == codec.encoded_bits(offs, 40, 4, 1)
        assert got[k].rle_words == len(codec.rle_encode(offs, 40)) == codec.size_of("rle", len(offs), 40, offs=offs) // 4
        assert codec.size_of("list", len(offs), 40) == 4 * got[k].n_ones


def test_lagged_reduction(spark, tags):
    p = bl.Prepared(tags, 0.3)
    ids = spark.createDataFrame([(i,) for (i,) in p.f1], "item_id int")
    cut = layout.reduce_hil(layout.to_hil(p.rows), ids)
    kept = layout.to_hil(p.kept_rows())
    assert sorted((r.tid, tuple(r["items"])) for r in cut.collect()) == sorted((r.tid, tuple(r["items"])) for r in kept.collect())


def test_store_is_sorted_and_pruned(spark, tags):
    """The view is scanned once; a read list becomes a filter on sorted vectors."""
    store = miner.build_store(tags)
    ctv = spark.read.parquet(store.folder)
    ids = [r.itemset_id for r in ctv.select("itemset_id").coalesce(1).collect()]
    assert sorted(ids) == list(range(len(store.names))) and sum(store.counts.values()) == tags.count()
    plan = miner._scan(spark, store.folder, [1, 3])._jdf.queryExecution().executedPlan().toString()
    assert "FileScan" in plan and plan.count("FileScan") == 1


def test_generator_follows_its_parameters(spark):
    b = workloads.synthesize(spark, n_items=1000, length=10, patterns=200, pattern_length=4, baskets=2000)
    s = bk.stats(b).first()
    assert s.n_baskets > 1950 and 8 < s.mean_length < 12 and 300 < s.n_items <= 1000
    assert b.groupBy("tid", "item").count().where("count > 1").count() == 0
    assert miner.mine(b, 0.02).levels()[:2] == [len([1 for x in b.groupBy("item").count().collect() if x["count"] >= bk.threshold(0.02, s.n_baskets)]), len([x for x in miner.mine(b, 0.02, pair_method="join").frequent if len(x) == 2])]
