"""The experiments, re-expressed on the given tables, and the synthetic generator."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import baselines as bl
from . import baskets as bk
from . import measures as ms
from . import miner

MINSUPS = (0.0025, 0.005, 0.0075, 0.01, 0.015, 0.02)


def response_time(spark: SparkSession, sf_dir: str, view: str = "order_tags", minsups=MINSUPS, methods=("doubling", "clique")) -> DataFrame:
    """Seconds, traffic, memory and passes of each method at each minSup."""
    b = bk.view(spark, sf_dir, view)
    out = []
    for m in minsups:
        for name in methods:
            if name == "doubling":
                t, r = ms.timed(miner.mine, b, m)
                read, wrote = ms.traffic(r)
                out.append((view, float(m), name, t, ms.seconds_without_conversion(r), read, wrote, ms.peak_bytes(r), len(r.passes), len(r.frequent)))
            else:
                s: dict = {}
                def go():
                    p = bl.Prepared(b, m)
                    f = {"clique": lambda: bl.clique_tidlist(p, s), "apriori": lambda: bl.apriori(p, s), "column_wise": lambda: bl.column_wise(p), "bitvector": lambda: bl.bitvector(p)}[name]
                    return f()
                t, r = ms.timed(go)
                out.append((view, float(m), name, t, t, s.get("bytes_read", 0), 0, s.get("peak_bytes", 0), s.get("scans", 0), len(r)))
    return spark.createDataFrame(out, "view string, minsup double, method string, seconds double, seconds_without_conversion double, bytes_read long, bytes_written long, peak_bytes long, scans int, itemsets long")


def compare(b: DataFrame, minsup: float, methods) -> dict:
    """{method: (seconds, {itemset: support})} over one view at one minSup, nothing shared: pass 1
    and preparation count, but for the kept store's pass 1 and the foreknowledge counter's sets."""
    out: dict = {}
    spark = b.sparkSession
    for m in methods:
        if m == "doubling":
            t, r = ms.timed(miner.mine, b, minsup)
            out[m] = t, r.frequent
        elif m == "kept store":
            store = miner.build_store(b)
            t, r = ms.timed(miner.mine_store, spark, store, minsup)
            out[m] = t, r.frequent
        elif m == "foreknowledge":
            sets = next(iter(out.values()))[1] if out else miner.mine(b, minsup).frequent
            out[m] = ms.timed(lambda: bl.count_known(bl.Prepared(b, minsup), sets))
        else:
            f = {"level-wise": bl.apriori, "clique": bl.clique_tidlist, "column-wise": bl.column_wise, "bit-vectors": bl.bitvector}[m]
            out[m] = ms.timed(lambda: f(bl.Prepared(b, minsup)))
    return out


def scalability(spark: SparkSession, sf_dirs, view: str = "order_tags", minsup: float = 0.0025, methods=("doubling", "clique")) -> DataFrame:
    """Time and peak memory of each method at several sizes, as ratios to the smallest."""
    seen: dict = {m: [] for m in methods}
    for d in sf_dirs:
        b = bk.view(spark, d, view)
        size = b.select("tid").distinct().count()
        for m in methods:
            s: dict = {}
            if m == "doubling":
                t, r = ms.timed(miner.mine, b, minsup)
                peak, n = ms.peak_bytes(r), len(r.frequent)
            else:
                t, r = ms.timed(lambda: bl.clique_tidlist(bl.Prepared(b, minsup), s))
                peak, n = s["peak_bytes"], len(r)
            seen[m].append((size, t, peak, n))
    rows = []
    for m, points in seen.items():
        for (x, y), (size, t, peak, n) in zip(ms.scaleup([p[:2] for p in points]), sorted(points)):
            rows.append((m, size, x, float(t), y, int(peak), n))
    return spark.createDataFrame(rows, "method string, baskets long, size_ratio double, seconds double, time_ratio double, peak_bytes long, itemsets int")


def known_counter(spark: SparkSession, sf_dir: str, view: str, minsup: float) -> tuple[float, float]:
    """Seconds of the miner and of the foreknowledge counter on its result."""
    b = bk.view(spark, sf_dir, view)
    t, r = ms.timed(miner.mine, b, minsup)
    p = bl.Prepared(b, minsup)
    return t, ms.timed(bl.count_known, p, r.frequent)[0]


def pruning_extract(spark: SparkSession, sf_dir: str, view: str = "order_tags", minsup: float = 0.01) -> DataFrame:
    """Candidates per level, leaves regenerated and written, bytes, for each cover and write mode."""
    b = bk.view(spark, sf_dir, view)
    store = miner.build_store(b)
    rows = []
    for cover in ("after", "before", "overlapped", "greedy"):
        for prefer in ("high", "low") if cover == "greedy" else ("high",):
            for mode in ("top_down", "bottom_up"):
                r = miner.mine_store(spark, store, minsup, miner.Options(cover=cover, prefer=prefer, write_mode=mode))
                for p in r.passes:
                    if p.start_level > 1:
                        rows.append((cover, prefer, mode, p.start_level, sum(p.candidates.values()), p.leaves_regenerated, p.leaves_written, p.bytes_read, p.bytes_written))
    return spark.createDataFrame(rows, "cover string, prefer string, mode string, start_level int, candidates long, regenerated long, written long, bytes_read long, bytes_written long")


def synthesize(spark: SparkSession, n_items: int = 1000, length: float = 10, patterns: int = 2000, pattern_length: float = 4, baskets: int = 2_000_000, seed: int = 42, correlation: float = 0.5, corruption: float = 0.5) -> DataFrame:
    """(tid, item) of synthetic retail baskets: a pool of patterns with exponential weights that
    share items with their predecessor; a basket draws patterns, each thinned by its corruption
    level, until its Poisson size is reached.  The pool is bounded by the parameters; baskets are
    drawn in the tasks, each from its own seed."""
    r = np.random.default_rng(seed)
    pool, last = [], np.zeros(0, np.int64)
    for _ in range(patterns):
        k = max(1, r.poisson(pattern_length))
        old = last[r.permutation(len(last))[: min(len(last), int(k * min(1, r.exponential(correlation))))]]
        new = r.choice(n_items, k, replace=k > n_items)
        last = np.unique(np.r_[old, new])[:k] if len(old) else np.unique(new)
        pool.append(last)
    weight = np.cumsum(r.exponential(1, patterns))
    noise = np.clip(r.normal(corruption, 0.1, patterns), 0, 1)
    held = spark.sparkContext.broadcast((pool, weight / weight[-1], noise))

    def run(batches):
        pool, cum, noise = held.value
        for b in batches:
            tid, item = [], []
            for t in b.column(0).to_pylist():
                g = np.random.default_rng((seed, t))
                size, got = max(1, g.poisson(length)), set()
                for _ in range(4 * size):
                    k = int(np.searchsorted(cum, g.random()))
                    part = pool[k][g.random(len(pool[k])) >= noise[k] * g.random()]
                    if len(got) + len(part) > size and got and g.random() < 0.5:
                        break
                    got.update(part.tolist())
                    if len(got) >= size:
                        break
                tid += [t] * len(got)
                item += sorted(got)
            yield pa.RecordBatch.from_arrays([pa.array(tid, pa.int64()), pa.array([str(i) for i in item], pa.string())], names=["tid", "item"])

    return spark.range(baskets).mapInArrow(run, "tid long, item string")
