"""The doubling miner: passes that count levels i+1..2i at once over compressed vectors."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baskets as bk
from . import codec, counter, generate, graph, layout
from .shared import cut, drop_folder, new_folder


@dataclass
class Options:
    block_bits: int = bk.BLOCK_BITS
    w0: int = codec.W0
    w1: int = codec.W1
    pair_method: str = "triangular"  # or join, intersect
    pair_limit: int = 4000  # frequent items: a triangle of 64 MB; beyond it pairs are joined
    repr: str = "auto"
    max_candidates: int | None = None
    max_levels_per_pass: int | None = None
    write_policy: str = "cover"  # or all_leaves, top
    write_mode: str = "top_down"  # or bottom_up, frequent_only
    cover: str = "greedy"  # or before, overlapped, after
    prefer: str = "high"
    pair_policy: str = "prefix"
    max_level: int | None = None
    keep_base: bool = True


@dataclass
class PassStats:
    number: int
    start_level: int
    top_level: int
    candidates: dict = field(default_factory=dict)
    leaves_regenerated: int = 0
    leaves_written: int = 0
    bytes_read: int = 0
    bytes_written: int = 0
    peak_bytes: int = 0
    intersections: int = 0
    seconds: float = 0.0


@dataclass
class Result:
    spark: SparkSession
    frequent: dict  # items tuple -> support
    names: dict  # item of each id that is frequent
    total: int
    threshold: int
    passes: list
    base: str  # folder of the level-1 vectors
    folders: list  # every folder that existed, with the pass that dropped it

    def frame(self) -> DataFrame:
        """(level, itemset, support): items by name, in order, joined by commas."""
        rows = [(len(s), ",".join(self.names[i] for i in s), int(n)) for s, n in self.frequent.items()]
        return self.spark.createDataFrame(rows, "level int, itemset string, support long")

    def itemsets(self) -> DataFrame:
        """(level, items array<string>, support)."""
        rows = [(len(s), [self.names[i] for i in s], int(n)) for s, n in self.frequent.items()]
        return self.spark.createDataFrame(rows, "level int, items array<string>, support long")

    def pass_frame(self) -> DataFrame:
        rows = [(p.number, p.start_level, p.top_level, sum(p.candidates.values()), p.leaves_regenerated, p.leaves_written, p.bytes_read, p.bytes_written, p.peak_bytes, p.intersections, p.seconds) for p in self.passes]
        return self.spark.createDataFrame(rows, "pass int, start_level int, top_level int, candidates long, leaves_regenerated long, leaves_written long, bytes_read long, bytes_written long, peak_bytes long, intersections long, seconds double")

    def levels(self) -> list[int]:
        out: list[int] = []
        for s in self.frequent:
            while len(out) < len(s):
                out.append(0)
            out[len(s) - 1] += 1
        return out


def _scan(spark: SparkSession, folder: str, ids: list[int] | None) -> DataFrame:
    """Stored vectors, only those of the read list: each is read once in a pass."""
    ctv = spark.read.parquet(folder)
    if ids is None:
        return ctv
    listed = spark.createDataFrame([(int(i),) for i in ids], "itemset_id long")
    return ctv.join(F.broadcast(listed), "itemset_id", "left_semi")  # as many rows as the pass has leaves


def _store(spark: SparkSession, frame: DataFrame, label: str, partition: str | None = None) -> str:
    path = new_folder(spark, label)
    w = frame.write
    (w.partitionBy(partition) if partition else w).parquet(path)
    return path


@dataclass
class Store:
    """Level-1 vectors, the dictionary and the number of baskets: any minSup can start here.  The
    dictionary stays in its files; the driver reads the items that are frequent."""

    folder: str
    items: DataFrame  # item_id, item, support
    total: int
    n_items: int
    bytes: int

    def frequent(self, need: int) -> list:
        return self.items.where(F.col("support") >= need).orderBy("item_id").collect()

    @cached_property
    def names(self) -> list:
        """All items by id, for small dictionaries."""
        return [r.item for r in self.frequent(0)]

    @cached_property
    def counts(self) -> dict:
        return {r.item_id: r.support for r in self.frequent(0)}


def build_store(baskets: DataFrame, opts: Options | None = None) -> Store:
    """Pass 1: baskets become compressed vectors of all items, frequent or not.  The view is
    computed once; its rows are shuffled by block, and offsets are ranks within the block's task."""
    o = opts or Options()
    spark = baskets.sparkSession
    b = cut(baskets.select("tid", "item"))
    about, n_rows = b.agg(F.approx_count_distinct("tid"), F.count("*")).first()
    n_blocks = max(bk.block_count(spark, int(1.1 * about), o.block_bits), -(-n_rows // bk.BLOCK_ROWS))
    items = cut(bk.dictionary(b))
    rows = b.join(items.select("item", "item_id"), "item").select(F.pmod(F.xxhash64("tid"), F.lit(n_blocks)).cast("int").alias("block"), "item_id", "tid")
    vectors = layout.to_ctv_by_block(rows, o.w0, o.w1).sortWithinPartitions("itemset_id", "block")
    folder = _store(spark, vectors, "pass1")
    sizes = spark.read.parquet(folder).groupBy("block").agg(F.max("n_bits").alias("n"), F.sum(F.octet_length("payload")).alias("b"))
    total, size = sizes.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("b"), F.lit(0))).first()
    return Store(folder, items, total, items.count(), size)


def mine(baskets: DataFrame, minsup: float, **options) -> Result:
    """All frequent itemsets of (tid, item) with their supports."""
    o = Options(**options)
    began = time.time()
    store = build_store(baskets, o)
    first = PassStats(1, 0, 1, {1: store.n_items}, 0, store.n_items, 0, store.bytes, 0, 0, time.time() - began)
    return mine_store(baskets.sparkSession, store, minsup, o, [first])


def mine_store(spark: SparkSession, store: Store, minsup: float, opts: Options | None = None, done: list | None = None) -> Result:
    """The passes from 2 on, over a store that any earlier run may have built."""
    o = opts or Options()
    need = bk.threshold(minsup, store.total)
    known = store.frequent(need)
    support: dict[tuple, int] = {(r.item_id,): r.support for r in known}
    passes, folders = list(done or []), [(store.folder, None)]
    result = Result(spark, support, {r.item_id: r.item for r in known}, store.total, need, passes, store.folder, folders)
    singles = sorted(i for (i,) in support)
    if len(singles) < 2 or o.max_level == 1:
        return result
    began = time.time()
    found = _pairs(spark, store, singles, need, o)
    support.update(found)
    passes.append(PassStats(len(passes) + 1, 1, 2, {2: len(singles) * (len(singles) - 1) // 2}, 0, 0, 0, 0, 8 * len(singles) * (len(singles) - 1) // 2, 0, time.time() - began))
    level = 2
    family = sorted(found)
    folder, pairs, ids = store.folder, {s: (s[0], s[1]) for s in family}, None  # stored key: item id
    while family and (o.max_level is None or level < o.max_level):
        began = time.time()
        upto = min(2 * level, o.max_level or 2 * level)
        if o.max_levels_per_pass:
            upto = min(upto, level + o.max_levels_per_pass)
        candidates, top = generate.levels(family, level, upto, o.max_candidates, lambda f: generate.grow(f, spark))
        if not candidates:
            break
        stats = PassStats(len(passes) + 1, level, top, {k: len(v) for k, v in candidates.items()})
        frequent_tops, next_folder, next_pairs = _count(spark, o, folder, pairs, ids, family, candidates, top, support, need, stats)
        if folder != store.folder:
            drop_folder(spark, folder.rpartition("/kind=")[0] or folder)  # of no more use
        folders.append((next_folder, len(passes) + 2))
        folder, (pairs, ids) = next_folder, next_pairs
        family, level = frequent_tops, top
        stats.seconds = time.time() - began
        passes.append(stats)
    if folder != store.folder:
        drop_folder(spark, folder.rpartition("/kind=")[0] or folder)
    if not o.keep_base:
        drop_folder(spark, store.folder)
    return result


def _pairs(spark, store: Store, singles: list[int], need: int, o: Options) -> dict:
    ctv = _scan(spark, store.folder, singles)
    method = o.pair_method if len(singles) <= o.pair_limit or o.pair_method != "triangular" else "join"
    if method == "triangular":
        counts = counter.pair_counts(ctv, singles)
    elif method == "join":
        rows = layout.from_ctv(ctv).select((F.col("block").cast("long") * F.lit(1 << 32) + F.col("off")).alias("tid"), "item_id")
        counts = counter.pairs_join(rows)
    else:
        rows = layout.from_ctv(ctv).select((F.col("block").cast("long") * F.lit(o.block_bits) + F.col("off")).alias("tid"), "item_id")
        both = spark.createDataFrame([([a, b],) for k, a in enumerate(singles) for b in singles[k + 1 :]], "items array<int>")
        counts = counter.bitmap_support(layout.to_vtv(rows), both).select(F.element_at("items", 1).cast("long").alias("a"), F.element_at("items", 2).cast("long").alias("b"), F.col("support").alias("cnt"))
    return {(int(r.a), int(r.b)): int(r.cnt) for r in counts.where(F.col("cnt") >= need).collect()}


def _count(spark, o: Options, folder, pairs, ids, family, candidates, top, support, need, stats):
    """One pass: count all candidates in one scan and write what the next pass needs."""
    stored = sorted({x for s in family for x in pairs[s]})
    number = {s: (ids[s] if ids else s) for s in stored}
    g = graph.AndGraph(stored, family, pairs, candidates, o.pair_policy, support)
    tops = candidates[top]
    size = len(family[0])
    choice: dict[tuple, tuple] = {}
    written: dict[int, int] = {}
    trimmed: dict[int, list] | None = None
    more = len(tops) > 1  # a single top set joins with nothing
    if o.write_policy == "top":
        choice = {t: (t, t) for t in tops}
    elif o.write_policy == "cover" and o.cover != "after" and more:
        choice = graph.cover(tops, size, support, graph.estimate(candidates, support), o.cover, o.prefer)
    if o.write_policy == "all_leaves" or (o.write_policy == "cover" and o.cover == "after"):
        keep = list(family)
    else:
        keep = sorted({x for p in choice.values() for x in p})
    new_ids = {s: k for k, s in enumerate(keep)}
    written = {g.node[s]: k for s, k in new_ids.items()}
    if o.write_policy == "cover" and o.write_mode in ("top_down", "frequent_only") and choice:
        trimmed = {}
        for t, p in choice.items():
            for x in {*p}:
                trimmed.setdefault(g.node[x], []).append(g.node[t])
    scan = _scan(spark, folder, [number[s] for s in stored])
    plan, where = g.plan(), np.array([number[s] for s in stored], np.int64)
    if trimmed is not None and o.write_mode == "frequent_only":  # counts first, a second scan writes
        first = counter.run_pass(scan, plan, where, {}, None, o.w0, o.w1, o.repr)
        counts = {r.itemset_id: r.n for r in first.where("kind = 'count'").groupBy("itemset_id").agg(F.sum("cnt").alias("n")).collect()}
        trimmed = {leaf: [t for t in ts if counts.get(t, 0) >= need] for leaf, ts in trimmed.items()}
        written = {n: k for n, k in written.items() if trimmed.get(n)}
        trimmed = {leaf: ts for leaf, ts in trimmed.items() if ts}
        new_ids = {s: k for s, k in new_ids.items() if g.node[s] in written}
    out = counter.run_pass(scan, plan, where, written, trimmed, o.w0, o.w1, o.repr)
    path = _store(spark, out, f"pass{stats.number}", "kind")
    rows = spark.read.parquet(path)
    key = F.when(F.col("kind") == "count", F.col("itemset_id")).when(F.col("kind") == "stat", F.col("level").cast("long"))
    sums = rows.groupBy("kind", key.alias("key")).agg(F.sum("cnt").alias("n"), F.max("cnt").alias("most"), F.sum(F.octet_length("payload")).alias("bytes"))
    for r in sums.where((F.col("kind") != "count") | (F.col("n") >= need)).collect():  # frequent itemsets only
        if r.kind == "count":
            support[g.sets[r.key]] = int(r.n)
        elif r.kind == "ctv":
            stats.bytes_written = r.bytes
        elif r.key == 0:
            stats.peak_bytes = r.most
        elif r.key == 1:
            stats.intersections = r.n
        else:
            stats.bytes_read = r.n
    stats.leaves_regenerated, stats.leaves_written = len(family), len(new_ids)
    good = [t for t in tops if t in support]
    if o.write_policy == "all_leaves" or (o.write_policy == "cover" and o.cover == "after"):
        choice = {t: next(iter(graph.splits(t, size))) for t in good}
    return sorted(good), f"{path}/kind=ctv" if good else path, ({t: choice[t] for t in good if t in choice}, new_ids)
