"""The methods that the doubling miner is compared with.  All return {itemset: support}, equal
to the miner's, over ids of the dictionary."""

from __future__ import annotations

from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import baskets as bk
from . import generate, layout
from .shared import cut, drop_folder, new_folder


ROWS_A_BATCH = 4096


class Prepared:
    """A view with item ids, and what the baselines share."""

    def __init__(self, baskets: DataFrame, minsup: float, block_bits: int = bk.BLOCK_BITS):
        self.spark = baskets.sparkSession
        view = new_folder(self.spark, "view")  # computed once, though read several times
        baskets.select("tid", "item").write.parquet(view)
        self.rows, self.blocks, self.total = bk.blocked(self.spark.read.parquet(view), block_bits)
        self.rows = cut(self.rows.select("tid", "item_id", "item", "block", "off"))
        drop_folder(self.spark, view)
        self.need = bk.threshold(minsup, self.total)
        got = self.rows.groupBy("item_id", "item").agg(F.count("*").alias("n")).orderBy("item_id").collect()
        self.names = [r.item for r in got]
        self.items = {(r.item_id,): int(r.n) for r in got}
        self.f1 = {s: n for s, n in self.items.items() if n >= self.need}

    def kept_rows(self) -> DataFrame:
        ids = self.spark.createDataFrame([s for s in sorted(self.f1)] or [(-1,)], "item_id int")
        return self.rows.join(F.broadcast(ids), "item_id", "left_semi")

    def named(self, frequent: dict) -> DataFrame:
        return self.spark.createDataFrame([(len(s), ",".join(self.names[i] for i in s), int(n)) for s, n in frequent.items()], "level int, itemset string, support long")


def by_prefix(itemsets) -> dict:
    """Number of each set by length and prefix: prefix -> (last items, numbers), both arrays."""
    table: dict = defaultdict(list)
    for k, s in enumerate(itemsets):
        table[s[:-1]].append((s[-1], k))
    return {p: tuple(np.array(x, np.int64) for x in zip(*sorted(v))) for p, v in table.items()}


def count_batch(item: np.ndarray, row: np.ndarray, n_rows: int, table: dict, deeper: set, hit: np.ndarray) -> None:
    """Add the counts of a batch of baskets (ids and row numbers) by depth-first search over the
    sets' prefixes: bitmaps of rows by item, one vector AND for all last items of a prefix."""
    if not len(item):
        return
    ids, at = np.unique(item, return_inverse=True)
    words = -(-n_rows // 64)
    flat = np.zeros((len(ids), words * 64), bool)
    flat[at, row] = True
    bits = np.packbits(flat, axis=1, bitorder="little").view(np.uint64)
    place = {int(i): k for k, i in enumerate(ids)}

    def go(prefix: tuple, own):
        last, number = table.get(prefix, (np.zeros(0, np.int64), None))
        k = np.searchsorted(ids, last)
        k[k == len(ids)] = 0
        here = np.flatnonzero(ids[k] == last)
        if len(here):
            both = bits[k[here]] if own is None else bits[k[here]] & own
            hit[number[here]] += np.bitwise_count(both).sum(1, dtype=np.int64)
        for i in deeper.get(prefix, ()):
            j = place.get(i)
            if j is not None:
                x = bits[j] if own is None else bits[j] & own
                if x.any():
                    go((*prefix, i), x)

    go((), None)


def count_horizontal(hil: DataFrame, itemsets: list[tuple]) -> dict[tuple, int]:
    """One scan of the row lists; partial counts per task, summed by key."""
    table = by_prefix(itemsets)
    deeper: dict = defaultdict(set)
    for p in table:
        for k in range(len(p)):
            deeper[p[:k]].add(p[k])
    held = hil.sparkSession.sparkContext.broadcast((table, {p: sorted(x) for p, x in deeper.items()}, len(itemsets)))

    def run(batches):
        table, deeper, n = held.value
        hit = np.zeros(n, np.int64)
        for b in batches:
            for k in range(0, b.num_rows, ROWS_A_BATCH):
                lists = b.column(0).slice(k, ROWS_A_BATCH)
                lens = np.diff(lists.offsets.to_numpy())
                count_batch(lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64), np.repeat(np.arange(len(lists)), lens), len(lists), table, deeper, hit)
        some = np.flatnonzero(hit)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(hit[some])], names=["n", "cnt"])

    got = hil.select("items").mapInArrow(run, "n long, cnt long").groupBy("n").agg(F.sum("cnt").alias("cnt")).collect()  # one row per candidate
    return {itemsets[r.n]: int(r.cnt) for r in got}


def apriori(p: Prepared, stats: dict | None = None) -> dict:
    """Level-wise: one scan of the row lists per level; pairs only of frequent items."""
    hil = cut(layout.to_hil(p.kept_rows()).where(F.size("items") > 1))
    found, family, scans = dict(p.f1), sorted(p.f1), 1
    while family:
        candidates = generate.apriori(family)
        if not candidates:
            break
        scans += 1
        counts = count_horizontal(hil, candidates)
        level = {c: n for c, n in counts.items() if n >= p.need}
        found.update(level)
        family = sorted(level)
    if stats is not None:
        stats["scans"] = scans
    return found


def count_known(p: Prepared, frequent) -> dict:
    """The foreknowledge counter: the frequent sets are given, one scan counts them."""
    sets = sorted(frequent)
    return count_horizontal(layout.to_hil(p.rows), sets)


def clique_tidlist(p: Prepared, stats: dict | None = None) -> dict:
    """Pair counts over all items, maximal cliques of each prefix class of the pair graph, and
    intersection of whole tid-lists within a clique.  A clique's lists meet in one task: that is
    the method's known weakness, its memory grows with the lists of its largest clique."""
    a, b = p.rows.select("tid", F.col("item_id").alias("a")), p.rows.select("tid", F.col("item_id").alias("b"))
    pairs = a.join(b, "tid").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))
    good = {(r.a, r.b): int(r.n) for r in pairs.where(F.col("n") >= p.need).collect()}
    near = defaultdict(set)
    for x, y in good:
        near[x].add(y)
        near[y].add(x)
    cliques: set = set()
    for x in sorted(near):
        later = {y for y in near[x] if y > x}
        for c in _maximal(later, near):
            cliques.add((x, *sorted(c)))
    cliques = [c for c in sorted(cliques) if len(c) > 2]
    found = dict(p.f1) | good
    if stats is not None:
        reads = Counter(i for c in cliques for i in c)
        stats["bytes_read"] = 4 * sum(n * p.items[(i,)] for i, n in reads.items()) + 4 * sum(p.items.values())
        stats["peak_bytes"] = max((4 * sum(p.items[(i,)] for i in c) for c in cliques), default=0)
        stats["cliques"] = len(cliques)
    if not cliques:
        return found
    c = p.spark.createDataFrame([(k, i) for k, s in enumerate(cliques) for i in s], "clique int, item_id int")
    need = p.need

    def within(table: pa.Table) -> pa.Table:
        block, offs = table["block"].to_numpy(), table["offs"].combine_chunks()
        base, total = {}, 0  # a tid's place in the clique's lists
        ends = offs.offsets.to_numpy()
        offs = offs.values.to_numpy()
        for k, x in enumerate(block.tolist()):
            base[x] = max(base.get(x, 0), int(offs[ends[k] : ends[k + 1]].max()) + 1)
        for x, n in base.items():
            base[x], total = total, total + n
        has = {i: np.zeros(total, bool) for i in set(table["item_id"].to_pylist())}
        for k, (i, x) in enumerate(zip(table["item_id"].to_pylist(), block.tolist())):
            has[i][base[x] + offs[ends[k] : ends[k + 1]]] = True
        out = []

        def grow(prefix, tids, rest):
            for k, i in enumerate(rest):
                x = tids[has[i][tids]]
                if len(x) >= need:
                    s = (*prefix, i)
                    if len(s) > 2:
                        out.append((list(s), len(x)))
                    grow(s, x, rest[k + 1 :])

        first = min(has)
        rest = sorted(i for i in has if i != first)
        grow((first,), np.flatnonzero(has[first]), rest)  # sets of the clique's prefix class
        return pa.table({"items": pa.array([o[0] for o in out], pa.list_(pa.int32())), "n": pa.array([o[1] for o in out], pa.int64())})

    lists = p.rows.join(F.broadcast(c.select("item_id").distinct()), "item_id", "left_semi").groupBy("item_id", "block").agg(F.collect_list("off").alias("offs"))
    got = lists.join(F.broadcast(c), "item_id").select("clique", "item_id", "block", "offs").groupBy("clique").applyInArrow(within, "items array<int>, n long").distinct()
    found.update({tuple(r["items"]): int(r.n) for r in got.collect()})
    return found


def _maximal(nodes: set, near: dict):
    """Maximal cliques (pivoting)."""
    def go(r, p, x):
        if not p and not x:
            yield r
            return
        pivot = max(p | x, key=lambda v: len(p & near[v]))
        for v in sorted(p - near[pivot]):
            yield from go(r | {v}, p & near[v], x & near[v])
            p = p - {v}
            x = x | {v}

    return go(set(), set(nodes), set())


def column_wise(p: Prepared, start: dict | None = None, lists: DataFrame | None = None) -> dict:
    """Vertical and level-wise: the tid-lists of F(k-1) are intersected with item lists.  Lists are
    cut by block, so no row grows with the data."""
    item = layout.to_vtl(p.kept_rows()).select("item_id", "block", F.col("offs").alias("more"))
    found = dict(p.f1)
    if start is None:
        family, lists = sorted(p.f1), layout.to_vtl(p.kept_rows()).select(F.array("item_id").alias("items"), "block", "offs")
    else:
        found, family = found | start, sorted(start)
    while family:
        candidates = generate.apriori(family) if len(family[0]) > 1 else list(combinations([s[0] for s in family], 2))
        if not candidates:
            break
        c = p.spark.createDataFrame([(list(s[:-1]), s[-1]) for s in candidates], "items array<int>, item_id int")
        joined = lists.join(F.broadcast(c), "items").join(item, ["item_id", "block"])
        nxt = joined.select(F.concat("items", F.array("item_id")).alias("items"), "block", F.array_intersect("offs", "more").alias("offs")).where(F.size("offs") > 0)
        nxt = cut(nxt)
        level = {tuple(r["items"]): int(r.n) for r in nxt.groupBy("items").agg(F.sum(F.size("offs")).alias("n")).where(F.col("n") >= p.need).collect()}
        found.update(level)
        family = sorted(level)
        if family:
            lists = nxt.join(F.broadcast(p.spark.createDataFrame([(list(s),) for s in family], "items array<int>")), "items", "left_semi")
    return found


def bitvector(p: Prepared) -> dict:
    """Uncompressed bit-vectors, level by level, by native bitmap aggregates."""
    vtv = cut(layout.to_vtv(p.kept_rows()))
    from .counter import bitmap_support

    found, family = dict(p.f1), sorted(p.f1)
    while family:
        candidates = generate.apriori(family) if len(family[0]) > 1 else list(combinations([s[0] for s in family], 2))
        if not candidates:
            break
        c = p.spark.createDataFrame([(list(s),) for s in candidates], "items array<int>")
        level = {tuple(r["items"]): int(r.support) for r in bitmap_support(vtv, c).where(F.col("support") >= p.need).collect()}
        found.update(level)
        family = sorted(level)
    return found


class FloorStore:
    """Pair tid-lists kept at a floor: later minSups are quick, but only above the floor.  Asked
    level by level (``query``), or by whole prefix classes, depth first (``query_classes``)."""

    def __init__(self, baskets: DataFrame, floor: float):
        self.p = Prepared(baskets, floor)
        self.floor = self.p.need
        item = layout.to_vtl(self.p.kept_rows())
        a = item.select(F.col("item_id").alias("a"), "block", F.col("offs").alias("x"))
        b = item.select(F.col("item_id").alias("b"), "block", F.col("offs").alias("y"))
        both = a.join(b, "block").where("a < b").select(F.array("a", "b").alias("items"), "block", F.array_intersect("x", "y").alias("offs")).where(F.size("offs") > 0)
        self.lists = cut(both)
        self.pairs = {tuple(r["items"]): int(r.n) for r in self.lists.groupBy("items").agg(F.sum(F.size("offs")).alias("n")).where(F.col("n") >= self.floor).collect()}

    def _start(self, minsup: float) -> tuple[dict, DataFrame]:
        need = bk.threshold(minsup, self.p.total)
        if need < self.floor:
            raise ValueError(f"a store built for {self.floor} can't answer {need}")
        self.p.need, self.p.f1 = need, {s: n for s, n in self.p.items.items() if n >= need}
        start = {s: n for s, n in self.pairs.items() if n >= need}
        kept = self.p.spark.createDataFrame([(list(s),) for s in start], "items array<int>")
        return start, self.lists.join(F.broadcast(kept), "items", "left_semi")

    def query(self, minsup: float) -> dict:
        start, lists = self._start(minsup)
        return column_wise(self.p, start, lists) if start else dict(self.p.f1)

    def query_classes(self, minsup: float) -> dict:
        """A class's pair lists meet in one task (the form's own weakness) and are joined there,
        each set with its later siblings."""
        start, lists = self._start(minsup)
        need = self.p.need

        def within(table: pa.Table) -> pa.Table:
            parts: dict = defaultdict(list)
            for items, block, offs in zip(table["items"].to_pylist(), table["block"].to_pylist(), table["offs"].to_pylist()):
                parts[tuple(items)].append((np.int64(block) << 32) + np.array(offs, np.int64))
            out = []

            def grow(members):
                for k, (s, x) in enumerate(members):
                    found = [((*s, t[-1]), np.intersect1d(x, y, assume_unique=True)) for t, y in members[k + 1 :]]
                    found = [(t, y) for t, y in found if len(y) >= need]
                    out.extend((list(t), len(y)) for t, y in found)
                    grow(found)

            grow([(s, np.concatenate(x)) for s, x in sorted(parts.items())])
            return pa.table({"items": pa.array([o[0] for o in out], pa.list_(pa.int32())), "n": pa.array([o[1] for o in out], pa.int64())})

        got = lists.groupBy(F.element_at("items", 1)).applyInArrow(within, "items array<int>, n long").collect()  # frequent sets only
        return dict(self.p.f1) | start | {tuple(r["items"]): int(r.n) for r in got}


def fp_growth(p: Prepared) -> dict:
    """An independent check by the built-in pattern-growth miner."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="items", minSupport=(p.need - 0.5) / p.total, minConfidence=1.0).fit(layout.to_hil(p.rows))
    return {tuple(sorted(r["items"])): int(r.freq) for r in model.freqItemsets.collect() if r.freq >= p.need}


#: (method, format, compressed, generator, scans, restriction)
TRAITS = [
    ("doubling miner", "vertical", True, "classes, shared searches", "one per pass", ""),
    ("level-wise", "horizontal", False, "join and prune", "one per level", ""),
    ("foreknowledge counter", "horizontal", False, "none", "one", "needs the answer"),
    ("clique tid-lists", "vertical", False, "cliques", "one per clique and item", "pair counts of all items first"),
    ("column-wise", "vertical", False, "join and prune", "several", "short and wide data"),
    ("bit-vectors", "vertical", False, "join and prune", "several", "memory"),
    ("floor store", "vertical", False, "prefix classes", "several", "no minSup below the floor"),
]


def traits(spark) -> DataFrame:
    return spark.createDataFrame(TRAITS, "method string, format string, compressed boolean, generator string, scans string, restriction string")
