"""Counting over the AND-graph of a block, and the relational forms of support counting."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import codec
from .shared import by_block

SLICE_BYTES = 256 << 20  # of bit rows of two neighbouring levels
CHUNK_BYTES = 64 << 20


def stream_counts(lists: list, left: list, right: list, leaves: int, updates: Counter | None = None) -> list[int]:
    """Reference semantics, tid by tid: a node that a child reports a tid to remembers it; the
    second child's report makes it a hit, which the node counts and reports upwards.
    ``lists`` are the leaves' sorted offsets.  Returns a count per node."""
    parents: list[list[int]] = [[] for _ in left]
    for n in range(leaves, len(left)):
        parents[left[n]].append(n)
        parents[right[n]].append(n)
    last, count = [-1] * len(left), [0] * len(left)
    events = sorted((int(t), k) for k in range(leaves) for t in lists[k])
    for tid, leaf in events:
        count[leaf] += 1
        work = [leaf]
        while work:
            for p in parents[work.pop()]:
                if updates is not None:
                    updates["node updates"] += 1
                if last[p] == tid:
                    count[p] += 1
                    work.append(p)
                else:
                    last[p] = tid
    return count


def to_words(offs: np.ndarray, n_words: int) -> np.ndarray:
    bits = np.zeros(n_words * 64, np.uint8)
    bits[offs] = 1
    return np.packbits(bits, bitorder="little").view(np.uint64)


def from_words(words: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(words.view(np.uint8), bitorder="little")).astype(np.int32)


class BlockCounter:
    """Counts one block's nodes, children before parents.

    ``repr`` picks how offsets are held while they are intersected: sorted lists, packed bits,
    or by density.  A node whose child is empty is never computed (its cone stays empty)."""

    def __init__(self, plan: dict, n_bits: int, repr: str = "auto"):
        self.plan, self.n_bits, self.repr = plan, n_bits, repr
        self.peak = self.intersections = 0

    def run(self, lists: list, keep: np.ndarray, trimmed: dict | None = None) -> tuple[np.ndarray, dict]:
        """(count of each node, offsets of the nodes in ``keep``).  ``lists``: offsets of the
        stored vectors.  ``trimmed``: leaf -> tops; such a leaf's offsets are the union of its
        tops' instead of its own."""
        dense = self.repr == "bits" or (self.repr == "auto" and sum(map(len, lists)) * 32 > max(1, len(lists)) * self.n_bits)
        return (self._bits if dense else self._lists)(lists, keep, trimmed)

    def _order(self):
        level, s = self.plan["level"], self.plan["stored"]
        first = s
        while first < len(level):
            stop = first
            while stop < len(level) and level[stop] == level[first]:
                stop += 1
            yield first, stop
            first = stop

    def _bits(self, lists, keep, trimmed):
        """Bit rows, in slices of the block so narrow that two levels of nodes fit SLICE_BYTES:
        counts add up over slices, offsets are joined."""
        words = max(1, -(-self.n_bits // 64))
        level = self.plan["level"]
        widest = max([len(lists), *np.unique(level[len(lists):], return_counts=True)[1].tolist()])
        step = max(1, SLICE_BYTES // (16 * max(1, widest)))
        whole = np.array([to_words(x, words) for x in lists], np.uint64).reshape(len(lists), words)
        count, parts = np.zeros(len(level), np.int64), {}
        want = set(np.flatnonzero(keep).tolist())
        of_top: dict[int, list] = {}
        for leaf, tops in (trimmed or {}).items():
            for t in tops:
                of_top.setdefault(t, []).append(leaf)
        asked = np.array(sorted(want | of_top.keys()), np.int64)
        for w in range(0, words, step):
            some, held = self._bit_slice(whole[:, w : w + step], want, of_top, asked)
            count += some
            for n, x in held.items():
                if len(x):
                    parts.setdefault(n, []).append(x + 64 * w)
        none = np.zeros(0, np.int32)
        named = {*np.flatnonzero(keep).tolist(), *(trimmed or {})}
        return count, {n: np.concatenate(parts[n]).astype(np.int32) if n in parts else none for n in named}

    def _bit_slice(self, below, want, of_top, asked):
        """``asked``: the nodes of ``want`` and ``of_top`` in order; only those that are not empty are looked at."""
        left, right = self.plan["left"], self.plan["right"]
        words = below.shape[1]
        count = np.zeros(len(left), np.int64)
        count[: len(below)] = np.bitwise_count(below).sum(1)
        base, held, union = 0, {}, {}
        for first, stop in self._order():
            here = np.zeros((stop - first, words), np.uint64)
            live = (count[left[first:stop]] > 0) & (count[right[first:stop]] > 0)
            rows = np.flatnonzero(live)
            step = max(1, CHUNK_BYTES // (words * 8))
            for i in range(0, len(rows), step):
                r = rows[i : i + step]
                both = below[left[first + r] - base] & below[right[first + r] - base]
                here[r], count[first + r] = both, np.bitwise_count(both).sum(1)
            self.intersections += len(rows)
            self.peak = max(self.peak, below.nbytes + here.nbytes)
            some = asked[np.searchsorted(asked, first) : np.searchsorted(asked, stop)]
            for n in some[count[some] > 0].tolist():
                if n in want:
                    held[n] = from_words(here[n - first])
                for leaf in of_top.get(n, ()):
                    if leaf in union:
                        union[leaf] |= here[n - first]
                    else:
                        union[leaf] = here[n - first].copy()
            base, below = first, here
        held |= {leaf: from_words(u) for leaf, u in union.items()}
        return count, held

    def _lists(self, lists, keep, trimmed):
        left, right = self.plan["left"], self.plan["right"]
        count = np.zeros(len(left), np.int64)
        count[: len(lists)] = [len(x) for x in lists]
        none = np.zeros(0, np.int32)
        nodes: list = list(lists) + [none] * (len(left) - len(lists))
        last_use = np.zeros(len(left), np.int64)
        for n in range(len(lists), len(left)):
            last_use[left[n]] = last_use[right[n]] = n
        need = set(np.flatnonzero(keep).tolist()) | {t for tops in (trimmed or {}).values() for t in tops}
        live = sum(x.nbytes for x in lists)
        for n in range(len(lists), len(left)):
            a, b = nodes[left[n]], nodes[right[n]]
            if len(a) and len(b):
                self.intersections += 1
                x = np.intersect1d(a, b, assume_unique=True)
                nodes[n], count[n] = x, len(x)
                live += x.nbytes
                self.peak = max(self.peak, live)
            for c in {int(left[n]), int(right[n])}:
                if last_use[c] == n and c not in need:
                    live -= nodes[c].nbytes
                    nodes[c] = none
        held = {n: nodes[n] for n in np.flatnonzero(keep).tolist()}
        for leaf, tops in (trimmed or {}).items():
            parts = [nodes[t] for t in tops if len(nodes[t])]
            held[leaf] = np.unique(np.concatenate(parts)) if parts else none
        return count, held


PASS_ROWS = "kind string, level int, itemset_id long, block int, n_bits int, cnt long, n_ones int, w0 int, w1 int, payload binary"


def run_pass(ctv: DataFrame, plan: dict, stored_ids: np.ndarray, written: dict, trimmed: dict | None, w0: int, w1: int, repr: str = "auto", size_of_leaf: int = 0) -> DataFrame:
    """One scan of the stored vectors: rows of counts (per node and task group), of written
    vectors and of statistics.  ``written``: node -> id of its new vector."""
    spark = ctv.sparkSession
    held = spark.sparkContext.broadcast((plan, np.asarray(stored_ids, np.int64), written, trimmed, w0, w1, repr))

    def kernel(table: pa.Table) -> pa.Table:
        plan, ids, written, trimmed, w0, w1, repr = held.value
        block, n_bits = table["block"][0].as_py(), table["n_bits"][0].as_py()
        got = {i: codec.decode(p, n, a, b) for i, n, a, b, p in zip(*(table[c].to_pylist() for c in ("itemset_id", "n_bits", "w0", "w1", "payload")))}
        none = np.zeros(0, np.int32)
        keep = np.zeros(len(plan["left"]), bool)
        if not trimmed:
            keep[list(written)] = True
        c = BlockCounter(plan, n_bits, repr)
        count, offs = c.run([got.get(i, none) for i in ids.tolist()], keep, trimmed)
        first = plan["first_candidate"]
        hot = first + np.flatnonzero(count[first:])
        rows = []
        for n, new in written.items():
            x = offs.get(n, none)
            if len(x):
                w = w0 or codec.choose_weight(n_bits / len(x))
                rows.append(("ctv", int(plan["level"][n]), int(new), 0, len(x), w, codec.encode(x, n_bits, w, w1)))
        rows.append(("stat", 0, 0, c.peak, 0, 0, None))
        rows.append(("stat", 1, 0, c.intersections, 0, 0, None))
        rows.append(("stat", 2, 0, sum(len(p) for p in table["payload"].to_pylist()), 0, 0, None))
        k, z, h = list(zip(*rows)), len(rows), len(hot)
        zero = np.zeros(h, np.int32)
        columns = {  # the counts, of which there are many, as arrays; then the other rows
            "kind": (["count"] * h, k[0], pa.string()), "level": (plan["level"][hot], k[1], pa.int32()), "itemset_id": (hot, k[2], pa.int64()), "block": (zero + block, [block] * z, pa.int32()),
            "n_bits": (zero + n_bits, [n_bits] * z, pa.int32()), "cnt": (count[hot], k[3], pa.int64()), "n_ones": (zero, k[4], pa.int32()), "w0": (zero, k[5], pa.int32()),
            "w1": (zero + w1, [w1] * z, pa.int32()), "payload": ([None] * h, k[6], pa.binary())}
        return pa.table({name: pa.chunked_array([pa.array(a, t), pa.array(b, t)], t) for name, (a, b, t) in columns.items()})

    return by_block(ctv).applyInArrow(kernel, PASS_ROWS)


def pair_counts(ctv: DataFrame, ids: list[int]) -> DataFrame:
    """(a, b, cnt): the pair pass.  A block's vectors of frequent items are turned back into short
    horizontal tuples in memory; pairs bump one triangular array, whose size the caller checks
    (Options.pair_limit); nothing is written."""
    order = np.array(sorted(ids), np.int64)

    def kernel(table: pa.Table) -> pa.Table:
        item, off = [], []
        for i, n, a, b, p in zip(*(table[c].to_pylist() for c in ("itemset_id", "n_bits", "w0", "w1", "payload"))):
            x = codec.decode(p, n, a, b)
            item.append(np.full(len(x), np.searchsorted(order, i)))
            off.append(x)
        item, off = np.concatenate(item), np.concatenate(off)
        o = np.lexsort((item, off))
        item, off = item[o], off[o]
        n = len(order)
        tri = np.zeros(n * (n - 1) // 2, np.int64)
        for lag in range(1, len(item)):
            same = off[lag:] == off[:-lag]
            if not same.any():
                break
            a, b = item[:-lag][same], item[lag:][same]
            slot = a * (2 * n - a - 1) // 2 + (b - a - 1)
            np.add.at(tri, slot, 1)
        slot = np.flatnonzero(tri)
        cnt = tri[slot]
        start = np.arange(n, dtype=np.int64) * (2 * n - np.arange(n, dtype=np.int64) - 1) // 2
        a = np.searchsorted(start, slot, "right") - 1
        b = slot - start[a] + a + 1
        return pa.table({"a": pa.array(order[a] if len(a) else a, pa.int64()), "b": pa.array(order[b] if len(b) else b, pa.int64()), "cnt": pa.array(cnt, pa.int64())})

    return by_block(ctv.select("block", "itemset_id", "n_bits", "w0", "w1", "payload")).applyInArrow(kernel, "a long, b long, cnt long").groupBy("a", "b").agg(F.sum("cnt").alias("cnt"))


def pairs_join(rows: DataFrame) -> DataFrame:
    """The pair pass as a self-join on the tid: for item counts whose triangle fits no task."""
    a = rows.select("tid", F.col("item_id").cast("long").alias("a"))
    b = rows.select("tid", F.col("item_id").cast("long").alias("b"))
    return a.join(b, "tid").where("a < b").groupBy("a", "b").agg(F.count("*").alias("cnt"))


def bitmap_support(vtv: DataFrame, candidates: DataFrame) -> DataFrame:
    """(items, support) by native bitmap aggregates: the AND of a candidate's item bitmaps in each
    bucket in which all of them occur.  ``candidates``: (items array<int>)."""
    c = candidates.select("items", F.explode("items").alias("item_id"))
    joined = c.join(vtv, "item_id").groupBy("items", "bucket").agg(F.count("*").alias("k"), F.bitmap_and_agg("bits").alias("both"))
    return joined.where(F.col("k") == F.size("items")).groupBy("items").agg(F.sum(F.bitmap_count("both")).alias("support"))


def join_support(rows: DataFrame, candidates: DataFrame) -> DataFrame:
    """(items, support) by equi-joins: baskets that hold all items of a candidate.  A basket's
    items are joined one by one, in order, and only along prefixes of candidates: its rows are
    shuffled once, by tid, and it makes as many rows as it holds prefixes."""
    from .shared import cut

    sets = F.array_sort(F.array_distinct("items"))
    c = cut(candidates.select("items", sets.alias("s")).distinct().where(F.size("s") > 0))
    longest = c.agg(F.max(F.size("s"))).first()[0]
    if longest is None:
        return c.select("items", F.lit(0).cast("long").alias("support")).limit(0)
    r = rows.select("tid", "item_id").repartition("tid")
    held, found = None, None
    for k in range(1, longest + 1):
        prefixes = c.where(F.size("s") >= k).select(F.slice("s", 1, k - 1).alias("own"), F.element_at("s", k).alias("item_id")).distinct()
        prefixes = F.broadcast(prefixes)  # no more rows than candidates
        if held is None:
            held = r.join(prefixes.drop("own"), "item_id").select("tid", F.array("item_id").alias("own"))
        else:
            held = held.join(r.hint("merge"), "tid").join(prefixes, ["own", "item_id"]).select("tid", F.concat("own", F.array("item_id")).alias("own"))
        if c.where(F.size("s") == k).limit(1).count():
            n = held.groupBy("own").agg(F.count("*").alias("support"))
            got = c.where(F.size("s") == k).join(n, F.col("s") == F.col("own")).select("items", "support")
            found = got if found is None else found.unionByName(got)
    return found


def independent_counts(lists: dict, candidates: list[tuple]) -> tuple[dict, int]:
    """The unshared form: every candidate intersects all its members' lists.  (counts, work)"""
    out, work = {}, 0
    for c in candidates:
        x = lists[c[0]]
        for i in c[1:]:
            work += 1
            x = np.intersect1d(x, lists[i], assume_unique=True)
        out[c] = len(x)
    return out, work
