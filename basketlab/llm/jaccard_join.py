"""Exact set-similarity join of documents on word shingles, with count-vector R-trees.

A document's set holds its distinct shingles of ``width`` words.  Its *point* counts the
shingles by hash group.  For two sets the overlap is at most the sum of the coordinates'
minima of their points, so points whose sum is too small need no look at the sets.

Plan
1. One pass over the texts gives each document its set's size, fingerprint and point, and
   the counts of all shingles in a hashed table of fixed size.  Copies share a fingerprint:
   from here on a set is one *node*.
2. The counts order the shingles, rare ones first, alike for all documents.  Of a linked pair
   the smaller set's first shingles (its *index* part) meet the larger set's first shingles
   (its *probe* part); only those are rows (shingle, node).  A passage that many documents
   share comes last and so stays out of them.
3. Sorted by size, every row of a shingle meets the last index row before it: a chain that
   joins all nodes which the shingle could link.  Chains form *clusters*.
4. An R-tree of a cluster's points keeps the pairs whose bound reaches the threshold; what
   hangs together by such pairs is a *family*.  Only spanning edges leave the task.
5. A family's sets go to one task, once.  R-trees give each node its candidates of other
   components, which are verified on the whole sets at once and joined in place: spanning
   links leave the task, whatever the number of pairs.
6. Components by alternating stars with checkpoints, or in one task while the edges are few;
   nothing is collected.

Large groups.  A cluster of over ``TREE_NODES`` nodes is searched by its shingles' lists
instead, and a list of over ``TREE_NODES`` keeps its chain.  A family of over
``FAMILY_NODES`` nodes or ``FAMILY_SHINGLES`` shingles is dealt into salted blocks, linked,
contracted and dealt anew; what is then still apart - nodes of shingles whose list holds more
than one component - is solved as smaller families, and where these are still too large,
every two blocks meet once.  A shingle of over ``HOT_ROWS`` rows is chained in salted parts.

The table of counts and all these limits change cost, never results.  Sets are compared by
64-bit hashes of their shingles.

Nulls and texts without words have empty sets, size 0, and are their own component; a row
whose doc_id is null gets a null component.  Repeated rows of a doc_id give repeated results;
rows of one doc_id with different texts count as linked.  Ties don't exist: the threshold is
an integer comparison.  Only the named columns are read.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import arrowtext as at

WIDTH = 5
PERCENT = 75
RTREE_FANOUT = 16
MOST_GROUPS = 1 << 16
TREE_BYTES = 32 << 20  # of points in a tree; more points are folded to fewer groups
TREE_NODES = 1 << 12  # of points in a tree
FAMILY_NODES = 1 << 10
FAMILY_SHINGLES = 1 << 22  # 32 MB of hashes
SALTED_TURNS = 2
HOT_ROWS = 1 << 16  # of a shingle, beyond the counts that chance gives it
COUNT_BITS = 22
SLICE = 1 << 14
ROWS_A_PART = 200_000  # of checkpointed edges and nodes
ALONE_PARTS = 10  # of edges whose components one task finds (2 million rows, 32 MB); beyond, rounds of all
FOREST_ROWS = 1 << 19  # of edges that a task holds before it joins them
SEND_IDS = 1_000_000  # at most so many document ids are broadcast (8 MB of ids); beyond, a join

_SALTS = at.mix64(np.arange(1, 65, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int = WIDTH, seed: int = 0):
    """For each row of a slab its sorted distinct shingle hashes (uint64)."""
    h, first = at.word_hashes(data, offsets, seed)
    n = len(h)
    roll = np.zeros(max(0, n - width + 1), np.uint64)
    for k in range(width):
        roll += h[k : n - width + 1 + k] * _SALTS[k]
    roll = at.mix64(roll)
    for i in range(len(offsets) - 1):
        a, b = int(first[i]), int(first[i + 1])
        if b - a >= width:
            yield np.unique(roll[a : b - width + 1])
        elif b > a:
            x = np.zeros(1, np.uint64)
            for k in range(a, b):
                x += h[k : k + 1] * _SALTS[k - a]
            yield at.mix64(x + np.uint64(b - a))
        else:
            yield np.zeros(0, np.uint64)


def sets_of(column, width: int, seed: int):
    data, offsets = at.utf8_parts(column)
    for i, j in at.slabs(offsets):
        yield from shingle_sets(data, offsets[i : j + 1], width, seed)


def groups_for(n: int) -> int:
    """Coordinates of a point: a power of two near a quarter of the set's size.  That parts
    unrelated texts; what remains is verified on the sets, which a family gets once."""
    g = 16
    while g < MOST_GROUPS and g * 4 < n:
        g *= 2
    return g


def point(s: np.ndarray) -> np.ndarray:
    g = groups_for(len(s))
    p = np.bincount((s >> np.uint64(20)).astype(np.int64) & (g - 1), minlength=g)
    return p.astype(np.uint8 if p.max(initial=0) < 256 else np.uint32)


def point_bytes(p: np.ndarray) -> bytes:
    """A point for the shuffle: small counts, which deflate well."""
    return bytes([p.itemsize]) + zlib.compress(p.tobytes(), 1)


def point_of(raw: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(raw[1:]), np.uint8 if raw[0] == 1 else np.uint32)


def folded(p: np.ndarray, g: int) -> np.ndarray:
    """The same points over fewer groups (groups are hash remainders of powers of two)."""
    if p.shape[-1] <= g:
        return p
    q = p.reshape(*p.shape[:-1], -1, g).sum(-2, dtype=np.uint32)
    return q.astype(np.uint8) if q.max(initial=0) < 256 else q


def least_sum(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    return np.minimum(p, q).sum(-1, dtype=np.int64)


def reaches(shared, a, b, percent: int):
    return 100 * shared >= percent * (a + b - shared)


def fingerprint(s: np.ndarray) -> tuple[int, int]:
    fp = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
    return int.from_bytes(fp[:8], "little", signed=True), int.from_bytes(fp[8:], "little", signed=True)


def prefix_lengths(n: int, percent: int) -> tuple[int, int]:
    """(index part, probe part) of a set of n: a pair that reaches the threshold shares at least
    2p/(100+p) of the smaller and p/100 of the larger set, so their parts have one in common."""
    return n - -(-2 * percent * n // (100 + percent)) + 1, n - -(-percent * n // 100) + 1


class RTree:
    """Bulk-loaded R-tree over points; answers which points' bound reaches the threshold."""

    def __init__(self, points: np.ndarray, size: np.ndarray, label: np.ndarray):
        self.order = self._tile(np.arange(len(points)), points)
        self.points, self.size = points[self.order], size[self.order]
        self.levels = []
        peak, least, most = self.points, self.size, self.size
        while True:
            cut = np.arange(0, len(peak), RTREE_FANOUT)
            peak, least, most = np.maximum.reduceat(peak, cut), np.minimum.reduceat(least, cut), np.maximum.reduceat(most, cut)
            self.levels.append((peak, least, most))
            if len(cut) <= 1:
                break
        self.relabel(label)

    def relabel(self, label: np.ndarray) -> None:
        """Take the components as they are now: a subtree of one component is passed over by it."""
        self.ranges = []
        low = high = label[self.order]
        for _ in self.levels:
            cut = np.arange(0, len(low), RTREE_FANOUT)
            low, high = np.minimum.reduceat(low, cut), np.maximum.reduceat(high, cut)
            self.ranges.append((low, high))

    @staticmethod
    def _tile(idx: np.ndarray, points: np.ndarray) -> np.ndarray:
        """Order by recursive halving on the widest coordinate."""
        out, stack = [], [idx]
        while stack:
            i = stack.pop()
            if len(i) <= RTREE_FANOUT:
                out.append(i)
                continue
            spread = points[i].max(0).astype(np.int64) - points[i].min(0)
            i = i[np.argsort(points[i, int(np.argmax(spread))], kind="stable")]
            half = (len(i) // 2 // RTREE_FANOUT or 1) * RTREE_FANOUT
            stack += [i[half:], i[:half]]
        return np.concatenate(out)

    def search(self, p: np.ndarray, n: int, own: int, percent: int) -> np.ndarray:
        """Positions (in the order given) whose bound with (p, n) reaches the threshold, but for
        subtrees that lie in the component ``own``."""
        live = np.arange(len(self.levels[-1][0]))
        for depth in range(len(self.levels) - 1, -1, -1):
            peak, least, most = self.levels[depth]
            low, high = self.ranges[depth]
            live = live[~((low[live] == own) & (high[live] == own))]
            bound = np.minimum(least_sum(peak[live], p), np.minimum(most[live], n))
            live = live[reaches(bound, n, least[live], percent)]
            live = (live[:, None] * RTREE_FANOUT + np.arange(RTREE_FANOUT)).ravel()
            live = live[live < (len(self.levels[depth - 1][0]) if depth else len(self.points))]
            if not len(live):
                return live
        bound = np.minimum(least_sum(self.points[live], p), np.minimum(self.size[live], n))
        return self.order[live[reaches(bound, n, self.size[live], percent)]]


class Labels:
    """Components of a group's positions; the smaller one takes the label of the larger."""

    def __init__(self, comp: np.ndarray):
        self.of = np.unique(comp, return_inverse=True)[1].astype(np.int64)
        order = np.argsort(self.of, kind="stable")
        self.members = dict(enumerate(np.split(order, np.flatnonzero(np.diff(self.of[order])) + 1)))

    def join(self, i: int, j: int) -> bool:
        a, b = int(self.of[i]), int(self.of[j])
        if a == b:
            return False
        if len(self.members[a]) < len(self.members[b]):
            a, b = b, a
        self.of[self.members[b]] = a
        self.members[a] = np.concatenate([self.members[a], self.members.pop(b)])
        return True


def stars(node: list, pairs) -> list:
    """(node, smallest node of its component) of all nodes that ``pairs`` of positions join."""
    root: dict[int, int] = {}

    def find(x):
        while root.setdefault(x, x) != x:
            root[x] = x = root[root[x]]
        return x

    for i, j in pairs:
        a, b = sorted((find(node[i]), find(node[j])))
        root[b] = a
    return [(x, find(x)) for x in list(root)]


def spanning(size: np.ndarray, comp: np.ndarray, points: list, percent: int, shared=None):
    """Pairs (i, j) that join the components of a group: all that reach the threshold by their
    bound or, given ``shared(i, js)``, by that overlap, but for pairs already joined.  Points are
    taken by their number of groups; a tree of smaller points is asked with larger ones folded."""
    labels = Labels(comp)
    dims = np.array([len(p) for p in points])
    for g in np.unique(dims):
        own = np.flatnonzero(dims == g)
        small = max(16, min(int(g), 1 << max(4, (TREE_BYTES // len(own)).bit_length() - 1)))
        flat = np.array([folded(points[i], small) for i in own])
        tree, joined = RTree(flat, size[own], labels.of[own]), 0
        place = np.full(len(size), -1)
        place[own] = np.arange(len(own))
        asking = np.flatnonzero((dims >= g) & (percent * size <= 100 * size[own].max()))
        for at_, i in enumerate(asking):
            if len(labels.members) == 1:
                return
            if joined and at_ % 64 == 0:
                tree.relabel(labels.of[own])
                joined = 0
            p = flat[place[i]] if place[i] >= 0 else folded(points[i], small)
            js = own[tree.search(p, int(size[i]), int(labels.of[i]), percent)]
            js = js[(labels.of[js] != labels.of[i]) & ((dims[i] > g) | (js > i))]
            if len(js) and shared is not None:
                js = js[reaches(shared(i, js), size[i], size[js], percent)]
            for j in js:
                if labels.join(int(i), int(j)):
                    joined += 1
                    yield int(i), int(j)


class Overlaps:
    """Overlaps of one set with many, over the dense numbers of a group's shingles."""

    def __init__(self, sets: list):
        self.start = np.r_[0, np.cumsum([len(s) for s in sets])]
        values, self.dense = np.unique(np.concatenate(sets), return_inverse=True)
        self.mark = np.zeros(len(values), bool)

    def __call__(self, i: int, js: np.ndarray) -> np.ndarray:
        own = self.dense[self.start[i] : self.start[i + 1]]
        self.mark[own] = True
        out = np.array([np.count_nonzero(self.mark[self.dense[self.start[j] : self.start[j + 1]]]) for j in js])
        self.mark[own] = False
        return out


def grouped(batches, n_key: int):
    """Rows of sorted batches by their first ``n_key`` columns: (key, columns as lists)."""
    key, held = None, []
    for b in at.sub_batches(batches, 512):
        for row in zip(*(c.to_pylist() for c in b.columns)):
            if row[:n_key] != key:
                if held:
                    yield key, list(zip(*held))
                key, held = row[:n_key], []
            held.append(row[n_key:])
    if held:
        yield key, list(zip(*held))


def edge_batch(pairs: list) -> pa.RecordBatch:
    flat = np.array(pairs, np.int64).reshape(-1, 2)
    return pa.RecordBatch.from_arrays([pa.array(flat[:, 0]), pa.array(flat[:, 1])], names=["a", "b"])


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every node of the edges and the smallest node of its component."""
    node, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = place[: len(a)], place[len(a) :]
    root = np.arange(len(node))
    while len(u):
        x, y = root[u], root[v]
        apart = x != y
        u, v, x, y = u[apart], v[apart], x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(up := root[root], root):
            root = up
    return node, node[root]


def forest_of(batches):
    """The forest of all edges (u, v) of a task; those held are joined now and then."""
    held, n = [np.zeros((2, 0), np.int64)], 0
    for b in batches:
        held.append(np.array([c.to_numpy() for c in b.columns]).reshape(2, -1))
        n += b.num_rows
        if n > FOREST_ROWS:
            held, n = [np.array(forest(*np.concatenate(held, 1)))], 0
    node, comp = forest(*np.concatenate(held, 1))
    for i in range(0, len(node), 1 << 16):
        yield pa.RecordBatch.from_arrays([pa.array(node[i : i + (1 << 16)]), pa.array(comp[i : i + (1 << 16)])], names=["node", "comp"])


def components(edges: DataFrame, parts: int | None = None, alone: int = ALONE_PARTS) -> DataFrame:
    """(node, comp) of every node of ``edges`` (a, b): comp is its component's smallest node.
    Edges of up to ``alone`` parts meet in one task.  Beyond, alternating large and small stars;
    each round is checkpointed, in as many parts as its rows need."""
    e = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v")
    if parts is None:
        e = at.checkpointed(e)
        parts = 1 + e.count() // ROWS_A_PART
    if parts <= alone:
        return at.checkpointed(e.repartition(1).mapInArrow(at.frugal(forest_of), "node long, comp long"))
    e = at.checkpointed(e.distinct().coalesce(parts))
    while True:
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        new = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        new = at.checkpointed(new.coalesce(parts))
        # Stars: a larger end has one smaller end, which is the larger end of no other edge.
        ends = new.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(new.select(F.col("v").alias("x"), F.lit(0).alias("up"), F.lit(1).alias("down")))
        ends = ends.groupBy("x").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
        if not ends.where("up + down > 1").limit(1).count():
            return new.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(new.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())
        e = new


class Join:
    """The steps of the plan; ``run`` gives one row per document."""

    def __init__(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT, family_nodes: int = FAMILY_NODES, tree_nodes: int = TREE_NODES, hot_rows: int = HOT_ROWS):
        self.spark = docs.sparkSession
        self.docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
        self.width, self.percent, self.seed = width, percent, 0
        self.family_nodes, self.tree_nodes, self.hot_rows = family_nodes, tree_nodes, hot_rows

    def scan(self) -> DataFrame:
        """kind 0: (doc_id, size, node, check, point) of documents; kind 1: a task's counts of
        shingles, in slices (node = slice, point = counts)."""
        width, seed = self.width, self.seed

        def run(batches):
            seen: set = set()
            counts, waiting, held = np.zeros(1 << COUNT_BITS, np.uint32), [], 0
            for b in at.sub_batches(batches, 2048):
                size, node, check, pts = [], [], [], []
                for s in sets_of(b.column(1), width, seed):
                    size.append(len(s))
                    if not len(s):
                        node.append(None), check.append(None), pts.append(None)
                        continue
                    a, c = fingerprint(s)
                    node.append(a), check.append(c)
                    pts.append(point_bytes(point(s)) if a not in seen else None)
                    if len(seen) < 200_000:
                        seen.add(a)
                    waiting.append((s >> np.uint64(64 - COUNT_BITS)).astype(np.uint32))
                    held += len(s)
                    if held > 1 << 18:
                        np.add.at(counts, np.concatenate(waiting), np.uint32(1))
                        waiting, held = [], 0
                yield pa.RecordBatch.from_arrays([pa.array([0] * len(size), pa.int32()), b.column(0), pa.array(size, pa.int64()), pa.array(node, pa.int64()), pa.array(check, pa.int64()), pa.array(pts, pa.binary())], names=["kind", "doc_id", "size", "node", "check", "point"])
            if held:
                np.add.at(counts, np.concatenate(waiting), np.uint32(1))
            slices = [(i, counts[i * SLICE : (i + 1) * SLICE]) for i in range(len(counts) // SLICE)]
            slices = [(i, point_bytes(c.astype(np.uint8 if c.max() < 256 else np.uint32))) for i, c in slices if c.any()]
            m = len(slices)
            none = pa.nulls(m, pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([1] * m, pa.int32()), none, none, pa.array([i for i, _ in slices], pa.int64()), none, pa.array([c for _, c in slices], pa.binary())], names=["kind", "doc_id", "size", "node", "check", "point"])

        return self.docs.mapInArrow(at.frugal(run), "kind int, doc_id long, size long, node long, check long, point binary")

    def ranks(self, scan: DataFrame) -> tuple[np.ndarray, float]:
        """Of every counter its count's rank, an eighth of an octave a step (4 MB in all, whatever
        the input), and the rank that chance gives: four times the median."""

        def run(batches):
            i, total = None, None
            for b in batches:
                for k, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    if k != i:
                        if i is not None:
                            yield done(i, total)
                        i, total = k, np.zeros(SLICE, np.uint64)
                    total += point_of(raw)
            if i is not None:
                yield done(i, total)

        def done(i, total):
            rank = np.minimum(255, np.floor(8 * np.log2(total + 1.0))).astype(np.uint8)
            return pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([rank.tobytes()], pa.binary())], names=["i", "rank"])

        slices = scan.where("kind = 1").select(F.col("node").alias("i"), "point").repartition(F.col("i")).sortWithinPartitions("i")
        out = np.zeros(1 << COUNT_BITS, np.uint8)
        for i, raw in slices.mapInArrow(at.frugal(run), "i long, rank binary").collect():
            out[i * SLICE : (i + 1) * SLICE] = np.frombuffer(raw, np.uint8)
        return out, float(np.median(out)) + 16

    def prefixes(self, ranks: np.ndarray, chance: float) -> DataFrame:
        """(shingle, salt, span, node) of the index and probe parts; span is twice the size, plus
        one outside the index part.  Parts of hot shingles count as index whole."""
        width, seed, percent, hot_rows = self.width, self.seed, self.percent, self.hot_rows
        held = self.spark.sparkContext.broadcast(ranks)
        octaves = np.exp2(np.arange(256) / 8)
        salts = np.where(np.arange(256) > chance, np.ceil((octaves - 2 ** (chance / 8)) / hot_rows), 1).clip(1).astype(np.int64)

        def run(batches):
            seen: set = set()
            rank = held.value
            for b in at.sub_batches(batches, 1024):
                sh, sa, sp, nd, ln = [], [], [], [], []
                for s in sets_of(b.column(0), width, seed):
                    if not len(s):
                        continue
                    node = fingerprint(s)[0]
                    if node in seen:
                        continue
                    if len(seen) < 500_000:
                        seen.add(node)
                    index, probe = prefix_lengths(len(s), percent)
                    r = rank[(s >> np.uint64(64 - COUNT_BITS)).astype(np.int64)]
                    first = np.argsort(r, kind="stable")[:probe]
                    parts = salts[r[first]]
                    span = np.full(probe, 2 * len(s), np.int32)
                    span[index:] += parts[index:] == 1
                    sh.append(s[first]), sp.append(span), nd.append(node), ln.append(probe)
                    sa.append(np.where(parts > 1, 1 + node % parts, 0).astype(np.int32))
                if sh:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sh).view(np.int64)), pa.array(np.concatenate(sa)), pa.array(np.concatenate(sp)), pa.array(np.repeat(np.array(nd, np.int64), ln))], names=["shingle", "salt", "span", "node"])

        return self.docs.where("doc_id is not null").select("text").mapInArrow(at.frugal(run), "shingle long, salt int, span int, node long")

    def chains(self, rows: DataFrame) -> DataFrame:
        """(shingle, a, b): every row of a shingle with the last index row before it whose size may
        match.  Rows stream, sorted; of a hot shingle's parts the chains' ends come with b null."""
        percent = self.percent

        def run(batches):
            last = [np.zeros(0, t) for t in (np.int64, np.int32, np.int32, np.int64)]
            for b in batches:
                if not b.num_rows:
                    continue
                sh, sa, sp, nd = (np.concatenate([x, b.column(i).to_numpy()]) for i, x in enumerate(last))
                n, k = len(sh), len(last[0])
                index = sp % 2 == 0
                before = np.r_[-1, np.maximum.accumulate(np.where(index, np.arange(n), -1))[:-1]]
                ok = (before >= 0) & (sh == sh[before]) & (sa == sa[before]) & (100 * (sp[before].astype(np.int64) // 2) >= percent * (sp.astype(np.int64) // 2))
                ok[:k] = False
                meets = np.flatnonzero(ok & (nd != nd[before]))
                ends = np.flatnonzero(~ok & (sa > 0))
                ends = ends[ends >= k]
                yield pa.RecordBatch.from_arrays([pa.array(np.r_[sh[meets], sh[ends]]), pa.array(np.r_[nd[meets], nd[ends]]), pa.array(np.r_[nd[before[meets]], nd[ends]], mask=np.r_[np.zeros(len(meets), bool), np.ones(len(ends), bool)])], names=["shingle", "a", "b"])
                i = np.flatnonzero(index)[-1:]
                last = [x[i] for x in (sh, sa, sp, nd)]

        dealt = rows.repartition(F.col("shingle"), F.col("salt")).sortWithinPartitions("shingle", "salt", "span", "node")
        return dealt.mapInArrow(at.frugal(run), "shingle long, a long, b long")

    def families(self, chains: DataFrame, scan: DataFrame) -> DataFrame:
        """(node, family): what hangs together by pairs whose bound reaches the threshold."""
        percent, most = self.percent, self.tree_nodes
        ends = chains.where("b is null").withColumn("b", F.lag("a").over(Window.partitionBy("shingle").orderBy("a"))).where("b is not null")
        edges = chains.where("b is not null").select("a", "b").unionByName(ends.select("a", "b"))
        cluster = components(edges, self.parts).select("node", F.col("comp").alias("cluster"))
        size = cluster.groupBy("cluster").agg(F.count("*").alias("n"))
        cluster = at.checkpointed(cluster.join(size, "cluster").coalesce(self.parts))
        wanted = scan.where("kind = 0 and point is not null").select("node", "size", "point")
        points = wanted.join(cluster.select("node"), "node", "left_semi").groupBy("node").agg(F.first("size").alias("size"), F.first("point").alias("point"))
        whole = cluster.where(F.col("n") <= most).select(F.lit(0).alias("list"), F.col("cluster").alias("key"), "node")
        large = cluster.where(F.col("n") > most).select("node")
        kept = None
        if large.limit(1).count():
            mine = chains.join(large.select(F.col("node").alias("a")), "a", "left_semi")
            ends = mine.select("shingle", F.explode(F.array("a", "b")).alias("node")).where("node is not null").distinct()
            longer = at.checkpointed(ends.groupBy("shingle").count().where(F.col("count") > most).select("shingle").coalesce(self.parts))
            lists = ends.join(longer, "shingle", "left_anti")
            lists = lists.select(F.lit(1).alias("list"), F.col("shingle").alias("key"), "node")
            mine = mine.join(longer, "shingle", "left_semi")
            apart = mine.where("b is null").withColumn("b", F.lag("a").over(Window.partitionBy("shingle").orderBy("a")))
            kept = mine.where("b is not null").select("a", "b").unionByName(apart.where("b is not null").select("a", "b"))

        def near(batches):
            out = []
            for _, (node, size, raw) in grouped(batches, 2):
                if len(node) > 1:
                    out += stars(node, spanning(np.array(size, np.int64), np.arange(len(node)), [point_of(p) for p in raw], percent))
                if len(out) > 20_000:
                    yield edge_batch(out)
                    out = []
            yield edge_batch(out)

        def within(groups):
            dealt = groups.join(points, "node").repartition(F.col("list"), F.col("key")).sortWithinPartitions("list", "key", "node")
            return dealt.select("list", "key", "node", "size", "point").mapInArrow(at.frugal(near), "a long, b long")

        family = within(whole).select(F.col("a").alias("node"), F.col("b").alias("family"))
        if kept is not None:
            family = family.unionByName(components(within(lists).unionByName(kept), self.parts).select("node", F.col("comp").alias("family")))
        return at.checkpointed(family.repartition(self.parts))

    def linked(self, groups: DataFrame) -> DataFrame:
        """(a, b): the nodes joined within groups (family, part, node, doc_id, comp), each with the
        smallest node that it is joined to; a group's sets meet in one task."""
        width, seed, percent = self.width, self.seed, self.percent

        def load(batches):
            for b in at.sub_batches(batches, 256):
                keep, members = [], []
                for s, node in zip(sets_of(b.column(0), width, seed), b.column(3).to_pylist()):
                    ok = len(s) > 0 and fingerprint(s)[0] == node
                    keep.append(ok)
                    if ok:
                        members.append(s.tobytes())
                rest = b.select([1, 2, 3, 4]).filter(pa.array(keep, pa.bool_()))
                yield pa.RecordBatch.from_arrays([*rest.columns, pa.array(members, pa.binary())], names=["family", "part", "node", "comp", "members"])

        def solve(batches):
            out = []
            for _, (node, comp, raw) in grouped(batches, 2):
                first = [i for i in range(len(node)) if i == 0 or node[i] != node[i - 1]]
                if len(first) > 1:
                    sets = [np.frombuffer(raw[i], np.uint64) for i in first]
                    size = np.array([len(s) for s in sets], np.int64)
                    pairs = spanning(size, np.array([comp[k] for k in first], np.int64), [point(s) for s in sets], percent, Overlaps(sets))
                    out += stars([node[k] for k in first], pairs)
                if len(out) > 20_000:
                    yield edge_batch(out)
                    out = []
            yield edge_batch(out)

        groups = at.checkpointed(groups.coalesce(self.parts))
        asked = F.broadcast(groups) if groups.count() <= SEND_IDS else groups
        texts = self.docs.join(asked, "doc_id").select("text", "family", "part", "node", "comp")
        sets = texts.mapInArrow(at.frugal(load), "family long, part int, node long, comp long, members binary")
        dealt = sets.repartition(F.col("family"), F.col("part")).sortWithinPartitions("family", "part", "node")
        return at.checkpointed(dealt.mapInArrow(at.frugal(solve), "a long, b long").repartition(self.parts))

    def joined(self, family: DataFrame, nodes: DataFrame, chains: DataFrame) -> DataFrame:
        """(node, comp) of all families; large ones in turns."""
        left = family.join(nodes, "node").select("family", "node", "doc_id", "size", F.col("node").alias("comp"))
        found = None
        for turn in range(SALTED_TURNS + 1):
            left = at.checkpointed(left.coalesce(self.parts))
            size = left.groupBy("family").agg(F.count("*").alias("n"), F.sum("size").alias("shingles"), F.min("comp").alias("x"), F.max("comp").alias("y")).where("x <> y")
            blocks = F.ceil(F.greatest(F.col("n") / self.family_nodes, F.col("shingles") / FAMILY_SHINGLES)).cast("int")
            sized = at.checkpointed(left.join(size.select("family", blocks.alias("k")), "family").coalesce(self.parts))
            columns = ["family", "part", "node", "doc_id", "comp"]
            small, large = sized.where("k <= 1").withColumn("part", F.lit(0)).select(*columns), sized.where("k > 1")
            if turn == 0:  # families of one task are done with
                done = self.linked(small).select(F.col("a").alias("node"), F.col("b").alias("comp"))
                small = small.where("false")
                if not large.limit(1).count():
                    return done
            mine = F.pmod(F.xxhash64("node", F.lit(turn)), 2 * F.col("k")).cast("int")
            if turn < SALTED_TURNS:
                dealt = large.withColumn("part", 1 + mine)
            else:  # every two blocks of half a group meet
                met = F.transform(F.sequence(F.lit(0), 2 * F.col("k") - 1), lambda o: 1 + F.least(o, mine) * 2 * F.col("k") + F.greatest(o, mine))
                dealt = large.withColumn("part", F.explode(met))
            got = self.linked(small.unionByName(dealt.select(*columns)))
            found = got if found is None else found.unionByName(got)
            if turn < SALTED_TURNS:
                left = self._apart(large, found, chains)
        return done.unionByName(components(found, 1 + found.count() // ROWS_A_PART).select("node", "comp"))

    def _apart(self, large: DataFrame, found: DataFrame, chains: DataFrame) -> DataFrame:
        """Of large families the nodes in shingles' lists that still hold several components,
        contracted and in families anew."""
        now = components(found, 1 + found.count() // ROWS_A_PART)
        own = at.checkpointed(large.select("node", "doc_id", "size", "family").join(now, "node", "left").withColumn("comp", F.coalesce("comp", "node")).coalesce(self.parts))
        if not own.groupBy("family").agg(F.min("comp").alias("x"), F.max("comp").alias("y")).where("x <> y").limit(1).count():
            return own.where("false")
        rows = chains.join(own.select(F.col("node").alias("a")), "a", "left_semi").select("shingle", F.explode(F.array("a", "b")).alias("node")).where("node is not null").distinct()
        rows = rows.join(own.select("node", "comp"), "node")
        mixed = rows.groupBy("shingle").agg(F.min("comp").alias("x"), F.max("comp").alias("y"), F.min("node").alias("head")).where("x <> y").select("shingle", "head")
        edges = rows.join(mixed, "shingle").select(F.col("node").alias("a"), F.col("head").alias("b"))
        again = components(edges, self.parts).select("node", F.col("comp").alias("family"))
        return own.drop("family").join(again, "node").select("family", "node", "doc_id", "size", "comp")

    def run(self) -> DataFrame:
        while True:
            scan, scanned = at.written(self.scan())
            docs = scan.where("kind = 0")
            clash = docs.where("node is not null").groupBy("node").agg(F.min("check").alias("x"), F.max("check").alias("y")).where("x <> y")
            if not clash.limit(1).count():
                break
            self.seed += 1  # two sets met in 64 bits: hash anew
            at.drop(self.spark, scanned)
        slim = at.checkpointed(docs.select("doc_id", "size", "node").coalesce(1 + docs.count() // ROWS_A_PART))
        chains, chained = at.written(self.chains(self.prefixes(*self.ranks(scan))))
        self.parts = 1 + chains.count() // ROWS_A_PART  # of the small tables that follow
        family = self.families(chains, scan)
        at.drop(self.spark, scanned)
        nodes = slim.where("doc_id is not null").join(family.select("node"), "node", "left_semi").groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.first("size").alias("size"))
        comp = self.joined(family, nodes, chains)
        at.drop(self.spark, chained)
        return self._answer(slim, comp)

    @staticmethod
    def _answer(docs: DataFrame, comp: DataFrame) -> DataFrame:
        """Component ids are smallest doc_ids.  Copies are one node; rows of one doc_id are linked."""
        node = docs.where("node is not null").join(comp, "node", "left").withColumn("comp", F.coalesce("comp", "node")).select("doc_id", "size", "comp")
        several = node.groupBy("doc_id").agg(F.min("comp").alias("b"), F.max("comp").alias("a")).where("doc_id is not null and a <> b")
        if several.limit(1).count():
            links = node.join(several.select("doc_id", "b"), "doc_id").select(F.col("comp").alias("a"), "b").where("a <> b")
            again = components(links).select(F.col("node").alias("comp"), F.col("comp").alias("joined"))
            node = node.join(again, "comp", "left").withColumn("comp", F.coalesce("joined", "comp")).drop("joined")
        least = node.groupBy("comp").agg(F.min("doc_id").alias("component_id"))
        full = node.join(least, "comp").select("doc_id", F.col("size").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))
        return full.unionByName(docs.where("node is null").select("doc_id", F.col("size").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def join(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    return Join(docs, id_col, text_col, width, percent).run()


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that represent their component: those of its smallest doc_id, each
    once where rows repeat; rows without doc_id stay.  The input's columns."""
    found = join(docs, id_col, text_col)
    gone = found.where("component_id <> doc_id").select(F.col("doc_id").alias(id_col)).distinct()
    kept = docs.join(gone, id_col, "left_anti")
    again = found.where("doc_id is not null").groupBy(F.col("doc_id").alias(id_col)).count().where("count > 1").select(id_col)
    first = Window.partitionBy(id_col).orderBy(text_col)
    once = kept.join(again, id_col, "left_semi").withColumn("_row", F.row_number().over(first)).where("_row = 1")
    return kept.join(again, id_col, "left_anti").select(*docs.columns).unionByName(once.select(*docs.columns))
