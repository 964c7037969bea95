"""Exact top-k inner products by pivot-table elimination.

Components become integers floor(scale * x).  With the largest squared norm M of all
vectors, a vector gets one more coordinate sqrt(M - |v|^2) and a query the coordinate 0:
then |q - v|^2 = |q|^2 + M - 2 <q, v>, and the largest inner product is the smallest
distance.  Distances to many pivots are a table, one row per candidate; by the triangle
inequality the largest difference of two rows' entries is a lower bound of their distance.
A task takes its candidates block by block; a query evaluates a block's candidates in the
order of their bounds, in growing chunks, until the next bound exceeds its k-th distance.
Scores are exact integers; ties go to the smaller vector id.

Pivots are a farthest-first choice from a hash sample of about ``PIVOT_SAMPLE`` vectors.
Queries go out in blocks of ``QUERY_BLOCK`` against all candidates, so that what is broadcast
stays bounded; each task returns its k best per query, and a ranked window merges them.

Vectors that are null, or hold null or non-finite components, take no part, as rows with a
null id do; vectors of another length than the most frequent one are left out too.  Repeated
rows of an id count once.  With fewer than k candidates all are returned; an empty table
gives an empty result.  Only the named columns are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import arrowtext as at

PIVOTS = 48
PIVOT_SAMPLE = 2000
QUERY_BLOCK = 20_000
CANDIDATE_BLOCK = 4096
SLACK = 1e-6


def integers(frame: DataFrame, id_col: str, vector_col: str, scale: int) -> DataFrame:
    """(vec_id, v array<long>) of the vectors that take part."""
    x = F.col("x")
    ok = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    rows = frame.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("x"))
    rows = rows.where(F.col("vec_id").isNotNull() & x.isNotNull() & (F.size(x) > 0) & ok)
    return rows.select("vec_id", F.transform(x, lambda e: F.floor(e * scale).cast("long")).alias("v"))


def choose_pivots(sample: np.ndarray, n: int) -> np.ndarray:
    """Farthest-first points of the (lifted) sample."""
    if not len(sample):
        return sample
    far = ((sample - sample.mean(0)) ** 2).sum(1)
    picked = []
    for _ in range(min(n, len(sample))):
        i = int(np.argmax(far))
        if picked and far[i] <= 0:
            break
        picked.append(i)
        far = np.minimum(far, ((sample - sample[i]) ** 2).sum(1)) if len(picked) > 1 else ((sample - sample[i]) ** 2).sum(1)
    return sample[picked]


def lifted(v: np.ndarray, top: int) -> np.ndarray:
    extra = np.sqrt(np.maximum(0.0, top - (v.astype(np.float64) ** 2).sum(1)))
    return np.c_[v.astype(np.float64), extra]


def pivot_distances(x: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    d = (x**2).sum(1)[:, None] + (pivots**2).sum(1) - 2 * x @ pivots.T
    return np.sqrt(np.maximum(0, d))


class Search:
    """The k best candidates of each query, over candidate blocks."""

    def __init__(self, query_ids: np.ndarray, queries: np.ndarray, pivots: np.ndarray, top: int, k: int):
        self.ids, self.q, self.pivots, self.top, self.k = query_ids, queries, pivots, top, k
        self.lift = np.c_[queries.astype(np.float64), np.zeros(len(queries))]
        self.table = pivot_distances(self.lift, pivots)
        self.norm = (queries.astype(np.float64) ** 2).sum(1)
        self.best = [(np.zeros(0, np.int64), np.zeros(0, np.int64)) for _ in query_ids]
        self.evaluated = 0

    def add(self, ids: np.ndarray, v: np.ndarray) -> None:
        table = pivot_distances(lifted(v, self.top), self.pivots)
        for i in range(len(self.ids)):
            low = np.abs(table - self.table[i]).max(1) if self.table.shape[1] else np.zeros(len(ids))
            order = np.argsort(low, kind="stable")
            low = low[order]
            got_ids, got = self.best[i]
            at_, step = 0, 64
            while at_ < len(order):
                if len(got) >= self.k:
                    # |q - v|^2 = |q|^2 + M - 2 score: the distance of the k-th score
                    reach = np.sqrt(max(0.0, self.norm[i] + self.top - 2.0 * got[self.k - 1])) * (1 + SLACK) + SLACK
                    last = int(np.searchsorted(low, reach, "right"))
                    if last <= at_:
                        break
                    part = order[at_ : min(at_ + step, last)]
                else:
                    part = order[at_ : at_ + step]
                at_ += len(part)
                step *= 2
                part = part[ids[part] != self.ids[i]]
                self.evaluated += len(part)
                s = v[part] @ self.q[i]
                all_ids, all_s = np.r_[got_ids, ids[part]], np.r_[got, s]
                o = np.lexsort((all_ids, -all_s))
                o = o[np.r_[True, all_ids[o][1:] != all_ids[o][:-1]]] if len(o) else o  # repeated rows
                o = o[: self.k]
                got_ids, got = all_ids[o], all_s[o]
            self.best[i] = (got_ids, got)


def search(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5, every: int = 50, scale: int = 256, pivots: int = PIVOTS) -> DataFrame:
    """query_id, rank, vec_id, score of every row whose id is divisible by ``every``."""
    spark = vectors.sparkSession
    rows = integers(vectors, id_col, vector_col, scale)
    squared = F.aggregate("v", F.lit(0).cast("long"), lambda a, e: a + e * e)
    sizes = rows.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n"), F.max(squared).alias("top")).orderBy(F.desc("n"), "d").limit(1).collect()
    schema = "query_id long, rank int, vec_id long, score long"
    if not sizes:
        return spark.createDataFrame([], schema)
    dim, total, top = sizes[0].d, sizes[0].n, sizes[0].top
    rows = rows.where(F.size("v") == dim)
    sample = np.array([r.v for r in rows.where(at.unit_hash(F.col("vec_id")) < min(1.0, PIVOT_SAMPLE / total)).select("v").distinct().collect()], np.int64).reshape(-1, dim)
    pivot = choose_pivots(lifted(np.array(sorted(map(tuple, sample.tolist())), np.int64).reshape(-1, dim), top), pivots)
    asked = rows.where(F.col("vec_id") % every == 0)
    n_blocks = max(1, -(-asked.count() // QUERY_BLOCK))
    found = None
    for block in range(n_blocks):
        mine = asked if n_blocks == 1 else asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)) == block)
        got = {r.vec_id: r.v for r in mine.collect()}  # about QUERY_BLOCK rows, counted above
        ids = np.array(sorted(got), np.int64)
        held = spark.sparkContext.broadcast((ids, np.array([got[i] for i in ids.tolist()], np.int64).reshape(-1, dim), pivot, top, k))

        def run(batches, held=held):
            s = Search(*held.value)
            for b in at.sub_batches(batches, CANDIDATE_BLOCK):
                if b.num_rows:
                    s.add(b.column(0).to_numpy(), b.column(1).flatten().to_numpy().reshape(b.num_rows, -1))
            q = np.concatenate([np.full(len(x[0]), i) for i, x in zip(s.ids, s.best)]) if len(s.ids) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([
                pa.array(q.astype(np.int64)),
                pa.array(np.concatenate([x[0] for x in s.best] or [np.zeros(0, np.int64)])),
                pa.array(np.concatenate([x[1] for x in s.best] or [np.zeros(0, np.int64)])),
            ], names=["query_id", "vec_id", "score"])

        part = rows.mapInArrow(at.frugal(run), "query_id long, vec_id long, score long")
        found = part if found is None else found.unionByName(part)
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    found = found.distinct().withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return found.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
