"""Run codec of tid-vectors, its sizes, and the reference encodings.

A vector of ``n_bits`` is a sequence of runs, a (maybe empty) run of ones first.  A run of R
with weight W (a power of two; w1 for ones, w0 for zeros) takes R // W one-bits, a zero bit,
and R mod W in log2 W bits.  The zeros after the last one are a run too.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

W0, W1 = 256, 1  # fixed values: the published weights
ISLAND_CHUNK = 1 << 17  # bits whose runs one window partition finds


def log2_of(w: int) -> int:
    if w < 1 or w & (w - 1):
        raise ValueError(f"a weight is a power of two, not {w}")
    return w.bit_length() - 1


def runs_of(offs: np.ndarray, n_bits: int) -> np.ndarray:
    """Lengths of the alternating runs, ones first."""
    offs = np.asarray(offs, np.int64)
    if not len(offs):
        return np.array([0, n_bits] if n_bits else [0], np.int64)
    first = np.flatnonzero(np.r_[True, np.diff(offs) > 1])
    start = offs[first]
    stop = np.r_[offs[first[1:] - 1], offs[-1]] + 1
    gaps = start - np.r_[0, stop[:-1]]
    out = np.empty(2 * len(start), np.int64)
    out[0::2], out[1::2] = gaps, stop - start
    out = np.r_[0, out] if start[0] > 0 else out[1:]
    return np.r_[out, n_bits - stop[-1]] if stop[-1] < n_bits else out


def encode(offs: np.ndarray, n_bits: int, w0: int = W0, w1: int = W1) -> bytes:
    run = runs_of(offs, n_bits)
    shift = np.empty(len(run), np.int64)
    shift[0::2], shift[1::2] = log2_of(w1), log2_of(w0)
    tall = run >> shift
    rest = run - (tall << shift)
    begin = np.cumsum(tall + 1 + shift) - (tall + 1 + shift)
    bits = np.zeros(int((tall + 1 + shift).sum()), np.uint8)
    edge = np.zeros(len(bits) + 1, np.int64)
    np.add.at(edge, begin, 1)
    np.add.at(edge, begin + tall, -1)
    bits[np.cumsum(edge)[:-1] > 0] = 1
    for k in range(int(shift.max(initial=0))):
        ok = shift > k
        bits[(begin + tall + shift - k)[ok]] = (rest[ok] >> k) & 1
    return np.packbits(bits).tobytes()


def decode(payload: bytes, n_bits: int, w0: int = W0, w1: int = W1) -> np.ndarray:
    """Offsets of the ones; the vector itself is never built."""
    bits = np.unpackbits(np.frombuffer(payload, np.uint8))
    n = len(bits)
    zero = np.flatnonzero(bits == 0)
    nxt = zero[np.minimum(np.searchsorted(zero, np.arange(n)), len(zero) - 1)].tolist() if n else []
    rest = []
    for w in (w1, w0):
        value, k = np.zeros(n + 1, np.int64), log2_of(w)
        for j in range(k):
            value[: max(0, n - j)] += bits[j:].astype(np.int64) << (k - 1 - j)
        rest.append(value.tolist())
    p = seen = 0
    shift, odd = (log2_of(w1), log2_of(w0)), 0
    starts, lens = [], []
    while p < n:
        z = nxt[p]
        run = ((z - p) << shift[odd]) + (rest[odd][z + 1] if shift[odd] else 0)
        p = z + 1 + shift[odd]
        if odd == 0 and run:
            starts.append(seen)
            lens.append(run)
        seen += run
        odd ^= 1
        if seen >= n_bits:
            break
    if not starts:
        return np.zeros(0, np.int32)
    lens = np.array(lens)
    ends = np.cumsum(lens)
    return (np.arange(ends[-1]) - np.repeat(ends - lens, lens) + np.repeat(np.array(starts), lens)).astype(np.int32)


decode_offsets = decode


def encoded_bits(offs: np.ndarray, n_bits: int, w0: int = W0, w1: int = W1) -> int:
    run = runs_of(offs, n_bits)
    return int((run[0::2] // w1 + 1 + log2_of(w1)).sum() + (run[1::2] // w0 + 1 + log2_of(w0)).sum())


def rle_encode(offs: np.ndarray, n_bits: int) -> np.ndarray:
    """One 32-bit word per run: the classical scheme, two words for every isolated one."""
    return runs_of(offs, n_bits).astype(np.int32)


def rle_decode(words: np.ndarray) -> np.ndarray:
    ends = np.cumsum(words)
    parts = [np.arange(e - n, e) for e, n in zip(ends[0::2], words[0::2])]
    return np.concatenate(parts).astype(np.int32) if parts else np.zeros(0, np.int32)


def size_of(fmt: str, n_ones: int, n_bits: int, w0: int = W0, offs: np.ndarray | None = None) -> int:
    """Bytes of one vector as a tid-list, a raw vector, run words or the run codec."""
    if fmt == "list":
        return 4 * n_ones
    if fmt == "vector":
        return -(-n_bits // 8)
    if fmt == "rle":
        return 4 * len(runs_of(offs, n_bits))
    if fmt == "ctv":
        return -(-encoded_bits(offs, n_bits, w0) // 8)
    raise ValueError(fmt)


def frequent_bound(minsup: float, w0: int = W0) -> float:
    """Most bits a one of a vector with support ``minsup`` can cost: separator and unit of its
    run, the zero run before it, and its share of the whole weights of zeros."""
    return 2 + (1 + log2_of(w0)) + 1 / (w0 * minsup)


def choose_weight(mean_gap: float) -> int:
    """The power of two near 0.69 of the mean gap: best for geometric gaps."""
    return 1 << max(0, round(np.log2(max(1.0, 0.69 * mean_gap))))


def islands(baskets: DataFrame, group=("item_id", "block"), chunk: int = ISLAND_CHUNK) -> DataFrame:
    """(group, first, last, ones, gap): the runs of ones of every vector and the zeros before each.
    Runs are found within chunks of ``chunk`` bits, so that a long vector is many tasks' work; only
    the two outer runs of a chunk meet along the whole vector, where seams are closed."""
    group = list(group)
    x = baskets.select(*group, F.floor(F.col("off") / chunk).alias("chunk"), F.col("off").cast("long").alias("off"))
    by = Window.partitionBy(*group, "chunk").orderBy("off")
    x = x.withColumn("gap", F.col("off") - F.lag("off").over(by) - 1)
    x = x.withColumn("isle", F.sum(F.when(F.col("gap") > 0, 1).otherwise(0)).over(by.rowsBetween(Window.unboundedPreceding, 0)))
    isle = x.groupBy(*group, "chunk", "isle").agg(F.min("off").alias("first"), F.max("off").alias("last"), F.count("*").alias("ones"), F.max("gap").alias("gap"))
    outer = isle.withColumn("top", F.max("isle").over(Window.partitionBy(*group, "chunk")))
    edge = (F.col("isle") == 0) | (F.col("isle") == F.col("top"))
    inner = outer.where(~edge).select(*group, "first", "last", "ones", "gap")
    along = Window.partitionBy(*group).orderBy("first")
    ends = outer.where(edge).withColumn("before", F.coalesce(F.lag("last").over(along), F.lit(-1)))
    ends = ends.withColumn("gap", F.when(F.col("isle") == 0, F.col("first") - F.col("before") - 1).otherwise(F.col("gap")))
    ends = ends.withColumn("run", F.sum(F.when((F.col("gap") > 0) | (F.col("first") == 0), 1).otherwise(0)).over(along.rowsBetween(Window.unboundedPreceding, 0)))
    closed = ends.groupBy(*group, "run").agg(F.min("first").alias("first"), F.max("last").alias("last"), F.sum("ones").alias("ones"), F.max("gap").alias("gap"))
    return inner.unionByName(closed.drop("run"))


def size_frame(baskets: DataFrame, n_bits, w0: int = W0, w1: int = W1, group=("item_id", "block"), chunk: int = ISLAND_CHUNK) -> DataFrame:
    """bits and run counts of every vector, by gaps-and-islands over (group, off), no codec.
    ``n_bits``: a column or value that is the same for all rows of a vector."""
    group = list(group)
    z, o = log2_of(w0), log2_of(w1)
    cost = lambda r, w, k: F.floor(r / F.lit(w)) + 1 + k
    per = islands(baskets, group, chunk).groupBy(*group).agg(
        F.sum(cost(F.col("ones"), w1, o) + F.when(F.col("gap") > 0, cost(F.col("gap"), w0, z)).otherwise(0)).alias("inner"),
        F.sum("ones").alias("n_ones"), F.max("last").alias("last"), F.count("*").alias("one_runs"),
        F.sum(F.when(F.col("gap") > 0, 1).otherwise(0)).alias("zero_runs"), F.min("first").alias("head"),
    )
    if isinstance(n_bits, str):
        per = per.join(baskets.groupBy(*group).agg(F.max(n_bits).alias("n_bits")), group)
    else:
        per = per.withColumn("n_bits", n_bits)
    tail = F.col("n_bits") - F.col("last") - 1
    lead = F.when(F.col("head") > 0, 1 + o).otherwise(0)  # an empty first run of ones
    return per.select(
        *group, F.col("n_ones").cast("long").alias("n_ones"), F.col("n_bits").cast("long").alias("n_bits"),
        (F.col("inner") + lead + F.when(tail > 0, cost(tail, w0, z)).otherwise(0)).cast("long").alias("bits"),
        (F.col("one_runs") + F.col("zero_runs") + F.when(F.col("head") > 0, 1).otherwise(0) + F.when(tail > 0, 1).otherwise(0)).cast("long").alias("rle_words"),
    )
