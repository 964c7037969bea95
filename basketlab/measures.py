"""Cost measures: what a run took, read, wrote and held."""

from __future__ import annotations

import time
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import codec, generate


def timed(f, *args, **kw):
    """(seconds, result): wall clock around an action, pre-processing included."""
    began = time.perf_counter()
    out = f(*args, **kw)
    return time.perf_counter() - began, out


def seconds_without_conversion(result) -> float:
    """A mining run without pass 1, as if the store had been kept."""
    return sum(p.seconds for p in result.passes if p.start_level > 0)


def traffic(result) -> tuple[int, int]:
    """Bytes of vectors read and written over all passes."""
    return sum(p.bytes_read for p in result.passes), sum(p.bytes_written for p in result.passes)


def peak_bytes(result) -> int:
    return max((p.peak_bytes for p in result.passes), default=0)


def scaleup(points: list[tuple[float, float]]) -> list[tuple[float, float]]:
    """(size ratio, time ratio) to the smallest of (size, seconds)."""
    base = min(points)
    return [(round(s / base[0], 6), round(t / base[1], 6)) for s, t in sorted(points)]


def format_sizes(baskets: DataFrame, w0: int = codec.W0) -> DataFrame:
    """One row of bytes: tid-lists, item-lists with a tid word, raw vectors, run words, run codec.
    The TID axis is one block here, so that sizes compare with the published ones."""
    tids = baskets.select("tid").distinct()
    total = tids.count()
    ranked = tids.repartitionByRange(F.col("tid"))
    from .baskets import dense_ids

    off = dense_ids(ranked, "tid", "off")
    rows = baskets.join(off, "tid").select(F.col("item").alias("item_id"), F.lit(0).alias("block"), "off")
    per = codec.size_frame(rows, F.lit(total), w0)
    return per.agg(
        (F.sum("n_ones") * 4 + F.lit(4 * total)).alias("hil_bytes"), (F.sum("n_ones") * 4).alias("vtl_bytes"),
        (F.count("*") * F.lit(-(-total // 8))).alias("vtv_bytes"), (F.sum("rle_words") * 4).alias("rle_bytes"),
        F.sum(F.ceil(F.col("bits") / 8)).alias("ctv_bytes"),
    )


def probe_counts(family) -> dict[str, int]:
    """Looks into other classes that each generator needs for the same candidates."""
    out = {}
    for name, f in (("classes", generate.classes), ("one_by_one", generate.one_by_one), ("apriori", generate.apriori)):
        c: Counter = Counter()
        f(family, c)
        out[name] = c["class looks"]
    return out
