"""The four classical layouts and the compressed one, each with its inverse.

``rows`` below is the output of baskets.blocked: (tid, item_id, block, off)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import codec
from .shared import by_block

CTV = "level int, itemset_id long, items array<int>, block int, n_bits int, n_ones int, w0 int, w1 int, payload binary"
BITS_A_BUCKET = 32768  # fixed value: what one bitmap aggregate covers


def to_hil(rows: DataFrame) -> DataFrame:
    """Rows of item lists."""
    return rows.groupBy("tid").agg(F.array_sort(F.collect_set("item_id")).alias("items"))


def from_hil(hil: DataFrame) -> DataFrame:
    return hil.select("tid", F.explode("items").alias("item_id"))


def _bitmap(rows: DataFrame, key: str, bit: str, value: str) -> DataFrame:
    pos = F.col(bit).cast("long") + 1
    return rows.groupBy(key, F.bitmap_bucket_number(pos).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(pos)).alias(value))


def _positions(frame: DataFrame, key: str, value: str, bit: str, kind: str) -> DataFrame:
    """Set bits of bitmaps, by an expression over their non-zero bytes."""
    byte = lambda i: F.conv(F.hex(F.substring(F.col(value), i + 1, 1)), 16, 10).cast("int")
    each = frame.select(key, "bucket", value, F.explode(F.sequence(F.lit(0), F.octet_length(value) - 1)).alias("i")).withColumn("b", byte(F.col("i"))).where("b > 0")
    bits = F.filter(F.sequence(F.lit(0), F.lit(7)), lambda k: F.expr("b").bitwiseAND(F.pow(F.lit(2), k).cast("int")) > 0)
    base = (F.col("bucket") - 1) * BITS_A_BUCKET + F.col("i") * 8
    return each.select(key, base.alias("base"), F.explode(bits).alias("k")).select(key, (F.col("base") + F.col("k")).cast(kind).alias(bit))


def to_hiv(rows: DataFrame) -> DataFrame:
    """Rows of item bits, by buckets of 32768 items."""
    return _bitmap(rows, "tid", "item_id", "bits")


def from_hiv(hiv: DataFrame) -> DataFrame:
    return _positions(hiv, "tid", "bits", "item_id", "int")


def to_vtl(rows: DataFrame) -> DataFrame:
    """Columns of tid lists, cut by block: no row grows with the data."""
    return rows.groupBy("item_id", "block").agg(F.array_sort(F.collect_set("off")).alias("offs"))


def from_vtl(vtl: DataFrame) -> DataFrame:
    return vtl.select("item_id", "block", F.explode("offs").alias("off"))


def to_vtv(rows: DataFrame) -> DataFrame:
    """Columns of tid bits, by buckets of 32768 tids (native tids, not offsets)."""
    return _bitmap(rows, "item_id", "tid", "bits")


def from_vtv(vtv: DataFrame) -> DataFrame:
    return _positions(vtv, "item_id", "bits", "tid", "long")


def to_ctv(rows: DataFrame, blocks: DataFrame, w0: int = codec.W0, w1: int = codec.W1) -> DataFrame:
    """Compressed tid-vectors of all items: one kernel call per block; w0 = 0 chooses a weight
    for each vector from its mean gap."""
    data = rows.select("block", "item_id", "off").join(F.broadcast(blocks), "block")  # one row per block

    def kernel(table: pa.Table) -> pa.Table:
        item, off = table["item_id"].to_numpy(), table["off"].to_numpy()
        block, n_bits = table["block"][0].as_py(), table["n_bits"][0].as_py()
        order = np.lexsort((off, item))
        item, off = item[order], off[order]
        cut = np.flatnonzero(np.r_[True, np.diff(item) > 0])
        out = []
        for a, b in zip(cut, np.r_[cut[1:], len(item)]):
            x = np.unique(off[a:b])
            w = w0 or codec.choose_weight(n_bits / len(x))
            out.append((int(item[a]), len(x), w, codec.encode(x, n_bits, w, w1)))
        k = len(out)
        return pa.table({
            "level": pa.array([1] * k, pa.int32()), "itemset_id": pa.array([o[0] for o in out], pa.int64()), "items": pa.array([[o[0]] for o in out], pa.list_(pa.int32())),
            "block": pa.array([block] * k, pa.int32()), "n_bits": pa.array([n_bits] * k, pa.int32()), "n_ones": pa.array([o[1] for o in out], pa.int32()),
            "w0": pa.array([o[2] for o in out], pa.int32()), "w1": pa.array([w1] * k, pa.int32()), "payload": pa.array([o[3] for o in out], pa.binary())})

    return data.groupBy("block").applyInArrow(kernel, CTV)


def to_ctv_by_block(rows: DataFrame, w0: int = codec.W0, w1: int = codec.W1) -> DataFrame:
    """The same from rows (block, item_id, tid): a tid's offset is its rank among the block's tids,
    so that nothing but the shuffle by block comes before the kernel."""

    def kernel(table: pa.Table) -> pa.Table:
        item = table["item_id"].to_numpy()
        tids, off = np.unique(table["tid"].to_numpy(), return_inverse=True)
        n_bits, block = len(tids), table["block"][0].as_py()
        order = np.lexsort((off, item))
        item, off = item[order], off[order]
        cut = np.flatnonzero(np.r_[True, np.diff(item) > 0])
        ids, ones, weight, payload = [], [], [], []
        for a, b in zip(cut, np.r_[cut[1:], len(item)]):
            x = np.unique(off[a:b])
            w = w0 or codec.choose_weight(n_bits / len(x))
            ids.append(int(item[a])), ones.append(len(x)), weight.append(w), payload.append(codec.encode(x, n_bits, w, w1))
        k = len(ids)
        return pa.table({
            "level": pa.array([1] * k, pa.int32()), "itemset_id": pa.array(ids, pa.int64()), "items": pa.array([[i] for i in ids], pa.list_(pa.int32())),
            "block": pa.array([block] * k, pa.int32()), "n_bits": pa.array([n_bits] * k, pa.int32()), "n_ones": pa.array(ones, pa.int32()),
            "w0": pa.array(weight, pa.int32()), "w1": pa.array([w1] * k, pa.int32()), "payload": pa.array(payload, pa.binary())})

    return by_block(rows.select("block", "item_id", "tid")).applyInArrow(kernel, CTV)


def from_ctv(ctv: DataFrame) -> DataFrame:
    """(item_id, block, off) of level-1 vectors; decoding goes straight to offsets."""
    def run(batches):
        for b in batches:
            item, block, n, w0, w1, raw = (b.column(i).to_pylist() for i in range(6))
            offs = [codec.decode(p, m, x, y) for p, m, x, y in zip(raw, n, w0, w1)]
            lens = [len(o) for o in offs]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(item, lens).astype(np.int32)), pa.array(np.repeat(block, lens).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, np.int32), *offs]).astype(np.int32))], names=["item_id", "block", "off"])

    return ctv.select("itemset_id", "block", "n_bits", "w0", "w1", "payload").mapInArrow(run, "item_id int, block int, off int")


def reduce_hil(hil: DataFrame, frequent_ids: DataFrame) -> DataFrame:
    """The horizontal reduction: lists without infrequent items (one extra write)."""
    return to_hil(from_hil(hil).join(frequent_ids.select("item_id"), "item_id", "left_semi"))
