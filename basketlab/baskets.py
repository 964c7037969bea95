"""Basket views over the given tables, the item dictionary, and transaction blocks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import cut

BLOCK_BITS = 1 << 17
LEAST_BLOCK = 1 << 13
BLOCK_ROWS = 1 << 22  # (tid, item) pairs that one task turns into vectors

#: View name -> SQL over the tables' views; the same text runs in both engines.
VIEWS = {
    "order_tags": "SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey UNION SELECT l_orderkey, p_type FROM lineitem JOIN part ON l_partkey = p_partkey",
    "order_part": "SELECT DISTINCT l_orderkey AS tid, CAST(l_partkey AS STRING) AS item FROM lineitem",
    "order_brand": "SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "order_name": "SELECT DISTINCT l_orderkey AS tid, p_name AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "order_supp": "SELECT DISTINCT l_orderkey AS tid, CAST(l_suppkey AS STRING) AS item FROM lineitem",
    "cust_part": "SELECT DISTINCT o_custkey AS tid, CAST(l_partkey AS STRING) AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "cust_brand": "SELECT DISTINCT o_custkey AS tid, p_brand AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "user_day_events": "SELECT DISTINCT user_id * 1000 + dayofyear(ts) AS tid, event_type AS item FROM events",
    "line_attrs": """SELECT DISTINCT l_orderkey * 10 + l_linenumber AS tid, item FROM (
        SELECT l_orderkey, l_linenumber, concat('flag=', l_returnflag) AS item FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('status=', l_linestatus) FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('quantity=', CAST(CAST(floor(l_quantity / 10) AS INT) AS STRING)) FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('discount=', CAST(CAST(round(l_discount * 100) AS INT) AS STRING)) FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('tax=', CAST(CAST(round(l_tax * 100) AS INT) AS STRING)) FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('year=', CAST(year(l_shipdate) AS STRING)) FROM lineitem
        UNION ALL SELECT l_orderkey, l_linenumber, concat('brand=', p_brand) FROM lineitem JOIN part ON l_partkey = p_partkey
        UNION ALL SELECT l_orderkey, l_linenumber, concat('type=', p_type) FROM lineitem JOIN part ON l_partkey = p_partkey
        UNION ALL SELECT l_orderkey, l_linenumber, concat('priority=', o_orderpriority) FROM lineitem JOIN orders ON l_orderkey = o_orderkey
        UNION ALL SELECT l_orderkey, l_linenumber, concat('order=', o_orderstatus) FROM lineitem JOIN orders ON l_orderkey = o_orderkey
        UNION ALL SELECT l_orderkey, l_linenumber, concat('segment=', c_mktsegment) FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey) x""",
    "open_order_tags": "SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'O' UNION SELECT l_orderkey, p_type FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'O'",
}
#: Views over words need another spelling in each engine: (Spark, DuckDB).
WORD_VIEWS = {
    "doc_head": (
        "SELECT DISTINCT doc_id AS tid, item FROM (SELECT doc_id, explode(slice(regexp_extract_all(lower(text), '(\\\\p{L}+)', 1), 1, 12)) AS item FROM documents)",
        "SELECT DISTINCT doc_id AS tid, unnest((regexp_extract_all(lower(text), '\\p{L}+'))[1:12]) AS item FROM documents",
    ),
    "doc_word": (
        "SELECT DISTINCT doc_id AS tid, item FROM (SELECT doc_id, explode(regexp_extract_all(lower(text), '(\\\\p{L}+)', 1)) AS item FROM documents)",
        "SELECT DISTINCT doc_id AS tid, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS item FROM documents",
    ),
    "conv_word": (
        "SELECT DISTINCT conv_id AS tid, item FROM (SELECT conv_id, explode(regexp_extract_all(lower(text), '(\\\\p{L}+)', 1)) AS item FROM conversations)",
        "SELECT DISTINCT conv_id AS tid, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS item FROM conversations",
    ),
}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations")


def duck_view(name: str) -> str:
    """The view's text for DuckDB."""
    return WORD_VIEWS[name][1] if name in WORD_VIEWS else VIEWS[name].replace("STRING", "VARCHAR")


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(tid, item) of a named view: distinct, without nulls."""
    text = WORD_VIEWS[name][0] if name in WORD_VIEWS else VIEWS[name]
    text = text.replace("{", "{{").replace("}", "}}")
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if t in text}
    for t in frames:
        text = _word(t, text)
    return spark.sql(text, **frames).where("tid is not null and item is not null").select(F.col("tid").cast("long").alias("tid"), "item")


def _word(table: str, text: str) -> str:
    import re

    return re.sub(rf"\b(FROM|JOIN) {table}\b", rf"\1 {{{table}}}", text)


def from_columns(df: DataFrame, tid: str, item: str) -> DataFrame:
    return df.select(F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item")).where("tid is not null and item is not null").distinct()


def from_array(df: DataFrame, tid: str, items: str) -> DataFrame:
    return from_columns(df.select(F.col(tid).alias("tid"), F.explode(F.col(items)).alias("item")), "tid", "item")


def from_sql(spark: SparkSession, text: str, **frames) -> DataFrame:
    return from_columns(spark.sql(text, **frames), "tid", "item")


def dense_ids(values: DataFrame, column: str, name: str) -> DataFrame:
    """``values`` (distinct, one column) with dense ids in its order: range partitions, a rank in
    each, and the partitions' sizes as offsets.  No single-partition window."""
    ranged = cut(values.repartitionByRange(F.col(column)).sortWithinPartitions(column).withColumn("part", F.spark_partition_id()))
    sizes = sorted((r.part, r["count"]) for r in ranged.groupBy("part").count().collect())  # one row per partition
    offset, total = {}, 0
    for p, n in sizes:
        offset[p] = total
        total += n
    by = Window.partitionBy("part").orderBy(column)
    base = F.create_map(*[F.lit(x) for kv in offset.items() for x in kv])[F.col("part")] if offset else F.lit(0)
    return ranged.select(column, (F.row_number().over(by) - 1 + base).cast("int").alias(name))


def dictionary(baskets: DataFrame) -> DataFrame:
    """items(item_id, item, support): ids in the items' binary order."""
    counts = baskets.groupBy("item").agg(F.count("*").alias("support"))
    return dense_ids(counts.select("item"), "item", "item_id").join(counts, "item")


def block_count(spark: SparkSession, tids: int, block_bits: int) -> int:
    """Blocks of about ``block_bits`` baskets; smaller ones, down to LEAST_BLOCK, while cores are idle."""
    return max(1, -(-tids // block_bits), min(2 * spark.sparkContext.defaultParallelism, -(-tids // LEAST_BLOCK)))


def blocked(baskets: DataFrame, block_bits: int = BLOCK_BITS) -> tuple[DataFrame, DataFrame, int]:
    """(rows, blocks, D): rows (tid, item_id, item, block, off), blocks (block, n_bits).  A tid's
    block is a hash, its offset its rank in the block: nothing needs a global order."""
    tids = baskets.select("tid").distinct()
    total = tids.count()
    n_blocks = max(1, -(-total // block_bits))
    by = Window.partitionBy("block").orderBy("tid")
    placed = tids.withColumn("block", F.pmod(F.xxhash64("tid"), F.lit(n_blocks)).cast("int")).withColumn("off", (F.row_number().over(by) - 1).cast("int"))
    placed = cut(placed)
    items = cut(dictionary(baskets))
    rows = baskets.join(placed, "tid").join(items.select("item", "item_id"), "item").select("tid", "item_id", "item", "block", "off")
    return rows, placed.groupBy("block").agg(F.count("*").cast("int").alias("n_bits")), total


def threshold(minsup: float, total: int) -> int:
    """Smallest count that is frequent: a share up to 1, or a count above it."""
    import math
    from fractions import Fraction

    if minsup > 1:
        return int(minsup)
    return max(1, math.ceil(Fraction(str(minsup)) * total))


def stats(baskets: DataFrame) -> DataFrame:
    """D, N, pairs, mean basket length and width ratio N/D of a view."""
    x = baskets.agg(F.count_distinct("tid").alias("n_baskets"), F.count_distinct("item").alias("n_items"), F.count("*").alias("n_pairs"))
    return x.select("*", F.round(F.col("n_pairs") / F.col("n_baskets"), 6).alias("mean_length"), F.round(F.col("n_items") / F.col("n_baskets"), 6).alias("width_ratio"))
