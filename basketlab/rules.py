"""Rules and condensed families, as DataFrame plans over (level, items array<string>, support)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _text(c: str):
    return F.concat_ws(",", c)


def derive(itemsets: DataFrame, total: int, min_confidence: float, max_consequent: int | None = None) -> DataFrame:
    """(antecedent, consequent, support, confidence, lift): every split of a set, joined with the
    supports of its two sides."""
    n = F.size("items")
    masks = itemsets.where("level > 1").select("items", "support", n.alias("n"), F.explode(F.sequence(F.lit(1), F.pow(F.lit(2), n).cast("int") - 2)).alias("mask"))
    bit = "transform(filter(sequence(0, n - 1), k -> {}(shiftright(mask, k) & 1 = 1)), k -> items[k])"
    parts = masks.select("items", "support", F.expr(bit.format("")).alias("x"), F.expr(bit.format("not ")).alias("y"))
    if max_consequent:
        parts = parts.where(F.size("y") <= max_consequent)
    known = itemsets.select("items", F.col("support").alias("s"))
    r = parts.join(known.select(F.col("items").alias("x"), F.col("s").alias("sx")), "x").where(F.col("support") / F.col("sx") >= min_confidence)
    r = r.join(known.select(F.col("items").alias("y"), F.col("s").alias("sy")), "y")
    conf = F.col("support") / F.col("sx")
    return r.select(_text("x").alias("antecedent"), _text("y").alias("consequent"), "support", F.round(conf, 6).alias("confidence"), F.round(conf * total / F.col("sy"), 6).alias("lift"))


def _subsets(itemsets: DataFrame) -> DataFrame:
    """The subsets one item shorter, with the larger set's support."""
    return itemsets.where("level > 1").select(F.explode(F.expr("transform(sequence(0, size(items) - 1), d -> filter(items, (x, i) -> i <> d))")).alias("items"), F.col("support").alias("above"))


def maximal(itemsets: DataFrame) -> DataFrame:
    """Sets without a frequent superset."""
    return itemsets.join(_subsets(itemsets).select("items").distinct(), "items", "left_anti").select("level", _text("items").alias("itemset"), "support")


def closed(itemsets: DataFrame) -> DataFrame:
    """Sets whose supersets all have less support."""
    best = _subsets(itemsets).groupBy("items").agg(F.max("above").alias("above"))
    kept = itemsets.join(best, "items", "left").where("above is null or above < support")
    return kept.select("level", _text("items").alias("itemset"), "support")


def top_k(itemsets: DataFrame, k: int, least_level: int = 1) -> DataFrame:
    x = itemsets.where(F.col("level") >= least_level).select("level", _text("items").alias("itemset"), "support")
    return x.orderBy(F.desc("support"), "itemset").limit(k)


def ranked(itemsets: DataFrame, k: int) -> DataFrame:
    """The k best of each level.  The levels are few and of bounded size; ranks are per level."""
    by = Window.partitionBy("level").orderBy(F.desc("support"), "itemset")
    return itemsets.select("level", _text("items").alias("itemset"), "support").withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)
