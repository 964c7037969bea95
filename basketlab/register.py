"""SQL surface: basket views as temporary views, and functions over compressed vectors."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from . import baskets as bk
from . import codec


@udtf(returnType="off int")
class CtvExplode:
    """Offsets of a compressed vector, one row each."""

    def eval(self, payload: bytes, n_bits: int, w0: int, w1: int):
        for x in codec.decode(bytes(payload), n_bits, w0, w1).tolist():
            yield (x,)


@udtf(returnType="subset string, n int")
class PowerSet:
    """All non-empty subsets of a short comma-joined itemset."""

    def eval(self, itemset: str):
        items = itemset.split(",") if itemset else []
        for mask in range(1, 1 << len(items)):
            part = [x for k, x in enumerate(items) if mask >> k & 1]
            yield ",".join(part), len(part)


def functions(spark: SparkSession) -> None:
    @pandas_udf("binary")
    def ctv_encode(offs: pd.Series, n_bits: pd.Series) -> pd.Series:
        return pd.Series([codec.encode(o, int(n)) for o, n in zip(offs, n_bits)])

    spark.udf.register("ctv_encode", ctv_encode)
    spark.udtf.register("ctv_explode", CtvExplode)
    spark.udtf.register("powerset", PowerSet)


def register(spark: SparkSession, sf_dir: str) -> None:
    functions(spark)
    for name in (*bk.VIEWS, *bk.WORD_VIEWS):
        bk.view(spark, sf_dir, name).createOrReplaceTempView(name)
